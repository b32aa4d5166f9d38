"""Language identification in two steps: the family first, then the language within it, both by one-versus-one linear SVMs.

Features are hashed byte n-grams (2 and 3) of the whole lower-cased text, as a unit vector of square roots of counts. Training
reads about `per_language` rows of each language, chosen by a hash of the id; their vectors are all that the driver gets.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from walkbatch.llm.shared import release

DIM = 4096

#: Fixed: families of common language codes; codes not listed form the family "other".
FAMILIES = {
    "germanic": "en de nl sv da no nb nn is af lb fy yi",
    "romance": "fr es it pt ro ca gl oc la",
    "slavic": "ru uk be pl cs sk sl hr sr bs bg mk",
    "indic": "hi bn mr ne pa gu ur sa",
    "uralic": "fi et hu",
    "turkic": "tr az kk uz ky",
    "semitic": "ar he am mt",
    "sinitic": "zh yue wuu",
}
FAMILY_OF = {code: family for family, codes in FAMILIES.items() for code in codes.split()}

LETTERS = re.compile(r"[^\W\d_]")


def has_letter(text: str) -> bool:
    return any(m.group().isalpha() for m in LETTERS.finditer(text))


def features(text: str) -> np.ndarray:
    b = np.frombuffer(text.lower().encode("utf-8", "surrogatepass"), np.uint8).astype(np.uint32)
    out = np.zeros(DIM, np.float32)
    for n in (2, 3):
        if len(b) >= n:
            gram = np.full(len(b) - n + 1, n, np.uint32)
            for i in range(n):
                gram = gram * np.uint32(257) + b[i : len(b) - n + 1 + i]
            gram = (gram * np.uint32(0x9E3779B1)) >> np.uint32(20)
            out += np.bincount(gram, minlength=DIM)
    out = np.sqrt(out)
    return out / max(float(np.linalg.norm(out)), 1e-9)


def train_svm(x: np.ndarray, y: np.ndarray, c: float = 20.0, steps: int = 300) -> tuple[np.ndarray, float]:
    """A linear SVM of squared hinge loss for y in {-1, 1}, classes weighted alike, by accelerated gradient descent."""
    x = np.hstack((x, np.ones((len(x), 1), x.dtype))).astype(np.float64)
    cost = c * np.where(y > 0, 0.5 / max(1, (y > 0).sum()), 0.5 / max(1, (y < 0).sum()))
    rate = 1.0 / (1.0 + 2.0 * float(cost @ (x * x).sum(axis=1)))
    w = z = np.zeros(x.shape[1])
    for i in range(steps):
        slack = np.maximum(0, 1 - y * (x @ z))
        after = z - rate * (z - 2 * x.T @ (cost * slack * y))
        w, z = after, after + (after - w) * (i / (i + 3))
    return w[:-1].astype(np.float32), float(w[-1])


@dataclass
class OneVersusOne:
    """Classes in order, and a hyperplane for each pair of them, positive for the first."""

    classes: list[str]
    weights: np.ndarray
    bias: np.ndarray

    @classmethod
    def train(cls, x: np.ndarray, labels: np.ndarray) -> OneVersusOne:
        classes = sorted(set(labels.tolist()))
        planes = [train_svm(x[m := (labels == a) | (labels == b)], np.where(labels[m] == a, 1.0, -1.0)) for a, b in combinations(classes, 2)]
        return cls(classes, np.array([w for w, _ in planes], np.float32).reshape(len(planes), x.shape[1]), np.array([b for _, b in planes]))

    def predict(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The class with most wins, then margins, as its number; its mean chance against the others."""
        n = len(self.classes)
        wins, margin, chance = np.zeros((len(x), n)), np.zeros((len(x), n)), np.zeros((len(x), n))
        if n < 2:
            return np.zeros(len(x), int), np.ones(len(x))
        values = x @ self.weights.T + self.bias
        for k, (a, b) in enumerate(combinations(range(n), 2)):
            v = values[:, k]
            p = 1 / (1 + np.exp(-4 * np.clip(v, -10, 10)))
            for c, sign, q in ((a, 1, p), (b, -1, 1 - p)):
                wins[:, c] += sign * v > 0
                margin[:, c] += sign * v
                chance[:, c] += q / (n - 1)
        best = np.argmax(wins + 1e-3 * np.tanh(margin), axis=1)
        return best, chance[np.arange(len(x)), best]


@dataclass
class LanguageModel:
    families: OneVersusOne
    within: dict[str, OneVersusOne]

    @classmethod
    def train(cls, x: np.ndarray, langs: np.ndarray) -> LanguageModel | None:
        if not len(x):
            return None
        family = np.array([FAMILY_OF.get(v, "other") for v in langs])
        return cls(OneVersusOne.train(x, family), {f: OneVersusOne.train(x[family == f], langs[family == f]) for f in sorted(set(family.tolist()))})

    def predict(self, x: np.ndarray) -> tuple[list[str], np.ndarray]:
        first, p = self.families.predict(x)
        names, score = np.empty(len(x), object), np.array(p)
        for i, f in enumerate(self.families.classes):
            if (m := first == i).any():
                best, q = self.within[f].predict(x[m])
                names[m] = [self.within[f].classes[k] for k in best]
                score[m] *= q
        return names.tolist(), score


def held_out(id_col: Column) -> Column:
    return F.coalesce(F.crc32(id_col.cast("string")) % 5 == 0, F.lit(False))


def _vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([features(t).tobytes() for t in batch.column(2).to_pylist()], pa.binary())], names=["doc_id", "lang", "v"])


def train_language_model(docs: DataFrame, per_language: int = 400, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> LanguageModel | None:
    """Learn from rows that are not held out and have a text and a language; about `per_language` rows of each."""
    rows = docs.select(F.col(id_col).alias("doc_id"), F.col(lang_col).alias("lang"), F.col(text_col).alias("text"))
    rows = rows.where(~held_out(F.col("doc_id")) & F.col("lang").isNotNull() & F.col("text").isNotNull())
    counts = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return None
    share = F.lit(0.0)
    for lang, n in sorted(counts.items()):
        share = F.when(F.col("lang") == lang, per_language / n).otherwise(share)
    place = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) / float(1 << 30)
    table = rows.where(place < share).mapInArrow(_vectors, "doc_id long, lang string, v binary").toPandas().sort_values(["doc_id", "v"])
    if not len(table):
        return None
    x = np.frombuffer(b"".join(table["v"]), np.float32).reshape(len(table), DIM)
    model = LanguageModel.train(x, table["lang"].to_numpy(dtype=object).astype(str))
    del x, table
    release(docs.sparkSession)
    return model


def _predict(model: LanguageModel | None):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(2).to_pylist()
            names, scores = ["und"] * len(texts), np.zeros(len(texts))
            known = [i for i, t in enumerate(texts) if model and t is not None and has_letter(t)]
            for low in range(0, len(known), 256):
                at = known[low : low + 256]
                found, score = model.predict(np.stack([features(texts[i]) for i in at]))
                scores[at] = score
                for i, name in zip(at, found, strict=True):
                    names[i] = name
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(names), pa.array(scores, pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    return run


def predict_languages(docs: DataFrame, model: LanguageModel | None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, held_out, lang_pred and score for each row; `und` with score 0 for texts that are null or have no letter.

    Without a model (no labelled rows) everything is `und`. Rows are independent: repeated rows repeat, other columns are
    ignored. Long texts are read whole.
    """
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), held_out(F.col(id_col)).alias("held_out"), F.col(text_col).alias("text"))
    return rows.mapInArrow(_predict(model), "doc_id long, held_out boolean, lang_pred string, score double")


def keep_identified(docs: DataFrame, model: LanguageModel | None, min_score: float = 0.2, text_col: str = "text") -> DataFrame:
    """The rows of docs whose language is known with min_score or more, with all their columns.

    Rows whose text is null or has no letter go. Without a model nothing can be told and every row stays.
    """
    if model is None:
        return docs
    at = docs.columns.index(text_col)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(at).to_pylist()
            keep = np.zeros(len(texts), bool)
            known = [i for i, t in enumerate(texts) if t is not None and has_letter(t)]
            for low in range(0, len(known), 256):
                part = known[low : low + 256]
                keep[part] = model.predict(np.stack([features(texts[i]) for i in part]))[1] >= min_score
            yield batch.filter(pa.array(keep))

    return docs.mapInArrow(run, docs.schema)
