"""URL filters: rules for hosts, and for all other URLs gradient-boosted trees over lexical features.

Trees are grown on the driver from a bounded sample of labelled URLs and become column expressions, so the pass over all URLs
is one projection.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Rule:
    host: str
    path: str
    verdict: str

    @classmethod
    def parse(cls, text: str) -> Rule:
        verdict, _, where = text.partition(" ")
        host, slash, path = where.partition("/")
        return cls(host.lower(), slash + path, verdict)

    def __str__(self) -> str:
        return self.host + self.path


def url_parts(url: Column) -> tuple[Column, Column, Column]:
    """Host (A-Z lower-cased), path and the rest of a URL; all empty without `://`."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substr(url, at + 3, F.char_length(url))).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    host = F.regexp_extract(rest, r"(?s)^([^/?#]*)", 1)
    path = F.regexp_extract(rest, r"(?s)^[^/?#]*([^?#]*)", 1)
    after = F.regexp_extract(rest, r"(?s)^[^/?#]*[^?#]*(.*)$", 1)
    return F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), path, after


def rule_of(rules: list[Rule], host: Column, path: Column) -> Column:
    """The longest rule that fits, as a struct (rule, verdict), else null. The rule list is a parameter, not data."""
    if not rules:
        return F.lit(None).cast("struct<rule:string,verdict:string>")
    found = F.lit(None).cast("struct<rule:string,verdict:string>")
    for r in sorted(rules, key=lambda r: (len(str(r)), len(r.host), str(r))):
        fits = ((host == r.host) | F.endswith(host, F.lit("." + r.host))) & F.startswith(path, F.lit(r.path))
        found = F.when(fits, F.struct(F.lit(str(r)).alias("rule"), F.lit(r.verdict).alias("verdict"))).otherwise(found)
    return found


def suffix(host: Column) -> Column:
    """The last two labels of a host."""
    return F.substring_index(host, ".", -2)


def lexical_features(url: Column, host: Column, path: Column, after: Column) -> dict[str, Column]:
    """Numbers from the spelling of a URL alone."""
    n = F.greatest(F.char_length(url), F.lit(1))
    chars = F.split(host, "")
    share = lambda c: (F.char_length(host) - F.char_length(F.replace(host, c, F.lit("")))) / F.greatest(F.char_length(host), F.lit(1))
    entropy = F.aggregate(F.array_distinct(F.filter(chars, lambda c: c != "")), F.lit(0.0), lambda a, c: a - share(c) * F.log2(F.greatest(share(c), F.lit(1e-9))))
    count = lambda pattern, text: F.regexp_count(text, F.lit(pattern)).cast("double")
    return {
        "length": F.char_length(url).cast("double"),
        "host_length": F.char_length(host).cast("double"),
        "labels": count(r"\.", host),
        "depth": count("/[^/]", path),
        "digit_ratio": count("[0-9]", url) / n,
        "host_digits": count("[0-9]", host),
        "hyphens": count("-", host),
        "entropy": entropy,
        "parameters": count("[^=&?#]+=", after),
        "fragment": F.contains(after, F.lit("#")).cast("double"),
        "capitals": count("[A-Z]", path),
        "page": F.endswith(path, F.lit(".html")).cast("double"),
        "first_length": F.char_length(F.regexp_extract(path, r"^/([^/]*)", 1)).cast("double"),
        "last_length": F.char_length(F.regexp_extract(path, r"([^/]*)/?$", 1)).cast("double"),
    }


@dataclass
class Tree:
    """A split (feature, threshold: at most goes left) or a leaf."""

    value: float = 0.0
    feature: int = -1
    threshold: float = 0.0
    left: Tree | None = None
    right: Tree | None = None

    def score(self, x: np.ndarray) -> np.ndarray:
        if self.left is None:
            return np.full(len(x), self.value)
        return np.where(x[:, self.feature] <= self.threshold, self.left.score(x), self.right.score(x))

    def column(self, columns: list[Column]) -> Column:
        if self.left is None:
            return F.lit(self.value)
        return F.when(columns[self.feature] <= self.threshold, self.left.column(columns)).otherwise(self.right.column(columns))


def _grow(x: np.ndarray, g: np.ndarray, h: np.ndarray, depth: int, least: int) -> Tree:
    """Newton steps for logistic loss with an L2 penalty of 1; splits at up to 32 quantiles of each feature."""
    leaf = Tree(float(g.sum() / (h.sum() + 1.0)))
    if depth == 0 or len(x) < 2 * least:
        return leaf
    base, best = g.sum() ** 2 / (h.sum() + 1.0), (1e-9, None)
    for f in range(x.shape[1]):
        for t in np.unique(np.quantile(x[:, f], np.linspace(0, 1, 33)[:-1], method="lower")):
            m = x[:, f] <= t
            if least <= m.sum() <= len(x) - least:
                gain = g[m].sum() ** 2 / (h[m].sum() + 1.0) + g[~m].sum() ** 2 / (h[~m].sum() + 1.0) - base
                if gain > best[0] + 1e-9:
                    best = (gain, (f, float(t), m))
    if best[1] is None:
        return leaf
    f, t, m = best[1]
    return Tree(0.0, f, t, _grow(x[m], g[m], h[m], depth - 1, least), _grow(x[~m], g[~m], h[~m], depth - 1, least))


@dataclass
class UrlModel:
    names: list[str] = field(default_factory=list)
    suffix_rates: dict[str, float] = field(default_factory=dict)
    prior: float = 0.0
    base: float = -1.0
    rate: float = 0.3
    trees: list[Tree] = field(default_factory=list)

    @classmethod
    def train(cls, x: np.ndarray, names: list[str], suffixes: list[str], y: np.ndarray, trees: int = 24, depth: int = 3, least: int = 8) -> UrlModel:
        if not len(y):
            return cls()
        prior = float(y.mean())
        model = cls([*names, "suffix_rate"], {}, prior, float(np.log((prior + 0.01) / (1.01 - prior))))
        groups: dict[str, list[float]] = {}
        for s, v in zip(suffixes, y, strict=True):
            groups.setdefault(s, []).append(float(v))
        model.suffix_rates = {s: (sum(v) + 4 * prior) / (len(v) + 4) for s, v in sorted(groups.items()) if len(v) >= 5}
        # A row's own label is left out of the rate it is trained with, else the trees would read it there.
        others = [(sum(groups[s]) - v + 4 * prior) / (len(groups[s]) + 3) if s in model.suffix_rates else prior for s, v in zip(suffixes, y, strict=True)]
        x = np.column_stack((x, others))
        score = np.full(len(y), model.base)
        for _ in range(trees):
            p = 1 / (1 + np.exp(-score))
            tree = _grow(x, y - p, p * (1 - p), depth, least)
            model.trees.append(tree)
            score += model.rate * tree.score(x)
        return model

    def column(self, features: dict[str, Column], host: Column) -> Column:
        """The score as a column: the log odds of block."""
        if not self.trees:
            return F.lit(self.base)
        rate = F.lit(self.prior)
        if self.suffix_rates:
            known = F.create_map(*(F.lit(x) for kv in self.suffix_rates.items() for x in kv))
            rate = F.coalesce(F.try_element_at(known, suffix(host)), rate)
        columns = [rate if n == "suffix_rate" else features[n] for n in self.names]
        total = F.lit(self.base)
        for tree in self.trees:
            total = total + self.rate * tree.column(columns)
        return total


def train_url_model(labelled: DataFrame, sample: int = 4000) -> UrlModel:
    """From labelled(url, block boolean): the `sample` rows whose URLs hash lowest; null labels and URLs don't count.

    Rows far above the expected cut are left out before the sort, so tasks send the driver few rows however many they are.
    """
    rows = labelled.where("url is not null and block is not null").select("url", F.col("block").cast("double").alias("block"))
    place = F.pmod(F.xxhash64("url"), F.lit(1 << 30)) / float(1 << 30)
    rows = rows.where(place < 2.0 * sample / max(rows.count(), 1))
    rows = rows.orderBy(place, "url", "block").limit(sample)
    host, path, after = url_parts(F.col("url"))
    f = lexical_features(F.col("url"), host, path, after)
    table = rows.select(*(c.alias(n) for n, c in f.items()), suffix(host).alias("suffix"), "block").toPandas()
    return UrlModel.train(table[list(f)].to_numpy(np.float64), list(f), table["suffix"].tolist(), table["block"].to_numpy(np.float64))


def filter_urls(pages: DataFrame, rules: list[Rule], model: UrlModel, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """page_id, host, path, rule, verdict and score (log odds of block by the trees) for each row.

    A rule's verdict wins; other URLs are blocked where the score is above 0. A null URL, or one without `://`, has an empty
    host and path. One projection without a shuffle; repeated rows repeat, other columns are ignored.
    """
    host, path, after = url_parts(F.col("url"))
    parts = pages.select(F.col(id_col).alias("page_id"), F.coalesce(F.col(url_col), F.lit("")).alias("url")).select("page_id", "url", host.alias("host"), path.alias("path"), after.alias("after"))
    f = lexical_features(F.col("url"), F.col("host"), F.col("path"), F.col("after"))
    parts = parts.select("page_id", "host", "path", *(c.alias(f"f_{n}") for n, c in f.items()), rule_of(rules, F.col("host"), F.col("path")).alias("r"))
    score = model.column({n: F.col(f"f_{n}") for n in f}, F.col("host"))
    verdict = F.coalesce(F.col("r.verdict"), F.when(score > 0, "block").otherwise("allow"))
    return parts.select("page_id", "host", "path", F.col("r.rule").alias("rule"), verdict.alias("verdict"), score.cast("double").alias("score"))


def label_by_words(pages: DataFrame, words: tuple[str, ...], url_col: str = "url") -> DataFrame:
    """Weakly labelled URLs where no better labels are at hand: block where a word of the host is listed."""
    host, _, _ = url_parts(F.col("url"))
    rows = pages.select(F.col(url_col).alias("url")).where(F.instr("url", "://") > 0)
    return rows.select("url", F.arrays_overlap(F.split(host, "[.-]"), F.array(*map(F.lit, words))).alias("block"))
