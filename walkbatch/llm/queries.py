"""The registered queries of this subpackage, each a thin use of its operator over whole tables, and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from walkbatch.llm.decontamination import find_contamination
from walkbatch.llm.embedding_dedup import embedding_links
from walkbatch.llm.jaccard_join import jaccard_join
from walkbatch.llm.language_id import predict_languages, train_language_model
from walkbatch.llm.line_dedup import dedup_lines
from walkbatch.llm.mixing import mix_sources
from walkbatch.llm.personal_data import find_personal_data, personal_data_digest
from walkbatch.llm.repeated_bytes import remove_repeated_bytes
from walkbatch.llm.token_store import token_output
from walkbatch.llm.url_filter import Rule, filter_urls, label_by_words, train_url_model

A_Z = "translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
WORDS = r"regexp_extract_all(coalesce(%s, ''), '[^\x20\x09-\x0D]+')"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join(table(spark, sf_dir, "documents"), width=3, num=90, den=100)


OP1_SQL = rf"""
WITH RECURSIVE w AS (SELECT doc_id, {WORDS % A_Z} AS ws FROM documents),
s AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) = 0 THEN [] WHEN len(ws) < 3 THEN [array_to_string(ws, ' ')]
      ELSE list_transform(range(1, len(ws) - 1), lambda i: array_to_string(ws[i:i+2], ' ')) END) AS g FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT p.a, p.b FROM p JOIN n x ON x.doc_id = p.a JOIN n y ON y.doc_id = p.b WHERE 100 * c >= 90 * (x.n + y.n - c)),
r(doc_id, reach) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.doc_id, l.b FROM r JOIN l ON l.a = r.reach)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, min(r.reach)::BIGINT AS component_id,
       coalesce(any_value(k.n_links), 0)::BIGINT AS n_links
FROM documents d LEFT JOIN n USING (doc_id) JOIN r USING (doc_id)
LEFT JOIN (SELECT a AS doc_id, count(*) AS n_links FROM l GROUP BY 1) k USING (doc_id) GROUP BY 1, 2
"""

URL_RULES = [Rule.parse(r) for r in ("block com/en/", "allow example.com/en/7", "allow net/de/", "block example.net/de/8", "block org/es/")]

#: Words that mark a host as unwanted in the training labels.
BAD_WORDS = ("adult", "ads", "bets", "casino", "pills", "spam")


def op2_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = table(spark, sf_dir, "pages").select("page_id", "url")
    return filter_urls(pages, URL_RULES, train_url_model(label_by_words(pages, BAD_WORDS)))


def op3_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


OP3_SQL = rf"""
WITH i AS (SELECT item_id, {WORDS % A_Z} AS w FROM benchmark), d AS (SELECT doc_id, {WORDS % A_Z} AS w FROM documents),
ig AS (SELECT item_id, len(w) AS length, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [array_to_string(w, ' ')]
       ELSE list_transform(range(1, len(w) - 3), lambda k: array_to_string(w[k:k+4], ' ')) END) AS g FROM i),
ic AS (SELECT item_id, length, g, count(*) AS c FROM ig GROUP BY ALL), it AS (SELECT item_id, length, sum(c) AS total FROM ic GROUP BY ALL),
dg AS (SELECT doc_id, n, u.pos - 1 AS pos, u.g FROM (SELECT doc_id, len(w) AS n, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 5 THEN [{{'pos': 1, 'g': array_to_string(w, ' ')}}]
       ELSE list_transform(range(1, len(w) - 3), lambda k: {{'pos': k, 'g': array_to_string(w[k:k+4], ' ')}}) END) AS u FROM d)),
h AS (SELECT DISTINCT doc_id, length, least(pos, n - least(length, n)) AS start, greatest(least(length, n) - 4, 1) AS count
      FROM dg JOIN (SELECT DISTINCT g, length FROM ic) USING (g)),
wc AS (SELECT h.doc_id, h.length, h.start, h.count, dg.g, count(*) AS c FROM h JOIN dg ON dg.doc_id = h.doc_id AND dg.pos >= h.start AND dg.pos < h.start + h.count GROUP BY ALL),
m AS (SELECT wc.doc_id, wc.start, wc.count, ic.item_id, ic.length, sum(least(wc.c, ic.c)) AS common FROM wc JOIN ic ON ic.length = wc.length AND ic.g = wc.g GROUP BY ALL),
s AS (SELECT doc_id, item_id, start, common / (m.count + it.total - common)::DOUBLE AS similarity FROM m JOIN it USING (item_id, length)
      WHERE 100 * common >= 80 * (m.count + it.total - common))
SELECT doc_id, item_id, count(*)::BIGINT AS windows, arg_max(start, (similarity, -start))::BIGINT AS start, max(similarity)::DOUBLE AS similarity FROM s GROUP BY 1, 2
"""


def op4_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return personal_data_digest(find_personal_data(table(spark, sf_dir, "documents")))


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return predict_languages(docs, train_language_model(docs))


def tokenizer_file(name: str = "byte_bpe_50k.json") -> str:
    from walkbatch import _tokenizer_assets

    return str(_tokenizer_assets.path(name))


def op6_token_output(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_output(table(spark, sf_dir, "documents"), tokenizer_file(), end_id=2)


def op7_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_links(table(spark, sf_dir, "embeddings"), threshold=0.9)


OP7_SQL = """
WITH RECURSIVE v AS (SELECT vec_id, embedding::DOUBLE[] AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
l AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e) WHERE list_cosine_similarity(a.e, b.e) >= 0.9),
r(vec_id, reach) AS (SELECT vec_id, vec_id FROM embeddings UNION SELECT r.vec_id, l.b FROM r JOIN l ON l.a = r.reach),
c AS (SELECT vec_id, min(reach) AS component_id FROM r GROUP BY 1)
SELECT vec_id, (SELECT count(*) FROM l WHERE l.a = vec_id)::BIGINT AS n_links, component_id, vec_id = component_id AS kept FROM c
"""


def op8_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = dedup_lines(table(spark, sf_dir, "documents"))
    return kept.select("doc_id", "n_lines", "n_removed", "n_chunks", F.sha2(F.coalesce("text", F.lit("")).cast("binary"), 256).alias("kept_sha256"))


def op9_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mix_sources(table(spark, sf_dir, "documents"), weights=(5, 2, 1), most_epochs=3).drop("source")


OP9_SQL = r"""
WITH d AS (SELECT doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0)::BIGINT AS size,
                  md5('17:' || coalesce(doc_id::VARCHAR, 'null')) AS k FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size, row_number() OVER (ORDER BY source IS NULL, source) AS n FROM d GROUP BY source),
w AS (SELECT *, CASE (n - 1) % 3 WHEN 0 THEN 5 WHEN 1 THEN 2 ELSE 1 END AS w, 3 * source_size AS cap FROM s),
o AS (SELECT *, (sum(source_size) OVER () - coalesce(sum(cap) OVER p, 0))::DOUBLE / (sum(w) OVER () - coalesce(sum(w) OVER p, 0)) AS level FROM w
      WINDOW p AS (ORDER BY cap / w, n ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
f AS (SELECT arg_min(level, (cap / w, n)) AS level FROM o WHERE level * w <= cap),
t AS (SELECT source, source_size, least(coalesce(f.level * w, cap), cap)::DOUBLE AS target FROM o LEFT JOIN f ON true),
b AS (SELECT *, floor(target + 0.5)::BIGINT AS budget FROM t),
x AS (SELECT d.doc_id, d.size, b.source_size, b.target, b.budget, b.budget // greatest(b.source_size, 1) AS e,
             (sum(d.size) OVER (PARTITION BY d.source ORDER BY k, size ROWS UNBOUNDED PRECEDING) - d.size)::BIGINT AS before
      FROM d JOIN b ON d.source IS NOT DISTINCT FROM b.source)
SELECT doc_id, size, source_size, target, (e * size + greatest(0, least(size, budget - e * greatest(source_size, 1) - before)))::BIGINT AS taken FROM x
"""

def op10_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    kept = remove_repeated_bytes(table(spark, sf_dir, "documents"))
    # As text, bytes of a character that a cut divides show as a replacement.
    text = F.make_valid_utf8(F.col("kept").cast("string"))
    return kept.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"), text.alias("text"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_ngram_jaccard_join": op1_ngram_jaccard_join,
    "op2_url_filters": op2_url_filters,
    "op3_decontamination": op3_decontamination,
    "op4_pii": op4_pii,
    "op5_language_id": op5_language_id,
    "op6_token_output": op6_token_output,
    "op7_embedding_dedup": op7_embedding_dedup,
    "op8_line_dedup": op8_line_dedup,
    "op9_mixing": op9_mixing,
    "op10_suffix_dedup": op10_suffix_dedup,
}
ORACLES: dict[str, str] = {"op1_ngram_jaccard_join": OP1_SQL, "op3_decontamination": OP3_SQL, "op7_embedding_dedup": OP7_SQL, "op9_mixing": OP9_SQL}
