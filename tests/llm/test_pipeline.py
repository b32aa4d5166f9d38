"""The pipeline against its parts worked out plainly on the smallest tables, and every registered query's columns."""

import collections

import pytest

import corpus_pipeline
from walkbatch.llm import queries
from walkbatch.llm.language_id import has_letter
from walkbatch.llm.shared import WordHashes, local_roots, shingle_set, text_words
from walkbatch.llm.jaccard_join import linked_pairs
import numpy as np

SF = "/root/testdata/sf0.001"

CONTRACT = {
    "op1_ngram_jaccard_join": {"doc_id", "n_shingles", "component_id"},
    "op2_url_filters": {"page_id", "host", "path", "rule", "verdict"},
    "op4_pii": {"doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans"},
    "op5_language_id": {"doc_id", "held_out", "lang_pred", "score"},
    "op6_token_output": {"doc_id", "start", "n_tokens", "ids_crc32"},
    "op7_embedding_dedup": {"vec_id", "n_links", "component_id", "kept"},
    "op9_mixing": {"doc_id", "size", "source_size", "target", "taken"},
    "op10_suffix_dedup": {"doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"},
}


@pytest.mark.parametrize("name", sorted(queries.QUERIES))
def test_query_columns(spark, name):
    df = queries.QUERIES[name](spark, SF)
    assert CONTRACT.get(name, set()) <= set(df.columns)
    if name in CONTRACT and "doc_id" in df.columns:
        assert df.count() == spark.read.parquet(f"{SF}/documents.parquet").count()


def test_stages_keep_what_they_should(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").cache()
    texts = {r.doc_id: r.text for r in docs.collect()}
    kept = corpus_pipeline.STAGES[0][1](spark, docs, SF)
    assert kept.columns == docs.columns and {r.doc_id for r in kept.collect()} == {i for i, t in texts.items() if has_letter(t)}
    ids, hashes = np.array(sorted(texts)), WordHashes()
    link = linked_pairs([shingle_set(text_words(texts[i]), 5, hashes) for i in ids], 80, 100)
    one = corpus_pipeline.STAGES[1][1](spark, docs, SF)
    assert one.columns == docs.columns and {r.doc_id for r in one.collect()} == set(np.unique(local_roots(link, ids)).tolist())
    clean = corpus_pipeline.STAGES[2][1](spark, docs, SF)
    leaked = {r.doc_id for r in queries.op3_decontamination(spark, SF).collect()}
    assert clean.columns == docs.columns and {r.doc_id for r in clean.collect()} == set(texts) - leaked
    mixed = corpus_pipeline.STAGES[3][1](spark, docs, SF)
    taken = {r.doc_id: (r.size, r.taken) for r in queries.op9_mixing(spark, SF).collect()}
    got = collections.Counter()
    for r in mixed.collect():
        got[r.doc_id] += len(r.text.encode().split())
    assert mixed.columns == docs.columns and got == {i: t for i, (_, t) in taken.items() if t}


def test_run(spark):
    assert corpus_pipeline.run(spark, SF).agg({"n_tokens": "sum"}).first()[0] > 10000
