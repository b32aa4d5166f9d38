"""Operators against plain versions on small inputs, with nulls, empty and long texts, ties, repeats, empty tables and clashing columns."""

import collections
import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
import tokenizers
from pyspark.sql import functions as F

from walkbatch.llm import decontamination, embedding_dedup, jaccard_join, language_id, line_dedup, mixing, personal_data, repeated_bytes, shared, token_store, url_filter
from walkbatch.llm.queries import URL_RULES, op10_suffix_dedup, tokenizer_file

SF = "/root/testdata/sf0.001"
HOSTILE = [None, "", " ", "a", "Ab aB", "x" * 5000, "é ß 漢字 \U0001f600", "tab\tnew\nline", "a b c", "a b c"]


def frame(spark, texts, extra=True):
    rows = [(i, t, "clash", "clash") for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id long, text string, component_id string, size string")
    return df if extra else df.select("doc_id", "text")


def random_texts(n, seed, vocabulary=30, length=60):
    rng = random.Random(seed)
    base = [" ".join(f"w{rng.randrange(vocabulary)}" for _ in range(rng.randrange(1, length))) for _ in range(n // 4)]
    out = []
    for _ in range(n):
        words = rng.choice(base).split()
        for _ in range(rng.choice([0, 0, 1, 1, 2, 5])):
            words[rng.randrange(len(words))] = f"v{rng.randrange(1000)}"
        out.append(" ".join(words))
    return out


def brute_links(texts, width, num, den):
    sets = []
    for t in texts:
        w = (t or "").encode().lower().split()
        sets.append(set() if not w else {tuple(w)} if len(w) < width else {tuple(w[i : i + width]) for i in range(len(w) - width + 1)})
    link = [[i != j and bool(a | b) and den * len(a & b) >= num * len(a | b) and bool(a) for j, b in enumerate(sets)] for i, a in enumerate(sets)]
    root = list(range(len(texts)))
    for _ in texts:
        root = [min([root[i], *(root[j] for j in range(len(texts)) if link[i][j])]) for i in range(len(texts))]
    return sets, link, root


@pytest.mark.parametrize(("width", "num"), [(3, 90), (5, 80), (2, 60)])
def test_jaccard_join_is_exact(spark, width, num):
    texts = HOSTILE + random_texts(160, width)
    sets, link, root = brute_links(texts, width, num, 100)
    df = frame(spark, texts).repartition(5)
    got = {r.doc_id: r for r in jaccard_join.jaccard_join(df, width, num, 100).collect()}
    counted = jaccard_join.jaccard_join(df, width, num, 100, sample=100, block=8)
    assert sorted(map(tuple, counted.collect())) == sorted(map(tuple, got.values()))
    assert [got[i].n_shingles for i in range(len(texts))] == [len(s) for s in sets]
    assert [got[i].component_id for i in range(len(texts))] == root
    assert [got[i].n_links for i in range(len(texts))] == [sum(row) for row in link]


def test_part_enum_never_misses():
    rng = np.random.default_rng(3)
    common = np.sort(rng.integers(0, 1 << 63, 3).astype(np.uint64))
    for n, needed in [(n, m) for n in (1, 2, 3, 5, 9, 10, 20, 47, 100, 400) for m in (1, 3)]:
        scheme = jaccard_join.PartEnum(80, 100, needed=needed)
        tops = scheme.bands()
        for _ in range(20):
            a = np.unique(rng.integers(0, 1 << 63, n).astype(np.uint64))
            most = int(2 * n * 20 / 180)
            gone = rng.integers(0, most // 2 + 1)
            b = np.unique(np.concatenate((a[gone:], rng.integers(0, 1 << 63, rng.integers(0, most - gone + 1)).astype(np.uint64))))
            if len(b) and 100 * len(np.intersect1d(a, b)) >= 80 * len(np.union1d(a, b)):
                assert np.intersect1d(scheme.signatures(a, tops, common), scheme.signatures(b, tops, common)).size >= needed


def test_collapsed_signatures_lose_no_candidate():
    """A = {10, 20, 30} in a slice where 13 others hold 10, B = {10, 20, 30} in another: candidates, though buckets lie apart."""

    class Scheme(jaccard_join.PartEnum):
        def bands(self, most=0):
            return []

        def signatures(self, s, tops, common=None):
            return s

    scheme, sets = Scheme(80, 100, needed=3), {1: [10, 20, 30], 2: [10, 20, 30], **{k: [10] for k in range(50, 63)}}
    sets = {k: np.array(v, np.uint64) for k, v in sets.items()}
    of = {f"t{k}": v for k, v in sets.items()}
    signer = jaccard_join._sign(5, scheme)
    with pytest.MonkeyPatch.context() as patch:
        patch.setattr(jaccard_join, "shingle_set", lambda words, *_: of[words[0].decode()])
        signed = [b for ids in ([1, *range(50, 63)], [2]) for b in signer([pa.RecordBatch.from_pydict({"label": ids, "text": [f"t{k}" for k in ids]})])]
    buckets = collections.defaultdict(list)
    for r in pa.Table.from_batches(signed).to_pylist():
        buckets[r["sig"]].append(r)
    total, schema = collections.Counter(), pa.schema([("sig", pa.int64()), ("a", pa.int64()), ("b", pa.int64())])
    for rows in buckets.values():
        for out in jaccard_join._bucket_links(3)([pa.RecordBatch.from_pylist(rows, schema=schema)]):
            for r in out.to_pylist():
                total[r["a"], r["b"]] += r["n"]
    linked = [k for k, n in total.items() if n >= 3]
    a, b = (np.array(x) for x in zip(*linked, strict=True))
    root, node = shared.forest(a, b)
    assert set(node[root == 1].tolist()) >= {2}


def test_equal_sketches_are_for_near_copies():
    rng = np.random.default_rng(4)
    a = np.unique(rng.integers(0, 1 << 63, 300).astype(np.uint64) * np.uint64(2))
    near = np.unique(np.concatenate((a[3:], rng.integers(0, 1 << 63, 3).astype(np.uint64))))
    other = np.unique(rng.integers(0, 1 << 63, 300).astype(np.uint64))
    assert set(jaccard_join.sketches(a)) & set(jaccard_join.sketches(near))
    assert not set(jaccard_join.sketches(a)) & set(jaccard_join.sketches(other))
    assert jaccard_join.sketches(a[:5]) == []


def test_jaccard_join_splits_groups_of_unlike_texts(spark, monkeypatch):
    """Short texts share the signatures of empty cells; what is compared in pairs must not grow with the square of their number."""
    rng = random.Random(5)
    texts = [" ".join(f"w{rng.randrange(100000)}" for _ in range(10)) for _ in range(1400)]
    texts += [f"{t} more{i}" for i, t in enumerate(texts[:40])] + [texts[3]]
    groups, plain = [], jaccard_join.materialise

    def seen(df):
        out = plain(df)
        if out.columns == ["doc", "copies", "k1", "k2", "gid"]:
            groups.append(max(r["count"] for r in out.groupBy("gid").count().collect()))
        return out

    monkeypatch.setattr(jaccard_join, "materialise", seen)
    got = {r.doc_id: r.component_id for r in jaccard_join.jaccard_join(frame(spark, texts).unionAll(frame(spark, texts).where("doc_id = 7")), 5, 80, 100, sample=4000, block=256).collect()}
    assert got == {i: i if i < 1400 else i - 1400 if i < 1440 else 3 for i in range(len(texts))}
    assert groups[0] > jaccard_join.WHOLE and groups[-1] < 10


def test_split_groups_lose_no_link(spark, monkeypatch):
    monkeypatch.setattr(jaccard_join, "WHOLE", 1)
    texts = HOSTILE + random_texts(160, 3)
    for width, num in ((5, 80), (3, 90), (2, 60)):
        _, link, root = brute_links(texts, width, num, 100)
        got = {r.doc_id: r for r in jaccard_join.jaccard_join(frame(spark, texts), width, num, 100, sample=100, block=8).collect()}
        assert [(got[i].component_id, got[i].n_links) for i in range(len(texts))] == [(root[i], sum(link[i])) for i in range(len(texts))]


def test_jaccard_join_shuffles_texts_once(spark, monkeypatch):
    """Texts are dealt by document once; later joins with what is known of a document read that."""

    def dealt(plan):
        plan = plan.initialPlan() if plan.nodeName() == "AdaptiveSparkPlan" else plan
        below = [plan.children().apply(i) for i in range(plan.children().size())]
        return (plan.nodeName() == "Exchange" and ".text," in plan.output().mkString(".", ",.", ",").replace("#", ",")) + sum(map(dealt, below))

    plans, plain = [], jaccard_join.materialise
    monkeypatch.setattr(jaccard_join, "materialise", lambda df: plans.append(dealt(df._jdf.queryExecution().executedPlan())) or plain(df))
    monkeypatch.setattr(jaccard_join, "WHOLE", 4)
    before = set(spark.catalog.listTables())
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
    try:
        got = jaccard_join.jaccard_join(frame(spark, random_texts(100, 3)), 3, 90, 100).collect()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert len(got) == 100 and len(plans) > 5 and sum(plans) == 0
    assert set(spark.catalog.listTables()) == before


def test_jaccard_join_of_nothing_and_repeats(spark):
    assert jaccard_join.jaccard_join(frame(spark, [])).count() == 0
    twice = frame(spark, ["a b c d e f"]).unionAll(frame(spark, ["a b c d e f"]))
    assert [(r.doc_id, r.n_links) for r in jaccard_join.jaccard_join(twice).collect()] == [(0, 1), (0, 1)]
    nulls = spark.createDataFrame([(None, "a b c"), (None, None), (3, "a b c")], "doc_id long, text string")
    assert {(r.doc_id, r.component_id) for r in jaccard_join.jaccard_join(nulls).collect()} == {(None, 3), (None, None), (3, 3)}


def test_components_of_a_path_and_stars(spark):
    edges = [(i, i + 1) for i in range(60)] + [(100, x) for x in range(101, 140)] + [(7, 7)]
    got = {r.node: r.label for r in shared.connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**dict.fromkeys(range(61), 0), **dict.fromkeys(range(100, 140), 100)}


def brute_repeats(texts, n):
    data = [(t or "").encode() for t in texts]
    seen = collections.Counter(b[i : i + n] for b in data for i in range(len(b) - n + 1))
    out = []
    for b in data:
        mark = bytearray(len(b))
        for i in range(len(b) - n + 1):
            if seen[b[i : i + n]] > 1:
                mark[i : i + n] = b"\1" * n
        out.append((sum(mark), len(re.findall(b"\1+", bytes(mark))), bytes(x for x, m in zip(b, mark) if not m)))
    return out


@pytest.mark.parametrize(("shape", "bound"), [(repeated_bytes.Shape(12, 4, 2), 2048), (repeated_bytes.Shape(12, 4, 3), 3), (repeated_bytes.Shape(9, 3, 4), 2)])
def test_repeated_bytes_are_exact(spark, shape, bound):
    rng = random.Random(5)
    base = ["".join(rng.choice("abcdefé") for _ in range(60)) for _ in range(4)]
    texts = [None, "", "ab", "a" * 60, "ab" * 30]
    for _ in range(100):
        s, a = rng.choice(base), rng.randrange(40)
        texts.append("".join(rng.choice("abcdefghijkl") for _ in range(rng.randrange(40))) + s[a : a + rng.randrange(5, 30)] + "".join(rng.choice("xyzwabc") for _ in range(rng.randrange(30))))
    texts += texts[10:14]
    got = {r.doc_id: (r.n_removed, r.n_spans, bytes(r.kept)) for r in repeated_bytes.remove_repeated_bytes(frame(spark, texts).repartition(3), shape, bound).collect()}
    assert [got[i] for i in range(len(texts))] == brute_repeats(texts, shape.length)


def test_column_order_finds_common_prefixes():
    rows = np.array([[1, 2, 3, 4, 256], [9, 2, 3, 4, 5], [1, 2, 3, 7, 7], [1, 2, 3, 4, 5]], np.int32)
    found = repeated_bytes.column_order(rows, np.array([0, 0, 0, 1]), np.zeros(4, int), np.full(4, 1), 3)
    assert found.tolist() == [[True, True], [False, True], [True, False], [False, False]]


def test_repeated_bytes_at_production_length(spark):
    """Copies, near copies, and one passage in a third of all texts; groups are divided down to single starts."""
    rng = random.Random(12)
    make = lambda n: "".join(rng.choice("abcdefgh é") for _ in range(n))
    common, base = make(450), [make(1500) for _ in range(6)]
    texts = []
    for i in range(60):
        t = list(rng.choice(base)) if i % 2 else list(make(rng.randrange(900)))
        for _ in range(rng.choice([0, 0, 1, 3])):
            t[rng.randrange(len(t) or 1) : 0] = "#"
        at = rng.randrange(len(t) + 1)
        texts.append("".join(t[:at]) + (common if i % 3 == 0 else "") + "".join(t[at:]))
    for bound in (2048, 2):
        rows = repeated_bytes.remove_repeated_bytes(frame(spark, texts).repartition(3), bound=bound).collect()
        got = {r.doc_id: (r.n_removed, r.n_spans, bytes(r.kept)) for r in rows}
        assert [got[i] for i in range(len(texts))] == brute_repeats(texts, 400)


def test_query_tells_planted_passages_by_what_it_removed(spark, tmp_path):
    """Two passages of 57 words in two documents each: of 399 bytes it stays, of 400 it goes; other documents are left alone."""
    rng = random.Random(3)
    make = lambda n: " ".join("".join(rng.choice("abcdefghij") for _ in range(6)) for _ in range(n))
    short, long = make(57) + "k", make(57) + "kl"
    texts = [make(200), *(make(30) + edge + p + edge + make(30) for p in (short, long) for edge in "<>"), make(20)]
    frame(spark, texts, extra=False).write.parquet(f"{tmp_path}/documents.parquet")
    got = {r.doc_id: r for r in op10_suffix_dedup(spark, str(tmp_path)).collect()}
    assert [got[i].n_bytes for i in range(6)] == [len(t) for t in texts]
    assert [got[i].n_removed for i in range(6)] == [0, 0, 0, 400, 400, 0] and [got[i].n_spans for i in range(6)] == [0, 0, 0, 1, 1, 0]
    assert [got[i].text for i in range(6)] == [t.replace(long, "") for t in texts]
    assert [got[i].kept_sha256 for i in range(6)] == [hashlib.sha256(kept).hexdigest() for _, _, kept in brute_repeats(texts, 400)]


def test_repeated_bytes_of_nothing(spark):
    assert repeated_bytes.remove_repeated_bytes(frame(spark, [])).count() == 0
    rows = repeated_bytes.remove_repeated_bytes(frame(spark, [None, "", "short"])).collect()
    assert [(r.n_bytes, r.n_removed) for r in rows] == [(0, 0), (0, 0), (5, 0)]


PATTERNS = {
    "email": re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
    "ip": re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    "card": re.compile(r"[0-9]([\x20-]?[0-9])+"),
    "phone": re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
}


def base_spans(text):
    out = []
    for k, (name, pattern) in enumerate(PATTERNS.items()):
        for m in pattern.finditer(text):
            digits = re.sub("[^0-9]", "", m.group())
            if name == "ip" and not all(int(p) <= 255 for p in m.group().split(".")):
                continue
            if name == "card" and not (14 <= len(digits) <= 19 and personal_data.luhn(digits)):
                continue
            if name == "phone" and not 10 <= len(digits) <= 15:
                continue
            out.append((m.start(), k, m.end()))
    return sorted(out)


def test_base_spans_match_the_patterns():
    rng, scanner = random.Random(1), personal_data.Scanner()
    parts = ["@", "a", "b.", ".", "1", "22", "333", " ", "-", "+", "(", ")", "é", "1.2", "a@b.c", "4111 1111 1111 1111", "+1 (743) 555-3824"]
    for _ in range(5000):
        text = "".join(rng.choice(parts) for _ in range(rng.randrange(25)))
        assert [s for s in scanner.spans(text) if s[1] < 4] == base_spans(text), text


def test_added_spans_and_digest(spark):
    text = "IBAN GB82 WEST 1234 5698 7654 32 and account no: 12345678, at 12 Old Mill Road. http://bob:pw@host.example/x"
    kinds = {personal_data.KINDS[k]: text[a:b] for a, k, b in personal_data.Scanner().spans(text) if k > 3}
    assert kinds == {"iban": "GB82 WEST 1234 5698 7654 32", "account": "12345678", "address": "12 Old Mill Road", "login": "bob:pw@host.example"}
    rows = personal_data.personal_data_digest(personal_data.find_personal_data(frame(spark, [None, "", "é a@b.co 1.2.3.4"]))).collect()
    assert [(r.n_email, r.n_ip, r.spans) for r in rows] == [(0, 0, ""), (0, 0, ""), (1, 1, "email:2:8,ip:9:16")]
    assert rows[0].base_sha256 == hashlib.sha256(b"").hexdigest() and rows[2].base_sha256 == hashlib.sha256(b"email:2:8,ip:9:16").hexdigest()


def test_language_model_on_held_out_rows(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = language_id.train_language_model(docs)
    rows = language_id.predict_languages(docs, model).join(docs.select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert len(rows) > 150 and sum(r.lang_pred == r.lang for r in rows) / len(rows) > 0.97
    assert all(0 <= r.score <= 1 and r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in rows)
    odd = language_id.predict_languages(frame(spark, [None, "", "12 ²½ --", "the and of"]), model).collect()
    assert [r.lang_pred for r in odd][:3] == ["und"] * 3 and odd[3].lang_pred != "und"
    assert {r.lang_pred for r in language_id.predict_languages(frame(spark, ["abc"]), None).collect()} == {"und"}
    assert language_id.train_language_model(docs.where("false")) is None
    kept = language_id.keep_identified(docs.unionByName(docs.limit(1).withColumn("text", F.lit("123"))), model)
    assert kept.schema == docs.schema and kept.count() == docs.count()


def test_token_store_round_trip(spark):
    texts = HOSTILE + ["<|endoftext|> don't  we'll\n\n x", "  lead", "trail  "] + random_texts(50, 2)
    got = {r.doc_id: r for r in token_store.token_output(frame(spark, texts).repartition(4), tokenizer_file()).collect()}
    tokenizer, start = tokenizers.Tokenizer.from_file(tokenizer_file()), 0
    for i, t in enumerate(texts):
        ids = np.array([*tokenizer.encode(t or "", add_special_tokens=False).ids, 2], "<u4")
        assert (got[i].start, got[i].n_tokens, got[i].ids_crc32) == (start, len(ids), zlib.crc32(ids.tobytes()))
        start += len(ids)
    assert token_store.token_output(frame(spark, []), tokenizer_file()).count() == 0
    odd = spark.createDataFrame([(None, "a b"), (3, None), (None, ""), (-5, "x")], "doc_id long, text string")
    assert [(r.doc_id, r.start, r.n_tokens) for r in token_store.token_output(odd, tokenizer_file()).orderBy("start").collect()] == [(None, 0, 1), (None, 1, 3), (-5, 4, 2), (3, 6, 1)]


def test_shards_are_read_by_select():
    ids = np.arange(40, dtype="<u2")
    shard = token_store.Shard(token_store.write_shard([None, -3, 5, 5, 90], [4, 0, 6, 20, 10], ids.tobytes(), 2))
    assert [shard.doc_id(i) for i in range(5)] == [None, -3, 5, 5, 90]
    assert shard.find(5).tolist() == list(range(4, 10)) and shard.find(90).tolist() == list(range(30, 40))
    assert shard.find(6) is None and shard.find(-9) is None and shard.find(91) is None and shard.document(0).tolist() == [0, 1, 2, 3]


def test_other_tokenizers_encode_whole_texts(tmp_path):
    """Without the byte-level pattern nothing is known about where a text may be cut."""
    t = tokenizers.Tokenizer(tokenizers.models.WordLevel({"a": 0, "b": 1, "a b": 2, "?": 3}, unk_token="?"))
    t.save(str(tmp_path / "words.json"))
    encoder = token_store.Encoder(str(tmp_path / "words.json"), 2)
    assert not encoder.pieces
    assert [np.frombuffer(x, "<u2").tolist() for x in encoder.encode_batch(["a b", "a", None, ""])] == [[2], [0], [], []]


def test_encoder_equals_the_library():
    rng, encoder = random.Random(4), token_store.Encoder(tokenizer_file(), 2, bound=50)
    parts = [*"ab é1²'\n\t .,!-s\u3000\x1c½\u0301", *"ab .,   ", "<|endoftext|>"]
    texts = ["".join(rng.choice(parts) for _ in range(rng.randrange(30))) for _ in range(3000)]
    want = [np.array(e.ids, "<u2").tobytes() for e in tokenizers.Tokenizer.from_file(tokenizer_file()).encode_batch(texts, add_special_tokens=False)]
    assert [x for i in range(0, 3000, 100) for x in encoder.encode_batch(texts[i : i + 100])] == want


def test_encoder_asks_for_a_word_once():
    """Words in use stay known when others are forgotten, in whatever pieces they come; long pieces are not remembered."""
    encoder, asked, ids = token_store.Encoder(tokenizer_file(), 2, bound=60), [], token_store.Encoder._ids
    encoder._ids = lambda texts: asked.extend(w for t in texts for w in t.split()) or ids(encoder, texts)
    library, rng = tokenizers.Tokenizer.from_file(tokenizer_file()), random.Random(5)
    for _ in range(20):
        new = ["".join(rng.choices("abcdefgh", k=12)) for _ in range(30)]
        text = "The useful, word; useful. and (useful) one\0" * (_ == 7) + f"The useful, word; {' '.join(new)}! {'x' * 500} useful.\nand useful, \u0434\u0430, end."
        assert encoder.encode_batch([text]) == [np.array(library.encode(text, add_special_tokens=False).ids, "<u2").tobytes()]
    assert asked.count("word") == asked.count("useful") == 1
    assert not any(len(p) > 64 for p in [*encoder.spaced, *encoder.older, *encoder.plain])


def test_elias_fano_select():
    rng = np.random.default_rng(1)
    for values in ([], [0], [5], [0, 0, 0], np.cumsum(rng.integers(0, 900, 5000)), np.sort(rng.integers(0, 1 << 40, 300))):
        e = token_store.EliasFano.encode(np.array(values, np.int64))
        back, _ = token_store.EliasFano.from_bytes(memoryview(e.to_bytes()), 0)
        assert [back.select(i) for i in range(len(values))] == list(values)
        assert [back.rank(v) for v in (*values, 1 << 41)] == np.searchsorted(values, [*values, 1 << 41]).tolist()
        if len(values) > 1000:
            assert len(e.to_bytes()) < 2 * len(values)


def test_embedding_links(spark):
    rng = np.random.default_rng(2)
    base = rng.normal(size=(40, 64))
    rows = [b + rng.normal(size=64) * s for b in base for s in (0, 0.1, 0.3, 0.45)] + [base[0], 3 * base[1]]
    data = [(i, v.tolist()) for i, v in enumerate(rows)] + [(900, None), (901, []), (902, [0.0] * 64), (903, [float("nan")] * 64), (904, [None, 1.0]), (905, [1.0, 2.0])]
    df = spark.createDataFrame(data, "vec_id long, embedding array<double>")
    got = {r.vec_id: r for r in embedding_dedup.embedding_links(df.repartition(4)).collect()}
    x = np.array(rows)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    link = x @ x.T >= 0.9
    np.fill_diagonal(link, False)
    assert sum(got[i].n_links for i in range(len(rows))) >= 0.95 * link.sum()
    assert all(got[i].n_links <= link[i].sum() for i in range(len(rows)))
    assert all(got[i].kept and got[i].n_links == 0 for i in range(900, 906))
    assert got[len(rows) - 2].n_links >= 1 and not got[len(rows) - 2].kept
    assert embedding_dedup.embedding_links(df.where("false")).count() == 0


@pytest.mark.parametrize(("dim", "rows"), [(64, 10**4), (64, 10**6), (64, 10**9), (768, 10**6), (768, 10**9)])
def test_recall_of_buckets_at_the_threshold(dim, rows):
    tables, hashes = embedding_dedup.lsh_shape(rows, dim)
    rng = np.random.default_rng(dim)
    a, b = rng.normal(size=(2, 300, dim))
    a /= np.linalg.norm(a, axis=1, keepdims=True)
    b -= (a * b).sum(axis=1, keepdims=True) * a
    b = 0.9 * a + np.sqrt(1 - 0.81) * b / np.linalg.norm(b, axis=1, keepdims=True)
    x, y = (embedding_dedup.bucket_codes(v, tables, hashes) for v in (a, b))
    assert (x[:, :, :, None] == y[:, :, None, :]).any(axis=(1, 2, 3)).mean() >= 0.97


def test_mixed_documents_keep_rows_apart(spark):
    """Repeated ids, null ids and columns named like the helpers: each row is written as often as it is taken."""
    rows = [(1, "a b c", "s", 7, 1), (1, "d e f", "s", 7, 2), (None, "g h", "s", 7, 3), (None, "i j", None, 7, 4), (5, None, "s", 7, 5), (6, "k " * 8, "t", 7, 6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, size int, taken int").withColumns({"key": F.lit("x"), "number": F.lit(1), "copy": F.lit(2), "row": F.lit(3)})
    want = collections.Counter()
    for r in mixing.mix_sources(docs).collect():
        want[r.doc_id] += r.taken
    mixed = mixing.mixed_documents(docs.repartition(3))
    got = collections.Counter()
    for r in mixed.collect():
        got[r.doc_id] += len(r.text.split())
    assert mixed.schema.names == docs.schema.names and got == +want and {r.taken for r in mixed.collect()} >= {3, 4, 6}
    assert sorted(map(tuple, mixed.collect()), key=str) == sorted(map(tuple, mixing.mixed_documents(docs.repartition(1)).collect()), key=str)


def test_mixing_targets_and_budgets(spark):
    docs = spark.createDataFrame([(i, " ".join(["w"] * (i % 7)), s) for i, s in enumerate(["b"] * 40 + ["a"] * 4 + [None] * 30 + ["c"] * 9)] + [(99, None, "a")], "doc_id long, text string, source string")
    rows = mixing.mix_sources(docs).collect()
    size = collections.Counter()
    for r in rows:
        size[r.source] += r.size
    names = sorted(x for x in size if x) + [None]
    weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
    target, full, total = {}, set(), sum(size.values())
    while True:
        left = total - sum(3 * size[s] for s in full)
        target = {s: 3 * size[s] if s in full else left * weight[s] / sum(weight[x] for x in names if x not in full) for s in names}
        over = {s for s in names if target[s] > 3 * size[s]}
        if not over:
            break
        full |= over
    taken = collections.Counter()
    for r in rows:
        assert abs(r.target - target[r.source]) < 1e-9 and 0 <= r.taken <= 3 * r.size
        taken[r.source] += r.taken
    assert all(abs(taken[s] - target[s]) <= 0.5 for s in names)
    assert sorted(map(tuple, mixing.mix_sources(docs.repartition(7)).collect()), key=str) == sorted(map(tuple, rows), key=str)
    assert mixing.mix_sources(docs.where("false")).count() == 0
    mixed = mixing.mixed_documents(docs).select(mixing.word_count(F.col("text")).alias("n")).agg(F.sum("n")).first()[0]
    assert mixed == sum(taken.values())


def test_decontamination_finds_edited_items(spark):
    rng = random.Random(6)
    word = lambda: f"t{rng.randrange(5000)}"
    items = [[word() for _ in range(n)] for n in (14, 30, 59, 3)]
    texts, planted = [None, "", "t1"], set()
    for i in range(60):
        words, k = [word() for _ in range(rng.randrange(200))], i % 4
        passage = list(items[k])
        if i % 3 == 1 and len(passage) > 40:
            passage[20] = "changed"
        if i % 2:
            at = rng.randrange(len(words) + 1)
            words[at:at] = [w.upper() for w in passage] if i % 5 == 0 else passage
            if k != 3 or len(words) == 3:
                planted.add((len(texts), k))
        texts.append(" ".join(words))
    bench = spark.createDataFrame([(k, " ".join(w)) for k, w in enumerate(items)] + [(9, None), (10, "")], "item_id long, text string")
    got = {(r.doc_id, r.item_id): r for r in decontamination.find_contamination(frame(spark, texts), bench).collect()}
    assert {p for p in got if p[1] != 3} == {p for p in planted if p[1] != 3}
    assert all(0.8 <= r.similarity <= 1 for r in got.values())
    assert decontamination.find_contamination(frame(spark, []), bench).count() == 0
    assert decontamination.find_contamination(frame(spark, texts), bench.where("false")).count() == 0
    assert decontamination.decontaminate(frame(spark, texts), bench).count() == len(texts) - len({d for d, _ in got})


def test_decontamination_of_long_items_null_ids_and_other_columns(spark):
    rng = random.Random(16)
    word = lambda: f"t{rng.randrange(9000)}"
    long, short = [word() for _ in range(700)], [word() for _ in range(20)]
    around = [[word() for _ in range(900)] for _ in range(6)]
    near = [w if i % 60 else word() for i, w in enumerate(long)]
    texts = [around[0] + long + around[1], around[2] + near, around[3] + long[:300], short, around[4] + short, around[5], long[:50] * 30]
    rows = [(None if i in (0, 5) else 8 if i in (4, 6) else i, " ".join(t), "x", 1) for i, t in enumerate(texts)] + [(None, None, "x", 1)]
    docs = spark.createDataFrame(rows, "id long, body string, doc_id string, mark int")
    bench = spark.createDataFrame([(1, " ".join(long)), (2, " ".join(short))], "item_id long, text string")
    kept = decontamination.decontaminate(docs.repartition(2), bench, id_col="id", text_col="body")
    assert kept.schema == docs.schema
    assert sorted(((r.id, r.body) for r in kept.collect()), key=str) == sorted([(rows[i][0], rows[i][1]) for i in (2, 5, 6, 7)], key=str)


def test_line_chunks_are_removed_after_the_first(spark):
    rng = random.Random(8)
    line = lambda: " ".join(rng.choice("abcdefgh") * 3 for _ in range(6))
    block = [line() for _ in range(40)]
    texts = [None, "", "one", "\n\n"] + ["\n".join([line() for _ in range(5)] + block + [line() for _ in range(4)]) for _ in range(6)]
    got = {r.doc_id: r for r in line_dedup.dedup_lines(frame(spark, texts)).collect()}
    seen, want = {}, {}
    for i, t in enumerate(texts):
        for first, n, data in line_dedup.chunks(t):
            seen.setdefault(line_dedup.canonical(data), []).append((i, first, n))
    for places in seen.values():
        for i, first, n in sorted(places)[1:]:
            want.setdefault(i, set()).update(range(first, first + n))
    for i, t in enumerate(texts):
        lines = line_dedup.split_lines(t)
        rest = b"".join(x for k, x in enumerate(lines) if k not in want.get(i, ()))
        assert (got[i].text or "").encode() == rest and got[i].n_removed == len(want.get(i, ())) and got[i].n_lines == len(lines)
    assert got[4].n_removed == 0 and all(got[i].n_removed >= 20 for i in range(5, 10))
    assert line_dedup.dedup_lines(frame(spark, [])).count() == 0


def test_short_passages_in_other_contexts_are_removed(spark):
    rng = random.Random(80)
    line = lambda n=7: " ".join(rng.choice("abcdefgh") * 3 + str(rng.randrange(1000)) for _ in range(n))
    passages = [[line(-(-54 // n)) for _ in range(n)] for n in (1, 2, 3, 4, 5, 6) * 2]
    common = line()
    texts = []
    for i in range(36):
        gap = ["", *passages[i % 12]] if i % 2 else passages[i % 12]
        texts.append("\n".join([line(), common, line(), *gap, *([] if i % 5 == 0 else [line(), common])]))
    got = {r.doc_id: r for r in line_dedup.dedup_lines(frame(spark, texts)).collect()}
    for i in range(36):
        gone = passages[i % 12] if i >= 12 else []
        kept = [x for x in texts[i].split("\n") if x not in gone]
        assert got[i].text.removesuffix("\n").split("\n") == kept and got[i].n_removed == len(gone) and got[i].n_chunks == bool(gone)


def test_line_dedup_keeps_every_line_once_and_short_lines_alone(spark):
    rng = random.Random(88)
    texts = ["\n".join(rng.choice(["x", "y", "z", "", " ", "u v", "w" + str(rng.randrange(40))]) for _ in range(rng.randrange(30))) for _ in range(60)]
    alone = len(texts)
    texts += ["first\n\nsame heading\n\nsecond", "third\n\nsame heading\n\nfourth", "t\nt\nt"]
    got = {r.doc_id: r.text for r in line_dedup.dedup_lines(frame(spark, texts)).collect()}
    words = lambda t: {x for x in t.split("\n") if x.strip()}
    assert set().union(*map(words, got.values())) == set().union(*map(words, texts))
    assert [got[alone + k] for k in range(3)] == texts[alone:]
    left = collections.Counter(p for t in texts for p in {d for _, _, d in line_dedup.chunks(t)})
    assert any(n > 1 for n in left.values()) and sum(map(len, got.values())) < sum(map(len, texts))


def plain_rule(host, path):
    best = None
    for r in URL_RULES:
        if (host == r.host or host.endswith("." + r.host)) and path.startswith(r.path) and (best is None or len(str(r)) > len(str(best))):
            best = r
    return best


def test_url_rules_and_trees(spark):
    urls = [None, "", "no scheme", "http://", "HTTP://A.Example.COM/en/7?x=1", "https://example.com/en/8#a", "ftp://x.net/de/", "ftp://example.net/de/81", "s://org/es/?q", "s://org?/es/", "a://b://c/d", "http://forg/es/", "http://u@h:80/p"]
    pages = spark.createDataFrame(list(enumerate(urls)), "page_id long, url string")
    big = spark.read.parquet("/root/testdata/sf0.1/pages.parquet").select("page_id", "url")
    labelled = url_filter.label_by_words(big, ("adult", "ads", "bets", "casino", "pills", "spam"))
    model = url_filter.train_url_model(labelled, 1000)
    rows = url_filter.filter_urls(pages, URL_RULES, model).orderBy("page_id").collect()
    for r, url in zip(rows, urls, strict=True):
        rest = (url or "").partition("://")[2]
        host = re.match("[^/?#]*", rest).group()
        path = re.match("[^?#]*", rest[len(host) :]).group()
        rule = plain_rule(host.lower(), path)
        assert (r.host, r.path, r.rule) == (host.lower(), path, str(rule) if rule else None)
        assert r.verdict == (rule.verdict if rule else "block" if r.score > 0 else "allow")
    fold = F.pmod(F.xxhash64(F.regexp_extract("url", "://([^/?#]*)", 1)), F.lit(4)) == 0  # whole hosts are held out
    judge = url_filter.train_url_model(labelled.where(~fold), 4000)
    held = url_filter.filter_urls(big.where(fold), [], judge).join(labelled.where(fold).distinct().join(big, "url").select("page_id", "block"), "page_id")
    right = ((F.col("verdict") == "block") == F.col("block")).cast("double")
    hits, base = held.agg(F.avg(right), F.avg((~F.col("block")).cast("double"))).first()
    assert hits >= base - 0.02
    assert sum(any(judge.names[t.feature] != "suffix_rate" for t in (x, x.left, x.right) if t is not None and t.left is not None) for x in judge.trees) > 0
    assert url_filter.filter_urls(pages.where("false"), URL_RULES, url_filter.train_url_model(labelled.where("false"))).count() == 0
