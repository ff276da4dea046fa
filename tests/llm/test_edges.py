"""Hard cases through every operator and the pipeline: nulls, long texts, ties, no rows, names that clash."""

import pytest
from pyspark.sql import functions as F

from viewgap.llm import exact_dedup, html_text, media, mixing, ngram_join, packing, pii, quality_cnn, queries, substring_dedup, toxicity

#: Names that the operators use inside, some with a dot, a space or other capitals.
CLASH = ["g_id", "m_id", "m_copies", "M_Source", "m_words", "x_id", "x_text", "x_sha", "x_state", "x_order", "q_score", "p_found", "a.b", "with space", "back`tick", "digest", "rep", "token", "size", "copies", "bucket", "_again"]
TEXTS = [(1, "one two three four five six", "s"), (2, None, None), (3, "", "s"), (4, " \t\n", "t"), (None, "one two three four five six", "s"), (1, "one two three four five six", "s"), (5, "One two  three four five six", None), (6, "alone", "u")]


def clashing(spark, rows):
    base = spark.createDataFrame(rows, "doc_id long, text string, source string")
    return base.select("*", *[F.lit(f"v{k}").alias(c) for k, c in enumerate(CLASH)])


def labels(spark):
    return spark.createDataFrame([(i, i % 2, i % 2) for i in range(1, 40)], "doc_id long, quality int, toxic int")


STAGES = {
    "quality": lambda spark, d: quality_cnn.keep_good(d, labels(spark)),
    "exact": lambda spark, d: exact_dedup.keep_first(d),
    "near": lambda spark, d: ngram_join.keep_one(d),
    "mix": lambda spark, d: mixing.mixed(d),
}


@pytest.mark.parametrize("name", STAGES)
def test_stages_keep_columns_and_values_whatever_their_names(spark, name):
    docs = clashing(spark, TEXTS)
    got = STAGES[name](spark, docs)
    assert got.columns == docs.columns
    rows = got.collect()
    known = {(r["doc_id"], r["text"], r["source"]) for r in docs.collect()}
    for r in rows:
        assert (r["doc_id"], r["text"], r["source"]) in known
        assert [r[3 + k] for k in range(len(CLASH))] == [f"v{k}" for k in range(len(CLASH))]
    if name == "exact":
        assert sorted(str(r["doc_id"]) for r in rows) == ["1", "4", "5", "6"]
    if name == "near":
        assert sorted(str(r["doc_id"]) for r in rows) == ["1", "1", "2", "3", "4", "6", "None"]
    assert STAGES[name](spark, docs.limit(0)).count() == 0


def test_repeated_winners_leave_one_row_and_reruns_agree(spark):
    rows = spark.createDataFrame([(1, "same", c) for c in "dbca"] + [(2, "sa me", "z"), (2, "sa me", "y"), (3, "s", "x")], "doc_id long, text string, source string")
    one = exact_dedup.keep_first(rows.repartition(3)).collect()
    two = exact_dedup.keep_first(rows.repartition(5)).collect()
    assert sorted(one) == sorted(two) and sorted(r.doc_id for r in one) == [2, 3]


def test_earlier_history_keeps_a_row_for_each_copy(spark):
    old = exact_dedup.history(exact_dedup.digests(spark.createDataFrame([(1, "known")], "doc_id long, text string")))
    rows = spark.createDataFrame([(7, "new"), (7, "new"), (None, "fresh"), (None, "fresh"), (8, "kno wn")], "doc_id long, text string")
    got = sorted((str(r.doc_id), r.keep_id, r.group_size, r.kept) for r in exact_dedup.dedup(rows, old).collect())
    assert got == [("7", 7, 2, True), ("7", 7, 2, True), ("8", 1, 1, False), ("None", None, 2, True), ("None", None, 2, True)]


LONG = 5_000_000


def long_text():
    words = " ".join(f"w{k % 977}x{k % 31}" for k in range(600_000))
    return words[:LONG]


def test_very_long_texts(spark):
    text = long_text()
    docs = spark.createDataFrame([(1, text, "a"), (2, text + " end", "a"), (3, "x" * LONG, "b"), (4, "short text here", None), (5, "toxic " + text, "b")], "doc_id long, text string, source string")
    near = {r.doc_id: r.component_id for r in ngram_join.group(docs.select("doc_id", "text")).collect()}
    assert near == {1: 1, 2: 1, 3: 3, 4: 4, 5: 1}
    assert {r.doc_id: r.kept for r in exact_dedup.dedup(docs.select("doc_id", "text")).collect()} == dict.fromkeys(range(1, 6), True)
    cut = {r.doc_id: (r.n_words, r.n_removed) for r in substring_dedup.dedup_words(docs).collect()}
    n = len(text.split())
    assert cut[1] == (n, 0) and cut[2][1] >= n - 1 and cut[3] == (1, 0) and cut[5][1] >= n
    mix = mixing.mix(docs)
    assert mix.count() == 5 and mix.where("size > 100000").count() == 3
    for module in (quality_cnn, toxicity):
        rows = module.classify(docs.select("doc_id", "text"), labels(spark)).collect()
        assert len(rows) == 5 and all(0 <= r.score <= 1 for r in rows)
    packed = packing.pack_documents(docs.where("doc_id in (1, 3)").select("doc_id", "text"), queries.vocabulary())
    ends = packed.groupBy("doc_id").agg(F.sum("length").alias("n"), F.max("length").alias("most")).collect()
    assert {r.doc_id for r in ends} == {1, 3} and max(r.most for r in ends) <= 2048


def test_large_and_odd_pictures(spark):
    import numpy as np

    flat, wide = np.full((700, 900), 7.0), np.add.outer(np.arange(5.0), np.arange(3000.0)) % 251
    noisy = np.random.default_rng(0).integers(0, 255, (600, 800)).astype(float)
    rows = [(1, bytearray(media.to_pgm(flat))), (2, bytearray(media.to_pgm(wide))), (3, bytearray(media.to_pgm(noisy))), (4, bytearray(media.to_pgm(noisy[100:400, 200:600]))), (5, bytearray(b"P5 1 1 255 x"))]
    own = {r.image_id: (r.class_id, r.class_size) for r in media.group(spark.createDataFrame(rows, "image_id long, image binary")).collect()}
    assert own == {1: (1, 1), 2: (2, 1), 3: (3, 2), 4: (3, 2), 5: (5, 1)}


def test_pages_with_names_that_clash(spark):
    pages = spark.createDataFrame([(1, "<p>a", 3)], "page_id long, `a.html` string, text int")
    got = html_text.extract(pages, "a.html")
    assert got.columns == ["page_id", "a.html", "text", "title", "n_lines"] and got.first()["text"] == "a"


def test_the_pipeline_on_hard_rows_and_on_none(spark, tmp_path):
    corpus = pytest.importorskip("corpus_pipeline")
    kinds = "doc_id long, text string, lang string, source string, n_chars long"
    rows = [(i, t, "en", s, len(t or "")) for i, t, s in TEXTS]
    marks = [(i, 1, 0) for i in range(1, 7)]
    for name, docs in (("hard", rows), ("none", [])):
        home = tmp_path / name
        spark.createDataFrame(docs, kinds).write.parquet(str(home / "documents.parquet"))
        spark.createDataFrame(marks, "doc_id long, quality int, toxic int").write.parquet(str(home / "labels.parquet"))
        out = corpus.run(spark, str(home)).collect()
        assert (len(out) > 0) == bool(docs) and all(r.length >= 1 for r in out)


def test_sources_may_be_many_and_null(spark):
    rows = spark.createDataFrame([(i, "a b c d e f"[: 1 + 2 * (i % 6)], f"host{i % 400:03d}" if i % 7 else None) for i in range(3000)], "doc_id long, text string, source string")
    got = mixing.mix(rows).groupBy("source").agg(F.max("target").alias("target"), F.max("source_size").alias("size"), F.sum(F.col("size") * F.col("copies")).alias("taken")).collect()
    names = sorted([r.source for r in got if r.source is not None]) + [None]
    weight = {s: (5, 2, 1)[k % 3] for k, s in enumerate(names)}
    size = {r.source: r.size for r in got}
    # water filling, one source at a time
    share, open_ = 1.5 * sum(size.values()), sorted(names, key=lambda s: 2 * size[s] / weight[s])
    want = {}
    while open_:
        level = (share - sum(want.values())) / sum(weight[s] for s in open_)
        s = open_[0]
        if 2 * size[s] > level * weight[s]:
            want |= {x: level * weight[x] for x in open_}
            break
        want[s] = 2 * size[s]
        open_ = open_[1:]
    assert {r.source: r.target for r in got} == pytest.approx(want)
    assert all(abs(r.taken - r.target) <= 12 for r in got)
