import re
from collections import Counter, defaultdict

import pytest

corpus_pipeline = pytest.importorskip("corpus_pipeline")

from viewgap.llm import ngram_join, queries  # noqa: E402

SF = "/root/testdata/sf0.001"


def test_stages_are_the_ones_asked_for():
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality classifier", "exact dedup", "n-gram Jaccard join", "mixing to target weights", "best-fit packing"]


def test_each_stage_against_plain_python(spark, tmp_path):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    made = [docs]
    for k, (_, stage) in enumerate(corpus_pipeline.STAGES):
        stage(spark, made[-1], SF).write.parquet(str(tmp_path / str(k)))
        made.append(spark.read.parquet(str(tmp_path / str(k))))
    assert all(m.columns == docs.columns for m in made[:5])
    raw, good, exact, near, mixed, packed = ([r.asDict() for r in m.collect()] for m in made)
    ids = lambda rows: {r["doc_id"] for r in rows}
    assert ids(good) <= ids(raw) and 0.75 * len(raw) < len(good) <= len(raw)
    best = defaultdict(list)
    for r in good:
        best[re.sub(r"[\x20\x09-\x0D]", "", r["text"])].append((-len(r["text"]), r["doc_id"]))
    assert ids(exact) == {min(v)[1] for v in best.values()} and len(exact) == len(best)
    found = {r.doc_id: r.component_id for r in ngram_join.group(made[2]).collect()}
    assert ids(near) == {i for i, c in found.items() if i == c}
    size = lambda r: len(re.findall(r"[^\x20\x09-\x0D]+", r["text"]))
    copies = Counter(r["doc_id"] for r in mixed)
    assert set(copies) <= ids(near) and max(copies.values()) <= 2
    total, taken = sum(map(size, near)), sum(map(size, mixed))
    largest = defaultdict(int)
    for r in near:
        largest[r["source"]] = max(largest[r["source"]], size(r))
    # each source is within a document of its target
    assert abs(taken - 1.5 * total) <= sum(largest.values())
    assert Counter(r["doc_id"] for r in packed if r["piece"] == 0) == copies
    ends = defaultdict(int)
    for r in packed:
        ends[r["sequence_id"]] += r["length"]
    assert max(ends.values()) <= 2048 and len(ends) <= -(-sum(ends.values()) // 2048) + 1


def test_run_gives_the_last_stage(spark):
    rows = corpus_pipeline.run(spark, SF)
    assert {"doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"} <= set(rows.columns) and rows.count() > 100


def test_registered_queries():
    assert [f"op{n}_" for n in range(1, 11)] == sorted({re.match(r"op\d+_", q)[0] for q in queries.QUERIES}, key=lambda x: int(x[2:-1]))
    assert set(queries.ORACLE_SQL) <= set(queries.QUERIES)

