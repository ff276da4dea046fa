"""Mixing sources to target weights by pivotal dependent rounding.

Every source gets a target number of words; a document's expected copies are
target / source size. The whole part is taken at once. The fraction is rounded
by pivotal steps: two open documents exchange mass, weighed by their sizes so
that the source's expected words do not change, until one of them is integral.
Chunks of documents are rounded side by side and leave one open document each;
these meet in a reduction tree until one is left for a source, which a
last draw decides. So a source's taken words differ from its target by less
than one document. All draws are hashes of ids, so reruns agree.
"""

from __future__ import annotations

from collections.abc import Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from viewgap.llm.common import WORD_CLASS, arrow_map, columns_of, keep, spare
from viewgap.llm.textbytes import U64, mix64, word_counts

WEIGHTS = (5.0, 2.0, 1.0)
SHARE_PCT = 150
CAP = 2
#: Documents in a chunk and open documents that meet in one node of the tree.
CHUNK = 1_000
FAN_IN = 1_000
UNIT = "source string, doc_id long, size long, copies long, rows long"
STATE = UNIT + ", open double"


def sized(docs: DataFrame) -> DataFrame:
    """doc_id, source and size (words) of every row."""

    def count(batch: pa.RecordBatch):
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(1), pa.array(word_counts(batch.column(2)), pa.int64())],
            ["doc_id", "source", "size"],
        )

    return arrow_map(
        docs.select(F.col("doc_id").cast("long"), F.col("source").cast("string"), F.col("text").cast("string")),
        count,
        "doc_id long, source string, size long",
    )


def _numbered(sizes: DataFrame) -> DataFrame:
    """``sizes`` with n, the place of its source in code-point order from 0, null last.

    Sources are ranked within ranges; the ranges' counts give the offsets.
    """
    n = int(sizes.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    ranged = keep(sizes.repartitionByRange(n, F.col("source").isNull(), F.col("source")).withColumn("part", F.spark_partition_id()))
    # a count for each of at most n ranges
    total, before = 0, []
    for r in sorted(ranged.groupBy("part").count().collect()):
        before.append((r["part"], total))
        total += r["count"]
    offsets = sizes.sparkSession.createDataFrame(before, "at int, before long")
    within = Window.partitionBy("part").orderBy(F.col("source").isNull(), F.col("source"))
    placed = ranged.withColumn("n", F.row_number().over(within)).join(F.broadcast(offsets), F.col("part") == F.col("at"))
    return placed.withColumn("n", F.col("before") + F.col("n") - 1).drop("part", "at", "before")


def targets(sizes: DataFrame, weights: Sequence[float] = WEIGHTS, share_pct: int = SHARE_PCT, cap: int = CAP) -> DataFrame:
    """Per source: source_size, weight and target.

    ``sizes`` has source and source_size. The weights repeat over the sources
    in code-point order, null last. Filling stops at ``cap`` times a source's
    size, and the excess is shared anew until none is above. Each round is one
    sum over the sources: those whose cap is below the level are full, and the
    level of the others rises. It can only rise, so the rounds end when no
    further source is full.
    """
    listed = F.array(*[F.lit(float(w)) for w in weights])
    most = F.col("source_size") * F.lit(cap)
    ranked = keep(_numbered(sizes).withColumn("weight", F.element_at(listed, (F.pmod("n", F.lit(len(weights))) + 1).cast("int"))).withColumn("most", most))
    every = ranked.agg(F.sum("source_size").alias("size"), F.sum("weight").alias("weight")).first()
    share = (every["size"] or 0) * share_pct / 100.0
    level, open_weight = (share / every["weight"] if every["weight"] else 0.0), every["weight"]
    while True:
        full = F.col("most") <= F.lit(level) * F.col("weight")
        now = ranked.agg(F.sum(F.when(full, F.col("most"))).alias("full"), F.sum(F.when(~full, F.col("weight"))).alias("open")).first()
        if not now["open"] or now["open"] == open_weight:
            break
        open_weight = now["open"]
        level = (share - (now["full"] or 0)) / open_weight
    return ranked.select(
        "source",
        "source_size",
        "weight",
        F.when(F.col("most") <= F.lit(level) * F.col("weight"), F.col("most").cast("double")).otherwise(F.lit(level) * F.col("weight")).alias("target"),
    )


def _draw(ids: np.ndarray, other: np.ndarray, seed: int) -> np.ndarray:
    """Numbers in (0, 1) from pairs of ids."""
    with np.errstate(over="ignore"):
        h = mix64(ids.astype(np.int64).view(U64) + U64(seed))
        h = mix64(h ^ mix64(other.astype(np.int64).view(U64) + U64(0x9E3779B97F4A7C15)))
    return ((h >> U64(11)).astype(np.float64) + 0.5) / float(1 << 53)


def pivot(ids: np.ndarray, mass: np.ndarray, open_: np.ndarray, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Round open probabilities pair by pair; (gains, what stays open, one at most).

    ``mass`` is each document's words. A step moves d words of expectation
    from one document to the other; its direction is drawn so that neither
    expectation changes.
    """
    gain = np.zeros(len(ids), dtype=np.int64)
    rest = np.zeros(len(ids), dtype=np.float64)
    live = (open_ > 1e-12) & (open_ < 1 - 1e-12) & (mass > 0)
    gain[(open_ >= 1 - 1e-12)] = 1
    index = np.flatnonzero(live)
    if not len(index):
        return gain, rest
    draws = _draw(ids, np.arange(len(ids)), seed)
    held, p = -1, 0.0
    for i in index.tolist():
        q = float(open_[i])
        if held < 0:
            held, p = i, q
            continue
        a, b = float(mass[held]), float(mass[i])
        # up: words that can go from i to the held one; down: the other way
        up, down = min((1 - p) * a, q * b), min(p * a, (1 - q) * b)
        if draws[i] * (up + down) < down:
            p, q = p + up / a, q - up / b
        else:
            p, q = p - down / a, q + down / b
        if 1e-12 < p < 1 - 1e-12:
            gain[i] = int(q > 0.5)
        else:
            gain[held] = int(p > 0.5)
            if 1e-12 < q < 1 - 1e-12:
                held, p = i, q
            else:
                gain[i] = int(q > 0.5)
                held = -1
    if held >= 0:
        rest[held] = p
    return gain, rest


def _round(seed: int):
    def run(chunk: pa.Table) -> pa.Table:
        size, ids = chunk["size"].to_numpy(), chunk["doc_id"].combine_chunks().fill_null(-1).to_numpy()
        rows, open_ = chunk["rows"].to_numpy(), chunk["open"].to_numpy()
        # largest first, so that what stays open is small
        order = np.lexsort((ids, -size * rows))
        gain, rest = np.zeros(len(ids), np.int64), np.zeros(len(ids))
        gain[order], rest[order] = pivot(ids[order], (size * rows)[order].astype(float), open_[order], seed)
        return (
            chunk.set_column(chunk.schema.get_field_index("copies"), "copies", pa.array(chunk["copies"].to_numpy() + gain))
            .set_column(chunk.schema.get_field_index("open"), "open", pa.array(rest))
            .select([x.split()[0] for x in STATE.split(", ")])
        )

    return run


def mix(docs: DataFrame, weights: Sequence[float] = WEIGHTS, share_pct: int = SHARE_PCT, cap: int = CAP, seed: int = 7) -> DataFrame:
    """Decide the copies of every document (doc_id, source, text).

    Returns units: doc_id, source, size, rows, source_size, target, copies.
    Rows that agree in doc_id, source and size are one unit and are decided
    together; ``rows`` counts them. Null texts have size 0. Documents without
    words add no words to the mix; they get as many copies as their source's
    whole part. A null source is a source of its own, last in order. A null
    doc_id is an id of its own. No rows give no rows.
    """
    units = keep(sized(docs).groupBy("source", "doc_id", "size").agg(F.count(F.lit(1)).alias("rows")))
    sums = units.groupBy("source").agg(
        F.sum(F.col("size") * F.col("rows")).alias("source_size"), F.count(F.lit(1)).alias("n_units")
    )
    aims = keep(targets(sums, weights, share_pct, cap).join(sums.select(F.col("source").alias("s"), "n_units"), F.col("source").eqNullSafe(F.col("s"))).drop("s"))
    aim = aims.select(F.col("source").alias("_s"), "source_size", "target", "n_units")
    rate = F.coalesce(F.try_divide(F.col("target"), F.col("source_size").cast("double")), F.lit(0.0))
    state = (
        units.join(aim, F.col("source").eqNullSafe(F.col("_s")))
        .withColumn("copies", F.floor(rate).cast("long"))
        .withColumn("open", rate - F.floor(rate))
        .withColumn("chunk", F.pmod(F.xxhash64("doc_id", "size"), F.ceil(F.col("n_units") / F.lit(CHUNK))))
    )
    columns = [x.split()[0] for x in STATE.split(", ")]
    most = aims.agg(F.max("n_units")).first()[0] or 0
    nodes, level, parts = -(-most // CHUNK), 0, []
    rounded = keep(state.groupBy("source", "chunk").applyInArrow(_round(seed), STATE))
    while True:
        parts.append(rounded.where("open = 0").select(columns))
        left = rounded.where("open > 0")
        if nodes <= 1:
            break
        level += 1
        nodes = -(-nodes // FAN_IN)
        node = F.pmod(F.xxhash64("doc_id", "size"), F.lit(nodes))
        rounded = keep(left.withColumn("chunk", node).groupBy("source", "chunk").applyInArrow(_round(seed + level), STATE))
    # one open document for a source at most: a last draw
    drawn = F.pmod(F.xxhash64(F.lit(seed), "source", "doc_id"), F.lit(1 << 30)) / F.lit(float(1 << 30))
    parts.append(left.withColumn("copies", F.col("copies") + (drawn < F.col("open")).cast("long")).select(columns))
    units = parts[0]
    for more in parts[1:]:
        units = units.unionByName(more)
    return units.join(aim, F.col("source").eqNullSafe(F.col("_s"))).select(
        "doc_id", "source", "size", "rows", "source_size", "target", "copies"
    )


def mixed(docs: DataFrame, **options) -> DataFrame:
    """The mix itself: every row of ``docs`` as often as it was taken, with its own columns.

    Nulls, repeated rows and empty texts are decided as in ``mix``. No rows
    give no rows.
    """
    at, source, size, copies, words, copy = spare(docs, "m_id", "m_source", "m_size", "m_copies", "m_words", "m_copy")
    taken = mix(docs, **options).where("copies > 0").select(
        F.col("doc_id").alias(at), F.col("source").alias(source), F.col("size").alias(size), F.col("copies").alias(copies)
    )
    rows = docs.withColumn(words, F.coalesce(F.regexp_count("text", F.lit(WORD_CLASS)), F.lit(0)).cast("long"))
    same = (
        F.col("doc_id").cast("long").eqNullSafe(F.col(at))
        & F.col("source").cast("string").eqNullSafe(F.col(source))
        & (F.col(words) == F.col(size))
    )
    return rows.join(taken, same).withColumn(copy, F.explode(F.sequence(F.lit(1), F.col(copies)))).select(columns_of(docs))
