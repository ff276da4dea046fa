"""Exact dedup through minimal perfect hashes over historical distinct digests.

The history is one row for each distinct digest: its winner and its group's
size. It is dealt into shards by digest; each shard is a minimal perfect hash
whose slots hold the full digest and the winner's locator. Digests are looked
up in their shard; the slot's bytes are compared before its winner counts.
Digests of no slot are no members; they group among themselves.

A table without an earlier history is taken in two batches: one half of its
ids, by hash, becomes the history. The other half's digests are looked up in
it. Members join their slot, whose winner is the better of the two; the
others form groups of their own. Rows then look up their final winner.

Skew: a history row comes from a partial aggregate, so copies are folded
before the shuffle. For the lookup of rows, a shard that many rows ask for is
replicated to as many tasks as its rows need, and its rows are salted by id.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from viewgap.llm.common import SPACE_CLASS, columns_of, keep, small, spare
from viewgap.llm.mph import PerfectHash
from viewgap.llm.textbytes import U64

#: Distinct digests in a shard, and rows that ask one copy of a shard.
SHARD_KEYS = 20_000
ROWS_PER_COPY = 40_000
ROW_SCHEMA = "doc_id long, n_code long, digest binary, keep_id long, group_size long, member boolean"
SLOT = "slot binary, winner long, winner_n long, group_size long"


def normalised(text: Column) -> Column:
    """The text without white space; null is empty."""
    return F.regexp_replace(F.coalesce(text, F.lit("")), SPACE_CLASS + "+", "")


def digests(docs: DataFrame) -> DataFrame:
    """doc_id, n_code (code points of the original text) and the SHA-256 digest."""
    return docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        F.coalesce(F.length("text"), F.lit(0)).cast("long").alias("n_code"),
        F.unhex(F.sha2(normalised(F.col("text")), 256)).alias("digest"),
    )


def _rank() -> Column:
    """Orders the rows of a group: most code points, then smallest doc_id, null last."""
    return F.struct(
        F.col("n_code"),
        F.col("doc_id").isNotNull().alias("known"),
        (-F.col("doc_id")).alias("first"),
        F.col("doc_id").alias("id"),
    )


def history(rows: DataFrame) -> DataFrame:
    """One row per distinct digest: winner, its code points and the group's size."""
    return rows.groupBy("digest").agg(F.max(_rank()).alias("best"), F.count(F.lit(1)).alias("group_size")).select(
        F.col("digest").alias("slot"), F.col("best.id").alias("winner"), F.col("best.n_code").alias("winner_n"), "group_size"
    )


def _shard(key: str, n_shards: int) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(n_shards))


def _words(column: pa.Array) -> np.ndarray:
    """SHA-256 digests as rows of four 64-bit words."""
    if not len(column):
        return np.zeros((0, 4), dtype=U64)
    return np.frombuffer(b"".join(column.to_pylist()), dtype="<u8").reshape(-1, 4)


def _members(asked: np.ndarray, slots: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """For each asked digest its row among ``slots`` by the perfect hash, and whether the bytes agree."""
    if not len(slots):
        return np.zeros(len(asked), dtype=np.int64), np.zeros(len(asked), dtype=bool)
    hashed = PerfectHash.build(slots)
    order = np.empty(len(slots), dtype=np.int64)
    order[hashed.find(slots)] = np.arange(len(slots))
    at = hashed.find(asked)
    row = np.where(at >= 0, order[np.maximum(at, 0)], 0)
    return row, (at >= 0) & (slots[row] == asked).all(axis=1)


def _look_up(asks: pa.Table, known: pa.Table) -> pa.Table:
    row, member = _members(_words(asks["digest"].combine_chunks()), _words(known["slot"].combine_chunks()))
    taken = pa.array(row, mask=~member)
    return pa.table(
        {
            "doc_id": asks["doc_id"].combine_chunks(),
            "n_code": asks["n_code"].combine_chunks(),
            "digest": asks["digest"].combine_chunks(),
            "keep_id": known["winner"].combine_chunks().take(taken),
            "group_size": known["group_size"].combine_chunks().take(taken),
            "member": pa.array(member),
        }
    )


def _join_slots(fresh: pa.Table, known: pa.Table) -> pa.Table:
    """The known slots, each with the better winner of both, and the fresh ones that are no members."""
    row, member = _members(_words(fresh["slot"].combine_chunks()), _words(known["slot"].combine_chunks()))
    at = row[member]
    old, new = ({k: t[k].combine_chunks() for k in ("winner", "winner_n", "group_size")} for t in (known, fresh))
    size = old["group_size"].to_numpy().copy()
    size[at] += new["group_size"].to_numpy()[member]
    # a text of the same digest: more code points first, then an id before none, then the smaller id
    blank = [x["winner"].is_null().to_numpy(zero_copy_only=False) for x in (old, new)]
    ids = [x["winner"].fill_null(0).to_numpy() for x in (old, new)]
    n = [x["winner_n"].to_numpy() for x in (old, new)]
    here = np.flatnonzero(member)
    better = (n[1][here] > n[0][at]) | (
        (n[1][here] == n[0][at]) & ~blank[1][here] & (blank[0][at] | (ids[1][here] < ids[0][at]))
    )
    source = np.arange(known.num_rows)
    source[at[better]] = known.num_rows + here[better]
    alone = np.flatnonzero(~member)
    winners = pa.concat_arrays([old["winner"], new["winner"]])
    counts = np.concatenate(n)
    every = np.concatenate([source, known.num_rows + alone])
    return pa.table(
        {
            "slot": pa.concat_arrays([known["slot"].combine_chunks(), fresh["slot"].combine_chunks().take(pa.array(alone))]),
            "winner": winners.take(pa.array(every)),
            "winner_n": pa.array(counts[every], pa.int64()),
            "group_size": pa.array(np.concatenate([size, new["group_size"].to_numpy()[alone]]), pa.int64()),
        }
    )


def joined_history(known: DataFrame, fresh: DataFrame) -> DataFrame:
    """The history of two batches from their histories; ``fresh`` is looked up in ``known``."""
    n_shards = max(1, -(-known.count() // SHARD_KEYS))
    by_shard = [t.withColumn("shard", _shard("slot", n_shards)).groupBy("shard") for t in (fresh, known)]
    return by_shard[0].cogroup(by_shard[1]).applyInArrow(lambda a, b: _join_slots(a, b), SLOT)


def look_up(rows: DataFrame, known: DataFrame) -> DataFrame:
    """Each row with its winner and group size from the history, if it is a member."""
    n_known = known.count()
    n_shards = max(1, -(-n_known // SHARD_KEYS))
    sharded = known.withColumn("shard", _shard("slot", n_shards))
    copies = sharded.groupBy("shard").agg(
        F.greatest(F.lit(1), F.ceil(F.sum("group_size") / F.lit(ROWS_PER_COPY))).cast("int").alias("copies")
    )
    home = copies.select(F.col("shard").alias("home"), "copies")
    asks = (
        rows.withColumn("shard", _shard("digest", n_shards))
        .join(F.broadcast(home) if n_shards <= 20_000 else home, F.col("shard") == F.col("home"), "left")
        .withColumn("salt", F.pmod(F.xxhash64("doc_id"), F.coalesce("copies", F.lit(1))))
        .select("shard", "salt", "doc_id", "n_code", "digest")
    )
    slots = sharded.join(copies, "shard").select(
        "shard", F.explode(F.sequence(F.lit(0).cast("long"), F.col("copies").cast("long") - 1)).alias("salt"), "slot", "winner", "group_size"
    )
    return (
        asks.groupBy("shard", "salt").cogroup(slots.groupBy("shard", "salt")).applyInArrow(_look_up, ROW_SCHEMA)
    )


def dedup(docs: DataFrame, known: DataFrame | None = None) -> DataFrame:
    """Decide every row of ``docs`` (doc_id, text): doc_id, keep_id, group_size, kept, text_sha256.

    ``known`` is a history of earlier batches as ``history`` returns it; None
    takes the history of ``docs`` itself. Against an earlier history members
    are removed for its winner, and the others group separately among
    themselves. Null texts count as empty; all empty texts are one group. Ties
    go to the smallest doc_id; a row whose doc_id is null wins only where all
    of its group are null. Rows repeated with the winner's doc_id all stay
    marked as kept, as the id names them together. No rows give no rows.
    """
    rows = keep(digests(docs))
    if known is None:
        early = F.pmod(F.xxhash64("doc_id"), F.lit(2)) == 0
        old, new = keep(history(rows.where(early))), keep(history(rows.where(~early)))
        found = look_up(rows, keep(joined_history(old, new)))
        kept = F.col("keep_id").eqNullSafe(F.col("doc_id"))
    else:
        found = keep(look_up(rows, keep(known)))
        others = found.where("not member").select("doc_id", "n_code", "digest")
        fresh = look_up(others, keep(history(others)))
        found = found.where("member").unionByName(fresh.withColumn("member", F.lit(False)))
        kept = F.col("keep_id").eqNullSafe(F.col("doc_id")) & ~F.col("member")
    return found.select(
        "doc_id", "keep_id", "group_size", kept.alias("kept"), F.lower(F.hex("digest")).alias("text_sha256")
    )


def keep_first(docs: DataFrame) -> DataFrame:
    """The rows that stay, with all their columns, one for each distinct text.

    Of rows that share the winner's doc_id and text, the one of the smallest
    hash over its columns stays. Null ids are decided as in ``dedup``. Texts
    do not travel: the ids that go meet the rows, and only rows that repeat a
    winner's id and text are sorted. No rows give no rows.
    """
    decided = dedup(docs).groupBy("doc_id", "text_sha256").agg(F.first("kept").alias("kept"), F.count(F.lit(1)).alias("n"))
    at, sha, key, state, order = spare(docs, "x_id", "x_sha", "x_text", "x_state", "x_order")
    marks = keep(
        decided.where("not kept or n > 1").select(
            F.col("doc_id").alias(at), F.unhex("text_sha256").alias(sha), F.when(F.col("kept"), "again").otherwise("gone").alias(state)
        )
    )
    names = columns_of(docs)
    marked = docs.withColumn(key, F.unhex(F.sha2(normalised(F.col("text")), 256)))
    marked = marked.join(small(marks), F.col("doc_id").cast("long").eqNullSafe(F.col(at)) & (F.col(key) == F.col(sha)), "left")
    once = marked.where(F.col(state).isNull()).select(names)
    if marks.where(F.col(state) == "again").isEmpty():
        return once
    tied = Window.partitionBy(at, sha).orderBy(F.xxhash64(*[F.to_json(F.struct(x)) for x in names]))
    again = marked.where(F.col(state) == "again").withColumn(order, F.row_number().over(tied)).where(F.col(order) == 1)
    return once.unionByName(again.select(names))
