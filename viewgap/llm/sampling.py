"""Labelled rows for fitting: bounded, deterministic samples and held-out folds."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def fold(doc_id: Column, folds: int) -> Column:
    """crc32 of the id's text, modulo ``folds``; a null id is in fold -1."""
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string")), F.lit(folds)), F.lit(-1)).cast("int")


def usable(labels: DataFrame, column: str, folds: int, held_out: int) -> DataFrame:
    """One row per labelled id outside the held-out fold: doc_id and y (0 or 1).

    Rows without id or label don't count. An id with several labels takes the
    largest.
    """
    return (
        labels.where(F.col("doc_id").isNotNull() & F.col(column).isin(0, 1))
        .where(fold(F.col("doc_id"), folds) != held_out)
        .groupBy(F.col("doc_id").cast("long").alias("doc_id"))
        .agg(F.max(F.col(column)).cast("int").alias("y"))
    )


def chosen(rows: DataFrame, per_class: dict[int, int], seed: int = 11) -> DataFrame:
    """At most ``per_class[y]`` rows of each label, those of the smallest id hashes."""
    out = None
    for y, n in per_class.items():
        part = rows.where(F.col("y") == y).orderBy(F.xxhash64(F.lit(seed), "doc_id"), "doc_id").limit(n)
        out = part if out is None else out.unionByName(part)
    return out


def class_counts(rows: DataFrame) -> dict[int, int]:
    return {r["y"]: r["n"] for r in rows.groupBy("y").agg(F.count(F.lit(1)).alias("n")).collect()}


def one_text_each(docs: DataFrame, sample: DataFrame, max_bytes: int, all_bytes: int) -> DataFrame:
    """doc_id, y and text of sampled ids; texts over ``max_bytes`` are left out of the fit.

    The texts together hold at most ``all_bytes``: rows are taken in the order
    of their ids' hashes until these are full. The sample's bound on rows
    bounds what is sorted here.
    """
    few = F.broadcast(sample)
    got = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    got = got.join(few, "doc_id").where(F.octet_length("text") <= max_bytes)
    one = got.groupBy("doc_id").agg(F.min(F.struct(F.xxhash64("text").alias("h"), "text", "y")).alias("one"))
    one = one.select("doc_id", "one.y", "one.text")
    order = Window.orderBy(F.xxhash64("doc_id"), "doc_id").rowsBetween(Window.unboundedPreceding, 0)
    full = one.select(F.col("doc_id").alias("id"), F.sum(F.octet_length("text").cast("long")).over(order).alias("held")).where(F.col("held") <= all_bytes)
    return one.join(F.broadcast(full.select("id")), F.col("doc_id") == F.col("id"), "left_semi")
