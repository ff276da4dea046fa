"""Session and frame helpers shared by the operators."""

from __future__ import annotations

import tempfile
from collections.abc import Callable, Iterator
from contextlib import contextmanager

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of every contract: space and the control characters 9 to 13.
SPACE_CLASS = r"[\x20\x09-\x0D]"
WORD_CLASS = r"[^\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession) -> str:
    """The folder for checkpoints that all executors share.

    The session's own ``spark.checkpoint.dir`` comes first. Only where it is
    unset, as in tests on one machine, a temporary folder takes its place.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    context = spark.sparkContext
    set_already = context._jsc.sc().getCheckpointDir()
    if not set_already.isDefined():
        if not found and not context.master.startswith("local"):
            raise RuntimeError("a cluster needs spark.checkpoint.dir, a folder that all executors share")
        context.setCheckpointDir(found or tempfile.mkdtemp(prefix="viewgap-"))
    return found or context._jsc.sc().getCheckpointDir().get()


def keep(df: DataFrame) -> DataFrame:
    """Cut the lineage with a reliable checkpoint in the shared folder."""
    shared_dir(df.sparkSession)
    return df.checkpoint()


#: Whether Spark removes the shuffle files of an action when it ends.
DROP_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def shuffles_dropped(spark: SparkSession) -> Iterator[None]:
    """Each action within takes its shuffle files with it, instead of leaving them to the driver's next garbage collection.

    For steps that ``keep`` what they hand on. A lost file would only be made again.
    """
    before = spark.conf.get(DROP_SHUFFLES, None)
    spark.conf.set(DROP_SHUFFLES, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(DROP_SHUFFLES)
        else:
            spark.conf.set(DROP_SHUFFLES, before)


def settle() -> None:
    """Give freed memory back to the system, as idle Python workers live on."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):
        pass


def settled(run: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]):
    """``run`` with memory given back at the end of its partition."""

    def wrapped(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from run(batches)
        finally:
            settle()

    return wrapped


def arrow_map(
    df: DataFrame, work: Callable[[pa.RecordBatch], Iterator[pa.RecordBatch]], schema: str
) -> DataFrame:
    """Apply ``work`` to every Arrow batch; it may yield any number of batches.

    Names that are no plain identifiers are put aside on the way, as the
    engine would read a dot in them as a path.
    """
    names = df.columns
    odd = any(not c.isidentifier() for c in names)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield from work(pa.RecordBatch.from_arrays(batch.columns, names) if odd else batch)

    return (df.toDF(*[f"c{k}" for k in range(len(names))]) if odd else df).mapInArrow(settled(run), schema)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def spare(df: DataFrame, *stems: str) -> list[str]:
    """A column name for each stem that ``df`` does not have, whatever the case of its letters."""
    taken, out = {c.lower() for c in df.columns}, []
    for stem in stems:
        while stem.lower() in taken:
            stem += "_"
        taken.add(stem.lower())
        out.append(stem)
    return out


def quoted(name: str) -> str:
    """A column name as an identifier, dots and backticks included."""
    return "`" + name.replace("`", "``") + "`"


def columns_of(df: DataFrame) -> list[Column]:
    return [F.col(quoted(c)) for c in df.columns]


#: Rows of a table that may be sent to all tasks; larger ones meet the other side by a shuffle.
BROADCAST_ROWS = 300_000


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """``df``, marked to go to all tasks if a count shows that it has few rows. It should be checkpointed."""
    return F.broadcast(df) if df.limit(rows + 1).count() <= rows else df


def byte_total(df: DataFrame, column: str = "text") -> int:
    """Bytes of a text column over all rows; sizes buckets and chunks."""
    row = df.selectExpr(f"sum(cast(octet_length({column}) as bigint)) as n").first()
    return int(row["n"] or 0)
