"""Fixed-weight twins of the network's parts, and the classic baselines that SQL can state."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from viewgap.baselines import classic
from viewgap.nn import layers as L
from viewgap.nn.tensor import Tensor
from viewgap.plans.series import PROBES_SQL
from viewgap.series import pack, packed_arrays
from viewgap.sources import datasets as D
from viewgap.sources.tables import read

S, DIM = 8, 4



def _on_executor(spark, make) -> DataFrame:
    def run(batches):
        for batch in batches:
            if batch.num_rows:
                value = make()
                t, d = np.meshgrid(np.arange(value.shape[0]), np.arange(value.shape[1]), indexing="ij")
                yield pa.RecordBatch.from_arrays([pa.array(t.ravel()), pa.array(d.ravel()), pa.array(np.round(value.ravel(), 6) + 0.0)], ["t", "d", "v"])

    return spark.range(1, numPartitions=1).mapInArrow(run, "t long, d long, v double")


def vectors(spark, sf_dir, width: int) -> DataFrame:
    """The first components of the given vectors as one series."""
    x = F.transform(F.slice("embedding", 1, width), lambda e: e.cast("double"))
    return read(spark, sf_dir, "embeddings").select(F.lit("probes").alias("series_id"), F.col("vec_id").alias("t"), x.alias("x"))


def _over_inputs(rows: DataFrame, length: int, make) -> DataFrame:
    """t, d and v of ``make``'s array (inputs, steps, width) for the real steps of every packed input."""

    def run(batches):
        for batch in batches:
            x, keep, t0 = packed_arrays(batch, length)
            value = np.round(make(x, keep), 6) + 0.0
            n, step = np.nonzero(keep)
            width = value.shape[2]
            columns = [np.repeat(t0[n] + step, width), np.tile(np.arange(width), len(n)), value[n, step].ravel()]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["t", "d", "v"])

    return pack(rows, length).select("t0", "x").mapInArrow(run, "t long, d long, v double")


def _identity() -> L.Params:
    eye = {f"b.{k}.w": Tensor(np.eye(DIM)) for k in ("q", "k", "v", "m1", "m2")}
    norms = {f"b.{n}.{part}": Tensor(np.full(DIM, v)) for n in ("n1", "n2") for part, v in (("g", 1.0), ("b", 0.0))}
    return eye | norms


def position_code(spark, sf_dir):
    """The given vectors with the code of their places in inputs of 100."""
    return _over_inputs(vectors(spark, sf_dir, 8), 100, lambda x, keep: x + L.position_code(np.arange(100), 8, np.float64))


def position_code_sql(spark, sf_dir):
    """The same code from Spark's own functions."""
    rows = vectors(spark, sf_dir, 8).select("t", F.posexplode("x").alias("d", "x")).select("t", F.col("d").cast("long").alias("d"), "x")
    angle = F.pmod("t", F.lit(100)) / F.pow(F.lit(10000.0), (F.col("d") - F.col("d") % 2) / 8)
    return rows.select("t", "d", (F.round(F.col("x") + F.when(F.col("d") % 2 == 0, F.sin(angle)).otherwise(F.cos(angle)), 6) + 0.0).alias("v"))


def attention_fixed(spark, sf_dir):
    return _over_inputs(vectors(spark, sf_dir, DIM), S, lambda x, keep: L.attention(Tensor(x), _identity(), "b", keep).data)


def block_fixed(spark, sf_dir):
    return _over_inputs(vectors(spark, sf_dir, DIM), S, lambda x, keep: L.block(Tensor(x), _identity(), "b", keep).data)


def view_gap_fixed(spark, sf_dir):
    """Symmetric divergence of two fixed views, from Spark's own functions."""
    grid = spark.range(S).select(F.col("id").alias("t"), F.sequence(F.lit(0), F.lit(DIM - 1)).alias("i"))
    p, f = F.transform("i", lambda i: F.sin(F.col("t") * (i + 1))), F.transform("i", lambda i: F.cos(F.col("t") + i))
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda s, v: s + F.exp(v))
    rows = grid.select("t", p.alias("p"), f.alias("f"))
    gap = F.aggregate(
        F.zip_with("p", "f", lambda a, b: (F.exp(a) / total(F.col("p")) - F.exp(b) / total(F.col("f"))) * ((a - F.log(total(F.col("p")))) - (b - F.log(total(F.col("f")))))),
        F.lit(0.0), lambda s, v: s + v,
    )
    return rows.select("t", (F.round(gap, 6) + 0.0).alias("gap"))


def view_gap_numpy(spark, sf_dir):
    def make():
        t, i = np.meshgrid(np.arange(S), np.arange(DIM), indexing="ij")
        return L.symmetric_kl(Tensor(np.sin(t * (i + 1.0))), Tensor(np.cos(t + i + 0.0))).data[:, None]

    return _on_executor(spark, make).select("t", F.col("v").alias("gap"))


def lof_exact(spark, sf_dir):
    got = classic.lof_exact(D.probe_vectors(spark, sf_dir), k=10, chunk=100)
    return got.select("series_id", "t", F.round("score", 6).alias("score"))


def lagged(spark, sf_dir) -> DataFrame:
    from pyspark.sql import Window

    rows = read(spark, sf_dir, "events").select("event_id", "user_id", "value", "ts")
    return rows.withColumn("prev", F.coalesce(F.lag("value").over(Window.partitionBy("user_id").orderBy("ts", "event_id")), F.lit(0.0)))


def iforest_fixed_trees(spark, sf_dir):
    return lagged(spark, sf_dir).select("event_id", F.round(F.expr(classic.forest_expression(["value", "prev"])), 6).alias("score"))


VECTORS = f"SELECT vec_id AS t, vec_id // {S} AS g, unnest(range(0, {DIM})) AS d, unnest(list_transform(embedding[1:{DIM}], lambda e: CAST(e AS DOUBLE))) AS x FROM embeddings"
ATTENTION = f"""
SELECT w.t, x.d, sum(w.w * x.x) / sum(w.w) AS v FROM (
    SELECT s.t, s.u, exp(s.s / sqrt({DIM})) AS w FROM (SELECT a.t, b.t AS u, sum(a.x * b.x) AS s FROM ({VECTORS}) a JOIN ({VECTORS}) b ON a.g = b.g AND a.d = b.d GROUP BY 1, 2) s
) w JOIN ({VECTORS}) x ON x.t = w.u GROUP BY 1, 2"""


def _norm_sql(source: str) -> str:
    return f"SELECT t, d, (v - avg(v) OVER (PARTITION BY t)) / sqrt(var_pop(v) OVER (PARTITION BY t) + 1e-5) AS v FROM ({source})"


_H = _norm_sql(f"SELECT x.t, x.d, x.x + a.v AS v FROM ({VECTORS}) x JOIN ({ATTENTION}) a USING (t, d)")
BLOCK = _norm_sql(f"SELECT t, d, v + 0.5 * v * (1 + tanh(0.7978845608 * (v + 0.044715 * v * v * v))) AS v FROM ({_H})")
CODED = """
SELECT t, d, round(x + CASE WHEN d % 2 = 0 THEN sin(t % 100 / pow(10000.0, (d - d % 2) / 8.0)) ELSE cos(t % 100 / pow(10000.0, (d - d % 2) / 8.0)) END, 6) + 0.0 AS v
FROM (SELECT vec_id AS t, unnest(range(0, 8)) AS d, unnest(list_transform(embedding[1:8], lambda e: CAST(e AS DOUBLE))) AS x FROM embeddings)"""
GAP = f"""
SELECT t, round(sum((exp(p) / sp - exp(f) / sf) * ((p - ln(sp)) - (f - ln(sf)))), 6) + 0.0 AS gap FROM (
    SELECT *, sum(exp(p)) OVER (PARTITION BY t) AS sp, sum(exp(f)) OVER (PARTITION BY t) AS sf FROM (
        SELECT t, sin(t * (i + 1)) AS p, cos(t + i) AS f FROM range(0, {S}) a(t), range(0, {DIM}) b(i))) GROUP BY 1"""
LOF = f"""
WITH p AS (SELECT t, t // 100 AS c, list(v ORDER BY f) AS x FROM ({PROBES_SQL.replace("round(CAST(e AS DOUBLE) + 1.0, 6) + 0.0", "CAST(e AS DOUBLE) + 1.0")}) GROUP BY 1),
d AS (SELECT a.c, a.t, b.t AS u, round(list_distance(a.x, b.x), 9) AS d FROM p a JOIN p b ON a.c = b.c AND a.t <> b.t),
n AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY t ORDER BY d, u) AS n FROM d) WHERE n <= 10),
k AS (SELECT t, max(d) AS kd FROM n GROUP BY 1),
l AS (SELECT n.t, count(*) / greatest(sum(greatest(n.d, k.kd)), 1e-12) AS lrd FROM n JOIN k ON k.t = n.u GROUP BY 1)
SELECT 'probes' AS series_id, n.t, round(avg(o.lrd) / max(l.lrd), 6) AS score FROM n JOIN l o ON o.t = n.u JOIN l ON l.t = n.t GROUP BY 2"""
FOREST = f"""
SELECT event_id, round({classic.forest_expression(["value", "prev"])}, 6) AS score
FROM (SELECT event_id, value, coalesce(lag(value) OVER (PARTITION BY user_id ORDER BY ts, event_id), 0.0) AS prev FROM events)"""

QUERIES = {
    "position_code": position_code, "position_code_sql": position_code_sql, "attention_fixed": attention_fixed, "block_fixed": block_fixed,
    "view_gap_fixed": view_gap_fixed, "view_gap_numpy": view_gap_numpy, "lof_exact": lof_exact, "iforest_fixed_trees": iforest_fixed_trees,
}
ORACLE_SQL = {
    "position_code": CODED, "position_code_sql": CODED,
    "attention_fixed": f"SELECT t, d, round(v, 6) + 0.0 AS v FROM ({ATTENTION})",
    "block_fixed": f"SELECT t, d, round(v, 6) + 0.0 AS v FROM ({BLOCK})",
    "view_gap_fixed": GAP, "view_gap_numpy": GAP, "lof_exact": LOF, "iforest_fixed_trees": FOREST,
}
