"""Density, tree and clustering baselines, and cheap controls, on observation vectors."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.ml.clustering import GaussianMixture, KMeans
from pyspark.ml.functions import array_to_vector
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from viewgap.series import dense_over_all
from viewgap.session import keep


def _distance(a: Column, b: Column) -> Column:
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda u, v: (u - v) * (u - v)), F.lit(0.0), lambda s, v: s + v))


def _chunk_factor(x: np.ndarray, k: int) -> np.ndarray:
    """Local outlier factors of one chunk's vectors; ties go to the earlier one."""
    if len(x) < 2:
        return np.full(len(x), np.nan)
    d = np.round(np.sqrt(((x[:, None, :] - x[None, :, :]) ** 2).sum(axis=2)), 9)
    np.fill_diagonal(d, np.inf)
    near = np.argsort(d, axis=1, kind="stable")[:, : min(k, len(x) - 1)]
    far = np.take_along_axis(d, near, axis=1)
    density = near.shape[1] / np.maximum(np.maximum(far, far[:, -1][near]).sum(axis=1), 1e-12)
    return density[near].mean(axis=1) / density


def lof_exact(series: DataFrame, k: int = 20, chunk: int = 100) -> DataFrame:
    """Local outlier factor within chunks of ``chunk`` observations in time, exactly.

    This is a factor local in time: neighbours come from the same chunk only.
    ``lof`` looks for them in the whole series. A chunk of one observation has
    no neighbours and no row. Returns series_id, t, y and score.
    """

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by("t")
        score = _chunk_factor(np.array(table["x"].to_pylist(), dtype=float).reshape(table.num_rows, -1), k)
        return table.select(["series_id", "t", "y"]).append_column("score", pa.array(score)).filter(pa.array(~np.isnan(score)))

    rows = series.select("series_id", F.col("t").cast("long").alias("t"), F.col("y").cast("int").alias("y"), "x", F.floor(F.col("t") / chunk).alias("chunk"))
    return rows.groupBy("series_id", "chunk").applyInArrow(run, "series_id string, t long, y int, score double")


def _along(direction: np.ndarray) -> Column:
    """The direction's coordinate of x."""
    return F.aggregate(F.zip_with("x", F.array(*[F.lit(float(v)) for v in direction]), lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)


def _directions(width: int, wanted: int, seed: int) -> list[np.ndarray]:
    """Random unit vectors; equal ones, as of a single feature, give the same order and stand once."""
    rng = np.random.default_rng(seed)
    drawn = [rng.standard_normal(width) for _ in range(wanted)]
    return list({tuple(r / np.linalg.norm(r)): r / np.linalg.norm(r) for r in drawn}.values())


#: Of a candidate that is none.
NOBODY = np.iinfo(np.int64).max
#: Rows whose candidates are compared at once.
COMPARED = 4096


def _nearest(d: np.ndarray, who: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The first ``k`` columns by distance, then by number."""
    order = np.lexsort((who, d), axis=-1)[:, :k]
    return np.take_along_axis(d, order, axis=1), np.take_along_axis(who, order, axis=1)


def _packed_lists(d: np.ndarray, who: np.ndarray) -> pa.Array:
    """Distances and numbers of each row as one binary value."""
    raw = np.concatenate([np.ascontiguousarray(d, "<f8").view(np.uint8), np.ascontiguousarray(who, "<i8").view(np.uint8)], axis=1)
    at = np.arange(len(raw) + 1, dtype=np.int32) * raw.shape[1]
    return pa.Array.from_buffers(pa.binary(), len(raw), [None, pa.py_buffer(at), pa.py_buffer(raw.tobytes())])


def _near_in_order(k: int, reach: int):
    """Lists of the ``k`` nearest known rows within ``reach`` places, for the asking rows of a sorted range."""
    offsets = np.concatenate([np.arange(-reach, 0), np.arange(1, reach + 1)])

    def lists(n, x, asks, known, at) -> Iterator[pa.RecordBatch]:
        for low in range(0, len(at), COMPARED):
            some = at[low : low + COMPARED]
            other = some[:, None] + offsets
            there = (other >= 0) & (other < len(n))
            other = np.clip(other, 0, len(n) - 1)
            there &= known[other]
            total = np.zeros(other.shape)
            for f in range(x.shape[1]):
                far = x[some, f][:, None] - x[other, f]
                total += far * far
            d = np.sqrt(total)
            # beyond that size all doubles are round to nine places
            d = np.where(there & (d == d), np.where(d < 4e6, np.round(d, 9), d), np.inf)
            near = _nearest(d, np.where(there, n[other], NOBODY), k)
            yield pa.RecordBatch.from_arrays([pa.array(n[some]), _packed_lists(*near)], ["n", "near"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, done = None, 0
        for batch in batches:
            if not batch.num_rows:
                continue
            x = batch.column("x").flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1).astype(float)
            part = (batch.column("n").to_numpy(), x, *(batch.column(c).to_numpy(zero_copy_only=False).astype(bool) for c in ("asks", "known")))
            held = part if held is None else tuple(np.concatenate(pair) for pair in zip(held, part, strict=True))
            # the last rows wait for those that follow, and rows out of reach go
            ready = max(done, len(held[0]) - reach)
            yield from lists(*held, done + np.flatnonzero(held[2][done:ready]))
            gone = max(0, ready - reach)
            held, done = tuple(a[gone:] for a in held), ready - gone
        if held is not None:
            yield from lists(*held, done + np.flatnonzero(held[2][done:]))

    return run


def _merged(k: int):
    """One list of the ``k`` nearest from the lists of each direction; a neighbour found along several counts once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for low in range(0, batch.num_rows, COMPARED):
                part = batch.slice(low, COMPARED)
                raw = np.frombuffer(b"".join(part.column("lists").flatten().to_pylist()), np.uint8)
                whole = raw.reshape(part.num_rows, -1, 2, raw.size // len(part.column("lists").flatten()) // 16, 8)
                d = np.ascontiguousarray(whole[:, :, 0]).view("<f8").reshape(part.num_rows, -1)
                who = np.ascontiguousarray(whole[:, :, 1]).view("<i8").reshape(part.num_rows, -1)
                if whole.shape[1] > 1:
                    d, who = _nearest(d, who, d.shape[1])
                    again = np.zeros(d.shape, bool)
                    again[:, 1:] = who[:, 1:] == who[:, :-1]
                    d, who = _nearest(np.where(again, np.inf, d), np.where(again, NOBODY, who), k)
                real = who != NOBODY
                ends = np.concatenate([[0], np.cumsum(real.sum(axis=1))]).astype(np.int32)
                lists = [pa.ListArray.from_arrays(pa.array(ends), pa.array(a[real])) for a in (d, who)]
                yield pa.RecordBatch.from_arrays([part.column("n"), *lists], ["n", "d", "who"])

    return run


def _numbered(rows: DataFrame, base: DataFrame) -> DataFrame:
    """Each id of both frames once, with its number in order (n), x, and whether it asks for neighbours and is known as one."""
    every = rows.select("id", "x", F.lit(True).alias("asks"), F.lit(False).alias("known"))
    every = every.unionByName(base.select("id", "x", F.lit(False).alias("asks"), F.lit(True).alias("known")))
    every = every.groupBy("id").agg(F.first("x").alias("x"), F.max("asks").alias("asks"), F.max("known").alias("known"))
    ranges = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return keep(dense_over_all(every, "id", ranges).select("id", F.col("t").cast("long").alias("n"), "x", "asks", "known"))


def _neighbour_lists(numbered: DataFrame, k: int, directions: int, reach: int, seed: int) -> DataFrame:
    """n, d and who: distances and numbers of the nearest known rows to each asking one, in order; rows that have any."""
    first = numbered.select("x").first()
    ranges = int(numbered.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    found = None
    for direction in _directions(len(first["x"]) if first else 1, directions, seed):
        placed = numbered.select("n", "x", "asks", "known", _along(direction).alias("place")).repartitionByRange(ranges, "place", "n")
        near = placed.sortWithinPartitions("place", "n").select("n", "x", "asks", "known").mapInArrow(_near_in_order(k, reach), "n long, near binary")
        found = near if found is None else found.unionByName(near)
    lists = found.groupBy("n").agg(F.collect_list("near").alias("lists"))
    return lists.mapInArrow(_merged(k), "n long, d array<double>, who array<long>").where(F.size("who") > 0)


def neighbours(rows: DataFrame, base: DataFrame, k: int, directions: int = 8, reach: int = 32, seed: int = 7) -> DataFrame:
    """id and near (array of struct(d, id)): the nearest rows of ``base`` to each of ``rows``.

    Both have a unique id and x. Candidates stand within ``reach`` places of a
    row in the order along one of ``directions`` random projections; their
    distances are exact. The order is cut into ranges, so no task holds more
    than its range, and no bucket can be crowded: equal vectors have
    consecutive places.
    """
    numbered = _numbered(rows, base)
    lists = _neighbour_lists(numbered, k, directions, reach, seed)
    pairs = lists.select("n", F.posexplode(F.arrays_zip("d", "who")).alias("place", "c")).select("n", "place", "c.d", F.col("c.who").alias("who"))
    named = pairs.join(numbered.select(F.col("n").alias("who"), F.col("id").alias("other")), "who")
    near = named.groupBy("n").agg(F.array_sort(F.collect_list(F.struct("place", "d", "other"))).alias("near"))
    near = near.select("n", F.transform("near", lambda c: F.struct(c["d"].alias("d"), c["other"].alias("id"))).alias("near"))
    return numbered.select("n", "id").join(near, "n").select("id", "near")


def lof(series: DataFrame, k: int = 20, train: DataFrame | None = None, directions: int = 8, reach: int = 32, seed: int = 7) -> DataFrame:
    """Local outlier factor over whole series, against the observations of ``train`` or all.

    Neighbours are sought as in ``neighbours``; distances and densities are exact
    for those found. An observation is never its own neighbour. Returns
    series_id, t, y and score.
    """

    def named(frame: DataFrame) -> DataFrame:
        return frame.withColumn("id", F.struct("series_id", F.col("t").cast("long").alias("t")))

    rows = named(series)
    numbered = _numbered(rows, rows if train is None else named(train))
    near = keep(_neighbour_lists(numbered, k, directions, reach, seed))
    # the base's own density needs its own neighbours; rows of the series have theirs already
    own = near
    if train is not None:
        base = numbered.where("known").select("n", "x", "known", F.lit(True).alias("asks"))
        own = keep(_neighbour_lists(base, k, directions, reach, seed))
    width = own.select(F.col("n").alias("who"), F.element_at("d", -1).alias("k_dist"))

    def reached(lists: DataFrame, known: DataFrame) -> DataFrame:
        """A row for each neighbour, with what is known of it."""
        links = lists.select("n", F.explode(F.arrays_zip("d", "who")).alias("c")).select("n", "c.d", "c.who")
        return links.join(known, "who").groupBy("n")

    density = (F.count(F.lit(1)) / F.greatest(F.sum(F.greatest("d", "k_dist")), F.lit(1e-12))).alias("lrd")
    base_density = reached(own, width).agg(density).select(F.col("n").alias("who"), F.col("lrd").alias("lrd2"))
    known = keep(width.join(base_density, "who", "left"))
    scored = reached(near, known).agg(density, F.avg("lrd2").alias("near_lrd")).where("near_lrd IS NOT NULL")
    scored = scored.select("n", (F.col("near_lrd") / F.col("lrd")).alias("score"))
    places = numbered.select("n", "id").join(scored, "n").select("id", "score")
    return rows.select("id", "series_id", "t", "y").join(places, "id").select("series_id", "t", "y", "score")


def projection_density(series: DataFrame, bucket: float, tables: int = 4, seed: int = 7) -> DataFrame:
    """Density for long series, without pairs: how rare an observation's buckets of random projections are.

    The score is the mean over the projections of the negative logarithm of
    the share of all observations in the same bucket.
    """
    width = len(series.select("x").first()["x"])
    rng = np.random.default_rng(seed)
    hashes = []
    for _ in range(tables):
        r = rng.standard_normal(width)
        along = F.aggregate(F.zip_with("x", F.array(*[F.lit(float(v)) for v in r / np.linalg.norm(r)]), lambda a, b: a * b), F.lit(0.0), lambda s, v: s + v)
        hashes.append(F.floor((along + float(rng.uniform(0, bucket))) / bucket))
    rows = series.select("series_id", "t", "y", F.posexplode(F.array(*hashes)).alias("table", "h"))
    counts = rows.groupBy("table", "h").agg(F.count(F.lit(1)).alias("n"))
    total = series.agg(F.count(F.lit(1)).alias("all"))
    rare = rows.join(counts, ["table", "h"]).crossJoin(F.broadcast(total)).withColumn("s", -F.log(F.col("n") / F.col("all")))
    return rare.groupBy("series_id", "t", "y").agg(F.avg("s").alias("score"))


class IsolationForest:
    """Isolation trees on small samples, kept as flat arrays and walked level by level."""

    def __init__(self, trees: int = 50, sample: int = 256, seed: int = 0):
        self.n_trees, self.sample, self.seed = trees, sample, seed

    def build(self, x: np.ndarray) -> "IsolationForest":
        rng = np.random.default_rng(self.seed)
        self.depth = int(np.ceil(np.log2(max(2, min(self.sample, len(x))))))
        self.trees = []
        for _ in range(self.n_trees):
            part = x[rng.choice(len(x), min(self.sample, len(x)), replace=False)]
            nodes: list[list[float]] = []

            def grow(rows: np.ndarray, level: int) -> int:
                at = len(nodes)
                nodes.append([-1, 0.0, -1, -1, level + self.average(len(rows))])
                if level < self.depth and len(rows) > 1:
                    wide = np.flatnonzero(np.ptp(rows, axis=0) > 0)
                    if len(wide):
                        f = int(rng.choice(wide))
                        lo, hi = rows[:, f].min(), rows[:, f].max()
                        cut = float(rng.uniform(lo, hi))
                        left = rows[:, f] < cut
                        if 0 < left.sum() < len(rows):
                            nodes[at][:2] = [f, cut]
                            nodes[at][2] = grow(rows[left], level + 1)
                            nodes[at][3] = grow(rows[~left], level + 1)
                return at

            grow(part, 0)
            self.trees.append(np.array(nodes))
        self.norm = self.average(min(self.sample, len(x)))
        return self

    @staticmethod
    def average(n: int) -> float:
        """Mean path length of an unsuccessful search among n values."""
        if n <= 1:
            return 0.0
        return 2 * (np.log(n - 1) + 0.5772156649) - 2 * (n - 1) / n if n > 2 else 1.0

    def score(self, x: np.ndarray) -> np.ndarray:
        total = np.zeros(len(x))
        for tree in self.trees:
            at = np.zeros(len(x), dtype=np.int64)
            for _ in range(self.depth):
                f = tree[at, 0].astype(int)
                inner = f >= 0
                left = x[np.arange(len(x)), np.maximum(f, 0)] < tree[at, 1]
                at = np.where(inner, np.where(left, tree[at, 2], tree[at, 3]).astype(int), at)
            total += tree[at, 4]
        return 2.0 ** (-total / len(self.trees) / max(self.norm, 1e-9))


def iforest(series: DataFrame, trees: int = 50, sample: int = 256, seed: int = 0, train: DataFrame | None = None) -> DataFrame:
    """Isolation scores; trees are grown on the driver from a bounded sample by hash."""
    source = train if train is not None else series
    rows = source.orderBy(F.xxhash64(F.lit(seed), "series_id", "t")).limit(trees * sample // 4 + sample).select("series_id", "t", "x").toPandas()
    rows = rows.sort_values(["series_id", "t"])
    forest = IsolationForest(trees, sample, seed).build(np.array(rows["x"].tolist(), dtype=float))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = batch.column("x").flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1)
            yield pa.RecordBatch.from_arrays([batch.column("series_id"), batch.column("t"), batch.column("y"), pa.array(forest.score(x))], ["series_id", "t", "y", "score"])

    return series.select("series_id", F.col("t").cast("long").alias("t"), F.col("y").cast("int").alias("y"), "x").mapInArrow(run, "series_id string, t long, y int, score double")


# A fixed small forest over (value, previous value): (feature, cut, left, right), leaves are path lengths.
FIXED_TREES = [
    (0, 60.0, (1, 20.0, 2.0, 3.0), (0, 150.0, (1, 80.0, 3.0, 2.5), 1.0)),
    (1, 45.0, (0, 120.0, 3.0, 1.5), (0, 30.0, 2.5, (0, 170.0, 3.0, 1.2))),
]


def tree_expression(tree, names: list[str]) -> str:
    """A tree as a SQL CASE, the same text for every engine."""
    if not isinstance(tree, tuple):
        return f"CAST({tree} AS DOUBLE)"
    f, cut, left, right = tree
    return f"CASE WHEN {names[f]} < {cut} THEN {tree_expression(left, names)} ELSE {tree_expression(right, names)} END"


def forest_expression(names: list[str], norm: float = 3.0) -> str:
    paths = " + ".join(tree_expression(t, names) for t in FIXED_TREES)
    return f"pow(CAST(2.0 AS DOUBLE), -(({paths}) / {len(FIXED_TREES)}.0) / {norm})"


def kmeans_distance(series: DataFrame, k: int = 5, seed: int = 7) -> DataFrame:
    """Distance to the nearest of k centres."""
    rows = series.withColumn("v", array_to_vector("x"))
    model = KMeans(k=k, seed=seed, featuresCol="v", predictionCol="c").fit(rows)
    centres = F.array(*[F.array(*[F.lit(float(v)) for v in c]) for c in model.clusterCenters()])
    return series.select("series_id", "t", "y", F.array_min(F.transform(centres, lambda c: _distance(F.col("x"), c))).alias("score"))


def mixture_energy(series: DataFrame, k: int = 3, seed: int = 7, train: DataFrame | None = None) -> DataFrame:
    """Negative log density under a Gaussian mixture of the vectors of ``train`` or all: high where no component is near."""
    rows = (train if train is not None else series).withColumn("v", array_to_vector("x"))
    model = GaussianMixture(k=k, seed=seed, featuresCol="v", probabilityCol="p", maxIter=20).fit(rows)
    parts = []
    for weight, g in zip(model.weights, model.gaussiansDF.collect(), strict=True):
        if weight > 0:
            cov = g["cov"].toArray() + 1e-6 * np.eye(len(g["mean"].toArray()))
            sign, log_det = np.linalg.slogdet(cov)
            parts.append((np.log(weight) - 0.5 * (len(cov) * np.log(2 * np.pi) + (log_det if sign > 0 else 0.0)), g["mean"].toArray(), np.linalg.pinv(cov)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x = batch.column("x").flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, -1)
            logs = np.stack([head - 0.5 * np.einsum("nd,de,ne->n", x - m, inverse, x - m) for head, m, inverse in parts])
            most = logs.max(axis=0)
            score = -(most + np.log(np.exp(logs - most).sum(axis=0)))
            yield pa.RecordBatch.from_arrays([batch.column("series_id"), batch.column("t"), batch.column("y"), pa.array(score)], ["series_id", "t", "y", "score"])

    return series.select("series_id", F.col("t").cast("long").alias("t"), F.col("y").cast("int").alias("y"), "x").mapInArrow(run, "series_id string, t long, y int, score double")
