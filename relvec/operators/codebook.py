"""Codebooks: K centroids with a version, trained on a sample and shared read-only with workers."""

from __future__ import annotations

import hashlib
import math
import os
import tempfile
import uuid
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

from relvec.functions import arrays, distance
from relvec.session import map_arrow

#: Up to this size a codebook is a Spark broadcast; a larger one is a file that workers map into memory once per host.
BROADCAST_BYTES = 64 << 20


@dataclass(frozen=True)
class Codebook:
    """cell_ids[i] labels centroids[i]; the version is a hash of both and of the metric."""

    centroids: np.ndarray
    metric: str = "l2"
    cell_ids: np.ndarray = field(default=None)  # type: ignore[assignment]
    counts: np.ndarray = field(default=None)  # type: ignore[assignment]

    def __post_init__(self):
        distance.check(self.metric)
        object.__setattr__(self, "centroids", np.ascontiguousarray(self.centroids, np.float32))
        if self.cell_ids is None:
            object.__setattr__(self, "cell_ids", np.arange(len(self.centroids), dtype=np.int32))
        if self.counts is None:
            object.__setattr__(self, "counts", np.zeros(len(self.centroids), np.int64))

    @property
    def k(self) -> int:
        return len(self.centroids)

    @property
    def dim(self) -> int:
        return self.centroids.shape[1] if self.k else 0

    @property
    def version(self) -> str:
        h = hashlib.sha256(self.metric.encode())
        h.update(np.ascontiguousarray(self.cell_ids, np.int32).tobytes())
        h.update(self.centroids.tobytes())
        return h.hexdigest()[:16]

    def nbytes(self, per_value: int = 4) -> int:
        """K * d * 4: what reaches each worker as 32-bit floats."""
        return self.k * self.dim * per_value

    def to_df(self, spark: SparkSession) -> DataFrame:
        rows = [(self.version, self.metric, int(c), v.tolist(), int(n)) for c, v, n in zip(self.cell_ids, self.centroids, self.counts, strict=True)]
        return spark.createDataFrame(rows, "version string, metric string, cell_id int, centroid array<double>, n long")

    def save(self, spark: SparkSession, path: str) -> str:
        self.to_df(spark).write.mode("append").partitionBy("version").parquet(path)
        return self.version

    @staticmethod
    def load(spark: SparkSession, path: str, version: str | None = None) -> Codebook:
        df = spark.read.parquet(path)
        if version is not None:
            df = df.where(F.col("version") == version)
        rows = df.orderBy("cell_id").collect()  # K rows
        versions = {r.version for r in rows}
        if len(versions) != 1:
            raise ValueError(f"{path} holds {len(versions)} versions; name one")
        book = Codebook(np.array([r.centroid for r in rows]), rows[0].metric, np.array([r.cell_id for r in rows], np.int32), np.array([r.n for r in rows]))
        if book.version != versions.pop():
            raise ValueError("stored codebook does not match its version")
        return book

    @staticmethod
    def from_df(df: DataFrame, metric: str = "l2", cell: str = "cell_id", vec: str = "centroid") -> Codebook:
        rows = df.select(cell, vec).orderBy(cell).collect()  # K rows
        return Codebook(np.array([r[1] for r in rows], np.float64), metric, np.array([r[0] for r in rows], np.int32))


class Shared:
    """What workers hold: a broadcast while small, else a file mapped read-only."""

    def __init__(self, spark: SparkSession, book: Codebook, limit: int = BROADCAST_BYTES):
        self.broadcast, self.name = None, None
        self.metric = book.metric
        if book.centroids.nbytes <= limit:
            self.broadcast = spark.sparkContext.broadcast((book.centroids, book.cell_ids))
        else:
            # the driver's file server hands the file out; nothing else reads this folder
            self.name = f"codebook-{book.version}-{uuid.uuid4().hex[:8]}.npy"
            full = os.path.join(tempfile.mkdtemp(prefix="relvec-book-"), self.name)
            np.save(full, np.concatenate([book.cell_ids[:, None].astype("<i4").view("<f4"), book.centroids], axis=1))
            spark.sparkContext.addFile(full)

    def get(self) -> tuple[np.ndarray, np.ndarray]:
        if self.broadcast is not None:
            return self.broadcast.value
        from pyspark import SparkFiles

        m = np.load(SparkFiles.get(self.name), mmap_mode="r")
        return m[:, 1:], np.ascontiguousarray(m[:, 0]).view("<i4")


def step_book(df: DataFrame, k: int, metric: str = "l2", id_col: str = "id", vec_col: str = "vec") -> Codebook:
    """Every step-th row by id as centroids: fixed by the data, so SQL can state it. Cell ids are the row ids."""
    n = df.count()
    step = max(1, n // max(1, k))
    rows = df.where(F.col(id_col) % step == 0).orderBy(id_col).limit(k).select(id_col, vec_col).collect()
    return Codebook(np.array([r[1] for r in rows], np.float64), metric, np.array([r[0] for r in rows], np.int32))


def scaled_k(n: int, ref_n: int, ref_k: int) -> int:
    """Cells for a sample of a reference corpus, in proportion to the square root of its size."""
    return max(1, round(ref_k * math.sqrt(n / ref_n)))


def default_k(n: int) -> int:
    """The square root of the number of rows, at most 65,536: more cells want an explicit codebook and the graph router."""
    return int(min(65_536, max(1, round(math.sqrt(max(n, 1))))))


def _sample(df: DataFrame, most: int | None, seed: int, id_col: str) -> DataFrame:
    """At most about `most` rows, by a hash of the id: the same rows whatever the partitioning."""
    if most is None:
        return df
    n = df.count()
    if n <= most:
        return df
    return df.where(F.pmod(F.xxhash64(F.lit(seed), id_col), F.lit(1_000_000)) < int(1_000_000 * most / n))


def _init(df: DataFrame, k: int, init: str, seed: int, metric: str, dim: int | None = None) -> np.ndarray:
    if init == "spread":
        from relvec.sources.vectors import number_rows

        ranked = number_rows(df.withColumnRenamed("id", "key"), ["key"])
        n = df.count()
        step = max(1, n // k)
        rows = ranked.where((F.col("id") % step == 0) & (F.col("id") < step * k)).orderBy("id").drop("id", "key").collect()
        if dim is not None:
            c = np.zeros((len(rows), dim))
            for i, r in enumerate(rows):
                c[i, r.pos] = r.val
            return c
        return np.array([r.vec for r in rows], np.float64)
    if init == "sample":
        rows = df.orderBy(F.xxhash64(F.lit(seed), "id"), "id").limit(k).select("vec").collect()
        return np.array([r.vec for r in rows], np.float64)
    if init == "parallel":
        # oversampling by cost: a few passes draw about 2k candidates, then weighted greedy picks k of them
        first = df.orderBy(F.xxhash64(F.lit(seed), "id"), "id").limit(1).select("vec").collect()
        c = np.array([r.vec for r in first], np.float64)
        for r in range(4):
            cost = _cost_column(df, c, metric)
            total = cost.agg(F.sum("cost")).first()[0] or 0.0
            if total <= 0:
                break
            u = (F.xxhash64(F.lit(seed + 1 + r), "id").bitwiseAND(F.lit((1 << 52) - 1))) / float(1 << 52)
            more = cost.where(u < F.col("cost") * (k / 2) / total).select("vec").collect()
            if more:
                c = np.concatenate([c, np.array([x.vec for x in more], np.float64)])
        if len(c) <= k:
            extra = df.orderBy(F.xxhash64(F.lit(seed + 9), "id"), "id").limit(k - len(c)).select("vec").collect() if k > len(c) else []
            return np.concatenate([c, np.array([x.vec for x in extra], np.float64).reshape(-1, c.shape[1])])
        weights = partial_sums(df, c, metric)[1].astype(float) + 1e-9
        rng = np.random.default_rng(seed)
        pick = [int(rng.choice(len(c), p=weights / weights.sum()))]
        near = ((c - c[pick[0]]) ** 2).sum(1)
        while len(pick) < k:
            p = near * weights
            pick.append(int(rng.choice(len(c), p=p / p.sum())) if p.sum() > 0 else len(pick))
            near = np.minimum(near, ((c - c[pick[-1]]) ** 2).sum(1))
        return c[pick]
    raise ValueError(f"init {init!r}")


def _cost_column(df: DataFrame, c: np.ndarray, metric: str) -> DataFrame:
    shared = df.sparkSession.sparkContext.broadcast(c)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                _, d = distance.nearest(arrays.matrix(b.column("vec"), np.float64), shared.value, 1, metric if metric != "ip" else "l2")
                yield pa.RecordBatch.from_arrays([b.column("id"), b.column("vec"), pa.array(d[:, 0] ** 2)], ["id", "vec", "cost"])

    kind = dict(df.dtypes)["vec"]
    return map_arrow(df.select("id", "vec"), run, f"id long, vec {kind}, cost double")


#: Sparse rows that are laid out in full at a time.
WIDE_ROWS = 512


def laid_out(batches: Iterator[pa.RecordBatch], dim: int | None = None) -> Iterator[tuple[pa.RecordBatch, np.ndarray]]:
    """Rows with their vectors in double precision: `vec`, or `pos` and `val` of dim dimensions, WIDE_ROWS at a time."""
    for whole in batches:
        for a in range(0, whole.num_rows, WIDE_ROWS if dim is not None else max(1, whole.num_rows)):
            b = whole.slice(a, WIDE_ROWS) if dim is not None else whole
            yield b, arrays.matrix(b.column("vec"), np.float64) if dim is None else arrays.wide(b.column("pos"), b.column("val"), dim, np.float64)


def partial_sums(df: DataFrame, c: np.ndarray, metric: str, dim: int | None = None) -> tuple[np.ndarray, np.ndarray, float]:
    """Sum of vectors and count of each cell, and the total cost. Each partition sends at most K rows."""
    spark = df.sparkSession
    shared = Shared(spark, Codebook(c, metric))
    k, d = c.shape

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cents = shared.get()[0]
        sums, counts, cost = np.zeros((k, d)), np.zeros(k, np.int64), np.zeros(k)
        for _, x in laid_out(batches, dim):
            i, dist = distance.nearest(x, cents, 1, metric)
            i = i[:, 0]
            order = np.argsort(i, kind="stable")
            cells, start = np.unique(i[order], return_index=True)
            sums[cells] += np.add.reduceat(x[order], start, axis=0)
            counts += np.bincount(i, minlength=k)
            cost += np.bincount(i, weights=dist[:, 0] ** 2 if metric == "l2" else dist[:, 0], minlength=k)
        live = np.flatnonzero(counts)
        if len(live):
            whole = np.concatenate([sums[live], counts[live, None], cost[live, None]], axis=1)
            yield pa.RecordBatch.from_arrays([pa.array(live.astype(np.int32)), arrays.lists(whole.ravel(), np.full(len(live), d + 2), pa.float64())], ["cell", "total"])

    @arrow_udf("array<double>")
    def added(rows: pa.Array) -> list[float]:
        return arrays.matrix(rows, np.float64).sum(0).tolist()

    # arrays of a cell are added whole, count and cost at their end: one row a cell reaches the driver
    parts = map_arrow(df.select("vec") if dim is None else df.select("pos", "val"), run, "cell int, total array<double>")
    sums, counts, cost = np.zeros((k, d)), np.zeros(k, np.int64), 0.0
    for r in parts.groupBy("cell").agg(added("total").alias("s")).collect():
        sums[r.cell], counts[r.cell], cost = r.s[:-2], int(r.s[-2]), cost + r.s[-1]
    return sums, counts, cost


def train(df: DataFrame, k: int, metric: str = "l2", sample: int | None = None, iters: int = 10, seed: int = 0, init: str = "spread", tol: float = 1e-4,
          spherical: bool | None = None, id_col: str = "id", vec_col: str = "vec", dim: int | None = None) -> Codebook:
    """Lloyd's k-means on a hash sample. Each round is one job: partial sums per partition, K rows to the driver.

    spherical (default for ip and cosine) keeps centroids at unit length. A cell that loses all rows is seeded anew beside
    the largest cell. dim: rows are sparse, (id, pos, val) of so many dimensions, and start spread."""
    if dim is not None and init != "spread":
        raise ValueError(f"sparse rows start spread, not by {init!r}")
    # 32-bit floats are widened in the workers: rows are kept and sent at half the size
    vec = [] if dim is not None else [F.col(vec_col).cast("array<float>" if dict(df.dtypes)[vec_col] == "array<float>" else "array<double>").alias("vec")]
    rows = _sample(df.select(F.col(id_col).cast("long").alias("id"), *(vec or ["pos", "val"])), sample, seed, "id").cache()
    try:
        n = rows.count()
        if not n:
            return Codebook(np.zeros((0, 0)), metric)
        spherical = metric != "l2" if spherical is None else spherical
        c = _init(rows, min(k, n), init, seed, metric, dim)
        last, counts = math.inf, np.zeros(len(c), np.int64)
        rng = np.random.default_rng(seed)
        for _ in range(iters):
            if spherical:
                c = c / np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-300)
            sums, counts, cost = partial_sums(rows, c, metric, dim)
            live = counts > 0
            c = np.where(live[:, None], sums / np.maximum(counts, 1)[:, None], c)
            for dead in np.flatnonzero(~live):
                big = int(counts.argmax())
                c[dead] = c[big] + rng.normal(scale=1e-3, size=c.shape[1]) * np.abs(c[big]).mean()
                counts[dead], counts[big] = counts[big] // 2, counts[big] - counts[big] // 2
            if last < math.inf and abs(last - cost) <= tol * abs(last):
                break
            last = cost
        if spherical:
            c = c / np.maximum(np.linalg.norm(c, axis=1, keepdims=True), 1e-300)
        return Codebook(c, metric, counts=counts)
    finally:
        rows.unpersist()


def train_mllib(df: DataFrame, k: int, iters: int = 10, seed: int = 0, vec_col: str = "vec") -> Codebook:
    """The same by Spark's own k-means, as a comparator."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    data = df.select(array_to_vector(F.col(vec_col).cast("array<double>")).alias("features"))
    model = KMeans(k=k, maxIter=iters, seed=seed).fit(data)
    return Codebook(np.array(model.clusterCenters()), "l2")


def train_tree(df: DataFrame, k1: int, k2: int, metric: str = "l2", sample: int | None = None, iters: int = 8, seed: int = 0, id_col: str = "id", vec_col: str = "vec") -> tuple[Codebook, np.ndarray]:
    """Two levels for a large K: k1 super cells, then k2 cells inside each, all super cells in parallel.

    Returns the flat codebook and the super cell of each centroid. A group is one super cell's share of the sample."""
    rows = _sample(df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<double>").alias("vec")), sample, seed, "id")
    top = train(rows, k1, metric, None, iters, seed)
    from relvec.operators.route import assign

    routed = assign(rows, top)

    def inner(t: pa.Table) -> pa.Table:
        t = t.sort_by("id").combine_chunks()
        x = arrays.matrix(t.column("vec"), np.float64)
        c = lloyd_numpy(x, min(k2, len(x)), metric, iters)
        return pa.table({"super": pa.array([t.column("cell_id")[0].as_py()] * len(c), pa.int32()), "centroid": arrays.lists(c.ravel(), np.full(len(c), c.shape[1]), pa.float64())})

    got = routed.groupBy("cell_id").applyInArrow(inner, "super int, centroid array<double>").collect()  # K rows
    got.sort(key=lambda r: (r.super, r.centroid))
    return Codebook(np.array([r.centroid for r in got]), metric), np.array([r.super for r in got])


def lloyd_numpy(x: np.ndarray, k: int, metric: str = "l2", iters: int = 8) -> np.ndarray:
    """Plain k-means of a block, started at evenly spread rows."""
    c = x[np.linspace(0, len(x) - 1, k).astype(int)].copy()
    for _ in range(iters):
        i = distance.block(x, c, metric).argmin(1)
        n = np.bincount(i, minlength=k)
        s = np.zeros_like(c)
        np.add.at(s, i, x)
        c = np.where(n[:, None] > 0, s / np.maximum(n, 1)[:, None], c)
    return c


def lloyd_sql(df: DataFrame, book: DataFrame, id_col: str = "id", vec_col: str = "vec") -> DataFrame:
    """One Lloyd step in plain DataFrame operators: (cell_id, centroid, n). For oracles and small codebooks."""
    from relvec.operators.route import assign_sql

    routed = assign_sql(df, book, id_col=id_col, vec_col=vec_col)
    values = routed.select("cell_id", F.posexplode(distance.doubles(vec_col)).alias("pos", "x"))
    mean = values.groupBy("cell_id", "pos").agg(F.avg("x").alias("m"), F.count("*").alias("n"))
    return mean.groupBy("cell_id").agg(F.array_sort(F.collect_list(F.struct("pos", "m"))).getField("m").alias("centroid"), F.max("n").alias("n"))


def drift(book: Codebook, df: DataFrame, id_col: str = "id", vec_col: str = "vec") -> DataFrame:
    """(metric, value): mean distance to the own centroid, empty cells, largest and median cell, and, where the codebook
    holds training counts, the total-variation distance of cell shares from them. Read it before reusing a codebook."""
    from relvec.operators.route import assign

    sizes = assign(df, book, id_col=id_col, vec_col=vec_col, with_dist=True).groupBy("cell_id").agg(F.count("*").alias("n"), F.sum("cell_dist").alias("d"))
    spark = df.sparkSession
    old = spark.createDataFrame([(int(c), float(n) / max(1, int(book.counts.sum()))) for c, n in zip(book.cell_ids, book.counts, strict=True)], "cell_id int, old double")
    total = sizes.agg(F.sum("n").alias("t"))
    joined = old.join(sizes, "cell_id", "left").crossJoin(F.broadcast(total))
    n = F.coalesce("n", F.lit(0))
    return joined.agg(
        (F.sum("d") / F.sum("n")).alias("mean_distance"), F.sum((n == 0).cast("double")).alias("empty_cells"), F.max(n).cast("double").alias("largest_cell"),
        F.percentile(n, F.lit(0.5)).alias("median_cell"), (F.sum(F.abs(n / F.col("t") - F.col("old"))) / 2).alias("share_shift"),
    ).select(F.explode(F.map_from_arrays(F.array(*[F.lit(c) for c in _DRIFT]), F.array(*_DRIFT))).alias("metric", "value"))


_DRIFT = ["mean_distance", "empty_cells", "largest_cell", "median_cell", "share_shift"]
