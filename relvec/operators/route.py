"""Routing: the nearest cell of each document, the nearest p cells of each query.

Routers: exact (one tiled matrix product), graph (a navigable graph over centroids), tree (nearest super cells, then their
children) and sql (cross join, for oracles). All keep the rows' other columns; `auto` takes the graph from GRAPH_FROM
cells on.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

from relvec.functions import arrays, distance
from relvec.operators.codebook import Codebook, Shared
from relvec.operators.graph import Graph
from relvec.session import ship

GRAPH_FROM = 50_000
PROBES = "array<struct<cell_id:int,cell_dist:double>>"
_PROBE_TYPE = pa.list_(pa.struct([("cell_id", pa.int32()), ("cell_dist", pa.float64())]))


class Router:
    """(cells, distances) of the p nearest cells of a block; built once on the driver."""

    def __init__(self, book: Codebook, router: str = "auto", spark=None, m: int = 16, ef_build: int = 64, ef_search: int = 64, supers: int | None = None, fan: int = 4):
        self.kind = ("graph" if book.k >= GRAPH_FROM else "exact") if router == "auto" else router
        if self.kind not in ("exact", "graph", "tree"):
            raise ValueError(f"router {router!r}")
        self.metric, self.ef, self.fan = book.metric, ef_search, fan
        self.shared = Shared(spark, book) if spark is not None else None
        self.local = None if spark is not None else (book.centroids, book.cell_ids)
        extra = None
        if self.kind == "graph":
            extra = Graph.build(book.centroids, book.metric, m, ef_build)
        elif self.kind == "tree":
            extra = _super_cells(book, supers)
        self.extra = spark.sparkContext.broadcast(extra) if spark is not None and extra is not None else extra

    def __call__(self, x: np.ndarray, p: int) -> tuple[np.ndarray, np.ndarray]:
        return self.counted(x, p)[:2]

    def counted(self, x: np.ndarray, p: int) -> tuple[np.ndarray, np.ndarray, int]:
        """With the distances that a graph computed, else 0."""
        work = 0
        cents, ids = self.shared.get() if self.shared is not None else self.local
        extra = getattr(self.extra, "value", self.extra)
        p = min(p, len(cents))
        if self.kind == "exact" or not p:
            i, d = distance.nearest(x, cents, p, self.metric, ids)
        elif self.kind == "graph":
            i, d, work = extra.search(x, p, max(self.ef, p))
        else:
            i, d = _tree_search(x, cents, ids, extra, p, self.fan, self.metric)
        return ids[i], d, work


def _super_cells(book: Codebook, supers: int | None) -> tuple[np.ndarray, np.ndarray]:
    from relvec.operators.codebook import lloyd_numpy

    k = supers or max(1, round(book.k**0.5))
    top = lloyd_numpy(np.asarray(book.centroids), min(k, book.k), book.metric, 8)
    return top, distance.block(book.centroids, top, book.metric).argmin(1)


def _tree_search(x, cents, ids, extra, p, fan, metric):
    """Children of the nearest super cells; wider where these hold fewer than p cells."""
    top, owner = extra
    sizes = np.bincount(owner, minlength=len(top))
    order = np.argsort(distance.block(x, top, metric), axis=1, kind="stable")
    reach = np.cumsum(sizes[order], axis=1)
    need = np.maximum(fan, (reach < p).sum(1) + 1)
    best_i, best_d = np.full((len(x), p), -1), np.full((len(x), p), np.inf)
    kids = [np.flatnonzero(owner == s) for s in range(len(top))]
    for s in range(len(top)):
        rows = np.flatnonzero(((order == s) & (np.arange(len(top)) < need[:, None])).any(1))
        if not len(rows) or not len(kids[s]):
            continue
        j, d = distance.nearest(x[rows], cents[kids[s]], min(p, len(kids[s])), metric, ids[kids[s]])
        i = np.concatenate([best_i[rows], kids[s][j]], 1)
        d = np.concatenate([best_d[rows], d], 1)
        pick = np.lexsort((i, d), axis=1)[:, :p]
        best_i[rows], best_d[rows] = np.take_along_axis(i, pick, 1), np.take_along_axis(d, pick, 1)
    return best_i, best_d


def probe_udf(router: Router, p: int):
    """Vector column -> array of (cell_id, cell_dist), nearest first."""

    @arrow_udf(PROBES)
    def route(it: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for col in it:
            n = len(col)
            if not n:
                yield pa.array([], _PROBE_TYPE)
                continue
            x = arrays.matrix(col, np.float64)
            cells, d = router(x, p)
            w = cells.shape[1]
            flat = pa.StructArray.from_arrays([pa.array(cells.ravel().astype(np.int32)), pa.array(d.ravel())], names=["cell_id", "cell_dist"])
            yield pa.ListArray.from_arrays(pa.array(np.arange(0, n * w + 1, max(w, 1), dtype=np.int32) if w else np.zeros(n + 1, np.int32)), flat)

    return route


def cell_udf(router: Router):
    """Vector column -> its nearest cell."""

    @arrow_udf("int")
    def route_cell(it: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for col in it:
            cells = router(arrays.matrix(col, np.float64), 1)[0] if len(col) else np.zeros((0, 1))
            yield pa.array(cells.ravel().astype(np.int32))

    return route_cell


def assign(df: DataFrame, book: Codebook, router: str = "auto", p: int = 1, with_dist: bool = False, id_col: str = "id", vec_col: str = "vec", **options) -> DataFrame:
    """df with cell_id (and cell_dist). p > 1 puts a document into several cells, one row each."""
    ship(df.sparkSession)
    made = Router(book, router, df.sparkSession, **options)
    cols = list(df.columns)
    if p == 1 and not with_dist:
        # never null: else a join on cell_id infers a filter on it, which is pushed below and routes every row again
        return df.select(*cols, F.coalesce(cell_udf(made)(vec_col), F.lit(-1)).alias("cell_id"))
    route = probe_udf(made, p)
    if p == 1:
        hit = df.withColumn("__probe", route(vec_col)[0])
    else:
        hit = df.withColumn("__probe", F.explode(route(vec_col)))
    return hit.select(*cols, F.coalesce("__probe.cell_id", F.lit(-1)).alias("cell_id"), *([F.col("__probe.cell_dist").alias("cell_dist")] if with_dist else []))


def expand(queries: DataFrame, book: Codebook, nprobe: int, router: str = "auto", qid_col: str = "qid", vec_col: str = "qvec", **options) -> DataFrame:
    """(qid, qvec, probe_rank, cell_id, cell_dist): one row for each of the nprobe cells of a query."""
    ship(queries.sparkSession)
    route = probe_udf(Router(book, router, queries.sparkSession, **options), nprobe)
    out = queries.select(F.col(qid_col).alias("qid"), F.col(vec_col).alias("qvec"), F.posexplode(route(vec_col)).alias("r", "probe"))
    return out.select("qid", "qvec", (F.col("r") + 1).alias("probe_rank"), "probe.cell_id", "probe.cell_dist")


def expand_sql(queries: DataFrame, book: DataFrame, nprobe: int, metric: str = "l2", qid_col: str = "qid", vec_col: str = "qvec") -> DataFrame:
    """The exact router in plain operators: cross join with the codebook and a ranked limit."""
    d = F.round(distance.column(metric, "qvec", "centroid"), 12)
    q = queries.select(F.col(qid_col).alias("qid"), F.col(vec_col).alias("qvec"))
    all_ = q.crossJoin(F.broadcast(book.select("cell_id", "centroid"))).withColumn("cell_dist", d)
    w = Window.partitionBy("qid").orderBy("cell_dist", "cell_id")
    return all_.withColumn("probe_rank", F.row_number().over(w)).where(F.col("probe_rank") <= nprobe).select("qid", "qvec", "probe_rank", "cell_id", "cell_dist")


def assign_sql(df: DataFrame, book: DataFrame, metric: str = "l2", id_col: str = "id", vec_col: str = "vec") -> DataFrame:
    """The nearest cell of each row in plain operators."""
    d = F.round(distance.column(metric, vec_col, "centroid"), 12)
    all_ = df.crossJoin(F.broadcast(book.select("cell_id", "centroid"))).withColumn("cell_dist", d)
    best = all_.groupBy(id_col).agg(F.min(F.struct("cell_dist", "cell_id")).alias("__b"))
    return df.join(best.select(id_col, F.col("__b.cell_id").alias("cell_id"), F.col("__b.cell_dist").alias("cell_dist")), id_col)
