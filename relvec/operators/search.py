"""Probing packed indexes: pack queries per cell, join on the cell, search locally, merge the global top k.

The queries of a cell are gathered into one row (or rows of at most PACK queries and PACK_BYTES) before the join, so every
index payload crosses to Python once per chunk, not once per query. Index rows never move. By default the two sides are
merged: payloads lie sorted by cell already, and queries of any number and width can spill, where a hash table could not.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

from relvec.functions import arrays
from relvec.operators import localindex, route
from relvec.operators.codebook import Codebook
from relvec.session import map_arrow

PACK = 4096
#: Bytes of query vectors in one packed row.
PACK_BYTES = 8 << 20
#: Bytes of query vectors that `routed_blocks` puts side by side.
BLOCK_BYTES = 2 << 20
#: Bytes of payloads of one cell that are searched side by side.
BUNDLE_BYTES = 4 << 20
#: Packed queries up to this size (by a count at planning time) may be broadcast.
BROADCAST_QUERIES = 32 << 20
HIT = "array<struct<qid:long,id:long,dist:double,scanned:long>>"
_HIT_TYPE = pa.list_(pa.struct([("qid", pa.int64()), ("id", pa.int64()), ("dist", pa.float64()), ("scanned", pa.int64())]))


def pack_queries(expanded: DataFrame, chunk: int = PACK) -> DataFrame:
    """(cell_id, chunk, qids, qvecs): the queries of a cell side by side."""
    w = Window.partitionBy("cell_id").orderBy("qid")
    # as many queries as fit PACK_BYTES at the width of the first one of the cell
    chunk = F.least(F.lit(chunk), F.greatest(F.lit(1), F.floor(F.lit(PACK_BYTES) / (4 * F.greatest(F.lit(1), F.first(F.size("qvec")).over(w))))))
    numbered = expanded.select("cell_id", "qid", F.col("qvec").cast("array<float>").alias("qvec")).repartition("cell_id").withColumn("chunk", F.floor((F.row_number().over(w) - 1) / chunk))
    packed = numbered.groupBy("cell_id", "chunk").agg(F.sort_array(F.collect_list(F.struct("qid", "qvec"))).alias("q"))
    return packed.select("cell_id", "chunk", F.col("q.qid").alias("qids"), F.col("q.qvec").alias("qvecs"))


def _probe_bundles(k: int, params: dict):
    """Rows (payloads, qids, qvecs) -> hits, handed on after each row: a batch of rows holds the answers of one."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            payloads, qids, qvecs = (b.column(c) for c in ("payloads", "qids", "qvecs"))
            for i in range(b.num_rows):
                ids = np.asarray(qids[i].values)
                hit, d, _ = localindex.search_side_by_side([p.as_buffer() for p in payloads[i].values], arrays.matrix(qvecs[i].values, np.float64), k, **params)
                row, col = np.nonzero(hit >= 0)
                yield pa.RecordBatch.from_arrays([pa.array(ids[row]), pa.array(hit[row, col]), pa.array(d[row, col])], ["qid", "id", "dist"])

    return run


def probe_udf(k: int, params: dict, radius: float | None = None):
    """(payload, qids, qvecs) -> at most k hits for each query, or all hits within a radius."""

    @arrow_udf(HIT)
    def probe(it: Iterator[tuple[pa.Array, pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        for payloads, qids, qvecs in it:
            parts, lengths = [], []
            for i in range(len(payloads)):
                ids = np.asarray(qids[i].values)
                q = arrays.matrix(qvecs[i].values, np.float64)
                if radius is None:
                    hit, d, scanned = localindex.search(payloads[i].as_buffer(), q, k, **params)
                    ok = hit >= 0
                    rows, hit, d = np.nonzero(ok)[0], hit[ok], d[ok]
                else:
                    rows, hit, d, scanned = localindex.within(payloads[i].as_buffer(), q, radius, **params)
                parts.append((ids[rows], hit, d, np.full(len(rows), scanned // max(1, len(q)))))
                lengths.append(len(rows))
            cols = [np.concatenate(c) if parts else np.zeros(0) for c in zip(*parts, strict=True)] if parts else [np.zeros(0)] * 4
            flat = pa.StructArray.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.float64()), pa.array(cols[3], pa.int64())], names=["qid", "id", "dist", "scanned"])
            offs = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
            yield pa.ListArray.from_arrays(pa.array(offs), flat).cast(_HIT_TYPE)

    return probe


def probe(expanded: DataFrame, index: DataFrame, k: int, params: dict | None = None, strategy: str = "auto", chunk: int = PACK, explain_hits: bool = False,
          radius: float | None = None, by_segment: bool = False, bundle: bool = False) -> DataFrame:
    """(qid, id, dist) candidates, at most k for each query and segment, or all within a radius; with cell_id, seg_id, scanned, probe_rank and
    cell_dist beside when explain_hits is set. by_segment sends the queries of a cell to each of its segments, as the index
    lies by (cell, segment); its rows should be cheap to make twice, such as from stored cells. bundle searches segments of a
    cell side by side, up to BUNDLE_BYTES: queries cross once for all of them, and at most k of all their hits leave."""
    packed = pack_queries(expanded, chunk)
    on = ["cell_id"]
    if by_segment:
        on = ["cell_id", "seg_id"]
        packed = packed.join(index.select(*on).distinct(), "cell_id")
    if strategy == "broadcast":
        packed = F.broadcast(packed)
    elif strategy == "shuffle_hash":
        packed = packed.hint("shuffle_hash")
    elif strategy in ("auto", "sort_merge"):
        packed = packed.hint("merge")
    else:
        raise ValueError(f"strategy {strategy!r}")
    rows = index.select("cell_id", "seg_id", "payload")
    if bundle and not (by_segment or explain_hits) and radius is None:
        w = Window.partitionBy("cell_id").orderBy("seg_id").rowsBetween(Window.unboundedPreceding, 0)
        parts = rows.withColumn("seg_id", F.floor(F.sum(F.octet_length("payload")).over(w) / BUNDLE_BYTES).cast("int"))
        rows = parts.groupBy("cell_id", "seg_id").agg(F.collect_list("payload").alias("payloads"))
        return map_arrow(rows.join(packed, on).select("payloads", "qids", "qvecs"), _probe_bundles(k, params or {}), "qid long, id long, dist double")
    met = rows.join(packed, on)
    hits = met.select("cell_id", "seg_id", F.explode(probe_udf(k, params or {}, radius)("payload", "qids", "qvecs")).alias("h"))
    if not explain_hits:
        return hits.select("h.qid", "h.id", "h.dist")
    rows = hits.select("cell_id", "seg_id", "h.*")
    return rows.join(expanded.select("qid", "cell_id", "probe_rank", "cell_dist"), ["qid", "cell_id"])


def routed_blocks(queries: DataFrame, book: Codebook, nprobe: int, router: str = "auto") -> DataFrame:
    """(cell_id, m, qids, qvecs): the m queries of an Arrow batch that probe a cell side by side, as binaries of 32-bit floats. Vectors are
    repeated for each cell in this form only: no row, sort or list of the JVM holds them one by one."""
    made = route.Router(book, router, queries.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            ids, x = np.asarray(b.column("qid")).astype("<i8"), arrays.matrix(b.column("qvec"))
            own, _ = made(x.astype(np.float64), nprobe)
            step = max(1, min(PACK, BLOCK_BYTES // max(1, 4 * x.shape[1])))
            for cell in np.unique(own):
                rows = np.flatnonzero((own == cell).any(1))
                for a in range(0, len(rows), step):
                    some = rows[a : a + step]
                    yield pa.RecordBatch.from_arrays([pa.array([cell], pa.int32()), pa.array([len(some)], pa.int32()), pa.array([ids[some].tobytes()]), pa.array([x[some].astype("<f4").tobytes()])], ["cell_id", "m", "qids", "qvecs"])

    rows = queries.where(F.col("qvec").isNotNull()).select(F.col("qid").cast("long").alias("qid"), F.col("qvec").cast("array<float>").alias("qvec"))
    return map_arrow(rows, run, "cell_id int, m int, qids binary, qvecs binary")


def probe_blocks(blocks: DataFrame, index: DataFrame, k: int, params: dict | None = None) -> DataFrame:
    """(qid, id, dist) candidates, at most k for each query and segment, of queries packed by `routed_blocks`."""
    options = params or {}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                payload, qids, qvecs = (b.column(c)[i].as_buffer() for c in ("payload", "qids", "qvecs"))
                ids = np.frombuffer(qids, "<i8")
                hit, d, _ = localindex.search(payload, np.frombuffer(qvecs, "<f4").reshape(len(ids), -1), k, **options)
                row, col = np.nonzero(hit >= 0)
                yield pa.RecordBatch.from_arrays([pa.array(ids[row]), pa.array(hit[row, col]), pa.array(d[row, col])], ["qid", "id", "dist"])

    # the blocks are streamed: of a key, the merge holds the payloads of one cell
    met = blocks.select("cell_id", "qids", "qvecs").hint("merge").join(index.select("cell_id", "payload"), "cell_id")
    return map_arrow(met.select("payload", "qids", "qvecs"), run, "qid long, id long, dist double")


def merge_topk(candidates: DataFrame, k: int, dedupe: bool = False, keep: tuple[str, ...] = ()) -> DataFrame:
    """(qid, id, dist, rank): the k best of each query. The ranked filter becomes a partial limit before the exchange.

    dedupe drops further copies of an id, as when documents lie in several cells."""
    rows = candidates.select("qid", "id", "dist", *keep)
    if dedupe:
        rows = rows.groupBy("qid", "id").agg(F.min("dist").alias("dist"), *[F.min_by(c, "dist").alias(c) for c in keep])
    w = Window.partitionBy("qid").orderBy("dist", "id")
    return rows.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def run(queries: DataFrame, index: DataFrame, book: Codebook, k: int, nprobe: int = 50, router: str = "auto", params: dict | None = None, strategy: str = "auto", dedupe: bool = False,
        chunk: int = PACK, qid_col: str = "qid", vec_col: str = "qvec") -> DataFrame:
    """Search a packed index: expand, probe, merge."""
    expanded = route.expand(queries, book, nprobe, router, qid_col, vec_col)
    return merge_topk(probe(expanded, index, k, params, strategy, chunk, bundle=True), k, dedupe)


def strategy_for(n_queries: int, nprobe: int, dim: int, limit: int = BROADCAST_QUERIES) -> str:
    """broadcast while the expanded queries are small, else a merge join, which can spill."""
    return "broadcast" if n_queries * nprobe * (4 * dim + 24) <= limit else "sort_merge"


def within(expanded: DataFrame, index: DataFrame, radius: float, params: dict | None = None) -> DataFrame:
    """All candidates of the probed cells within the radius: the kernel drops the others, so only hits leave Python."""
    return probe(expanded, index, 1, params, radius=radius)


def _may_hold(bound, metric: str):
    """Whether a cell (cell_dist from the query, radius) can hold something within the bound."""
    if metric == "l2":
        return F.col("cell_dist") - F.col("radius") <= bound + 1e-6
    if metric == "cosine":
        angle = lambda c: F.acos(F.greatest(F.lit(-1.0), F.least(F.lit(1.0), 1 - c)))
        return angle(F.col("cell_dist")) - angle(F.col("radius")) <= angle(bound) + 1e-6
    raise ValueError(f"no triangle inequality for {metric!r}")


def reachable(expanded: DataFrame, queries: DataFrame, radii: DataFrame, radius: float, metric: str = "l2") -> DataFrame:
    """The probes whose cells can hold something within the radius, by the triangle inequality (of angles under cosine).
    radii: (cell_id, radius) as from `cell_radii`. What is left out holds no hit, so the search stays exact."""
    near = _may_hold(F.lit(float(radius)), metric)
    probes = expanded.select("qid", "probe_rank", "cell_id", "cell_dist").join(F.broadcast(radii), "cell_id").where(near).drop("radius")
    # vectors join again after the cut: before it there are as many probes as cells
    return probes.join(queries.select("qid", "qvec"), "qid")


def self_join(result: DataFrame, max_dist: float | None = None) -> DataFrame:
    """Unordered near pairs from a self search: (a, b, dist) with a < b, self hits dropped."""
    rows = result.where("qid <> id")
    if max_dist is not None:
        rows = rows.where(F.col("dist") <= max_dist)
    return rows.groupBy(F.least("qid", "id").alias("a"), F.greatest("qid", "id").alias("b")).agg(F.min("dist").alias("dist"))


def adaptive(queries: DataFrame, index: DataFrame, book: Codebook, radii: DataFrame, k: int, first: int = 2, most: int = 50, params: dict | None = None, router: str = "auto") -> DataFrame:
    """Stop at the cell that cannot improve: probe `first` cells, then only those of the rest whose distance less the
    cell's radius is not above the kth distance so far (triangle inequality; of angles under cosine). radii: (cell_id, radius)."""
    expanded = route.expand(queries, book, most, router)
    head = probe(expanded.where(F.col("probe_rank") <= first), index, k, params)
    bound = merge_topk(head, k).groupBy("qid").agg(F.when(F.count("*") >= k, F.max("dist")).alias("bound"))
    # as many probes as cells: no vectors here, they join again after the cut
    rest = expanded.where(F.col("probe_rank") > first).select("qid", "probe_rank", "cell_id", "cell_dist").join(F.broadcast(radii), "cell_id").join(bound, "qid", "left")
    useful = rest.where(F.col("bound").isNull() | _may_hold(F.col("bound"), book.metric)).select("qid", "probe_rank", "cell_id", "cell_dist")
    useful = useful.join(queries.select("qid", "qvec"), "qid")
    return merge_topk(head.unionByName(probe(useful, index, k, params)), k)


def cell_radii(assigned_with_dist: DataFrame) -> DataFrame:
    return assigned_with_dist.groupBy("cell_id").agg(F.max("cell_dist").alias("radius"))


def rerank(candidates: DataFrame, docs: DataFrame, queries: DataFrame, k: int, metric: str = "l2") -> DataFrame:
    """Exact distances for the candidates of a quantised search, by a second equi-join on id."""
    from relvec.functions import distance

    rows = candidates.select("qid", "id").distinct().join(docs.select("id", "vec"), "id").join(queries.select("qid", "qvec"), "qid")
    return merge_topk(rows.select("qid", "id", F.round(distance.column(metric, "qvec", "vec"), 12).alias("dist")), k)
