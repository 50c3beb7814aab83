"""What the engine is measured against."""

from __future__ import annotations

import os
import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relvec.functions import arrays, distance
from relvec.operators import build, codebook, localindex, measure, route, search
from relvec.operators.codebook import Codebook
from relvec.session import map_arrow, stored

#: Bytes of vectors in a block of either side.
BLOCK_BYTES = 4 << 20
BLOCK_ROWS = 4096


def _blocks(df: DataFrame, id_col: str, vec_col: str) -> DataFrame:
    """(ids, vecs, n): rows of an Arrow batch side by side as binaries of a bounded size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if not b.num_rows:
                continue
            ids, x = np.asarray(b.column("id")).astype("<i8"), arrays.matrix(b.column("vec"))
            rows = max(1, min(BLOCK_ROWS, BLOCK_BYTES // max(1, 4 * x.shape[1])))
            for a in range(0, len(ids), rows):
                yield pa.RecordBatch.from_arrays([pa.array([ids[a : a + rows].tobytes()]), pa.array([x[a : a + rows].tobytes()]), pa.array([len(ids[a : a + rows])])], ["ids", "vecs", "n"])

    rows = df.where(F.col(vec_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).cast("array<float>").alias("vec"))
    return map_arrow(rows, run, "ids binary, vecs binary, n long")


def _block_pairs(queries: DataFrame, docs: DataFrame, keep_blocks: bool = False) -> DataFrame:
    """Blocks of documents met by blocks of queries. Query blocks are stored first, so the planner knows their size: small
    ones are broadcast, larger ones meet in a block product; none pass through the driver. keep_blocks stores those of documents
    too, which a block product else makes anew for each part of the queries, in workers beside those that search."""
    q = stored(_blocks(queries, "qid", "qvec"), "brute-queries").select(F.col("ids").alias("qids"), F.col("vecs").alias("qvecs"), F.col("n").alias("qn"))
    d = _blocks(docs, "id", "vec")
    return (stored(d, "brute-docs") if keep_blocks else d).crossJoin(q).select("ids", "vecs", "qids", "qvecs")


def _unpacked(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]]:
    for b in batches:
        for i in range(b.num_rows):
            ids, qids = (np.frombuffer(b.column(c)[i].as_buffer(), "<i8") for c in ("ids", "qids"))
            yield ids, *(np.frombuffer(b.column(c)[i].as_buffer(), "<f4").reshape(len(n), -1) for c, n in (("vecs", ids), ("qvecs", qids))), qids


#: Bytes of running answers that a task holds before it hands them on.
HELD_BYTES = 32 << 20


def _keep_best(k: int, unpacked, kernel):
    """A task keeps the k best so far of each query it met, which bound what later blocks need to measure, and hands them on
    when they pass HELD_BYTES and at its end. kernel: (queries, documents, ids, bound) -> (indices, -1 where none, and distances)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[bytes, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        size = 0

        def emit() -> Iterator[pa.RecordBatch]:
            for qids, at, d in held.values():
                row, col = np.nonzero(at["have"])
                yield pa.RecordBatch.from_arrays([pa.array(qids[row]), pa.array(at["id"][row, col]), pa.array(d[row, col])], ["qid", "id", "dist"])

        for ids, x, qq, qids in unpacked(batches):
            name = qids.tobytes()
            before = held.pop(name, None)
            if before is not None:
                size -= before[1].nbytes + before[2].nbytes
            full = before is not None and before[1].shape[1] == k
            bound = np.where(before[1]["have"][:, -1], before[2][:, -1], np.inf) if full else np.full(len(qids), np.inf)
            i, d = kernel(qq, x, ids, bound)
            at = np.zeros(i.shape, [("id", "<i8"), ("have", "?")])
            at["id"], at["have"] = ids[np.maximum(i, 0)], i >= 0
            if before is not None:
                at, d = np.concatenate([before[1], at], 1), np.concatenate([before[2], d], 1)
                order = np.lexsort((at["id"], d, ~at["have"]), axis=1)[:, :k]
                at, d = np.take_along_axis(at, order, 1), np.take_along_axis(d, order, 1)
            held[name] = (qids.copy(), at, d)
            size += at.nbytes + d.nbytes
            if size > HELD_BYTES:
                yield from emit()
                held, size = {}, 0
        yield from emit()

    return run


def brute_force(queries: DataFrame, docs: DataFrame, k: int, metric: str = "l2", keep_blocks: bool = False) -> DataFrame:
    """Exact search: blocks of queries meet blocks of documents."""
    run = _keep_best(k, _unpacked, lambda q, x, ids, bound: distance.nearest(q, x, k, metric, ids, bound=bound))
    return search.merge_topk(map_arrow(_block_pairs(queries, docs, keep_blocks), run, "qid long, id long, dist double"), k)


#: Rows of a sparse block; a block of documents is laid out in full while it is searched, SPARSE_ROWS * dim * 4 bytes.
SPARSE_ROWS = 1024
SPARSE = ["ids", "pos", "val", "many"]


def _sparse_block(b: pa.RecordBatch) -> list[pa.Array]:
    """ids, pos, val, many of rows (id, pos, val) side by side, each as one binary."""
    cols = (np.asarray(b.column("id")).astype("<i8"), np.asarray(b.column("pos").flatten()).astype("<i4"), np.asarray(b.column("val").flatten()).astype("<f4"), np.asarray(b.column("pos").value_lengths()).astype("<i4"))
    return [pa.array([c.tobytes()]) for c in cols]


def _sparse_blocks(df: DataFrame) -> DataFrame:
    """(ids, pos, val, many): sparse rows (id, pos, val) side by side."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, SPARSE_ROWS):
                yield pa.RecordBatch.from_arrays(_sparse_block(batch.slice(at, SPARSE_ROWS)), SPARSE)

    return map_arrow(df.select("id", "pos", "val"), run, "ids binary, pos binary, val binary, many binary")


def _sparse_routed(df: DataFrame, book: Codebook, dim: int, p: int) -> DataFrame:
    """(cell_id, n, ids, pos, val, many): the rows of an Arrow batch that go to a cell side by side, at most SPARSE_ROWS; each row goes to its p nearest cells."""
    router = route.Router(book, spark=df.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            own = np.concatenate([router(x, p)[0] for _, x in codebook.laid_out([batch], dim)])
            for cell in np.unique(own):
                rows = np.flatnonzero((own == cell).any(1))
                for a in range(0, len(rows), SPARSE_ROWS):
                    b = batch.take(pa.array(rows[a : a + SPARSE_ROWS]))
                    yield pa.RecordBatch.from_arrays([pa.array([cell], pa.int32()), pa.array([b.num_rows], pa.int32()), *_sparse_block(b)], ["cell_id", "n", *SPARSE])

    return map_arrow(df.select("id", "pos", "val"), run, "cell_id int, n int, ids binary, pos binary, val binary, many binary")


def sparse_cells(docs: DataFrame, book: Codebook, dim: int) -> DataFrame:
    """(cell_id, n, ids, pos, val, many): sparse rows (id, pos, val) routed to their nearest cell, segments of at most SPARSE_ROWS of a cell."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cell, held, many = None, [], 0

        def emit() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([cell], pa.int32()), pa.array([many], pa.int32()), *[pa.array([b"".join(h[i] for h in held)]) for i in range(len(SPARSE))]], ["cell_id", "n", *SPARSE])

        for b in batches:
            for r in b.to_pylist():
                if held and (r["cell_id"] != cell or many + r["n"] > SPARSE_ROWS):
                    yield emit()
                    held, many = [], 0
                cell, many = r["cell_id"], many + r["n"]
                held.append([r[c] for c in SPARSE])
        if held:
            yield emit()

    parts = _sparse_routed(docs, book, dim, 1).repartition("cell_id").sortWithinPartitions("cell_id")
    return map_arrow(parts, run, "cell_id int, n int, ids binary, pos binary, val binary, many binary")


def sparse_probe(queries: DataFrame, index: DataFrame, book: Codebook, k: int, dim: int, nprobe: int) -> DataFrame:
    """Candidates of sparse queries (id, pos, val) in their nprobe nearest cells of an index of `sparse_cells`, by cosine."""
    packed = _sparse_routed(queries, book, dim, nprobe).select("cell_id", *[F.col(c).alias("q" + c) for c in SPARSE])
    return _sparse_met(index.join(packed.hint("merge"), "cell_id"), k, dim)


def sparse_work(queries: DataFrame, index: DataFrame, book: Codebook, dim: int, nprobe: int) -> DataFrame:
    """(scanned_per_query) of `sparse_probe`, which measures every row of the cells probed."""
    probes = _sparse_routed(queries, book, dim, nprobe).groupBy("cell_id").agg(F.sum("n").alias("m"))
    return measure.work_of_cells(probes, index, queries)


def sparse_cosine(queries: DataFrame, docs: DataFrame, k: int, dim: int, keep_blocks: bool = False) -> DataFrame:
    """Exact search by cosine of sparse rows (id, pos, val) of dim dimensions, none without values: of a block of documents only the dimensions
    that a query has are read. Single precision leaves out what is surely further than the kth; the rest is measured in double."""
    q = stored(_sparse_blocks(queries), "sparse-queries").select(*[F.col(c).alias("q" + c) for c in SPARSE])
    d = _sparse_blocks(docs)
    return search.merge_topk(_sparse_met((stored(d, "sparse-docs") if keep_blocks else d).crossJoin(q), k, dim), k)


def _sparse_met(met: DataFrame, k: int, dim: int) -> DataFrame:
    """(qid, id, dist): at most k candidates of each query from blocks of documents beside blocks of queries."""

    def unpacked(batches: Iterator[pa.RecordBatch]):
        last = (None, None)
        for b in batches:
            for i in range(b.num_rows):
                ids, pos, val, many, qids, qpos, qval, qmany = (np.frombuffer(b.column(s + c)[i].as_buffer(), t) for s in ("", "q") for c, t in zip(SPARSE, ("<i8", "<i4", "<f4", "<i4"), strict=True))
                if last[0] != (name := ids.tobytes()):
                    row = np.repeat(np.arange(len(ids)), many)
                    wide = np.zeros((dim, len(ids)), np.float32)
                    wide[pos, row] = val
                    last = (name, (wide, np.sqrt(np.bincount(row, val.astype(np.float64) ** 2, len(ids)))))
                yield ids.copy(), last[1], (qpos, qval, np.concatenate([[0], np.cumsum(qmany)])), qids

    def kernel(query, doc, ids, bound):
        (pos, val, ends), (wide, norm) = query, doc
        w = min(k, len(ids))
        at, d = np.full((len(ends) - 1, w), -1), np.full((len(ends) - 1, w), np.inf)
        for r in range(len(ends) - 1):
            p, v = pos[ends[r] : ends[r + 1]], val[ends[r] : ends[r + 1]]
            part = wide[p]
            # rows are of unit length but for rounding to 32 bits
            rough = 1 - v @ part
            slack = np.float32((len(p) + 16) * 2.4e-7)
            edge = np.float32(bound[r]) + slack
            if w < len(ids):
                edge = min(edge, np.partition(rough, w - 1)[w - 1] + 2 * slack)
            some = np.flatnonzero(rough <= edge)
            v = v.astype(np.float64)
            far = np.round(1 - (v @ part[:, some].astype(np.float64)) / (np.sqrt(v @ v) * norm[some]), 12)
            order = np.lexsort((ids[some], far))[:w]
            at[r, : len(order)], d[r, : len(order)] = some[order], far[order]
        return at, d

    return map_arrow(met.select(*SPARSE, *["q" + c for c in SPARSE]), _keep_best(k, unpacked, kernel), "qid long, id long, dist double")


def count_within(queries: DataFrame, docs: DataFrame, radius: float, metric: str = "l2") -> DataFrame:
    """(qid, n, nearest) of the queries with documents nearer than the radius, to twelve decimals: blocks meet blocks, products in
    single precision count the pairs that are surely within, and those near the limit are measured by direct difference."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for ids, x, qq, qids in _unpacked(batches):
            screen, n = distance.Screen(qq, x, metric), np.zeros(len(qids), np.int64)
            limit = np.full(len(qids), radius)
            for a in range(0, len(qids), 1024):
                sure, edge = (screen.limit(limit[a : a + 1024], a, side)[:, None] for side in (-1, 1))
                v = screen.values(a, a + 1024, 0, len(x))
                inside = v < sure
                n[a : a + 1024] += inside.sum(1)
                i, j = np.nonzero(~inside & ~(v > edge))
                i = i[distance.pairs(qq[a : a + 1024], x, i, j, metric) < radius]
                n[a : a + 1024] += np.bincount(i, minlength=len(v))
            some = np.flatnonzero(n)
            _, d = distance.nearest(qq[some], x, 1, metric, ids)
            yield pa.RecordBatch.from_arrays([pa.array(qids[some]), pa.array(n[some]), pa.array(d.ravel())], ["qid", "n", "nearest"])

    found = map_arrow(_block_pairs(queries, docs), run, "qid long, n long, nearest double")
    return found.groupBy("qid").agg(F.sum("n").alias("n"), F.min("nearest").alias("nearest"))


def brute_force_sql(queries: DataFrame, docs: DataFrame, k: int, metric: str = "l2", keep: tuple[str, ...] = ()) -> DataFrame:
    """Exact search as a cross join and a ranked limit: slow, all in the JVM, the same in any SQL engine."""
    d = F.round(distance.column(metric, "qvec", "vec"), 12)
    rows = queries.select("qid", "qvec").crossJoin(docs.select("id", "vec", *keep)).select("qid", "id", d.alias("dist"), *keep)
    return search.merge_topk(rows, k, keep=keep)


def broadcast_scan(queries: DataFrame, docs: DataFrame, k: int, shards: int = 8, index_type: str = "FLAT", metric: str = "l2", params: dict | None = None) -> DataFrame:
    """Every query visits every shard of an arbitrary (hash) partition: m * S messages, all vectors scanned."""
    sharded = docs.select("id", "vec").withColumn("cell_id", F.pmod(F.xxhash64("id"), F.lit(shards)).cast("int"))
    index = build.cells(sharded, index_type, metric, params=params)
    every = queries.select("qid", "qvec").withColumn("cell_id", F.explode(F.sequence(F.lit(0), F.lit(shards - 1)))).withColumn("probe_rank", F.col("cell_id") + 1).withColumn("cell_dist", F.lit(0.0))
    return search.merge_topk(search.probe(every, index, k, params), k)


def shuffle_scan(queries: DataFrame, docs: DataFrame, k: int, partitions: int = 8, metric: str = "l2") -> DataFrame:
    """Raw vectors are exchanged in full before they are scanned."""
    return brute_force(queries, docs.repartition(partitions, "id"), k, metric)


def sampled_truth(queries: DataFrame, docs: DataFrame, k: int, fraction: float, metric: str = "l2", seed: int = 3) -> DataFrame:
    """Exact answers for a hash sample of the queries."""
    h = F.pmod(F.xxhash64(F.lit(seed), "qid"), F.lit(1_000_000)) < int(fraction * 1_000_000)
    return brute_force(queries.where(h), docs, k, metric)


class Monolith:
    """One process, same centroids, same kernels: the control for what distribution costs or loses."""

    def __init__(self, book: Codebook, index_type: str = "FLAT", cap: int | None = None, folder: str | None = None, **params):
        """folder: payloads become mapped files there."""
        self.book, self.type, self.cap, self.folder, self.params = book, index_type, cap, folder, params
        self.payloads: dict[int, list[bytes]] = {}

    def fit(self, ids: np.ndarray, x: np.ndarray) -> Monolith:
        ids, x = np.asarray(ids, np.int64), np.asarray(x, np.float32)
        own, _ = distance.nearest(x, self.book.centroids, 1, self.book.metric, self.book.cell_ids)
        return self.fit_routed(ids, x, own[:, 0])

    def fit_routed(self, ids: np.ndarray, x: np.ndarray, own: np.ndarray) -> Monolith:
        for c in np.unique(own):
            rows = np.flatnonzero(own == c)
            rows = rows[np.argsort(ids[rows], kind="stable")]
            cap = self.cap or len(rows)
            cell = int(self.book.cell_ids[c])
            self.payloads[cell] = [self._kept(localindex.fit(self.type, ids[rows[a : a + cap]], x[rows[a : a + cap]], self.book.metric, **self.params), f"{self.type}-{cell}-{a}") for a in range(0, len(rows), cap)]
        return self

    def _kept(self, payload: bytes, name: str):
        if self.folder is None:
            return payload
        with open(os.path.join(self.folder, name), "wb") as out:
            out.write(payload)
        return np.memmap(out.name, np.uint8, "r")

    def search(self, q: np.ndarray, k: int, nprobe: int, **params) -> tuple[np.ndarray, np.ndarray]:
        cells, _ = distance.nearest(np.asarray(q, np.float64), self.book.centroids, min(nprobe, self.book.k), self.book.metric, self.book.cell_ids)
        out_i, out_d = np.full((len(q), k), -1), np.full((len(q), k), np.inf)
        for c in np.unique(cells):
            rows = np.flatnonzero((cells == c).any(1))
            for payload in self.payloads.get(int(self.book.cell_ids[c]), []):
                i, d, _ = localindex.search(payload, q[rows], k, **params)
                i, d = np.concatenate([out_i[rows], i], 1), np.concatenate([out_d[rows], d], 1)
                order = np.lexsort((i, d), axis=1)[:, :k]
                out_i[rows], out_d[rows] = np.take_along_axis(i, order, 1), np.take_along_axis(d, order, 1)
        return out_i, out_d


#: Queries that one process holds answers for at a time.
MONOLITH_QUERIES = 16_384


def one_process(queries: DataFrame, docs: DataFrame, book: Codebook, kinds: tuple[str, ...], k: int, nprobe: int) -> DataFrame:
    """(kind, qid, id, dist, rank) of a Monolith of each kind. The one process is a task's, not the driver's: it takes the
    documents in order of id, then the queries. Vectors and payloads are mapped files, so its memory grows by twelve bytes a document."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        with tempfile.TemporaryDirectory(prefix="relvec-one-") as folder:
            yield from _one_process(batches, folder, book, kinds, k, nprobe)

    sides = [df.where(F.col(v).isNotNull()).select(F.lit(s).alias("side"), F.col(i).cast("long").alias("id"), F.col(v).cast("array<float>").alias("vec")) for s, (df, i, v) in enumerate(((docs, "id", "vec"), (queries, "qid", "qvec")))]
    rows = sides[0].unionByName(sides[1]).repartition(1).sortWithinPartitions("side", "id")
    return map_arrow(rows, run, "kind string, qid long, id long, dist double, rank int")


def _one_process(batches: Iterator[pa.RecordBatch], folder: str, book: Codebook, kinds: tuple[str, ...], k: int, nprobe: int) -> Iterator[pa.RecordBatch]:
    monoliths: list[Monolith] = []
    ids, own, held, many = [], [], [], 0
    vecs = open(os.path.join(folder, "vecs"), "wb")  # noqa: SIM115

    def fitted() -> list[Monolith]:
        vecs.close()
        n = sum(map(len, ids))
        if not n:
            return [Monolith(book, kind) for kind in kinds]
        x = np.memmap(vecs.name, np.float32, "r").reshape(n, -1)
        return [Monolith(book, kind, folder=folder).fit_routed(np.concatenate(ids), x, np.concatenate(own)) for kind in kinds]

    def answers() -> Iterator[pa.RecordBatch]:
        qids, q = np.concatenate([h[0] for h in held]), np.concatenate([h[1] for h in held])
        for mono in monoliths:
            i, d = mono.search(q, k, nprobe)
            row, col = np.nonzero(i >= 0)
            yield pa.RecordBatch.from_arrays([pa.array([mono.type] * len(row)), pa.array(qids[row]), pa.array(i[row, col]), pa.array(d[row, col]), pa.array((col + 1).astype(np.int32))], ["kind", "qid", "id", "dist", "rank"])

    for batch in batches:
        side = np.asarray(batch.column("side"))
        for s in (0, 1):
            mask = pa.array(side == s)
            some, x = np.asarray(batch.column("id").filter(mask)), arrays.matrix(batch.column("vec").filter(mask))
            if not len(some):
                continue
            if s == 0:
                vecs.write(x.tobytes())
                ids.append(some.copy())
                own.append(distance.nearest(x, book.centroids, 1, book.metric, book.cell_ids)[0][:, 0].astype(np.int32))
                continue
            monoliths = monoliths or fitted()
            held.append((some.copy(), x.copy()))
            many += len(some)
            if many >= MONOLITH_QUERIES:
                yield from answers()
                held, many = [], 0
    if many:
        yield from answers()
