"""Exact top-k search among all rows, by dual-tree traversal of cover trees.

Vectors are normalised; the score is the cosine and distances are Euclidean between unit vectors, which order alike.
Queries are the rows whose id is divisible by `every`; they are searched against all rows.

Top level: pivots chosen far apart from a hash sample are the cover's upper nodes; each vector goes to its nearest
pivot, and nodes over `group` vectors are split by hash under the same centre. Each node is packed once, with a local
cover tree over its vectors: children lie within half the covering radius of their centre, centres further apart than
that. Queries are packed in nodes of their own in the same way. Round one searches for each query node the data node with the
nearest centre. Each later round takes a share of the data nodes, chosen by hash and GROWTH times as large as all before,
and leaves out the node pairs whose centre distance minus both covering radii is beyond the worst kth score of the query
node so far. Both local trees are walked together with the same rule at every pair of tree nodes. Leaves meet in one
32-bit matrix product; what comes near the kth score is scored anew in 64 bits.

Disk: vectors move once, to their nodes. Rounds read packed nodes in place (a cartesian product of the two stored tables) and
exchange only scores that beat the kth score of the rounds before: about GROWTH * k of a query and round.

Nothing is approximate: a pair is pruned only if no member can enter a top k. Scores equal to nine decimals tie and the
smaller id wins.

Defined cases: as in `collisions.clean_vectors` for unusable vectors, null and repeated ids; a vector is never its own
neighbour; fewer than k others give fewer rows; empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from relvec.llm.collisions import clean_vectors
from relvec.llm import textops as tx
from relvec.session import stored

K, GROUP, LEAF, MAX_PIVOTS = 10, 4096, 128, 1024
QUERY_GROUP, GROWTH = 2048, 8
SLACK = 1e-9
SCHEMA = "query_id long, vec_id long, score double, rank int"
_PACK = "node long, ids binary, vecs binary, tree binary, n int, center array<double>, radius double"


def build_tree(x: np.ndarray, leaf: int = LEAF) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """A row order, and tree nodes as (start, end, first child, children) with (radius, centre row) beside.

    Rows of a node are contiguous in that order and the centre is one of them. A node whose half-radius cover would
    need more than an eighth of its rows as centres has no structure to use and stays a leaf."""
    order = np.arange(len(x))
    spans, balls = [], []

    def add(start: int, end: int, center: int) -> int:
        d = np.linalg.norm(x[order[start:end]] - x[center], axis=1)
        spans.append([start, end, 0, 0])
        balls.append((float(d.max()) if len(d) else 0.0, center))
        return len(spans) - 1

    todo = [add(0, len(x), 0)] if len(x) else []
    while todo:
        at = todo.pop()
        start, end = spans[at][:2]
        radius, center = balls[at]
        n = end - start
        if n <= leaf or radius < 1e-12:
            continue
        rows = order[start:end]
        near = np.linalg.norm(x[rows] - x[center], axis=1)
        owner, centers = np.zeros(n, np.int64), [center]
        while near.max() > radius / 2 and len(centers) <= n // 8:
            c = rows[int(near.argmax())]
            d = np.linalg.norm(x[rows] - x[c], axis=1)
            closer = d < near
            owner[closer], near[closer] = len(centers), d[closer]
            centers.append(c)
        if near.max() > radius / 2 or len(centers) == 1:
            continue
        order[start:end] = rows[np.argsort(owner, kind="stable")]
        sizes = np.bincount(owner, minlength=len(centers))
        first, pos = len(spans), start
        for c, s in zip(centers, sizes, strict=True):
            todo.append(add(pos, pos + int(s), int(c)))
            pos += int(s)
        spans[at][2:] = [first, len(centers)]
    spans = np.array(spans, np.int64).reshape(-1, 4)
    place = np.empty(len(x), np.int64)
    place[order] = np.arange(len(x))
    centers = np.array([place[c] for _, c in balls], np.int64)
    tree = np.concatenate([spans, centers[:, None]], axis=1)
    return order, tree, np.array([r for r, _ in balls])


class Side:
    """A packed node: ids and unit vectors in tree order, and its tree. kind: the type of the packed vectors' elements."""

    def __init__(self, ids: bytes, vecs: bytes, tree: bytes, n: int, kind: type = np.float64):
        self.ids = np.frombuffer(ids, np.int64)
        self.x = unit(np.frombuffer(vecs, kind).reshape(n, -1))
        self.short = self.x.astype(np.float32)
        t = np.frombuffer(tree, np.float64).reshape(-1, 6)
        self.spans, self.radius = t[:, :5].astype(np.int64), t[:, 5]
        self.centers = self.x[self.spans[:, 4]]


def unit(x: np.ndarray) -> np.ndarray:
    x = x.astype(np.float64)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


class Best:
    """The k best of each query so far, scores rounded to nine decimals. bound: scores that a query's kth has reached elsewhere."""

    def __init__(self, n: int, k: int, bound: np.ndarray | None = None):
        self.k = k
        self.score = np.full((n, k), -np.inf)
        self.id = np.full((n, k), np.iinfo(np.int64).max)
        self.bound = np.full(n, -np.inf) if bound is None else bound

    def least(self, a: int, b: int) -> np.ndarray:
        """The score that a new neighbour must reach, for a run of queries."""
        return np.maximum(self.score[a:b, -1], self.bound[a:b]) - SLACK

    def reach(self, a: int, b: int) -> float:
        """The distance that holds the worst kth score of a run of queries."""
        worst = self.least(a, b).min()
        return math.inf if worst == -np.inf else math.sqrt(max(0.0, 2 - 2 * worst)) + SLACK

    def take(self, a: int, row: np.ndarray, d_ids: np.ndarray, s: np.ndarray) -> None:
        """Pairs of a query, counted from a, and a neighbour, with their scores."""
        if not len(row):
            return
        hit = np.unique(row)
        old = np.repeat(hit, self.k)
        r = np.concatenate([row, old])
        sc = np.concatenate([np.round(s, 9), self.score[a + hit].ravel()])
        ids = np.concatenate([d_ids, self.id[a + hit].ravel()])
        order = np.lexsort((ids, -sc, r))
        r, sc, ids = r[order], sc[order], ids[order]
        begin = np.searchsorted(r, hit)
        pick = (begin[:, None] + np.arange(self.k)).ravel()
        self.score[a + hit] = sc[pick].reshape(-1, self.k)
        self.id[a + hit] = ids[pick].reshape(-1, self.k)


def meet(q: Side, d: Side, a: int, b: int, c: int, e: int, best: Best) -> None:
    """All pairs of the queries from a to b and the vectors from c to e."""
    least = best.least(a, b)
    if np.isfinite(least).all():
        # products of unit vectors in 32 bits are off by less than this
        near = q.short[a:b] @ d.short[c:e].T >= (least - (q.x.shape[1] + 8) * 2.0**-23).astype(np.float32)[:, None]
        row, col = np.nonzero(near)
        few = len(row) <= near.size >> 4
        s = np.einsum("ij,ij->i", q.x[a + row], d.x[c + col]) if few else (q.x[a:b] @ d.x[c:e].T)[row, col]
        keep = s >= least[row]
        row, col, s = row[keep], col[keep], s[keep]
    else:
        whole = q.x[a:b] @ d.x[c:e].T
        row, col = np.nonzero(whole >= least[:, None])
        s = whole[row, col]
    keep = q.ids[a + row] != d.ids[c + col]
    best.take(a, row[keep], d.ids[c + col[keep]], s[keep])


def dual_search(q: Side, d: Side, best: Best) -> int:
    """Walk both trees; returns how many vector pairs were compared."""
    work = 0
    stack = [(0, 0, max(0.0, float(np.linalg.norm(q.centers[0] - d.centers[0])) - q.radius[0] - d.radius[0]))]
    while stack:
        i, j, low = stack.pop()
        qa, qb, qc, qn, _ = q.spans[i]
        da, db, dc, dn, _ = d.spans[j]
        if low > best.reach(qa, qb):
            continue
        if not qn and not dn:
            for a in range(qa, qb, 1024):
                for c in range(da, db, 512):
                    meet(q, d, a, min(a + 1024, qb), c, min(c + 512, db), best)
            work += int((qb - qa) * (db - da))
            continue
        if dn and (not qn or d.radius[j] >= q.radius[i]):
            kids = np.arange(dc, dc + dn)
            gap = np.linalg.norm(d.centers[kids] - q.centers[i], axis=1) - d.radius[kids] - q.radius[i]
            pairs = [(i, int(k), max(0.0, float(g))) for k, g in zip(kids, gap, strict=True)]
        else:
            kids = np.arange(qc, qc + qn)
            gap = np.linalg.norm(q.centers[kids] - d.centers[j], axis=1) - q.radius[kids] - d.radius[j]
            pairs = [(int(k), j, max(0.0, float(g))) for k, g in zip(kids, gap, strict=True)]
        stack.extend(sorted(pairs, key=lambda p: -p[2]))
    return work


def choose_pivots(x: np.ndarray, most: int) -> np.ndarray:
    """Farthest-first centres of a sample."""
    if not len(x):
        return x
    centers, near = [0], np.linalg.norm(x - x[0], axis=1)
    while len(centers) < most and near.max() > 1e-12:
        centers.append(int(near.argmax()))
        near = np.minimum(near, np.linalg.norm(x - x[centers[-1]], axis=1))
    return x[centers]


def pack_nodes(clean: DataFrame, n: int, group: int, leaf: int, kind: type) -> DataFrame:
    """One row for each node: its vectors in tree order and its tree."""
    spark = clean.sparkSession
    count = max(1, min(MAX_PIVOTS, -(-n // group)))
    sample = clean.orderBy(F.xxhash64("id"), "id").limit(8 * count).select("v").collect()  # at most 8 * MAX_PIVOTS rows
    pivots = spark.sparkContext.broadcast(choose_pivots(unit(np.array([r.v for r in sample])), count))

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = pivots.value
        for batch in batches:
            if batch.num_rows:
                v = unit(np.asarray(batch.column("v").flatten()).reshape(batch.num_rows, -1))
                yield pa.RecordBatch.from_arrays([batch.column("id"), batch.column("v"), pa.array(np.argmax(v @ p.T, axis=1).astype(np.int64))], ["id", "v", "pivot"])

    routed = tx.map_arrow(clean, assign, T.StructType([*clean.schema.fields, T.StructField("pivot", T.LongType())]))
    parts = routed.groupBy("pivot").agg(F.ceil(F.count("*") / group).alias("parts"))  # at most MAX_PIVOTS rows
    noded = routed.join(F.broadcast(parts), "pivot").select(
        (F.col("pivot") * 2**40 + F.pmod(F.xxhash64("id"), F.col("parts"))).alias("node"), "id", "v"
    )

    def pack(t: pa.Table) -> pa.Table:
        t = t.sort_by("id").combine_chunks()
        ids = np.asarray(t.column("id"))
        raw = np.asarray(t.column("v").combine_chunks().flatten()).astype(kind).reshape(len(ids), -1)
        v = unit(raw)
        order, tree, radius = build_tree(v, leaf)
        raw, ids = np.ascontiguousarray(raw[order]), np.ascontiguousarray(ids[order])
        flat = np.concatenate([tree.astype(float), radius[:, None]], axis=1)
        return pa.table(
            {"node": t.column("node").slice(0, 1), "ids": [ids.tobytes()], "vecs": [raw.tobytes()], "tree": [flat.tobytes()], "n": pa.array([len(ids)], pa.int32()),
             "center": [v[order[tree[0, 4]]].tolist()], "radius": [float(radius[0])]}
        )

    return noded.groupBy("node").applyInArrow(pack, _PACK)


def _kth(r: dict, k: int) -> Best:
    """An empty list of best for a packed query node, with the kth scores found before."""
    ids = np.frombuffer(r["ids"], np.int64)
    bound = np.full(len(ids), -np.inf)
    if r["kth"]:
        order = np.argsort(ids)
        bound[order[np.searchsorted(ids[order], [x["query_id"] for x in r["kth"]])]] = [x["score"] for x in r["kth"]]
    return Best(len(ids), k, bound)


def _emit(q: int, side: Side, best: Best) -> pa.RecordBatch:
    # a kth score of before may have been beaten by less than k here: only what reaches it counts
    ok = (best.score > -np.inf) & (best.score >= best.bound[:, None] - SLACK)
    rows, _ = np.nonzero(ok)
    cols = [pa.array(np.full(len(rows), q, np.int64)), pa.array(side.ids[rows]), pa.array(best.id[ok]), pa.array(best.score[ok])]
    return pa.RecordBatch.from_arrays(cols, ["q", "query_id", "vec_id", "score"])


def topk(vectors: DataFrame, k: int = K, id_col: str = "vec_id", vec_col: str = "embedding", group: int = GROUP, leaf: int = LEAF, every: int = 1) -> DataFrame:
    """(query_id, vec_id, score, rank): the k nearest others of every vector whose id is divisible by `every`."""
    clean = clean_vectors(vectors, id_col, vec_col)
    kind = np.float32 if isinstance(clean.schema["v"].dataType.elementType, T.FloatType) else np.float64
    asked = clean.where(F.pmod("id", F.lit(every)) == 0)
    n, asking = clean.agg(F.count("*"), F.count_if(F.pmod("id", F.lit(every)) == 0)).first()
    if not asking:
        return vectors.sparkSession.createDataFrame([], SCHEMA)
    nodes = stored(pack_nodes(clean, n, group, leaf, kind), "cover-nodes")
    sides = nodes if every == 1 else stored(pack_nodes(asked, asking, min(group, QUERY_GROUP), leaf, kind), "cover-queries")
    sides = sides.withColumnsRenamed({"node": "q", "center": "qc", "radius": "qr"})
    data = nodes.select("node", F.col("ids").alias("d_ids"), F.col("vecs").alias("d_vecs"), F.col("tree").alias("d_tree"), F.col("n").alias("d_n"), F.col("center").alias("dc"), F.col("radius").alias("dr"))
    gap = F.sqrt(F.aggregate(F.zip_with("qc", "dc", lambda a, b: (a - b) * (a - b)), F.lit(0.0), lambda s, v: s + v))
    home = sides.select("q", "qc").crossJoin(data.select("node", "dc")).groupBy("q").agg(F.min_by("node", F.struct(gap, "node")).alias("home"))
    home = stored(home, "cover-home")
    sides = sides.join(F.broadcast(home), "q")
    columns = ("q", "ids", "vecs", "tree", "n", "kth", "d_ids", "d_vecs", "d_tree", "d_n")

    def search(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        open_: dict[int, tuple[Side, Best]] = {}  # the query nodes of one partition
        for batch in batches:
            for i in range(batch.num_rows):
                row = batch.slice(i, 1)
                q = row.column("q")[0].as_py()
                if q not in open_:
                    r = row.to_pylist()[0]
                    open_[q] = (Side(r["ids"], r["vecs"], r["tree"], r["n"], kind), _kth(r, k))
                d = row.select(["d_ids", "d_vecs", "d_tree", "d_n"]).to_pylist()[0]
                side, best = open_[q]
                dual_search(side, Side(d["d_ids"], d["d_vecs"], d["d_tree"], d["d_n"], kind), best)
        for q, (side, best) in open_.items():
            yield _emit(q, side, best)

    def ranked(found: DataFrame) -> DataFrame:
        order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
        return stored(found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k), "cover-top")

    kth = "array<struct<query_id:bigint,score:double>>"
    # a row for each query node: small enough to broadcast, so that only the data nodes asked for move
    near = data.join(F.broadcast(home.select(F.col("home").alias("node")).distinct()), "node", "left_semi")
    first = sides.withColumn("kth", F.lit(None).cast(kth)).join(near, F.col("home") == F.col("node"))
    found = "q long, query_id long, vec_id long, score double"
    top = ranked(tx.map_arrow(first.select(*columns), search, found))
    count, taken = nodes.count(), 0
    while taken < count:
        # shares of the data nodes by hash, each GROWTH times all before
        upto = min(count, max(taken, 1) * GROWTH)
        share = F.pmod(F.xxhash64(F.lit("share"), "node"), F.lit(2**30)) * count / 2**30
        some = data.where((share >= taken) & (share < upto))
        bounds = top.where(F.col("rank") == k).groupBy("q").agg(
            F.collect_list(F.struct("query_id", "score")).alias("kth"), F.min("score").alias("worst"), F.count("*").cast("int").alias("full")
        )
        reach = F.when(F.col("full") == F.col("n"), F.sqrt(F.greatest(F.lit(0.0), 2 - 2 * (F.col("worst") - SLACK))) + SLACK).otherwise(F.lit(math.inf))
        at = stored(sides.join(bounds, "q", "left").withColumn("reach", reach), "cover-round")
        pairs = at.crossJoin(some).where((F.col("node") != F.col("home")) & (gap - F.col("qr") - F.col("dr") <= F.col("reach")))
        more = tx.map_arrow(pairs.select(*columns), search, found)
        top = ranked(top.select("q", "query_id", "vec_id", "score").unionByName(more))
        taken = upto
    return top.select("query_id", "vec_id", "score", "rank")
