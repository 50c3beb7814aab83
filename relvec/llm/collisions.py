"""Near-duplicate vectors by counting collisions of sorted one-dimensional projections.

Every vector is normalised and projected on PROJECTIONS Gaussian directions. Two vectors collide on a direction if
their projections differ by at most a window half-width, centred on the query. For vectors at distance d the chance is
2 Phi(width / d) - 1, so the count of collisions of a pair at the distance limit is binomial; the count that a pair must
reach is the largest one that such a pair reaches with probability `recall`. Pairs that reach it are verified exactly.

Plan: a unit direction cuts space into slabs as wide as the distance limit, so near pairs lie in one slab or in
neighbouring slabs (exact, no loss); slabs are cut into blocks of bounded size by hash, and each pair of blocks that
can hold near pairs is one group: its projections are sorted once and every query's windows are counted there. All
windows together touch a constant share of all pairs, so work is quadratic within neighbouring slabs: that is the
method's nature on data without structure, and the README says so.

`near_classes` does the whole join without a chance of loss: the same slabs, blocks packed once and read in place for every
pair of blocks, and every pair of vectors of two blocks compared. It gives a row for each vector with its class and its
number of links; of a pair of blocks only a spanning forest of its links and their counts move on.

Defined cases: null, empty, all-zero or non-finite vectors and those of another length than most have no duplicates
(they are left out), as have rows with a null id; of rows that repeat an id the least vector counts; equal vectors pair
up with cosine 1; empty tables give empty results; other columns are ignored.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from relvec.llm.components import link_components
from relvec.session import map_arrow, ship, stored

MIN_COSINE, PROJECTIONS, RELATIVE_WIDTH, RECALL, SEED = 0.95, 64, 0.25, 0.97, 5
BLOCK = 8192
#: Counted pairs verified at once: bounds memory, not pairs.
VERIFY = 16_384
SCHEMA = "vec_id long, near_vec_id long, cosine double"
#: Rows of a block that meet another block at once.
TILE = 512


def binomial_tail(m: int, p: float) -> np.ndarray:
    """P(count >= l) for l = 0..m."""
    k = np.arange(m + 1)
    logs = np.array([math.lgamma(m + 1) - math.lgamma(i + 1) - math.lgamma(m - i + 1) for i in k])
    mass = np.exp(logs + k * math.log(p) + (m - k) * math.log1p(-p))
    return np.cumsum(mass[::-1])[::-1]


def needed_count(m: int = PROJECTIONS, relative_width: float = RELATIVE_WIDTH, recall: float = RECALL) -> int:
    """The largest count that a pair at the distance limit reaches with probability recall."""
    p = math.erf(relative_width / math.sqrt(2))
    return max(1, int(np.flatnonzero(binomial_tail(m, p) >= recall)[-1]))


def count_block(a: np.ndarray, b: np.ndarray, width: float, least: int, same: bool, directions: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Row pairs of two blocks of unit vectors whose collision count reaches least; in one block, each pair once."""
    pa_, pb = a @ directions, b @ directions
    order = np.argsort(pb, axis=0, kind="stable")
    m = directions.shape[1]
    lo, hi = np.empty((len(a), m), np.int32), np.empty((len(a), m), np.int32)
    perms = []
    for j in range(m):
        s = pb[order[:, j], j]
        lo[:, j] = np.searchsorted(s, pa_[:, j] - width, "left")
        hi[:, j] = np.searchsorted(s, pa_[:, j] + width, "right")
        perms.append(np.ascontiguousarray(order[:, j]).astype(np.int32))
    del pa_, pb, order
    left, right = [], []
    for i in range(len(a)):
        hit = np.concatenate([p[x:y] for p, x, y in zip(perms, lo[i], hi[i], strict=True)])
        c = np.flatnonzero(np.bincount(hit, minlength=len(b)) >= least)
        if same:
            c = c[c > i]
        if len(c):
            left.append(np.full(len(c), i, np.int32))
            right.append(c.astype(np.int32))
    empty = np.zeros(0, np.int64)
    return (np.concatenate(left), np.concatenate(right)) if left else (empty, empty)


def clean_vectors(df: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """(id, v): one usable vector of the usual length for each id. Elements stay floats if they are, else become doubles.
    Only rows of a repeated id move, besides the ids: the others are read in place."""
    kind = df.schema[vec_col].dataType
    v = F.col(vec_col) if isinstance(kind, T.ArrayType) and isinstance(kind.elementType, T.FloatType) else F.col(vec_col).cast("array<double>")
    rows = df.select(F.col(id_col).cast("long").alias("id"), v.alias("v")).where("id is not null and v is not null")
    norm = F.aggregate(F.col("v").cast("array<double>"), F.lit(0.0), lambda s, x: s + x * x)
    rows = rows.where(norm.isNotNull() & (norm > 0) & (norm < F.lit(float("inf"))) & ~F.isnan(norm))
    dim = rows.agg(F.mode(F.size("v"), True)).first()[0]
    rows = rows.where(F.size("v") == F.lit(dim or 0))
    twice = stored(rows.groupBy("id").count().where("count > 1").select("id"), "repeated")
    least = rows.join(twice, "id", "left_semi").groupBy("id").agg(F.min("v").alias("v"))
    return rows.join(twice, "id", "left_anti").select("id", "v").unionByName(least)


def near_pairs(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", min_cosine: float = MIN_COSINE, m: int = PROJECTIONS,
               relative_width: float = RELATIVE_WIDTH, recall: float = RECALL, block: int = BLOCK, seed: int = SEED) -> DataFrame:
    """(vec_id, near_vec_id, cosine), the smaller id first, for pairs of at least min_cosine."""
    ship(vectors.sparkSession)
    radius = math.sqrt(max(1e-12, 2 - 2 * min_cosine))
    least = needed_count(m, relative_width, recall)
    width = relative_width * radius
    clean = stored(clean_vectors(vectors, id_col, vec_col).withColumn("v", F.col("v").cast("array<double>")), "collide")
    head = clean.select(F.size("v")).first()
    if head is None:
        return vectors.sparkSession.createDataFrame([], SCHEMA)
    rng = np.random.default_rng(seed)
    directions = rng.standard_normal((head[0], m))
    axis = rng.standard_normal(head[0])
    axis /= np.linalg.norm(axis)
    norm = F.sqrt(F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x))
    dot = F.aggregate(F.zip_with("v", F.array(*[F.lit(float(x)) for x in axis]), lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    slabs = clean.withColumn("slab", F.floor(dot / norm / F.lit(radius)))
    sizes = slabs.groupBy("slab").agg(F.count("*").alias("n")).withColumn("parts", F.ceil(F.col("n") / block))
    rows = slabs.join(sizes.select("slab", "parts"), "slab").withColumn("part", F.pmod(F.xxhash64("id"), "parts")).select("slab", "part", "id", "v")
    blocks = sizes.select("slab", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts") - 1)).alias("part"))
    other = blocks.select(F.col("slab").alias("slab2"), F.col("part").alias("part2"))
    lower = blocks.withColumn("slab2", F.explode(F.array("slab", F.col("slab") + 1)))
    pairs = lower.join(other, "slab2").where("slab < slab2 or part <= part2")
    pairs = pairs.withColumn("g", F.xxhash64("slab", "part", "slab2", "part2"))
    near = pairs.select("g", "slab", "part", F.lit(0).alias("side"))
    far = pairs.where("not (slab = slab2 and part = part2)").select("g", F.col("slab2").alias("slab"), F.col("part2").alias("part"), F.lit(1).alias("side"))
    placed = rows.join(near.unionByName(far), ["slab", "part"]).select("g", "side", "id", "v")

    def run(t: pa.Table) -> pa.Table:
        t = t.combine_chunks()
        v = t.column("v").combine_chunks() if isinstance(t.column("v"), pa.ChunkedArray) else t.column("v")
        x = np.asarray(v.flatten()).reshape(t.num_rows, -1)
        x = x / np.linalg.norm(x, axis=1, keepdims=True)
        ids, side = np.asarray(t.column("id")), np.asarray(t.column("side"))
        x0, i0, x1, i1 = x[side == 0], ids[side == 0], x[side == 1], ids[side == 1]
        same = not len(x1)
        if same:
            x1, i1 = x0, i0
        a, b = count_block(x0, x1, width, least, same, directions)
        cos = np.zeros(len(a))
        for i in range(0, len(a), VERIFY):
            cos[i : i + VERIFY] = np.einsum("ij,ij->i", x0[a[i : i + VERIFY]], x1[b[i : i + VERIFY]])
        ok = cos >= min_cosine
        p, q = i0[a[ok]], i1[b[ok]]
        return pa.table({"vec_id": np.minimum(p, q), "near_vec_id": np.maximum(p, q), "cosine": cos[ok]})

    return placed.groupBy("g").applyInArrow(run, SCHEMA)


def join_labels(label: np.ndarray, a: np.ndarray, b: np.ndarray) -> None:
    """Connect a[i] with b[i], in place; the label of a vertex is the least vertex of its component."""
    while True:
        x, y = label[a], label[b]
        apart = x != y
        if not apart.any():
            return
        a, b = a[apart], b[apart]
        np.minimum.at(label, np.maximum(x, y)[apart], np.minimum(x, y)[apart])
        while (label[label] != label).any():
            label[:] = label[label]


def link_block(x0: np.ndarray, x1: np.ndarray, min_cosine: float, same: bool) -> tuple[np.ndarray, np.ndarray]:
    """Links of each vector of two blocks of unit vectors (of one block, counted once if same), and component labels."""
    n = len(x0)
    links = np.zeros(n if same else n + len(x1), np.int64)
    label = np.arange(len(links))
    s0, s1 = x0.astype(np.float32), x1.astype(np.float32)
    low = np.float32(min_cosine - (x0.shape[1] + 8) * 2.0**-23)  # products of unit vectors in 32 bits are off by less
    for i in range(0, n, TILE):
        near = s0[i : i + TILE] @ s1.T >= low
        if same:
            near = np.triu(near, i + 1)
        a, b = np.nonzero(near)
        if not len(a):
            continue
        if len(a) <= VERIFY:
            cos = np.einsum("ij,ij->i", x0[i + a], x1[b])
        else:
            cos = (x0[i : i + TILE] @ x1.T)[a, b]
        ok = cos >= min_cosine
        a, b = i + a[ok], b[ok] + (0 if same else n)
        links += np.bincount(a, minlength=len(links)) + np.bincount(b, minlength=len(links))
        join_labels(label, a, b)
    return links, label


def near_classes(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", min_cosine: float = MIN_COSINE, block: int = BLOCK, seed: int = SEED) -> DataFrame:
    """(id_col, class_id, links), a row for each id that is not null: class_id is the least id among all that pairs of at
    least min_cosine connect, links the number of other vectors within min_cosine. No pair is missed. An id without a
    usable vector is a class of its own."""
    radius = math.sqrt(max(1e-12, 2 - 2 * min_cosine)) * (1 + 1e-9)
    clean = clean_vectors(vectors, id_col, vec_col)
    ids = vectors.select(F.col(id_col).cast("long").alias("id")).where("id is not null").distinct()
    head = clean.select(F.size("v")).first()
    if head is None:
        return ids.select(F.col("id").alias(id_col), F.col("id").alias("class_id"), F.lit(0).cast("long").alias("links"))
    kind = np.float32 if clean.schema["v"].dataType.elementType.typeName() == "float" else np.float64
    axis = np.random.default_rng(seed).standard_normal(head[0])
    axis /= np.linalg.norm(axis)
    wide = F.col("v").cast("array<double>")
    norm = F.sqrt(F.aggregate(wide, F.lit(0.0), lambda s, x: s + x * x))
    dot = F.aggregate(F.zip_with(wide, F.array(*[F.lit(float(x)) for x in axis]), lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    slabs = clean.withColumn("slab", F.floor(dot / norm / F.lit(radius)))
    parts = slabs.groupBy("slab").agg(F.ceil(F.count("*") / block).alias("parts"))  # a row for each slab: at most 2 / radius + 2
    rows = slabs.join(F.broadcast(parts), "slab").select("slab", F.pmod(F.xxhash64("id"), "parts").alias("part"), "id", "v")

    def pack(t: pa.Table) -> pa.Table:
        t = t.combine_chunks()
        vecs = np.asarray(t.column("v").combine_chunks().flatten()).astype(kind)
        return pa.table({"slab": t.column("slab").slice(0, 1), "part": t.column("part").slice(0, 1), "ids": [np.asarray(t.column("id")).tobytes()], "vecs": [vecs.tobytes()]})

    blocks = stored(rows.groupBy("slab", "part").applyInArrow(pack, "slab long, part long, ids binary, vecs binary"), "near-blocks")
    others = blocks.withColumnsRenamed({c: f"{c}2" for c in blocks.columns})
    # no equality in the condition: the blocks are read in place, not moved for each pair
    pairs = blocks.crossJoin(others).where("slab2 - slab between 0 and 1 and (slab < slab2 or part <= part2)")
    pairs = pairs.withColumn("same", F.expr("slab2 - slab = 0 and part - part2 = 0")).select("ids", "vecs", "ids2", "vecs2", "same")

    def opened(ids: bytes, vecs: bytes) -> tuple[np.ndarray, np.ndarray]:
        ids = np.frombuffer(ids, np.int64)
        x = np.frombuffer(vecs, kind).reshape(len(ids), -1).astype(np.float64)
        return ids, x / np.linalg.norm(x, axis=1, keepdims=True)

    def run(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                r = batch.slice(i, 1).to_pylist()[0]
                i0, x0 = opened(r["ids"], r["vecs"])
                i1, x1 = (i0, x0) if r["same"] else opened(r["ids2"], r["vecs2"])
                links, label = link_block(x0, x1, min_cosine, r["same"])
                both = i0 if r["same"] else np.concatenate([i0, i1])
                root = both.copy()
                np.minimum.at(root, label, both)  # the least id of each component, at its label
                hit = links > 0
                yield pa.RecordBatch.from_arrays([pa.array(both[hit]), pa.array(root[label][hit]), pa.array(links[hit])], ["id", "root", "links"])

    found = stored(map_arrow(pairs, run, "id long, root long, links long"), "near-links")
    classes = link_components(found.select(F.col("root").alias("a"), F.col("id").alias("b")))
    counts = found.groupBy("id").agg(F.sum("links").alias("links"))
    out = ids.join(counts, "id", "left").join(classes.withColumnRenamed("node", "id"), "id", "left")
    return out.select(F.col("id").alias(id_col), F.coalesce("component", "id").alias("class_id"), F.coalesce("links", F.lit(0)).cast("long").alias("links"))
