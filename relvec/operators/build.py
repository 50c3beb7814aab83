"""Segments and packed indexes.

Documents with a cell_id are hash-distributed by cell once; a segment number splits every cell into at most `cap` rows; a
grouped Arrow aggregate packs each (cell, segment) into one binary. The aggregate keeps the hash partitioning by cell, so a
later join on cell_id moves no index data.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf

from relvec.functions import arrays, distance
from relvec.operators import localindex

CAP = 10_000
#: No segment's payload may pass this; well under the 2 GB of one Arrow or JVM cell.
MAX_PAYLOAD = 64 << 20
ON_BAD = ("error", "drop")


def clean(df: DataFrame, dim: int, metric: str = "l2", on_bad_vector: str = "drop", vec_col: str = "vec") -> DataFrame:
    """Rows whose vector is usable: not null, of length dim, finite, and not zero under cosine. 'error' raises when a bad
    row is met, 'drop' leaves it out."""
    if on_bad_vector not in ON_BAD:
        raise ValueError(f"on_bad_vector {on_bad_vector!r}")
    v = F.col(vec_col)
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    ok = v.isNotNull() & (F.size(v) == dim) & F.coalesce(finite, F.lit(False))
    if metric == "cosine":
        ok = ok & F.exists(v, lambda x: x != 0)
    if on_bad_vector == "drop":
        return df.where(ok)
    return df.where(F.when(ok, F.lit(True)).otherwise(F.raise_error(F.lit("unusable vector: null, wrong length, not finite or zero"))))


def max_cap(dim: int, index_type: str = "FLAT", limit: int = MAX_PAYLOAD) -> int:
    """The largest segment cap whose payload stays under the limit."""
    per = 4 * dim + 8 + 4 * 64 if index_type.upper().startswith("HNSW") else localindex.factor_bytes(index_type, dim)
    return max(1, int(limit // per))


def ordered_segments(assigned: DataFrame, cap: int, id_col: str = "id") -> DataFrame:
    """seg_id by rank of id within the cell: deterministic; sorts a cell in one task."""
    w = Window.partitionBy("cell_id").orderBy(id_col)
    return assigned.withColumn("seg_id", F.floor((F.row_number().over(w) - 1) / F.lit(cap)).cast("int"))


def hashed_segments(assigned: DataFrame, cap: int, id_col: str = "id", fill: float = 0.8) -> DataFrame:
    """seg_id for giant cells: a first pass counts cells, rows hash to ceil(n / (fill * cap)) buckets, and buckets, not
    cells, are ranked; no task sorts a whole cell."""
    counts = assigned.groupBy("cell_id").agg(F.count("*").alias("__n"))
    buckets = counts.select("cell_id", F.greatest(F.lit(1), F.ceil(F.col("__n") / F.lit(fill * cap))).alias("__b"))
    hashed = assigned.join(buckets, "cell_id").withColumn("__h", F.pmod(F.xxhash64(id_col), "__b"))
    w = Window.partitionBy("cell_id", "__h").orderBy(id_col)
    part = F.floor((F.row_number().over(w) - 1) / F.lit(cap))
    return hashed.withColumn("seg_id", (F.col("__h") + part * F.col("__b")).cast("int")).drop("__b", "__h")


def pack_udf(index_type: str, metric: str, params: dict):
    """Grouped aggregate: (id, vec) of a group -> payload."""

    @arrow_udf("binary")
    def pack_cell(ids: pa.Array, vecs: pa.Array) -> bytes:
        return localindex.fit(index_type, np.asarray(ids), arrays.matrix(vecs), metric, **params)

    return pack_cell


def cells(assigned: DataFrame, index_type: str = "FLAT", metric: str = "l2", cap: int | None = CAP, params: dict | None = None, layout: str = "by_cell", version: str = "",
          segments: str = "ordered", partitions: int | None = None) -> DataFrame:
    """(cell_id, seg_id, index_type, n, bytes, codebook_version, payload) from rows of (id, vec, cell_id).

    layout by_cell keeps one exchange on cell_id; by_segment spreads a hot cell's segments over workers."""
    localindex.get(index_type)
    rows = assigned.select("id", F.col("vec").cast("array<float>").alias("vec"), "cell_id")
    if layout == "by_cell":
        rows = rows.repartition(partitions, "cell_id") if partitions else rows.repartition("cell_id")
    elif layout != "by_segment":
        raise ValueError(f"layout {layout!r}")
    if cap is None:
        rows = rows.withColumn("seg_id", F.lit(0))
    else:
        rows = ordered_segments(rows, cap) if segments == "ordered" else hashed_segments(rows, cap)
    if layout == "by_segment":
        rows = rows.repartition(partitions, "cell_id", "seg_id") if partitions else rows.repartition("cell_id", "seg_id")
    pack = pack_udf(index_type, metric, params or {})
    # the count rides inside the payload's header: a Python aggregate can't share a node with a JVM one
    made = rows.groupBy("cell_id", "seg_id").agg(pack("id", "vec").alias("payload"))
    return made.select("cell_id", "seg_id", F.lit(index_type.upper()).alias("index_type"), row_count("payload").alias("n"), F.octet_length("payload").cast("long").alias("bytes"), F.lit(version).alias("codebook_version"), "payload")


def row_count(payload: str):
    """Rows of a payload, read from its header's shape of ids."""
    head = F.substring(payload, 5, 1024).cast("string")
    return F.regexp_extract(head, r'\["ids","[^"]*",\[(\d+)\]\]', 1).cast("int")


def stream_segments(assigned: DataFrame, cap: int, index_type: str = "RBQ4", metric: str = "l2", params: dict | None = None, version: str = "") -> DataFrame:
    """One pass over each cell's rows as they arrive: fill a buffer of cap rows, pack it around its own centroid, emit,
    clear. Memory is one buffer and one Arrow batch, whatever the cell's size. For writing indexes ahead of queries."""
    options = dict(params or {})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ids, vecs, held, seg, cell = [], [], 0, 0, None

        def emit(n: int) -> pa.RecordBatch:
            nonlocal ids, vecs, held, seg
            i, v = np.concatenate(ids), np.concatenate(vecs)
            payload = localindex.fit(index_type, i[:n], v[:n], metric, **options)
            ids, vecs, held = [i[n:]], [v[n:]], held - n
            seg += 1
            return pa.RecordBatch.from_arrays(
                [pa.array([cell], pa.int32()), pa.array([seg - 1], pa.int32()), pa.array([n], pa.int32()), pa.array([payload], pa.binary())], ["cell_id", "seg_id", "n", "payload"]
            )

        for b in batches:
            if not b.num_rows:
                continue
            cell = b.column("cell_id")[0].as_py()
            ids.append(np.asarray(b.column("id")).astype(np.int64))
            vecs.append(arrays.matrix(b.column("vec")))
            held += b.num_rows
            while held >= cap:
                yield emit(cap)
        if held:
            yield emit(held)

    rows = assigned.select("cell_id", "id", F.col("vec").cast("array<float>").alias("vec"))
    made = rows.groupBy("cell_id").applyInArrow(run, "cell_id int, seg_id int, n int, payload binary")
    return made.select("cell_id", "seg_id", F.lit(index_type.upper()).alias("index_type"), "n", F.octet_length("payload").cast("long").alias("bytes"), F.lit(version).alias("codebook_version"), "payload")


def two_pass_cells(assigned: DataFrame, book, index_type: str = "RBQ4", metric: str = "l2", cap: int = CAP, quant_center: str = "cell", version: str = "") -> DataFrame:
    """Quantisation around another centre than the segment's: 'cell' reads each cell twice (its centroid first);
    'codebook' uses the global centroid, known before any exchange."""
    rows = ordered_segments(assigned.select("id", F.col("vec").cast("array<float>").alias("vec"), "cell_id").repartition("cell_id"), cap)
    if quant_center == "cell":
        values = rows.select("cell_id", F.posexplode("vec").alias("pos", "v")).groupBy("cell_id", "pos").agg(F.avg("v").alias("m"))
        centers = values.groupBy("cell_id").agg(F.array_sort(F.collect_list(F.struct("pos", "m"))).getField("m").alias("center"))
    elif quant_center == "codebook":
        centers = book.to_df(assigned.sparkSession).select("cell_id", F.col("centroid").alias("center"))
    else:
        raise ValueError(quant_center)

    @arrow_udf("binary")
    def pack(ids: pa.Array, vecs: pa.Array, centers: pa.Array) -> bytes:
        c = arrays.matrix(centers.slice(0, 1), np.float64)[0]
        if metric == "cosine":
            c = c / max(np.linalg.norm(c), 1e-300)
        return localindex.fit(index_type, np.asarray(ids), arrays.matrix(vecs), metric, center=c)

    made = rows.join(centers, "cell_id").groupBy("cell_id", "seg_id").agg(pack("id", "vec", "center").alias("payload"))
    return made.select("cell_id", "seg_id", F.lit(index_type.upper()).alias("index_type"), row_count("payload").alias("n"), F.octet_length("payload").cast("long").alias("bytes"), F.lit(version).alias("codebook_version"), "payload")


def hadamard_signs(df: DataFrame, dim: int, seed: int = 0, vec_col: str = "vec") -> DataFrame:
    """The 1-bit code of each residual in plain SQL operators: df with `code`, an array of 0/1 of length dim (a power of two).

    Output bit i is the sign of sum_j (-1)^popcount(i & j) s_j v_j, with s_j as in `localindex.signs`."""
    s = localindex.signs(dim, seed)
    v = F.zip_with(distance.doubles(vec_col), F.array(*[F.lit(float(x)) for x in s]), lambda x, y: x * y)
    rotated = F.transform(
        F.sequence(F.lit(0), F.lit(dim - 1)),
        lambda i: F.aggregate(F.transform(F.col("__v"), lambda x, j: F.when(F.bit_count(i.bitwiseAND(j)) % 2 == 0, x).otherwise(-x)), F.lit(0.0), lambda a, b: a + b),
    )
    return df.withColumn("__v", v).withColumn("rotated", F.transform(rotated, lambda x: x / math.sqrt(dim))).drop("__v").withColumn("code", F.transform("rotated", lambda x: (x >= 0).cast("int")))
