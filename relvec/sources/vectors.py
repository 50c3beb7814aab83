"""Corpora from the given tables, all as (id, vec, ...) or (qid, qvec).

T_EMB the embeddings; T_DOC/T_BENCH/T_CONV/T_PAGE hashed bags of words of texts; T_LINE standardised features of line items;
T_EXP noisy copies of the embeddings; T_SKEW T_LINE with a share of rows on one point; T_EDGE hand-written cases.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from relvec.functions import arrays, distance, times
from relvec.session import map_arrow, table

def as_vectors(df: DataFrame, id_col: str, vec_col: str, keep: tuple[str, ...] = ()) -> DataFrame:
    """(id, vec array<float>, ...) from array<float|double|decimal>, packed little-endian binary or ML vectors."""
    kind = dict(df.dtypes)[vec_col]
    if kind == "vector":
        from pyspark.ml.functions import vector_to_array

        v: Column = vector_to_array(vec_col).cast("array<float>")
    elif kind == "binary":
        return _unpack(df, id_col, vec_col, keep)
    else:
        v = F.col(vec_col).cast("array<float>")
    return df.select(F.col(id_col).cast("long").alias("id"), v.alias("vec"), *keep)


def _unpack(df: DataFrame, id_col: str, vec_col: str, keep: tuple[str, ...]) -> DataFrame:
    from pyspark.sql.functions import arrow_udf

    @arrow_udf("array<float>")
    def floats(it: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for col in it:
            yield pa.array([None if not v.is_valid else np.frombuffer(v.as_buffer(), "<f4") for v in col], pa.list_(pa.float32()))

    return df.select(F.col(id_col).cast("long").alias("id"), floats(vec_col).alias("vec"), *keep)


def emb(spark: SparkSession, sf: str) -> DataFrame:
    return table(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").alias("vec"), "label")


def emb_queries(spark: SparkSession, sf: str) -> DataFrame:
    """Every embedding as a query."""
    return emb(spark, sf).select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))


def hash_words(df: DataFrame, id_col: str, text_col: str, dim: int, keep: tuple[str, ...] = (), sparse: bool = False) -> DataFrame:
    """Unit-length hashed bag of words: token hash is the first 32 bits of md5, bucket h mod dim, sign by (h div dim) mod 2.
    Null texts and texts without words are left out. One pass, no exchange. sparse: `pos` and `val` of what is not zero in place of `vec`."""
    import hashlib

    kinds = dict(df.dtypes)
    schema = f"id long, {'pos array<int>, val array<float>' if sparse else 'vec array<float>'}{''.join(f', {c} {kinds[c]}' for c in keep)}"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known: dict[str, int] = {}
        for b in batches:
            for at in range(0, b.num_rows, 256):
                part = b.slice(at, 256)
                text = pc.fill_null(part.column("text"), "")
                toks = pc.split_pattern_regex(pc.utf8_lower(text), r"[^\p{L}\p{N}_]+")
                enc = toks.values.slice(toks.offsets[0].as_py(), toks.offsets[-1].as_py() - toks.offsets[0].as_py()).dictionary_encode()
                words = enc.dictionary.to_pylist()
                if len(known) > 500_000:
                    known.clear()
                h = np.array([known[w] if w in known else known.setdefault(w, int(hashlib.md5(w.encode()).hexdigest()[:8], 16)) for w in words], np.int64)
                codes = np.asarray(enc.indices)
                real = np.array([bool(w) for w in words], bool)[codes] if len(words) else np.zeros(0, bool)
                rows = np.repeat(np.arange(part.num_rows), np.diff(np.asarray(toks.offsets)))
                hh = h[codes] if len(words) else np.zeros(0, np.int64)
                value = np.where((hh // dim) % 2 == 0, 1.0, -1.0) * real
                m = np.bincount(rows * dim + hh % dim, weights=value, minlength=part.num_rows * dim).reshape(part.num_rows, dim)
                n = np.linalg.norm(m, axis=1)
                ok = n > 0
                vec = (m[ok] / n[ok, None]).astype(np.float32)
                mask = pa.array(ok)
                if sparse:
                    row, pos = np.nonzero(vec)
                    many = np.bincount(row, minlength=len(vec))
                    cols = [arrays.lists(pos.astype(np.int32), many, pa.int32()), arrays.lists(vec[row, pos], many, pa.float32())]
                    yield pa.RecordBatch.from_arrays([part.column("id").filter(mask), *cols, *[part.column(c).filter(mask) for c in keep]], ["id", "pos", "val", *keep])
                    continue
                yield pa.RecordBatch.from_arrays(
                    [part.column("id").filter(mask), arrays.lists(vec.ravel(), np.full(len(vec), dim), pa.float32()), *[part.column(c).filter(mask) for c in keep]], ["id", "vec", *keep]
                )

    return map_arrow(df.where(F.col(id_col).isNotNull() & F.col(text_col).isNotNull()).select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"), *keep), run, schema)


def docs(spark: SparkSession, sf: str, dim: int = 256) -> DataFrame:
    return hash_words(table(spark, sf, "documents"), "doc_id", "text", dim, ("lang", "source"))


def bench_queries(spark: SparkSession, sf: str, dim: int = 256) -> DataFrame:
    return hash_words(table(spark, sf, "benchmark"), "item_id", "text", dim).select(F.col("id").alias("qid"), F.col("vec").alias("qvec"))


def conv(spark: SparkSession, sf: str, dim: int = 256, sparse: bool = False) -> DataFrame:
    c = table(spark, sf, "conversations").withColumn("id", F.col("conv_id") * 1000 + F.col("turn"))
    return hash_words(c, "id", "text", dim, ("role",), sparse)


def pages(spark: SparkSession, sf: str, dim: int = 256, sparse: bool = False) -> DataFrame:
    p = table(spark, sf, "pages").withColumn("text", F.regexp_replace(F.regexp_replace("html", r"(?s)<script[^>]*>.*?</script>|<style[^>]*>.*?</style>", " "), r"<[^>]*>", " "))
    return hash_words(p, "page_id", "text", dim, sparse=sparse)


def line(spark: SparkSession, sf: str) -> DataFrame:
    """Eight standardised numbers of each line item; ids number the rows in key order."""
    t = table(spark, sf, "lineitem")
    raw = ["l_quantity", "l_extendedprice", "l_discount", "l_tax"]
    cols = [F.col(c).cast("double") for c in raw] + [
        F.ascii("l_returnflag").cast("double"), F.ascii("l_linestatus").cast("double"), (times.micros("l_shipdate") / 86_400_000_000.0), F.col("l_linenumber").cast("double"),
    ]
    t = t.select("*", *[c.alias(f"__f{i}") for i, c in enumerate(cols)])
    stats = t.agg(*[F.avg(f"__f{i}").alias(f"m{i}") for i in range(8)], *[F.stddev_pop(f"__f{i}").alias(f"s{i}") for i in range(8)])

    vec = F.array(*[((F.col(f"__f{i}") - F.col(f"m{i}")) / F.greatest(F.col(f"s{i}"), F.lit(1e-12))).cast("float") for i in range(8)])
    rows = t.crossJoin(F.broadcast(stats)).select(*[c.strip() for c in "l_orderkey,l_linenumber,l_partkey,l_suppkey,l_shipdate,l_extendedprice,l_returnflag".split(",")], vec.alias("vec"))
    keys = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice"]
    return number_rows(rows, keys).select("id", "vec", "l_returnflag", "l_shipdate", "l_suppkey")


def number_rows(df: DataFrame, keys: list[str], buckets: int = 64) -> DataFrame:
    """0-based `id` in the order of keys: range buckets, their sizes summed, row numbers within. No task sees all rows."""
    bounds = df.agg(F.percentile_approx(keys[0], F.array(*[F.lit(i / buckets) for i in range(1, buckets)]), F.lit(10_000)).alias("b"))
    cut = F.size(F.filter("b", lambda x: x < F.col(keys[0])))
    b = df.crossJoin(F.broadcast(bounds)).withColumn("__b", cut).drop("b")
    before = b.groupBy("__b").agg(F.count("*").alias("__n")).withColumn("__o", F.coalesce(F.sum("__n").over(Window.orderBy("__b").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("__n")
    w = Window.partitionBy("__b").orderBy(*keys)
    return b.join(F.broadcast(before), "__b").withColumn("id", F.row_number().over(w) - 1 + F.col("__o")).drop("__b", "__o")


def expanded(spark: SparkSession, sf: str, copies: int = 10, sigma: float = 0.05) -> DataFrame:
    """Each embedding `copies` times with noise drawn from a hash of (id, copy, position): clustered, of any size."""
    e = emb(spark, sf).withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(copies - 1))))
    two53 = float(1 << 53)

    def noise(x: Column, i: Column) -> Column:
        u = lambda s: (F.shiftrightunsigned(F.xxhash64(F.lit(s), F.col("id"), F.col("copy"), i), 11) + 1) / F.lit(two53)
        return (x + F.lit(sigma) * F.sqrt(-2 * F.log(u(1))) * F.cos(F.lit(2 * np.pi) * u(2))).cast("float")

    return e.select((F.col("id") * copies + F.col("copy")).alias("id"), F.transform("vec", noise).alias("vec"), F.col("id").alias("base_id"))


def skewed(spark: SparkSession, sf: str, share: int = 30) -> DataFrame:
    """T_LINE with share % of its rows on one point, apart by a tiny jitter from the id."""
    rows = line(spark, sf)
    point = F.array(*[(F.lit(4.0) + F.pmod(F.xxhash64("id"), F.lit(1000)) * 1e-7).cast("float") for _ in range(8)])
    return rows.withColumn("vec", F.when(F.pmod("id", F.lit(100)) < share, point).otherwise(F.col("vec")))


def edge(spark: SparkSession) -> DataFrame:
    nan = float("nan")
    rows = [(0, [1.0, 0.0]), (1, [1.0, 0.0]), (2, [0.0, 1.0]), (3, [0.0, -1.0]), (4, None), (5, [1.0]), (6, [nan, 0.0]), (7, [0.0, 0.0]), (8, [-1.0, 0.0]), (9, [])]
    return spark.createDataFrame(rows, "id long, vec array<float>")


def unit_vectors(df: DataFrame, vec_col: str = "vec") -> DataFrame:
    return df.withColumn(vec_col, distance.unit(vec_col).cast("array<float>"))
