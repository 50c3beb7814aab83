"""Pre-built indexes: a bucketed table, a manifest and a cell directory.

The table is bucketed and sorted by (cell_id, seg_id), so a probe reads it without an exchange. The manifest ties it to its
codebook's version: searching with another codebook silently loses recall, so it is refused.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from relvec.operators.codebook import Codebook

_MANIFEST = "{}_manifest"
_DIRECTORY = "{}_directory"


def write(index: DataFrame, name: str, book: Codebook, buckets: int = 8, cap: int | None = None, mode: str = "overwrite") -> None:
    """Save a packed index under a table name, with its manifest and directory (cell_id, segments, n, bytes)."""
    spark = index.sparkSession
    index.write.mode(mode).bucketBy(buckets, "cell_id").sortBy("cell_id", "seg_id").format("parquet").saveAsTable(name)
    _describe(spark, name, book, buckets, cap)


def _describe(spark: SparkSession, name: str, book: Codebook, buckets: int, cap: int | None) -> None:
    stored = spark.table(name)
    directory = stored.groupBy("cell_id").agg(F.count("*").alias("segments"), F.sum("n").alias("n"), F.sum("bytes").alias("bytes"))
    directory.write.mode("overwrite").format("parquet").saveAsTable(_DIRECTORY.format(name))
    facts = stored.agg(F.count("*").alias("segments"), F.sum("n").alias("n"), F.sum("bytes").alias("bytes"), F.max("index_type").alias("index_type"))
    manifest = facts.select("*", F.lit(book.version).alias("codebook_version"), F.lit(book.metric).alias("metric"), F.lit(buckets).alias("buckets"), F.lit(cap).cast("int").alias("cap"))
    manifest.write.mode("overwrite").format("parquet").saveAsTable(_MANIFEST.format(name))


def manifest(spark: SparkSession, name: str) -> dict:
    return spark.table(_MANIFEST.format(name)).first().asDict()


def directory(spark: SparkSession, name: str) -> DataFrame:
    return spark.table(_DIRECTORY.format(name))


def read(spark: SparkSession, name: str, book: Codebook | None = None, cells: DataFrame | None = None, cache: bool = False) -> DataFrame:
    """The stored index. With a codebook, its version is checked; with cells, only those are read."""
    if book is not None:
        have = manifest(spark, name)["codebook_version"]
        if have != book.version:
            raise ValueError(f"index {name} was built with codebook {have}, not {book.version}")
    index = spark.table(name)
    if cells is not None:
        # at most K ids; as literals they reach the scan, whose files are sorted by cell
        index = index.where(F.col("cell_id").isin([r.cell_id for r in cells.select("cell_id").distinct().collect()]))
    return index.cache() if cache else index


def append(index: DataFrame, name: str, book: Codebook) -> None:
    """Add the segments of new documents under the same codebook; their numbers continue each cell's."""
    spark = index.sparkSession
    have = manifest(spark, name)
    if have["codebook_version"] != book.version:
        raise ValueError("append needs the codebook of the index")
    last = directory(spark, name).select("cell_id", F.col("segments").cast("int").alias("__s"))
    moved = index.join(F.broadcast(last), "cell_id", "left").withColumn("seg_id", F.col("seg_id") + F.coalesce("__s", F.lit(0))).drop("__s")
    # read the old state before writing: the write must not depend on the table it changes
    moved.select(*spark.table(name).columns).write.mode("append").bucketBy(have["buckets"], "cell_id").sortBy("cell_id", "seg_id").format("parquet").saveAsTable(name)
    _describe(spark, name, book, have["buckets"], have["cap"])


def listing(spark: SparkSession) -> list[str]:
    names = {t.name for t in spark.catalog.listTables()}
    return sorted(n for n in names if _MANIFEST.format(n) in names)


def drop(spark: SparkSession, name: str) -> None:
    for t in (name, _MANIFEST.format(name), _DIRECTORY.format(name)):
        spark.sql(f"DROP TABLE IF EXISTS {t}")
