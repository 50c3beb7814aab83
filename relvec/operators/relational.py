"""Relational helpers around search results where Spark has no one-liner."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from relvec.functions import times


def topk_per_group(df: DataFrame, by: list[str], order: list[Column], k: int, rank: str = "rank") -> DataFrame:
    """The first k rows of each group; a ranked filter, so each task keeps k before the exchange."""
    return df.withColumn(rank, F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col(rank) <= k)


def asof_join(left: DataFrame, right: DataFrame, by: list[str], on: str, values: list[str], tie: str | None = None) -> DataFrame:
    """Each left row with the values of the last right row of its key at or before its time: one exchange, no range join.

    Right rows of equal time sort by `tie`; the last one counts. Left rows without a match get nulls."""
    pad = [F.lit(None).cast(t).alias(c) for c, t in left.dtypes if c not in (*by, on)]
    rest = [c for c in left.columns if c not in (*by, on)]
    tie_value = F.col(tie).cast("string") if tie else F.lit("")
    r = right.select(*by, on, *pad, F.struct(*values).alias("__v"), F.lit(0).alias("__side"), tie_value.alias("__tie"))
    lft = left.select(*by, on, *rest, F.lit(None).cast(r.schema["__v"].dataType).alias("__v"), F.lit(1).alias("__side"), F.lit("").alias("__tie"))
    w = Window.partitionBy(*by).orderBy(on, "__side", F.length("__tie"), "__tie").rowsBetween(Window.unboundedPreceding, 0)
    both = r.unionByName(lft).withColumn("__last", F.last("__v", ignorenulls=True).over(w))
    return both.where("__side = 1").select(*left.columns, *[F.col(f"__last.{v}").alias(v) for v in values])


def band_join(left: DataFrame, right: DataFrame, value: str, low: str, high: str, width: float) -> DataFrame:
    """Pairs with low <= value <= high by an equi-join on bins of the given width: the range side is copied to each bin
    it covers, so no nested loop."""
    b = lambda c: F.floor(F.col(c) / F.lit(width))
    r = right.where(F.col(low) <= F.col(high)).withColumn("__bin", F.explode(F.sequence(b(low), b(high))))
    return left.withColumn("__bin", b(value)).join(r, "__bin").where(F.col(value).between(F.col(low), F.col(high))).drop("__bin")


def interval_join(left: DataFrame, right: DataFrame, by: str, left_ts: str, right_ts: str, seconds: int) -> DataFrame:
    """Pairs of one key at most so many seconds apart; time buckets as the second join key. Right columns keep their names."""
    bucket = lambda c: F.floor(times.micros(c) / F.lit(seconds * 1_000_000))
    lft = left.withColumn("__t", F.explode(F.sequence(bucket(left_ts) - 1, bucket(left_ts) + 1)))
    r = right.withColumn("__t", bucket(right_ts))
    near = F.abs(times.micros(left_ts) - times.micros(right_ts)) <= seconds * 1_000_000
    return lft.join(r, [by, "__t"]).where(near).drop("__t")


def vector_mean(df: DataFrame, by: str, vec: str) -> DataFrame:
    """(by, mean, n): element-wise mean, partial sums before the exchange."""
    rows = df.select(by, F.posexplode(F.col(vec).cast("array<double>")).alias("pos", "x"))
    m = rows.groupBy(by, "pos").agg(F.avg("x").alias("m"), F.count("*").alias("n"))
    return m.groupBy(by).agg(F.array_sort(F.collect_list(F.struct("pos", "m"))).getField("m").alias("mean"), F.max("n").alias("n"))


def hash_sample(df: DataFrame, key: str, per_million: int, salt: int = 0) -> DataFrame:
    """The same rows for the same key, whatever the partitioning or the engine: md5, not a seeded generator."""
    h = F.conv(F.substring(F.md5(F.concat(F.lit(f"{salt}:"), F.col(key).cast("string"))), 1, 8), 16, 10).cast("long")
    return df.where(F.pmod(h, F.lit(1_000_000)) < per_million)


def grouping_sets(df: DataFrame, sets: list[list[str]], aggs: list[Column]) -> DataFrame:
    """GROUPING SETS with columns outside a set as nulls."""
    cols = list(dict.fromkeys(c for s in sets for c in s))
    return df.groupingSets([[F.col(c) for c in s] for s in sets], *[F.col(c) for c in cols]).agg(*aggs)
