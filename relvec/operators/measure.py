"""Accuracy and cost measures, all as DataFrames over result tables (qid, id, dist, rank)."""

from __future__ import annotations

import math
import re
import time
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def recall(result: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(recall, queries): mean over queries of hits / min(k, true rows)."""
    return per_query_recall(result, truth, k).agg(F.avg("recall").alias("recall"), F.count("*").alias("queries"))


def per_query_recall(result: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    t = truth.where(F.col("rank") <= k).select("qid", "id")
    r = result.where(F.col("rank") <= k).select("qid", "id", F.lit(1).alias("hit"))
    joined = t.join(r, ["qid", "id"], "left")
    return joined.groupBy("qid").agg((F.sum(F.coalesce("hit", F.lit(0))) / F.count("*")).alias("recall"))


def recall_value(result: DataFrame, truth: DataFrame, k: int) -> float:
    return recall(result, truth, k).first()[0] or 0.0


def recall_split(result: DataFrame, truth: DataFrame, assigned: DataFrame, probes: DataFrame, k: int) -> DataFrame:
    """(overall, routed, local): the share of true neighbours found, that lie in a probed cell, and that are found of
    those; overall is the product of the other two when averaged over neighbours."""
    t = truth.where(F.col("rank") <= k).select("qid", "id").join(assigned.select("id", "cell_id"), "id")
    inside = t.join(probes.select("qid", "cell_id", F.lit(1).alias("probed")), ["qid", "cell_id"], "left")
    found = inside.join(result.where(F.col("rank") <= k).select("qid", "id", F.lit(1).alias("hit")), ["qid", "id"], "left")
    hit, probed = F.coalesce("hit", F.lit(0)), F.coalesce("probed", F.lit(0))
    return found.agg((F.sum(hit) / F.count("*")).alias("overall"), (F.sum(probed) / F.count("*")).alias("routed"), (F.sum(hit * probed) / F.sum(probed)).alias("local"))


def recall_ties(result: DataFrame, truth: DataFrame, k: int, digits: int = 9) -> DataFrame:
    """(recall, tie_recall, tie_share): rows no further than the true kth count as hits; share of misses that are ties."""
    edge = truth.where(F.col("rank") <= k).groupBy("qid").agg(F.round(F.max("dist"), digits).alias("edge"), F.count("*").alias("want"))
    t = truth.where(F.col("rank") <= k).select("qid", "id", F.lit(1).alias("true"))
    r = result.where(F.col("rank") <= k).join(edge, "qid").join(t, ["qid", "id"], "left")
    per = r.groupBy("qid", "want").agg(F.sum(F.coalesce("true", F.lit(0))).alias("hits"), F.sum((F.round("dist", digits) <= F.col("edge")).cast("int")).alias("near"), F.count("*").alias("got"))
    return per.agg(
        F.avg(F.col("hits") / F.col("want")).alias("recall"), F.avg(F.least("near", "want") / F.col("want")).alias("tie_recall"),
        (F.sum(F.col("near") - F.col("hits")) / F.nullif(F.sum(F.col("got") - F.col("hits")), F.lit(0))).alias("tie_share"),
    )


def attribution(spark: SparkSession, stages: list[tuple[str, float]]) -> DataFrame:
    """(step, stage, recall, loss): what each stage of the pipeline costs, in points."""
    df = spark.createDataFrame([(i, s, float(r)) for i, (s, r) in enumerate(stages)], "step int, stage string, recall double")
    before = F.lag("recall").over(Window.orderBy("step"))
    return df.withColumn("loss", F.coalesce((before - F.col("recall")) * 100, F.lit(0.0)))


def binomial_ci(p: float, n: int, z: float = 1.959963984540054) -> tuple[float, float]:
    """Normal-approximation interval of a share seen on n queries."""
    half = z * math.sqrt(max(p * (1 - p), 0) / max(n, 1))
    return max(0.0, p - half), min(1.0, p + half)


def yields(result: DataFrame, queries: DataFrame, k: int, available: int | None = None) -> DataFrame:
    """(mean_yield, min_yield, short): rows per query, queries without result included; short counts the queries under
    min(k, available)."""
    got = queries.select("qid").join(result.groupBy("qid").agg(F.count("*").alias("n")), "qid", "left").select("qid", F.coalesce("n", F.lit(0)).alias("n"))
    want = k if available is None else min(k, available)
    return got.agg(F.avg("n").alias("mean_yield"), F.min("n").alias("min_yield"), F.sum((F.col("n") < want).cast("int")).alias("short"))


def skew(sizes: DataFrame, n: str = "n") -> DataFrame:
    """(cells, total, median, p95, largest, max_over_median, max_over_mean) of a table of cell or segment sizes."""
    return sizes.agg(
        F.count("*").alias("cells"), F.sum(n).alias("total"), F.percentile(n, F.lit(0.5)).alias("median"), F.percentile(n, F.lit(0.95)).alias("p95"), F.max(n).alias("largest"),
        (F.max(n) / F.percentile(n, F.lit(0.5))).alias("max_over_median"), (F.max(n) / F.avg(n)).alias("max_over_mean"),
    )


def size_cdf(sizes: DataFrame, n: str = "n") -> DataFrame:
    """(n, share): the distribution function of sizes."""
    return sizes.select(n, F.cume_dist().over(Window.orderBy(n)).alias("share")).distinct()


def compression(index: DataFrame, dim: int) -> DataFrame:
    """(bytes_per_vector, ratio): against 32-bit floats."""
    return index.agg((F.sum("bytes") / F.sum("n")).alias("bytes_per_vector"), (F.lit(4.0 * dim) * F.sum("n") / F.sum("bytes")).alias("ratio"))


def memory(index: DataFrame) -> DataFrame:
    """(segments, peak_segment_bytes, total_bytes)."""
    return index.agg(F.count("*").alias("segments"), F.max("bytes").alias("peak_segment_bytes"), F.sum("bytes").alias("total_bytes"))


def fanout(expanded: DataFrame, shards: int) -> DataFrame:
    """(mean_shards, naive): shards a query reaches when cells are hash-distributed, against one visit to each shard."""
    per = expanded.groupBy("qid").agg(F.count_distinct(F.pmod(F.hash("cell_id"), F.lit(shards))).alias("n"))
    return per.agg(F.avg("n").alias("mean_shards"), F.lit(float(shards)).alias("naive"))


def work(hits: DataFrame, queries: DataFrame) -> DataFrame:
    """(scanned_per_query) from probe rows with explain_hits: each (query, segment) counts once."""
    per = hits.groupBy("qid", "cell_id", "seg_id").agg(F.max("scanned").alias("s")).groupBy("qid").agg(F.sum("s").alias("s"))
    return queries.select("qid").join(per, "qid", "left").agg(F.avg(F.coalesce("s", F.lit(0))).alias("scanned_per_query"))


def work_of_cells(probes: DataFrame, index: DataFrame, queries: DataFrame) -> DataFrame:
    """(scanned_per_query) of index types that measure every row of a probed cell, as FLAT does: equal to `work`, without any
    hit kept. probes: (cell_id, m), how many queries probe each cell; index: (cell_id, n, ...), a row for each segment."""
    sizes = index.groupBy("cell_id").agg(F.sum("n").alias("n"))
    total = probes.join(sizes, "cell_id").agg(F.coalesce(F.sum(F.col("m") * F.col("n")), F.lit(0)).alias("s"))
    return total.crossJoin(queries.agg(F.count("*").alias("q"))).select((F.col("s") / F.col("q")).alias("scanned_per_query"))


def scaling(spark: SparkSession, runs: list[tuple[float, float]]) -> DataFrame:
    """(exponent): slope of log time over log size."""
    return spark.createDataFrame(runs, "n double, seconds double").agg(F.regr_slope(F.log("seconds"), F.log("n")).alias("exponent"))


def monitor(result: DataFrame, queries: DataFrame, docs: DataFrame, k: int, sample_fraction: float = 0.1, threshold: float = 0.9, metric: str = "l2") -> DataFrame:
    """(recall, queries, low, high, alert): exact recall on a hash sample of the queries of a run."""
    from relvec.operators.baselines import sampled_truth

    truth = sampled_truth(queries, docs, k, sample_fraction, metric)
    r = recall(result, truth, k).first()
    low, high = binomial_ci(r.recall or 0.0, r.queries)
    return result.sparkSession.createDataFrame([(r.recall or 0.0, r.queries, low, high, (r.recall or 0.0) < threshold)], "recall double, queries long, low double, high double, alert boolean")


def sql_complexity(text: str) -> dict[str, int]:
    """Lines of code and query blocks (SELECTs) of a statement."""
    body = [l for l in text.strip().splitlines() if l.strip() and not l.strip().startswith("--")]
    return {"lines": len(body), "blocks": len(re.findall(r"(?i)\bselect\b", "\n".join(body)))}


# runs: what Spark itself counted


def _stages(spark: SparkSession) -> dict[int, dict]:
    """Metrics of finished stages, from the status store of this session (there with the UI off)."""
    store = spark.sparkContext._jsc.sc().statusStore()
    jvm = spark.sparkContext._jvm
    none = jvm.java.util.ArrayList()
    listed = store.stageList(none, False, False, spark.sparkContext._gateway.new_array(jvm.double, 0), none)
    out = {}
    it = listed.iterator()
    while it.hasNext():
        s = it.next()
        out[s.stageId()] = {
            "stage": s.stageId(), "name": s.name().split(" at ")[0], "tasks": s.numTasks(), "run_s": s.executorRunTime() / 1e3, "cpu_s": s.executorCpuTime() / 1e9,
            "read_bytes": s.inputBytes(), "shuffle_read": s.shuffleReadBytes(), "shuffle_write": s.shuffleWriteBytes(),
            "memory_spill": s.memoryBytesSpilled(), "disk_spill": s.diskBytesSpilled(), "peak_memory": s.peakExecutionMemory(),
        }
    return out


class Run:
    """Wall time and stage metrics of what ran inside `observe`."""

    def __init__(self, label: str):
        self.label, self.wall, self.stages = label, 0.0, []

    def total(self, key: str) -> float:
        return sum(s[key] for s in self.stages)

    def peak(self, key: str) -> float:
        return max((s[key] for s in self.stages), default=0)


@contextmanager
def observe(spark: SparkSession, label: str = "run"):
    """with observe(spark) as run: ...; then run.wall, run.stages."""
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    seen, run, t = set(_stages(spark)), Run(label), time.perf_counter()
    try:
        yield run
    finally:
        run.wall = time.perf_counter() - t
        spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
        run.stages = [s for i, s in sorted(_stages(spark).items()) if i not in seen]


_STAGE = "label string, stage int, name string, tasks int, run_s double, cpu_s double, read_bytes long, shuffle_read long, shuffle_write long, memory_spill long, disk_spill long, peak_memory long"


def breakdown(spark: SparkSession, run: Run) -> DataFrame:
    """One row for each stage of a run; JVM CPU only, Python workers count in run_s."""
    return spark.createDataFrame([(run.label, *[s[k] for k in list(s)]) for s in run.stages], _STAGE)


def network(spark: SparkSession, run: Run) -> DataFrame:
    """(label, shuffle_bytes, spill_bytes, peak_memory)."""
    return spark.createDataFrame([(run.label, int(run.total("shuffle_write")), int(run.total("disk_spill")), int(run.peak("peak_memory")))], "label string, shuffle_bytes long, spill_bytes long, peak_memory long")
