"""The partitioned top-k template with any partition function: label, pack, probe, merge.

The vector engine is one instance. `minhash_topk` is another: partitions are bands of MinHash values over word shingles, the
local work is exact Jaccard, the merge is the same ranked limit.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from relvec.session import stored


def partitioned_topk(left: DataFrame, right: DataFrame, labels: Callable[[DataFrame], DataFrame], score: Callable[[DataFrame], DataFrame], k: int) -> DataFrame:
    """labels adds a row for each partition label of a record (column `part`); score turns joined pairs (qid, id, and both
    sides' columns, prefixed q_ and d_) into a column `dist`. Smaller is closer."""
    q, d = (side.select([F.col(c).alias(f"{p}_{c}") for c in side.columns]) for side, p in ((left, "q"), (right, "d")))
    asked, held = (labels(side).select("part", F.col("id").alias(f"{p}_id")) for side, p in ((left, "q"), (right, "d")))
    # ids meet first; each pair fetches its columns once, however many partitions it shares
    met = asked.join(held, "part").where("q_id <> d_id").select("q_id", "d_id").distinct().join(q, "q_id").join(d, "d_id")
    rows = score(met).select(F.col("q_id").alias("qid"), F.col("d_id").alias("id"), "dist")
    w = Window.partitionBy("qid").orderBy("dist", "id")
    return rows.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def shingles(text: str = "text"):
    """Distinct hashes of three-word windows, as a column; short texts give their words, padded with nulls.

    The words are zipped with themselves shifted, so the text is split three times, not once for each window."""
    w = F.filter(F.split(F.lower(text), r"[^\p{L}\p{N}]+"), lambda x: x != "")
    n = F.size(w)
    rest = lambda k: F.slice(w, k, F.greatest(n, F.lit(1)))
    grams = F.zip_with(F.zip_with(w, rest(2), lambda a, b: F.xxhash64(a, b)), rest(3), lambda h, c: F.xxhash64(h, c))
    return F.array_distinct(F.slice(grams, 1, F.greatest(n - 2, F.lit(1))))


def minhash_topk(docs: DataFrame, k: int = 5, bands: int = 16, rows: int = 3, min_jaccard: float = 0.6, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The k documents of highest shingle Jaccard, at least min_jaccard, for each document. A pair at that floor shares a band
    with a chance of 1 - (1 - min_jaccard^rows)^bands, 0.98 by default, and closer pairs with more."""
    base = docs.where(F.col(text_col).isNotNull() & F.col(id_col).isNotNull()).select(F.col(id_col).alias("id"), shingles(text_col).alias("s"))
    # minima by a plain grouped aggregate over exploded shingles: compiled code, partial sums before the exchange
    flat = base.select("id", F.explode("s").alias("h"))
    mins = flat.groupBy("id").agg(*[F.min(F.xxhash64(F.lit(i), "h")).alias(f"m{i}") for i in range(bands * rows)])
    bands_of = mins.select("id", F.array(*[F.xxhash64(F.lit(b), *[F.col(f"m{b * rows + r}") for r in range(rows)]) for b in range(bands)]).alias("bands"))
    base = stored(base.join(bands_of, "id"), "minhash")

    def labels(df: DataFrame) -> DataFrame:
        return df.withColumn("part", F.explode("bands")).drop("bands")

    def score(pairs: DataFrame) -> DataFrame:
        both = F.size(F.array_intersect("q_s", "d_s"))
        return pairs.withColumn("dist", F.lit(1.0) - both / (F.size("q_s") + F.size("d_s") - both)).where(F.col("dist") <= 1 - min_jaccard + 1e-12)

    return partitioned_topk(base, base, labels, score, k)
