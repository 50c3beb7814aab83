"""Connected components of an edge table by alternating large-star and small-star steps.

Defined cases: edges with a null end and loops are left out, so a node with loops only has no row; repeated and reversed
edges count once; an empty table gives an empty result; columns other than a and b are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relvec.session import stored


def _both(edges: DataFrame) -> DataFrame:
    return edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))


def link_components(edges: DataFrame) -> DataFrame:
    """(node, component) for every node of an edge; the component is its least node.

    Each round links every node to the least node of its neighbourhood (larger neighbours first, then smaller ones),
    so paths shorten geometrically; it stops when a round changes nothing. Rounds are written to shared storage.
    """
    now = stored(edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct(), "cc")
    mark = None
    while True:
        # large star: neighbours above a node move to the least of its neighbourhood
        near = _both(now)
        least = near.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("m"))
        big = near.join(least, "a").where("b > a").select(F.col("m").alias("a"), "b").where("a <> b").distinct()
        # small star: a node and its smaller neighbours move to the least of them
        down = big.select(F.col("b").alias("n"), F.col("a").alias("s"))
        low = down.groupBy("n").agg(F.min("s").alias("m"))
        small = (
            down.join(low, "n").select(F.col("m").alias("a"), F.col("s").alias("b"))
            .unionByName(low.select(F.col("m").alias("a"), F.col("n").alias("b"))).where("a <> b").distinct()
        )
        now = stored(small, "cc")
        seen = now.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if tuple(seen) == mark:
            break
        mark = tuple(seen)
    roots = now.groupBy("b").agg(F.min("a").alias("component")).select(F.col("b").alias("node"), "component")
    own = roots.select("component").distinct().select(F.col("component").alias("node"), "component")
    return roots.unionByName(own).groupBy("node").agg(F.min("component").alias("component"))
