"""Connected components of an edge table by alternating star contraction.

In a large step every node links its larger neighbours to the least of its neighbourhood, in a small step
its smaller ones; both keep components and make every tree flatter, until all trees are stars. The number of rounds
grows with the logarithm of the nodes, also for long chains. Only pairs of ids move.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored

MOST_ROUNDS = 60


def components(edges: DataFrame, a: str, b: str, name: str) -> DataFrame:
    """(node, component): the least node of each node's component. Nodes without edges do not appear."""
    u, v = F.greatest(a, b).alias("u"), F.least(a, b).alias("v")
    now = stored(edges.where(F.col(a) != F.col(b)).select(u, v).distinct(), name)
    mark = None
    for _ in range(MOST_ROUNDS):
        # large step: larger neighbours of a node go to the least node around it
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        # small step: a node and its smaller neighbours go to the least of them
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array("u", "v")).alias("u"), "m").where("u <> m").select("u", F.col("m").alias("v")).distinct()
        now = stored(small, name)
        seen = now.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.xxhash64("u", "v") % F.lit(1 << 31)), F.lit(0)).alias("h"), F.count_distinct("u").alias("k")).first()
        done = seen["n"] == seen["k"] and mark == (seen["n"], seen["h"])
        if done or seen["n"] == 0:
            break
        mark = (seen["n"], seen["h"])
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component"))).distinct()
