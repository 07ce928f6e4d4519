"""Connected components of a graph that is a table of edges; nothing of its size ever reaches the driver or one task."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import written


def _with_least(edges: DataFrame, keep_self: bool) -> DataFrame:
    """(u, v, m): m is the least of u's neighbours, u too if keep_self."""
    least = edges.groupBy("u").agg(F.min("v").alias("m"))
    if keep_self:
        least = least.withColumn("m", F.least("m", "u"))
    return edges.join(least, "u")


def components(edges: DataFrame, rounds: int = 60) -> DataFrame:
    """(node, root) for every node of edges (u, v): root is the least node that it is linked with.

    Two steps alternate until nothing changes: neighbours above a node are hung on its least neighbour, then a node and
    its neighbours below it. A hub's edges are only ever met by a minimum and a join, which Spark can split.
    """
    now = written(edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct(), "edges")
    mark = None
    for _ in range(rounds):
        both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        large = _with_least(both, True).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        small = _with_least(large, False)
        small = small.select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").unionByName(small.select("u", F.col("m").alias("v"))).distinct()
        now = written(small, "edges")
        row = now.agg(F.count("u"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if (now_mark := (row[0], row[1])) == mark:
            break
        mark = now_mark
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("root")).distinct())
