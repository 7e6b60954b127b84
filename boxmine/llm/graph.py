"""Connected components of edge tables, without ever bringing edges to the driver."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from boxmine.llm.common import written


def components(edges: DataFrame, a: str, b: str) -> DataFrame:
    """(node, root) for every node with an edge to another; root is the smallest node it can reach.

    Alternates two star operations: each node ties its larger neighbours to its smallest one, then its smaller
    neighbours and itself. Hubs are minima first, partly aggregated, and joined; a hub's join is split by Spark.
    Loops and repeated edges don't count. Each round is written, so no lineage grows; rounds go on until nothing changes, which is some logarithm of
    the longest chain.
    """
    lo, hi = F.least(a, b), F.greatest(a, b)
    cur = written(edges.where(F.col(a) != F.col(b)).select(hi.alias("u"), lo.alias("v")).distinct(), "edges")
    mark = None
    while True:
        both = cur.union(cur.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).union(cur.groupBy("u").agg(F.min("v").alias("v"))).where("u > v").distinct()
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(least, "u").where("v > m").select(F.col("v").alias("u"), F.col("m").alias("v")).union(least.select("u", F.col("m").alias("v"))).distinct()
        cur = written(small, "edges")
        now = cur.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == mark:
            break
        mark = now
    return cur.select(F.col("u").alias("node"), F.col("v").alias("root")).union(cur.select(F.col("v"), F.col("v"))).distinct()
