"""Connected components of an edge list by alternating large and small stars; nothing is gathered anywhere."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostrank.llm.common import cut


def components(edges: DataFrame) -> DataFrame:
    """id, root (the least id of the component) for every id that has an edge to another. edges: a, b (bigint)."""
    now = cut(edges.select(F.least("a", "b").alias("lo"), F.greatest("a", "b").alias("hi")).filter("lo < hi").distinct())
    while True:
        both = now.select(F.col("lo").alias("u"), F.col("hi").alias("v")).union(now.select(F.col("hi").alias("u"), F.col("lo").alias("v")))
        least = both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"))
        large = both.filter("v > u").join(least, "u").select(F.col("m").alias("lo"), F.col("v").alias("hi")).filter("lo < hi").distinct()
        # each node with its smaller neighbours: all of them, and itself, go to the least
        lower = large.groupBy(F.col("hi").alias("u")).agg(F.min("lo").alias("m"))
        small = large.join(lower, large.hi == lower.u).select(F.col("m").alias("lo"), F.col("lo").alias("hi")).filter("lo < hi").union(lower.select(F.col("m").alias("lo"), F.col("u").alias("hi"))).distinct()
        new = cut(small)
        # a star forest: every node has one parent, which has none
        loose = new.groupBy("hi").agg(F.count("*").alias("n")).filter("n > 1").select("hi").union(new.select("hi").join(new.select(F.col("lo").alias("hi")), "hi", "left_semi"))
        now = new
        if loose.isEmpty():
            break
    return now.select(F.col("hi").alias("id"), F.col("lo").alias("root")).union(now.select(F.col("lo").alias("id"), F.col("lo").alias("root")).distinct())
