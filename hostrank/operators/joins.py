"""Joins in ways that the planner wouldn't choose by itself."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def nested_by_blocks(left: DataFrame, right: DataFrame, on: str, key: str, hint: str = "shuffle_replicate_nl") -> DataFrame:
    """Rows of both sides where ``on`` of the left equals ``key`` of the right, by a nested loop over blocks of rows instead of rows.

    A loop over rows costs their product. Here n rows of the right are dealt to n^(2/3) blocks by a hash of the key, the hint joins
    blocks, and each left row is compared with the n^(1/3) rows of its block: n^(4/3) in all. Keys of the left should repeat only
    a few times, since a block of it is one value (count them first).
    """
    n = right.count()
    blocks = max(1, round(n ** (2 / 3)))
    dealt = lambda c: F.pmod(F.xxhash64(c), F.lit(blocks))
    # tasks are the product of both sides' partitions: in proportion to n
    parts = max(1, math.ceil(n**0.5 / 32))
    a = left.groupBy(dealt(on).alias("_a")).agg(F.collect_list(F.struct(*left.columns)).alias("_left")).coalesce(parts)
    b = right.groupBy(dealt(key).alias("_b")).agg(F.collect_list(F.struct(*right.columns)).alias("_right")).coalesce(parts)
    met = a.join(b.hint(hint), F.col("_a") == F.col("_b")).select(F.explode("_left").alias("_l"), "_right")
    return met.select("_l", F.explode(F.filter("_right", lambda r: r[key] == F.col("_l")[on])).alias("_r")).select("_l.*", "_r.*")
