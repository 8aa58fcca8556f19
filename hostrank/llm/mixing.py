"""Mixing sources to target weights by systematic sampling.

A document's expected copies are its source's target over its source's size; along a fixed order (longest first, then a
hash) their prefix sums plus one random offset a source cross whole numbers, and every crossing emits the document once. So each
document's chance is exactly what it expects, and a source's words miss its target by the longest document's at most.
Since documents of one source expect equally many copies, the prefix sum is the document's place in its source times that
number; places come from counts of blocks (source, size, hash range), so no source is ever in one task.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.llm.common import cut

WEIGHTS = [3.0, 1.0, 2.0]
SHARE = 1.5
MOST = 2.0
SEED = "mix-1"
#: Sources whose targets are broadcast at most; more are joined by exchange.
SMALL = 100_000


def words(text: Column) -> Column:
    """Number of maximal runs of what is no ASCII white space; null: 0."""
    return F.coalesce(F.regexp_count(text, F.lit(r"[^\x20\x09-\x0D]+")), F.lit(0)).cast("bigint")


def fraction(digest: Column) -> Column:
    """[0, 1) from the first 8 hex digits."""
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("bigint") / F.lit(2.0**32)


def targets(sizes: DataFrame, weights: list[float] = WEIGHTS, share: float = SHARE, most: float = MOST) -> DataFrame:
    """source, source_size, target from source, source_size: the share of all sizes by weight, at most ``most`` times a source's size.

    Weights follow the sources' order by code point, null last, and repeat. What is above a limit is dealt to the others by
    weight until none is above: sources are filled in order of limit over weight, and the level at which the rest runs
    out is every other source's.
    """
    by_name = W.orderBy(F.col("source").asc_nulls_last())
    turn = F.row_number().over(by_name) - 1
    s = sizes.withColumn("weight", F.element_at(F.array(*(F.lit(float(w)) for w in weights)), (F.pmod(turn, F.lit(len(weights))) + 1).cast("int")))
    s = s.withColumn("limit", most * F.col("source_size")).withColumn("ratio", F.col("limit") / F.col("weight"))
    up = W.orderBy("ratio", F.col("source").asc_nulls_last())
    before = up.rowsBetween(W.unboundedPreceding, -1)
    rest = F.sum("weight").over(up.rowsBetween(W.currentRow, W.unboundedFollowing))
    s = s.withColumn("level", (share * F.sum("source_size").over(W.partitionBy()) - F.coalesce(F.sum("limit").over(before), F.lit(0.0))) / rest)
    # the first source in this order whose level is no more than its ratio sets the level for itself and all after it
    s = s.withColumn("place", F.row_number().over(up))
    s = s.withColumn("final", F.min(F.when(F.col("level") <= F.col("ratio"), F.struct("place", "level"))).over(W.partitionBy())["level"])
    return s.select("source", "source_size", F.when(F.col("final").isNull(), F.col("limit")).otherwise(F.least(F.col("limit"), F.col("final") * F.col("weight"))).alias("target"))


def mix(docs: DataFrame, weights: list[float] = WEIGHTS, share: float = SHARE, most: float = MOST, seed: str = SEED) -> DataFrame:
    """docs with size, source_size, target and copies (0, 1 or 2 with the default limit); a row for each row of docs.

    docs has doc_id, source and size (words). Rows of size 0 take part in the order and add nothing; an empty table gives an
    empty result; a source without words has target 0 and no copies. Null sources are one source, after all others. Equal rows are
    separate documents. Columns named like those that are added are replaced, all others are kept, whatever their names.
    """
    own = [c for c in docs.columns if c not in ("source_size", "target", "copies")]
    whole = F.struct(*(F.col(f"`{c}`") for c in own)).alias("doc")
    rows = docs.select(whole, "doc_id", "source", "size", *(["text"] if "text" in own else []))
    name = F.md5(F.concat_ws("|", F.lit(seed), F.coalesce(F.col("doc_id").cast("string"), F.lit("null"))).cast("binary"))
    rows = rows.withColumn("_name", name).withColumn("_block", F.substring("_name", 1, 3)).withColumn("_source", F.coalesce(F.concat(F.lit("s"), "source"), F.lit("n")))
    blocks = cut(rows.groupBy("_source", "size", "_block").agg(F.count("*").alias("n"), F.first("source").alias("source")))
    aim = targets(blocks.groupBy("source").agg(F.sum(F.col("n") * F.col("size")).alias("source_size")), weights, share, most)
    ahead = lambda w: F.coalesce(F.sum("n").over(w.rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    by_size = blocks.groupBy("_source", "size").agg(F.sum("n").alias("n"))
    by_size = by_size.select("_source", "size", "n", ahead(W.partitionBy("_source").orderBy(F.desc("size"))).alias("longer"))
    aim = aim.select(F.coalesce(F.concat(F.lit("s"), "source"), F.lit("n")).alias("_source"), "source_size", "target")
    aim = aim.withColumn("_expected", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0))
    aim = aim.withColumn("_offset", fraction(F.md5(F.concat_ws("|", F.lit(seed), "_source").cast("binary"))))
    if blocks.select("_source").distinct().limit(SMALL + 1).count() <= SMALL:
        aim = F.broadcast(aim)
    upto = lambda k: F.floor(k * F.col("_expected") + F.col("_offset"))
    by_size = by_size.drop("n")
    within = blocks.withColumn("same", ahead(W.partitionBy("_source", "size").orderBy("_block")))
    base = within.join(by_size, ["_source", "size"]).select("_source", "size", "_block", (F.col("longer") + F.col("same")).alias("_base"))
    base = base.join(aim, "_source")
    ties = [F.xxhash64("text")] if "text" in docs.columns else []
    place = F.row_number().over(W.partitionBy("_source", "size", "_block").orderBy("_name", "doc_id", *ties))
    placed = rows.withColumn("_place", place).join(base, ["_source", "size", "_block"])
    copies = upto(F.col("_base") + F.col("_place")) - upto(F.col("_base") + F.col("_place") - 1)
    return placed.select("doc.*", "source_size", "target", copies.cast("bigint").alias("copies"))
