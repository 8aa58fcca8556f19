from pyspark.sql import functions as F

from hostrank.operators.joins import nested_by_blocks


def test_a_nested_loop_meets_blocks_not_rows(spark):
    """The rows of an equi-join, repeated keys and missing ones included; the loop is still asked for and sees far fewer rows."""
    left = spark.range(1200).select((F.col("id") % 1100).alias("a"), F.col("id").alias("x"))
    right = spark.range(1000).union(spark.range(3)).select(F.col("id").alias("b"), (F.col("id") * 2.0).alias("y"))
    got = nested_by_blocks(left, right, "a", "b")
    want = left.join(right, F.col("a") == F.col("b"))
    assert got.columns == want.columns
    assert sorted(got.collect()) == sorted(want.collect())
    plan = got._jdf.queryExecution().toString()
    assert "CartesianProduct" in plan and plan.count("collect_list") >= 2


def test_linking_scores_loop_over_blocks(spark, sf):
    """The nested loop of the query joins packed blocks, and its rows are those of the other ways."""
    from hostrank.plans.context import QUERIES

    df = QUERIES["linking_scores_by_join_hint"](spark, sf)
    loop = [line for line in df._jdf.queryExecution().toString().splitlines() if "CartesianProduct" in line]
    assert loop and all("src" not in line for line in loop)
    by_hint = {}
    for r in df.collect():
        by_hint.setdefault(r.hint, set()).add((r.host, r.n, round(r.score, 9)))
    assert set(by_hint) == {"merge", "shuffle_hash", "broadcast", "shuffle_replicate_nl"} and len({frozenset(x) for x in by_hint.values()}) == 1
