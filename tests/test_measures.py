import itertools
import random

import pytest

from hostrank.operators import measures as M


def scores(spark, order, host=None):
    n = len(order)
    return spark.createDataFrame([(host or "h", p, float(n - i)) for i, p in enumerate(order)], "host string, page_id long, score double")


A, B = [1, 2, 3, 4, 5], [2, 1, 5, 3, 4]


@pytest.mark.parametrize("method", ["kernel", "bits", "join"])
def test_hand_lists(spark, method):
    a, b = scores(spark, A), scores(spark, B)
    r = M.pair_disorder(a, b, ["host"], method=method).first()
    assert (r.n, int(r.k)) == (5, 3)
    assert M.order_distance(a, b, ["host"], method=method).first().kd == pytest.approx(0.3)
    assert int(M.topk_disorder(a, b, 3, ["host"], method=method).first().k) == 2
    assert M.topk_distance(a, b, 3, ["host"], method=method).first().dist == pytest.approx(2 / 3)
    far = M.topk_distance(scores(spark, [1, 2, 3, 4, 5, 6]), scores(spark, [4, 5, 6, 1, 2, 3]), 3, method=method).first()
    assert far.dist == pytest.approx(3.0)


def test_ends(spark):
    a = scores(spark, A)
    assert M.order_distance(a, a).first().kd == 0
    assert M.order_distance(a, scores(spark, A[::-1])).first().kd == 1
    assert M.order_distance(scores(spark, [7]), scores(spark, [7])).first().kd == 0
    assert M.topk_distance(a, scores(spark, B), 5).first().dist == pytest.approx(0.3)


def test_inversions_against_pairs():
    rng = random.Random(3)
    for n in (0, 1, 2, 7, 40):
        for _ in range(20):
            p, q = [rng.randrange(1, n + 2) for _ in range(n)], [rng.randrange(1, n + 2) for _ in range(n)]
            want = sum((p[i] - p[j]) * (q[i] - q[j]) < 0 for i, j in itertools.combinations(range(n), 2))
            import numpy as np

            assert M.crossed(np.array(p, "i8"), np.array(q, "i8")) == want


def test_bits_equal_join_on_random_lists(spark):
    rng = random.Random(5)
    rows = [(h, k, rng.randrange(1, 30), rng.randrange(1, 30)) for h in ("a", "b") for k in range(60)]
    pos = spark.createDataFrame(rows, "host string, key long, p int, q int")
    get = lambda m: {r.host: (r.n, int(r.k)) for r in M.inversions(pos, ["host"], m).collect()}
    assert get("bits") == get("join") == get("kernel")


@pytest.mark.parametrize(("dist", "n", "pairs"), [(0.00134, 40, 1.05), (0.022, 10, 0.99), (0.00081, 50, 0.99), (0.00047, 3450, 2796)])
def test_pair_equivalents(spark, dist, n, pairs):
    from pyspark.sql import functions as F

    assert spark.range(1).select(M.disorder_pairs(F.lit(dist), F.lit(n)).alias("x")).first().x == pytest.approx(pairs, rel=0.02)


def test_improvements_of_published_tables(spark):
    from pyspark.sql import functions as F

    # before, after and the improvement printed with it
    rows = [(0.0602, 0.0391, 0.35), (0.0602, 0.0284, 0.53), (0.0347, 0.0303, 0.13), (0.0347, 0.0245, 0.29), (0.0602, 0.0282, 0.53), (0.0602, 0.0197, 0.67), (0.0347, 0.0205, 0.41), (0.0347, 0.0163, 0.53)]
    got = spark.createDataFrame(rows, "b double, a double, w double").select(M.improvement(F.col("b"), F.col("a")).alias("g"), "w").collect()
    assert all(abs(r.g - r.w) < 0.006 for r in got)


def test_costs(spark):
    from pyspark.sql import functions as F

    from hostrank.functions.udfs import front_coded_bytes

    assert M.vector_bytes(4_300_000_000) == 17_200_000_000
    assert M.exchange_cost(630, 10, 3) == {"broadcast": 630 * 629, "coordinators": 630 * 4, "neighbours": 6300}
    d = spark.createDataFrame([(["a.org/x/1", "a.org/x/2", "b.org/"],), ([],), (["é/1", "é/2"],)], "urls array<string>")
    r = d.select(M.front_coded(F.col("urls")).alias("a"), front_coded_bytes("urls").alias("b")).collect()
    assert [x.a for x in r] == [x.b for x in r]
    assert r[0].a == 1 + 9 + 1 + 1 + 1 + 6


def test_many_short_lists_share_calls(spark, monkeypatch):
    """Lists of one call are counted apart: keys of several columns, nulls among them, and ties, as by comparing all pairs."""
    rng = random.Random(9)
    rows = [(h, g, rng.randrange(1, 9), rng.randrange(1, 9)) for h in ("a", "b", "c") for g in range(5) for _ in range(rng.randrange(1, 12))]
    pos = spark.createDataFrame(rows, "host string, g long, p int, q int")
    get = lambda d, by: {tuple(r[c] for c in by): (r.n, int(r.k)) for r in d.collect()}
    monkeypatch.setattr(M, "LIST_GROUPS", 2)
    assert get(M.inversions(pos, ["host", "g"]), ["host", "g"]) == get(M.inversions(pos, ["host", "g"], "join"), ["host", "g"])
    got = get(M.inversions(pos.selectExpr("nullif(host, 'b') as host", "p", "q"), ["host"]), ["host"])
    want = get(M.inversions(pos, ["host"], "join"), ["host"])
    assert got == {((None,) if k == ("b",) else k): x for k, x in want.items()}
