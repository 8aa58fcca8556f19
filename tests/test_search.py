import pytest
from pyspark.sql import functions as F

from hostrank.operators import search as S


def setup(spark, h3=0.2):
    pages = [("h1", 11, 0.6), ("h1", 12, 0.4), ("h2", 21, 0.9), ("h2", 22, 0.1), ("h3", 31, 1.0)]
    local = spark.createDataFrame(pages, "host string, page_id long, score double")
    terms = local.select(F.lit("word").alias("term"), "page_id", "host")
    hosts = spark.createDataFrame([("h1", 0.5), ("h2", 0.3), ("h3", h3)], "host string, score double")
    queries = spark.createDataFrame([(0, ["word"])], "query_id long, terms array<string>")
    return queries, S.build_index(terms), terms, local, hosts


@pytest.mark.parametrize("form", ["closed", "loop"])
def test_hand_example(spark, form):
    q, index, terms, local, hosts = setup(spark)
    r = S.route_progressive(q, index, terms, local, hosts, k=2, s=1, form=form)
    assert [(x.page_id, round(x.fused_score, 6)) for x in r.results.orderBy("pos").collect()] == [(11, 0.3), (21, 0.27)]
    c = S.routing_cost(r, q, terms).first()
    assert (c.hosts_possible, c.contacted, c.rows_possible, c.received) == (3, 2, 5, 4)
    push = S.route_progressive(q, index, terms, local, hosts, k=2, s=1, form=form, push_threshold=True)
    assert S.routing_cost(push, q, terms).first().received == 3
    assert [x.page_id for x in push.results.orderBy("pos").collect()] == [11, 21]


@pytest.mark.parametrize("form", ["closed", "loop"])
def test_tie_at_the_threshold_is_asked(spark, form):
    r = S.route_progressive(*setup(spark, 0.27), k=2, s=1, form=form)
    assert {x.host: x.contacted for x in r.trace.collect()} == {"h1": True, "h2": True, "h3": True}


def test_tighter_bound_and_early_stop(spark):
    r = S.route_progressive(*setup(spark), k=2, s=1, bound="host_max")
    assert [x.page_id for x in r.results.orderBy("pos").collect()] == [11, 21]
    one = S.route_progressive(*setup(spark), k=2, s=1, max_rounds=1)
    assert {x.host for x in one.results.collect()} == {"h1"}


def test_progressive_equals_everything(spark, sf):
    from hostrank.plans.study import Study

    s = Study(spark, sf, "docs")
    full = S.fuse(S.execute_local(s.queries, s.terms, s.refined()), s.host("local", "vertex")).cache()
    assert full.join(s.host("local", "vertex").withColumnRenamed("score", "h"), "host").filter("fused_score > h").isEmpty()
    want = {(r.query_id, r.pos): r.page_id for r in S.top(full, 3).collect()}
    for s_, push in ((1, False), (3, True)):
        got = {(r.query_id, r.pos): r.page_id for r in s.routed(3, s_, push_threshold=push).results.collect()}
        assert got == want


def test_ring_and_pairs(spark):
    d = spark.createDataFrame([("a",), ("b",)], "term string").select(S.ring_owner(F.col("term"), 8).alias("o")).collect()
    assert all(0 <= r.o < 8 for r in d)
    t = spark.createDataFrame([("x", 1, "h"), ("y", 1, "h"), ("x", 2, "i"), ("y", 2, "i"), ("z", 2, "i")], "term string, page_id long, host string")
    assert [(r.term_a, r.term_b, r.df, r.hosts) for r in S.pair_index(t, 2).collect()] == [("x", "y", 2, ["h", "i"])]


def test_pairs_are_made_only_where_asked_or_among_the_best(spark, monkeypatch):
    """The best pairs are those of the complete index, also where words tie or are too few; an index for queries has their pairs alone; neither makes the pairs of a long title of rare words."""
    common = [(f"c{i:02d}", p, "h") for i in range(8) for p in range(40) if (p * 7 + i * 3) % 11 < 8]
    t = spark.createDataFrame(common + [(f"r{i:05d}", 0, "h") for i in range(3000)], "term string, page_id long, host string").cache()
    small = t.filter("term < 'r00040'")
    whole = S.pair_index(small, 1).orderBy(F.desc("df"), "term_a", "term_b").select("term_a", "term_b", "df").collect()
    for k, seed in ((5, 4), (25, 8), (2000, 64)):
        assert S.best_pairs(small, k, seed).collect() == whole[:k]
    count, real = spark.sparkContext.accumulator(0), S.together

    def seen(batches):
        for b in batches:
            count.add(b.num_rows)
            yield b

    monkeypatch.setattr(S, "together", lambda w: (lambda d: d.mapInArrow(seen, d.schema))(real(w)))
    assert S.best_pairs(t, 5).collect() == whole[:5]
    q = spark.createDataFrame([(0, ["c01", "c00"]), (1, ["c02"]), (2, ["c05", "r00000", "c00"]), (3, ["r00001", "r00002"])], "query_id long, terms array<string>")
    part = {(r.term_a, r.term_b): r.df for r in S.pair_index(t, 1, q).collect()}
    of = {(r.term_a, r.term_b): r.df for r in whole}
    assert part == {k: of[k] for k in (("c00", "c01"), ("r00001", "r00002"))}
    assert 0 < count.value < 150_000  # the complete index makes more than 4,498,500
