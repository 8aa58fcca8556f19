"""Hand-solved graphs and invariants of the ranks."""

import pytest

from hostrank.operators import power as P
from hostrank.operators import ranks as R
from hostrank.options import RankOptions

EXACT = RankOptions(tol=1e-12, max_iter=400)


def graph(spark, hosts, links):
    """hosts: {name: page ids}; links: pairs."""
    of = {p: h for h, ps in hosts.items() for p in ps}
    v = spark.createDataFrame([(p, h, f"{h}/{p}", f"page {p}", True) for p, h in of.items()], "page_id long, host string, url string, title string, crawled boolean")
    e = spark.createDataFrame([(a, b, of[a], of[b]) for a, b in links], "src long, dst long, src_host string, dst_host string")
    return v, e


def by_id(df):
    return {r.page_id: r.score for r in df.collect()}


@pytest.mark.parametrize(
    ("links", "pages", "want"),
    [([(1, 2)], 2, {1: 0.350877, 2: 0.649123}), ([(1, 4), (2, 4), (3, 4)], 4, {1: 0.152672, 4: 0.541985}), ([(1, 2), (2, 3), (3, 1)], 3, {1: 1 / 3, 2: 1 / 3, 3: 1 / 3})],
)
@pytest.mark.parametrize("distributed", [False, True])
def test_chain_star_cycle(spark, links, pages, want, distributed):
    if distributed and pages != 2:
        pytest.skip("one graph is enough for the slow way")
    v, e = graph(spark, {"m": range(1, pages + 1)}, links)
    got = by_id(P.power_rank(v, e, RankOptions(tol=1e-9, max_iter=60) if distributed else EXACT, distributed=distributed))
    assert sum(got.values()) == pytest.approx(1)
    for k, s in want.items():
        assert got[k] == pytest.approx(s, abs=1e-6)


def test_outside_vertex(spark):
    v, e = graph(spark, {"m": [1, 2], "x": [9]}, [(1, 2), (1, 9), (9, 2)])
    got = by_id(R.local_rank(v, e, "vertex", opts=EXACT).filter("host = 'm'"))
    assert got[1] == pytest.approx(0.275009, abs=1e-6)
    assert got[2] == pytest.approx(0.724991, abs=1e-6)


def test_hosts(spark):
    v, e = graph(spark, {"m": [1], "n": [2], "p": [3]}, [(1, 2), (2, 1), (3, 1)])
    got = {r.host: r.score for r in R.host_rank(e, v.select("host").distinct(), opts=EXACT).collect()}
    assert got["m"] == pytest.approx(0.486486, abs=1e-6)
    assert got["n"] == pytest.approx(0.463514, abs=1e-6)
    assert got["p"] == pytest.approx(0.05, abs=1e-6)
    assert all(abs(sum(x.prob for x in r.row) - 1) < 1e-12 for r in R.host_rows(e).collect())


@pytest.mark.parametrize(("detail", "adjusted", "stepped"), [("counts", (0.610526, 0.389474), (0.240526, 0.759474)), ("scores", (0.546939, 0.453061), (0.267551, 0.732449))])
def test_refinement(spark, detail, adjusted, stepped):
    v, e = graph(spark, {"m": [1, 2], "n": [3, 5]}, [(1, 2), (5, 3), (3, 1)])
    local = R.local_rank(v, e, opts=EXACT)
    hosts = spark.createDataFrame([("m", 0.6), ("n", 0.4)], "host string, score double")
    got = by_id(R.adjusted(local, hosts, e, detail))
    assert (got[1], got[2]) == (pytest.approx(adjusted[0], abs=1e-6), pytest.approx(adjusted[1], abs=1e-6))
    refined = R.refine(v, local, hosts, e, detail)
    got = by_id(refined)
    assert (got[1], got[2]) == (pytest.approx(stepped[0], abs=1e-6), pytest.approx(stepped[1], abs=1e-6))
    # iterated on, a refined vector returns to the unrefined one
    from pyspark.sql import functions as F

    start = refined.select(F.col("host").alias("scope"), F.col("page_id").alias("id"), F.col("score").alias("value"))
    back = {r.id: r.score for r in P.solve_blocks(R.scoped(v), R.intra(e), EXACT, start=start).collect()}
    assert back[1] == pytest.approx(0.350877, abs=1e-6)


def test_without_inter_links(spark):
    v, e = graph(spark, {"m": [1, 2, 3], "n": [4, 5]}, [(1, 2), (2, 3), (3, 1), (1, 3), (4, 5)])
    truth = by_id(R.restrict_to_host(v, P.power_rank(v, e, EXACT)))
    drop, vertex = by_id(R.local_rank(v, e, opts=EXACT)), by_id(R.local_rank(v, e, "vertex", opts=EXACT))
    for k in truth:
        assert drop[k] == pytest.approx(truth[k], abs=1e-6)
        assert vertex[k] == pytest.approx(truth[k], abs=1e-6)
    assert {round(r.score, 9) for r in R.host_rank(e, v.select("host").distinct(), opts=EXACT).collect()} == {0.5}


def test_batched_equals_block(spark, sf):
    from hostrank.sources.graphs import overlay_graph

    g = overlay_graph(spark, sf)
    o = RankOptions(fixed_iters=6)
    a = {r.id: r.score for r in P.solve_blocks(R.scoped(g.vertices), R.intra(g.links), o).collect()}
    b = {r.id: r.score for r in P.iterate(R.scoped(g.vertices), R.intra(g.links), o).collect()}
    assert a.keys() == b.keys()
    assert all(abs(a[k] - b[k]) < 1e-12 for k in a)


def test_only_some_hosts(spark):
    v, e = graph(spark, {"m": [1, 2], "n": [4, 5]}, [(1, 2), (4, 5)])
    only = spark.createDataFrame([("n",)], "host string")
    assert set(by_id(R.local_rank(v, e, only=only))) == {4, 5}


def test_partitioning_by_host_needs_no_exchange(spark):
    """Contributions inside hosts are summed where they are when both sides are dealt by host."""
    from pyspark.sql import functions as F

    keep = {k: spark.conf.get(k) for k in ("spark.sql.adaptive.enabled", "spark.sql.autoBroadcastJoinThreshold", "spark.sql.requireAllClusterKeysForCoPartition")}
    try:
        for k, x in zip(keep, ("false", "-1", "false"), strict=True):
            spark.conf.set(k, x)
        v, e = graph(spark, {"m": [1, 2, 3], "n": [4, 5]}, [(1, 2), (2, 3), (3, 1), (4, 5)])
        state = v.select("host", "page_id", F.lit(0.2).alias("x")).repartition("host").checkpoint()
        edges = R.intra(e).withColumnRenamed("scope", "host").repartition("host").checkpoint()
        both = state.join(edges, (state.host == edges.host) & (state.page_id == edges.src)).groupBy(state.host, "dst").agg(F.sum("x"))
        assert "Exchange" not in both._jdf.queryExecution().executedPlan().toString()
    finally:
        for k, x in keep.items():
            spark.conf.set(k, x)


@pytest.mark.parametrize("fixed", [3, None])
def test_many_scopes_share_calls_and_large_ones_go_by_blocks(spark, monkeypatch, fixed):
    """Small scopes solved together, and scopes cut into many blocks, have the scores of scopes solved one by one; weights, starts and tolerances included."""
    import random

    from pyspark.sql import functions as F

    rng = random.Random(4)
    verts = [(s, i) for k, s in enumerate("abcdefg") for i in [-1, *range(3 * k + 2)]]
    by = {s: [i for t, i in verts if t == s] for s, _ in verts}
    edges = sorted({(s, rng.choice(x), rng.choice(x)) for s, x in by.items() if s != "a" for _ in range(3 * len(x))})
    v = spark.createDataFrame(verts, "scope string, id long")
    e = spark.createDataFrame([(*x, rng.randrange(1, 5) * 1.0) for x in edges], "scope string, src long, dst long, w double")
    start = v.filter("id % 3 <> 1").select("scope", "id", (F.col("id") + 2.0).alias("value"))
    opts = RankOptions(fixed_iters=fixed, tol=1e-3)

    def plain(s):
        """The scope's own loop."""
        n, out = len(by[s]), {}
        mine = [(a, b, c) for (t, a, b), c in weighted if t == s]
        for a, _, c in mine:
            out[a] = out.get(a, 0) + c
        x = {i: (i + 2.0 if i % 3 != 1 else 0.0) for i in by[s]}
        whole = sum(x.values())
        x = {i: y / whole for i, y in x.items()}
        for _ in range(fixed or opts.max_iter):
            y = dict.fromkeys(x, 0.0)
            for a, b, c in mine:
                y[b] += opts.damping * x[a] * c / out[a]
            lost = sum(x.values()) - sum(y.values())
            new = {i: y[i] + lost / n for i in x}
            change, x = sum(abs(new[i] - x[i]) for i in x), new
            if not fixed and change < opts.tol:
                break
        return x

    weighted = [((r.scope, r.src, r.dst), r.w) for r in e.collect()]
    want = {(s, i): y for s in by for i, y in plain(s).items()}
    monkeypatch.setattr(P, "SCOPE_GROUPS", 2)
    monkeypatch.setattr(P, "BLOCK_EDGES", 4)
    monkeypatch.setattr(P, "TOLD_VERTICES", 0 if fixed else 1000)
    for solve in (P.solve_blocks, P.iterate)[: 2 if fixed else 1]:
        got = {(r.scope, r.id): r.score for r in solve(v, e, opts, "w", None, start).collect()}
        assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-12 for k in want)
    state, links = P.in_blocks(P.with_start(v), e, opts, "w")
    assert state.count() > len(by) and links.groupBy("scope").count().filter("count > 4").count() > 0


def jobs_of(spark, make):
    """What make() gives, and the number of Spark jobs it took."""
    sc = spark.sparkContext
    before = sc.parallelize([0], 1)
    before.count()
    newest = lambda: sc._jsc.sc().dagScheduler().nextJobId()
    first = newest()
    out = make()
    return out, newest() - first


def test_refinement_is_not_made_over_and_over(spark):
    """A refined rank takes few jobs and a plan of few exchanges: the driver keeps a thread and a plan for each."""
    from hostrank.plans.study import Study
    from hostrank.sources.graphs import Graph

    v, e = graph(spark, {"m": [1, 2], "n": [3, 5]}, [(1, 2), (5, 3), (3, 1)])
    s = Study(spark, "", Graph(v, e))
    frame = R.refine(s.vertices, s.local("drop"), s.host("none"), s.links, "counts", s.opts)
    assert frame._jdf.queryExecution().executedPlan().toString().count("Exchange") <= 14
    rows, jobs = jobs_of(spark, lambda: {(r.local, r.host) for r in s.combinations("counts").collect()})
    assert rows == {(o, w) for o in ("drop", "vertex") for w in ("none", "local")}
    assert jobs <= 130


@pytest.mark.parametrize("limit", [4, 4_000_000])
def test_one_step_by_each_way_counts_ids_that_are_not_there(spark, limit):
    """One step from given values, teleport included, equals the plain one; values of unknown ids count in the sum of their scope and go nowhere."""
    v = spark.createDataFrame([("a", 1), ("a", 2), ("a", 3), ("b", 1), ("b", 7)], "scope string, id long")
    e = spark.createDataFrame([("a", 1, 2), ("a", 1, 3), ("a", 2, 3), ("b", 7, 1)], "scope string, src long, dst long")
    start = spark.createDataFrame([("a", 1, 2.0), ("a", 3, 1.0), ("a", 9, 1.0), ("b", 7, 5.0), ("b", 2, 5.0), ("c", 1, 1.0)], "scope string, id long, value double")
    teleport = spark.createDataFrame([("a", 2, 1.0), ("b", 1, 1.0), ("b", 7, 3.0)], "scope string, id long, value double")
    p = P.transitions(e)
    want = {(r.scope, r.id): r.x for r in P.step(P.with_out(P.with_start(v, teleport, start), p), p, 0.85).collect()}
    got = {(r.scope, r.id): r.score for r in P.rank_one_step(v, e, start, RankOptions(block_limit=limit), teleport).collect()}
    assert got.keys() == want.keys() and all(abs(got[k] - want[k]) < 1e-12 for k in want)
    assert want["a", 1] == 0 and want["a", 2] == pytest.approx(0.85 / 4 + 0.75 - 0.85 / 2)
