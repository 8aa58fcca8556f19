from pyspark.sql import functions as F

from hostrank.functions import url as U
from hostrank.sources import graphs as G
from hostrank.sources import io


def test_urls(spark):
    d = spark.createDataFrame([("HTTP://A.Example.org/x/1.html?q#f",), ("https://a.example.org/x/1/",), ("nothing",), (None,)], "url string")
    r = d.select(U.host_of(F.col("url")).alias("h"), U.canonical_url(F.col("url")).alias("c")).collect()
    assert [x.h for x in r] == ["a.example.org", "a.example.org", None, None]
    assert r[0].c == r[1].c == "a.example.org/x/1"
    links = spark.createDataFrame([("/a",), ("b",), ("#top",), ("mailto:x@y.z",), ("//q.org/z?k",), ("http://Q.org",)], "href string")
    assert [x.r for x in links.select(U.resolved(F.col("href"), F.lit("h.org")).alias("r")).collect()] == ["h.org/a", "h.org/b", None, None, "q.org/z", "q.org/"]


def test_edge_files(spark, tmp_path):
    e = spark.createDataFrame([(1, 2, "a", "b"), (3, 4, "c", "c")], io.EDGE)
    for fmt in ("parquet", "orc", "json", "csv", "text"):
        io.write_edges(e, str(tmp_path / fmt), fmt)
        assert sorted(io.read_edges(spark, str(tmp_path / fmt), fmt).collect()) == sorted(e.collect())
    io.save_graph(e, "edges_by_host", 4)
    assert spark.table("edges_by_host").count() == 2
    io.save_by_host(spark.createDataFrame([("a", 1, 0.5), ("b", 2, 0.5)], "host string, page_id long, score double"), str(tmp_path / "scores"))
    io.save_by_host(spark.createDataFrame([("a", 1, 0.7)], "host string, page_id long, score double"), str(tmp_path / "scores"))
    assert {(r.host, r.score) for r in spark.read.parquet(str(tmp_path / "scores")).collect()} == {("a", 0.7), ("b", 0.5)}


def test_redirects_and_levels(spark):
    links = spark.createDataFrame([(1, 2, "a", "a"), (3, 5, "a", "b"), (1, 7, "a", "a")], io.EDGE)
    moved = spark.createDataFrame([(2, 3), (3, 5), (7, 8), (8, 7)], "src_id long, dst_id long")
    got = {(r.src, r.dst) for r in G.apply_redirects(links, moved).collect()}
    assert (1, 5) in got and (3, 5) in got and not any(b in (2, 3) for _, b in got)
    levels = {r.page_id: r.level for r in G.bfs_levels(links, spark.createDataFrame([(1,)], "page_id long")).collect()}
    assert levels == {1: 0, 2: 1, 7: 1}
    assert G.restrict_domain(spark.createDataFrame([(1, 2, "x.a.org", "a.org"), (1, 3, "x.a.org", "b.org")], io.EDGE), "a.org").count() == 1


def test_duplicates_and_hosts(spark):
    p = spark.createDataFrame([(5, "http://a.b.org/x/"), (3, "https://a.b.org/x.html"), (4, "http://a.b.org/y")], "page_id long, url string")
    assert {r.page_id: r.kept for r in G.merge_duplicates(p).collect()} == {5: 3, 3: 3, 4: 4}
    v = p.withColumn("host", U.host_of(F.col("url")))
    assert {r.host for r in G.assign_host(v, "domain").collect()} == {"b.org"}
    assert {r.host for r in G.assign_host(v, "server", spark.createDataFrame([("a.b.org", "10.0.0.1")], "host string, server string")).collect()} == {"10.0.0.1"}


def test_udfs(spark):
    from hostrank.functions.udfs import register

    register(spark)
    assert [tuple(r) for r in spark.sql("""select * from anchors('<p><a href="/x">One <b>two</b></a> <a class="k" href="/y">z</a>')""").collect()] == [(0, "/x", "One two"), (1, "/y", "z")]
    assert spark.sql("select kendall_inversions(p, q) as k from values (1, 2), (2, 1), (3, 3) as t(p, q)").first().k == 1


def test_scan_reads_only_what_it_needs(spark, sf):
    plan = io.table(spark, sf, "pages").select("page_id").filter("page_id > 10")._jdf.queryExecution().executedPlan().toString()
    assert "html" not in plan and "PushedFilters: [IsNotNull(page_id), GreaterThan(page_id,10)]" in plan
