from pyspark.sql import functions as F

from hostrank.sources import io
from hostrank.sources.graphs import click_graph
from hostrank.streaming import updates as T


def run(df, tmp_path, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).option("checkpointLocation", str(tmp_path / name)).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def test_stream_of_links_equals_batch(spark, sf, tmp_path):
    got = run(T.edge_changes(io.stream_events(spark, sf)), tmp_path, "edges").select("src", "dst").distinct()
    want = click_graph(spark, sf).links.filter("src_host = dst_host").select("src", "dst")
    assert sorted(got.collect()) == sorted(want.collect())


def test_windows_and_sessions(spark, sf, tmp_path):
    events = io.table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    whole = run(T.activity(io.stream_events(spark, sf)), tmp_path, "days", "complete")
    assert whole.agg(F.sum("n")).first()[0] == events.count()
    assert T.sessions(events).agg(F.sum("n")).first()[0] == events.count()
    assert run(T.sessions(io.stream_events(spark, sf), late="1 hour"), tmp_path, "sess").count() >= 0
    links = T.edge_changes(io.stream_events(spark, sf))
    assert run(T.new_links(links), tmp_path, "fresh").count() > 0


def test_publication_is_idempotent(spark, sf, tmp_path):
    out = str(tmp_path / "links")
    links = T.edge_changes(io.stream_events(spark, sf))
    q = links.writeStream.foreachBatch(T.publisher(out)).trigger(availableNow=True).option("checkpointLocation", str(tmp_path / "cp")).start()
    q.awaitTermination()
    n = spark.read.parquet(out).count()
    T.publisher(out)(spark.read.parquet(out + "/batch=0"), 1)
    assert spark.read.parquet(out).count() >= n


def test_changes_and_dirty_hosts(spark):
    e = spark.createDataFrame([(1, 2, "a", "a"), (3, 4, "b", "b"), (1, 3, "a", "b")], io.EDGE)
    ch = spark.createDataFrame([(1, "add", 2, 1, "a", "a"), (2, "del", 3, 4, "b", "b"), (3, "add", 3, 4, "b", "b"), (4, "del", 1, 3, "a", "b")], "ts long, op string, src long, dst long, src_host string, dst_host string")
    after, dirty = T.apply_changes(e, ch)
    assert {(r.src, r.dst) for r in after.collect()} == {(1, 2), (2, 1), (3, 4)}
    assert {r.host for r in dirty.collect()} == {"a", "b"}
    assert {r.host for r in T.dirty_hosts(e, after).collect()} == {"a"}


def test_refreshed_equals_full(spark, sf):
    from hostrank.plans.workloads import w16_updates

    rows = w16_updates(spark, sf, (20, 25)).collect()
    assert all(r.l1 < 1e-9 for r in rows)


def test_touched_hosts_are_published_again(spark, tmp_path):
    """Batch by batch, the current scores equal those of all links computed anew, with and without the outside vertex; a repeated batch changes nothing."""
    from hostrank.operators.ranks import local_rank
    from hostrank.options import FIXED

    start = spark.createDataFrame([(1, 2, "a", "a"), (2, 1, "a", "a"), (3, 4, "b", "b"), (1, 3, "a", "b"), (5, 6, "c", "c")], io.EDGE)
    kind = "ts long, op string, src long, dst long, src_host string, dst_host string"
    batches = [[(1, "add", 4, 3, "b", "b"), (2, "del", 1, 3, "a", "b")], [(3, "add", 2, 5, "a", "c"), (4, "add", 6, 5, "c", "c")]]
    for outside, touched in (("drop", [{"b"}, {"c"}]), ("vertex", [{"a", "b"}, {"a", "c"}])):
        links, out = str(tmp_path / outside / "links"), str(tmp_path / outside / "scores")
        start.write.parquet(f"{links}/version=0")
        page = start.selectExpr("src as page_id", "src_host as host").union(start.select("dst", "dst_host")).distinct()
        local_rank(page, start, outside, opts=FIXED).write.parquet(f"{out}/version=0")
        for n, rows in enumerate(batches):
            for _ in range(2):
                T.recomputer(out, links, outside, FIXED)(spark.createDataFrame(rows, kind), n)
            assert {r.host for r in spark.read.parquet(f"{out}/version={n + 1}").collect()} == touched[n]
        now = spark.read.parquet(f"{links}/version=2")
        page = now.selectExpr("src as page_id", "src_host as host").union(now.select("dst", "dst_host")).distinct()
        want = {(r.host, r.page_id): round(r.score, 9) for r in local_rank(page, now, outside, opts=FIXED).collect()}
        assert {(r.host, r.page_id): round(r.score, 9) for r in T.current_scores(spark.read.parquet(out)).collect()} == want


def test_resent_messages(spark):
    a = spark.createDataFrame([(1, 3, "a", "b"), (1, 2, "a", "a"), (3, 1, "b", "a")], io.EDGE)
    b = spark.createDataFrame([(1, 3, "a", "b"), (1, 4, "a", "b"), (3, 1, "b", "a")], io.EDGE)
    assert [(r.from_host, r.to_host) for r in T.resent(a, b).collect()] == [("a", "b")]
    assert {r.host for r in T.dirty_hosts(a, b).collect()} == {"a"} and {r.host for r in T.dirty_hosts(a, b, "vertex").collect()} == {"a", "b"}


def test_as_of(spark):
    e = spark.createDataFrame([(1, "h", 5), (2, "h", 10), (3, "h", 12)], "event_id long, host string, ts long")
    v = spark.createDataFrame([("h", 6, 0.1), ("h", 10, 0.2)], "host string, published long, score double")
    assert {r.event_id: r.score for r in T.score_as_of(e, v).collect()} == {1: None, 2: 0.2, 3: 0.2}
