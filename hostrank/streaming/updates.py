"""Changing graphs: which hosts a change touches, their ranks anew, and streams of link changes."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostrank.operators.ranks import local_rank, outside_edges
from hostrank.options import RankOptions


def apply_changes(links: DataFrame, changes: DataFrame, outside: str = "drop") -> tuple[DataFrame, DataFrame]:
    """(links after, hosts touched): changes are ts, op ('add' or 'del'), src, dst, src_host, dst_host; the last one of a link counts.

    ``outside='vertex'``: links between hosts touch both of them.
    """
    link = ["src", "dst", "src_host", "dst_host"]
    last = changes.groupBy(*link).agg(F.max_by("op", "ts").alias("op"))
    kept = links.join(last, link, "left_anti").unionByName(last.filter("op = 'add'").select(*link))
    # without the outside vertex a host's own rank changes with its own links only
    own = last.filter("src_host = dst_host") if outside == "drop" else last
    ends = own.select(F.col("src_host").alias("host")) if outside == "drop" else own.select(F.explode(F.array("src_host", "dst_host")).alias("host"))
    return kept, ends.distinct()


def dirty_hosts(before: DataFrame, after: DataFrame, outside: str = "drop") -> DataFrame:
    """host: those whose own graph differs between two versions (links): the links inside, or with the outside ``vertex`` also those to and from it."""
    if outside == "drop":
        own = lambda x: x.filter("src_host = dst_host").select("src", "dst", F.col("src_host").alias("host"))
    else:
        own = lambda x: outside_edges(x).withColumnRenamed("scope", "host")
    a, b = own(before), own(after)
    return a.exceptAll(b).union(b.exceptAll(a)).select("host").distinct()


def resent(before: DataFrame, after: DataFrame) -> DataFrame:
    """from_host, to_host of the messages between hosts that must be sent again: what they tell (targets and numbers of links) is not what was told."""
    told = lambda x: x.filter("src_host <> dst_host").groupBy("src_host", "dst_host", "dst").agg(F.count("*").alias("n"))
    a, b = told(before), told(after)
    return a.exceptAll(b).union(b.exceptAll(a)).select(F.col("src_host").alias("from_host"), F.col("dst_host").alias("to_host")).distinct()


def refreshed(vertices: DataFrame, links: DataFrame, old: DataFrame, dirty: DataFrame, opts: RankOptions = RankOptions(), outside: str = "drop") -> DataFrame:
    """Local ranks where only the touched hosts are computed again; hosts that are gone are dropped."""
    new = local_rank(vertices, links, outside, opts=opts, only=dirty)
    hosts = vertices.select("host").distinct()
    return old.join(dirty, "host", "left_anti").join(hosts, "host", "left_semi").unionByName(new)


EDGE = "ts timestamp, user_id bigint, src bigint, dst bigint, src_host string, dst_host string"


def edge_changes(events: DataFrame) -> DataFrame:
    """A stream of links from an event to the user's next, kept by user between batches.

    Events of a batch are put in order; one older than what was seen of its user is left to the next full computation.
    """
    from hostrank.sources.graphs import EVENT_TYPES

    code = F.col("user_id") * 16 + F.coalesce(F.array_position(F.array(*(F.lit(t) for t in EVENT_TYPES)), F.col("event_type")), F.lit(0))

    def follow(key, batches, state):  # noqa: ANN001, ANN202
        import pandas as pd

        rows = pd.concat(list(batches), ignore_index=True).sort_values(["ts", "event_id"])
        seen, page = state.get if state.exists else (None, None)
        at = rows["ts"].astype("datetime64[ns]").astype("int64")
        rows = rows[at >= seen] if seen is not None else rows
        if len(rows):
            state.update((int(at[rows.index[-1]]), int(rows["page"].iloc[-1])))
        last = rows["page"].shift(1, fill_value=-1 if page is None else page)
        out = pd.DataFrame({"ts": rows["ts"], "user_id": key[0], "src": last, "dst": rows["page"], "src_host": f"u{key[0]}", "dst_host": f"u{key[0]}"})
        yield out[(out["src"] != out["dst"]) & (out["src"] != -1)]

    from pyspark.sql.streaming.state import GroupStateTimeout

    return events.withColumn("page", code).select("event_id", "ts", "user_id", "page").groupBy("user_id").applyInPandasWithState(follow, EDGE, "seen long, page long", "append", GroupStateTimeout.NoTimeout)


def activity(events: DataFrame, length: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """user_id, begin, n by tumbling or sliding windows; events later than ``late`` are left out."""
    w = F.window("ts", length, slide) if slide else F.window("ts", length)
    return events.withWatermark("ts", late).groupBy(w, "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("window.start").alias("begin"), "n")


def recency_links(links: DataFrame, length: str = "7 days", slide: str = "1 day") -> DataFrame:
    """src, dst, begin, w: how often a link was used in each sliding window, a weight that forgets."""
    return links.groupBy(F.window("ts", length, slide), "src", "dst").agg(F.count("*").alias("w")).select("src", "dst", F.col("window.start").alias("begin"), "w")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str | None = None) -> DataFrame:
    """user_id, begin, end, n of runs of events no more than ``gap`` apart."""
    e = events.withWatermark("ts", late) if late else events
    return e.groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n")).select("user_id", F.col("session_window.start").alias("begin"), F.col("session_window.end").alias("end"), "n")


def new_links(changes: DataFrame, late: str = "1 hour") -> DataFrame:
    """Each link once within the time that late events have.

    The projection after the watermark turns the batches that Python returned into rows, which the exchange needs.
    """
    rows = changes.withWatermark("ts", late).withColumns({c: F.coalesce(c, F.lit(-1).cast("bigint")) for c in ("src", "dst")})
    return rows.dropDuplicatesWithinWatermark(["src", "dst"])


def with_host_scores(changes: DataFrame, host_scores: DataFrame) -> DataFrame:
    """Changes with the static score of their host."""
    return changes.join(host_scores.select(F.col("host").alias("src_host"), F.col("score").alias("host_score")), "src_host", "left")


def session_links(events: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """src, dst, user_id of links from an event to the user's next in the same session (event_id, ts, user_id, page)."""
    from pyspark.sql import Window as W

    mine = W.partitionBy("user_id").orderBy("ts", "event_id")
    away = F.lag("ts").over(mine) + F.expr(f"interval {gap}") < F.col("ts")
    session = F.sum(F.coalesce(away, F.lit(False)).cast("int")).over(mine.rowsBetween(W.unboundedPreceding, W.currentRow))
    rows = events.select("event_id", "ts", "user_id", "page").withColumn("session", session)
    after = F.lead("page").over(W.partitionBy("user_id", "session").orderBy("ts", "event_id"))
    return rows.select(F.col("page").alias("src"), after.alias("dst"), "user_id").filter("dst is not null and dst <> src").distinct()


def recomputer(path: str, links_path: str, outside: str = "drop", opts: RankOptions = RankOptions()):  # noqa: ANN201
    """A foreachBatch function that applies a batch of changes (as ``apply_changes`` takes them) and publishes the ranks of the hosts it touches.

    Version 0 of the links stands in ``links_path/version=0``; batch n reads version n and writes version n + 1 and the touched hosts' scores of
    that version under ``path/version=n+1``. A batch that is repeated reads and writes the same versions, so it replaces itself.
    ``current_scores`` reads each host's last version.
    """

    def recompute(batch: DataFrame, number: int) -> None:
        spark = batch.sparkSession
        after, dirty = apply_changes(spark.read.parquet(f"{links_path}/version={number}"), batch, outside)
        after.write.mode("overwrite").parquet(f"{links_path}/version={number + 1}")
        links = spark.read.parquet(f"{links_path}/version={number + 1}")
        page = links.select(F.col("src").alias("page_id"), F.col("src_host").alias("host")).union(links.select("dst", "dst_host")).distinct()
        local_rank(page, links, outside, opts=opts, only=dirty).write.mode("overwrite").parquet(f"{path}/version={number + 1}")

    return recompute


def current_scores(versions: DataFrame) -> DataFrame:
    """host, page_id, score of each host's last version (version, host, page_id, score)."""
    last = versions.groupBy("host").agg(F.max("version").alias("version"))
    return versions.join(last, ["host", "version"]).select("host", "page_id", "score")


def publisher(path: str):  # noqa: ANN201
    """A foreachBatch function that writes a batch's links to a folder of its number: a batch that is repeated replaces itself."""

    def publish(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={number}")

    return publish


def score_as_of(events: DataFrame, versions: DataFrame) -> DataFrame:
    """events (ts, host) with the score of the last version (host, published, score) no later than ts: an as-of join by one window."""
    from pyspark.sql import Window as W

    e = events.select("event_id", "host", "ts", F.lit(None).cast("double").alias("s"), F.lit(1).alias("kind"))
    v = versions.select(F.lit(None).cast("bigint").alias("event_id"), "host", F.col("published").alias("ts"), F.col("score").alias("s"), F.lit(0).alias("kind"))
    last = F.last("s", ignorenulls=True).over(W.partitionBy("host").orderBy("ts", "kind").rowsBetween(W.unboundedPreceding, W.currentRow))
    return e.union(v).withColumn("score", last).filter("kind = 1").select("event_id", "host", "ts", "score")
