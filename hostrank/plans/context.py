"""Relational queries around the ranks: what users of the scores ask of the other tables, one for each kind of operator."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.operators import search as S
from hostrank.operators.joins import nested_by_blocks
from hostrank.plans.oracle import Sql
from hostrank.plans.study import Study
from hostrank.sources.graphs import click_graph
from hostrank.sources.io import table
from hostrank.streaming import updates as T

QUERIES: dict = {}
SQL: dict[str, str] = {}


def _query(sql: str):  # noqa: ANN202
    def put(f):  # noqa: ANN001, ANN202
        QUERIES[f.__name__] = f
        SQL[f.__name__] = sql
        return f

    return put


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def _fused_sql(graph: str) -> tuple[Sql, str]:
    q = Sql(graph)
    local = q.local("vertex")
    host = q.hosts("local", local)
    return q, q.fused(q.refine(local, host, "scores"), host)


@_query("SELECT coalesce(r_name, 'all') AS region, coalesce(n_name, 'all') AS nation, count(*) AS customers, round(sum(c_acctbal), 2) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def rollup_regions(spark: SparkSession, sf_dir: str) -> DataFrame:
    n = table(spark, sf_dir, "nation").join(F.broadcast(table(spark, sf_dir, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    c = table(spark, sf_dir, "customer").select("c_nationkey", "c_acctbal").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey"))
    return c.rollup("r_name", "n_name").agg(F.count("*").alias("customers"), F.round(F.sum("c_acctbal"), 2).alias("balance")).select(F.coalesce("r_name", F.lit("all")).alias("region"), F.coalesce("n_name", F.lit("all")).alias("nation"), "customers", "balance")


@_query("SELECT coalesce(l_returnflag, 'all') AS flag, coalesce(l_linestatus, 'all') AS status, count(*) AS n, grouping_id(l_returnflag, l_linestatus) AS level FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube_line_flags(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.grouping_id("l_returnflag", "l_linestatus").alias("level")).select(F.coalesce("l_returnflag", F.lit("all")).alias("flag"), F.coalesce("l_linestatus", F.lit("all")).alias("status"), "n", "level")


@_query("SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'error') AS error, count(*) FILTER (event_type = 'view') AS view FROM events WHERE event_type IN ('click', 'error', 'view') GROUP BY 1")
def pivot_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    kinds = ["click", "error", "view"]
    e = table(spark, sf_dir, "events").select("user_id", "event_type").filter(F.col("event_type").isin(kinds))
    return e.groupBy("user_id").pivot("event_type", kinds).count().fillna(0)


_q, _f = _fused_sql("trade")


@_query(_q.select(f"SELECT page_id, host, title AS name, round(score, 10) AS score, pos FROM (SELECT *, row_number() OVER (ORDER BY round(score, 12) DESC, page_id) AS pos FROM {_f}) JOIN v USING (page_id) WHERE pos <= 20"))
def top_traders(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Study(spark, sf_dir, "trade")
    first = s.fused().orderBy(F.desc(F.round("score", 12)), "page_id").limit(20)
    ranked = first.withColumn("pos", F.row_number().over(W.orderBy(F.desc(F.round("score", 12)), "page_id")))
    return ranked.join(s.vertices, "page_id").select("page_id", "host", F.col("title").alias("name"), F.round("score", 10).alias("score"), "pos")


_q = Sql("trade")
_h = _q.hosts("local", _q.local("vertex"))
_q.add("nt", f"SELECT host, ntile(5) OVER (ORDER BY round(score, 12) DESC, host) AS fifth FROM {_h}")


@_query(_q.select("SELECT fifth, count(*) AS orders, round(sum(o_totalprice), 2) AS revenue FROM orders JOIN customer ON o_custkey = c_custkey JOIN nt ON nt.host = 'n' || CAST(c_nationkey AS VARCHAR) GROUP BY 1"))
def revenue_by_host_fifth(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Study(spark, sf_dir, "trade")
    fifth = s.host("local", "vertex").select("host", F.ntile(5).over(W.orderBy(F.desc(F.round("score", 12)), "host")).alias("fifth"))
    o = table(spark, sf_dir, "orders").select("o_custkey", "o_totalprice").join(table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    return o.withColumn("host", F.concat(F.lit("n"), F.col("c_nationkey").cast("string"))).join(F.broadcast(fifth), "host").groupBy("fifth").agg(F.count("*").alias("orders"), F.round(F.sum("o_totalprice"), 2).alias("revenue"))


_q, _f = _fused_sql("docs")


@_query(_q.select(f"SELECT quarter, count(*) AS n, CAST(sum(quality) AS BIGINT) AS good, CAST(sum(toxic) AS BIGINT) AS toxic FROM (SELECT page_id, ntile(4) OVER (ORDER BY round(score, 12) DESC, page_id) AS quarter FROM {_f}) JOIN labels ON doc_id = page_id GROUP BY 1"))
def quality_by_score_quarter(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Study(spark, sf_dir, "docs")
    quarter = s.fused().select("page_id", F.ntile(4).over(W.orderBy(F.desc(F.round("score", 12)), "page_id")).alias("quarter"))
    return quarter.join(table(spark, sf_dir, "labels"), F.col("page_id") == F.col("doc_id")).groupBy("quarter").agg(F.count("*").alias("n"), F.sum("quality").alias("good"), F.sum("toxic").alias("toxic"))


_q = Sql("docs")
_q.glob()


@_query(_q.select("SELECT label, count(*) AS n, round(avg(score), 10) AS score FROM embeddings JOIN whole ON vec_id = page_id GROUP BY 1"))
def mean_score_by_label(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Study(spark, sf_dir, "docs")
    return table(spark, sf_dir, "embeddings").select("vec_id", "label").join(s.truth, F.col("vec_id") == F.col("page_id")).groupBy("label").agg(F.count("*").alias("n"), F.round(F.avg("score"), 10).alias("score"))


@_query("SELECT user_id, count(*) AS n, max(m) AS longest FROM (SELECT user_id, s, count(*) AS m FROM (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT user_id, event_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY 1, 2) GROUP BY 1")
def sessions_by_user(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.sessions(_events(spark, sf_dir), "6 hours").groupBy("user_id").agg(F.count("*").alias("n"), F.max("n").alias("longest"))


@_query("SELECT user_id, CAST(date_trunc('day', ts) AS VARCHAR)[:10] AS day, count(*) AS n FROM events GROUP BY 1, 2")
def activity_by_day(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.activity(_events(spark, sf_dir)).select("user_id", F.date_format("begin", "yyyy-MM-dd").alias("day"), "n")


@_query("SELECT a.user_id, count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 DAY GROUP BY 1")
def views_before_purchases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A range join as an equi-join on days: a purchase meets the views of its own and the day before."""
    e = _events(spark, sf_dir).select("user_id", "event_type", "ts", F.floor(F.unix_seconds("ts") / 86400).alias("day"))
    a = e.filter("event_type = 'view'").select("user_id", F.col("ts").alias("seen"), F.explode(F.array("day", F.col("day") + 1)).alias("day"))
    b = e.filter("event_type = 'purchase'").select("user_id", "ts", "day")
    return a.join(b, ["user_id", "day"]).filter((F.col("ts") > F.col("seen")) & (F.col("ts") <= F.col("seen") + F.expr("interval 1 day"))).groupBy("user_id").agg(F.count("*").alias("pairs"))


@_query("SELECT e.event_id, 'u' || CAST(e.user_id AS VARCHAR) AS host, round(p.value, 6) AS score FROM events e ASOF LEFT JOIN (SELECT user_id, ts, value FROM events WHERE event_type = 'purchase') p ON e.user_id = p.user_id AND e.ts >= p.ts WHERE e.event_type = 'view' AND p.value IS NOT NULL")
def last_purchase_at_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = _events(spark, sf_dir).withColumn("host", F.concat(F.lit("u"), F.col("user_id").cast("string")))
    v = e.filter("event_type = 'purchase'").select("host", F.col("ts").alias("published"), F.col("value").alias("score"))
    return T.score_as_of(e.filter("event_type = 'view'"), v).filter("score is not null").select("event_id", "host", F.round("score", 6).alias("score"))


@_query("SELECT CAST(props->>'$.k' AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
def props_by_key(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "events").groupBy(F.get_json_object("props", "$.k").cast("bigint").alias("k")).agg(F.count("*").alias("n"))


@_query(Sql("overlay").select("SELECT host, 'both' AS what FROM (SELECT src_host AS host FROM l WHERE src_host <> dst_host INTERSECT SELECT dst_host FROM l WHERE src_host <> dst_host) UNION ALL SELECT host, 'none' FROM (SELECT host FROM v EXCEPT (SELECT src_host FROM l WHERE src_host <> dst_host UNION SELECT dst_host FROM l WHERE src_host <> dst_host))"))
def hosts_by_direction(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Study(spark, sf_dir)
    out = s.links.filter("src_host <> dst_host")
    a, b = out.select(F.col("src_host").alias("host")), out.select(F.col("dst_host").alias("host"))
    return a.intersect(b).withColumn("what", F.lit("both")).union(s.vertices.select("host").subtract(a.union(b)).withColumn("what", F.lit("none")))


@_query(Sql("docs").select("SELECT page_id FROM v WHERE NOT EXISTS (SELECT 1 FROM l WHERE l.src = v.page_id) UNION ALL SELECT page_id FROM v WHERE (SELECT count(*) FROM l WHERE l.dst = v.page_id) > 3 * (SELECT count(*) / (SELECT count(*)::DOUBLE FROM v) FROM l)"))
def dangling_or_popular(spark: SparkSession, sf_dir: str) -> DataFrame:
    s = Study(spark, sf_dir, "docs")
    s.vertices.createOrReplaceTempView("hr_v")
    s.links.createOrReplaceTempView("hr_l")
    return spark.sql("""
      SELECT page_id FROM hr_v LEFT ANTI JOIN hr_l ON src = page_id
      UNION ALL
      SELECT dst AS page_id FROM hr_l GROUP BY dst HAVING count(*) > 3 * (SELECT count(*) FROM hr_l) / (SELECT count(*) FROM hr_v)""")


_q = Sql("click")
_q.add("e1", "SELECT * FROM ln WHERE ts < TIMESTAMP '2024-01-29'")
_q.add("l1", "SELECT DISTINCT user_id, src, dst FROM (SELECT user_id, page AS src, lead(page) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM e1) WHERE dst IS NOT NULL AND src <> dst")
_q.add("l2", "SELECT DISTINCT user_id, page AS src, nxt AS dst FROM ln WHERE nxt IS NOT NULL AND page <> nxt")


@_query(_q.select("SELECT DISTINCT 'u' || CAST(user_id AS VARCHAR) AS host FROM (SELECT * FROM l2 EXCEPT SELECT * FROM l1)"))
def dirty_hosts_click(spark: SparkSession, sf_dir: str) -> DataFrame:
    return T.dirty_hosts(click_graph(spark, sf_dir, until="2024-01-29 00:00:00").links, click_graph(spark, sf_dir).links)


_q = Sql("overlay")
_q.terms()
_q.add("bw", "SELECT DISTINCT item_id, unnest(regexp_extract_all(lower(text), '[a-zà-ÿß]+')) AS term FROM benchmark")


@_query(_q.select("SELECT item_id AS query_id, count(DISTINCT bw.term) AS known, count(DISTINCT host) AS hosts FROM bw JOIN terms USING (term) GROUP BY 1"))
def benchmark_words_known(spark: SparkSession, sf_dir: str) -> DataFrame:
    from hostrank.functions.url import tokens

    words = table(spark, sf_dir, "benchmark").select(F.col("item_id").alias("query_id"), F.explode(F.array_distinct(tokens(F.col("text")))).alias("term"))
    index = S.build_index(Study(spark, sf_dir).terms)
    return words.join(index.select("term", F.explode("hosts").alias("host")), "term").groupBy("query_id").agg(F.countDistinct("term").alias("known"), F.countDistinct("host").alias("hosts"))


@_query("SELECT role, count(*) AS turns, count(DISTINCT conv_id) AS conversations, max(n) AS longest FROM (SELECT *, count(*) OVER (PARTITION BY conv_id) AS n FROM conversations) GROUP BY 1")
def turns_by_role(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "conversations").select("conv_id", "role")
    n = c.groupBy("conv_id").agg(F.count("*").alias("n"))
    return c.join(n, "conv_id").groupBy("role").agg(F.count("*").alias("turns"), F.countDistinct("conv_id").alias("conversations"), F.max("n").alias("longest"))


@_query("SELECT p_brand AS brand, count(*) AS parts, round(avg(p_retailprice), 4) AS price, max(p_size) AS size FROM part GROUP BY 1")
def parts_by_brand(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").groupBy(F.col("p_brand").alias("brand")).agg(F.count("*").alias("parts"), F.round(F.avg("p_retailprice"), 4).alias("price"), F.max("p_size").alias("size"))


_q = Sql("overlay")
_q.glob()
_q.add("lw", "SELECT l.src_host AS host, sum(w.score) AS s, count(*) AS n FROM l JOIN whole w ON w.page_id = l.src GROUP BY 1")


@_query(_q.select("SELECT h.hint, host, n, round(s, 10) AS score FROM lw, (VALUES ('merge'), ('shuffle_hash'), ('broadcast'), ('shuffle_replicate_nl')) h(hint)"))
def linking_scores_by_join_hint(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Links joined with their sources' scores in each way that a hint can ask for; the nested loop meets blocks of pages, with each page's links counted."""
    s = Study(spark, sf_dir)
    host = F.col("src_host").alias("host")
    out = None
    for hint in ("merge", "shuffle_hash", "broadcast"):
        both = s.links.join(s.truth.hint(hint), F.col("src") == F.col("page_id"))
        row = both.groupBy(host).agg(F.count("*").alias("n"), F.sum("score").alias("score")).select(F.lit(hint).alias("hint"), "*")
        out = row if out is None else out.unionByName(row)
    linked = s.links.groupBy("src", "src_host").agg(F.count("*").alias("links"))
    nested = nested_by_blocks(linked, s.truth, "src", "page_id").groupBy(host).agg(F.sum("links").alias("n"), F.sum(F.col("links") * F.col("score")).alias("score"))
    return out.unionByName(nested.select(F.lit("shuffle_replicate_nl").alias("hint"), "*")).withColumn("score", F.round("score", 10))


@_query("SELECT 'users' AS what, CAST(count(DISTINCT user_id) AS DOUBLE) AS exact, true AS near FROM events UNION ALL SELECT 'pages', count(DISTINCT (user_id, event_type)), true FROM events UNION ALL SELECT 'median', quantile_disc(value, 0.5), true FROM events UNION ALL SELECT 'clicks', count(*) FILTER (event_type = 'click'), true FROM events")
def approximate_aggregates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """what, exact, near: whether a sketch's answer is as near as it promises: distinct counts (HyperLogLog, both forms), a quantile by rank, a count-min count."""
    e = table(spark, sf_dir, "events").select("user_id", "event_type", "value")
    page = F.xxhash64("user_id", "event_type")
    one = e.agg(
        F.countDistinct("user_id").cast("double").alias("users"), F.approx_count_distinct("user_id", 0.02).alias("users_hll"),
        F.countDistinct("user_id", "event_type").cast("double").alias("pages"), F.hll_sketch_estimate(F.hll_sketch_agg(page, 14)).alias("pages_hll"),
        F.percentile_disc(0.5).withinGroup(F.col("value")) if hasattr(F, "percentile_disc") else F.expr("percentile_disc(0.5) within group (order by value)").alias("median"),
        F.percentile_approx("value", 0.5, 10_000).alias("median_near"), F.count_if(F.col("event_type") == "click").cast("double").alias("clicks"), F.count("*").alias("n"),
    )
    rank = e.crossJoin(F.broadcast(one)).agg(F.first("users").alias("users"), F.first("users_hll").alias("users_hll"), F.first("pages").alias("pages"), F.first("pages_hll").alias("pages_hll"), F.first("median").alias("median"), F.first("clicks").alias("clicks"), F.first("n").alias("n"), F.count_if(F.col("value") <= F.col("median_near")).alias("below"))
    # the sketch of kinds of events is merged from partial ones; it never counts too little
    clicks = e.groupBy(F.pmod("user_id", F.lit(7)).alias("part"), "event_type").agg(F.count("*").alias("m")).groupBy("event_type").agg(F.sum("m").alias("m")).filter("event_type = 'click'").agg(F.coalesce(F.sum("m"), F.lit(0)).alias("counted"))
    near = lambda a, b, share: F.abs(a - b) <= F.greatest(a * share, F.lit(1.0))
    rows = [("users", "users", near(F.col("users"), F.col("users_hll"), 0.1)), ("pages", "pages", near(F.col("pages"), F.col("pages_hll"), 0.05)), ("median", "median", F.abs(F.col("below") / F.col("n") - 0.5) <= 0.05), ("clicks", "clicks", F.col("counted") >= F.col("clicks"))]
    return rank.crossJoin(clicks).select(F.explode(F.array(*(F.struct(F.lit(w).alias("what"), F.col(c).cast("double").alias("exact"), ok.alias("near")) for w, c, ok in rows))).alias("x")).select("x.*")


_q = Sql("overlay")
_q.glob()
_q.add("sc", "SELECT v.host, v.page_id, round(w.score, 12) AS s FROM v JOIN whole w USING (page_id)")


@_query(_q.select("SELECT host, page_id, rank() OVER p AS by_rank, dense_rank() OVER p AS dense, round(percent_rank() OVER p, 10) AS share, round(cume_dist() OVER p, 10) AS upto FROM sc WINDOW p AS (PARTITION BY host ORDER BY s DESC)"))
def ranking_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Places of pages on their hosts, with ties shown in each of the ways that windows have."""
    s = Study(spark, sf_dir)
    w = W.partitionBy("host").orderBy(F.desc("s"))
    rows = s.vertices.select("host", "page_id").join(s.truth, "page_id").select("host", "page_id", F.round("score", 12).alias("s"))
    return rows.select("host", "page_id", F.rank().over(w).alias("by_rank"), F.dense_rank().over(w).alias("dense"), F.round(F.percent_rank().over(w), 10).alias("share"), F.round(F.cume_dist().over(w), 10).alias("upto"))


@_query(_q.select("SELECT host, page_id, first_value(page_id) OVER p AS best, coalesce(nth_value(page_id, 2) OVER p, -1) AS second, last_value(page_id) OVER p AS worst, coalesce(lag(page_id) OVER o, -1) AS above, coalesce(lead(page_id) OVER o, -1) AS under FROM sc WINDOW p AS (PARTITION BY host ORDER BY s DESC, page_id ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING), o AS (PARTITION BY host ORDER BY s DESC, page_id)"))
def analytic_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each page with its host's first, second and last page, and its neighbours in rank."""
    s = Study(spark, sf_dir)
    o = W.partitionBy("host").orderBy(F.desc("s"), "page_id")
    p = o.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    rows = s.vertices.select("host", "page_id").join(s.truth, "page_id").select("host", "page_id", F.round("score", 12).alias("s"))
    return rows.select("host", "page_id", F.first_value("page_id").over(p).alias("best"), F.coalesce(F.nth_value("page_id", 2).over(p), F.lit(-1)).alias("second"), F.last_value("page_id").over(p).alias("worst"), F.coalesce(F.lag("page_id").over(o), F.lit(-1)).alias("above"), F.coalesce(F.lead("page_id").over(o), F.lit(-1)).alias("under"))


@_query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS day_before, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND 2 FOLLOWING), 8) AS smooth FROM events")
def frames(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events of a user in the day before (a frame by range), and the value smoothed over neighbours (by rows)."""
    e = _events(spark, sf_dir).select("event_id", "user_id", "ts", "value", F.unix_micros("ts").alias("us"))
    by_time = W.partitionBy("user_id").orderBy("us").rangeBetween(-86_400_000_000, W.currentRow)
    by_row = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 2)
    return e.select("event_id", F.count("*").over(by_time).alias("day_before"), F.round(F.avg("value").over(by_row), 8).alias("smooth"))


@_query("SELECT c_custkey, (SELECT count(*) FROM orders WHERE o_custkey = c_custkey) AS orders FROM customer c WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > (SELECT 1.5 * avg(o_totalprice) FROM orders)) AND c_nationkey IN (SELECT n_nationkey FROM nation JOIN region ON n_regionkey = r_regionkey WHERE r_name < 'B') AND NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority IS NULL)")
def subqueries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scalar, correlated, exists and in subqueries, by the DataFrame API."""
    c, o, n, r = (table(spark, sf_dir, t) for t in ("customer", "orders", "nation", "region"))
    own = F.col("o_custkey") == F.col("c_custkey").outer()
    dear = o.agg(1.5 * F.avg("o_totalprice")).scalar()
    first = n.join(r, F.col("n_regionkey") == F.col("r_regionkey")).filter("r_name < 'B'").select("n_nationkey")
    kept = c.where(o.where(F.col("o_totalprice") > dear).where(own).exists()).where(F.col("c_nationkey").isin(first)).where(~o.where(own & F.col("o_orderpriority").isNull()).exists())
    return kept.select("c_custkey", F.coalesce(o.where(own).select(F.count("*")).scalar(), F.lit(0)).alias("orders"))


@_query("SELECT n_name AS nation, o_orderkey, o_totalprice FROM (SELECT n_name, o_orderkey, o_totalprice, row_number() OVER (PARTITION BY n_nationkey ORDER BY o_totalprice DESC, o_orderkey) AS k FROM nation JOIN customer ON c_nationkey = n_nationkey JOIN orders ON o_custkey = c_custkey) WHERE k <= 3")
def lateral_top_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The three dearest orders of each nation: a lateral join of the collected best, kept to three a group before they are collected."""
    n, c, o = (table(spark, sf_dir, t) for t in ("nation", "customer", "orders"))
    both = o.select("o_custkey", "o_orderkey", "o_totalprice").join(c.select("c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey"))
    place = F.row_number().over(W.partitionBy("c_nationkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))
    best = both.withColumn("k", place).filter("k <= 3").groupBy("c_nationkey").agg(F.collect_list(F.struct("o_orderkey", "o_totalprice")).alias("best"))
    nation = n.select("n_nationkey", F.col("n_name").alias("nation")).join(best, F.col("n_nationkey") == F.col("c_nationkey"))
    return nation.lateralJoin(spark.tvf.explode(F.col("best").outer())).select("nation", "col.o_orderkey", "col.o_totalprice")


@_query("SELECT CAST(props->>'$.k' AS BIGINT) // 10 AS tens, count(*) AS n, round(sum(value), 4) AS value FROM events WHERE CAST(props->>'$.k' AS BIGINT) >= 20 GROUP BY 1")
def variant_props(spark: SparkSession, sf_dir: str) -> DataFrame:
    """JSON properties as a variant: parsed once, read by path and type."""
    e = table(spark, sf_dir, "events").select("value", F.try_parse_json("props").alias("p"))
    k = e.select("value", F.try_variant_get("p", "$.k", "bigint").alias("k")).filter("k >= 20")
    return k.groupBy(F.expr("k div 10").alias("tens")).agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("value"))


_q = Sql("overlay")
_q.terms()


@_query(_q.select("SELECT host, count(*) AS words, max(n) AS most, CAST(sum(n) AS BIGINT) AS postings FROM (SELECT host, term, count(*) AS n FROM terms GROUP BY 1, 2) GROUP BY 1"))
def term_maps_by_host(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each host's index as one map of word to number of pages, read back with map functions."""
    per = Study(spark, sf_dir).terms.groupBy("host", "term").agg(F.count("*").alias("n"))
    index = per.groupBy("host").agg(F.map_from_entries(F.collect_list(F.struct("term", "n"))).alias("index"))
    total = F.aggregate(F.map_values("index"), F.lit(0).cast("bigint"), lambda a, n: a + n)
    return index.select("host", F.size(F.map_keys("index")).cast("bigint").alias("words"), F.array_max(F.map_values("index")).alias("most"), total.alias("postings"))


@_query("WITH e AS (SELECT user_id, ts, event_id, user_id * 16 + coalesce(list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type), 0) AS page FROM events), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM (SELECT *, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR < ts THEN 1 ELSE 0 END AS new FROM e)) SELECT DISTINCT page AS src, nxt AS dst, user_id FROM (SELECT *, lead(page) OVER (PARTITION BY user_id, session ORDER BY ts, event_id) AS nxt FROM s) WHERE nxt IS NOT NULL AND nxt <> page")
def links_inside_sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    kinds = F.array(*(F.lit(t) for t in ("click", "error", "purchase", "signup", "view")))
    e = _events(spark, sf_dir).withColumn("page", F.col("user_id") * 16 + F.coalesce(F.array_position(kinds, F.col("event_type")), F.lit(0)))
    return T.session_links(e, "6 hours")


_q = Sql("href")


@_query("WITH c AS (SELECT page_id, url FROM pages) SELECT page_id, min(page_id) OVER (PARTITION BY canon) AS kept FROM (SELECT page_id, " + _q.parts["c"].split(" AS title, ")[1].split(" AS canon")[0] + " AS canon FROM pages)")
def canonical_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Which page stands for several URLs of one page."""
    from hostrank.sources.graphs import merge_duplicates

    return merge_duplicates(table(spark, sf_dir, "pages"))
