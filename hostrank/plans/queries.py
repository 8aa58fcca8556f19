"""All queries of the paper's side by name, each with SQL where SQL can express it.

Scores are rounded to ten places on both sides, distances to eight.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hostrank.operators import measures as M
from hostrank.operators import power as P
from hostrank.operators import ranks as R
from hostrank.operators import search as S
from hostrank.options import FIXED
from hostrank.plans import workload_sql as WS
from hostrank.plans.oracle import Sql
from hostrank.plans.study import Study
from hostrank.sources.graphs import BUILDERS, bfs_levels

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
MAIN = ["overlay", "docs", "click", "trade"]
#: graphs small enough in links for whole-list pair joins in SQL
PAIRED = ["overlay", "docs"]


def _r(df: DataFrame, *cols: str, places: int = 10) -> DataFrame:
    return df.withColumns({c: F.round(c, places) for c in cols})


def _put(name: str, make: Callable[[Study], DataFrame], sql: str | None, graph: str) -> None:
    QUERIES[name] = lambda spark, sf_dir: make(Study(spark, sf_dir, graph))
    if sql is not None:
        SQL[name] = sql


def _graphs() -> None:
    for g in ("href", *MAIN):
        _put(f"links_{g}", lambda s: s.links, Sql(g).select("SELECT src, dst, src_host, dst_host FROM l"), g)
        q = Sql(g)
        q.add("en", "SELECT min(page_id) AS dst FROM v GROUP BY host")
        q.add("pp", "SELECT src, count(*) FILTER (src_host = dst_host) AS a, count(*) FILTER (src_host <> dst_host) AS e, count(*) FILTER (src_host <> dst_host AND dst IN (SELECT dst FROM en)) AS t FROM l GROUP BY 1")
        q.add("m", "SELECT coalesce(sum(a), 0) AS links_intra, coalesce(sum(e), 0) AS links_inter, coalesce(sum(t), 0) AS inter_to_entry, count(*) FILTER (a > 0) AS pages_with_intra, count(*) FILTER (e > 0) AS pages_with_inter, (SELECT count(*) FROM v) AS pages, (SELECT count(DISTINCT host) FROM v) AS hosts FROM pp")
        _put(f"graph_profile_{g}", lambda s: M.graph_profile(s.vertices, s.links), q.select("SELECT metric, CAST(value AS BIGINT) AS value FROM (UNPIVOT (SELECT CAST(COLUMNS(*) AS BIGINT) FROM m) ON COLUMNS(*) INTO NAME metric VALUE value)"), g)
    for what in ("pages", "intra", "inter"):
        q = Sql("overlay")
        q.add("hs", "SELECT h.host, h.pages, coalesce(e.intra, 0) AS intra, coalesce(e.inter, 0) AS inter FROM (SELECT host, count(*) AS pages FROM v GROUP BY 1) h LEFT JOIN (SELECT src_host AS host, count(*) FILTER (src_host = dst_host) AS intra, count(*) FILTER (src_host <> dst_host) AS inter FROM l GROUP BY 1) e USING (host)")
        _put(f"magnitude_hist_{what}_overlay", lambda s, what=what: M.magnitude_histogram(M.host_sizes(s.vertices, s.links), what), q.select(f"SELECT CASE WHEN {what} > 0 THEN length(CAST({what} AS VARCHAR)) - 1 ELSE -1 END AS magnitude, count(*) AS hosts, count(*) / (SELECT count(*)::DOUBLE FROM hs) AS fraction FROM hs GROUP BY 1"), "overlay")
    for g in ("overlay", "docs"):
        q = Sql(g, recursive=True)
        q.parts["lv"] = "--rec SELECT min(page_id) AS page_id, 0 AS level FROM v UNION SELECT l.dst, lv.level + 1 FROM lv JOIN l ON l.src = lv.page_id WHERE lv.level < 8"
        _put(f"bfs_levels_{g}", lambda s: bfs_levels(s.links, s.vertices.agg(F.min("page_id").alias("page_id"))), q.select("SELECT page_id, min(level) AS level FROM lv GROUP BY 1"), g)


def _ranks() -> None:
    for g in ("href", *MAIN):
        q = Sql(g)
        q.glob()
        _put(f"global_rank_{g}", lambda s: _r(s.truth, "score"), q.select("SELECT page_id, round(score, 10) AS score FROM whole"), g)
        q = Sql(g)
        name = q.local("drop")
        _put(f"local_rank_drop_{g}", lambda s: _r(s.local("drop"), "score"), q.select(f"SELECT host, page_id, round(score, 10) AS score FROM {name}"), g)
    for g in MAIN:
        for parallel in ("count", "collapse"):
            q = Sql(g)
            name = q.local("vertex", parallel)
            _put(f"local_rank_vertex_{parallel}_{g}", lambda s, p=parallel: _r(s.local("vertex", p), "score"), q.select(f"SELECT host, page_id, round(score, 10) AS score FROM {name}"), g)
        q = Sql(g)
        name = q.hosts()
        _put(f"host_rank_plain_{g}", lambda s: _r(s.host("none"), "score"), q.select(f"SELECT host, round(score, 10) AS score FROM {name}"), g)
        for unit in ("link", "source_page"):
            q = Sql(g)
            name = q.hosts("local", q.local("vertex"), unit)
            _put(f"host_rank_local_{unit}_{g}", lambda s, u=unit: _r(s.host("local", "vertex", u), "score"), q.select(f"SELECT host, round(score, 10) AS score FROM {name}"), g)
        _put(f"outside_messages_{g}", lambda s: R.outside_messages(s.links), Sql(g).select("SELECT src_host AS from_host, dst_host AS to_host, count(*) AS n_links FROM l WHERE src_host <> dst_host GROUP BY 1, 2"), g)
        _put(f"uniform_scores_{g}", lambda s: _r(R.uniform_scores(s.vertices), "score"), Sql(g).select("SELECT host, page_id, round(1.0 / count(*) OVER (PARTITION BY host), 10) AS score FROM v"), g)
        for name, f, agg in (("top_page", R.host_list_top_page, "max"), ("score_sum", R.host_list_score_sum, "sum")):
            q = Sql(g)
            q.glob()
            _put(f"host_list_{name}_{g}", lambda s, f=f: _r(f(s.vertices, s.truth), "score"), q.select(f"SELECT v.host, round({agg}(g.score), 10) AS score FROM v JOIN whole g USING (page_id) GROUP BY 1"), g)
        q = Sql(g)
        q.restricted()
        _put(f"restrict_to_host_{g}", lambda s: _r(s.truth_by_host, "score"), q.select("SELECT host, page_id, round(score, 10) AS score FROM truth"), g)
    for g in PAIRED:
        for detail in ("counts", "scores"):
            for o in ("drop", "vertex"):
                for w in ("none", "local"):
                    q = Sql(g)
                    local = q.local(o)
                    name = q.refine(local, q.hosts(w, local if w == "local" else ""), detail)
                    _put(f"refine_{detail}_{o}_{'plain' if w == 'none' else w}_{g}", lambda s, d=detail, o=o, w=w: _r(s.refined(o, w, d), "score"), q.select(f"SELECT host, page_id, round(score, 10) AS score FROM {name}"), g)
        q = Sql(g)
        local = q.local("vertex")
        one = q.refine(local, q.hosts("local", local), "scores")
        two = q.refine(one, q.hosts("local", one), "scores")
        _put(f"refine_rounds_2_{g}", lambda s: _r(R.refine_rounds(s.vertices, s.links, s.local("vertex"), 2, opts=FIXED), "score"), q.select(f"SELECT 0 AS round, host, page_id, round(score, 10) AS score FROM {local} UNION ALL SELECT 1, host, page_id, round(score, 10) FROM {one} UNION ALL SELECT 2, host, page_id, round(score, 10) FROM {two}"), g)
    q = Sql("overlay")
    q.glob()
    _put("global_rank_iterated_overlay", lambda s: _r(P.power_rank(s.vertices, s.links, FIXED, distributed=True), "score"), q.select("SELECT page_id, round(score, 10) AS score FROM whole"), "overlay")
    q = Sql("overlay")
    last = q.chain("t", "SELECT '' AS scope, page_id AS id, CASE WHEN page_id IN (SELECT min(page_id) FROM v GROUP BY host) THEN 1.0::DOUBLE ELSE 0 END AS e FROM v", "SELECT '' AS scope, src, dst, 1.0::DOUBLE AS w FROM l", u="e / sum(e) OVER ()", x="1.0 / count(*) OVER ()")
    entry = lambda s: s.vertices.groupBy("host").agg(F.min("page_id").alias("page_id")).select("page_id", F.lit(1.0).alias("value"))
    _put("personalised_rank_overlay", lambda s: _r(P.power_rank(s.vertices, s.links, FIXED, teleport=entry(s)), "score"), q.select(f"SELECT id AS page_id, round(x, 10) AS score FROM {last}"), "overlay")
    q = Sql("overlay")
    last = q.chain("t", "SELECT '' AS scope, page_id AS id, CASE WHEN page_id IN (SELECT min(page_id) FROM v GROUP BY host) THEN 1.0::DOUBLE ELSE 0 END AS e FROM v", "SELECT '' AS scope, src, dst, 1.0::DOUBLE AS w FROM l", x="e / sum(e) OVER ()")
    _put("warm_start_rank_overlay", lambda s: _r(P.power_rank(s.vertices, s.links, FIXED, start=entry(s)), "score"), q.select(f"SELECT id AS page_id, round(x, 10) AS score FROM {last}"), "overlay")
    q = Sql("overlay")
    last = q.chain("o", "SELECT host AS scope, page_id AS id FROM v", "SELECT src_host AS scope, src, dst, 1.0::DOUBLE AS w FROM l WHERE src_host = dst_host", steps=1)
    _put("rank_one_step_overlay", lambda s: _r(R.unscoped(P.rank_one_step(R.scoped(s.vertices), R.intra(s.links), R.scoped(s.vertices).withColumn("value", F.lit(1.0)))), "score"), q.select(f"SELECT scope AS host, id AS page_id, round(x, 10) AS score FROM {last}"), "overlay")
    q = Sql("overlay")
    q.add("od", "SELECT src, count(*) AS o FROM l GROUP BY 1")
    q.add("x0", "SELECT page_id, 1.0::DOUBLE AS x FROM v")
    for k in range(1, 31):
        q.add(f"x{k}", f"SELECT v.page_id, 0.15 + 0.85 * coalesce(y.y, 0) AS x FROM v LEFT JOIN (SELECT l.dst, sum(x.x / od.o) AS y FROM l JOIN x{k - 1} x ON x.page_id = l.src JOIN od ON od.src = l.src GROUP BY 1) y ON y.dst = v.page_id")
    _put("recurrence_rank_overlay", lambda s: _r(P.recurrence_rank(s.vertices, s.links), "score", places=8), q.select("SELECT page_id, round(x, 8) AS score FROM x30"), "overlay")
    q = Sql("overlay")
    name = q.local("vertex")
    q.add("w", f"SELECT l.src_host, l.dst_host, sum(a.score) AS w FROM l JOIN {name} a ON a.page_id = l.src WHERE l.src_host <> l.dst_host GROUP BY 1, 2")
    flat = lambda s: R.host_rows(s.links, s.local("vertex")).select("from_host", F.explode("row").alias("x"), "receivers").select("from_host", F.col("x.dst_host").alias("to_host"), F.round("x.prob", 10).alias("prob"), "receivers")
    _put("host_rows_overlay", flat, q.select("SELECT src_host AS from_host, dst_host AS to_host, round(w / sum(w) OVER (PARTITION BY src_host), 10) AS prob, (SELECT count(DISTINCT h) - 1 FROM (SELECT src_host AS h FROM l UNION SELECT dst_host FROM l)) AS receivers FROM w"), "overlay")


def _measures() -> None:
    for g in PAIRED:
        for o in ("drop", "vertex"):
            q = Sql(g)
            a, b = q.local(o), q.restricted()
            _put(f"l1_by_host_{o}_{g}", lambda s, o=o: _r(M.l1_distance(s.local(o), s.truth_by_host, ["host"]), "l1", places=8), q.select(f"SELECT host, round(l1, 8) AS l1 FROM ({q.l1(a, b)})"), g)
            q = Sql(g)
            a, b = q.local(o), q.restricted()
            kd = q.kd(a, b)
            for method in ("kernel", "bits", "join"):
                _put(f"order_distance_{method}_{o}_{g}", lambda s, o=o, m=method: _r(M.order_distance(s.local(o), s.truth_by_host, ["host"], method=m), "kd", places=8), q.select(f"SELECT host, n, round(kd, 8) AS kd FROM ({kd})"), g)
            q = Sql(g)
            a, b = q.local(o), q.restricted()
            tk = q.topk(a, b, 5)
            _put(f"topk_distance_{o}_{g}", lambda s, o=o: _r(M.topk_distance(s.local(o), s.truth_by_host, 5, ["host"]), "dist", places=8), q.select(f"SELECT host, k_eff, round(dist, 8) AS dist FROM ({tk})"), g)
            q = Sql(g)
            a, b = q.local(o), q.restricted()
            kd, l1 = q.kd(a, b), q.l1(a, b)
            _put(f"host_average_{o}_{g}", lambda s, o=o: _r(s.accuracy(x=s.local(o)).drop("method"), "l1_w", "l1_p", "kd_w", "kd_p", places=8), q.select(f"SELECT round(sum(l1 * n) / sum(n), 8) AS l1_w, round(avg(l1), 8) AS l1_p, round(sum(kd * n) / sum(n), 8) AS kd_w, round(avg(kd), 8) AS kd_p FROM ({kd}) JOIN ({l1}) USING (host)"), g)
        q = Sql(g)
        a, b = q.uniform(), q.restricted()
        kd, l1 = q.kd(a, b), q.l1(a, b)
        _put(f"host_average_uniform_{g}", lambda s: _r(s.accuracy(x=R.uniform_scores(s.vertices)).drop("method"), "l1_w", "l1_p", "kd_w", "kd_p", places=8), q.select(f"SELECT round(sum(l1 * n) / sum(n), 8) AS l1_w, round(avg(l1), 8) AS l1_p, round(sum(kd * n) / sum(n), 8) AS kd_w, round(avg(kd), 8) AS kd_p FROM ({kd}) JOIN ({l1}) USING (host)"), g)
        for detail in ("counts", "scores"):
            q = Sql(g)
            rows = []
            truth = q.restricted()
            for o in ("drop", "vertex"):
                local = q.local(o)
                base = f"SELECT avg(l1) AS l1_0, sum(kd * n) / sum(n) AS kd_0 FROM ({q.kd(local, truth)}) JOIN ({q.l1(local, truth)}) USING (host)"
                for w in ("none", "local"):
                    ref = q.refine(local, q.hosts(w, local if w == "local" else ""), detail)
                    rows.append(f"SELECT '{o}' AS local, '{w}' AS host, l1, kd, CASE WHEN l1_0 > 0 THEN 1 - l1 / l1_0 END AS l1_gain, CASE WHEN kd_0 > 0 THEN 1 - kd / kd_0 END AS kd_gain FROM (SELECT avg(l1) AS l1, sum(kd * n) / sum(n) AS kd FROM ({q.kd(ref, truth)}) JOIN ({q.l1(ref, truth)}) USING (host)), ({base})")
            body = " UNION ALL ".join(rows)
            _put(f"accuracy_table_{detail}_{g}", lambda s, d=detail: _r(s.combinations(d), "l1", "kd", "l1_gain", "kd_gain", places=8), q.select(f"SELECT local, host, round(l1, 8) AS l1, round(kd, 8) AS kd, round(l1_gain, 8) AS l1_gain, round(kd_gain, 8) AS kd_gain FROM ({body})"), g)
        q = Sql(g)
        q.glob()
        q.add("io", "SELECT g.page_id, row_number() OVER (ORDER BY round(g.score, 12) DESC, g.page_id) AS pos, coalesce(o.n, 0) AS n_out, coalesce(i.n, 0) AS n_in FROM whole g LEFT JOIN (SELECT src AS page_id, count(*) AS n FROM l WHERE src_host <> dst_host GROUP BY 1) o USING (page_id) LEFT JOIN (SELECT dst AS page_id, count(*) AS n FROM l WHERE src_host <> dst_host GROUP BY 1) i USING (page_id)")
        _put(f"inter_link_profile_{g}", lambda s: _r(M.inter_link_profile(s.truth, s.links, [10, 100]), "out_avg", "in_avg", places=8), q.select("SELECT k, round(avg(n_out), 8) AS out_avg, round(avg(n_in), 8) AS in_avg FROM (SELECT 10 AS k, * FROM io WHERE pos <= 10 UNION ALL SELECT 100, * FROM io WHERE pos <= 100 UNION ALL SELECT 0, * FROM io) GROUP BY 1"), g)
        q = Sql(g)
        q.glob()
        top = q.add("tp", "SELECT v.host, max(g.score) AS score FROM v JOIN whole g USING (page_id) GROUP BY 1")
        tot = q.add("ts", "SELECT v.host, sum(g.score) AS score FROM v JOIN whole g USING (page_id) GROUP BY 1")
        rows = [f"SELECT '{n}' AS method, a.kd AS kd_top, b.kd AS kd_sum FROM ({q.kd(x, top, '', 'host')}) a, ({q.kd(x, tot, '', 'host')}) b" for n, x in (("plain", q.hosts()), ("local_drop", q.hosts("local", q.local("drop"))), ("local_vertex", q.hosts("local", q.local("vertex"))), ("top_page", top))]
        _put(f"host_list_distances_{g}", lambda s: _r(s.host_lists(), "kd_top", "kd_sum", places=8), q.select(f"SELECT method, round(kd_top, 8) AS kd_top, round(kd_sum, 8) AS kd_sum FROM ({' UNION ALL '.join(rows)})"), g)
        q = Sql(g)
        local = q.local("vertex")
        host = q.hosts("local", local)
        fused = q.fused(q.refine(local, host, "scores"), host)
        q.glob()
        _put(f"fuse_all_{g}", lambda s: _r(s.fused(), "score"), q.select(f"SELECT page_id, round(score, 10) AS score FROM {fused}"), g)
        body = [f"SELECT 'l1' AS measure, 0 AS k, l1 AS value FROM ({q.l1(fused, 'whole', '')})", f"SELECT 'order', 0, kd FROM ({q.kd(fused, 'whole', '')})", *(f"SELECT 'topk', {k}, dist FROM ({q.topk(fused, 'whole', k, '')})" for k in (10, 50, 100))]
        _put(f"fusion_quality_{g}", lambda s: _r(s.fusion_quality([10, 50, 100]), "value", places=8), q.select(f"SELECT measure, k, round(value, 8) AS value FROM ({' UNION ALL '.join(body)})"), g)
    for g in MAIN:
        _put(f"message_count_{g}", lambda s: M.message_count(s.links), Sql(g).select("SELECT src_host AS host, count(DISTINCT dst_host) AS messages FROM l WHERE src_host <> dst_host GROUP BY 1"), g)
    for g in ("overlay", "click"):
        _put(f"message_bytes_rank_{g}", lambda s: M.host_row_bytes(R.host_rows(s.links)), Sql(g).select("SELECT src_host AS from_host, CAST(sum(strlen(dst_host) + 9) AS BIGINT) AS bytes FROM (SELECT DISTINCT src_host, dst_host FROM l WHERE src_host <> dst_host) GROUP BY 1"), g)
        for detail, rows, numbers in (("counts", "SELECT DISTINCT src_host, dst_host, dst FROM l", 1), ("scores", "SELECT src_host, dst_host, dst FROM l", 2)):
            _put(f"message_bytes_{detail}_{g}", lambda s, d=detail, n=numbers: M.message_bytes(s.messages(d), "none", n), Sql(g).select(f"SELECT src_host AS from_host, dst_host AS to_host, CAST(8 + sum(strlen(url) + 1 + 8 * {numbers}) AS BIGINT) AS bytes FROM ({rows}) JOIN v ON v.page_id = dst WHERE src_host <> dst_host GROUP BY 1, 2"), g)
            front = f"SELECT src_host AS from_host, dst_host AS to_host, url, lag(url, 1, '') OVER (PARTITION BY src_host, dst_host ORDER BY url) AS last FROM ({rows}) JOIN v ON v.page_id = dst WHERE src_host <> dst_host"
            same = "coalesce(list_max(list_filter(range(1, least(length(url), length(last), 255) + 1), lambda i: substr(url, 1, i) = substr(last, 1, i))), 0)"
            _put(f"message_bytes_front_{detail}_{g}", lambda s, d=detail, n=numbers: M.message_bytes(s.messages(d), "front", n), Sql(g).select(f"SELECT from_host, to_host, CAST(8 + sum(1 + strlen(url) - strlen(substr(url, 1, CAST({same} AS BIGINT))) + 8 * {numbers}) AS BIGINT) AS bytes FROM ({front}) GROUP BY 1, 2"), g)


def _search() -> None:
    for g in PAIRED:
        q = Sql(g)
        q.terms()
        _put(f"term_index_{g}", lambda s: S.build_index(s.terms).select("term", F.array_join("hosts", " ").alias("hosts"), "df"), q.select("SELECT term, string_agg(host, ' ' ORDER BY host) AS hosts, CAST(sum(n) AS BIGINT) AS df FROM (SELECT term, host, count(*) AS n FROM terms GROUP BY 1, 2) GROUP BY 1"), g)
        q = Sql(g)
        q.queries()
        _put(f"title_queries_{g}", lambda s: s.queries.select("query_id", F.array_join("terms", " ").alias("terms")), q.select("SELECT query_id, string_agg(term, ' ' ORDER BY term) AS terms FROM qs GROUP BY 1"), g)
        q = Sql(g)
        q.terms()
        _put(f"pair_index_{g}", lambda s: S.pair_index(s.terms, 3).select("term_a", "term_b", "df", F.array_join("hosts", " ").alias("hosts")), q.select("SELECT term_a, term_b, CAST(sum(n) AS BIGINT) AS df, string_agg(host, ' ' ORDER BY host) AS hosts FROM (SELECT a.term AS term_a, b.term AS term_b, a.host, count(*) AS n FROM terms a JOIN terms b ON a.page_id = b.page_id AND a.term < b.term GROUP BY 1, 2, 3) GROUP BY 1, 2 HAVING sum(n) >= 3"), g)
        q = Sql(g)
        q.routes()
        _put(f"route_all_{g}", lambda s: S.route_all(s.queries, S.build_index(s.terms)), q.select("SELECT query_id, host FROM routes"), g)
        q = Sql(g)
        q.queries()
        own = "CAST(floor(('0x' || substr(md5(term), 1, 8))::BIGINT * 64 / 4294967296.0) AS INTEGER)"
        _put(f"ring_cost_{g}", lambda s: S.ring_cost(s.queries, 64), q.select(f"SELECT query_id, count(DISTINCT {own}) AS lookups, count(DISTINCT {own}) * log2(64.0) AS hops FROM qs GROUP BY 1"), g)
        q = Sql(g)
        q.matches()
        q.glob()
        _put(f"title_search_{g}", lambda s: _r(S.title_search(s.queries, s.terms, s.truth), "score"), q.select("SELECT query_id, page_id, round(score, 10) AS score, row_number() OVER (PARTITION BY query_id ORDER BY round(score, 12) DESC, page_id) AS pos FROM hits JOIN whole USING (page_id)"), g)
        for k in (10, 100):
            q = Sql(g)
            local = q.local("vertex")
            host = q.hosts("local", local)
            q.progressive(q.refine(local, host, "scores"), host, k, 3)
            for form in ("closed", "loop"):
                _put(f"route_progressive_{form}_{k}_{g}", lambda s, k=k, f=form: _r(s.routed(k, form=f).results.select("query_id", "host", "page_id", "fused_score", "pos"), "fused_score"), q.select("SELECT query_id, host, page_id, round(fused_score, 10) AS fused_score, pos FROM routed"), g)
            q.add("rc", "SELECT a.query_id, count(*) AS received FROM ans a JOIN trace t USING (query_id, host) WHERE t.contacted GROUP BY 1")
            cost = "SELECT t.query_id, count(*) AS hosts_possible, count(*) FILTER (contacted) AS contacted, max(round) FILTER (contacted) AS rounds, (SELECT count(*) FROM ans a WHERE a.query_id = t.query_id) AS rows_possible, any_value(rc.received) AS received FROM trace t JOIN rc USING (query_id) GROUP BY 1"
            _put(f"routing_cost_{k}_{g}", lambda s, k=k: S.routing_cost(s.routed(k), s.queries, s.terms), q.select(cost), g)
        q = Sql(g)
        q.matches()
        q.glob()
        local = q.local("vertex")
        host = q.hosts("local", local)
        ref = q.refine(local, host, "scores")
        q.add("fu", f"SELECT m.query_id, m.page_id, m.host, a.score * h.score AS score FROM hits m JOIN {ref} a USING (host, page_id) JOIN {host} h USING (host)")
        q.add("ce", "SELECT m.query_id, m.page_id, g.score FROM hits m JOIN whole g USING (page_id)")
        kd = q.kd("fu", "ce", "query_id")
        _put(f"query_quality_{g}", lambda s: _r(s.query_quality(), "kd", places=8), q.select(f"SELECT query_id, n, hosts, round(kd, 8) AS kd FROM ({kd}) JOIN (SELECT query_id, count(DISTINCT host) AS hosts FROM fu GROUP BY 1) USING (query_id)"), g)


def _more() -> None:
    """Averages of the query experiments, their bound, coordinators, residuals, routing by pairs of words, a text score."""
    for g in PAIRED:
        for k in (10, 100):
            _put(f"query_topk_{k}_{g}", lambda s, k=k: _r(s.query_topk(k), "dist", places=8), WS.query_topk(g, k), g)
            _put(f"routing_averages_{k}_{g}", lambda s, k=k: _r(s.routing_averages(k), "hosts_possible", "contacted", "rounds", "rows_possible", "received", "same_topk", places=8), WS.routing_averages(g, k), g)
        _put(f"query_averages_{g}", lambda s: _r(s.query_averages([10, 100]), "value", places=8), WS.query_averages(g, (10, 100)), g)
        _put(f"query_disorder_bound_{g}", lambda s: s.query_bound().withColumns({c: F.col(c).cast("bigint") for c in ("n", "k", "bound")}), WS.query_bound(g), g)
        q = Sql(g)
        q.routes()
        q.add("tw", "SELECT query_id FROM (SELECT query_id, min(term) AS term_a, max(term) AS term_b FROM qs GROUP BY 1 HAVING count(*) = 2) JOIN co USING (term_a, term_b) WHERE df >= 3")
        _put(f"route_by_pairs_{g}", lambda s: S.route_by_pairs(s.queries, S.build_index(s.terms), S.pair_index(s.terms, 3, s.queries)), q.select("SELECT query_id, host FROM routes WHERE query_id NOT IN (FROM tw) UNION SELECT query_id, host FROM hits WHERE query_id IN (FROM tw)"), g)
        q = Sql(g)
        q.queries()
        q.add("tw", "SELECT query_id, min(term) AS term_a, max(term) AS term_b, count(*) AS single FROM qs GROUP BY 1")
        _put(f"pair_lookups_{g}", lambda s: S.pair_lookups(s.queries, S.pair_index(s.terms, 3, s.queries)).withColumns({c: F.col(c).cast("bigint") for c in ("single", "paired")}), q.select("SELECT query_id, single, CASE WHEN single = 2 AND EXISTS (SELECT 1 FROM co WHERE co.df >= 3 AND co.term_a = tw.term_a AND co.term_b = tw.term_b) THEN 1 ELSE single END AS paired FROM tw"), g)
        q = Sql(g)
        q.matches()
        local = q.local("vertex")
        host = q.hosts("local", local)
        ref = q.refine(local, host, "scores")
        q.add("wt", "SELECT page_id, count(*) AS words FROM terms GROUP BY 1")

        def with_text(s: Study) -> DataFrame:
            """Fused scores times the share of a title's words that the query names: a text score of one's own."""
            words = s.terms.groupBy("page_id").agg(F.count("*").alias("words"))
            found = S.execute_local(s.queries.select("query_id", "terms"), s.terms, s.refined()).join(words, "page_id").join(s.queries.select("query_id", F.size("terms").alias("n")), "query_id")
            return _r(S.fuse(found, s.host("local", "vertex"), combine=lambda fused: fused * F.col("n") / F.col("words")).select("query_id", "page_id", F.col("fused_score").alias("score")), "score")

        _put(f"fused_with_text_score_{g}", with_text, q.select(f"SELECT m.query_id, m.page_id, round(a.score * h.score * qn.n / wt.words, 10) AS score FROM hits m JOIN {ref} a USING (host, page_id) JOIN {host} h USING (host) JOIN wt USING (page_id) JOIN qn USING (query_id)"), g)
    for g in MAIN:
        q = Sql(g)
        name = q.hosts("local", q.local("vertex"))
        _put(f"host_rank_by_coordinators_{g}", lambda s: _r(R.host_rank_from_rows(R.host_rows(s.links, s.local("vertex"), "coordinators"), s.hosts, FIXED), "score"), q.select(f"SELECT host, round(score, 10) AS score FROM {name}"), g)
        q = Sql(g)
        q.add("co", "SELECT host FROM v GROUP BY 1 ORDER BY count(*) DESC, host LIMIT 3")
        q.add("rw", "SELECT src_host, sum(strlen(dst_host) + 9) AS b FROM (SELECT DISTINCT src_host, dst_host FROM l WHERE src_host <> dst_host) GROUP BY 1")
        q.add("hh", "SELECT count(*) AS n, sum(strlen(host) + 9) AS b FROM (SELECT DISTINCT host FROM v)")
        _put(f"coordinator_messages_{g}", lambda s: R.coordinator_messages(R.host_rows(s.links), s.hosts, R.elected(s.vertices)), q.select("SELECT 'row' AS kind, count(*) AS messages, CAST(coalesce(sum(b), 0) AS BIGINT) AS bytes FROM rw JOIN co ON host <> src_host UNION ALL SELECT 'vector', n - 1, CAST((n - 1) * b AS BIGINT) FROM hh"), g)
        q = Sql(g)
        _put(f"elected_hosts_{g}", lambda s: R.elected(s.vertices), q.select("SELECT host FROM v GROUP BY 1 ORDER BY count(*) DESC, host LIMIT 3"), g)
    for g in PAIRED:
        for what, verts, edges in (("whole", "SELECT '' AS scope, page_id AS id FROM v", "SELECT '' AS scope, src, dst, 1.0::DOUBLE AS w FROM l"), ("hosts", "SELECT host AS scope, page_id AS id FROM v", "SELECT src_host AS scope, src, dst, 1.0::DOUBLE AS w FROM l WHERE src_host = dst_host")):
            q = Sql(g)
            q.chain("t", verts, edges, steps=8)
            rows = " UNION ALL ".join(f"SELECT scope, {k} AS iteration, round(sum(abs(b.x - a.x)), 8) AS residual FROM t_{k - 1} a JOIN t_{k} b USING (scope, id) GROUP BY 1" for k in range(1, 9))
            _put(f"residual_trace_{what}_{g}", lambda s, w=what: _r(P.residuals(*((R.scoped(s.vertices), R.intra(s.links)) if w == "hosts" else P.as_scope(s.vertices, s.links)), 8), "residual", places=8), q.select(rows), g)
    repeated = {
        "href": "SELECT 2 * f.page_id AS src, ids.id AS dst, f.host AS src_host, ids.host AS dst_host FROM f JOIN ids USING (canon)",
        "click": "SELECT page AS src, nxt AS dst, host AS src_host, host AS dst_host FROM ln WHERE nxt IS NOT NULL UNION ALL SELECT page, gn, host, gh FROM ln WHERE event_id % 28 = 0 AND gh <> host",
        **{g: Sql(g).parts["l"].replace("SELECT DISTINCT src, dst, src_host, dst_host", "SELECT src, dst, src_host, dst_host").replace("WHERE src <> dst", "") for g in PAIRED},
    }
    for g, rows in repeated.items():
        q = Sql(g)
        q.add("rl", rows)
        q.add("ep", "SELECT min(page_id) AS dst FROM v GROUP BY host")
        counts = {"raw_intra": "count(*) FILTER (src_host = dst_host)", "raw_inter": "count(*) FILTER (src_host <> dst_host)", "raw_inter_to_entry": "count(*) FILTER (src_host <> dst_host AND dst IN (SELECT dst FROM ep))", "distinct": "count(DISTINCT (src, dst))"}
        QUERIES[f"raw_link_profile_{g}"] = lambda spark, sf_dir, g=g: (lambda b: M.raw_link_profile(b.vertices, b.raw))(BUILDERS[g](spark, sf_dir))
        SQL[f"raw_link_profile_{g}"] = q.select(" UNION ALL ".join(f"SELECT '{m}' AS metric, {x} AS value FROM rl" for m, x in counts.items()))


_graphs()
_ranks()
_measures()
_search()
_more()
SQL |= WS.SQL
