"""SQL for the workloads, put together for each graph from the definitions in ``oracle``. w17 has tolerances, which SQL can't follow."""

from __future__ import annotations

from hostrank.plans.oracle import Sql

MAIN = ["overlay", "click", "docs", "trade"]
PAIRED = ["overlay", "docs"]
KS = [2, 5, 10, 20, 50, 100, 200, 500]
OUTSIDE, WEIGHTING = ["drop", "vertex"], ["none", "local"]


def tagged(rows: list[tuple[dict, str]]) -> str:
    """One table of several: each with its tags as columns, numbers rounded to eight places."""
    show = lambda v: str(v).lower() if isinstance(v, bool) else str(v) if isinstance(v, int) else f"'{v}'"
    body = " UNION ALL BY NAME ".join("SELECT " + "".join(f"{show(v)} AS {k}, " for k, v in tags.items()) + f"* FROM ({sql})" for tags, sql in rows)
    return body


def union(parts: list[str]) -> str:
    return " UNION ALL ".join(parts)


def r8(expression: str, name: str) -> str:
    return f"round({expression}, 8) AS {name}"


def accuracy(q: Sql, name: str, scores: str, truth: str) -> str:
    cols = ", ".join((r8("sum(l1 * n) / sum(n)", "l1_w"), r8("avg(l1)", "l1_p"), r8("sum(kd * n) / sum(n)", "kd_w"), r8("avg(kd)", "kd_p")))
    return f"SELECT '{name}' AS method, {cols} FROM ({q.kd(scores, truth)}) JOIN ({q.l1(scores, truth)}) USING (host)"


def accuracies(g: str, *methods: str) -> str:
    q = Sql(g)
    truth = q.restricted()
    made = {"uniform": q.uniform, "drop": lambda: q.local("drop"), "vertex": lambda: q.local("vertex")}
    return q.select(union([accuracy(q, m, made[m](), truth) for m in methods]))


def curve(q: Sql, name: str, scores: str, truth: str, ks: list[int]) -> list[str]:
    q.add("sz", "SELECT host, count(*) AS n FROM v GROUP BY 1")
    return [f"SELECT '{name}' AS method, {k} AS k, {r8('sum(dist * n) / sum(n)', 'dist')} FROM ({q.topk(scores, truth, k)}) JOIN sz USING (host)" for k in ks]


def topk_curves(g: str) -> str:
    q = Sql(g)
    truth = q.restricted()
    return q.select(union([row for o in OUTSIDE for row in curve(q, o, q.local(o), truth, KS)]))


def refined_curves(g: str) -> str:
    q = Sql(g)
    truth, rows = q.restricted(), []
    for d in ("counts", "scores"):
        for o in OUTSIDE:
            for w in WEIGHTING:
                local = q.local(o)
                rows += curve(q, f"{o}_{w}_{d}", q.refine(local, q.hosts(w, local if w == "local" else ""), d), truth, KS)
    return q.select(union(rows))


def combinations(g: str, detail: str) -> str:
    q = Sql(g)
    truth, rows = q.restricted(), []
    for o in OUTSIDE:
        local = q.local(o)
        base = f"SELECT avg(l1) AS l1_0, sum(kd * n) / sum(n) AS kd_0 FROM ({q.kd(local, truth)}) JOIN ({q.l1(local, truth)}) USING (host)"
        for w in WEIGHTING:
            ref = q.refine(local, q.hosts(w, local if w == "local" else ""), detail)
            now = f"SELECT avg(l1) AS l1, sum(kd * n) / sum(n) AS kd FROM ({q.kd(ref, truth)}) JOIN ({q.l1(ref, truth)}) USING (host)"
            gain = lambda c: r8(f"CASE WHEN {c}_0 > 0 THEN 1 - {c} / {c}_0 END", f"{c}_gain")
            rows.append(f"SELECT '{o}' AS local, '{w}' AS host, {r8('l1', 'l1')}, {r8('kd', 'kd')}, {gain('l1')}, {gain('kd')} FROM ({now}), ({base})")
    return q.select(union(rows))


def profile(g: str) -> str:
    q = Sql(g)
    q.add("en", "SELECT min(page_id) AS dst FROM v GROUP BY host")
    q.add("pp", "SELECT src, count(*) FILTER (src_host = dst_host) AS a, count(*) FILTER (src_host <> dst_host) AS e, count(*) FILTER (src_host <> dst_host AND dst IN (SELECT dst FROM en)) AS t FROM l GROUP BY 1")
    one = {"links_intra": "sum(a)", "links_inter": "sum(e)", "inter_to_entry": "sum(t)", "pages_with_intra": "count(*) FILTER (a > 0)", "pages_with_inter": "count(*) FILTER (e > 0)"}
    rows = [f"SELECT '{m}' AS metric, CAST(coalesce({x}, 0) AS BIGINT) AS value FROM pp" for m, x in one.items()]
    return q.select(union([*rows, "SELECT 'pages', count(*) FROM v", "SELECT 'hosts', count(DISTINCT host) FROM v"]))


def histograms(g: str) -> str:
    q = Sql(g)
    crawled = "title IS NOT NULL" if g == "href" else "true"
    q.add("hs", f"SELECT h.host, pages, urls, coalesce(intra, 0) AS intra, coalesce(inter, 0) AS inter FROM (SELECT host, count(*) FILTER ({crawled}) AS pages, count(*) AS urls FROM v GROUP BY 1) h LEFT JOIN (SELECT src_host AS host, count(*) FILTER (src_host = dst_host) AS intra, count(*) FILTER (src_host <> dst_host) AS inter FROM l GROUP BY 1) USING (host)")
    part = lambda c: f"SELECT '{c}' AS what, CASE WHEN {c} > 0 THEN length(CAST({c} AS VARCHAR)) - 1 ELSE -1 END AS magnitude, count(*) AS hosts, {r8('count(*) / (SELECT count(*)::DOUBLE FROM hs)', 'fraction')} FROM hs GROUP BY 2"
    return q.select(union([part(c) for c in ("pages", "urls", "intra", "inter")]))


def inter_links(g: str) -> str:
    q = Sql(g)
    q.glob()
    count = lambda c: f"(SELECT {c} AS page_id, count(*) AS n FROM l WHERE src_host <> dst_host GROUP BY 1)"
    q.add("io", f"SELECT row_number() OVER (ORDER BY round(w.score, 12) DESC, w.page_id) AS pos, coalesce(o.n, 0) AS n_out, coalesce(i.n, 0) AS n_in FROM whole w LEFT JOIN {count('src')} o USING (page_id) LEFT JOIN {count('dst')} i USING (page_id)")
    return q.select(union([f"SELECT {k} AS k, {r8('avg(n_out)', 'out_avg')}, {r8('avg(n_in)', 'in_avg')} FROM io WHERE {k} = 0 OR pos <= {k}" for k in (10, 100, 0)]))


def host_lists(g: str) -> str:
    q = Sql(g)
    q.glob()
    top = q.add("tp", "SELECT v.host, max(w.score) AS score FROM v JOIN whole w USING (page_id) GROUP BY 1")
    tot = q.add("ts", "SELECT v.host, sum(w.score) AS score FROM v JOIN whole w USING (page_id) GROUP BY 1")
    lists = {"plain": q.hosts(), "local_drop": q.hosts("local", q.local("drop")), "local_vertex": q.hosts("local", q.local("vertex")), "top_page": top}
    return q.select(union([f"SELECT '{n}' AS method, {r8('a.kd', 'kd_top')}, {r8('b.kd', 'kd_sum')} FROM ({q.kd(x, top, '', 'host')}) a, ({q.kd(x, tot, '', 'host')}) b" for n, x in lists.items()]))


#: Characters that two neighbours in order share, 255 at most.
SHARED = "coalesce(list_max(list_filter(range(1, least(length({0}), length({1}), 255) + 1), lambda i: substr({0}, 1, i) = substr({1}, 1, i))), 0)"


def messages(g: str) -> str:
    q = Sql(g)
    q.add("x", "SELECT * FROM l WHERE src_host <> dst_host")
    per = "(SELECT avg(m) FROM (SELECT count(DISTINCT dst_host) AS m FROM x GROUP BY src_host))"
    plain = lambda rows, by, name, extra: f"SELECT avg(b) FROM (SELECT {extra} + sum(strlen({name}) + 1) AS b FROM ({rows}) GROUP BY {by})"
    front = lambda rows, by, name, extra: f"SELECT avg(b) FROM (SELECT {extra} + sum(1 + strlen({name}) - strlen(substr({name}, 1, CAST({SHARED.format(name, 'last')} AS BIGINT)))) AS b FROM (SELECT *, lag({name}, 1, '') OVER (PARTITION BY {by} ORDER BY {name}) AS last FROM ({rows})) GROUP BY {by})"
    kinds = {"rank": ("SELECT DISTINCT src_host, dst_host FROM x", "src_host", "dst_host", "8 * count(*)")}
    for kind, rows, numbers in (("counts", "SELECT DISTINCT src_host, dst_host, dst FROM x", 1), ("scores", "SELECT src_host, dst_host, dst FROM x", 2)):
        kinds[kind] = (f"SELECT src_host, dst_host, url FROM ({rows}) JOIN v ON v.page_id = dst", "src_host, dst_host", "url", f"8 + {8 * numbers} * count(*)")
    return q.select(union([f"SELECT '{k}' AS kind, {r8(per, 'msgs_per_host')}, {r8('(' + plain(*c) + ')', 'avg_bytes')}, {r8('(' + front(*c) + ')', 'avg_bytes_front')}" for k, c in kinds.items()]))


def fusion(g: str) -> str:
    q = Sql(g)
    local = q.local("vertex")
    host = q.hosts("local", local)
    fused = q.fused(q.refine(local, host, "scores"), host)
    q.glob()
    rows = [f"SELECT 'l1' AS measure, 0 AS k, {r8('l1', 'value')} FROM ({q.l1(fused, 'whole', '')})", f"SELECT 'order', 0, round(kd, 8) FROM ({q.kd(fused, 'whole', '')})"]
    return q.select(union(rows + [f"SELECT 'topk', {k}, round(dist, 8) FROM ({q.topk(fused, 'whole', k, '')})" for k in (10, 50, 100, 500, 1000)]))


def query_lists(g: str) -> Sql:
    """fu: each query's fused list; ce: the list by complete scores."""
    q = Sql(g)
    q.matches()
    q.glob()
    local = q.local("vertex")
    host = q.hosts("local", local)
    ref = q.refine(local, host, "scores")
    q.add("fu", f"SELECT m.query_id, m.page_id, m.host, a.score * h.score AS score FROM hits m JOIN {ref} a USING (host, page_id) JOIN {host} h USING (host)")
    q.add("ce", "SELECT m.query_id, m.page_id, w.score FROM hits m JOIN whole w USING (page_id)")
    q.add("complete", f"SELECT page_id, score FROM {q.fused(ref, host)}")
    return q


def query_topk(g: str, k: int) -> str:
    q = query_lists(g)
    body = q.topk("fu", "ce", k, "query_id")
    return q.select(f"SELECT query_id, k_eff, {r8('dist', 'dist')} FROM ({body})")


def query_averages(g: str, ks: tuple = (10, 20, 50, 100, 200, 500, 1000)) -> str:
    q = query_lists(g)
    q.add("qq", f"SELECT * FROM ({q.kd('fu', 'ce', 'query_id')}) JOIN (SELECT query_id, count(DISTINCT host) AS hosts FROM fu GROUP BY 1) USING (query_id)")
    rows = [f"SELECT '{m}' AS measure, 0 AS k, {r8(x, 'value')} FROM qq" for m, x in (("queries", "count(*)::DOUBLE"), ("pages", "avg(n)"), ("hosts", "avg(hosts)"), ("order", "avg(kd)"))]
    return q.select(union(rows + [f"SELECT 'topk', {k}, round(avg(dist), 8) FROM ({q.topk('fu', 'ce', k, 'query_id')})" for k in ks]))


def query_bound(g: str) -> str:
    q = query_lists(g)
    each, whole = q.kd("fu", "ce", "query_id"), q.kd("complete", "whole", "")
    return q.select(f"SELECT a.query_id, a.n, a.k, b.k AS bound, a.k <= b.k AS holds FROM ({each}) a, ({whole}) b")


def routing_averages(g: str, k: int, pushed: bool = False, s: int = 3) -> str:
    q = Sql(g)
    local = q.local("vertex")
    host = q.hosts("local", local)
    q.progressive(q.refine(local, host, "scores"), host, k, s)
    q.add("every", f"SELECT * FROM (SELECT query_id, page_id, row_number() OVER (PARTITION BY query_id ORDER BY round(fused_score, 12) DESC, page_id) AS pos FROM ans) WHERE pos <= {k}")
    q.add("same", "SELECT query_id, bool_and(coalesce(r.pos = e.pos, false)) AS same FROM every e LEFT JOIN routed r USING (query_id, page_id) GROUP BY 1")
    keep = "AND (t.threshold IS NULL OR round(a.fused_score, 12) >= round(t.threshold, 12))" if pushed else ""
    q.add("rc", f"SELECT t.query_id, count(a.page_id) AS received FROM trace t LEFT JOIN ans a ON a.query_id = t.query_id AND a.host = t.host AND t.contacted {keep} GROUP BY 1")
    q.add("tc", "SELECT query_id, count(*) AS hosts_possible, count(*) FILTER (contacted) AS contacted, max(round) FILTER (contacted) AS rounds FROM trace GROUP BY 1")
    q.add("po", "SELECT query_id, count(*) AS rows_possible FROM ans GROUP BY 1")
    cols = ", ".join(r8(f"avg({c})", c) for c in ("hosts_possible", "contacted", "rounds", "rows_possible", "received"))
    return q.select(f"SELECT count(*) AS queries, {cols}, {r8('avg(CAST(same AS INTEGER))', 'same_topk')} FROM tc JOIN rc USING (query_id) JOIN po USING (query_id) JOIN same USING (query_id)")


def rounds(g: str, n: int = 5) -> str:
    q = Sql(g)
    now, truth, rows = q.local("vertex"), q.restricted(), []
    for r in range(n + 1):
        rows.append(f"SELECT {r} AS round, * FROM ({accuracy(q, 'scores', now, truth)})")
        now = q.refine(now, q.hosts("local", now), "scores") if r < n else now
    return q.select(union(rows))


def updates(days: tuple = (20, 22, 24, 26, 28, 30, None)) -> str:
    """Links are compared between versions; ranks of hosts that nothing touched stay, so the distance is 0."""
    parts, rows = {}, []
    for d in days:
        q = Sql("click", until=None if d is None else f"2024-01-{d:02d}")
        t = d or 31
        parts[f"l{t}"], parts[f"v{t}"] = q.select("SELECT * FROM l"), q.select("SELECT host, page_id FROM v")
        parts[f"e{t}"] = f"SELECT src_host AS host, src, dst, 1 AS w FROM l{t} WHERE src_host = dst_host UNION ALL SELECT src_host, src, -1, count(*) FROM l{t} WHERE src_host <> dst_host GROUP BY 1, 2 UNION ALL SELECT dst_host, -1, dst, count(*) FROM l{t} WHERE src_host <> dst_host GROUP BY 1, 3"
        parts[f"m{t}"] = f"SELECT src_host, dst_host, dst, count(*) AS n FROM l{t} WHERE src_host <> dst_host GROUP BY 1, 2, 3"
    last = [d or 31 for d in days]
    differ = lambda a, b: f"((FROM {a} EXCEPT FROM {b}) UNION ALL (FROM {b} EXCEPT FROM {a}))"
    for a, b in zip(last, last[1:]):
        for o in OUTSIDE:
            own = (lambda t: f"(SELECT * FROM e{t} WHERE src <> -1 AND dst <> -1)") if o == "drop" else (lambda t: f"e{t}")
            dirty = f"SELECT host FROM {differ(own(a), own(b))} UNION SELECT host FROM (FROM v{b} EXCEPT FROM v{a})"
            rows.append(f"SELECT {b} AS day, '{o}' AS local, (SELECT count(*) FROM ({dirty})) AS dirty_hosts, (SELECT count(DISTINCT host) FROM v{b}) AS hosts, (SELECT count(*) FROM (SELECT DISTINCT src_host, dst_host FROM {differ(f'm{a}', f'm{b}')})) AS resent, (SELECT count(*) FROM (SELECT DISTINCT src_host, dst_host FROM m{b})) AS messages, 0.0::DOUBLE AS l1")
    return "WITH " + ",\n".join(f"{n} AS MATERIALIZED ({s})" for n, s in parts.items()) + "\n" + union(rows)


SQL = {
    "w01_profile": tagged([({"graph": g}, profile(g)) for g in ("href", *MAIN)]),
    "w02_size_histograms": tagged([({"graph": g}, histograms(g)) for g in ("href", *MAIN)]),
    "w03_local_accuracy": tagged([({"graph": g}, accuracies(g, "uniform", "drop")) for g in MAIN]),
    "w04_topk_curves": tagged([({"graph": g}, topk_curves(g)) for g in PAIRED]),
    "w05_inter_links_of_top_pages": tagged([({"graph": g}, inter_links(g)) for g in PAIRED]),
    "w06_outside_vertex_accuracy": tagged([({"graph": g}, accuracies(g, "vertex")) for g in MAIN]),
    "w07_host_lists": tagged([({"graph": g}, host_lists(g)) for g in MAIN]),
    "w08_refined_by_counts": tagged([({"graph": g}, combinations(g, "counts")) for g in MAIN]),
    "w09_refined_by_scores": tagged([({"graph": g}, combinations(g, "scores")) for g in MAIN]),
    "w10_topk_after_refinement": tagged([({"graph": g}, refined_curves(g)) for g in PAIRED]),
    "w11_messages": tagged([({"graph": g}, messages(g)) for g in ("overlay", "click")]),
    "w12_fusion": tagged([({"graph": g}, fusion(g)) for g in PAIRED]),
    "w13_title_queries": tagged([({"graph": g}, query_averages(g)) for g in PAIRED]),
    "w14_progressive_routing": tagged([({"graph": g, "k": k, "pushed": p}, routing_averages(g, k, p)) for g in PAIRED for k in (10, 100) for p in (False, True)]),
    "w15_rounds": tagged([({"graph": g}, rounds(g)) for g in PAIRED]),
    "w16_updates": updates(),
}
