"""DuckDB SQL from the definitions: a builder of common table expressions, each added once.

Ranks are a chain of 30 steps; pair counts are joins of a list with itself. Nothing here is taken from the engine's plans.
"""

from __future__ import annotations

STEPS = 30
D = "0.85"
HOST = "lower(regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://([^/?#]*)', 1))"
PATH = "CASE WHEN regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*([^?#]*)', 1) = '' THEN '/' ELSE regexp_extract(url, '^[A-Za-z][A-Za-z0-9+.-]*://[^/?#]*([^?#]*)', 1) END"
ANCHORS = """regexp_extract_all(html, '<a\\s[^>]*?href="([^"]*)"', 1)"""
TITLE = "regexp_extract(html, '(?s)<title>(.*?)</title>', 1)"


class Sql:
    def __init__(self, graph: str = "overlay", recursive: bool = False, until: str | None = None):
        self.until = until
        self.parts: dict[str, str] = {}
        self.graph = graph
        self.recursive = recursive
        getattr(self, f"_{graph}")()

    def add(self, name: str, sql: str) -> str:
        self.parts.setdefault(name, sql)
        return name

    def select(self, sql: str) -> str:
        ctes = ",\n".join(f"{n} AS MATERIALIZED ({s})" if not s.startswith("--rec") else f"{n} AS ({s[5:]})" for n, s in self.parts.items())
        return f"WITH {'RECURSIVE ' if self.recursive else ''}{ctes}\n{sql}"

    # graphs

    def _links(self) -> None:
        self.add("n", "SELECT *, row_number() OVER (PARTITION BY host ORDER BY page_id) - 1 AS r, count(*) OVER (PARTITION BY host) AS n, row_number() OVER (ORDER BY page_id) - 1 AS g, count(*) OVER () AS total FROM a")
        self.add("k", "SELECT *, unnest(range(0, CAST(deg AS BIGINT))) AS k FROM n")
        self.add("s1", "SELECT *, (page_id * 7919 + k * 104729 + 12345) % 1000003 AS s1 FROM k")
        self.add("s2", "SELECT *, (s1 * s1 + 31 * s1 + 7) % 999983 AS s2 FROM s1")
        self.add("s3", "SELECT *, (s2 * s2 + 17 * s2 + 11) % 999979 AS s3 FROM s2")
        self.add("q", "SELECT *, (s3 * s3) // 999979 AS q FROM s3")
        self.add("l", """
          SELECT DISTINCT src, dst, src_host, dst_host FROM (
            SELECT q.page_id AS src, t.page_id AS dst, q.host AS src_host, t.host AS dst_host FROM q JOIN n t ON t.host = q.host AND t.r = (q.q * q.n) // 999979 WHERE q.s2 % 28 <> 0
            UNION ALL
            SELECT q.page_id, CASE WHEN (q.s2 // 28) % 5 = 0 THEN f.page_id ELSE u.page_id END, q.host, u.host FROM q JOIN n u ON u.g = (q.q * q.total) // 999979 JOIN n f ON f.host = u.host AND f.r = 0 WHERE q.s2 % 28 = 0 AND u.host <> q.host
          ) WHERE src <> dst""")
        self.add("v", "SELECT page_id, host, url, title FROM a")

    def _overlay(self) -> None:
        self.add("a", f"SELECT page_id, {HOST} AS host, url, {TITLE} AS title, len({ANCHORS}) AS deg FROM pages")
        self._links()

    def _docs(self) -> None:
        self.add("a", "SELECT doc_id AS page_id, source AS host, source || '/' || CAST(doc_id AS VARCHAR) AS url, split_part(text, chr(10), 1) AS title, 3 + n_chars % 6 AS deg FROM documents")
        self._links()

    def _click(self) -> None:
        self.add("e", "SELECT event_id, ts, event_type, user_id * 16 + coalesce(list_position(['click', 'error', 'purchase', 'signup', 'view'], event_type), 0) AS page, 'u' || CAST(user_id AS VARCHAR) AS host, user_id FROM events" + (f" WHERE ts < TIMESTAMP '{self.until}'" if self.until else ""))
        self.add("ln", "SELECT *, lead(page) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt, lead(page) OVER (ORDER BY ts, event_id) AS gn, lead(host) OVER (ORDER BY ts, event_id) AS gh FROM e")
        self.add("l", "SELECT DISTINCT * FROM (SELECT page AS src, nxt AS dst, host AS src_host, host AS dst_host FROM ln WHERE nxt IS NOT NULL UNION ALL SELECT page, gn, host, gh FROM ln WHERE event_id % 28 = 0 AND gh <> host) WHERE src <> dst")
        self.add("v", "SELECT DISTINCT page AS page_id, host, host || '/' || event_type AS url, event_type AS title FROM e")

    def _trade(self) -> None:
        self.add("b", "SELECT 2 * o_custkey AS c, 2 * l_suppkey + 1 AS s, 'n' || CAST(c_nationkey AS VARCHAR) AS ch, 'n' || CAST(s_nationkey AS VARCHAR) AS sh, l_returnflag = 'R' AS back FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey")
        self.add("l", "SELECT DISTINCT c AS src, s AS dst, ch AS src_host, sh AS dst_host FROM b UNION SELECT DISTINCT s, c, sh, ch FROM b WHERE back")
        self.add("v", "SELECT 2 * c_custkey AS page_id, 'n' || CAST(c_nationkey AS VARCHAR) AS host, c_name AS url, c_name AS title FROM customer UNION ALL SELECT 2 * s_suppkey + 1, 'n' || CAST(s_nationkey AS VARCHAR), s_name, s_name FROM supplier")

    def _href(self) -> None:
        strip = lambda x: f"regexp_replace(regexp_replace({x}, '/+$', ''), '\\.html$', '')"
        self.add("c", f"SELECT page_id, {HOST} AS host, url, {TITLE} AS title, {HOST} || {strip(PATH)} AS canon, {ANCHORS} AS hrefs FROM pages")
        self.add("pg", "SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY canon ORDER BY page_id) AS rn FROM c) WHERE rn = 1")
        target = strip("host || regexp_replace(trim(h), '[?#].*$', '')")
        self.add("f", f"SELECT page_id, host, {target} AS canon FROM (SELECT page_id, host, unnest(hrefs) AS h FROM pg) WHERE h LIKE '/%' AND h NOT LIKE '//%'")
        self.add("tg", "SELECT canon, host, 2 * row_number() OVER (ORDER BY host, canon) - 1 AS id FROM (SELECT DISTINCT canon, host FROM f WHERE canon NOT IN (SELECT canon FROM pg))")
        self.add("ids", "SELECT canon, 2 * page_id AS id, host FROM pg UNION ALL SELECT canon, id, host FROM tg")
        self.add("l", "SELECT DISTINCT 2 * f.page_id AS src, ids.id AS dst, f.host AS src_host, ids.host AS dst_host FROM f JOIN ids USING (canon) WHERE 2 * f.page_id <> ids.id")
        self.add("v", "SELECT 2 * page_id AS page_id, host, url, title FROM pg UNION ALL SELECT id, host, canon, NULL FROM tg")

    # ranks

    def chain(self, name: str, verts: str, edges: str, steps: int = STEPS, u: str = "1.0 / count(*) OVER (PARTITION BY scope)", x: str | None = None) -> str:
        """scope, id, x after so many steps over edges (scope, src, dst, w)."""
        self.add(f"{name}_p", f"SELECT scope, src, dst, w / sum(w) OVER (PARTITION BY scope, src) AS p FROM ({edges})")
        self.add(f"{name}_0", f"SELECT scope, id, {u} AS u, {x or u} AS x FROM ({verts})")
        for k in range(1, steps + 1):
            self.add(f"{name}_{k}", f"SELECT b.scope, b.id, b.u, coalesce(y.y, 0) + (sum(b.x) OVER (PARTITION BY b.scope) - sum(coalesce(y.y, 0)) OVER (PARTITION BY b.scope)) * b.u AS x FROM {name}_{k - 1} b LEFT JOIN (SELECT p.scope, p.dst, sum({D} * s.x * p.p) AS y FROM {name}_{k - 1} s JOIN {name}_p p ON p.scope = s.scope AND p.src = s.id GROUP BY 1, 2) y ON y.scope = b.scope AND y.dst = b.id")
        return f"{name}_{steps}"

    def glob(self) -> str:
        last = self.chain("g", "SELECT '' AS scope, page_id AS id FROM v", "SELECT '' AS scope, src, dst, 1.0::DOUBLE AS w FROM l")
        return self.add("whole", f"SELECT id AS page_id, x AS score FROM {last}")

    def local(self, outside: str = "drop", parallel: str = "count") -> str:
        name = f"loc_{outside}" + (f"_{parallel}" if outside == "vertex" else "")
        if outside == "drop":
            last = self.chain(f"c_{name}", "SELECT host AS scope, page_id AS id FROM v", "SELECT src_host AS scope, src, dst, 1.0::DOUBLE AS w FROM l WHERE src_host = dst_host")
            return self.add(name, f"SELECT scope AS host, id AS page_id, x AS score FROM {last}")
        w = "count(*)::DOUBLE" if parallel == "count" else "1.0::DOUBLE"
        edges = f"SELECT src_host AS scope, src, dst, 1.0::DOUBLE AS w FROM l WHERE src_host = dst_host UNION ALL SELECT src_host, src, -1, {w} FROM l WHERE src_host <> dst_host GROUP BY 1, 2 UNION ALL SELECT dst_host, -1, dst, {w} FROM l WHERE src_host <> dst_host GROUP BY 1, 3"
        last = self.chain(f"c_{name}", "SELECT host AS scope, page_id AS id FROM v UNION ALL SELECT DISTINCT host, -1 FROM v", edges)
        return self.add(name, f"SELECT scope AS host, id AS page_id, x / sum(x) OVER (PARTITION BY scope) AS score FROM {last} WHERE id <> -1")

    def hosts(self, weighting: str = "none", local: str = "", unit: str = "link") -> str:
        name = f"h_{weighting}_{local}_{unit}" if weighting == "local" else "h_none"
        self.add("hn", "SELECT host, row_number() OVER (ORDER BY host) AS id FROM (SELECT DISTINCT host FROM v)")
        if weighting == "none":
            w = "SELECT DISTINCT src_host, dst_host, 1.0::DOUBLE AS w FROM l WHERE src_host <> dst_host"
        else:
            rows = "l" if unit == "link" else "(SELECT DISTINCT src, src_host, dst_host FROM l)"
            w = f"SELECT x.src_host, x.dst_host, sum(s.score) AS w FROM {rows} x JOIN {local} s ON s.page_id = x.src WHERE x.src_host <> x.dst_host GROUP BY 1, 2"
        last = self.chain(f"c_{name}", "SELECT '' AS scope, id FROM hn", f"SELECT '' AS scope, f.id AS src, t.id AS dst, w FROM ({w}) e JOIN hn f ON f.host = e.src_host JOIN hn t ON t.host = e.dst_host")
        return self.add(name, f"SELECT hn.host, x AS score FROM {last} JOIN hn USING (id)")

    def refine(self, local: str, hosts: str, detail: str) -> str:
        name = f"ref_{detail}_{local}_{hosts}"
        if detail == "counts":
            self.add("tot", "SELECT src_host, count(*) AS t FROM l WHERE src_host <> dst_host GROUP BY 1")
            share = "SELECT l.src_host, l.dst_host, l.dst, count(*)::DOUBLE / any_value(tot.t) AS share FROM l JOIN tot USING (src_host) WHERE l.src_host <> l.dst_host GROUP BY 1, 2, 3"
        else:
            self.add("deg", "SELECT src, count(*) AS o FROM l GROUP BY 1")
            share = f"SELECT l.src_host, l.dst_host, l.dst, sum(s.score / deg.o) AS share FROM l JOIN {local} s ON s.page_id = l.src JOIN deg ON deg.src = l.src WHERE l.src_host <> l.dst_host GROUP BY 1, 2, 3"
        self.add(f"{name}_g", f"SELECT e.dst AS page_id, sum(f.score / h.score * e.share) AS gain FROM ({share}) e JOIN {hosts} f ON f.host = e.src_host JOIN {hosts} h ON h.host = e.dst_host GROUP BY 1")
        self.add(f"{name}_a", f"SELECT host, page_id, s / sum(s) OVER (PARTITION BY host) AS score FROM (SELECT a.host, a.page_id, a.score + coalesce(g.gain, 0) AS s FROM {local} a LEFT JOIN {name}_g g USING (page_id))")
        last = self.chain(f"c_{name}", f"SELECT host AS scope, page_id AS id, score FROM {name}_a", "SELECT src_host AS scope, src, dst, 1.0::DOUBLE AS w FROM l WHERE src_host = dst_host", steps=1, x="score")
        return self.add(name, f"SELECT scope AS host, id AS page_id, x AS score FROM {last}")

    def restricted(self) -> str:
        self.glob()
        return self.add("truth", "SELECT v.host, v.page_id, g.score / sum(g.score) OVER (PARTITION BY v.host) AS score FROM v JOIN whole g USING (page_id)")

    def uniform(self) -> str:
        return self.add("unif", "SELECT host, page_id, 1.0 / count(*) OVER (PARTITION BY host) AS score FROM v")

    def fused(self, local: str, hosts: str) -> str:
        return self.add(f"fused_{local}_{hosts}", f"SELECT page_id, s / sum(s) OVER () AS score FROM (SELECT a.page_id, a.score * h.score AS s FROM {local} a JOIN {hosts} h USING (host))")

    # measures

    def pos(self, rows: str, key: str = "page_id", by: str = "") -> str:
        part = f"PARTITION BY {by} " if by else ""
        return f"SELECT *, row_number() OVER ({part}ORDER BY round(score, 12) DESC, {key}) AS pos FROM {rows}"

    def l1(self, a: str, b: str, by: str = "host", key: str = "page_id") -> str:
        cols, group = (f"{by}, ", f"GROUP BY {by}") if by else ("", "")
        return f"SELECT {cols}sum(abs(a.score - b.score)) AS l1 FROM {a} a JOIN {b} b USING ({cols}{key}) {group}"

    def kd(self, a: str, b: str, by: str = "host", key: str = "page_id") -> str:
        """by, n, k, kd by comparing all pairs."""
        cols = f"{by}, " if by else ""
        both = f"SELECT {cols}{key} AS key, p.pos AS p, q.pos AS q FROM ({self.pos(a, key, by)}) p JOIN ({self.pos(b, key, by)}) q USING ({cols}{key})"
        on = f"x.{by} = y.{by} AND " if by else ""
        name = self.add(f"pp_{len(self.parts)}", both)
        group = f"GROUP BY {by}" if by else ""
        join = f"LEFT JOIN (SELECT x.{by}, count(*) AS k FROM {name} x JOIN {name} y ON {on}x.p < y.p AND x.q > y.q GROUP BY 1) k USING ({by})" if by else f", (SELECT count(*) AS k FROM {name} x JOIN {name} y ON x.p < y.p AND x.q > y.q) k"
        return f"SELECT {'n.' + by + ', ' if by else ''}n.n, coalesce(k.k, 0) AS k, CASE WHEN n.n > 1 THEN coalesce(k.k, 0) / (n.n::DOUBLE * (n.n - 1) / 2) ELSE 0 END AS kd FROM (SELECT {cols}count(*) AS n FROM {name} {group}) n {join}"

    def topk(self, a: str, b: str, k: int, by: str = "host", key: str = "page_id") -> str:
        """by, k_eff, dist by comparing all pairs of the union of both first k."""
        cols = f"{by}, " if by else ""
        name = self.add(f"tk_{len(self.parts)}", f"SELECT {cols}{key}, coalesce(p.pos, {k + 1}) AS p, coalesce(q.pos, {k + 1}) AS q FROM (SELECT * FROM ({self.pos(a, key, by)}) WHERE pos <= {k}) p FULL JOIN (SELECT * FROM ({self.pos(b, key, by)}) WHERE pos <= {k}) q USING ({cols}{key})")
        size = f"SELECT {cols}least(count(*), {k}) AS k_eff FROM {a} {'GROUP BY ' + by if by else ''}"
        on = f"x.{by} = y.{by} AND " if by else ""
        k_of = f"SELECT {'x.' + by + ', ' if by else ''}count(*) AS k FROM {name} x JOIN {name} y ON {on}x.p < y.p AND x.q > y.q {'GROUP BY 1' if by else ''}"
        join = f"LEFT JOIN ({k_of}) k USING ({by})" if by else f", ({k_of}) k"
        return f"SELECT {'s.' + by + ', ' if by else ''}s.k_eff, CASE WHEN s.k_eff > 1 THEN coalesce(k.k, 0) / (s.k_eff::DOUBLE * (s.k_eff - 1) / 2) ELSE 0 END AS dist FROM ({size}) s {join}"

    # search

    def terms(self) -> str:
        return self.add("terms", "SELECT DISTINCT unnest(regexp_extract_all(lower(coalesce(title, '')), '[a-zà-ÿß]+')) AS term, page_id, host FROM v")

    def queries(self) -> str:
        self.terms()
        self.add("df", "SELECT term, count(*) AS df FROM terms GROUP BY 1 HAVING count(*) >= 2")
        self.add("dl", "SELECT *, row_number() OVER (ORDER BY df DESC, term) - 1 AS i, greatest(1, count(*) OVER () // 75) AS g FROM df")
        self.add("co", "SELECT a.term AS term_a, b.term AS term_b, count(*) AS df FROM terms a JOIN terms b ON a.page_id = b.page_id AND a.term < b.term GROUP BY 1, 2")
        self.add("cl", "SELECT *, row_number() OVER (ORDER BY df DESC, term_a, term_b) AS i FROM co")
        return self.add("qs", "SELECT i // g AS query_id, term FROM dl WHERE i % g = 0 AND i // g < 75 UNION ALL SELECT 74 + i, unnest([term_a, term_b]) FROM cl WHERE i <= 25")

    def matches(self) -> str:
        self.queries()
        self.add("qn", "SELECT query_id, count(*) AS n FROM qs GROUP BY 1")
        return self.add("hits", "SELECT q.query_id, t.host, t.page_id FROM qs q JOIN terms t USING (term) JOIN qn USING (query_id) GROUP BY 1, 2, 3, qn.n HAVING count(*) = qn.n")

    def routes(self) -> str:
        self.matches()
        return self.add("routes", "SELECT q.query_id, t.host FROM qs q JOIN (SELECT DISTINCT term, host FROM terms) t USING (term) JOIN qn USING (query_id) GROUP BY 1, 2, qn.n HAVING count(*) = qn.n")

    def progressive(self, local: str, hosts: str, k: int, s: int) -> str:
        """trace: asked by rounds through the k-th value of all rows of earlier rounds."""
        self.routes()
        self.add("cand", f"SELECT r.query_id, r.host, h.score AS host_score, CAST(ceil(row_number() OVER (PARTITION BY r.query_id ORDER BY round(h.score, 12) DESC, r.host) / {s}.0) AS INTEGER) AS round FROM routes r JOIN {hosts} h USING (host)")
        self.add("ans", f"SELECT m.query_id, m.host, m.page_id, a.score AS local_score, a.score * c.host_score AS fused_score, c.round FROM hits m JOIN {local} a USING (host, page_id) JOIN cand c USING (query_id, host)")
        self.add("tau", f"SELECT query_id, round, fused_score AS threshold FROM (SELECT r.query_id, r.round, a.fused_score, row_number() OVER (PARTITION BY r.query_id, r.round ORDER BY a.fused_score DESC) AS n FROM (SELECT DISTINCT query_id, round FROM cand) r JOIN ans a ON a.query_id = r.query_id AND a.round < r.round) WHERE n = {k}")
        self.add("trace", "SELECT c.query_id, c.round, c.host, c.host_score, threshold IS NULL OR round(c.host_score, 12) >= round(threshold, 12) AS contacted, threshold FROM cand c LEFT JOIN tau USING (query_id, round)")
        return self.add("routed", f"SELECT * FROM (SELECT a.*, row_number() OVER (PARTITION BY a.query_id ORDER BY round(a.fused_score, 12) DESC, a.page_id) AS pos FROM ans a JOIN trace t USING (query_id, host) WHERE t.contacted) WHERE pos <= {k}")
