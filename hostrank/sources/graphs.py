"""Link graphs: parsed from pages, cleaned, and the five test graphs.

vertices: page_id, host, url, title, crawled. links: src, dst, src_host, dst_host, distinct, without self links.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.functions import url as U
from hostrank.sources.io import table
from hostrank.sources.shared import cut

#: ids per block when rows are numbered
NUMBER_BLOCK = 65_536


@dataclass
class Graph:
    vertices: DataFrame
    links: DataFrame
    #: the links as they stand on pages, with repeats and self links
    raw: DataFrame | None = None

    def hosts(self) -> DataFrame:
        return self.vertices.select("host").distinct()


def numbered(df: DataFrame, key: str, name: str) -> DataFrame:
    """Dense numbers from 0 by a unique bigint key: places inside blocks of ids, and the counts of the blocks before."""
    block = F.floor(F.col(key) / NUMBER_BLOCK)
    rows = df.withColumn("_block", block)
    before = F.coalesce(F.sum("_n").over(W.orderBy("_block").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    counts = rows.groupBy("_block").agg(F.count("*").alias("_n")).select("_block", before.alias("_before"))
    place = F.row_number().over(W.partitionBy("_block").orderBy(key)) - 1
    return rows.withColumn("_place", place).join(counts, "_block").withColumn(name, (F.col("_before") + F.col("_place")).cast("bigint")).drop("_block", "_place", "_before")


def distinct_links(links: DataFrame, self_links: bool = False) -> DataFrame:
    out = links.select("src", "dst", "src_host", "dst_host").distinct()
    return out if self_links else out.filter("src <> dst")


def with_raw(vertices: DataFrame, raw: DataFrame) -> Graph:
    return Graph(vertices, distinct_links(raw), raw)


def overlay_links(vertices: DataFrame, degree: Column | str) -> DataFrame:
    """Deterministic links, repeats included, about 96 % inside hosts, that favour low indices: stands for a crawl (the data have no such links)."""
    by_host = W.partitionBy("host")
    v = numbered(vertices.select("page_id", "host", F.col(degree).alias("deg") if isinstance(degree, str) else degree.alias("deg")), "page_id", "g")
    # met in five places below
    v = cut(v.withColumn("r", F.row_number().over(by_host.orderBy("page_id")) - 1).withColumn("n", F.count("*").over(by_host)))
    total = v.agg(F.count("*").alias("total"))
    slot = v.crossJoin(F.broadcast(total)).filter("deg > 0").withColumn("k", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("deg").cast("bigint") - 1)))
    mix = lambda c, p, m, a: (F.col(c) * F.col(c) + p * F.col(c) + a) % m
    slot = slot.withColumn("s1", (F.col("page_id") * 7919 + F.col("k") * 104729 + 12345) % 1000003).withColumn("s2", mix("s1", 31, 999983, 7)).withColumn("s3", mix("s2", 17, 999979, 11))
    slot = slot.withColumn("q", F.expr("(s3 * s3) div 999979"))
    index = v.select(F.col("host").alias("t_host"), F.col("r").cast("bigint").alias("t_r"), F.col("page_id").alias("dst"))
    inside = slot.filter("s2 % 28 <> 0").withColumn("want", F.expr("(q * n) div 999979"))
    inside = inside.join(index, (F.col("host") == F.col("t_host")) & (F.col("want") == F.col("t_r")))
    place = v.select(F.col("g").alias("t_g"), F.col("page_id").alias("u"), F.col("host").alias("t_host"))
    first = v.filter("r = 0").select(F.col("host").alias("f_host"), F.col("page_id").alias("entry"))
    outside = slot.filter("s2 % 28 = 0").withColumn("want", F.expr("(q * total) div 999979")).join(place, F.col("want") == F.col("t_g")).filter("host <> t_host").join(first, F.col("t_host") == F.col("f_host"))
    outside = outside.withColumn("dst", F.when(F.expr("(s2 div 28) % 5 = 0"), F.col("entry")).otherwise(F.col("u")))
    cols = [F.col("page_id").alias("src"), "dst", F.col("host").alias("src_host"), F.col("t_host").alias("dst_host")]
    return inside.select(*cols).union(outside.select(*cols))


def parse_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, host, path, title, hrefs."""
    return pages.select("page_id", "url", U.host_of(F.col("url")).alias("host"), U.path_of(F.col("url")).alias("path"), U.title_of(F.col("html")).alias("title"), U.hrefs(F.col("html")).alias("hrefs"))


def resolve_links(parsed: DataFrame) -> DataFrame:
    """page_id, src_host, target (host and path), target_host, for each link on a page, repeats included."""
    each = parsed.select("page_id", F.col("host").alias("src_host"), F.explode("hrefs").alias("href"))
    return each.withColumn("target", U.resolved(F.col("href"), F.col("src_host"))).filter("target is not null").withColumn("target_host", F.substring_index("target", "/", 1))


def overlay_graph(spark: SparkSession, sf_dir: str) -> Graph:
    parsed = parse_pages(table(spark, sf_dir, "pages"))
    vertices = parsed.select("page_id", "host", "url", "title", F.lit(True).alias("crawled"), F.size("hrefs").alias("deg"))
    return with_raw(vertices.drop("deg"), overlay_links(vertices, "deg"))


def docs_graph(spark: SparkSession, sf_dir: str) -> Graph:
    d = table(spark, sf_dir, "documents").select("doc_id", "source", "n_chars", "text")
    vertices = d.select(F.col("doc_id").alias("page_id"), F.col("source").alias("host"), F.concat("source", F.lit("/"), F.col("doc_id").cast("string")).alias("url"), F.substring_index("text", "\n", 1).alias("title"), F.lit(True).alias("crawled"), (3 + F.col("n_chars") % 6).alias("deg"))
    return with_raw(vertices.drop("deg"), overlay_links(vertices, "deg"))


def href_graph(spark: SparkSession, sf_dir: str) -> Graph:
    """The links that pages really have. Targets that were not crawled are vertices without links; pages have ids 2 p, targets odd ones by order of their URL."""
    parsed = parse_pages(table(spark, sf_dir, "pages")).withColumn("canon", U.canonical_url(F.col("url")))
    page = parsed.groupBy("canon").agg(F.min("page_id").alias("page_id"), F.min_by("host", "page_id").alias("host"), F.min_by("url", "page_id").alias("url"), F.min_by("title", "page_id").alias("title"))
    found = resolve_links(parsed.join(page.select("page_id"), "page_id", "left_semi"))
    found = found.withColumn("canon", F.regexp_replace(F.regexp_replace("target", r"/+$", ""), r"\.html$", ""))
    target = found.select("canon", F.col("target_host").alias("host")).distinct().join(page.select("canon"), "canon", "left_anti")
    # numbers by host first, then by URL inside the host, so that no order over all URLs is needed
    counts = target.groupBy("host").agg(F.count("*").alias("n"))
    counts = counts.select("host", F.coalesce(F.sum("n").over(W.orderBy("host").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    target = target.withColumn("place", F.row_number().over(W.partitionBy("host").orderBy("canon"))).join(counts, "host").select("canon", "host", ((F.col("before") + F.col("place")) * 2 - 1).cast("bigint").alias("id"))
    ids = page.select("canon", (F.col("page_id") * 2).alias("id"), "host").union(target.select("canon", "id", "host"))
    links = found.select((F.col("page_id") * 2).alias("src"), "src_host", "canon").join(ids, "canon").select("src", F.col("id").alias("dst"), "src_host", F.col("host").alias("dst_host"))
    vertices = page.select((F.col("page_id") * 2).alias("page_id"), "host", "url", "title", F.lit(True).alias("crawled")).union(target.select("id", "host", F.col("canon"), F.lit(None).cast("string"), F.lit(False)))
    return with_raw(vertices, links)


def click_graph(spark: SparkSession, sf_dir: str, until: str | None = None) -> Graph:
    """A user is a host, an event type of the user a page; each event links to the user's next, some to the next of another user."""
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    if until:
        e = e.filter(F.col("ts") < F.lit(until).cast("timestamp_ntz"))
    return click_links(e)


EVENT_TYPES = ["click", "error", "purchase", "signup", "view"]


def click_links(e: DataFrame) -> Graph:
    kinds = F.array(*(F.lit(t) for t in EVENT_TYPES))
    e = e.withColumn("page", F.col("user_id") * 16 + F.coalesce(F.array_position(kinds, F.col("event_type")), F.lit(0))).withColumn("host", F.concat(F.lit("u"), F.col("user_id").cast("string")))
    nxt = F.lead("page").over(W.partitionBy("user_id").orderBy("ts", "event_id"))
    inside = e.select(F.col("page").alias("src"), nxt.alias("dst"), F.col("host").alias("src_host"), F.col("host").alias("dst_host")).filter("dst is not null")
    line = in_time(e)
    other = line.select((F.col("g") - 1).alias("g"), F.col("page").alias("dst"), F.col("host").alias("dst_host"))
    outside = line.filter("event_id % 28 = 0").join(other, "g").filter("host <> dst_host").select(F.col("page").alias("src"), "dst", F.col("host").alias("src_host"), "dst_host")
    vertices = e.select(F.col("page").alias("page_id"), "host", F.concat("host", F.lit("/"), "event_type").alias("url"), F.col("event_type").alias("title"), F.lit(True).alias("crawled")).distinct()
    return with_raw(vertices, inside.union(outside))


def in_time(e: DataFrame) -> DataFrame:
    """Events with their number ``g`` by (ts, event_id): places inside a day, and the counts of the days before."""
    day = F.date_trunc("day", F.col("ts"))
    rows = e.withColumn("_day", day)
    counts = rows.groupBy("_day").agg(F.count("*").alias("n"))
    counts = counts.select("_day", F.coalesce(F.sum("n").over(W.orderBy("_day").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    place = F.row_number().over(W.partitionBy("_day").orderBy("ts", "event_id"))
    return rows.withColumn("place", place).join(counts, "_day").withColumn("g", F.col("before") + F.col("place")).drop("_day", "place", "before")


def trade_graph(spark: SparkSession, sf_dir: str, level: str = "nation") -> Graph:
    """Customers (2 k) and suppliers (2 k + 1), nations as hosts: few links stay inside, a control. level: nation or region."""
    c, s, o, line = (table(spark, sf_dir, t) for t in ("customer", "supplier", "orders", "lineitem"))
    name = table(spark, sf_dir, "nation").select("n_nationkey", F.concat(F.lit("n"), F.col("n_nationkey" if level == "nation" else "n_regionkey").cast("string")).alias("host"))
    buy = line.select("l_orderkey", "l_suppkey", "l_returnflag").join(o.select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    cust = c.join(F.broadcast(name), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", F.col("host").alias("c_host"), "c_name")
    supp = s.join(F.broadcast(name), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", F.col("host").alias("s_host"), "s_name")
    # pairs are made distinct before hosts are added
    pair = buy.groupBy("o_custkey", "l_suppkey").agg(F.max((F.col("l_returnflag") == "R").cast("int")).alias("back"))
    both = pair.join(cust, F.col("o_custkey") == F.col("c_custkey")).join(supp, F.col("l_suppkey") == F.col("s_suppkey"))
    there = both.select((F.col("c_custkey") * 2).alias("src"), (F.col("s_suppkey") * 2 + 1).alias("dst"), F.col("c_host").alias("src_host"), F.col("s_host").alias("dst_host"))
    back = both.filter("back = 1").select((F.col("s_suppkey") * 2 + 1).alias("src"), (F.col("c_custkey") * 2).alias("dst"), F.col("s_host").alias("src_host"), F.col("c_host").alias("dst_host"))
    vertices = cust.select((F.col("c_custkey") * 2).alias("page_id"), F.col("c_host").alias("host"), F.col("c_name").alias("url"), F.col("c_name").alias("title"), F.lit(True).alias("crawled"))
    vertices = vertices.union(supp.select(F.col("s_suppkey") * 2 + 1, "s_host", "s_name", "s_name", F.lit(True)))
    return Graph(vertices, there.union(back))


BUILDERS = {"overlay": overlay_graph, "docs": docs_graph, "href": href_graph, "click": click_graph, "trade": trade_graph}


def assign_host(pages: DataFrame, level: str = "site", servers: DataFrame | None = None) -> DataFrame:
    """pages with host at another granularity: site (as it is), domain (last two labels) or server (table host, server)."""
    if level == "domain":
        return pages.withColumn("host", U.domain_of(F.col("host")))
    if level == "server":
        return pages.join(servers, "host", "left").withColumn("host", F.coalesce("server", "host")).drop("server")
    return pages


def rehosted(graph: Graph, level: str = "domain", servers: DataFrame | None = None) -> Graph:
    """The same links with hosts of another granularity."""
    v = assign_host(graph.vertices, level, servers)
    of = v.select("page_id", "host")
    links = graph.links.select("src", "dst").join(of.select(F.col("page_id").alias("src"), F.col("host").alias("src_host")), "src").join(of.select(F.col("page_id").alias("dst"), F.col("host").alias("dst_host")), "dst")
    return Graph(v, links.select("src", "dst", "src_host", "dst_host"))


def merge_duplicates(pages: DataFrame) -> DataFrame:
    """page_id, kept: the least page_id among URLs of one page."""
    return pages.select("page_id", F.min("page_id").over(W.partitionBy(U.canonical_url(F.col("url")))).alias("kept"))


def apply_redirects(links: DataFrame, redirects: DataFrame, max_hops: int = 16) -> DataFrame:
    """links whose targets are followed through redirects (src_id, dst_id), chains by pointer jumping; a circle stays where it is entered.

    ``max_hops`` doublings follow chains of 2 ** max_hops; iteration ends as soon as nothing moves.
    """
    from hostrank.sources.shared import cut

    jump = cut(redirects.select(F.col("src_id").alias("id"), F.col("dst_id").alias("to")).filter("id <> to").dropDuplicates(["id"]))
    for _ in range(max_hops):
        nxt = jump.select(F.col("id").alias("to"), F.col("to").alias("further"))
        new = cut(jump.join(nxt, "to", "left").select("id", F.when(F.col("further") == F.col("id"), F.col("to")).otherwise(F.coalesce("further", "to")).alias("to")))
        moved = new.join(jump.withColumnRenamed("to", "old"), "id").filter("to <> old").limit(1).count()
        jump = new
        if not moved:
            break
    host = links.select(F.col("dst").alias("id"), F.col("dst_host").alias("h")).union(links.select("src", "src_host")).distinct()
    out = links.join(jump, links.dst == jump.id, "left").withColumn("new", F.coalesce("to", "dst")).drop("id", "to")
    out = out.join(host, out.new == host.id, "left").select("src", F.col("new").alias("dst"), "src_host", F.coalesce("h", "dst_host").alias("dst_host"))
    return distinct_links(out)


def restrict_domain(links: DataFrame, domain: str) -> DataFrame:
    """Links whose ends both lie in a domain."""
    inside = lambda c: (F.col(c) == domain) | F.col(c).endswith(f".{domain}")
    return links.filter(inside("src_host") & inside("dst_host"))


def partial_crawl(graph: Graph, keep: Column) -> Graph:
    """Only the pages that ``keep`` (a condition on page_id) lets be fetched: links of others are unknown, links to them stay out."""
    v = graph.vertices.filter(keep)
    ids = v.select("page_id")
    links = graph.links.join(ids.withColumnRenamed("page_id", "src"), "src", "left_semi").join(ids.withColumnRenamed("page_id", "dst"), "dst", "left_semi")
    return Graph(v, links)


def bfs_levels(links: DataFrame, seeds: DataFrame, max_level: int = 8) -> DataFrame:
    """page_id, level of all that can be reached from the seeds (page_id) in ``max_level`` links."""
    from hostrank.sources.shared import cut

    seen = cut(seeds.select("page_id", F.lit(0).alias("level")).distinct())
    front = seen
    for level in range(1, max_level + 1):
        front = cut(links.join(front.select(F.col("page_id").alias("src")), "src").select(F.col("dst").alias("page_id")).distinct().join(seen, "page_id", "left_anti").withColumn("level", F.lit(level)))
        if front.isEmpty():
            break
        seen = seen.union(front)
    return seen
