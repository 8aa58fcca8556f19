"""The experiments on the given tables: each (spark, sf_dir) to a table shaped as it is reported."""

from __future__ import annotations

from functools import reduce, wraps

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hostrank.operators import measures as M
from hostrank.operators import ranks as R
from hostrank.operators import search as S
from hostrank.operators.power import power_rank
from hostrank.options import FIXED, RankOptions
from hostrank.plans.study import OUTSIDE, WEIGHTING, Study
from hostrank.sources.graphs import click_graph, partial_crawl, rehosted
from hostrank.sources.shared import cut
from hostrank.streaming.updates import dirty_hosts, refreshed, resent

#: Every workload makes 30 steps exactly, so that its SQL can follow; w17 shows what tolerances change.
RUN = FIXED
KS = [2, 5, 10, 20, 50, 100, 200, 500]


def _all(rows: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, rows)


def _tag(df: DataFrame, **tags) -> DataFrame:  # noqa: ANN003
    return df.select(*(F.lit(v).alias(k) for k, v in tags.items()), "*")


def w01_profile(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _all([_tag(M.graph_profile(s.vertices, s.links), graph=g) for g in ("href", "overlay", "click", "docs", "trade") for s in [Study(spark, sf_dir, g)]])


def w02_size_histograms(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for g in ("href", "overlay", "click", "docs", "trade"):
        s = Study(spark, sf_dir, g)
        sizes = cut(M.host_sizes(s.vertices, s.links))
        rows += [_tag(M.magnitude_histogram(sizes, c), graph=g, what=c) for c in ("pages", "urls", "intra", "inter")]
    return _all(rows)


def w03_local_accuracy(spark: SparkSession, sf_dir: str, graphs: tuple = ("overlay", "click", "docs", "trade")) -> DataFrame:
    return _all([_tag(s.accuracy(uniform=R.uniform_scores(s.vertices), drop=s.local("drop")), graph=g) for g in graphs for s in [Study(spark, sf_dir, g, RUN)]])


def w04_topk_curves(spark: SparkSession, sf_dir: str, graphs: tuple = ("overlay", "docs"), ks: list[int] = KS) -> DataFrame:
    return _all([_tag(s.topk_curve(ks, drop=s.local("drop"), vertex=s.local("vertex")), graph=g) for g in graphs for s in [Study(spark, sf_dir, g, RUN)]])


def w05_inter_links_of_top_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _all([_tag(M.inter_link_profile(s.truth, s.links, [10, 100]), graph=g) for g in ("overlay", "docs") for s in [Study(spark, sf_dir, g, RUN)]])


def w06_outside_vertex_accuracy(spark: SparkSession, sf_dir: str, graphs: tuple = ("overlay", "click", "docs", "trade")) -> DataFrame:
    return _all([_tag(s.accuracy(vertex=s.local("vertex")), graph=g) for g in graphs for s in [Study(spark, sf_dir, g, RUN)]])


def w07_host_lists(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _all([_tag(Study(spark, sf_dir, g, RUN).host_lists(), graph=g) for g in ("overlay", "click", "docs", "trade")])


def w08_refined_by_counts(spark: SparkSession, sf_dir: str, graphs: tuple = ("overlay", "click", "docs", "trade")) -> DataFrame:
    return _all([_tag(Study(spark, sf_dir, g, RUN).combinations("counts"), graph=g) for g in graphs])


def w09_refined_by_scores(spark: SparkSession, sf_dir: str, graphs: tuple = ("overlay", "click", "docs", "trade")) -> DataFrame:
    return _all([_tag(Study(spark, sf_dir, g, RUN).combinations("scores"), graph=g) for g in graphs])


def w10_topk_after_refinement(spark: SparkSession, sf_dir: str, graphs: tuple = ("overlay", "docs"), ks: list[int] = KS) -> DataFrame:
    rows = []
    for g in graphs:
        s = Study(spark, sf_dir, g, RUN)
        combos = {f"{o}_{w}_{d}": s.refined(o, w, d) for d in ("counts", "scores") for o in OUTSIDE for w in WEIGHTING}
        rows.append(_tag(s.topk_curve(ks, **combos), graph=g))
    return _all(rows)


def w11_messages(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for g in ("overlay", "click"):
        s = Study(spark, sf_dir, g, RUN)
        n = M.message_count(s.links).agg(F.avg("messages").alias("msgs_per_host"))
        sent = R.host_rows(s.links, s.local("vertex"))
        row = M.host_row_bytes(sent).agg(F.avg("bytes").alias("avg_bytes")).crossJoin(M.host_row_bytes(sent, "front").agg(F.avg("bytes").alias("avg_bytes_front")))
        rows.append(_tag(n.crossJoin(row), graph=g, kind="rank"))
        for detail, numbers in (("counts", 1), ("scores", 2)):
            m = s.messages(detail)
            size = M.message_bytes(m, "none", numbers).agg(F.avg("bytes").alias("avg_bytes")).crossJoin(M.message_bytes(m, "front", numbers).agg(F.avg("bytes").alias("avg_bytes_front")))
            rows.append(_tag(n.crossJoin(size), graph=g, kind=detail))
    return _all(rows)


def w12_fusion(spark: SparkSession, sf_dir: str, graphs: tuple = ("overlay", "docs")) -> DataFrame:
    return _all([_tag(Study(spark, sf_dir, g, RUN).fusion_quality([10, 50, 100, 500, 1000]), graph=g) for g in graphs])


def w13_title_queries(spark: SparkSession, sf_dir: str, graphs: tuple = ("overlay", "docs"), ks: tuple = (10, 20, 50, 100, 200, 500, 1000)) -> DataFrame:
    return _all([_tag(Study(spark, sf_dir, g, RUN).query_averages(list(ks)), graph=g) for g in graphs])


def w14_progressive_routing(spark: SparkSession, sf_dir: str, graphs: tuple = ("overlay", "docs"), ks: tuple = (10, 100), s: int = 3) -> DataFrame:
    """Average costs, and how often the result equals that of asking all hosts, without and with the threshold sent along."""
    return _all([_tag(study.routing_averages(k, s, push), graph=g, k=k, pushed=push) for g in graphs for study in [Study(spark, sf_dir, g, RUN)] for k in ks for push in (False, True)])


def w15_rounds(spark: SparkSession, sf_dir: str, graphs: tuple = ("overlay", "docs"), rounds: int = 5) -> DataFrame:
    rows = []
    for g in graphs:
        s = Study(spark, sf_dir, g, RUN)
        each = R.refine_rounds(s.vertices, s.links, s.local("vertex"), rounds, opts=RUN)
        rows += [_tag(s.accuracy(scores=each.filter(F.col("round") == r).drop("round")), graph=g, round=r) for r in range(rounds + 1)]
    return _all(rows)


def w16_updates(spark: SparkSession, sf_dir: str, days: tuple = (20, 22, 24, 26, 28, 30, None)) -> DataFrame:
    """day (31: the end), local, dirty_hosts, hosts, resent, messages, l1: of each version, the hosts whose ranks are computed again, the
    messages between hosts that are sent again, and the largest L1 distance on a host between these ranks and all computed anew."""
    rows, old, before = [], {}, None
    for d in days:
        g = click_graph(spark, sf_dir, until=None if d is None else f"2024-01-{d:02d} 00:00:00")
        s = Study(spark, sf_dir, g, RUN)
        if before is not None:
            # a host with a new page is touched too
            grown = s.vertices.select("host", "page_id").exceptAll(before.vertices.select("host", "page_id")).select("host")
            sent = resent(before.links, s.links).agg(F.count("*").alias("resent")).crossJoin(R.inter(s.links).select("src_host", "dst_host").distinct().agg(F.count("*").alias("messages")))
            for o in OUTSIDE:
                dirty = cut(dirty_hosts(before.links, s.links, o).union(grown).distinct())
                now = refreshed(s.vertices, s.links, old[o], dirty, RUN, o)
                l1 = M.l1_distance(now, s.local(o), ["host"]).agg(F.max("l1").alias("l1"))
                counts = dirty.agg(F.count("*").alias("dirty_hosts")).crossJoin(s.hosts.agg(F.count("*").alias("hosts"))).crossJoin(sent)
                rows.append(l1.crossJoin(counts).select(F.lit(d or 31).alias("day"), F.lit(o).alias("local"), "dirty_hosts", "hosts", "resent", "messages", "l1"))
        old, before = {o: s.local(o) for o in OUTSIDE}, s
    return _all(rows)


def w17_ablations(spark: SparkSession, sf_dir: str) -> DataFrame:
    """setting, l1_w, l1_p, kd_w, kd_p of variants on the page graph."""
    s = Study(spark, sf_dir, "overlay", RUN)
    rows = [
        s.accuracy(parallel_count=s.local("vertex", "count"), parallel_collapse=s.local("vertex", "collapse"), unit_link=s.refined(), unit_source_page=s.refined(unit="source_page"))
    ]
    coarse = Study(spark, sf_dir, rehosted(s, "domain"), RUN)
    rows.append(coarse.accuracy(level_domain=coarse.refined()))
    for name, opts in (("damping_0.5", RankOptions(damping=0.5)), ("damping_0.95", RankOptions(damping=0.95)), ("tol_1e-2", RankOptions(tol=1e-2)), ("tol_1e-8", RankOptions(tol=1e-8))):
        other = Study(spark, sf_dir, s, opts)
        rows.append(other.accuracy(**{name: other.refined()}))
    for share in (50, 80):  # complete ranks of a part of the pages against those of all
        part = partial_crawl(s, F.pmod(F.col("page_id") * 7919, F.lit(100)) < share)
        scores = R.restrict_to_host(part.vertices, power_rank(part.vertices, part.links, RUN))
        known = s.truth_by_host.join(part.vertices.select("page_id"), "page_id", "left_semi")
        known = R.normalised(known.select("host", "page_id", "score"))
        d = M.l1_distance(scores, known, ["host"]).join(M.order_distance(scores, known, ["host"]), "host")
        rows.append(d.agg((F.sum(F.col("l1") * F.col("n")) / F.sum("n")).alias("l1_w"), F.avg("l1").alias("l1_p"), (F.sum(F.col("kd") * F.col("n")) / F.sum("n")).alias("kd_w"), F.avg("kd").alias("kd_p")).select(F.lit(f"crawl_{share}").alias("method"), "*"))
    return _all(rows).withColumnRenamed("method", "setting")


def _rounded(f):  # noqa: ANN001, ANN202
    """Eight places, as the SQL has them."""

    @wraps(f)
    def run(spark: SparkSession, sf_dir: str, **more) -> DataFrame:  # noqa: ANN003
        out = f(spark, sf_dir, **more)
        return out.withColumns({c: F.round(c, 8) for c, t in out.dtypes if t == "double"})

    return run


WORKLOADS = {name: _rounded(f) for name, f in globals().items() if name.startswith("w") and name[1:3].isdigit()}
