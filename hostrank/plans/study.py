"""One graph with its ranks, each computed once, and the paper-shaped tables made of them."""

from __future__ import annotations

from functools import cached_property, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hostrank.operators import measures as M
from hostrank.operators import ranks as R
from hostrank.operators import search as S
from hostrank.operators.power import power_rank
from hostrank.options import FIXED, RankOptions
from hostrank.sources.graphs import BUILDERS, Graph
from hostrank.sources.shared import cut

OUTSIDE = ["drop", "vertex"]
WEIGHTING = ["none", "local"]


class Study:
    """All frames are lazy until asked for; those that several others need are checkpointed."""

    def __init__(self, spark: SparkSession, sf_dir: str, graph: str | Graph = "overlay", opts: RankOptions = FIXED):
        built = BUILDERS[graph](spark, sf_dir) if isinstance(graph, str) else graph
        self.spark, self.opts = spark, opts
        self.vertices, self.links = cut(built.vertices), cut(built.links)
        self._made: dict[tuple, DataFrame] = {}

    def _once(self, key: tuple, make) -> DataFrame:  # noqa: ANN001
        if key not in self._made:
            self._made[key] = cut(make())
        return self._made[key]

    @cached_property
    def hosts(self) -> DataFrame:
        return cut(self.vertices.select("host").distinct())

    @cached_property
    def truth(self) -> DataFrame:
        """page_id, score of the complete graph."""
        return cut(power_rank(self.vertices, self.links, self.opts))

    @cached_property
    def truth_by_host(self) -> DataFrame:
        return cut(R.restrict_to_host(self.vertices, self.truth))

    @cached_property
    def count_shares(self) -> DataFrame:
        return cut(R.count_shares(self.links))

    def local(self, outside: str = "drop", parallel: str = "count") -> DataFrame:
        return self._once(("local", outside, parallel), lambda: R.local_rank(self.vertices, self.links, outside, parallel, self.opts))

    def host(self, weighting: str = "none", outside: str = "drop", unit: str = "link", parallel: str = "count") -> DataFrame:
        local = None if weighting == "none" else self.local(outside, parallel)
        return self._once(("host", weighting, outside if local is not None else "", unit, parallel), lambda: R.host_rank(self.links, self.hosts, weighting, local, unit, self.opts))

    def refined(self, outside: str = "vertex", weighting: str = "local", detail: str = "scores", unit: str = "link", parallel: str = "count") -> DataFrame:
        return self._once(("ref", outside, weighting, detail, unit, parallel), lambda: R.refine(self.vertices, self.local(outside, parallel), self.host(weighting, outside, unit, parallel), self.links, detail, self.opts, self.count_shares if detail == "counts" else None))

    def fused(self, outside: str = "vertex", weighting: str = "local", detail: str = "scores") -> DataFrame:
        return S.fused_list(self.refined(outside, weighting, detail), self.host(weighting, outside))

    @cached_property
    def terms(self) -> DataFrame:
        return cut(S.title_terms(self.vertices))

    @cached_property
    def queries(self) -> DataFrame:
        return cut(S.title_queries(self.terms))

    # tables

    def against_truth(self, **methods: DataFrame) -> DataFrame:
        """method, host, n, l1, kd of scores by host; all methods' hosts are lists of one comparison."""
        scores = reduce(DataFrame.union, (s.select(F.lit(m).alias("method"), "host", "page_id", "score") for m, s in methods.items()))
        truth = self.truth_by_host.select(F.explode(F.array(*(F.lit(m) for m in methods))).alias("method"), "host", "page_id", "score")
        by = ["method", "host"]
        return M.l1_distance(scores, truth, by).join(M.order_distance(scores, truth, by), by).select(*by, "n", "l1", "kd")

    def accuracy(self, **methods: DataFrame) -> DataFrame:
        """method, l1_w, l1_p, kd_w, kd_p: averages over hosts, by size and plain."""
        d = self.against_truth(**methods)
        own = lambda m, c: F.when(F.col("method") == m, c)
        weighted = lambda m, c: F.sum(own(m, F.col(c) * F.col("n"))) / F.sum(own(m, F.col("n")))
        row = lambda m: F.struct(F.lit(m).alias("method"), *(x.alias(f"{c}_{k}") for c in ("l1", "kd") for k, x in (("w", weighted(m, c)), ("p", F.avg(own(m, F.col(c)))))))
        return d.agg(F.array(*(row(m) for m in methods)).alias("rows")).select(F.explode("rows").alias("x")).select("x.*")

    def combinations(self, detail: str) -> DataFrame:
        """local, host, l1, kd and the improvement of both over the local rank that isn't refined."""
        plain = {o: self.local(o) for o in OUTSIDE}
        combos = {f"{o} {w}": self.refined(o, w, detail) for o in OUTSIDE for w in WEIGHTING}
        # read twice, and a few rows
        all_of = cut(self.accuracy(**plain, **combos)).withColumn("local", F.split_part("method", F.lit(" "), F.lit(1)))
        base = all_of.filter(F.col("method").isin(OUTSIDE)).select("local", F.col("l1_p").alias("l1_0"), F.col("kd_w").alias("kd_0"))
        a = all_of.filter(~F.col("method").isin(OUTSIDE)).join(F.broadcast(base), "local")
        return a.select("local", F.split_part("method", F.lit(" "), F.lit(2)).alias("host"), F.col("l1_p").alias("l1"), F.col("kd_w").alias("kd"), M.improvement(F.col("l1_0"), F.col("l1_p")).alias("l1_gain"), M.improvement(F.col("kd_0"), F.col("kd_w")).alias("kd_gain"))

    def topk_curve(self, ks: list[int], **methods: DataFrame) -> DataFrame:
        """method, k, dist: averages over hosts, by size."""
        sizes = self.vertices.groupBy("host").agg(F.count("*").alias("n"))
        out = None
        for name, scores in methods.items():
            for k in ks:
                d = M.topk_distance(scores, self.truth_by_host, k, ["host"]).join(sizes, "host")
                row = d.agg((F.sum(F.col("dist") * F.col("n")) / F.sum("n")).alias("dist")).select(F.lit(name).alias("method"), F.lit(k).alias("k"), "dist")
                out = row if out is None else out.union(row)
        return out

    def host_lists(self) -> DataFrame:
        """method, kd_top, kd_sum: host ranks against the lists by best page and by sum of scores, and those against each other."""
        top, total = cut(R.host_list_top_page(self.vertices, self.truth)), cut(R.host_list_score_sum(self.vertices, self.truth))
        out = None
        for name, scores in (("plain", self.host("none")), ("local_drop", self.host("local", "drop")), ("local_vertex", self.host("local", "vertex")), ("top_page", top)):
            a = M.order_distance(scores, top, key="host").select(F.col("kd").alias("kd_top"))
            b = M.order_distance(scores, total, key="host").select(F.col("kd").alias("kd_sum"))
            row = a.crossJoin(b).select(F.lit(name).alias("method"), "kd_top", "kd_sum")
            out = row if out is None else out.union(row)
        return out

    def fusion_quality(self, ks: list[int], **kind: str) -> DataFrame:
        """measure, k, value: L1, order distance and top-k distances of the fused complete list."""
        fused = cut(self.fused(**kind))
        out = M.l1_distance(fused, self.truth).select(F.lit("l1").alias("measure"), F.lit(0).alias("k"), F.col("l1").alias("value"))
        out = out.union(M.order_distance(fused, self.truth).select(F.lit("order"), F.lit(0), "kd"))
        for k in ks:
            out = out.union(M.topk_distance(fused, self.truth, k).select(F.lit("topk"), F.lit(k), "dist"))
        return out

    def query_lists(self, outside: str = "vertex", weighting: str = "local", detail: str = "scores") -> tuple[DataFrame, DataFrame]:
        """Each query's fused list (query_id, host, page_id, score) and the list by complete scores."""
        answers = lambda: S.fuse(S.execute_local(self.queries, self.terms, self.refined(outside, weighting, detail)), self.host(weighting, outside)).select("query_id", "host", "page_id", F.col("fused_score").alias("score"))
        full = lambda: S.title_search(self.queries, self.terms, self.truth).select("query_id", "page_id", "score")
        return self._once(("answers", outside, weighting, detail), answers), self._once(("search",), full)

    def query_quality(self, **kind: str) -> DataFrame:
        """query_id, n, hosts, kd: each query's fused list against the list by complete scores."""
        own, full = self.query_lists(**kind)
        n_hosts = own.groupBy("query_id").agg(F.countDistinct("host").alias("hosts"))
        return M.order_distance(own, full, ["query_id"]).join(n_hosts, "query_id").select("query_id", "n", "hosts", "kd")

    def query_topk(self, k: int, **kind: str) -> DataFrame:
        """query_id, k_eff, dist: the first k of each query's fused list against those by complete scores."""
        return M.topk_distance(*self.query_lists(**kind), k, ["query_id"])

    def query_averages(self, ks: list[int], **kind: str) -> DataFrame:
        """measure, k, value over all queries with answers: their number, pages and hosts a query, order distance, and top-k distance by k."""
        q = self.query_quality(**kind).agg(F.count("*").cast("double").alias("queries"), F.avg("n").alias("pages"), F.avg("hosts").alias("hosts"), F.avg("kd").alias("order"))
        out = q.select(F.explode(F.array(*(F.struct(F.lit(c).alias("measure"), F.lit(0).alias("k"), F.col(c).alias("value")) for c in q.columns))).alias("x")).select("x.*")
        for k in ks:
            out = out.union(self.query_topk(k, **kind).agg(F.lit("topk"), F.lit(k), F.avg("dist")))
        return out

    def query_bound(self, **kind: str) -> DataFrame:
        """query_id, n, k, bound, holds: pairs of a query's list in a different order, and those of the complete lists."""
        own, full = self.query_lists(**kind)
        return M.disorder_bound(M.pair_disorder(own, full, ["query_id"]), M.pair_disorder(self.fused(**kind), self.truth, method="bits"))

    def routing_averages(self, k: int, s: int = 3, pushed: bool = False) -> DataFrame:
        """Averages over queries: possible and contacted hosts, rounds, possible and received rows, share of queries with the same first k as all hosts give."""
        routed = self.routed(k, s, push_threshold=pushed)
        own, _ = self.query_lists()
        full = S.top(own.withColumnRenamed("score", "fused_score"), k).select("query_id", "page_id", "pos")
        got = routed.results.select("query_id", "page_id", F.col("pos").alias("p"))
        same = full.join(got, ["query_id", "page_id"], "left").groupBy("query_id").agg(F.min(F.coalesce(F.col("pos") == F.col("p"), F.lit(False))).alias("same"))
        cost = S.routing_cost(routed, self.queries, self.terms).join(same, "query_id")
        return cost.agg(F.count("*").alias("queries"), *(F.avg(c).alias(c) for c in ("hosts_possible", "contacted", "rounds", "rows_possible", "received")), F.avg(F.col("same").cast("double")).alias("same_topk"))

    def routed(self, k: int = 10, s: int = 3, **more) -> S.Routed:  # noqa: ANN003
        return S.route_progressive(self.queries, S.build_index(self.terms), self.terms, self.refined(), self.host("local", "vertex"), k, s, **more)

    def messages(self, detail: str) -> DataFrame:
        return R.refine_messages(self.vertices, self.links, None if detail == "counts" else self.local("vertex"))
