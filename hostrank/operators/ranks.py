"""Host-local ranks, host ranks, their refinement, and what hosts tell each other for them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hostrank.options import RankOptions
from hostrank.operators.power import rank_one_step, stationary
from hostrank.sources.shared import cut

#: id of the vertex that stands for all other hosts
OUTSIDE = -1


def intra(links: DataFrame) -> DataFrame:
    return links.filter(F.col("src_host") == F.col("dst_host")).select(F.col("src_host").alias("scope"), "src", "dst")


def inter(links: DataFrame) -> DataFrame:
    return links.filter(F.col("src_host") != F.col("dst_host"))


def scoped(vertices: DataFrame) -> DataFrame:
    return vertices.select(F.col("host").alias("scope"), F.col("page_id").alias("id"))


def unscoped(scores: DataFrame) -> DataFrame:
    return scores.select(F.col("scope").alias("host"), F.col("id").alias("page_id"), "score")


def outside_edges(links: DataFrame, parallel: str = "count") -> DataFrame:
    """scope, src, dst, w of each host's graph with one outside vertex: links leaving go to it, links coming in come from it.

    ``count`` keeps parallel links as weights, ``collapse`` makes them one.
    """
    out = inter(links)
    both = out.select(F.col("src_host").alias("scope"), "src", F.lit(OUTSIDE).cast("bigint").alias("dst")).union(out.select(F.col("dst_host"), F.lit(OUTSIDE).cast("bigint"), "dst"))
    w = F.count("*").cast("double") if parallel == "count" else F.lit(1.0)
    return intra(links).withColumn("w", F.lit(1.0)).union(both.groupBy("scope", "src", "dst").agg(w.alias("w")))


def normalised(scores: DataFrame, by: str = "host") -> DataFrame:
    """Scores that sum to 1 by host; by aggregate and join, so that a giant host isn't in one task. Both read the scores, which are made once."""
    scores = cut(scores)
    total = scores.groupBy(by).agg(F.sum("score").alias("_all"))
    return scores.join(total, by).withColumn("score", F.col("score") / F.col("_all")).drop("_all")


def local_rank(vertices: DataFrame, links: DataFrame, outside: str = "drop", parallel: str = "count", opts: RankOptions = RankOptions(), only: DataFrame | None = None) -> DataFrame:
    """host, page_id, score (1 in all on each host) from a host's own links: ``drop`` the others, or put a ``vertex`` for all other hosts.

    ``only``: hosts (host) to compute; others are left out.
    """
    v = scoped(vertices)
    if only is not None:
        hosts = only.select(F.col("host").alias("scope"))
        v = v.join(hosts, "scope", "left_semi")
    if outside == "drop":
        e = intra(links)
        e = e if only is None else e.join(hosts, "scope", "left_semi")
        return unscoped(stationary(v, e, opts))
    e = outside_edges(links, parallel)
    e = e if only is None else e.join(hosts, "scope", "left_semi")
    zeta = v.select("scope").distinct().withColumn("id", F.lit(OUTSIDE).cast("bigint"))
    scores = stationary(v.union(zeta), e, opts, weight="w").filter(F.col("id") != OUTSIDE)
    return normalised(unscoped(scores))


def uniform_scores(vertices: DataFrame) -> DataFrame:
    n = vertices.groupBy("host").agg(F.count("*").alias("n"))
    return vertices.select("host", "page_id").join(n, "host").select("host", "page_id", (1.0 / F.col("n")).alias("score"))


def restrict_to_host(vertices: DataFrame, global_scores: DataFrame) -> DataFrame:
    """The complete graph's scores by host, 1 in all on each."""
    return normalised(vertices.select("page_id", "host").join(global_scores, "page_id").select("host", "page_id", "score"))


def host_links(links: DataFrame, weighting: str = "none", local: DataFrame | None = None, weight_unit: str = "link") -> DataFrame:
    """src_host, dst_host, w for linked pairs of hosts: 1, or the local scores of the linking pages, once a link or once a ``source_page``."""
    out = inter(links)
    if weighting == "none":
        return out.groupBy("src_host", "dst_host").agg(F.lit(1.0).alias("w"))
    if weight_unit == "source_page":
        out = out.select("src", "src_host", "dst_host").distinct()
    score = local.select(F.col("page_id").alias("src"), F.col("host").alias("src_host"), "score")
    return out.join(score, ["src", "src_host"]).groupBy("src_host", "dst_host").agg(F.sum("score").alias("w"))


def host_rank(links: DataFrame, hosts: DataFrame, weighting: str = "none", local: DataFrame | None = None, weight_unit: str = "link", opts: RankOptions = RankOptions()) -> DataFrame:
    """host, score of the graph of hosts. Hosts get numbers by a hash of their names, which must not collide."""
    number = lambda c: F.xxhash64(c)
    w = cut(host_links(links, weighting, local, weight_unit))
    v = hosts.select(F.lit("").alias("scope"), number(F.col("host")).alias("id"), "host")
    e = w.select(F.lit("").alias("scope"), number(F.col("src_host")).alias("src"), number(F.col("dst_host")).alias("dst"), "w")
    scores = stationary(v.select("scope", "id"), e, opts, weight="w")
    return v.join(scores, ["scope", "id"]).select("host", "score")


def host_rows(links: DataFrame, local: DataFrame | None = None, exchange: str = "all", n_coord: int = 3) -> DataFrame:
    """from_host, row (dst_host, prob), receivers: what each host sends so that host scores can be computed anywhere, or by coordinators."""
    w = host_links(links, "none" if local is None else "local", local)
    out = w.groupBy("src_host").agg(F.sum("w").alias("all"))
    row = w.join(out, "src_host").groupBy(F.col("src_host").alias("from_host")).agg(F.array_sort(F.collect_list(F.struct("dst_host", (F.col("w") / F.col("all")).alias("prob")))).alias("row"))
    ends = links.select(F.col("src_host").alias("h")).union(links.select("dst_host")).distinct().agg(F.count("*").alias("hosts"))
    receivers = F.col("hosts") - 1 if exchange == "all" else F.lit(n_coord).cast("bigint")
    return row.crossJoin(F.broadcast(ends)).select("from_host", "row", receivers.alias("receivers"))


def host_rank_from_rows(rows: DataFrame, hosts: DataFrame, opts: RankOptions = RankOptions()) -> DataFrame:
    """host, score as a coordinator finds it: from the rows that hosts have sent (``host_rows``) and nothing else."""
    number = lambda c: F.xxhash64(c)
    e = rows.select("from_host", F.explode("row").alias("x"))
    e = e.select(F.lit("").alias("scope"), number(F.col("from_host")).alias("src"), number(F.col("x.dst_host")).alias("dst"), F.col("x.prob").alias("w"))
    v = hosts.select(F.lit("").alias("scope"), number(F.col("host")).alias("id"), "host")
    return v.join(stationary(v.select("scope", "id"), e, opts, weight="w"), ["scope", "id"]).select("host", "score")


def elected(vertices: DataFrame, n_coord: int = 3) -> DataFrame:
    """host: the hosts with the most pages, ties by name, which compute for all."""
    return vertices.groupBy("host").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "host").limit(n_coord).select("host")


def coordinator_messages(rows: DataFrame, hosts: DataFrame, coordinators: DataFrame) -> DataFrame:
    """kind, messages, bytes: each row goes to every coordinator but its own host; the first of them sends the vector to all others.

    ``coordinators`` are few (``elected``). A host and its number take its name, one byte and eight.
    """
    size = F.aggregate("row", F.lit(0).cast("bigint"), lambda a, x: a + F.octet_length(x["dst_host"]) + 9)
    sent = rows.select("from_host", size.alias("bytes")).join(F.broadcast(coordinators.select(F.col("host").alias("to"))), F.col("from_host") != F.col("to"))
    up = sent.agg(F.lit("row").alias("kind"), F.count("*").alias("messages"), F.coalesce(F.sum("bytes"), F.lit(0)).alias("bytes"))
    n = hosts.agg(F.count("*").alias("n"), F.sum(F.octet_length("host") + 9).alias("vector"))
    return up.union(n.select(F.lit("vector"), (F.col("n") - 1).alias("messages"), ((F.col("n") - 1) * F.col("vector")).alias("bytes")))


def host_list_top_page(vertices: DataFrame, global_scores: DataFrame) -> DataFrame:
    return vertices.select("page_id", "host").join(global_scores, "page_id").groupBy("host").agg(F.max("score").alias("score"))


def host_list_score_sum(vertices: DataFrame, global_scores: DataFrame) -> DataFrame:
    return vertices.select("page_id", "host").join(global_scores, "page_id").groupBy("host").agg(F.sum("score").alias("score"))


def count_shares(links: DataFrame) -> DataFrame:
    """src_host, dst_host, dst, n, all, share: a target's links from a host, and their share of those leaving it."""
    n = inter(links).groupBy("src_host", "dst_host", "dst").agg(F.count("*").alias("n"))
    total = n.groupBy("src_host").agg(F.sum("n").alias("all"))
    return n.join(total, "src_host").withColumn("share", F.col("n") / F.col("all"))


def gains(local: DataFrame, host_scores: DataFrame, links: DataFrame, detail: str = "counts", told: DataFrame | None = None) -> DataFrame:
    """host, page_id, gain that other hosts' links bring: by their share of the host's leaving links, or by the linking pages' own scores.

    ``told``: the links' ``count_shares``, if they have been made.
    """
    out = inter(links)
    if detail == "counts":
        told = count_shares(links) if told is None else told
    else:
        degree = links.groupBy("src").agg(F.count("*").alias("degree"))
        page = local.select(F.col("page_id").alias("src"), F.col("host").alias("src_host"), "score")
        told = out.join(page, ["src", "src_host"]).join(degree, "src").groupBy("src_host", "dst_host", "dst").agg(F.sum(F.col("score") / F.col("degree")).alias("share"))
    own = lambda c, name: host_scores.select(F.col("host").alias(c), F.col("score").alias(name))
    told = told.join(own("src_host", "sf"), "src_host").join(own("dst_host", "sh"), "dst_host")
    return told.groupBy(F.col("dst_host").alias("host"), F.col("dst").alias("page_id")).agg(F.sum(F.col("sf") / F.col("sh") * F.col("share")).alias("gain"))


def raised(local: DataFrame, host_scores: DataFrame, links: DataFrame, detail: str = "counts", told: DataFrame | None = None) -> DataFrame:
    """Local scores plus gains."""
    g = gains(local, host_scores, links, detail, told)
    return local.join(g, ["host", "page_id"], "left").select("host", "page_id", (F.col("score") + F.coalesce("gain", F.lit(0.0))).alias("score"))


def adjusted(local: DataFrame, host_scores: DataFrame, links: DataFrame, detail: str = "counts") -> DataFrame:
    """Local scores plus gains, 1 in all on each host."""
    return normalised(raised(local, host_scores, links, detail))


def refine(vertices: DataFrame, local: DataFrame, host_scores: DataFrame, links: DataFrame, detail: str = "counts", opts: RankOptions = RankOptions(), told: DataFrame | None = None) -> DataFrame:
    """host, page_id, score: adjusted by what other hosts tell (all from the scores before), then one step on the host's own links.

    The step takes the raised scores as shares of their host, which makes them the adjusted ones.
    """
    start = raised(local, host_scores, links, detail, told)
    return unscoped(rank_one_step(scoped(vertices), intra(links), start.select(F.col("host").alias("scope"), F.col("page_id").alias("id"), F.col("score").alias("value")), opts))


def refine_rounds(vertices: DataFrame, links: DataFrame, local: DataFrame, rounds: int, detail: str = "scores", tol: float | None = None, opts: RankOptions = RankOptions()) -> DataFrame:
    """round, host, page_id, score: host scores from the last local ones, refined again; round 0 is the start. Ends early under ``tol``."""
    hosts = vertices.select("host").distinct()
    now = cut(local)
    out = now.select(F.lit(0).alias("round"), "host", "page_id", "score")
    for k in range(1, rounds + 1):
        h = cut(host_rank(links, hosts, "local", now, opts=opts))
        new = cut(refine(vertices, now, h, links, detail, opts))
        out = out.union(new.select(F.lit(k).alias("round"), "host", "page_id", "score"))
        if tol is not None:
            change = now.join(new.withColumnRenamed("score", "s"), ["host", "page_id"]).agg(F.sum(F.abs(F.col("s") - F.col("score")))).first()[0] or 0.0
            if change < tol:
                break
        now = new
    return out


def outside_messages(links: DataFrame) -> DataFrame:
    """from_host, to_host, n_links: the counts that the graph with an outside vertex needs."""
    return inter(links).groupBy(F.col("src_host").alias("from_host"), F.col("dst_host").alias("to_host")).agg(F.count("*").alias("n_links"))


def refine_messages(vertices: DataFrame, links: DataFrame, local: DataFrame | None = None) -> DataFrame:
    """from_host, to_host, total_inter, items (url, n_links, src_score, src_deg): what a host tells another for refinement.

    Without ``local`` an item is a target with its number of links; with it, a link with its source's score and degree.
    """
    out = inter(links)
    url = vertices.select(F.col("page_id").alias("dst"), "url")
    total = out.groupBy("src_host").agg(F.count("*").alias("total_inter"))
    if local is None:
        item = out.groupBy("src_host", "dst_host", "dst").agg(F.count("*").alias("n_links")).withColumn("src_score", F.lit(None).cast("double")).withColumn("src_deg", F.lit(None).cast("bigint"))
    else:
        degree = links.groupBy("src").agg(F.count("*").alias("src_deg"))
        item = out.join(local.select(F.col("page_id").alias("src"), F.col("score").alias("src_score")), "src").join(degree, "src").withColumn("n_links", F.lit(1).cast("bigint"))
    item = item.join(url, "dst")
    told = item.groupBy("src_host", "dst_host").agg(F.array_sort(F.collect_list(F.struct("url", "n_links", "src_score", "src_deg"))).alias("items"))
    return told.join(total, "src_host").select(F.col("src_host").alias("from_host"), F.col("dst_host").alias("to_host"), "total_inter", "items")
