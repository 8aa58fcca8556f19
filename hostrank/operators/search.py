"""Title search over many hosts: routing by words, execution on each host, fusion by host score times local score.

terms: term, page_id, host (distinct). queries: query_id, terms (array). local: host, page_id, score. host_scores: host, score.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.functions.url import tokens
from hostrank.operators.measures import ranked
from hostrank.sources.shared import cut


def title_terms(vertices: DataFrame) -> DataFrame:
    """term, page_id, host: the distinct words of each title."""
    return vertices.select(F.explode(F.array_distinct(tokens(F.coalesce("title", F.lit("")))).alias("term")).alias("term"), "page_id", "host")


def build_index(terms: DataFrame) -> DataFrame:
    """term, hosts (sorted), df (pages). Hosts are made distinct first, so a frequent word costs its hosts, not its pages."""
    per_host = terms.groupBy("term", "host").agg(F.count("*").alias("n"))
    return per_host.groupBy("term").agg(F.array_sort(F.collect_list("host")).alias("hosts"), F.sum("n").alias("df"))


def ring_owner(term: Column, n_peers: int) -> Column:
    """The peer that keeps a word's host list: the word's place on a ring of equal arcs."""
    return F.floor(F.conv(F.substring(F.md5(term.cast("binary")), 1, 8), 16, 10).cast("bigint") * n_peers / F.lit(float(1 << 32))).cast("int")


def ring_cost(queries: DataFrame, n_peers: int) -> DataFrame:
    """query_id, lookups (distinct owners), hops (lookups times log2 of the peers)."""
    each = queries.select("query_id", F.explode("terms").alias("term")).select("query_id", ring_owner(F.col("term"), n_peers).alias("owner"))
    return each.groupBy("query_id").agg(F.countDistinct("owner").alias("lookups")).withColumn("hops", F.col("lookups") * F.log2(F.lit(float(n_peers))))


def together(words: DataFrame) -> DataFrame:
    """term_a, term_b, host, page_id: the pairs of words in each title, made from one row a title."""
    title = words.groupBy("page_id", "host").agg(F.sort_array(F.collect_list("term")).alias("w"))
    first = title.select("page_id", "host", "w", F.posexplode("w").alias("at", "term_a"))
    return first.select("term_a", F.explode(F.slice("w", F.col("at") + 2, F.size("w"))).alias("term_b"), "host", "page_id")


def two_words(queries: DataFrame) -> DataFrame:
    """query_id, term_a, term_b of the queries of two words."""
    w = queries.select("query_id", F.array_sort(F.array_distinct("terms")).alias("w"))
    return w.filter(F.size("w") == 2).select("query_id", F.col("w")[0].alias("term_a"), F.col("w")[1].alias("term_b"))


def pair_index(terms: DataFrame, min_support: int = 3, asked: DataFrame | None = None) -> DataFrame:
    """term_a, term_b, df, hosts of words that stand together in at least so many titles: one lookup for two words.

    ``asked``: queries (query_id, terms) that it is made for; pairs that none of them asks for are never made.
    """
    if asked is not None:
        pair = two_words(asked).select("term_a", "term_b").distinct()
        word = terms.join(F.broadcast(pair.select(F.explode(F.array("term_a", "term_b")).alias("term")).distinct()), "term", "left_semi")
        found = together(word).join(F.broadcast(pair), ["term_a", "term_b"], "left_semi")
    else:
        # a word of fewer titles is in no pair that is kept
        often = terms.groupBy("term").agg(F.count("*").alias("n")).filter(F.col("n") >= min_support).select("term")
        found = together(terms.join(often, "term") if min_support > 1 else terms)
    per_host = found.groupBy("term_a", "term_b", "host").agg(F.count("*").alias("n"))
    return per_host.groupBy("term_a", "term_b").agg(F.sum("n").alias("df"), F.array_sort(F.collect_list("host")).alias("hosts")).filter(F.col("df") >= min_support)


def best_pairs(terms: DataFrame, k: int, seed: int = 64) -> DataFrame:
    """term_a, term_b, df of the k pairs that most often stand together, ties by their words.

    A pair is in no more titles than its rarer word. So the k-th of the pairs among the ``seed`` most frequent words is a bound that
    both words of each of the k best must reach: only such words are paired. Where there are fewer than k pairs, all words are.
    """
    counted = cut(terms.groupBy("term").agg(F.count("*").alias("n")))
    best = lambda words: together(terms.join(F.broadcast(words.select("term")), "term", "left_semi") if words is not None else terms).groupBy("term_a", "term_b").agg(F.count("*").alias("df")).orderBy(F.desc("df"), "term_a", "term_b").limit(k)
    known = best(counted.orderBy(F.desc("n"), "term").limit(seed)).select("df").collect()
    return best(counted.filter(F.col("n") >= known[-1].df) if len(known) == k else None)


def route_by_pairs(queries: DataFrame, index: DataFrame, pairs: DataFrame) -> DataFrame:
    """query_id, host: as ``route_all``, but two words that the pair index (``pair_index``) has together are one look-up.

    The pair's list holds only hosts with a page of both words, where ``route_all`` also asks those that have the words on different
    pages: no answer is lost and fewer hosts are asked. All other queries go by single words.
    """
    known = two_words(queries).join(pairs.select("term_a", "term_b", "hosts"), ["term_a", "term_b"])
    rest = queries.join(known.select("query_id"), "query_id", "left_anti")
    return known.select("query_id", F.explode("hosts").alias("host")).union(route_all(rest, index))


def pair_lookups(queries: DataFrame, pairs: DataFrame) -> DataFrame:
    """query_id, single, paired: lists that are looked up without the pair index and with it."""
    w = queries.select("query_id", F.array_sort(F.array_distinct("terms")).alias("w"))
    known = two_words(queries).join(pairs.select("term_a", "term_b"), ["term_a", "term_b"]).select("query_id", F.lit(1).alias("one"))
    return w.join(known, "query_id", "left").select("query_id", F.size("w").alias("single"), F.coalesce("one", F.size("w")).alias("paired"))


def title_queries(terms: DataFrame, single: int = 75, double: int = 25) -> DataFrame:
    """query_id, terms: words of two or more titles, evenly taken by frequency, then the pairs that most often stand together."""
    df = terms.groupBy("term").agg(F.count("*").alias("df")).filter("df >= 2")
    n = df.agg(F.greatest(F.lit(1).cast("bigint"), F.expr(f"count(*) div {single}")).alias("g"))
    line = df.crossJoin(F.broadcast(n)).withColumn("i", F.row_number().over(W.orderBy(F.desc("df"), "term")) - 1)
    one = line.filter(F.expr(f"i % g = 0 and i div g < {single}")).select(F.expr("i div g").alias("query_id"), F.array("term").alias("terms"))
    best = best_pairs(terms, double)
    two = best.select((single - 1 + F.row_number().over(W.orderBy(F.desc("df"), "term_a", "term_b"))).cast("bigint").alias("query_id"), F.array("term_a", "term_b").alias("terms"))
    return one.union(two)


def route_all(queries: DataFrame, index: DataFrame) -> DataFrame:
    """query_id, host for every host that has pages with each of the query's words."""
    asked = queries.select("query_id", F.explode(F.array_distinct("terms")).alias("term"), F.size(F.array_distinct("terms")).alias("n"))
    hit = asked.join(index.select("term", F.explode("hosts").alias("host")), "term")
    return hit.groupBy("query_id", "n", "host").agg(F.count("*").alias("m")).filter("m = n").select("query_id", "host")


def matching(queries: DataFrame, terms: DataFrame) -> DataFrame:
    """query_id, page_id, host of the pages whose title has all words."""
    asked = queries.select("query_id", F.explode(F.array_distinct("terms")).alias("term"), F.size(F.array_distinct("terms")).alias("n"))
    return asked.join(terms, "term").groupBy("query_id", "n", "host", "page_id").agg(F.count("*").alias("m")).filter("m = n").select("query_id", "host", "page_id")


def execute_local(queries: DataFrame, terms: DataFrame, local: DataFrame) -> DataFrame:
    """query_id, host, page_id, local_score: what each host answers."""
    return matching(queries, terms).join(local, ["host", "page_id"]).select("query_id", "host", "page_id", F.col("score").alias("local_score"))


def title_search(queries: DataFrame, terms: DataFrame, scores: DataFrame) -> DataFrame:
    """query_id, page_id, score, pos: pages with all words by one score (page_id, score)."""
    return ranked(matching(queries, terms).select("query_id", "page_id").join(scores, "page_id").select("query_id", "page_id", "score"), "page_id", ["query_id"])


def fuse(results: DataFrame, host_scores: DataFrame, normalise: bool = False, score: str = "local_score", combine: Callable[[Column], Column] | None = None) -> DataFrame:
    """results with fused_score; ``normalise`` makes all of them sum to 1 (complete vectors).

    ``combine``: what becomes of the fused score together with other columns of results, such as a text score.
    """
    h = host_scores.select("host", F.col("score").alias("_h"))
    fused = F.col("_h") * F.col(score)
    out = results.join(h, "host").withColumn("fused_score", fused if combine is None else combine(fused)).drop("_h")
    if normalise:
        total = out.agg(F.sum("fused_score").alias("_all"))
        out = out.crossJoin(F.broadcast(total)).withColumn("fused_score", F.col("fused_score") / F.col("_all")).drop("_all")
    return out


def fused_list(local: DataFrame, host_scores: DataFrame) -> DataFrame:
    """page_id, score: the complete fused vector."""
    return fuse(local.withColumnRenamed("score", "local_score"), host_scores, normalise=True).select("page_id", F.col("fused_score").alias("score"))


def top(results: DataFrame, k: int, by: str = "query_id") -> DataFrame:
    """The first k of each query by fused score, ties by page_id, with pos."""
    order = W.partitionBy(by).orderBy(F.desc(F.round("fused_score", 12)), "page_id")
    return results.withColumn("pos", F.row_number().over(order)).filter(F.col("pos") <= k)


def candidates(routes: DataFrame, host_scores: DataFrame, s: int) -> DataFrame:
    """query_id, host, host_score, round: hosts of a query by descending score, s a round."""
    c = routes.join(host_scores.select("host", F.col("score").alias("host_score")), "host")
    place = F.row_number().over(W.partitionBy("query_id").orderBy(F.desc(F.round("host_score", 12)), "host"))
    return c.withColumn("round", F.ceil(place / s).cast("int"))


@dataclass
class Routed:
    results: DataFrame
    trace: DataFrame


def route_progressive(queries: DataFrame, index: DataFrame, terms: DataFrame, local: DataFrame, host_scores: DataFrame, k: int = 100, s: int = 3, form: str = "closed", push_threshold: bool = False, max_rounds: int | None = None, bound: str = "host") -> Routed:
    """The first k answers while asking as few hosts as are needed.

    Hosts are asked s at a time by descending score; a host whose score (its best answer can't exceed it) is under the k-th
    fused value so far is not asked. ``closed`` finds the same hosts by one plan: since hosts are sorted, those left out are a
    suffix, so a host is asked if its bound reaches the k-th value of all earlier rounds. ``loop`` asks round by round.
    ``push_threshold`` sends the value along, so that hopeless rows aren't returned. ``bound='host_max'`` uses host score times
    the host's best local score, which is tighter (it needs that number of each host).
    trace: query_id, round, host, host_score, contacted, received, threshold.
    """
    c = candidates(route_all(queries, index), host_scores, s)
    if bound == "host_max":
        best = local.groupBy("host").agg(F.max("score").alias("best"))
        c = c.join(best, "host").withColumn("bound", F.col("host_score") * F.col("best")).drop("best")
    else:
        c = c.withColumn("bound", F.col("host_score"))
    if max_rounds is not None:
        c = c.filter(F.col("round") <= max_rounds)
    c = cut(c)
    answers = cut(fuse(execute_local(queries, terms, local), host_scores).select("query_id", "host", "page_id", "local_score", "fused_score"))
    return _loop(c, answers, k, push_threshold) if form == "loop" else _closed(c, answers, k, push_threshold)


def _reaches(value: str = "bound") -> Column:
    return F.col("threshold").isNull() | (F.round(F.col(value), 12) >= F.round(F.col("threshold"), 12))


def _closed(c: DataFrame, answers: DataFrame, k: int, push: bool) -> Routed:
    got = answers.join(c.select("query_id", "host", "round"), ["query_id", "host"])
    # only the k best of a round can be among the k best of it and those before: k values a round are kept, and merged round after round
    place = F.row_number().over(W.partitionBy("query_id", "round").orderBy(F.desc("fused_score")))
    best = got.withColumn("place", place).filter(F.col("place") <= k).groupBy("query_id", "round").agg(F.collect_list("fused_score").alias("best"))
    rounds = c.select("query_id", "round").distinct().join(best, ["query_id", "round"], "left")
    line = rounds.groupBy("query_id").agg(F.array_sort(F.collect_list(F.struct("round", F.coalesce("best", F.array().cast("array<double>")).alias("best")))).alias("r"))
    merged = F.aggregate(
        "r", F.struct(F.array().cast("array<double>").alias("held"), F.array().cast("array<struct<round:int,threshold:double>>").alias("out")),
        lambda acc, x: F.struct(
            F.slice(F.sort_array(F.concat(acc["held"], x["best"]), asc=False), 1, k).alias("held"),
            F.concat(acc["out"], F.array(F.struct(x["round"].alias("round"), F.get(acc["held"], F.lit(k - 1)).alias("threshold")))).alias("out"),
        ),
    )
    tau = line.select("query_id", F.explode(merged["out"]).alias("t")).select("query_id", "t.*")
    t = c.join(tau, ["query_id", "round"], "left").withColumn("contacted", _reaches())
    rows = got.join(t.filter("contacted").select("query_id", "host", "threshold"), ["query_id", "host"])
    if push:
        rows = rows.filter(_reaches("fused_score"))
    n = rows.groupBy("query_id", "host").agg(F.count("*").alias("received"))
    trace = t.join(n, ["query_id", "host"], "left").select("query_id", "round", "host", "host_score", "contacted", F.coalesce("received", F.lit(0)).alias("received"), "threshold")
    return Routed(top(rows.select("query_id", "host", "page_id", "local_score", "fused_score"), k), trace)


def _loop(c: DataFrame, answers: DataFrame, k: int, push: bool) -> Routed:
    last = c.agg(F.max("round")).first()[0] or 0
    held: DataFrame | None = None
    trace: DataFrame | None = None
    for r in range(1, last + 1):
        now = c.filter(F.col("round") == r)
        if held is None:
            now = now.withColumn("threshold", F.lit(None).cast("double"))
        else:
            now = now.join(top(held, k).filter(F.col("pos") == k).select("query_id", F.col("fused_score").alias("threshold")), "query_id", "left")
        now = now.withColumn("contacted", _reaches())
        rows = answers.join(now.filter("contacted").select("query_id", "host", "threshold"), ["query_id", "host"])
        if push:
            rows = rows.filter(_reaches("fused_score"))
        rows = rows.drop("threshold")
        n = rows.groupBy("query_id", "host").agg(F.count("*").alias("received"))
        told = now.join(n, ["query_id", "host"], "left").select("query_id", "round", "host", "host_score", "contacted", F.coalesce("received", F.lit(0)).alias("received"), "threshold")
        trace = cut(told if trace is None else trace.union(told))
        held = cut(top(rows if held is None else held.drop("pos").unionByName(rows), k))
    if held is None:
        held = answers.limit(0).withColumn("pos", F.lit(0))
        trace = c.select("query_id", "round", "host", "host_score", F.lit(False).alias("contacted"), F.lit(0).cast("bigint").alias("received"), F.lit(None).cast("double").alias("threshold"))
    return Routed(held, trace)


def routing_cost(routed: Routed, queries: DataFrame, terms: DataFrame) -> DataFrame:
    """query_id, hosts_possible, contacted, rounds, rows_possible, received."""
    per = routed.trace.groupBy("query_id").agg(F.count("*").alias("hosts_possible"), F.count_if("contacted").alias("contacted"), F.max(F.when(F.col("contacted"), F.col("round"))).alias("rounds"), F.sum("received").alias("received"))
    possible = matching(queries, terms).groupBy("query_id").agg(F.count("*").alias("rows_possible"))
    return per.join(possible, "query_id").select("query_id", "hosts_possible", "contacted", "rounds", "rows_possible", "received")
