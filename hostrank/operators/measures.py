"""How far two rankings are apart, and what exchanging them costs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.sources.shared import cut


def ranked(scores: DataFrame, key: str = "page_id", by: list[str] | None = None) -> DataFrame:
    """scores with pos (from 1): by score to twelve places, ties by key, so that every engine orders alike.

    A complete list (no ``by``) is dealt by ranges of its order; only the ranges' counts are summed in one place.
    """
    by = by or []
    order = [F.desc(F.round("score", 12)), key]
    if by:
        return scores.withColumn("pos", F.row_number().over(W.partitionBy(*by).orderBy(*order)))
    dealt = cut(scores.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()))
    counts = dealt.groupBy("_part").agg(F.count("*").alias("_n"))
    ahead = counts.select("_part", F.coalesce(F.sum("_n").over(W.orderBy("_part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("_ahead"))
    placed = dealt.withColumn("_place", F.row_number().over(W.partitionBy("_part").orderBy(*order))).join(F.broadcast(ahead), "_part")
    return placed.withColumn("pos", F.col("_ahead") + F.col("_place")).drop("_part", "_place", "_ahead")


def first(scores: DataFrame, k: int, key: str = "page_id", by: list[str] | None = None) -> DataFrame:
    """The first k rows of each list with pos; of a complete list only k rows of a partition are gathered."""
    if by:
        return ranked(scores, key, by).filter(F.col("pos") <= k)
    order = [F.desc(F.round("score", 12)), key]
    return scores.orderBy(*order).limit(k).withColumn("pos", F.row_number().over(W.orderBy(*order)))


def l1_distance(a: DataFrame, b: DataFrame, by: list[str] | None = None, key: str = "page_id") -> DataFrame:
    """by, l1. A key that one side lacks counts as 0 there."""
    by = by or []
    both = a.select(*by, key, F.col("score").alias("sa")).join(b.select(*by, key, F.col("score").alias("sb")), [*by, key], "full")
    return both.groupBy(*by).agg(F.sum(F.abs(F.coalesce("sa", F.lit(0.0)) - F.coalesce("sb", F.lit(0.0)))).alias("l1"))


def both_positions(a: DataFrame, b: DataFrame, by: list[str], key: str) -> DataFrame:
    pa, pb = ranked(a.select(*by, key, "score"), key, by), ranked(b.select(*by, key, "score"), key, by)
    return pa.select(*by, key, F.col("pos").alias("p")).join(pb.select(*by, key, F.col("pos").alias("q")), [*by, key])


def inversions(pos: DataFrame, by: list[str], method: str = "kernel") -> DataFrame:
    """by, n, k: pairs with p and q in strictly different orders. pos: by, key, p, q.

    ``kernel``: a list is in one task, n log n, and many short ones in one call. ``bits``: no list is ever in one task (positions up to 2^40). ``join``: all
    pairs, the definition itself, for tests.
    """
    if method == "join":
        a, b = pos.select(*by, "p", "q"), pos.select(*by, F.col("p").alias("p2"), F.col("q").alias("q2"))
        on = (F.col("p") < F.col("p2")) & (F.col("q") > F.col("q2"))
        pairs = a.join(b, by, "inner").filter(on) if by else a.join(b, on)
        k = pairs.groupBy(*by).agg(F.count("*").alias("k"))
        n = pos.groupBy(*by).agg(F.count("*").alias("n"))
        return (n.join(k, by, "left") if by else n.crossJoin(k)).select(*by, "n", F.coalesce("k", F.lit(0)).cast("decimal(38,0)").alias("k"))
    if method == "bits":
        return bit_inversions(pos, by)

    def count(t):  # noqa: ANN001, ANN202
        import numpy as np
        import pyarrow as pa
        import pyarrow.compute as pc

        code = np.zeros(t.num_rows, "i8")
        for c in by:
            d = pc.dictionary_encode(t.column(c).combine_chunks(), null_encoding="encode")
            code = np.unique(code * max(1, len(d.dictionary)) + d.indices.to_numpy(), return_inverse=True)[1].astype("i8")
        _, at, n = np.unique(code, return_index=True, return_counts=True)
        k = crossings(code, t.column("p").to_numpy(), t.column("q").to_numpy())
        first = t.select(by).take(pa.array(at)) if by else pa.table({})
        return pa.table({**{c: first.column(c) for c in by}, "n": pa.array(n, pa.int64()), "k": pa.array(k, pa.int64())})

    # short lists share a call
    group = F.pmod(F.xxhash64(*by), F.lit(LIST_GROUPS)) if by else F.lit(0)
    names = ", ".join(f"{c} {t}" for c, t in pos.dtypes if c in by)
    out = pos.withColumn("_group", group).groupBy("_group").applyInArrow(count, f"{names}{', ' if names else ''}n bigint, k bigint")
    return out.select(*by, "n", F.col("k").cast("decimal(38,0)").alias("k"))


#: groups that lists are dealt to
LIST_GROUPS = 4096


def crossed(p, q) -> int:  # noqa: ANN001
    """Pairs that p and q order oppositely, ties in either not counted."""
    import numpy as np

    return int(crossings(np.zeros(len(p), "i8"), p, q).sum())


def crossings(code, p, q):  # noqa: ANN001, ANN201
    """The same for each of many lists, numbered from 0 without gaps: a bottom-up merge by whole arrays, in which lists keep their order."""
    import numpy as np

    order = np.lexsort((q, p, code))
    of = code[order]
    values = np.unique(q)
    r = np.unique(of * max(1, len(values)) + np.searchsorted(values, q[order]), return_inverse=True)[1].astype("i8") if len(q) else np.zeros(0, "i8")
    m, bits = int(of[-1]) + 1 if len(of) else 0, int(len(r)).bit_length()
    total = np.zeros(m, "i8")
    for b in range(bits):
        # stable order by higher bits; inside a group, each 0 bit is crossed by the 1 bits before it
        at = np.argsort(r >> (b + 1), kind="stable")
        high, bit = (r >> (b + 1))[at], (r >> b & 1)[at]
        ones = np.cumsum(bit)
        first = np.searchsorted(high, high, "left")
        before = (ones - np.where(first > 0, ones[first - 1], 0)) * (bit == 0)
        total += np.bincount(of[at], before, m).astype("i8")
    return total


BLOCK_BITS = 12


def bit_inversions(pos: DataFrame, by: list[str], bits: int | None = None) -> DataFrame:
    """The same without a list in one task: for each bit of q, rows that share the bits above it are met in the order of p.

    A group's rows are cut into blocks of p; a block adds its own crossings and, for each 0 bit, the 1 bits of the blocks
    before, which come from the blocks' counts. Where rows tie in p they are met in the order of q, so ties don't count.
    """
    top = bits or int((pos.agg(F.max("q")).first()[0] or 1)).bit_length()
    rows = pos.select(*by, F.col("p").cast("bigint").alias("p"), F.col("q").cast("bigint").alias("q"))
    each = rows.withColumn("b", F.explode(F.sequence(F.lit(0), F.lit(top - 1))))
    each = each.withColumn("high", F.expr("shiftright(q, b + 1)")).withColumn("bit", F.expr("shiftright(q, b) & 1")).withColumn("block", F.shiftright("p", BLOCK_BITS))
    key = [*by, "b", "high"]
    sums = each.groupBy(*key, "block").agg(F.sum("bit").alias("ones"), F.sum(1 - F.col("bit")).alias("zeros"))
    before = F.coalesce(F.sum("ones").over(W.partitionBy(*key).orderBy("block").rowsBetween(W.unboundedPreceding, -1)), F.lit(0))
    across = sums.withColumn("before", before).groupBy(*by).agg(F.sum((F.col("before") * F.col("zeros")).cast("decimal(38,0)")).alias("k"))
    near = F.sum("bit").over(W.partitionBy(*key, "block").orderBy("p", "q").rowsBetween(W.unboundedPreceding, W.currentRow))
    inside = each.withColumn("near", near).groupBy(*by).agg(F.sum(F.when(F.col("bit") == 0, F.col("near")).otherwise(0).cast("decimal(38,0)")).alias("k"))
    n = rows.groupBy(*by).agg(F.count("*").alias("n"))
    k = across.union(inside).groupBy(*by).agg(F.sum("k").alias("k"))
    return (n.join(k, by, "left") if by else n.crossJoin(k)).select(*by, "n", F.coalesce("k", F.lit(0).cast("decimal(38,0)")).cast("decimal(38,0)").alias("k"))


def pair_disorder(a: DataFrame, b: DataFrame, by: list[str] | None = None, key: str = "page_id", method: str = "kernel") -> DataFrame:
    """by, n, k: unordered pairs that the two lists order differently."""
    by = by or []
    return inversions(both_positions(a, b, by, key), by, method)


def distance(n: Column, k: Column) -> Column:
    """k of the pairs of n; 0 where there are none."""
    pairs = n.cast("double") * (n.cast("double") - 1) / 2
    return F.when(n > 1, k.cast("double") / pairs).otherwise(0.0)


def order_distance(a: DataFrame, b: DataFrame, by: list[str] | None = None, key: str = "page_id", method: str | None = None) -> DataFrame:
    """by, n, kd: the share of all pairs in a different order."""
    by = by or []
    method = method or ("kernel" if by else "bits")
    return pair_disorder(a, b, by, key, method).select(*by, "n", distance(F.col("n"), F.col("k")).alias("kd"))


def topk_positions(a: DataFrame, b: DataFrame, k: int, by: list[str], key: str, sizes: bool = False) -> DataFrame:
    """by, key, p, q, k over the union of both lists' first k; a key that a list lacks stands at k + 1 there."""
    cutoff = F.lit(k)
    top = lambda d, name: first(d.select(*by, key, "score"), k, key, by).select(*by, key, F.col("pos").alias(name))
    both = top(a, "p").join(top(b, "q"), [*by, key], "full")
    return both.select(*by, key, F.coalesce("p", cutoff + 1).alias("p"), F.coalesce("q", cutoff + 1).alias("q"))


def topk_disorder(a: DataFrame, b: DataFrame, k: int, by: list[str] | None = None, key: str = "page_id", method: str = "kernel") -> DataFrame:
    """by, n (keys in the union), k: the fewest pairs that can be in a different order, given the first k of each list."""
    by = by or []
    return inversions(topk_positions(a, b, k, by, key), by, method)


def topk_distance(a: DataFrame, b: DataFrame, k: int, by: list[str] | None = None, key: str = "page_id", method: str = "kernel") -> DataFrame:
    """by, k_eff (lists shorter than k), dist: the disorder over k (k - 1) / 2; up to 2 k / (k - 1) for lists without a common key."""
    by = by or []
    d = topk_disorder(a, b, k, by, key, method).withColumnRenamed("k", "_k")
    size = a.groupBy(*by).agg(F.least(F.count("*"), F.lit(k)).alias("k_eff"))
    both = d.join(size, by) if by else d.crossJoin(size)
    return both.select(*by, "k_eff", distance(F.col("k_eff"), F.col("_k")).alias("dist"))


def host_average(per_host: DataFrame, value: str, size: str = "n") -> DataFrame:
    """weighted (by pages), plain: averages over hosts."""
    return per_host.agg((F.sum(F.col(value) * F.col(size)) / F.sum(size)).alias("weighted"), F.avg(value).alias("plain"))


def disorder_bound(per_query: DataFrame, complete: DataFrame) -> DataFrame:
    """query_id, n, k, bound, holds: a query's list is a part of the complete one, so no more pairs can be in a different order.

    per_query: query_id, n, k; complete: n, k of the complete lists (one row).
    """
    whole = complete.select(F.col("k").alias("bound"))
    return per_query.crossJoin(F.broadcast(whole)).select("query_id", "n", "k", "bound", (F.col("k") <= F.col("bound")).alias("holds"))


def improvement(before: Column, after: Column) -> Column:
    return F.when(before > 0, 1 - after / before)


def disorder_pairs(dist: Column, n: Column) -> Column:
    """How many pairs of n a distance stands for."""
    return dist * n * (n - 1) / 2


def inter_link_profile(global_scores: DataFrame, links: DataFrame, ks: list[int]) -> DataFrame:
    """k (0: all), out_avg, in_avg: links to and from other hosts of the first k pages by score."""
    out = links.filter("src_host <> dst_host")
    n_out = out.groupBy(F.col("src").alias("page_id")).agg(F.count("*").alias("n_out"))
    n_in = out.groupBy(F.col("dst").alias("page_id")).agg(F.count("*").alias("n_in"))
    most = max(ks, default=0)
    # only the first pages are ordered: all others are summed alone
    scored = global_scores.join(n_out, "page_id", "left").join(n_in, "page_id", "left").select("page_id", "score", F.coalesce("n_out", F.lit(0)).alias("n_out"), F.coalesce("n_in", F.lit(0)).alias("n_in"))
    first = scored.orderBy(F.desc(F.round("score", 12)), "page_id").limit(most).withColumn("pos", F.row_number().over(W.orderBy(F.desc(F.round("score", 12)), "page_id")))
    tops = first.withColumn("k", F.explode(F.array(*(F.lit(k) for k in ks)))).filter("pos <= k").groupBy("k").agg(F.avg("n_out").alias("out_avg"), F.avg("n_in").alias("in_avg"))
    return tops.union(scored.agg(F.lit(0).alias("k"), F.avg("n_out").alias("out_avg"), F.avg("n_in").alias("in_avg")))


def message_count(links: DataFrame) -> DataFrame:
    """host, messages: other hosts that it links to."""
    return links.filter("src_host <> dst_host").groupBy(F.col("src_host").alias("host")).agg(F.countDistinct("dst_host").alias("messages"))


def front_coded(urls: Column) -> Column:
    """Bytes of sorted URLs when each leaves out (and counts in one byte) the start that it shares with the one before, 255 at most."""
    shared = lambda a, b: F.size(F.filter(F.sequence(F.lit(1), F.least(F.length(a), F.length(b), F.lit(255))), lambda i: F.substring(a, F.lit(1), i) == F.substring(b, F.lit(1), i)))
    same = lambda a, b: F.when((F.length(a) > 0) & (F.length(b) > 0), shared(a, b)).otherwise(0)
    return F.aggregate(
        F.array_sort(urls), F.struct(F.lit("").alias("last"), F.lit(0).cast("bigint").alias("bytes")),
        lambda acc, u: F.struct(u.alias("last"), (acc["bytes"] + 1 + F.octet_length(u) - F.octet_length(F.substring(u, F.lit(1), same(acc["last"], u)))).alias("bytes")),
    )["bytes"]


def message_bytes(messages: DataFrame, codec: str = "none", numbers: int = 1) -> DataFrame:
    """from_host, to_host, bytes: URLs and ``numbers`` fixed numbers of 8 bytes an item, and the total; URLs plain or front-coded."""
    urls = F.transform("items", lambda x: x["url"])
    text = front_coded(urls) if codec == "front" else F.aggregate(urls, F.lit(0).cast("bigint"), lambda a, u: a + F.octet_length(u) + 1)
    return messages.select("from_host", "to_host", (8 + text + 8 * numbers * F.size("items")).cast("bigint").alias("bytes"))


def host_row_bytes(rows: DataFrame, codec: str = "none") -> DataFrame:
    """from_host, bytes of a host's transition row: names, plain or front-coded, and 8 bytes a probability."""
    names = F.transform("row", lambda x: x["dst_host"])
    text = front_coded(names) if codec == "front" else F.aggregate(names, F.lit(0).cast("bigint"), lambda a, n: a + F.octet_length(n) + 1)
    return rows.select("from_host", (text + 8 * F.size("row")).cast("bigint").alias("bytes"))


def exchange_cost(hosts: int, linked: float, n_coord: int = 3) -> dict[str, float]:
    """Messages to all, messages through coordinators (rows there, the result back), and those to linked hosts."""
    return {"broadcast": hosts * (hosts - 1), "coordinators": hosts * n_coord + hosts, "neighbours": hosts * linked}


def vector_bytes(n: int, width: int = 4) -> int:
    return n * width


def graph_profile(vertices: DataFrame, links: DataFrame) -> DataFrame:
    """metric, value: pages, hosts, links inside and between hosts, pages that have such links, links to entry pages."""
    is_inter = (F.col("src_host") != F.col("dst_host")).cast("bigint")
    entry = vertices.groupBy("host").agg(F.min("page_id").alias("dst")).select("dst", F.lit(1).cast("bigint").alias("entry"))
    per_page = links.join(entry, "dst", "left").groupBy("src").agg(F.sum(1 - is_inter).alias("a"), F.sum(is_inter).alias("e"), F.sum(is_inter * F.coalesce("entry", F.lit(0))).alias("t"))
    sums = per_page.agg(*(F.coalesce(x, F.lit(0)).cast("bigint").alias(n) for n, x in (("links_intra", F.sum("a")), ("links_inter", F.sum("e")), ("inter_to_entry", F.sum("t")), ("pages_with_intra", F.count_if(F.col("a") > 0)), ("pages_with_inter", F.count_if(F.col("e") > 0)))))
    size = vertices.groupBy("host").agg(F.count("*").alias("n")).agg(F.coalesce(F.sum("n"), F.lit(0)).cast("bigint").alias("pages"), F.count("*").alias("hosts"))
    one = sums.crossJoin(size)
    return one.select(F.explode(F.array(*(F.struct(F.lit(c).alias("metric"), F.col(c).alias("value")) for c in one.columns))).alias("x")).select("x.*")


def raw_link_profile(vertices: DataFrame, raw: DataFrame) -> DataFrame:
    """metric, value of links as they stand on pages, repeats and links to the page itself included: inside and between hosts, to entry pages, and different ones."""
    away = F.col("src_host") != F.col("dst_host")
    entry = vertices.groupBy("host").agg(F.min("page_id").alias("dst")).select("dst", F.lit(True).alias("entry"))
    link = raw.groupBy("src", "dst", "src_host", "dst_host").agg(F.count("*").alias("n"))
    one = link.join(entry, "dst", "left").agg(*(F.coalesce(x, F.lit(0)).cast("bigint").alias(c) for c, x in (("raw_intra", F.sum(F.when(~away, F.col("n")))), ("raw_inter", F.sum(F.when(away, F.col("n")))), ("raw_inter_to_entry", F.sum(F.when(away & F.coalesce("entry", F.lit(False)), F.col("n")))), ("distinct", F.count("*")))))
    return one.select(F.explode(F.array(*(F.struct(F.lit(c).alias("metric"), F.col(c).alias("value")) for c in one.columns))).alias("x")).select("x.*")


def magnitude_histogram(df: DataFrame, value: str) -> DataFrame:
    """magnitude (-1: 0), hosts, fraction by the order of magnitude of a per-host number."""
    m = df.groupBy(F.when(F.col(value) > 0, F.length(F.col(value).cast("bigint").cast("string")) - 1).otherwise(-1).alias("magnitude")).agg(F.count("*").alias("hosts"))
    total = df.agg(F.count("*").alias("all"))
    return m.crossJoin(F.broadcast(total)).select("magnitude", "hosts", (F.col("hosts") / F.col("all")).alias("fraction"))


def host_sizes(vertices: DataFrame, links: DataFrame) -> DataFrame:
    """host, pages (crawled), urls (known, crawled or not), intra, inter."""
    n = vertices.groupBy("host").agg(F.count_if("crawled").alias("pages"), F.count("*").alias("urls"))
    e = links.groupBy(F.col("src_host").alias("host")).agg(F.count_if(F.col("src_host") == F.col("dst_host")).alias("intra"), F.count_if(F.col("src_host") != F.col("dst_host")).alias("inter"))
    return n.join(e, "host", "left").select("host", "pages", "urls", F.coalesce("intra", F.lit(0)).alias("intra"), F.coalesce("inter", F.lit(0)).alias("inter"))
