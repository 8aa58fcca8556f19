"""Approximate nearest neighbours: p-stable hashing with multiprobe.

A table's hash is a row of floors of Gaussian projections; a query visits its own bucket and those that differ by one step in
some of them, in the order of the squared distances to the borders crossed (the likeliest first). Index rows and probes
meet by table and slot (a range of buckets), large slots in blocks, and only ids are dealt out for that. The candidates of all
tables are merged, each with the earliest place in the order at which it came up, and then ranked once by distances on the
original vectors, in blocks of rows that are dealt out once for each group of queries. No pair leaves a task but ids of candidates and a
query's best ``k`` of a block.

The width of a step comes from a bounded sample, everything else covers all rows. Data without structure in many
dimensions need wide steps: with the defaults a query looks at about half of the rows of such data (README has figures).
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import product

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.llm.common import cut

TABLES = 12
HASHES = 8
PROBES = 400
#: Step in terms of the sample's root mean square norm around its centre.
WIDTH = 1.5
#: Rows whose spread gives the step, about and at most.
SAMPLE = 4096
#: Rows of a slot, of a block of a crowded slot, and of a block of vectors.
SLOT = 20_000
#: Queries that meet a block of vectors together.
TOGETHER = 1024
K = 10

STEPS = np.array(list(product((0, -1, 1), repeat=HASHES)), "i8")


class Hashes:
    """Projections and offsets of all tables, from a seed, and the codes that they give."""

    def __init__(self, dim: int, width: float, slots: int, seed: int = 11):
        rng = np.random.default_rng(seed)
        self.a, self.b = rng.normal(size=(TABLES, dim, HASHES)), rng.uniform(0, 1, (TABLES, HASHES))
        self.width, self.slots = width, slots

    def places(self, x: np.ndarray, table: int) -> np.ndarray:
        return x @ self.a[table] / self.width + self.b[table]

    def code(self, cells: np.ndarray) -> np.ndarray:
        h = np.zeros(cells.shape[:-1], "u8")
        for k in range(HASHES):
            h = (h ^ (h >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15) + cells[..., k].astype("i8").view("u8")
        h = (h ^ (h >> np.uint64(32))) * np.uint64(0xBF58476D1CE4E5B9)
        return h ^ (h >> np.uint64(31))

    def slot(self, code: np.ndarray) -> np.ndarray:
        return (code % np.uint64(self.slots)).astype("i4")

    def probes(self, place: np.ndarray) -> np.ndarray:
        """Codes of the buckets to visit for one query and table, the likeliest first."""
        cell = np.floor(place)
        back = place - cell
        cost = np.where(STEPS == -1, back**2, 0).sum(1) + np.where(STEPS == 1, (1 - back) ** 2, 0).sum(1)
        first = np.argpartition(cost, PROBES)[:PROBES] if PROBES < len(cost) else np.arange(len(cost))
        return self.code(cell.astype("i8") + STEPS[first[np.argsort(cost[first], kind="stable")]])


def usable(vectors: DataFrame) -> DataFrame:
    """vec_id, v (array of double): rows with an id and a vector of finite components, not all zero, of the commonest dimension."""
    v = F.col("embedding").cast("array<double>")
    good = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    rows = vectors.filter(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull()).filter(good).select(F.col("vec_id").cast("bigint").alias("vec_id"), v.alias("v"))
    dims = rows.groupBy(F.size("v").alias("d")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "d").limit(1).collect()
    return rows.filter(F.size("v") == (dims[0].d if dims else 0))


def matrix(column) -> np.ndarray:  # noqa: ANN001
    flat = column.combine_chunks() if hasattr(column, "combine_chunks") else column
    return flat.flatten().to_numpy(zero_copy_only=False).reshape(len(flat), -1) if len(flat) else np.zeros((0, 0))


def best(score: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Places of the k least scores, ties to smaller ids."""
    if len(score) > 4 * k:
        near = np.flatnonzero(score <= np.partition(score, k)[k])
        return near[np.lexsort((ids[near], score[near]))[:k]]
    return np.lexsort((ids, score))[:k]


def lists(offsets: list[int], values: list[np.ndarray], kind: str):  # noqa: ANN201
    import pyarrow as pa

    flat = np.concatenate(values) if values else np.zeros(0)
    return pa.ListArray.from_arrays(pa.array(np.array(offsets, "i4")), pa.array(flat.astype(kind)))


def candidates_in(left, right):  # noqa: ANN001, ANN201
    """Rows (vec_id, code, home) against queries (query_id, codes, turns): for each query and home, the ids in its buckets and the turns at which they came up."""
    import pyarrow as pa

    query, at_home, ids, turns, offsets = [], [], [], [], [0]
    if left.num_rows and right.num_rows:
        code, own, home = (left.column(c).to_numpy() for c in ("code", "vec_id", "home"))
        order = np.argsort(code, kind="stable")
        code, own, home = code[order], own[order], home[order]
        for q, codes, when in zip(right.column("query_id").to_pylist(), right.column("codes").to_pylist(), right.column("turns").to_pylist(), strict=True):
            codes, when = np.asarray(codes, "i8"), np.asarray(when, "i4")
            a, b = np.searchsorted(code, codes, "left"), np.searchsorted(code, codes, "right")
            n = b - a
            at = np.repeat(a - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(int(n.sum()))
            turn = np.repeat(when, n)
            keep = own[at] != q
            at, turn = at[keep], turn[keep]
            by_home = np.argsort(home[at], kind="stable")
            at, turn = at[by_home], turn[by_home]
            edges = np.flatnonzero(np.diff(home[at], prepend=-1))
            for x, y in zip(edges, [*edges[1:], len(at)] if len(at) else [], strict=True):
                query.append(q)
                at_home.append(int(home[at[x]]))
                ids.append(own[at[x:y]])
                turns.append(turn[x:y])
                offsets.append(offsets[-1] + int(y - x))
    return pa.table({"query_id": pa.array(query, pa.int64()), "home": pa.array(at_home, pa.int32()), "ids": lists(offsets, ids, "i8"), "turns": lists(offsets, turns, "i4")})


def nearest_in(left, right, k: int):  # noqa: ANN001, ANN201
    """Rows (vec_id, v) against queries (query_id, v and, unless all rows are candidates, ids and turns): each query's k nearest candidates."""
    import pyarrow as pa

    out: list[tuple] = []
    if left.num_rows and right.num_rows:
        own, x = left.column("vec_id").to_numpy(), matrix(left.column("v"))
        order = np.argsort(own, kind="stable")
        own, x = own[order], x[order]
        some = "ids" in right.column_names
        for i in range(right.num_rows):
            row = right.slice(i, 1)
            q, v = row.column("query_id")[0].as_py(), matrix(row.column("v"))[0]
            if some:
                ids, turn = (np.asarray(row.column(c).combine_chunks().flatten()) for c in ("ids", "turns"))
                first = np.lexsort((turn, ids))
                first = first[np.diff(ids[first], prepend=ids[first[0]] - 1 if len(first) else 0) != 0]
                ids, turn = ids[first], turn[first]
                a, n = np.searchsorted(own, ids, "left"), np.searchsorted(own, ids, "right")
                n = n - a
                at = np.repeat(a - np.concatenate([[0], np.cumsum(n)[:-1]]), n) + np.arange(int(n.sum())) if len(n) else a
                turn = np.repeat(turn, n)
            else:
                at = np.flatnonzero(own != q)
                turn = np.full(len(at), -1, "i4")
            if not len(at):
                continue
            score = np.sqrt(((x[at] - v) ** 2).sum(1))
            if (own[at][1:] == own[at][:-1]).any():  # rows of one id: the nearest
                near = np.lexsort((score, own[at]))
                near = near[np.diff(own[at][near], prepend=own[at][near[0]] - 1) != 0]
                at, score, turn = at[near], score[near], turn[near]
            top = best(score, own[at], k)
            out.append((np.full(len(top), q), own[at][top], score[top], turn[top]))
    cat = lambda j, kind: np.concatenate([o[j] for o in out]).astype(kind) if out else np.zeros(0, kind)
    return pa.table({"query_id": cat(0, "i8"), "vec_id": cat(1, "i8"), "score": cat(2, "f8"), "turn": cat(3, "i4")})


FOUND = "query_id bigint, vec_id bigint, score double, turn int"


def homes(n: int) -> int:
    return max(1, -(-n // SLOT))


def at_home(rows: DataFrame, n: int) -> DataFrame:
    """rows with the block of vectors that each belongs to."""
    return rows.withColumn("home", F.pmod(F.xxhash64("vec_id"), F.lit(homes(n))).cast("int"))


def in_groups(rows: DataFrame, asked: DataFrame, n_queries: int, k: int) -> DataFrame:
    """rows: vec_id, v, home; asked: query_id, v, home (ids, turns). Each block of vectors meets the queries group by group."""
    groups = max(1, -(-n_queries // TOGETHER))
    dealt = rows.withColumn("group", F.explode(F.sequence(F.lit(0), F.lit(groups - 1))))
    mine = asked.withColumn("group", F.pmod(F.xxhash64("query_id"), F.lit(groups)).cast("int"))
    return dealt.groupBy("home", "group").cogroup(mine.groupBy("home", "group")).applyInArrow(lambda a, b: nearest_in(a, b, k), FOUND)


def meet(rows: DataFrame, queries: DataFrame) -> DataFrame:
    """query_id, home, ids, turns. rows: t, slot, code, vec_id, home; queries: t, slot, codes, turns, query_id. Crowded slots meet block by block."""
    sizes = rows.groupBy("t", "slot").agg(F.ceil(F.count("*") / (2 * SLOT)).cast("int").alias("blocks"))
    dealt = rows.join(sizes, ["t", "slot"]).withColumn("block", F.pmod(F.xxhash64("vec_id"), F.col("blocks")).cast("int")).drop("blocks")
    asked = queries.join(sizes, ["t", "slot"]).withColumn("block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1))).drop("blocks")
    key = ["t", "slot", "block"]
    return dealt.groupBy(*key).cogroup(asked.groupBy(*key)).applyInArrow(candidates_in, "query_id bigint, home int, ids array<bigint>, turns array<int>")


def merged(found: DataFrame, k: int) -> DataFrame:
    one = found.groupBy("query_id", "vec_id").agg(F.min(F.struct("score", "turn")).alias("x")).select("query_id", "vec_id", "x.*")
    return one.withColumn("rank", F.row_number().over(W.partitionBy("query_id").orderBy("score", "vec_id"))).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score", "turn")


def exact(rows: DataFrame, queries: DataFrame, k: int = K, n: int | None = None) -> DataFrame:
    """Every query against all rows, in blocks. rows, queries: vec_id, v. ``turn`` is -1."""
    n = n if n is not None else rows.count()
    asked = queries.select(F.col("vec_id").alias("query_id"), "v", F.explode(F.sequence(F.lit(0), F.lit(homes(n) - 1))).alias("home"))
    return merged(in_groups(at_home(rows, n), asked, queries.count(), k), k)


def search(vectors: DataFrame, is_query, k: int = K) -> DataFrame:  # noqa: ANN001
    """query_id, rank (from 1), vec_id, score, turn (the place in the order of buckets at which it came up first, of all tables; -1: by the search
    of all rows): each query's k nearest found; all other rows, if there are fewer.

    vectors: vec_id, embedding. ``is_query``: a condition on vec_id. Rows without an id, with a null or zero vector, a null or
    non-finite component or another dimension than most take no part. Several rows of one id count as one, at its
    nearest; a query's own id is no candidate. A query that finds fewer than k is asked again of all rows.
    """
    rows = cut(usable(vectors))
    n = rows.count()
    asking = rows.filter(is_query)
    if not n:
        return asking.select(F.col("vec_id").alias("query_id"), F.lit(1).alias("rank"), "vec_id", F.lit(0.0).alias("score"), F.lit(0).alias("turn"))
    part = F.pmod(F.xxhash64("vec_id"), F.lit(1 << 30))
    sample = np.array([r.v for r in rows.filter(part < int(min(1.0, SAMPLE / n) * (1 << 30))).select("v").limit(2 * SAMPLE).collect()] or [r.v for r in rows.select("v").limit(1).collect()])
    spread = float(np.sqrt(((sample - sample.mean(0)) ** 2).sum(1).mean())) or 1.0
    hashes = rows.sparkSession.sparkContext.broadcast(Hashes(sample.shape[1], WIDTH * spread, max(1, -(-n // SLOT))))

    def index(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            x = matrix(batch.column("v"))
            for t in range(TABLES if len(x) else 0):
                code = hashes.value.code(np.floor(hashes.value.places(x, t)))
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(x), t, "i4")), pa.array(hashes.value.slot(code)), pa.array(code.view("i8")), batch.column("vec_id"), batch.column("home")], names=["t", "slot", "code", "vec_id", "home"])

    def probe(batches: Iterator) -> Iterator:
        import pyarrow as pa

        h = hashes.value
        for batch in batches:
            x, ids, out = matrix(batch.column("v")), batch.column("vec_id").to_numpy(), []
            for t in range(TABLES if len(x) else 0):
                for i, place in enumerate(h.places(x, t)):
                    code = h.probes(place)
                    slot = h.slot(code)
                    out += [(t, int(s), code[slot == s].view("i8"), np.flatnonzero(slot == s), int(ids[i])) for s in np.unique(slot)]
            for k0 in range(0, len(out), 2000):
                t, s, c, w, q = zip(*out[k0 : k0 + 2000], strict=True)
                yield pa.RecordBatch.from_arrays([pa.array(t, pa.int32()), pa.array(s, pa.int32()), pa.array(c, pa.list_(pa.int64())), pa.array([x.astype("i4") for x in w], pa.list_(pa.int32())), pa.array(q, pa.int64())], names=["t", "slot", "codes", "turns", "query_id"])

    n_queries = asking.count()
    housed = at_home(rows, n)
    dealt = housed.mapInArrow(index, "t int, slot int, code bigint, vec_id bigint, home int")
    asked = asking.mapInArrow(probe, "t int, slot int, codes array<bigint>, turns array<int>, query_id bigint")
    # a query's candidates of a block of vectors, from all tables: as many as the block has rows, at most once a table
    merged_lists = meet(dealt, asked).groupBy("query_id", "home").agg(F.flatten(F.collect_list("ids")).alias("ids"), F.flatten(F.collect_list("turns")).alias("turns"))
    wanted = merged_lists.join(asking.select(F.col("vec_id").alias("query_id"), "v"), "query_id")
    found = cut(merged(in_groups(housed, wanted, n_queries, k), k))
    full = found.groupBy("query_id").agg(F.count("*").alias("n")).filter(F.col("n") >= k).select(F.col("query_id").alias("vec_id"))
    short = cut(asking.join(full, "vec_id", "left_anti"))
    if short.isEmpty():
        return found
    again = exact(rows, short, k, n)
    return found.join(short.select(F.col("vec_id").alias("query_id")).distinct(), "query_id", "left_anti").select("query_id", "rank", "vec_id", "score", "turn").union(again)


def recall(found: DataFrame, truth: DataFrame) -> float:
    """Share of the true neighbours that were found."""
    both = truth.select("query_id", "vec_id").join(found.select("query_id", "vec_id", F.lit(1).alias("hit")), ["query_id", "vec_id"], "left").agg(F.count("*").alias("n"), F.count("hit").alias("hits")).first()
    return both.hits / both.n if both.n else 1.0
