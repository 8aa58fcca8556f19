"""Nearest neighbours and near duplicates against brute force."""

import itertools
import random
import re
from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from hostrank.llm import components as C
from hostrank.llm import forest as N
from hostrank.llm import multiprobe as V
from hostrank.llm.common import numbered

from .helpers import crowded, odd, rows, stored


def test_recall(spark, sf):
    d = spark.read.parquet(f"{sf}/embeddings.parquet")
    asked = F.col("vec_id") % 10 == 0
    found = V.search(d, asked)
    all_rows = V.usable(d)
    truth = V.exact(all_rows, all_rows.filter(asked))
    x = {r.vec_id: np.array(r.embedding, float) for r in d.collect()}
    one = {}
    for r in truth.collect():
        one.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    for q, got in one.items():
        want = sorted((np.sqrt(((x[q] - v) ** 2).sum()), k) for k, v in x.items() if k != q)[:10]
        assert [g[1] for g in sorted(got)] == [w[1] for w in want]
    assert V.recall(found, truth) >= 0.9


def test_hot_vector_ties_and_bad_rows(spark, monkeypatch):
    monkeypatch.setattr(V, "SLOT", 40)
    rng = random.Random(1)
    same = [(i, [1.0, 0.0, 0.0]) for i in range(300)]
    other = [(1000 + i, [rng.gauss(0, 1) for _ in range(3)]) for i in range(100)]
    bad = [(2000, None), (2001, [0.0, 0.0, 0.0]), (2002, [1.0, None, 0.0]), (2003, [float("nan"), 1.0, 0.0]), (2004, [float("inf"), 1.0, 0.0]), (None, [1.0, 0.0, 0.0]), (2005, [1.0, 2.0]), (2006, [])]
    d = spark.createDataFrame(same + other + bad + [same[5]], "vec_id long, embedding array<float>")
    got = V.search(d.withColumn("v", F.lit(1)).withColumn("t", F.lit(2)), F.col("vec_id").isin(5, 50, 2001, 2003))
    by = {}
    for r in got.collect():
        by.setdefault(r.query_id, {})[r.rank] = (r.vec_id, r.score)
    assert set(by) == {5, 50}
    assert [by[5][k][0] for k in range(1, 11)] == [0, 1, 2, 3, 4, 6, 7, 8, 9, 10] and by[50][1] == (0, 0.0)
    assert V.search(d.limit(0), F.col("vec_id") == 1).count() == 0


def test_recall_of_the_query(spark):
    from hostrank.llm.queries import op1_multiprobe

    d = "/root/testdata/sf0.1"
    all_rows = V.usable(spark.read.parquet(f"{d}/embeddings.parquet"))
    found = op1_multiprobe(spark, d)
    assert V.recall(found, V.exact(all_rows, all_rows.filter("vec_id % 100 = 0"))) >= 0.9
    turns = [r.turn for r in found.collect()]
    assert min(turns) == 0 and np.median(turns) < V.PROBES / 4  # the likeliest buckets come first


def test_candidates_of_all_tables_are_ranked_once():
    import pyarrow as pa

    rows = pa.table({"vec_id": [3, 1, 2, 2], "v": pa.array([[0.0, 3], [0.0, 1], [0.0, 2], [0.0, 9]], pa.list_(pa.float64()))})
    asked = pa.table({"query_id": [7], "v": pa.array([[0.0, 0.0]], pa.list_(pa.float64())), "ids": [[3, 2, 3, 2]], "turns": pa.array([[5, 4, 2, 9]], pa.list_(pa.int32()))})
    assert V.nearest_in(rows, asked, 10).to_pylist() == [{"query_id": 7, "vec_id": 2, "score": 2.0, "turn": 4}, {"query_id": 7, "vec_id": 3, "score": 3.0, "turn": 2}]


def test_few_rows_give_all(spark):
    d = spark.createDataFrame([(1, [1.0, 0.0]), (2, [-1.0, 0.0]), (3, [0.0, 50.0])], "vec_id long, embedding array<double>")
    assert [(r.vec_id, r.rank) for r in V.search(d, F.col("vec_id") == 1).orderBy("rank").collect()] == [(2, 1), (3, 2)]


def test_probes_come_in_order():
    h = V.Hashes(4, 1.0, 3)
    place = np.array([0.5, 0.1, 0.9, 0.5, 0.5, 0.5, 0.5, 0.5])
    codes = h.probes(place)
    cell = np.zeros(8, "i8")
    assert codes[0] == h.code(cell) and len(set(codes.tolist())) == len(codes)
    step = cell.copy()
    step[1] = -1
    assert h.code(step) in codes[1:3]


def brute(texts):
    """texts: (row, doc_id, text). class_id, n_links, n_texts by row."""
    sets = {}
    for row, _, t in texts:
        w = [x for x in re.split(r"[\x20\x09-\x0D]+", (t or "").lower()) if x]
        sets[row] = frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])
    ids = {row: i for row, i, _ in texts}
    up = {r: r for r in sets}

    def head(r):
        while up[r] != r:
            r = up[r]
        return r

    links, others = Counter(), {r: set() for r in sets}
    for a, b in itertools.combinations(sets, 2):
        x, y = sets[a], sets[b]
        if x == y or (x and y and len(x & y) * 9 >= 4 * (len(x) + len(y))):
            links[a] += 1
            links[b] += 1
            if x != y:
                others[a].add(y)
                others[b].add(x)
            up[head(a)] = head(b)
    least = {}
    for r in sets:
        k = head(r)
        least[k] = min(least.get(k, (True, 0)), (ids[r] is None, ids[r] or 0))
    return {r: (None if least[head(r)][0] else least[head(r)][1], links[r], len(others[r])) for r in sets}, {r: head(r) for r in sets}


def check(spark, docs, tmp_path):
    d = stored(docs.coalesce(1), tmp_path)
    texts = [(r.row, r.doc_id, r.text) for r in numbered(d).select("row", "doc_id", "text").collect()]
    want, group = brute(texts)
    got = N.join(d).collect()
    assert len(got) == len(texts)
    assert {r.row: (r.class_id, r.n_links, r.n_texts) for r in got} == want
    kept = [group[r.row] for r in got if r.keeper]
    assert len(kept) == len(set(kept)) == len(set(group.values()))


def near_copies(n, words=80, seed=4):
    rng = random.Random(seed)
    base = [f"v{rng.randrange(4000)}" for _ in range(words)]
    out = []
    for _ in range(n):
        w = list(base)
        for _ in range(rng.randrange(0, 5)):
            w[rng.randrange(words)] = f"z{rng.randrange(10**6)}"
        out.append(" ".join(w))
    return out


def test_join_equals_brute_force(spark, tmp_path):
    texts = near_copies(40) + near_copies(5, 30, 5) * 2 + ["alpha beta", "Alpha  beta", "gamma", "", " \n", None, "a b c d e", "a b c d e f"]
    check(spark, spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), tmp_path)


def test_blocks_give_the_same(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(N, "BLOCK", 8)
    monkeypatch.setattr(N, "SMALL", 3)
    check(spark, spark.createDataFrame(list(enumerate(near_copies(50) + near_copies(3, 40, 9))), "doc_id long, text string"), tmp_path)


def test_lone_pairs_at_the_threshold_are_found(spark, tmp_path):
    texts = []
    for i in range(4000):  # 45 shingles each, 40 of 50 in common
        both = [f"p{i}w{k}" for k in range(44)]
        texts += [" ".join(both + [f"p{i}{side}{k}" for k in range(5)]) for side in "xy"]
    got = N.join(stored(spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string"), tmp_path))
    assert got.filter("n_links = 1 and class_id = doc_id - doc_id % 2").count() == len(texts)


def test_join_takes_odd_rows(spark, tmp_path):
    check(spark, odd(spark).select("doc_id", "text"), tmp_path)
    d = stored(crowded(odd(spark)), tmp_path, "crowded")
    assert N.join(d).count() == d.count()
    assert N.join(stored(odd(spark).limit(0), tmp_path, "none")).count() == 0


def test_depth_shortens_until_recall():
    assert N.match_depth(0.8, 24, 8, 0.999) == 6
    assert N.match_depth(0.95, 24, 8, 0.999) == 8
    assert N.match_depth(0.8, 2, 8, 0.999) == 1


def test_components(spark):
    rng = random.Random(2)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(1000 + i, 1001 + i) for i in range(60)] + [(5000, 5000 + i) for i in range(1, 50)] + [(7, 7)]
    up = {}
    for a, b in edges:
        up.setdefault(a, a), up.setdefault(b, b)

    def head(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in edges:
        x, y = head(a), head(b)
        up[max(x, y)] = min(x, y)
    want = {x: head(x) for a, b in edges if a != b for x in (a, b)}
    got = {r.id: r.root for r in C.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == want
    assert rows(C.components(spark.createDataFrame([], "a long, b long"))) == []


def test_matches_are_shortened_node_by_node(spark):
    rng = random.Random(7)
    leaves = Counter((t, rng.randrange(3), rng.randrange(3), rng.randrange(2)) for t in (0, 1) for _ in range(60))
    d = spark.createDataFrame([(*k, n) for k, n in leaves.items()], "tree int, root long, m0 int, m1 int, n long")
    size = lambda k, d: sum(n for x, n in leaves.items() if x[:d] == k[:d])
    for fits in (1, 8, 25, 1000):
        for r in N.shortened(d, N.ROOT + 2, fits).collect():
            k = (r.tree, r.root, r.m0, r.m1)
            assert r.up == next((N.ROOT + up for up in (0, 1) if size(k, 2 + up) <= fits), N.ROOT + 2)


def test_places_hold_however_files_are_split(spark, tmp_path):
    d = stored(spark.range(5000).withColumn("text", F.lit("x" * 50)).repartition(3), tmp_path, "places")
    one = numbered(d).select("id", "row.*")
    spark.conf.set("spark.sql.files.maxPartitionBytes", "4k")
    try:
        two = numbered(d).filter("id % 2 = 0").select("id", "row.*")
        assert two.exceptAll(one).isEmpty()
    finally:
        spark.conf.unset("spark.sql.files.maxPartitionBytes")
    assert one.select("file", "at").distinct().count() == 5000
    twice = numbered(d.union(d).select("id"))
    assert twice.select("row").distinct().count() == 10_000
