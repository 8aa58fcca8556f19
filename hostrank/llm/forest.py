"""Near-duplicate join on word n-grams: an LSH forest of MinHash signatures, then exact verification.

Each tree is a trie of the classes' keys, ``DEPTH`` minima each, kept as sorted runs: the members of a node are the run that
shares its prefix, and the sizes of all nodes come from one sorted pass over the leaves. A match starts at whole keys
and is shortened node by node towards the root: all of it to the depth at which the modelled recall of a pair at the threshold
reaches the target (``match_depth``: 0.999 with 24 trees at depth 6), since no row can know that it has no partner there; from
then on each node gives way to the one above while that one's run fits a block, as far as ``ROOT`` (4 minima: a pair is lost
with 3e-6). Where the signatures' agreement can't rule a pair out, it is joined into a candidate
group, and all pairs inside a group are verified on whole shingle sets. Groups and nodes of any size are split into
blocks, which meet pair by pair: no task holds more than two blocks, and only stars and counts leave it, no pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.llm.common import numbered, written
from hostrank.llm.components import components

WORDS = 5
THRESHOLD = 0.8
TREES = 24
DEPTH = 8
TARGET = 0.999
#: Minima that no prefix is shortened beyond: the modelled recall of a pair at the threshold is 0.999997 there.
ROOT = 4
ROW = "struct<file:bigint,at:bigint>"
#: Members of a block, and shingles of one, at most on average.
BLOCK = 1024
BLOCK_SHINGLES = 2_000_000
#: Standard deviations by which the signatures' agreement may fall short of the threshold.
SLACK = 4.5
#: Candidates' ids that are broadcast at most; more are joined by exchange.
SMALL = 1_000_000


def match_depth(threshold: float = THRESHOLD, trees: int = TREES, depth: int = DEPTH, target: float = TARGET) -> int:
    """The longest prefix, shortened from ``depth`` on, at which a pair at the threshold is found with the target probability."""
    while depth > 1 and 1 - (1 - threshold**depth) ** trees < target:
        depth -= 1
    return depth


def shingles(words: np.ndarray) -> np.ndarray:
    """Sorted distinct hashes of all runs of ``WORDS`` words; of all words where there are fewer. No words: none."""
    w = words.view("u8")
    n = min(WORDS, len(w))
    if not n:
        return np.zeros(0, "u8")
    h = np.full(len(w) - n + 1, n, "u8")
    for k in range(n):
        h = (h ^ (h >> np.uint64(29))) * np.uint64(0x9E3779B97F4A7C15) + w[k : len(w) - n + 1 + k]
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0xBF58476D1CE4E5B9)
    return np.unique(h ^ (h >> np.uint64(31)))


def class_id(own: np.ndarray) -> int:
    """63 bits that name a shingle set. Two of 5 * 10**9 sets share one with a probability of about one."""
    from hashlib import blake2b

    return int.from_bytes(blake2b(own.tobytes(), digest_size=8).digest(), "little") >> 1


_rng = np.random.default_rng(20240607)
FLIP = _rng.integers(0, 1 << 32, TREES * DEPTH, dtype="u4")
TIMES = _rng.integers(0, 1 << 32, TREES * DEPTH, dtype="u4") | np.uint32(1)


def signature(own: np.ndarray) -> np.ndarray:
    """TREES x DEPTH minima, 16 bits each."""
    low = (own ^ (own >> np.uint64(32))).astype("u4")
    least = np.full(TREES * DEPTH, 0xFFFFFFFF, "u4")
    for at in range(0, len(low), 1024):
        h = low[at : at + 1024, None] ^ FLIP
        h *= TIMES
        np.minimum(least, h.min(axis=0), out=least)
    least = (least ^ (least >> np.uint32(15))) * np.uint32(0x2C1B3C6D)
    return (least >> np.uint32(16)).astype("u2").reshape(TREES, DEPTH)


def word_hashes(text: str = "text"):
    """Hashes of the lower-cased words, which ASCII white space parts."""
    return F.transform(F.filter(F.split(F.lower(F.coalesce(text, F.lit(""))), r"[\x20\x09-\x0D]+"), lambda w: w != ""), lambda w: F.xxhash64(w))


def signed(rows: DataFrame) -> DataFrame:
    """row, doc_id, cid (its shingle set), n (shingles) and sig, for each of the numbered rows."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            for k in range(0, batch.num_rows, 256):
                some = batch.slice(k, 256)
                words = some.column("words")
                flat, offsets = words.values.to_numpy(zero_copy_only=False), words.offsets.to_numpy()
                sets = [shingles(flat[a:b]) for a, b in zip(offsets[:-1], offsets[1:], strict=True)]
                sigs = [signature(s) for s in sets]
                yield pa.RecordBatch.from_arrays([some.column("row"), some.column("doc_id"), pa.array([class_id(s) for s in sets], pa.int64()), pa.array([len(s) for s in sets], pa.int64()), pa.array([s.tobytes() for s in sigs], pa.binary())], names=["row", "doc_id", "cid", "n", "sig"])

    rows = rows.select("row", F.col("doc_id").cast("bigint").alias("doc_id"), word_hashes().alias("words"))
    return rows.mapInArrow(run, f"row {ROW}, doc_id bigint, cid bigint, n bigint, sig binary")


def stars(pairs_a: np.ndarray, pairs_b: np.ndarray, n: int) -> np.ndarray:
    """The least member that each of n members is linked to, directly or over others."""
    root = np.arange(n)
    while True:
        new = root.copy()
        np.minimum.at(new, pairs_a, root[pairs_b])
        np.minimum.at(new, pairs_b, root[pairs_a])
        new = np.minimum(new, new[new])
        if (new == root).all():
            return root
        root = new


def in_blocks(members: DataFrame, group: list[str], sizes: DataFrame) -> DataFrame:
    """members dealt to every pair of blocks that its own block is in: columns i, j (i <= j) and block. sizes: group, blocks."""
    own = members.join(sizes, group).withColumn("block", F.pmod(F.xxhash64("cid"), F.col("blocks")).cast("int"))
    other = F.explode(F.sequence(F.lit(0), (F.col("blocks") - 1).cast("int")))
    return own.withColumn("_o", other).withColumn("i", F.least("block", "_o")).withColumn("j", F.greatest("block", "_o")).drop("_o", "blocks")


def root_of(depth: int) -> int:
    return min(ROOT, depth)


def keys(classes: DataFrame, depth: int) -> DataFrame:
    """cid, tree, and the key down to ``depth``: its first ``ROOT`` minima as one number, the others one by one (m0, m1, ...)."""
    top = root_of(depth)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            for k in range(0, batch.num_rows, 1024):
                some = batch.slice(k, 1024)
                sig = np.frombuffer(b"".join(some.column("sig").to_pylist()), "u2").reshape(-1, DEPTH)
                root = np.zeros(len(sig), "u8")
                for j in range(top):
                    root = root << np.uint64(16) | sig[:, j].astype("u8")
                cid, tree = np.repeat(some.column("cid").to_numpy(), TREES), np.tile(np.arange(TREES, dtype="i4"), some.num_rows)
                yield pa.RecordBatch.from_arrays([pa.array(cid), pa.array(tree), pa.array(root.view("i8")), *(pa.array(sig[:, j].astype("i4")) for j in range(top, depth))], names=["cid", "tree", "root", *below(depth)])

    return classes.select("cid", "sig").mapInArrow(run, "cid bigint, tree int, root bigint" + "".join(f", {c} int" for c in below(depth)))


def below(depth: int) -> list[str]:
    """Names of the minima below the root."""
    return [f"m{j}" for j in range(depth - root_of(depth))]


def shortened(leaves: DataFrame, depth: int, fits: int) -> DataFrame:
    """leaves with ``up``, the depth of the node that each gives way to: the highest whose run has ``fits`` members at most, else ``depth``.

    leaves: tree, root, minima and n, the members of each whole key. One exchange by (tree, root); the runs of all depths are then
    sorted side by side.
    """
    up, names = F.lit(depth), below(depth)
    for d in range(root_of(depth), depth):
        leaves = leaves.withColumn(f"run{d}", F.sum("n").over(W.partitionBy("tree", "root", *names[: d - root_of(depth)])))
    for d in range(depth - 1, root_of(depth) - 1, -1):
        up = F.when(F.col(f"run{d}") <= fits, d).otherwise(up)
    return leaves.withColumn("up", up).drop(*(f"run{d}" for d in range(root_of(depth), depth)))


def candidates(classes: DataFrame, threshold: float, depth: int) -> DataFrame:
    """a, b: edges that join those whom a shared node and the signatures' agreement make candidates."""
    k = TREES * DEPTH
    floor = int(np.floor(k * threshold - SLACK * np.sqrt(k * threshold * (1 - threshold))))
    leaf = ["tree", "root", *below(depth)]
    entry = keys(classes, depth)
    runs = entry.groupBy(*leaf).agg(F.count("*").alias("n"), F.sum(F.xxhash64("cid").cast("decimal(20,0)")).alias("who"), F.max("cid").alias("last"))
    runs = shortened(runs, depth, BLOCK)
    cut_off = [F.when(F.col("up") > root_of(depth) + j, F.col(c)).otherwise(-1).alias(f"k{j}") for j, c in enumerate(below(depth))]
    runs = runs.select(*leaf, "n", "who", "last", F.struct("tree", "root", *cut_off).alias("node"))
    # the same members in several trees are looked at once
    node = runs.groupBy("node").agg(F.sum("n").alias("size"), F.sum("who").alias("who"), F.max("last").alias("last")).filter("size > 1")
    node = node.groupBy("size", "who", "last").agg(F.min("node").alias("node"))
    sizes = written(node.select("node", F.ceil(F.col("size") / BLOCK).alias("blocks")), "nodes")
    own = entry.join(runs.select(*leaf, "node").join(sizes.select("node"), "node"), leaf).select("cid", "node")
    member = in_blocks(own, ["node"], sizes).join(classes.select("cid", "sig"), "cid")

    def run(key, table):  # noqa: ANN001, ANN202
        import pyarrow as pa

        cid = table.column("cid").to_numpy()
        order = np.argsort(cid, kind="stable")
        cid, block = cid[order], table.column("block").to_numpy()[order]
        sig = np.frombuffer(b"".join(table.column("sig").to_pylist()), "u2").reshape(len(cid), k)[order]
        inside = key[1].as_py() == key[2].as_py()
        a, b = [], []
        for at in range(len(cid) - 1):
            rest = np.arange(at + 1, len(cid))
            if not inside:
                rest = rest[block[rest] != block[at]]
            hit = rest[np.count_nonzero(sig[rest] == sig[at], axis=1) >= floor]
            a.append(np.full(len(hit), at))
            b.append(hit)
        root = stars(np.concatenate(a), np.concatenate(b), len(cid)) if a else np.zeros(len(cid), "i8")
        own = np.flatnonzero(root != np.arange(len(cid)))
        return pa.table({"a": pa.array(cid[root[own]], pa.int64()), "b": pa.array(cid[own], pa.int64())})

    return member.groupBy("node", "i", "j").applyInArrow(run, "a bigint, b bigint")


def shingled(rows: DataFrame, wanted: DataFrame) -> DataFrame:
    """cid, shingles of the numbered rows that ``wanted`` (row, cid) names."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            for k in range(0, batch.num_rows, 256):
                some = batch.slice(k, 256)
                words = some.column("words")
                flat, offsets = words.values.to_numpy(zero_copy_only=False), words.offsets.to_numpy()
                yield pa.RecordBatch.from_arrays([some.column("cid"), pa.array([shingles(flat[a:b]).tobytes() for a, b in zip(offsets[:-1], offsets[1:], strict=True)], pa.binary())], names=["cid", "shingles"])

    rows = rows.select("row", "text").join(wanted, "row").select("cid", word_hashes().alias("words"))
    return rows.mapInArrow(run, "cid bigint, shingles binary")


def verified(sets: DataFrame, groups: DataFrame, threshold: float) -> DataFrame:
    """cid, root (a linked class), texts and links (classes and documents at the threshold or above), for each block pair's members.

    sets: cid, shingles. groups: cid, root, n, n_docs.
    """
    sizes = groups.groupBy("root").agg(F.ceil(F.greatest(F.count("*") / BLOCK, F.sum("n") / BLOCK_SHINGLES)).alias("blocks"))
    member = in_blocks(groups.select("cid", "root", "n_docs").join(sets, "cid"), ["root"], sizes)

    def run(key, table):  # noqa: ANN001, ANN202
        import pyarrow as pa

        cid, first = np.unique(table.column("cid").to_numpy(), return_index=True)
        raw, block, docs = table.column("shingles"), table.column("block").to_numpy()[first], table.column("n_docs").to_numpy()[first]
        own = [np.frombuffer(raw[int(i)].as_py(), "u8") for i in first]
        n = np.array([len(s) for s in own])
        what, who = np.concatenate(own), np.repeat(np.arange(len(own)), n)
        order = np.argsort(what, kind="stable")
        what, who = what[order], who[order]
        new = np.concatenate([[True], what[1:] != what[:-1]]) if len(what) else np.zeros(0, bool)
        number = np.cumsum(new) - 1
        shared = np.bincount(number) > 1 if len(what) else np.zeros(0, bool)
        keep = shared[number] if len(what) else new
        who, number = who[keep], (np.cumsum(shared) - 1)[number[keep]] if len(what) else number
        common = np.zeros((len(own), len(own)), "f4")
        step = 2048
        edges = np.searchsorted(number, np.arange(0, int(shared.sum()) + step, step))
        for k, (a, b) in enumerate(zip(edges[:-1], edges[1:], strict=True)):
            x = np.zeros((len(own), step), "f4")
            x[who[a:b], number[a:b] - k * step] = 1
            common += x @ x.T
        common = common.astype("f8")
        linked = common * (1 + threshold) >= threshold * (n[:, None] + n[None, :]) - 1e-6
        np.fill_diagonal(linked, False)
        if key[1].as_py() != key[2].as_py():
            linked &= block[:, None] != block[None, :]
        a, b = np.nonzero(np.triu(linked))
        return pa.table({"cid": pa.array(cid, pa.int64()), "root": pa.array(cid[stars(a, b, len(own))], pa.int64()), "texts": pa.array(linked.sum(1), pa.int64()), "links": pa.array(linked @ docs, pa.int64())})

    return member.groupBy("root", "i", "j").applyInArrow(run, "cid bigint, root bigint, texts bigint, links bigint")


def join(docs: DataFrame, threshold: float = THRESHOLD, target: float = TARGET) -> DataFrame:
    """row, doc_id, class_id, n_links, n_texts for each row of docs (doc_id, text).

    class_id: the least doc_id of all documents that links connect with it, its own where it has none; ``keeper``: whether the row is
    the one of its class to keep (least doc_id, then first read). n_links: other documents whose
    shingle sets (five words, lower-cased) have a Jaccard similarity of ``threshold`` or more, copies included; n_texts: different
    shingle sets among them. Texts of fewer words have one shingle; texts without words (null, empty) are copies of each
    other. Rows of one doc_id are separate documents; null ids come last in the choice. ``row`` is the row's place as
    ``numbered`` has it.
    """
    rows = numbered(docs.select("doc_id", "text"))
    seen = written(signed(rows), "signed")
    last = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row")
    classes = written(seen.groupBy("cid").agg(F.count("*").alias("n_docs"), F.min(last).alias("first"), F.first("n").alias("n"), F.first("sig").alias("sig")), "classes")
    group = components(candidates(classes.filter("n > 0"), threshold, match_depth(threshold, target=target)))
    groups = written(group.select(F.col("id").alias("cid"), "root").join(classes.select("cid", "n", "n_docs", F.col("first.row").alias("row")), "cid"), "groups")
    wanted = groups.select("row", "cid")
    if wanted.limit(SMALL + 1).count() <= SMALL:
        wanted = F.broadcast(wanted)
    found = written(verified(shingled(rows, wanted), groups.drop("row"), threshold), "verified")
    final = components(found.select(F.col("root").alias("a"), F.col("cid").alias("b")))
    counts = found.groupBy("cid").agg(F.sum("texts").alias("texts"), F.sum("links").alias("links"))
    told = classes.select("cid", "n_docs", "first").join(counts, "cid", "left").join(final.select(F.col("id").alias("cid"), "root"), "cid", "left").withColumn("root", F.coalesce("root", "cid"))
    heads = told.groupBy("root").agg(F.min("first").alias("head"))
    told = told.join(heads, "root").select("cid", "head", (F.coalesce("links", F.lit(0)) + F.col("n_docs") - 1).alias("n_links"), F.coalesce("texts", F.lit(0)).alias("n_texts"))
    return seen.select("row", "doc_id", "cid").join(told, "cid").select("row", "doc_id", F.col("head.doc_id").alias("class_id"), "n_links", "n_texts", (F.col("row") == F.col("head.row")).alias("keeper"))
