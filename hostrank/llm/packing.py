"""Concatenate and cut: documents' ids, end to end, cut into sequences of fixed length.

Two passes: the first tokenizes each partition and keeps ids and running starts inside the partition; the partitions'
totals give each its global offset; the second cuts every document at the windows' edges. A piece is a document's share of
a sequence; sequences that begin or end inside a partition are the boundary records that ``sequences`` puts together.
"""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.llm.common import documents, let, written

LENGTH = 1024
END = 0


def tokenized(docs: DataFrame, path: str, end: int | None = END) -> DataFrame:
    """doc_id, ids (little-endian unsigned 32-bit), n, part and at (ids of the partition before the document's)."""

    def run(batches: Iterator) -> Iterator:
        import numpy as np
        import pandas as pd
        from pyspark import TaskContext

        from hostrank.llm.tokens import coder

        code, at, part, last = coder(path), 0, TaskContext.get().partitionId(), b"" if end is None else np.array([end], "<u4").tobytes()
        for batch in batches:
            for k in range(0, len(batch), 256):
                some = batch.iloc[k : k + 256]
                ids = [x + last for x in code.encode(some["text"])]
                n = np.array([len(x) // 4 for x in ids], "int64")
                yield pd.DataFrame({"doc_id": some["doc_id"].to_numpy(), "ids": ids, "n": n, "part": part, "at": at + np.cumsum(n) - n})
                at += int(n.sum())

    ids = documents(docs).mapInPandas(run, "doc_id bigint, ids binary, n bigint, part int, at bigint")
    return written(ids, "ids")


def placed(ids: DataFrame) -> DataFrame:
    """ids with ``first``, the number of all ids before the document's.

    One row of two numbers for each partition of the first pass is summed in one place and broadcast: 16 MB for a million
    partitions. So the ids aren't dealt out again.
    """
    totals = ids.groupBy("part").agg(F.sum("n").alias("all"))
    offset = totals.select("part", F.coalesce(F.sum("all").over(W.orderBy("part").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    return ids.join(F.broadcast(offset), "part").withColumn("first", F.col("before") + F.col("at"))


def pieces_of(first: Column, n: Column, length: int) -> Column:
    """(start in the document, length, sequence, offset there) of each piece of n ids that stand at ``first``."""
    one = lambda s: let(F.greatest(first, s * length), lambda b: F.struct((b - first).alias("start"), (F.least(first + n, (s + 1) * length) - b).alias("length"), s.alias("sequence_id"), (b - s * length).alias("offset")))
    return F.when(n > 0, F.transform(F.sequence(F.floor(first / length), F.floor((first + n - 1) / length)), one)).otherwise(F.array().cast("array<struct<start:bigint,length:bigint,sequence_id:bigint,offset:bigint>>"))


def pack(docs: DataFrame, path: str, length: int = LENGTH, end: int | None = END, with_ids: bool = False) -> DataFrame:
    """A row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset (and ids).

    A null text is empty and gives its end id alone. Documents follow in the order in which the input is read; equal rows are
    separate documents; a null doc_id stays null. All sequences but the last are full.
    """
    at = placed(tokenized(docs, path, end))
    cut_out = lambda p: F.substring(F.col("ids"), (p["start"] * 4 + 1).cast("int"), (p["length"] * 4).cast("int"))
    more = [] if not with_ids else ["ids"]
    made = F.transform(pieces_of(F.col("first"), F.col("n"), length), lambda p: let(cut_out(p), lambda b: F.struct(p["start"].alias("start"), p["length"].alias("length"), F.crc32(b).alias("ids_crc32"), p["sequence_id"].alias("sequence_id"), p["offset"].alias("offset"), *([b.alias("ids")] if with_ids else []))))
    flat = at.select("doc_id", F.col("n").alias("doc_tokens"), made.alias("p")).select("doc_id", "doc_tokens", F.explode("p").alias("p"))
    return flat.select("doc_id", "p.start", "p.length", "p.ids_crc32", "doc_tokens", "p.sequence_id", "p.offset", *(f"p.{c}" for c in more))


def sequences(pieces: DataFrame, length: int = LENGTH, pad: int = END) -> DataFrame:
    """sequence_id, input ids (``length`` of them; fewer at a power of two), and where documents begin, from pieces with ids.

    A group is one sequence: ``length`` ids at most.
    """
    whole = pieces.groupBy("sequence_id").agg(F.array_sort(F.collect_list(F.struct("offset", "doc_id", "length", F.hex("ids").alias("ids")))).alias("p"))
    n = F.aggregate("p", F.lit(0).cast("bigint"), lambda a, x: a + x["length"])
    full = F.when(F.log2(n.cast("double")) == F.floor(F.log2(n.cast("double"))), n).otherwise(F.lit(length))
    padding = F.hex(F.lit(pad.to_bytes(4, "little")))
    return whole.select("sequence_id", n.alias("n"), F.unhex(F.concat(F.array_join(F.transform("p", lambda x: x["ids"]), ""), F.repeat(padding, (full - n).cast("int")))).alias("ids"), F.transform("p", lambda x: F.struct(x["doc_id"].alias("doc_id"), x["offset"].alias("offset"))).alias("documents"))
