"""Token ids as files: a range coder driven by a mixture of id predictions of order 0 to 2.

Ids are cut into blocks at documents' ends. A block stands alone: it has its own alphabet, starts from untaught predictors,
and has a checksum, so any block is read without another. Inside a block the ids run in lanes, side by side; at each step
every lane codes one id by whole-array operations, and all lanes teach the same predictors:

* order 0: the shares of all ids of the block so far (taken anew after 1, 2, 4, ... and then every ``REFRESH`` steps);
* order 1 and order 2: the id that last followed the one id, or the two ids, before, each with a confidence.

The chance of an id is the weighted sum of what the three orders give it. The weights belong to the pair of confidences (and
whether orders 1 and 2 agree), and follow what each order contributed to the ids that came there. The sum is coded in one step: an id's
interval is its order-0 interval, widened where order 1 or 2 names it.
"""

from __future__ import annotations

from collections.abc import Iterator
from zlib import compress, crc32, decompress

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.llm.common import documents

#: A block ends with the first document that ends at so many ids or more.
BLOCK = 1 << 21
LANES = 2048
#: Steps of a lane at least, where a block has so many ids.
STEPS = 256
REFRESH = 32
#: Weights are learned anew after so many steps, and old counts fade by a 16th.
RELEARN = 4
#: Places of order 2, by a hash of the two ids before.
SLOTS_BITS = 18
#: Confidences of a prediction: 0 to 7.
LEVELS = 8
#: Bits of the order-0 shares for usual and for large alphabets, and of the weights.
SHARE_BITS, WIDE_BITS, WEIGHT_BITS = 18, 22, 9
#: Blocks with more different ids than this stand as they are.
MOST_IDS = 1 << 18
SCHEMA = "file int, block int, first bigint, n int, crc32 bigint, alphabet binary, words binary, doc_ids array<bigint>, doc_lengths array<bigint>"
U = np.uint64
#: Confidence by whether the prediction held (LEVELS or more) and the confidence before.
NEXT = np.array([c // 2 for c in range(LEVELS)] + [min(c + 1, LEVELS - 1) for c in range(LEVELS)], "i8")


class Mixture:
    """What all lanes of a block know: order-0 shares, the predictions of orders 1 and 2, and the weights of the three."""

    def __init__(self, ids: int, lanes: int):
        self.ids, self.bits = ids, SHARE_BITS if ids <= 1 << 14 else WIDE_BITS
        self.total_bits = self.bits + WEIGHT_BITS
        self.counts = np.zeros(ids, "i8")
        self.one, self.two = np.zeros(ids, "i8"), np.zeros(1 << SLOTS_BITS, "i8")
        self.before, self.last = np.zeros(lanes, "i8"), np.zeros(lanes, "i8")
        # for each pair of confidences, apart where both name one id: ids coded, and how much of them orders 1 and 2 have named
        level = np.arange(LEVELS * LEVELS * 2) >> 1
        sure1, sure2 = (level % LEVELS + 1) / (2 * LEVELS + 4), (level // LEVELS + 1) / (2 * LEVELS + 4)
        self.credit = 4 * np.stack([np.ones(len(level)), sure1, sure2])
        self.new = np.zeros_like(self.credit)
        self.step, self.due = 0, 1
        self.refresh()
        self.reweigh()

    def refresh(self) -> None:
        """Order-0 shares, none 0, which sum to 2 ** bits."""
        left = (1 << self.bits) - self.ids
        self.share = 1 + self.counts * left // max(int(self.counts.sum()), 1)
        top = int(np.argmax(self.counts))
        self.share[top] += (1 << self.bits) - int(self.share.sum())
        self.start = np.cumsum(self.share) - self.share

    def reweigh(self) -> None:
        """Each order's weight is its part in the chances that coded ids had: what it gave them, of all that they were given."""
        self.credit = self.credit * (15 / 16) + self.new
        self.new[:] = 0
        full = 1 << WEIGHT_BITS
        two = np.minimum((self.credit[2] / self.credit[0] * full).astype("i8"), full - 4)
        one = np.minimum((self.credit[1] / self.credit[0] * full).astype("i8"), full - 4 - two)
        self.weight0, self.bump1, self.bump2 = full - one - two, one << self.bits, two << self.bits

    def predict(self) -> None:
        self.at2 = ((self.before * 0x9E3779B1 + self.last * 0x85EBCA6B) >> 9) & ((1 << SLOTS_BITS) - 1)
        got1, got2 = self.one.take(self.last), self.two.take(self.at2)
        self.p1, self.p2, self.c1, self.c2 = got1 >> 3, got2 >> 3, got1 & 7, got2 & 7
        self.where = (self.c2 << 4) + (self.c1 << 1) + (self.p1 == self.p2)
        self.w0, self.b1, self.b2 = self.weight0.take(self.where), self.bump1.take(self.where), self.bump2.take(self.where)

    def interval(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Begin and size of each lane's id among 2 ** total_bits."""
        self.hit1, self.hit2 = x == self.p1, x == self.p2
        self.give1, self.give2 = self.b1 * self.hit1, self.b2 * self.hit2
        begin = self.start.take(x) * self.w0 + self.b1 * (self.p1 < x) + self.b2 * (self.p2 < x)
        self.size = self.share.take(x) * self.w0 + self.give1 + self.give2
        return begin.view("u8"), self.size.view("u8")

    def named(self, v: np.ndarray, table: np.ndarray) -> np.ndarray:
        """The id in whose interval each number of 2 ** total_bits lies. table: the id of each of the order-0 places."""
        p1, p2, w0, b1, b2 = self.p1, self.p2, self.w0, self.b1, self.b2
        same = p1 == p2
        past1 = v - self.start.take(p1) * w0 - b2 * (p2 < p1)
        past2 = v - self.start.take(p2) * w0 - b1 * (p1 < p2)
        is1 = past1.view("u8") < (self.share.take(p1) * w0 + b1).view("u8")
        is2 = past2.view("u8") < (self.share.take(p2) * w0 + b2 + b1 * same).view("u8")
        rest = (v - b1 * (past1 >= 0) - b2 * (past2 >= 0)) // w0
        return np.where(is2, p2, np.where(is1, p1, table.take(rest, mode="clip")))

    def learn(self, x: np.ndarray) -> None:
        """``interval`` of the same ids must have been asked before."""
        hit1, hit2 = self.hit1, self.hit2
        each, cells = 1.0 / self.size, self.new.shape[1]
        for k, part in enumerate((None, self.give1 * each, self.give2 * each)):
            self.new[k] += np.bincount(self.where, part, minlength=cells)
        for table, at, guess, sure, hit in ((self.one, self.last, self.p1, self.c1, hit1), (self.two, self.at2, self.p2, self.c2, hit2)):
            table[at] = (np.where(hit | (sure > 1), guess, x) << 3) + NEXT.take(sure + LEVELS * hit)
        self.before, self.last = self.last, x
        self.step += 1
        if self.step % RELEARN == 0:
            self.reweigh()

    def refreshed(self, lanes: np.ndarray, since: int) -> int:
        """Take up order 0 of the rows from ``since`` on if it is time; the row from which on it is to be next."""
        if self.step < self.due:
            return since
        self.counts += np.bincount(lanes[since : self.step].ravel(), minlength=self.ids)
        self.due = min(2 * self.due, self.due + REFRESH)
        self.refresh()
        return self.step


def shape_of(n: int) -> tuple[int, int]:
    """Lanes and steps of a block of n ids."""
    lanes = max(1, min(LANES, n // STEPS))
    steps = -(-n // lanes)
    return -(-n // steps), steps


def encoded(ids: np.ndarray) -> tuple[bytes, bytes]:
    """A block's alphabet and words. The alphabet is empty where the words are the ids themselves."""
    if len(ids) and int(ids.max()) < 1 << 22:
        found = np.flatnonzero(np.bincount(ids))
        place = np.zeros(int(found[-1]) + 1, "i4")
        place[found] = np.arange(len(found))
        place = place.take(ids)
    else:
        found, place = np.unique(ids, return_inverse=True)
    if not len(ids) or len(found) > MOST_IDS:
        return b"", ids.astype("<u4").tobytes()
    count, steps = shape_of(len(ids))
    lanes = np.zeros(count * steps, "i8")
    lanes[: len(ids)] = place
    lanes = np.ascontiguousarray(lanes.reshape(count, steps).T)
    model, lane = Mixture(len(found), count), np.arange(count)
    bits = U(model.total_bits)
    low, width = np.zeros(count, "u8"), np.full(count, 0xFFFFFFFFFFFFFFFF, "u8")
    # row 0 is for a carry out of the first words, which never comes
    words, at, since = np.zeros((steps // 3 + 64, count), "u8"), np.ones(count, "i8"), 0
    for t in range(steps):
        if t % 16 == 0 and int(at.max()) + 24 > len(words):
            words = np.concatenate([words, np.zeros_like(words)])
        x = lanes[t]
        model.predict()
        begin, size = model.interval(x)
        unit = width >> bits
        add = begin * unit
        low = low + add
        over = np.flatnonzero(low < add)
        if len(over):
            words[at[over] - 1, over] += U(1)
        width = unit * size
        out = np.flatnonzero(width < U(1 << 32))
        if len(out):
            words[at[out], out] = low[out] >> U(32)
            at[out] += 1
            low[out] <<= U(32)
            width[out] <<= U(32)
        model.learn(x)
        since = model.refreshed(lanes, since)
    # one more word names a number inside the last interval: the next multiple of 2 ** 32
    last = low + U(0xFFFFFFFF)
    over = np.flatnonzero(last < low)
    words[at[over] - 1, over] += U(1)
    words[at, lane] = last >> U(32)
    at += 1
    for k in range(int(at.max()), 0, -1):  # carries, from the last word to the first
        words[k - 1] += words[k] >> U(32)
    flat = (words & U(0xFFFFFFFF)).astype("<u4").T
    used = np.arange(len(words)) < at[:, None]
    used[:, 0] = False
    lengths = compress((at - 1).astype("<u4").tobytes(), 1)
    gaps = np.diff(found.astype("i8"), prepend=-1)
    return compress(gaps.astype("<u4").tobytes(), 6), len(lengths).to_bytes(4, "little") + lengths + flat[used].tobytes()


def decoded(alphabet: bytes, raw: bytes, n: int) -> np.ndarray:
    """The n ids of a block."""
    if not alphabet:
        return np.frombuffer(raw, "<u4")[:n]
    found = np.cumsum(np.frombuffer(decompress(alphabet), "<u4").astype("i8")) - 1
    count, steps = shape_of(n)
    head = 4 + int.from_bytes(raw[:4], "little")
    lengths = np.frombuffer(decompress(raw[4:head]), "<u4").astype("i8")
    words = np.zeros((count, int(lengths.max()) + 3), "u8")
    words[np.arange(words.shape[1]) < lengths[:, None]] = np.frombuffer(raw[head:], "<u4")
    words = np.ascontiguousarray(words.T)
    model = Mixture(len(found), count)
    bits, most = U(model.total_bits), U((1 << model.total_bits) - 1)
    code, width = words[0] << U(32) | words[1], np.full(count, 0xFFFFFFFFFFFFFFFF, "u8")
    at, out, since = np.full(count, 2), np.zeros((steps, count), "i8"), 0
    kind = "u2" if len(found) <= 1 << 16 else "u4"
    table = np.repeat(np.arange(len(found), dtype=kind), model.share)
    for t in range(steps):
        model.predict()
        unit = width >> bits
        x = model.named(np.minimum(code // unit, most).view("i8"), table)
        begin, size = model.interval(x)
        code = code - begin * unit
        width = unit * size
        short = np.flatnonzero(width < U(1 << 32))
        if len(short):
            code[short] = code[short] << U(32) | words[np.minimum(at[short], len(words) - 1), short]
            at[short] += 1
            width[short] <<= U(32)
        out[t] = x
        model.learn(x)
        was, since = since, model.refreshed(out, since)
        if since != was:
            table = np.repeat(np.arange(len(found), dtype=kind), model.share)
    return found.take(out.T.ravel()[:n]).astype("<u4")


def block_row(file: int, number: int, first: int, ids: np.ndarray, names: list, lengths: list):  # noqa: ANN201
    import pyarrow as pa

    alphabet, words = encoded(ids)
    one = lambda kind, x: pa.array([x], kind)
    cols = [one(pa.int32(), file), one(pa.int32(), number), one(pa.int64(), first), one(pa.int32(), len(ids)), one(pa.int64(), crc32(ids.astype("<u4").tobytes())), one(pa.binary(), alphabet), one(pa.binary(), words), one(pa.list_(pa.int64()), names), one(pa.list_(pa.int64()), lengths)]
    return pa.RecordBatch.from_arrays(cols, names=["file", "block", "first", "n", "crc32", "alphabet", "words", "doc_ids", "doc_lengths"])


def write(docs: DataFrame, path: str, out: str, end: int | None = 2) -> None:
    """Encode texts (null: empty), each with the end id, and write the files in ascending doc_id order (nulls last).

    Documents are range-partitioned by doc_id, equal ids by text; a partition is a file, a row a block of whole documents. A task
    holds the ids of one block: ``BLOCK`` and one document. Equal rows are separate documents. A file's rows: its number, block
    number, place of the first id in the file, number of ids, checksum, alphabet, words, and the documents with their lengths.
    """

    def run(batches: Iterator) -> Iterator:
        from pyspark import TaskContext

        from hostrank.llm.tokens import coder

        code, file = coder(path), TaskContext.get().partitionId()
        last = b"" if end is None else np.array([end], "<u4").tobytes()
        parts, names, lengths = [], [], []
        number = first = waiting = 0
        for batch in batches:
            for k in range(0, batch.num_rows, 64):
                some = batch.slice(k, 64)
                for name, ids in zip(some.column("doc_id").to_pylist(), code.encode(some.column("text").to_pylist()), strict=True):
                    parts += [ids, last]
                    names.append(name)
                    lengths.append((len(ids) + len(last)) // 4)
                    waiting += lengths[-1]
                    if waiting >= BLOCK:
                        yield block_row(file, number, first, np.frombuffer(b"".join(parts), "<u4"), names, lengths)
                        number, first, waiting = number + 1, first + waiting, 0
                        parts, names, lengths = [], [], []
        if names:
            yield block_row(file, number, first, np.frombuffer(b"".join(parts), "<u4"), names, lengths)

    tie = [F.col("doc_id").asc_nulls_last(), F.xxhash64("text")]
    documents(docs).repartitionByRange(*tie).sortWithinPartitions(*tie).mapInArrow(run, SCHEMA).write.parquet(out)


def read(files: DataFrame) -> DataFrame:
    """doc_id, start (ids of all documents before), n_tokens, ids_crc32 of every document in the files; each block's checksum is checked.

    Blocks are read where they lie, each by itself; only the files' totals (a number a file) are summed in one place and broadcast.
    """
    size = files.groupBy("file").agg(F.sum("n").alias("all"))
    base = size.select("file", F.coalesce(F.sum("all").over(W.orderBy("file").rowsBetween(W.unboundedPreceding, -1)), F.lit(0)).alias("base"))

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            for i in range(batch.num_rows):
                r = batch.slice(i, 1).to_pylist()[0]
                ids = decoded(r["alphabet"], r["words"], r["n"])
                raw = ids.astype("<u4").tobytes()
                if crc32(raw) != r["crc32"]:
                    raise ValueError(f"block {r['block']} of file {r['file']} is damaged")
                length = np.array(r["doc_lengths"], "i8")
                start = np.cumsum(length) - length
                sums = [crc32(raw[4 * a : 4 * (a + n)]) for a, n in zip(start.tolist(), length.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(sums), r["file"], "i4")), pa.array(r["doc_ids"], pa.int64()), pa.array(start + r["first"]), pa.array(length), pa.array(sums, pa.int64())], names=["file", "doc_id", "at", "n_tokens", "ids_crc32"])

    rows = files.select("file", "block", "first", "n", "crc32", "alphabet", "words", "doc_ids", "doc_lengths")
    told = rows.mapInArrow(run, "file int, doc_id bigint, at bigint, n_tokens bigint, ids_crc32 bigint")
    return told.join(F.broadcast(base), "file").select("doc_id", (F.col("base") + F.col("at")).alias("start"), "n_tokens", "ids_crc32")


def round_trip(docs: DataFrame, path: str, end: int | None = 2) -> DataFrame:
    """Write the files to the shared folder and read them."""
    import uuid

    from hostrank.llm.common import shared_dir

    spark = docs.sparkSession
    out = f"{shared_dir(spark)}/tokens-{uuid.uuid4().hex}"
    write(docs, path, out, end)
    return read(spark.read.schema(SCHEMA).parquet(out))
