"""Language ID by bit-sliced Bloom filters: one table of language masks answers for all languages at once.

Training keeps, for each language, the character n-grams that make up more than ``MIN_SHARE`` of its n-grams, and sets the
language's bit at ``HASHES`` places of the table for each. The masks at an n-gram's places, and-ed, name all languages that
hold it. A text's n-grams that hit a language, less what its slice's fill would hit by chance, decide.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


GRAM = 3
SLOTS = 1 << 18
HASHES = 4
MIN_SHARE = 5e-5
#: Training documents of a language at most (about so many, chosen by a hash of doc_id): the bound of the sample.
PER_LANGUAGE = 3000
#: Code points of text that are looked at together.
BLOCK = 1 << 20
UNKNOWN = "und"

_letters: list[np.ndarray] = []


def letters() -> np.ndarray:
    """For each code point whether it is a letter."""
    if not _letters:
        _letters.append(np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000))
    return _letters[0]


def code_points(text: str) -> np.ndarray:
    return np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), "<u4")


def grams(text: str) -> Iterator[np.ndarray]:
    """Hashes of the n-grams of a text's words, each word with its edges; a block of the text at a time."""
    points = code_points(text)
    for at in range(0, max(len(points), 1), BLOCK):
        part = points[at : at + BLOCK]
        isin = letters()[np.minimum(part, 0x10FFFF)]
        c = np.where(isin, part, 0).astype("u8")
        c = np.concatenate([[0], c[(c != 0) | np.concatenate([[True], c[:-1] != 0])], [0]]).astype("u8") if len(c) else c
        if len(c) < GRAM:
            continue
        h = np.zeros(len(c) - GRAM + 1, "u8")
        for k in range(GRAM):
            h = h * np.uint64(0x100000001B3) + c[k : len(c) - GRAM + 1 + k]
        middle = c[1 : len(c) - 1] != 0
        yield mixed(h[middle])


def mixed(h: np.ndarray) -> np.ndarray:
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)
    h = (h ^ (h >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


def slots(h: np.ndarray, k: int) -> np.ndarray:
    """The k-th place of each n-gram."""
    return ((h + np.uint64(k) * (h >> np.uint64(37) | np.uint64(1))) % np.uint64(SLOTS)).astype("i8")


@dataclass
class Filters:
    names: list[str]
    masks: np.ndarray  # SLOTS x words of 64 languages

    def by_chance(self) -> np.ndarray:
        """How often an n-gram that a language lacks hits it."""
        return np.array([(np.count_nonzero(self.masks[:, i // 64] >> np.uint64(i % 64) & np.uint64(1)) / SLOTS) ** HASHES for i in range(len(self.names))])

    def judge(self, text: str | None) -> tuple[str, float, float]:
        """Language, score (the share of n-grams that are its own, corrected) and lead over the second."""
        hits, n = np.zeros(len(self.names)), 0
        for h in grams(text or ""):
            held = self.masks[slots(h, 0)]
            for k in range(1, HASHES):
                held &= self.masks[slots(h, k)]
            hits += [np.count_nonzero(held[:, i // 64] & np.uint64(1 << i % 64)) for i in range(len(self.names))]
            n += len(h)
        if not n or not self.names:
            return UNKNOWN, 0.0, 0.0
        chance = self.chance if hasattr(self, "chance") else self.by_chance()
        self.chance = chance
        share = np.clip((hits / n - chance) / np.maximum(1 - chance, 1e-9), 0, 1)
        order = np.lexsort((np.arange(len(share)), -share))
        second = share[order[1]] if len(order) > 1 else 0.0
        return self.names[order[0]], float(share[order[0]]), float(share[order[0]] - second)


def train(docs: DataFrame, per_language: int = PER_LANGUAGE) -> Filters:
    """Filters from docs with doc_id, text and lang. The sample has about ``per_language`` documents of a language at most.

    Only the n-grams above ``MIN_SHARE`` come to the driver: 1 / MIN_SHARE a language at most.
    """
    labelled = docs.filter(F.col("lang").isNotNull())
    counts = {r.lang: r["n"] for r in labelled.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not counts:
        return Filters([], np.zeros((SLOTS, 1), "u8"))
    part = F.pmod(F.xxhash64("doc_id"), F.lit(1 << 30)) / float(1 << 30)
    most = F.create_map(*(F.lit(x) for lang, n in counts.items() for x in (lang, min(1.0, per_language / n))))
    sample = labelled.filter(part < most[F.col("lang")]).select("lang", F.coalesce("text", F.lit("")).alias("text"))

    def count(batches: Iterator) -> Iterator:
        import pandas as pd

        for batch in batches:
            for lang, own in batch.groupby("lang"):
                for k in range(0, len(own), 64):
                    h = [g for text in own["text"].iloc[k : k + 64] for g in grams(text)]
                    found, n = np.unique(np.concatenate(h), return_counts=True) if h else (np.zeros(0, "u8"), np.zeros(0, "i8"))
                    yield pd.DataFrame({"lang": lang, "gram": found.astype("i8"), "n": n})

    each = sample.mapInPandas(count, "lang string, gram bigint, n bigint").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    total = each.groupBy("lang").agg(F.sum("n").alias("all"))
    kept = each.join(F.broadcast(total), "lang").filter(F.col("n") > MIN_SHARE * F.col("all")).select("lang", "gram").toPandas()
    names = sorted(counts)
    masks = np.zeros((SLOTS, (len(names) + 63) // 64), "u8")
    for i, lang in enumerate(names):
        h = kept.loc[kept["lang"] == lang, "gram"].to_numpy("i8").view("u8")
        for k in range(HASHES):
            masks[slots(h, k), i // 64] |= np.uint64(1 << i % 64)
    return Filters(names, masks)


def predict(docs: DataFrame, filters: Filters, *keep: str) -> DataFrame:
    """doc_id, lang_pred, score, lead, for each row; with them the columns in ``keep`` (text as it was).

    ``und`` with score 0 where the text is null or has no letter.
    """
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(filters)
    cols = ["doc_id", *(c for c in keep if c != "doc_id")]
    frame = docs.select(*cols, *(["text"] if "text" not in cols else []))
    schema = ", ".join(f"`{c}` {t}" for c, t in frame.dtypes if c in cols) + ", lang_pred string, score double, lead double"

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            for k in range(0, batch.num_rows, 512):
                some = batch.slice(k, 512)
                judged = [shared.value.judge(t) for t in some.column("text").to_pylist()]
                out = [some.column(c) for c in cols]
                yield pa.RecordBatch.from_arrays([*out, pa.array([j[0] for j in judged], pa.string()), pa.array([j[1] for j in judged], pa.float64()), pa.array([j[2] for j in judged], pa.float64())], names=[*cols, "lang_pred", "score", "lead"])

    return frame.mapInArrow(run, schema)


def held_out(doc_id: str = "doc_id"):
    """Every fourth document by a checksum of its id; a null id is not held out, nor used for training."""
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 4 == 2, F.lit(False))


def identify(docs: DataFrame, per_language: int = PER_LANGUAGE) -> DataFrame:
    """doc_id, held_out, lang_pred, score, lead of every row: learned from the documents that are not held out, judged on text alone.

    Extra columns are left out; without labels every text is ``und``.
    """
    learn = docs.filter(F.col("doc_id").isNotNull() & ~held_out()).select("doc_id", "text", "lang")
    told = predict(docs.select("doc_id", "text"), train(learn, per_language))
    return told.select("doc_id", held_out().alias("held_out"), "lang_pred", "score", "lead")
