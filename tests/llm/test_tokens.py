"""Packing, coding, languages, fingerprints and mixing."""

import hashlib
import json
import random
import re
import zlib
from collections import Counter

import numpy as np
from hostrank import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from hostrank.llm import codec, languages, mixing, packing, tokens, weighted

from .helpers import crowded, long_text, odd, rows

BYTE, WORD = _tokenizer_assets.path("byte_bpe_50k.json"), _tokenizer_assets.path("word_bpe_49k.json")
ODD = ["a  b\n\n c\t d <|endoftext|> x", "  lead", " ", "", "trail \n", "it's 's \ufdfa  \u00e9 x y\u00a0 z", "foo<|endoftext|> bar", "\u03a3\u0391\u03a3  \u03a3", "\u00e9 \u0301x", "\x1c \x85 \u2028 a", "1234567 89", "\U0001f600\U0001f600"]


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(max_size=40) | st.text(alphabet="ab \n\t'1\u00e9\u03a3.", max_size=40), max_size=4))
def test_ids_are_the_tokenizers(texts):
    from tokenizers import Tokenizer

    texts = [t.encode("utf-8", "ignore").decode() for t in texts] + ODD[:3]
    for path in (BYTE, WORD):
        tok = tokens.coder(path, plain=True).tokenizer
        for plain in (False, True):
            got = tokens.coder(path, plain).encode(texts)
            assert [np.frombuffer(b, "<u4").tolist() for b in got] == [tok.encode(t, add_special_tokens=False).ids for t in texts]
    assert isinstance(tok, Tokenizer)


def test_latin_words_are_the_tokenizers():
    r = random.Random(5)
    letters = "aA zZ09'sS'tT'r'e'LLvemd.,;<|>\u00e9\u0130\u00df \x1c\t\n\x7f_-^\u00c0\u00d7\u00f7\u00ff\u00aa\u00ba\u00b5\u00b2\u00bd\u00bf\u00ab\u00e6\u00c5\xa0\xad\x85"
    texts = ["".join(r.choice(letters) for _ in range(r.randrange(60))) for _ in range(3000)]
    texts += ["DON'T you'LL it's 'sam 's's x<|y a<b|c 12ab3 a1's", "a" * 30_000, "'" * 500, "aB'" * 4000]
    c = tokens.coder(WORD)
    assert isinstance(c, tokens.WordCoder)
    want = [np.array(e.ids, "<u4").tobytes() for e in c.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]
    assert c.encode(texts) == want == c.encode(texts)
    vocab = [t.removesuffix("</w>") for t in json.load(open(WORD))["model"]["vocab"] if t.isascii()]
    words = [a + b for a, b in zip(vocab, r.choices(vocab, k=len(vocab)))] + ["".join(r.choices("etaoinshrdlucmfwypvbgkjqxz", k=r.randrange(1, 25))) for _ in range(20_000)]
    want = [np.array(e.ids, "<u4").tobytes() for e in c.tokenizer.encode_batch_fast(vocab + words, add_special_tokens=False)]
    assert c.encode(vocab + words) == want


def test_generations_turn(monkeypatch):
    monkeypatch.setattr(tokens, "GENERATION", 10)
    c = tokens.SegmentCoder(WORD)
    texts = [f"word{i} again{i % 7} " + "l" * 60 for i in range(40)]
    assert [c.encode([t])[0] for t in texts] == c.encode(texts)
    assert len(c.old) <= 200


def test_byte_alphabet_is_the_files():
    vocab = json.load(open(BYTE))["model"]["vocab"]
    assert set(tokens.byte_alphabet()) <= set(vocab) and len(set(tokens.byte_alphabet())) == 256


def test_pieces(spark):
    from tokenizers import Tokenizer

    docs = odd(spark).withColumn("doc_id", F.monotonically_increasing_id()).unionByName(spark.createDataFrame([(10**10, long_text(9000), None, None, None)], odd(spark).schema))
    text = {r.doc_id: r.text or "" for r in docs.collect()}
    ids = {k: np.array(Tokenizer.from_file(BYTE).encode(t, add_special_tokens=False).ids + [0], "<u4") for k, t in text.items()}
    docs = docs.checkpoint()
    got = packing.pack(crowded(docs), BYTE, 64, with_ids=True).cache()
    for r in got.collect():
        own = ids[r.doc_id]
        assert r.doc_tokens == len(own) and r.ids_crc32 == zlib.crc32(own[r.start : r.start + r.length].tobytes())
        assert r.ids == own[r.start : r.start + r.length].tobytes()
    pieces = got.collect()
    for k, own in ids.items():
        mine = sorted((r.start, r.length) for r in pieces if r.doc_id == k)
        assert mine[0][0] == 0 and all(a + n == b for (a, n), (b, _) in zip(mine, mine[1:])) and sum(mine[-1]) == len(own)
    seqs = {}
    for r in pieces:
        seqs.setdefault(r.sequence_id, []).append((r.offset, r.length))
    assert sorted(seqs) == list(range(len(seqs)))
    sizes = []
    for k in sorted(seqs):
        at = 0
        for o, n in sorted(seqs[k]):
            assert o == at
            at += n
        sizes.append(at)
    assert all(s == 64 for s in sizes[:-1])
    whole = packing.sequences(got, 64).orderBy("sequence_id").collect()
    assert [r.n for r in whole] == sizes
    assert all(len(r.ids) == 4 * (64 if r.n & (r.n - 1) else r.n) for r in whole)
    assert packing.pack(odd(spark).limit(0), BYTE).count() == 0


@pytest.mark.parametrize("n", [0, 1, 5, 300, 3000, 70_000])
def test_blocks_round_trip(n):
    rng = np.random.default_rng(n)
    for ids in (rng.integers(0, 50_000, n), np.minimum(rng.zipf(1.3, n), 49_000), np.zeros(n), np.arange(n) % 7, rng.integers(0, 2**32 - 1, n), np.arange(n) * 50):
        alphabet, words = codec.encoded(ids.astype("<u4"))
        assert (codec.decoded(alphabet, words, n) == ids).all()


def test_large_alphabets_round_trip(monkeypatch):
    ids = np.random.default_rng(3).integers(0, 1 << 22, 600_000).astype("<u4")
    assert codec.encoded(ids)[0] == b""
    for most in (codec.MOST_IDS, 1 << 20):
        monkeypatch.setattr(codec, "MOST_IDS", most)
        part = ids if most == codec.MOST_IDS else ids[:100_000]
        assert (codec.decoded(*codec.encoded(part), len(part)) == part).all()


def test_mixture_is_better_than_its_parts():
    """Below the order-0 entropy where ids follow each other, near it where they don't."""
    rng = np.random.default_rng(4)
    free = np.minimum(rng.zipf(1.5, 200_000), 3000)
    p = np.bincount(free) / len(free)
    entropy = -(p[p > 0] * np.log2(p[p > 0])).sum()
    bits = lambda ids: 8 * sum(map(len, codec.encoded(ids.astype("<u4")))) / len(ids)
    assert bits(free) < entropy + 0.35
    assert bits(np.tile(rng.permutation(3000), 60)) < 1 < np.log2(3000)


def test_weights_and_shares_cover_the_range():
    m = codec.Mixture(900, 64)
    rng = np.random.default_rng(5)
    for _ in range(40):
        m.predict()
        v = rng.integers(0, 1 << m.total_bits, 64)
        x = m.named(v, np.repeat(np.arange(900), m.share))
        begin, size = m.interval(x)
        assert ((begin <= v) & (v < begin + size)).all()
        assert (m.weight0 + (m.bump1 + m.bump2 >> m.bits) == 1 << codec.WEIGHT_BITS).all() and m.weight0.min() > 0 and m.share.min() > 0
        m.learn(np.minimum(x, 5))
        m.refreshed(np.zeros((64, 64), "i8"), 0)


def test_files(spark, monkeypatch):
    from tokenizers import Tokenizer

    monkeypatch.setattr(codec, "BLOCK", 64)
    docs = odd(spark).unionByName(spark.createDataFrame([(7, long_text(3000), None, None, None)], odd(spark).schema))
    tok = Tokenizer.from_file(WORD)
    own = lambda t: np.array(tok.encode(t or "", add_special_tokens=False).ids + [2], "<u4")
    want = Counter((r.doc_id, len(own(r.text)), zlib.crc32(own(r.text).tobytes())) for r in docs.collect())
    got = codec.round_trip(crowded(docs), WORD).collect()
    assert Counter((r.doc_id, r.n_tokens, r.ids_crc32) for r in got) == want
    at = 0
    for r in sorted(got, key=lambda r: r.start):
        assert r.start == at
        at += r.n_tokens
    order = [r.doc_id for r in sorted(got, key=lambda r: r.start)]
    assert order == sorted((x for x in order if x is not None)) + [None]
    assert codec.round_trip(docs.limit(0), WORD).count() == 0


def test_damage_is_seen(spark, tmp_path):
    codec.write(odd(spark), WORD, str(tmp_path / "f"))
    files = spark.read.schema(codec.SCHEMA).parquet(str(tmp_path / "f"))
    broken = files.withColumn("crc32", F.when(F.col("block") == 0, F.col("crc32") + 1).otherwise(F.col("crc32")))
    with pytest.raises(Exception, match="damaged"):
        codec.read(broken).collect()


def test_a_block_is_read_alone(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(codec, "BLOCK", 8)
    codec.write(odd(spark), WORD, str(tmp_path / "g"))
    files = spark.read.schema(codec.SCHEMA).parquet(str(tmp_path / "g")).orderBy("file", "block")
    rows = files.collect()
    assert len(rows) > 3
    for r in rows:
        ids = codec.decoded(r.alphabet, r.words, r.n)
        assert zlib.crc32(ids.astype("<u4").tobytes()) == r.crc32 and sum(r.doc_lengths) == r.n


def plain_grams(text):
    """Runs of three of a text's letters and the edges of its words, around a letter."""
    c = re.sub("\0+", "\0", "\0" + "".join(x if x.isalpha() else "\0" for x in (text or "").lower()) + "\0")
    return [c[i : i + 3] for i in range(len(c) - 2) if c[i + 1] != "\0"]


def test_decisions_equal_exact_sets(spark, sf):
    """Without a filter: the language most of whose frequent n-grams a text has, and the same share of them."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang")
    learn = docs.filter(~languages.held_out())
    counts = {}
    for r in learn.collect():
        counts.setdefault(r.lang, Counter()).update(plain_grams(r.text))
    sets = {lang: {g for g, n in c.items() if n > languages.MIN_SHARE * sum(c.values())} for lang, c in counts.items() if lang}
    filters = languages.train(learn)
    assert filters.names == sorted(sets)
    extra = ["", None, "12 !!", "x", "a\u0301 \u00e9\u00e0 \U0001d4d0"]
    for text in [r.text for r in docs.collect()] + extra:
        own = plain_grams(text)
        share = {lang: sum(g in s for g in own) / len(own) for lang, s in sets.items()} if own else {}
        lang, score, _ = filters.judge(text)
        if not own:
            assert (lang, score) == (languages.UNKNOWN, 0.0)
            continue
        first = max(share.values())
        assert abs(score - first) < 0.02 and share[lang] >= first - 0.02


def test_languages(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    got = languages.identify(d).join(d.select("doc_id", "lang", "text"), "doc_id").collect()
    held = [r for r in got if r.held_out]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in got)
    assert np.mean([r.lang == r.lang_pred for r in held]) > 0.97
    assert all(0 <= r.score <= 1 for r in got)


def test_languages_take_odd_rows(spark):
    got = languages.identify(crowded(odd(spark)))
    assert got.count() == odd(spark).count()
    und = {r.doc_id for r in got.filter("lang_pred = 'und'").collect()}
    assert {2, 3, 4} <= und
    assert languages.identify(odd(spark).limit(0)).count() == 0
    none = odd(spark).withColumn("lang", F.lit(None).cast("string"))
    assert {r.lang_pred for r in languages.identify(none).collect()} == {"und"}


def test_filters_correct_false_positives():
    f = languages.Filters(["x", "y"], np.zeros((languages.SLOTS, 1), "u8"))
    f.masks[:, 0] = 2  # every n-gram hits y by chance
    f.masks[: languages.SLOTS // 4, 0] |= 1
    assert f.by_chance()[1] == 1.0
    name, score, _ = f.judge("some text of ordinary words")
    assert name == "x" or score == 0


def jaccard(a, b):
    a, b = Counter(a.split()), Counter(b.split())
    return sum((a & b).values()) / max(1, sum((a | b).values()))


def test_fingerprints(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    text = {r.doc_id: r.text for r in d.collect()}
    order = sorted(text, reverse=True)
    after = dict(zip(order, order[1:] + order[:1], strict=True))
    got = weighted.compared(d).collect()
    assert len(got) == len(text)
    off = []
    by_text = {}
    for r in got:
        t, h = text[r.doc_id], len(text[r.doc_id]) // 2
        new = t[: len(t) - h] + text[after[r.doc_id]][:h]
        assert r.n_chars == len(t) and r.edited_sha256 == hashlib.sha256(new.encode()).hexdigest()
        off += [r.near_edited - jaccard(t, new), r.near_next - jaccard(t, text[after[r.doc_id]])]
        assert by_text.setdefault(t, r.fingerprint) == r.fingerprint
    assert abs(np.mean(off)) < 0.03 and np.sqrt(np.mean(np.square(off))) < 0.15


def test_collision_rate_is_weighted_similarity(spark):
    a, b = "x " * 8 + "y " * 2 + "z", "x " * 4 + "y " * 6 + "w"
    d = spark.createDataFrame([(1, a), (2, b)], "k int, text string")
    f = {r.k: r.fingerprint for r in weighted.fingerprints(d, ["k"], 400).collect()}
    same = np.mean([f[1][8 * i : 8 * i + 8] == f[2][8 * i : 8 * i + 8] for i in range(400)])
    assert abs(same - jaccard(a, b)) < 0.08


def test_fingerprints_take_odd_rows(spark):
    got = weighted.compared(crowded(odd(spark))).collect()
    assert len(got) == odd(spark).count() and Counter(r.doc_id for r in got)[5] == 2
    assert {r.fingerprint for r in got if r.doc_id in (2, 3)} == {weighted.NONE * weighted.SAMPLES}
    one = weighted.compared(odd(spark).filter("doc_id = 1")).first()
    assert one.near_next == 1.0 and one.doc_id == 1
    assert weighted.compared(odd(spark).limit(0)).count() == 0
    big = spark.createDataFrame([(1, long_text()), (2, "short")], "doc_id long, text string")
    assert weighted.compared(big).count() == 2


def test_equal_rows_meet_once(spark):
    """Copies of a row and of its successor: no join makes more rows than there are different ones."""
    d = spark.createDataFrame([(2, "b c d e")] * 60 + [(1, "c d e f")] * 60, "doc_id long, text string")
    assert weighted.edited(d).count() == 2 and weighted.edited(d).agg(F.sum("copies")).first()[0] == 120
    got = weighted.compared(d).collect()
    assert Counter((r.doc_id, r.near_next) for r in got) == {(1, got[0].near_next): 60, (2, got[0].near_next): 60}


def water(sizes, weights=(3, 1, 2), share=1.5, most=2.0):
    names = sorted((s for s in sizes if s is not None)) + [s for s in sizes if s is None]
    w = {s: float(weights[i % 3]) for i, s in enumerate(names)}
    left, open_, out = share * sum(sizes.values()), set(names), {}
    while open_:
        total = sum(w[s] for s in open_)
        over = [s for s in open_ if left * w[s] / total >= most * sizes[s]]
        if not over:
            out |= {s: left * w[s] / total for s in open_}
            break
        for s in over:
            out[s] = most * sizes[s]
            left -= out[s]
            open_.discard(s)
    return out


def test_targets(spark):
    rng = random.Random(8)
    for _ in range(6):
        sizes = {f"s{i}": rng.choice([0, 1, 10, 1000, rng.randrange(5000)]) for i in range(rng.randrange(1, 9))} | {None: 40}
        got = {r.source: r.target for r in mixing.targets(spark.createDataFrame(list(sizes.items()), "source string, source_size long")).collect()}
        want = water(sizes)
        assert got.keys() == want.keys()
        assert all(got[k] == pytest.approx(want[k]) for k in want)


def test_mix(spark):
    rng = random.Random(9)
    data = [(i, rng.choice(["a", "a", "a", "b", "c", None]), rng.choice([0, 1, 7, rng.randrange(1, 400)])) for i in range(1500)] + [(3, "a", 50)] * 5
    d = spark.createDataFrame(data, "doc_id long, source string, size long")
    got = mixing.mix(crowded(d)).select("doc_id", "source", "size", "source_size", "target", "copies")
    taken = {}
    for r in got.collect():
        assert 0 <= r.copies <= 2
        t = taken.setdefault(r.source, [0, r.target, r.source_size])
        t[0] += r.copies * r.size
    assert got.count() == len(data)
    assert {k: v[2] for k, v in taken.items()} == {s: sum(x[2] for x in data if x[1] == s) for s in {x[1] for x in data}}
    assert all(abs(t - target) <= 0.02 * target for t, target, _ in taken.values())
    assert rows(got) == rows(mixing.mix(d.repartition(7)).select(*got.columns))
    assert mixing.mix(d.limit(0)).count() == 0
    named = d.withColumns({c: F.lit(c) for c in ("_name", "_block", "_source", "_place", "_base", "_offset", "doc", "n")})
    kept = mixing.mix(named)
    assert kept.columns == [*named.columns, "source_size", "target", "copies"] and kept.filter("_name <> '_name' or doc <> 'doc' or n <> 'n'").isEmpty()
    w = odd(spark).select("doc_id", "source", mixing.words(F.col("text")).alias("size"))
    assert mixing.mix(w).count() == odd(spark).count()
    assert [r.n for r in spark.createDataFrame([("a\u00a0b c",), ("",), (None,), (" \x0b\x1c ",)], "t string").select(mixing.words(F.col("t")).alias("n")).collect()] == [2, 0, 0, 1]
