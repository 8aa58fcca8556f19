"""The pipeline's stages on awkward rows, and as a whole."""

import pytest
from pyspark.sql import functions as F

import corpus_pipeline as P
from hostrank.llm import languages, secrets

from .helpers import DOCS, crowded, long_text, odd, rows, stored


def test_names_and_order():
    assert [n for n, _ in P.STAGES] == ["language", "near_duplicates", "linked_secrets", "mixture", "packed"]


@pytest.mark.parametrize("k", range(5))
def test_stages_take_odd_rows(spark, sf, tmp_path, k):
    name, stage = P.STAGES[k]
    docs = stored(crowded(odd(spark)), tmp_path, name)
    out = stage(spark, docs, sf)
    if k < 4:
        assert out.columns == P.COLUMNS
    assert stage(spark, stored(odd(spark).limit(0), tmp_path, f"{name}_none"), sf).count() == 0
    n = out.count()
    if name == "near_duplicates":
        assert n == odd(spark).count() - 2  # one of the equal rows, one of the empty texts
    if name == "linked_secrets":
        assert rows(out) == rows(docs.select(*P.COLUMNS).withColumn("n_chars", F.when(F.col("text").isNull(), F.col("n_chars")).otherwise(F.length("text"))))


@pytest.mark.parametrize("k", range(5))
def test_stages_take_long_texts(spark, sf, tmp_path, k):
    """A text of 400,000 words beside a short one: looked at as a whole by every stage."""
    name, stage = P.STAGES[k]
    long, short = long_text() + " token = deadbeefdeadbeefdeadbeef", "the cat sat on the mat and the dog lay by the door"
    d = spark.createDataFrame([(i, t, "en", "a", len(t)) for i, t in ((1, long), (2, short), (5, long + " more"))], DOCS)
    out = {}
    for r in stage(spark, stored(d, tmp_path, name), sf).collect():
        out.setdefault(r.doc_id, []).append(r)
    if name == "near_duplicates":
        assert set(out) == {1, 2} and out[1][0].text == long
    if name == "linked_secrets":
        assert out[1][0].text == long.replace("token = deadbeefdeadbeefdeadbeef", "[SECRET]") and out[2][0].text == short
    if name == "mixture":
        assert sum(map(len, out.values())) <= 6 and all(r.text in (long, short, long + " more") for rows_ in out.values() for r in rows_)
    if name == "packed":
        assert all(sum(r.length for r in own) == own[0].doc_tokens for own in out.values()) and out[1][0].doc_tokens > 400_000


def test_stages_do_what_they_say(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    kept = stored(P.language(spark, docs, sf), tmp_path, "a")
    gone = docs.join(kept.select("doc_id"), "doc_id", "left_anti")
    assert gone.filter(F.col("text").rlike(r"\p{L}{3}")).count() == 0 and kept.count() >= 0.95 * docs.count()
    one = stored(P.near_duplicates(spark, kept, sf), tmp_path, "b")
    assert one.select("text").distinct().count() == one.count() and one.count() < kept.count()
    clean = stored(P.linked_secrets(spark, one, sf), tmp_path, "c")
    assert clean.count() == one.count()
    again = secrets.scan(clean.select("doc_id", "text")).filter(F.exists("spans", lambda s: s["kind"] < 3))
    assert again.isEmpty()
    had = secrets.scan(one.select("doc_id", "text")).filter(F.size("spans") == 0).select("doc_id")
    same = one.join(had, "doc_id", "left_semi").select("doc_id", "text").exceptAll(clean.select("doc_id", "text"))
    assert same.isEmpty()
    mixed = stored(P.mixture(spark, clean, sf), tmp_path, "d")
    assert mixed.groupBy("doc_id").count().filter("count > 2").isEmpty()
    pieces = P.packed(spark, mixed, sf)
    assert pieces.agg(F.sum("length")).first()[0] == pieces.filter("start = 0").agg(F.sum("doc_tokens")).first()[0]


def test_foreign_texts_and_gibberish_go(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select(*P.COLUMNS)
    foreign = ["Il gatto dorme sulla sedia vicino alla finestra e guarda la pioggia", "Ala ma kota a kot ma psa i wszyscy mieszkają w małym domu nad rzeką", "Kissa istuu ikkunalla ja katsoo ulos kun sade lankeaa puutarhaan", "Кошка спит на стуле", "xqz vbnk wrtp zzxq kjhg"]
    more = spark.createDataFrame([(10**9 + i, t, None, "x", len(t)) for i, t in enumerate([*foreign, "the cat sat on the mat and the dog lay by the door of the house"])], docs.schema)
    kept = P.language(spark, stored(docs.unionByName(more), tmp_path, "foreign"), sf)
    assert [r.doc_id - 10**9 for r in kept.filter(f"doc_id >= {10**9}").collect()] == [len(foreign)]


def test_run(spark, sf):
    assert P.run(spark, sf).count() > 0 and P.ORACLE_SQL is None
    assert languages.UNKNOWN == "und"
