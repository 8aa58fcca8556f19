"""Awkward rows that every operator must take."""

from pyspark.sql import functions as F

DOCS = "doc_id long, text string, lang string, source string, n_chars long"
#: null id, null text, null columns, empty, no letters, equal rows, one id twice, astral characters
ROWS = [
    (1, "the cat sat on the mat and the dog lay by the door of the house", "en", "a", 64),
    (2, "", "en", "a", 0),
    (3, None, None, None, None),
    (4, "12 34 !!", "en", "b", 8),
    (5, "le chat est sur la table et le chien dort devant la porte de la maison", "fr", "b", 70),
    (5, "le chat est sur la table et le chien dort devant la porte de la maison", "fr", "b", 70),
    (6, "one id, first text", "en", None, 18),
    (6, "one id, second text", "en", None, 19),
    (None, "a text without an id", "en", "c", 20),
    (8, "\U0001f600 \U0001d4d0\U0001d4d1 e\u0301 \x00 \ufeff tab\tnewline\n\r\n end  ", None, "\U0001f600", 30),
    (9, "token", "en", "a", 5),
]


def odd(spark):
    return spark.createDataFrame(ROWS, DOCS)


def long_text(n=400_000):
    return " ".join(f"w{i % 977}" for i in range(n))


def stored(df, tmp_path, name="docs"):
    """As read from files, which the stages expect."""
    path = str(tmp_path / name)
    df.write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def crowded(df):
    """With extra columns whose names operators use themselves."""
    for c in ("row", "_row", "size", "copies", "target", "source_size", "spans", "kind", "start", "host", "path", "rule", "verdict", "cid", "ids", "id", "salt", "which", "block", "part", "score", "lang_pred", "fingerprint"):
        if c not in df.columns:
            df = df.withColumn(c, F.lit("x"))
    return df


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=repr)
