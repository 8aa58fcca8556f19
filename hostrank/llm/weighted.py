"""Document fingerprints by consistent weighted sampling: gamma-based samples whose collision rate is the generalised Jaccard
similarity of two documents' weighted terms.

For a term of weight w and sample i, hashes give r and c from Gamma(2, 1) and b from [0, 1); t = floor(ln w / r + b), and the
term with the least ln c - r (t - b + 1) is the sample, as the pair (term, t). A sample is kept as a number whose high
bits order by that value and whose low bits name the pair, so that a fingerprint is a row of minima: sums of partial
results, all in generated code, and no rows are gathered.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.llm.common import cut

SAMPLES = 32
#: Text without a word has this in place of each sample.
NONE = "00000000"


def gamma(h: Column) -> Column:
    """Gamma(2, 1) from the low 42 bits of a hash: the sum of two Exp(1)."""
    unit = lambda shift: F.shiftrightunsigned(h, shift).bitwiseAND(F.lit((1 << 21) - 1)) + F.lit(0.5)
    return -F.log(unit(0) * unit(21) * F.lit(2.0**-42))


def sample(term: Column, log_weight: Column, i: int) -> Column:
    """Order of the term for sample i in the high bits (smaller comes first), the name of (term, t) in the low 32."""
    h1, h2 = F.xxhash64(term, F.lit(2 * i)), F.xxhash64(term, F.lit(2 * i + 1))
    r = gamma(h1)
    b = F.shiftrightunsigned(h1, 42) * F.lit(2.0**-22)
    t = F.floor(log_weight / r + b)
    order = ((F.log(gamma(h2)) - r * (t - b + F.lit(1.0))) * F.lit(float(1 << 20))).cast("bigint")
    name = (F.shiftrightunsigned(h2, 32) + t * F.lit(0x9E3779B1)).bitwiseAND(F.lit(0xFFFFFFFF))
    return F.shiftleft(order, 32) + name


def fingerprints(texts: DataFrame, keys: list[str], samples: int = SAMPLES) -> DataFrame:
    """keys, fingerprint (8 hex digits a sample) from keys and text; words at white space, weighted by their number.

    Rows of one key must stand in one partition already if no exchange is wanted. Keys whose text has no word are not in the result.
    """
    word = texts.select(*keys, F.explode(F.split("text", r"[\x20\x09-\x0D]+")).alias("w")).filter(F.col("w") != "")
    term = word.select(*keys, F.xxhash64("w").alias("term")).groupBy(*keys, "term").agg(F.log(F.count("*").cast("double")).alias("log_weight"))
    least = term.groupBy(*keys).agg(*(F.min(sample(F.col("term"), F.col("log_weight"), i)).alias(f"s{i}") for i in range(samples)))
    shown = F.concat(*(F.lpad(F.lower(F.hex(F.col(f"s{i}").bitwiseAND(F.lit(0xFFFFFFFF)))), 8, "0") for i in range(samples)))
    return least.select(*keys, shown.alias("fingerprint"))


def likeness(a: Column, b: Column, samples: int = SAMPLES) -> Column:
    """Share of equal samples."""
    same = [F.when(F.substring(a, 8 * i + 1, 8) == F.substring(b, 8 * i + 1, 8), 1.0).otherwise(0.0) for i in range(samples)]
    return sum(same[1:], same[0]) / F.lit(float(samples))


def keyed(docs: DataFrame) -> DataFrame:
    """id and salt, which together name a document (its doc_id and text), none (whether doc_id is null) and text."""
    text = F.coalesce("text", F.lit(""))
    return docs.select(F.coalesce("doc_id", F.lit(0)).cast("bigint").alias("id"), F.xxhash64(F.col("doc_id").isNull(), text).alias("salt"), F.col("doc_id").isNull().alias("none"), text.alias("text"))


def neighbours(docs: DataFrame) -> DataFrame:
    """id, salt, none, n_chars, copies (equal rows) and the id and salt of the next document, descending doc_id, nulls last; the last's is the first.

    Ids are range-partitioned and numbered by partition; only each partition's ends are looked at together.
    """
    one = docs.groupBy("id", "salt", "none").agg(F.count("*").alias("copies"), F.first(F.length("text")).alias("n_chars"))
    order = ["none", F.desc("id"), "salt"]
    one = cut(one.repartitionByRange(*order).withColumn("part", F.spark_partition_id()))
    me = F.struct("id", "salt", "n_chars")
    w = W.partitionBy("part").orderBy(*order)
    inner = one.withColumn("next", F.lead(me).over(w)).withColumn("previous", F.lag(me).over(w))
    key = F.struct("none", (-F.col("id")).alias("down"), "salt")
    ends = one.groupBy("part").agg(F.min_by(me, key).alias("head"), F.max_by(me, key).alias("tail"))
    line = W.orderBy("part")
    all_of = W.partitionBy()
    ends = ends.select("part", F.coalesce(F.lead("head").over(line), F.min_by("head", "part").over(all_of)).alias("after"), F.coalesce(F.lag("tail").over(line), F.max_by("tail", "part").over(all_of)).alias("before"))
    both = inner.join(ends, "part")
    return both.select("id", "salt", "none", "n_chars", "copies", F.coalesce("next", "after").alias("next"), F.coalesce("previous", "before").alias("previous"))


def edited(docs: DataFrame) -> DataFrame:
    """id, salt, doc_id, n_chars, copies, text, edited, next: each document's last half replaced by the start of the next one.

    Each document is dealt out once by its key, and once more the part that the one before it needs: both sides of the
    last join read the same exchange. Equal rows (doc_id and text) count as one document and give one row, with their
    number.
    """
    line = cut(neighbours(keyed(docs)))
    # one of equal rows stands for all: each partition leaves out its own before it deals the others
    first = F.row_number().over(W.partitionBy("id", "salt").orderBy("id"))
    one = keyed(docs).select("id", "salt", "text").withColumn("turn", first).filter("turn = 1").drop("turn")
    whole = one.join(line.hint("merge"), ["id", "salt"])
    give = whole.filter("previous.n_chars >= 2").select(F.col("previous.id").alias("id"), F.col("previous.salt").alias("salt"), F.col("text").substr(F.lit(1), F.floor(F.col("previous.n_chars") / 2).cast("int")).alias("start"))
    half = F.floor(F.col("n_chars") / 2).cast("int")
    both = F.concat(F.col("text").substr(F.lit(1), F.col("n_chars") - half), F.when(half > 0, F.coalesce("start", F.lit(""))).otherwise(""))
    pair = whole.join(give.hint("merge"), ["id", "salt"], "left")
    return pair.select("id", "salt", F.when(~F.col("none"), F.col("id")).alias("doc_id"), F.col("n_chars").cast("bigint").alias("n_chars"), "copies", "text", both.alias("edited"), "next")


def compared(docs: DataFrame, samples: int = SAMPLES) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next; a row for each row of docs.

    A null text is empty; a text without words has the same sample everywhere, equal to that of another such text. With one
    document, the next one is itself.
    """
    pair = edited(docs)
    two = pair.select("id", "salt", F.explode(F.array(F.struct(F.lit(0).alias("which"), F.col("text")), F.struct(F.lit(1).alias("which"), F.col("edited").alias("text")))).alias("x")).select("id", "salt", "x.*")
    prints = fingerprints(two, ["id", "salt", "which"], samples)
    prints = prints.groupBy("id", "salt").agg(F.max(F.when(F.col("which") == 0, F.col("fingerprint"))).alias("own"), F.max(F.when(F.col("which") == 1, F.col("fingerprint"))).alias("new"))
    plain = pair.select("id", "salt", "doc_id", "n_chars", "copies", F.sha2("edited", 256).alias("edited_sha256"), F.col("next.id").alias("next_id"), F.col("next.salt").alias("next_salt"))
    none = F.lit(NONE * samples)
    all_of = cut(plain.join(prints, ["id", "salt"], "left").withColumns({"own": F.coalesce("own", none), "new": F.coalesce("new", none)}))
    other = all_of.select(F.col("id").alias("next_id"), F.col("salt").alias("next_salt"), F.col("own").alias("next_own"))
    out = all_of.join(other, ["next_id", "next_salt"]).withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies"))))
    return out.select("doc_id", "n_chars", "edited_sha256", F.col("own").alias("fingerprint"), F.col("new").alias("edited_fingerprint"), likeness(F.col("own"), F.col("new"), samples).alias("near_edited"), likeness(F.col("own"), F.col("next_own"), samples).alias("near_next"))
