"""URL filter: host-suffix and path-prefix expressions, joined on short hash prefixes, confirmed by full digests.

The join's key is the first digits of a digest alone; rules of other expressions that share them come along and are left out
when the whole digests are compared.

A rule names a host and the start of a path; it fits that host and its subdomains. Each URL is expanded into the
expressions that some rule could equal (host suffixes of as many labels, path starts of as many characters, as rules
have), so one equi-join finds all rules that fit. The longest rule wins; of equally long ones, one that blocks.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: (host, path, verdict)
RULES = [("org", "/", "allow"), ("example.org", "/es/", "block"), ("example.org", "/en/1", "block"), ("com", "/fr/", "allow"), ("com", "/de/", "block")]
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Hex digits of a digest that are joined on first.
SHORT = 8
#: Parts into which the URLs of one expression are dealt where rules are too many to broadcast: ``org/`` fits a third of them.
SALTS = 8


def rules_frame(spark: SparkSession, rules: list[tuple[str, str, str]] = RULES) -> DataFrame:
    return spark.createDataFrame(rules, "host string, path string, verdict string")


def host_of(url: Column) -> Column:
    """What stands between the first ``://`` and ``/``, ``?``, ``#`` or the end, A-Z lower-cased; empty without ``://``."""
    return F.translate(F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1), UPPER, LOWER)


def path_of(url: Column) -> Column:
    """What follows the host up to ``?``, ``#`` or the end."""
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def digest(expression: Column) -> Column:
    return F.sha2(expression, 256)


def expressions(host: Column, path: Column, labels: list[int], lengths: list[int]) -> Column:
    """The URL's own host suffixes times its own path starts, of the given numbers of labels and characters."""
    parts = F.split(host, r"\.")
    fits = [F.when(F.size(parts) >= n, F.substring_index(host, ".", -n)) for n in labels]
    starts = [F.when(F.length(path) >= n, F.substring(path, 1, n)) for n in lengths]
    both = [F.concat(h, p) for h in fits for p in starts]
    return F.array_compact(F.array(*both)) if both else F.array().cast("array<string>")


def judge(pages: DataFrame, rules: DataFrame, default: str = "allow") -> DataFrame:
    """page_id, host, path, rule (host and path of the rule that decides, else null), verdict; one row for each row of pages.

    ``default`` is the verdict where no rule fits: also for a null or empty url and one without ``://``. Rules with a null
    are left out. Repeated rows give repeated results, other columns of ``pages`` are not read. The two sets of lengths
    come to the driver; they are bounded by the length of a URL, not by the number of rules.
    """
    rules = rules.select(F.translate("host", UPPER, LOWER).alias("host"), "path", "verdict").dropna()
    shape = rules.select(F.size(F.split("host", r"\.")).alias("labels"), F.length("path").alias("lengths")).distinct().collect()
    labels, lengths = sorted({r.labels for r in shape}), sorted({r.lengths for r in shape})
    salts = F.explode(F.array(*(F.lit(i) for i in range(SALTS))))
    known = rules.select(
        F.substring(digest(F.concat("host", "path")), 1, SHORT).alias("short"), digest(F.concat("host", "path")).alias("full"), salts.alias("salt"),
        F.struct(F.length(F.concat("host", "path")).alias("long"), (F.col("verdict") == "block").alias("blocks"), F.concat("host", "path").alias("rule"), "verdict").alias("found"),
    )
    urls = pages.select(F.monotonically_increasing_id().alias("row"), "page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    asked = urls.withColumn("expression", F.explode_outer(expressions(F.col("host"), F.col("path"), labels, lengths)))
    asked = asked.withColumn("asked", digest(F.col("expression"))).withColumn("short", F.substring("asked", 1, SHORT)).withColumn("salt", F.pmod("row", F.lit(SALTS)).cast("int"))
    hit = asked.join(known, ["short", "salt"], "left").withColumn("found", F.when(F.col("asked") == F.col("full"), F.col("found")))
    best = hit.groupBy("row").agg(*(F.first(c).alias(c) for c in ("page_id", "host", "path")), F.max("found").alias("found"))
    return best.select("page_id", "host", "path", F.col("found.rule").alias("rule"), F.coalesce("found.verdict", F.lit(default)).alias("verdict"))
