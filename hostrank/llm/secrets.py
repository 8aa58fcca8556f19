"""Secret scan: what is secret by itself, and weak parts of credentials that stand near their complement.

Base spans are reported as they stand. Weak parts (identifiers of an account, tokens that look random, endpoints) say
little alone: they are reported only where the parts of a credential meet, a secret within ``SCOPE`` characters of an
identifier or endpoint. Parts are dealt out by row and stretch of text, each to the stretches that it can reach, so the
interval join is an equi-join on (row, stretch) with running ends and starts inside: no pair is ever made, and no group
is larger than three stretches hold.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.llm.common import let, numbered

ASSIGN = r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
#: Kinds in the order that breaks ties of start; the first three are the base.
KINDS = ["assign", "access", "hex", "key", "id", "endpoint"]
ROLE = {"assign": "secret", "access": "id", "hex": "secret", "key": "secret", "id": "id", "endpoint": "endpoint"}
PATTERNS = {
    "assign": ASSIGN,
    "access": r"AKIA[A-Z0-9]{16,}",
    "hex": r"[0-9a-f]{24,}",
    # whole runs of 16 or more, with a capital, a small letter and a digit anywhere among them
    "key": r"(?<![A-Za-z0-9+/_-])(?=[A-Za-z+/_-]*+[0-9])(?=[a-z0-9+/_-]*+[A-Z])(?=[A-Z0-9+/_-]*+[a-z])[A-Za-z0-9+/_-]{16,}+",
    "id": r"""(?i:user_?name|user_?id|login|client_?id|account_?id|access_?key_?id)["']?\x20*+[:=]\x20*+["']?[A-Za-z0-9@._-]{3,}+""",
    "endpoint": r"""https?://[^\s"'<>]{4,}+|(?i:host|endpoint|server)["']?\x20*+[:=]\x20*+["']?[A-Za-z0-9._-]{4,}+|(?<![0-9.])(?:[0-9]{1,3}\.){3}[0-9]{1,3}(?::[0-9]{2,5})?(?![0-9.])""",
}
#: What every match of a kind holds: a quick test before the exact one.
HOLDS = {"assign": r"[:=]", "access": "AKIA", "hex": "[0-9a-f]{24}", "key": "[A-Za-z0-9+/_-]{16}", "id": r"[:=]", "endpoint": r"://|[0-9]\.[0-9]|[:=]"}
#: Characters between two parts at most.
SCOPE = 200
#: Lengths are summed in blocks of so many, so that a text of n matches costs n * (n / BLOCK + BLOCK) at most.
BLOCK = 256
PART = "array<struct<start:bigint,stop:bigint,kind:int>>"


def starts(lengths: Column) -> Column:
    """Sum of all that precede, for each element of an array."""
    sums = F.transform(F.sequence(F.lit(0), F.floor(F.size(lengths) / BLOCK).cast("int")), lambda b: total(F.slice(lengths, b * BLOCK + 1, BLOCK)))
    return let(sums, lambda s: F.transform(lengths, lambda _, i: total(F.slice(s, F.lit(1), F.floor(i / BLOCK).cast("int"))) + total(F.slice(lengths, F.floor(i / BLOCK).cast("int") * BLOCK + 1, i % BLOCK))))


def total(lengths: Column) -> Column:
    return F.aggregate(lengths, F.lit(0).cast("bigint"), lambda a, x: a + x)


def found(text: Column, kind: str) -> Column:
    """Leftmost non-overlapping matches of a kind as (start, stop, kind); positions count code points.

    The pieces between matches and the matches themselves give the positions, since they alternate.
    """
    pattern = PATTERNS[kind]
    matches = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    of = lambda a: F.transform(a, lambda x: F.length(x).cast("bigint"))
    kept = F.transform(F.regexp_extract_all(text, F.lit(pattern), F.lit(2)), lambda x: F.length(x) >= 6) if kind == "assign" else None

    def spans(gap: Column, long: Column) -> Column:
        begin = let(F.zip_with(F.slice(gap, F.lit(1), F.size(long)), long, lambda g, n: g + n), starts)
        at = F.transform(F.arrays_zip(begin.alias("b"), F.slice(gap, F.lit(1), F.size(long)).alias("g"), long.alias("n")), lambda x: F.struct((x["b"] + x["g"]).alias("start"), (x["b"] + x["g"] + x["n"]).alias("stop"), F.lit(KINDS.index(kind)).alias("kind")))
        if kept is None:
            return at
        return let(kept, lambda k: F.filter(at, lambda _, i: F.get(k, i)))

    whole = let(of(F.split(text, pattern, -1)), lambda gap: let(of(matches), lambda long: spans(gap, long)))
    return F.when(text.rlike(HOLDS[kind]) & text.rlike(pattern), whole).otherwise(F.array().cast(PART)).cast(PART)


def parts(docs: DataFrame, row: Column | None = None) -> DataFrame:
    """row, doc_id and all parts of each document's text; one row for each row. A null text is empty, and has no parts.

    ``row`` tells equal rows apart; without it, a number that holds in this plan alone.
    """
    text = F.coalesce("text", F.lit(""))
    row = F.monotonically_increasing_id() if row is None else row
    return docs.select(row.alias("row"), "doc_id", text.alias("text")).select("row", "doc_id", F.concat(*(found(F.col("text"), k) for k in KINDS)).alias("parts"))


def linked(found_parts: DataFrame, scope: int = SCOPE) -> DataFrame:
    """row, doc_id, spans: base parts and the weak parts that are linked, sorted by start and kind. One row for each row.

    Rows without parts (null and empty texts among them) have no spans. Parts at one place are told apart by their kinds; a weak part that overlaps a base one is
    covered and left out. A text of any length is dealt out by stretches.
    """
    part = found_parts.select("row", "doc_id", F.explode_outer("parts").alias("p")).select("row", "doc_id", "p.*")
    reach = F.sequence(F.floor(F.col("start") / scope) - 1, F.floor((F.col("stop") - 1) / scope) + 1)
    dealt = part.withColumn("stretch", F.explode_outer(reach))
    home = F.col("stretch").between(F.floor(F.col("start") / scope), F.floor((F.col("stop") - 1) / scope))
    order = W.partitionBy("row", "stretch").orderBy("start", "kind", "stop")
    before, after = order.rowsBetween(W.unboundedPreceding, W.currentRow), order.rowsBetween(W.currentRow, W.unboundedFollowing)
    base = F.col("kind") < 3
    role = F.element_at(F.array(*(F.lit(ROLE[k]) for k in KINDS)), F.col("kind") + 1)
    near = lambda what: (F.max(F.when(what, F.col("stop"))).over(before) >= F.col("start") - scope) | (F.min(F.when(what, F.col("start"))).over(after) <= F.col("stop") + scope)
    covered = F.coalesce(F.max(F.when(base, F.col("stop"))).over(before) > F.col("start"), F.lit(False)) | F.coalesce(F.min(F.when(base, F.col("start"))).over(after) < F.col("stop"), F.lit(False))
    told = dealt.select("row", "doc_id", "start", "stop", "kind", home.alias("home"), base.alias("base"), covered.alias("covered"), F.when(role == "secret", near(role != "secret")).otherwise(near(role == "secret")).alias("near"))
    keep = F.col("home") & (F.col("base") | (~F.col("covered") & F.coalesce("near", F.lit(False))))
    return told.groupBy("row").agg(F.first("doc_id").alias("doc_id"), F.array_sort(F.collect_set(F.when(keep, F.struct("start", "kind", "stop")))).alias("spans"))


def named(spans: Column) -> Column:
    """Spans as ``kind:start:end``, comma-joined."""
    kinds = F.array(*(F.lit(k) for k in KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(kinds, s["kind"] + 1), s["start"].cast("string"), s["stop"].cast("string"))), ",")


def scan(docs: DataFrame, scope: int = SCOPE) -> DataFrame:
    """One row for each row of docs: doc_id, spans (start, kind, stop); equal rows and null ids are rows of their own, other columns are not read."""
    return linked(parts(docs), scope).select("doc_id", "spans")


def redact(docs: DataFrame, mark: str = "[SECRET]", scope: int = SCOPE) -> DataFrame:
    """docs with each run of overlapping spans replaced by ``mark``; rows without spans (null and empty texts too) stay as they are.

    Rows are named by their places in the files, so both scans agree however they are split; docs that are no table of files
    are written first. Columns of docs called ``_row`` or ``spans`` are kept.
    """
    cols = docs.columns
    if {"_row", "spans"} & set(cols):
        renamed = docs.withColumnsRenamed({c: f"own{c}" for c in ("_row", "spans")})
        return redact(renamed, mark, scope).withColumnsRenamed({f"own{c}": c for c in ("_row", "spans")})
    rows = numbered(docs, "_row")
    spans = linked(parts(rows, F.col("_row")), scope).filter(F.size("spans") > 0).select(F.col("row").alias("_row"), "spans")
    text = F.coalesce("text", F.lit(""))
    # the text between the furthest stop so far and the next start, for each span; then what follows the last stop
    reach = lambda s: F.aggregate(s, F.lit(0).cast("bigint"), lambda a, x: F.greatest(a, x["stop"]))
    piece = F.transform("spans", lambda x, i: F.struct(reach(F.slice("spans", F.lit(1), i)).alias("from"), x["start"].alias("to"), i.alias("i")))
    shown = F.transform(piece, lambda p: F.when((p["i"] > 0) & (p["to"] <= p["from"]), F.lit("")).otherwise(F.concat(text.substr((p["from"] + 1).cast("int"), (p["to"] - p["from"]).cast("int")), F.lit(mark))))
    whole = F.concat(F.array_join(shown, ""), text.substr((reach(F.col("spans")) + 1).cast("int"), F.length(text)))
    out = rows.join(spans, "_row", "left")
    return out.withColumn("text", F.when(F.size("spans") > 0, whole).otherwise(F.col("text"))).select(*cols)
