"""Helpers that several operators share."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: ``spark.checkpoint.dir``; where that is unset and all runs in one process, a folder of our own."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not re.match(r"local($|\[)", sc.master):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="shared_"))
    return spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Materialise a narrow frame reliably and forget how it was made."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def written(df: DataFrame, name: str) -> DataFrame:
    """Materialise a wide frame as a compressed table in the shared folder and read it back."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def numbered(docs: DataFrame, name: str = "row") -> DataFrame:
    """docs with each row's place, which is the same in every scan however its files are split: a struct of file and row number.

    A frame that is more than columns and filters of one table of Parquet files is written first.
    """

    def plain(plan) -> bool:  # noqa: ANN001
        kind, below = plan.getClass().getSimpleName(), plan.children()
        if below.isEmpty():
            return kind == "LogicalRelation" and "parquet" in plan.relation().toString().lower()
        return kind in ("Project", "Filter", "SubqueryAlias", "View") and plain(below.head())

    if not plain(docs._jdf.queryExecution().analyzed()):
        docs = written(docs, "rows")
    return docs.withColumn(name, F.struct(F.xxhash64("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("at")))


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of a value that is computed once a row, however often ``body`` names it."""
    return F.element_at(F.transform(F.array(value), body), 1)


def documents(df: DataFrame, *more: str) -> DataFrame:
    """doc_id and text (null text: empty) and the named columns; whatever else the input has is left out."""
    return df.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), *more)
