"""Given tables, edge files, bucketed sinks, SQL views and event streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

EDGE = "src bigint, dst bigint, src_host string, dst_host string"
EVENTS = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"
TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def tables(spark: SparkSession, sf_dir: str) -> dict[str, DataFrame]:
    return {name: table(spark, sf_dir, name) for name in TABLES}


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet") -> DataFrame:
    """Edges from parquet, orc, json, csv (with header) or text (``src dst src_host dst_host`` by tabs)."""
    if fmt == "text":
        c = F.split("value", "\t")
        return spark.read.text(path).select(c[0].cast("bigint").alias("src"), c[1].cast("bigint").alias("dst"), c[2].alias("src_host"), c[3].alias("dst_host"))
    reader = spark.read.schema(EDGE)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def write_edges(links: DataFrame, path: str, fmt: str = "parquet") -> None:
    if fmt == "text":
        links.select(F.concat_ws("\t", F.col("src").cast("string"), F.col("dst").cast("string"), "src_host", "dst_host").alias("value")).write.text(path)
    else:
        writer = links.write.format(fmt)
        (writer.option("header", True) if fmt == "csv" else writer).save(path)


def save_graph(links: DataFrame, name: str, buckets: int = 64) -> None:
    """A table bucketed and sorted by source host: local ranks and refinement read it without an exchange."""
    links.write.bucketBy(buckets, "src_host").sortBy("src_host", "src").mode("overwrite").saveAsTable(name)


def save_by_host(scores: DataFrame, path: str) -> None:
    """Host-partitioned files; a host's new version replaces its folder alone."""
    scores.write.option("partitionOverwriteMode", "dynamic").mode("overwrite").partitionBy("host").parquet(path)


def register_views(spark: SparkSession, **frames: DataFrame) -> None:
    """Temporary views for SQL users: vertices, links, local_rank, host_rank and the like."""
    for name, df in frames.items():
        df.createOrReplaceTempView(name)


def stream_events(spark: SparkSession, folder: str, files_per_trigger: int = 1, pattern: str = "events*.parquet") -> DataFrame:
    """Events as a stream, with ts as an instant so that it can carry a watermark."""
    raw = spark.readStream.schema(EVENTS).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", pattern).parquet(folder)
    return raw.withColumn("ts", F.col("ts").cast("timestamp"))
