"""Readers and writers: the given tables, and graphs and events in common formats."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import TimestampNTZType

from netcorr import schema


def load(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    """A given table; zone-less times become timestamps."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if columns:
        df = df.select(*columns)
    for f in df.schema.fields:
        if isinstance(f.dataType, TimestampNTZType):
            df = df.withColumn(f.name, F.col(f.name).cast("timestamp"))
    return df


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", graph_id: str | None = None, **options) -> DataFrame:
    """Edges from parquet, orc, json, csv or tsv with columns src, dst[, weight][, graph_id]."""
    reader = spark.read.options(**({"header": "true", "sep": "\t" if fmt == "tsv" else ","} if fmt in ("csv", "tsv") else {}) | options)
    df = reader.format("csv" if fmt == "tsv" else fmt).load(path)
    weight = F.col("weight").cast("double") if "weight" in df.columns else F.lit(1.0)
    name = F.col("graph_id") if "graph_id" in df.columns else F.lit(graph_id)
    return df.select(name.cast("string").alias("graph_id"), F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), weight.alias("weight"))


def read_occurrences(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> DataFrame:
    """Occurrences with columns event, node[, first_ts]."""
    reader = spark.read.options(**({"header": "true"} if fmt == "csv" else {}) | options)
    df = reader.format(fmt).load(path)
    ts = F.col("first_ts").cast("timestamp") if "first_ts" in df.columns else F.lit(None).cast("timestamp")
    return df.select(F.col("event").cast("string").alias("event"), F.col("node").cast("long").alias("node"), ts.alias("first_ts"))


def write_table(df: DataFrame, path: str, fmt: str = "parquet", partition_by: tuple[str, ...] = (), mode: str = "error") -> None:
    df.write.mode(mode).partitionBy(*partition_by).format(fmt).save(path) if partition_by else df.write.mode(mode).format(fmt).save(path)


def save_bucketed(df: DataFrame, table: str, key: str = "node", buckets: int = 64) -> DataFrame:
    """A catalog table bucketed and sorted by key, so that later joins on the key need no exchange of it."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)
    return df.sparkSession.table(table)


def event_stream(spark: SparkSession, path: str, files_a_batch: int = 1) -> DataFrame:
    """A directory of event files as a stream."""
    return spark.readStream.schema(schema.EVENT_STREAM).option("maxFilesPerTrigger", files_a_batch).parquet(path)


def register_views(spark: SparkSession, **frames: DataFrame) -> None:
    """Temporary views, for example graph_edges, occurrences, null_background, event_scores."""
    for name, df in frames.items():
        df.createOrReplaceTempView(name)
