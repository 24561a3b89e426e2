"""Cutting lineage on storage that every executor shares."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The folder shared by driver and executors: ``spark.checkpoint.dir``.

    Only where the session names none (tests on one machine) a fresh local folder is set.
    """
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        if not spark.sparkContext._jsc.sc().getCheckpointDir().isDefined():
            spark.sparkContext.setCheckpointDir(named)
        return named
    set_before = spark.sparkContext._jsc.sc().getCheckpointDir()
    if set_before.isDefined():
        return set_before.get()
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("a cluster needs spark.checkpoint.dir: a folder that the driver and all executors share")
    own = tempfile.mkdtemp(prefix="netcorr-checkpoint-")
    spark.sparkContext.setCheckpointDir(own)
    return own


def cut(df: DataFrame) -> DataFrame:
    """Compute ``df`` now and keep it by a reliable checkpoint, which outlives lost executors."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def stored(df: DataFrame, label: str = "table") -> DataFrame:
    """As :func:`cut`, as compressed Parquet: for wide or large intermediate tables."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{label}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    # Nothing reads the shuffles behind it again; their files stay until the driver's collector has run.
    spark.sparkContext._jvm.System.gc()
    return spark.read.schema(df.schema).parquet(path)


def discard(df: DataFrame) -> None:
    """Delete a table that :func:`stored` has kept, once nothing will read it again."""
    spark = df.sparkSession
    for folder in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(folder)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def in_ranges(df: DataFrame, *order) -> DataFrame:
    """df, stored, with the range of the order that a row fell in (__range, ascending) and its place there from 0 (__place)."""
    sorted_ = df.orderBy(*order).withColumn("__range", F.spark_partition_id()).withColumn("__place", F.monotonically_increasing_id().bitwiseAND((1 << 33) - 1))
    return stored(sorted_, "ranges")


def numbered(df: DataFrame, out: str, *order) -> DataFrame:
    """df with each row's place, from 0, in an order that should tell all rows apart.

    Ranges of the order are sorted and numbered apart, and moved on by the rows of the ranges before: one small row a
    range reaches the driver, and no task sorts more than its range.
    """
    kept = in_ranges(df, *order)
    found = sorted((r[0], r[1]) for r in kept.groupBy("__range").count().collect())
    begins, total = [], 0
    for part, n in found:
        begins.append((part, total))
        total += n
    begin = df.sparkSession.createDataFrame(begins, "__range int, __begin long")
    return kept.join(F.broadcast(begin), "__range").withColumn(out, F.col("__begin") + F.col("__place")).drop("__range", "__place", "__begin")


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))
