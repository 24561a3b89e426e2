"""Joins in time: the row in force at a moment."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, by: str, at: str, since: str, values: list[str], width: int = 30 * 86_400) -> DataFrame:
    """left with the values of the right row of the same key that is in force: the latest whose ``since`` is not after ``at``.

    Time is cut into buckets of ``width`` seconds. Within a bucket a window finds the latest row; what a bucket inherits is
    looked up in one small row a bucket, so that a key with very many rows is spread over its buckets. Of right rows at one
    time the one of largest values counts. Left rows without a key, a time or a match have nulls; none is lost or doubled.
    """
    held = F.struct(F.col(since).cast("timestamp").alias("since"), *values)
    bucket = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (width * 1_000_000))
    usable = F.col(by).isNotNull() & F.col(at).isNotNull()
    known = right.where(F.col(by).isNotNull() & F.col(since).isNotNull()).select(F.col(by).alias("__by"), bucket(since).alias("__bucket"), held.alias("__held"))
    asked = left.where(usable).select(F.col(by).alias("__by"), bucket(at).alias("__bucket"), F.col(at).cast("timestamp").alias("__at"), F.struct(*left.columns).alias("__row"))
    # What holds at the begin of a bucket: the last row of those before.
    last = known.groupBy("__by", "__bucket").agg(F.max("__held").alias("__last"))
    grid = last.unionByName(asked.select("__by", "__bucket").distinct().withColumn("__last", F.lit(None).cast(last.schema["__last"].dataType)))
    grid = grid.groupBy("__by", "__bucket").agg(F.max("__last").alias("__last"))
    before = Window.partitionBy("__by").orderBy("__bucket").rowsBetween(Window.unboundedPreceding, -1)
    begin = grid.withColumn("__begin", F.last("__last", ignorenulls=True).over(before)).select("__by", "__bucket", "__begin").where("__begin is not null")
    rows = asked.withColumn("__held", F.lit(None).cast(known.schema["__held"].dataType)).unionByName(
        known.withColumn("__at", F.col("__held.since")).withColumn("__row", F.lit(None).cast(asked.schema["__row"].dataType))
    )
    # At one time right rows come first, by their values.
    order = Window.partitionBy("__by", "__bucket").orderBy("__at", F.col("__row").isNotNull(), "__held").rowsBetween(Window.unboundedPreceding, 0)
    found = rows.withColumn("__here", F.last("__held", ignorenulls=True).over(order)).where("__row is not null")
    both = found.join(begin, ["__by", "__bucket"], "left").withColumn("__got", F.coalesce("__here", "__begin"))
    out = both.select("__row.*", *[F.col(f"__got.{v}").alias(v) for v in values])
    rest = left.where(~usable).select("*", *[F.lit(None).cast(right.schema[v].dataType).alias(v) for v in values])
    return out.unionByName(rest)
