"""Events: which nodes carry what, since when, and the problems that follow from it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netcorr.functions.draws import with_mix
from netcorr.plans.runtime import numbered
from netcorr.sources.tables import load


def occurrences(df: DataFrame, event: str, node: str, ts: str | None = None) -> DataFrame:
    """(event, node, first_ts), one row a pair, with the earliest time."""
    when = F.col(ts).cast("timestamp") if ts else F.lit(None).cast("timestamp")
    rows = df.select(F.col(event).cast("string").alias("event"), F.col(node).cast("long").alias("node"), when.alias("ts")).where("event is not null and node is not null")
    return rows.groupBy("event", "node").agg(F.min("ts").alias("first_ts"))


def event_sizes(occ: DataFrame, min_size: int = 1, max_size: int | None = None) -> DataFrame:
    sizes = occ.groupBy("event").agg(F.count("*").alias("m")).where(F.col("m") >= min_size)
    return sizes.where(F.col("m") <= max_size) if max_size else sizes


def tokens_as_events(docs: DataFrame, text: str = "text", node: str = "doc_id", pattern: str = "[a-z]{4,}", stop: DataFrame | None = None) -> DataFrame:
    """Each lower-cased run of letters is an event on the documents that contain it; stop(event) is left out."""
    words = docs.select(F.col(node).cast("long").alias("node"), F.explode(F.array_distinct(F.expr(f"regexp_extract_all(lower({text}), '{pattern}', 0)"))).alias("event"))
    words = words.select("event", "node").distinct()
    return words.join(stop, "event", "left_anti") if stop is not None else words


def rank_within(scores: DataFrame, category: str, value: str, k: int = 5, ascending: bool = False) -> DataFrame:
    """The k best (or worst) of every category, ties by event."""
    order = Window.partitionBy(category).orderBy(F.col(value).asc() if ascending else F.col(value).desc(), "event")
    return scores.withColumn("rank", F.row_number().over(order).cast("long")).where(F.col("rank") <= k)


def sample_starts(occ: DataFrame, starts: int, seed: int = 42) -> DataFrame:
    """(event, node): at most so many members of each event, those of lowest draw; more starts extend fewer.

    The draw belongs to the node, so events tend to sample the same nodes, whose walks can be shared.
    """
    drawn = with_mix(occ.select("event", "node"), "draw", "node", 0, 11, seed)
    # The draw thins large events before they are ranked, so that no event is gathered whole.
    sized = drawn.join(event_sizes(occ), "event").where(F.col("draw") <= F.least(F.lit(1.0), F.lit(2.0 * starts + 40) / F.col("m")) * F.lit(2.0**32))
    order = Window.partitionBy("event").orderBy("draw", "node")
    return sized.withColumn("r", F.row_number().over(order)).where(F.col("r") <= starts).select("event", "node")


def problems(starts: DataFrame) -> DataFrame:
    """(set_id, start) from sampled members: walk from a member towards the rest of its event's nodes."""
    return starts.select(F.col("event").alias("set_id"), F.col("node").alias("start"))


def targets(occ: DataFrame) -> DataFrame:
    """(set_id, node): members are stored once; a problem's own start is left out by predicate."""
    return occ.select(F.col("event").alias("set_id"), "node")


def random_sets(nodes: DataFrame, m: int, sets: int, seed: int = 42) -> DataFrame:
    """(set_id, node, r): uniformly random m-sets, r the place of a node in its set.

    A set draws ``2m + 32`` places in the list of nodes and keeps its first m different ones, so the cost is sets times m
    whatever the number of nodes. Sets of more than half of all nodes rank all of them instead. nodes may come with
    their places, as :func:`with_places` gives them.
    """
    nodes = nodes if "place" in nodes.columns else with_places(nodes)
    n = nodes.count()
    ids = nodes.sparkSession.range(sets).withColumnRenamed("id", "k")
    name = F.concat(F.lit(f"null#{m}#"), F.col("k").cast("string")).alias("set_id")
    if 2 * m > n:
        drawn = with_mix(nodes.select("node").join(ids, how="cross"), "draw", "node", "k", m + 101, seed)
        order = Window.partitionBy("k").orderBy("draw", "node")
        return drawn.withColumn("r", F.row_number().over(order)).where(F.col("r") <= m).select(name, "node", "r")
    drawn = with_mix(ids.withColumn("j", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(2 * m + 31).cast("long")))), "draw", "k", "j", m + 101, seed)
    first = drawn.groupBy("k", F.expr(f"(draw * {n}L) div 4294967296").alias("place")).agg(F.min("j").alias("j"))
    kept = first.withColumn("r", F.row_number().over(Window.partitionBy("k").orderBy("j"))).where(F.col("r") <= m)
    return kept.join(nodes.select("node", "place"), "place").select(name, "node", "r")


def with_places(nodes: DataFrame) -> DataFrame:
    """(node, place): the places of nodes in their order, from 0."""
    return numbered(nodes.select("node"), "place", "node")


# --- the events of the given tables ---------------------------------------------------------------------------------


def segments(spark: SparkSession, d: str) -> DataFrame:
    return occurrences(load(spark, d, "customer", "c_custkey", "c_mktsegment"), "c_mktsegment", "c_custkey")


def customer_nations(spark: SparkSession, d: str) -> DataFrame:
    return occurrences(load(spark, d, "customer", "c_custkey", "c_nationkey"), "c_nationkey", "c_custkey")


def purchases(spark: SparkSession, d: str, of: str = "l_partkey", rows: DataFrame | None = None) -> DataFrame:
    """Parts (or their brand or type) bought by customers, since the first order; rows as ``graph.bought`` gives them, for parts."""
    if rows is not None:
        since = F.col("first_ts") if "first_ts" in rows.columns else F.lit(None).cast("timestamp")
        more = ["picked"] if "picked" in rows.columns else []
        return rows.where("first").select(F.col(of).cast("string").alias("event"), F.col("o_custkey").cast("long").alias("node"), since.alias("first_ts"), *more)
    o = load(spark, d, "orders", "o_orderkey", "o_custkey", "o_orderdate")
    rows = load(spark, d, "lineitem", "l_orderkey", "l_partkey").join(o, F.col("l_orderkey") == F.col("o_orderkey"))
    if of != "l_partkey":
        rows = rows.join(load(spark, d, "part", "p_partkey", of), F.col("l_partkey") == F.col("p_partkey"))
    return occurrences(rows, of, "o_custkey", "o_orderdate")


def part_brands(spark: SparkSession, d: str, column: str = "p_brand") -> DataFrame:
    return occurrences(load(spark, d, "part", "p_partkey", column), column, "p_partkey")


def languages(spark: SparkSession, d: str, column: str = "lang") -> DataFrame:
    return occurrences(load(spark, d, "documents", "doc_id", column), column, "doc_id")


def props(spark: SparkSession, d: str) -> DataFrame:
    """The k of a purchase's properties, on the user."""
    e = load(spark, d, "events", "user_id", "ts", "event_type", "props").where("event_type = 'purchase'")
    return occurrences(e.select("user_id", "ts", F.from_json("props", "k INT")["k"].alias("k")), "k", "user_id", "ts")


def part_types(spark: SparkSession, d: str) -> DataFrame:
    """(event, category): the type of each part as an event."""
    return load(spark, d, "part", "p_partkey", "p_type").select(F.col("p_partkey").cast("string").alias("event"), F.col("p_type").alias("category"))
