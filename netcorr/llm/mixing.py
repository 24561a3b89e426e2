"""Mixing sources to target weights by Pareto order sampling, in DataFrame functions alone.

Every source gets a target amount of words: the whole amount is shared by weight, and a source that would exceed
``most_copies`` times its own size stops there, its excess shared among the others by weight until none exceeds. A
document's expected copies are its source's target over its size, times its own weight over the source's mean weight
where documents have weights, ``most_copies`` at most. The whole part is taken for certain. For the rest ``0 < p < 1``,
which differs between documents of different weights, documents are ranked within their source by
``(u / (1 - u)) / (p / (1 - p))``, u a hash of the id, and the first are taken, so many that the words taken come as
near the target as whole documents can. Documents that rank alike (one id) are told apart by their text, and rows alike
in both by their place in the table.

No source is ever sorted as a whole: ranks fall into fixed cells, the words of the cells are summed before any
shuffle, running sums over cells find the one cell where a source's amount is reached, and only that cell's documents
are ordered. A source with a third of all rows costs no more than its share.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netcorr.plans.runtime import stored

WEIGHTS = (5.0, 2.0, 1.0)
CELLS = 1 << 14


def word_count(text: Column) -> Column:
    """Number of runs of bytes other than the six ASCII spaces; null: 0."""
    spaced = F.translate(text, "\t\n\x0b\x0c\r", "     ")
    return F.coalesce(F.size(F.array_remove(F.split(spaced, " "), "")).cast("long"), F.lit(0).cast("long"))


def source_targets(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, most_copies: float = 3.0, share: float = 1.0) -> DataFrame:
    """sizes(source, source_size), a row a source -> with target.

    Sources by code point, null last, take the weights in turn. The level of the fill is found in closed form: sources
    in order of cap over weight stop one by one, and the level is what is left over the weights left, at the first
    source that the level does not fill.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.pmod(F.row_number().over(by_name) - 1, F.lit(len(weights))) + 1).cast("int"))
    named = sizes.withColumn("weight", weight).withColumn("cap", F.lit(float(most_copies)) * F.col("source_size"))
    fill = Window.orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    all_rows = Window.partitionBy()
    filled = (
        named.withColumn("total", F.lit(float(share)) * F.sum("source_size").over(all_rows))
        .withColumn("before", F.coalesce(F.sum("cap").over(fill.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0.0)))
        .withColumn("left", F.sum("weight").over(fill.rowsBetween(Window.currentRow, Window.unboundedFollowing)))
        .withColumn("level", (F.col("total") - F.col("before")) / F.col("left"))
        .withColumn("open", F.col("level") * F.col("weight") <= F.col("cap"))
        .withColumn("level", F.min_by("level", F.when(F.col("open"), F.col("cap") / F.col("weight"))).over(all_rows))
        .withColumn("level", F.coalesce(F.col("level"), F.lit(float("inf"))))
    )
    return filled.select("source", "source_size", F.least(F.col("level") * F.col("weight"), F.col("cap")).alias("target"))


def _odds(part: Column, seed: int) -> Column:
    """Random odds over inclusion odds; null where there is nothing to draw."""
    u = (F.shiftrightunsigned(F.xxhash64("doc_id", F.lit(seed)), 11).cast("double") + 0.5) / F.lit(float(2**53))
    return F.when(part > 0, (u / (1 - u)) / (part / (1 - part)))


def _cell(odds: Column) -> Column:
    """Cells over [0, 1), into which odds / (1 + odds) falls."""
    return F.floor(odds / (1 + odds) * CELLS)


def _sized(docs: DataFrame, weight: str | None, whole_row: bool = False) -> DataFrame:
    """(doc_id, name, size, w, tie, place[, row]): what ranks a row, null and negative weights being none."""
    w = F.lit(1.0) if weight is None else F.greatest(F.coalesce(F.col(weight).cast("double"), F.lit(0.0)), F.lit(0.0))
    return docs.select(
        "doc_id",
        F.col("source").cast("string").alias("name"),
        word_count(F.col("text")).alias("size"),
        w.alias("w"),
        F.xxhash64(F.col("text")).alias("tie"),
        F.monotonically_increasing_id().alias("place"),
        *([F.struct(*docs.columns).alias("row")] if whole_row else []),
    )


def _rated(sized: DataFrame, targets: DataFrame, most_copies: float, seed: int) -> DataFrame:
    """sized with each row's certain copies (whole) and its rank for one more: (odds, tie, place), and the cell of odds."""
    copies = F.least(F.col("rate") * F.col("w"), F.lit(float(most_copies)))
    rated = sized.join(targets, F.col("name").eqNullSafe(F.col("source"))).withColumn("copies", F.when(F.col("w") > 0, copies).otherwise(F.lit(0.0)))
    rated = rated.withColumn("whole", F.floor("copies")).withColumn("odds", _odds(F.col("copies") - F.floor("copies"), seed))
    return rated.withColumn("cell", _cell(F.col("odds")))


RANK = ("odds", "tie", "place")


def thresholds(sized: DataFrame, weights: tuple[float, ...] = WEIGHTS, most_copies: float = 3.0, share: float = 1.0, seed: int = 11) -> DataFrame:
    """A row a source: its target, the copies a weight of one expects (rate), and the last rank that is taken.

    Written to shared storage; its file size decides whether Spark broadcasts it.
    """
    sizes = sized.groupBy(F.col("name").alias("source")).agg(F.sum("size").alias("source_size"), F.sum(F.col("size") * F.col("w")).alias("mass"))
    rate = F.when(F.col("mass") > 0, F.col("target") / F.col("mass")).otherwise(F.lit(0.0))
    targets = stored(
        source_targets(sizes.select("source", "source_size"), weights, most_copies, share)
        .join(sizes.select(F.col("source").alias("of"), "mass"), F.col("source").eqNullSafe(F.col("of")))
        .select("source", "source_size", "target", rate.alias("rate")),
        "mix",
    )
    drawn = _rated(sized, targets, most_copies, seed)
    cells = drawn.groupBy("source", "cell").agg(
        F.sum(F.when(F.col("cell").isNotNull(), F.col("size")).otherwise(0)).alias("words"),
        F.sum(F.col("whole") * F.col("size")).alias("sure"),
        F.first("target").alias("target"),
    )
    by_source = Window.partitionBy("source")
    edges = stored(
        cells.withColumn("need", F.col("target") - F.sum("sure").over(by_source))
        .where("cell is not null")
        .withColumn("upto", F.sum("words").over(by_source.orderBy("cell")))
        .where(F.col("upto") >= F.col("need"))
        .groupBy("source")
        .agg(F.min_by(F.struct("cell", (F.col("need") - F.col("upto") + F.col("words")).alias("rest")), "cell").alias("e"))
        .select(F.col("source").alias("at"), F.col("e.cell").alias("edge"), F.col("e.rest").alias("rest")),
        "mix",
    )
    order = Window.partitionBy("source").orderBy(*RANK).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    last = (
        drawn.join(edges, F.col("source").eqNullSafe(F.col("at")) & (F.col("cell") == F.col("edge")))
        .withColumn("upto", F.sum("size").over(order))
        # A document is taken if stopping after it comes nearer to the amount than stopping before it.
        .where(F.col("upto") - F.col("size") / 2 <= F.col("rest"))
        .groupBy("source")
        .agg(F.max(F.struct(*RANK)).alias("last"))
        .select(F.col("source").alias("of"), "last")
    )
    final = (
        targets.join(edges, F.col("source").eqNullSafe(F.col("at")), "left")
        .join(last, F.col("source").eqNullSafe(F.col("of")), "left")
        .select("source", "source_size", "target", "rate", "edge", "last")
    )
    return stored(final, "mix")


def _taken(sized: DataFrame, plan: DataFrame, most_copies: float, seed: int) -> DataFrame:
    """sized with the copies that the mix takes of each row."""
    extra = (
        F.when(F.col("cell").isNull(), 0)
        .when(F.col("edge").isNull() | (F.col("cell") < F.col("edge")), 1)
        .when((F.col("cell") == F.col("edge")) & (F.struct(*RANK) <= F.col("last")), 1)
        .otherwise(0)
    )
    return _rated(sized, plan, most_copies, seed).withColumn("copies", (F.col("whole") + extra).cast("long"))


def mix(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, most_copies: float = 3.0, share: float = 1.0, seed: int = 11, weight: str | None = None) -> DataFrame:
    """(doc_id, size, source_size, target, copies, taken) of every row.

    ``weight`` names a column of docs with the documents' own weights (none: all alike; null, zero or negative: never
    taken). Null texts have size 0, null sources are one source, documents of size 0 are taken as their rank falls, rows
    that repeat and null ids are ranked one by one, an empty table gives no rows. Other columns are ignored. Reruns
    agree as long as docs gives its rows in the same order, as files do; for rows that differ in id or text they agree
    anyhow.
    """
    sized = stored(_sized(docs, weight), "mix")
    out = _taken(sized, thresholds(sized, weights, most_copies, share, seed), most_copies, seed)
    return out.select("doc_id", "size", "source_size", "target", "copies", (F.col("copies") * F.col("size")).alias("taken"))


def mixed(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, most_copies: float = 3.0, share: float = 1.0, seed: int = 11, weight: str | None = None) -> DataFrame:
    """The rows of docs, each as often as the mix takes it, with the same columns and in one more pass over them."""
    plan = thresholds(stored(_sized(docs, weight), "mix"), weights, most_copies, share, seed)
    out = _taken(_sized(docs, weight, whole_row=True), plan, most_copies, seed).where("copies > 0")
    return out.select("row", F.explode(F.array_repeat(F.lit(1), F.col("copies").cast("int")))).select("row.*")


def op4_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken", "copies")


QUERIES: dict[str, Callable] = {"op4_mixing": op4_mixing}
