"""Connected components by alternating star contraction.

Every round is two joins on the node id with a map-side combined minimum, and rounds grow with the
logarithm of the diameter, so long chains and huge stars both converge quickly. Lineage is cut on
shared storage after each round; nothing is collected but one checksum row.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netcorr.plans.runtime import cut


def _digest(edges: DataFrame) -> tuple:
    row = edges.agg(
        F.count("*").alias("n"),
        F.sum(F.xxhash64("a", "b") % F.lit(1_000_003)).alias("h"),
    ).first()
    return row["n"], row["h"]


def _towards_minimum(pairs: DataFrame, only_larger: bool) -> DataFrame:
    """pairs(a, b): link the members of each a's group to the smallest of the group with a.

    only_larger: link just the neighbours above a (the large step), else those handed in (the small step).
    """
    low = pairs.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("low"))
    joined = pairs.join(low, "a")
    if only_larger:
        return joined.where("b > a").select(F.col("b").alias("a"), F.col("low").alias("b")).where("a <> b")
    members = joined.select(F.col("b").alias("a"), F.col("low").alias("b"))
    own = low.select("a", F.col("low").alias("b"))
    return members.unionByName(own).where("a <> b")


def component_labels(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 60) -> DataFrame:
    """(node, component) of every node that occurs in an edge; component is the smallest node reached.

    Nulls, self-loops and repeated edges are ignored; no edges give no rows. Directions do not matter.
    """
    e = (
        edges.select(F.col(src).cast("long").alias("x"), F.col(dst).cast("long").alias("y"))
        .where("x is not null and y is not null and x <> y")
        .select(F.greatest("x", "y").alias("a"), F.least("x", "y").alias("b"))
        .distinct()
    )
    e = cut(e)
    before = _digest(e)
    for _ in range(max_rounds):
        if before[0] == 0:
            break
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
        large = _towards_minimum(both, only_larger=True).distinct()
        turned = large.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b"))
        e = cut(_towards_minimum(turned, only_larger=False).distinct())
        after = _digest(e)
        if after == before:
            break
        before = after
    else:
        raise RuntimeError(f"components still change after {max_rounds} rounds")
    roots = e.select(F.col("b").alias("node")).distinct().select("node", F.col("node").alias("component"))
    return e.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(roots)


def all_component_labels(nodes: DataFrame, edges: DataFrame, node: str = "node") -> DataFrame:
    """As above for a table of nodes: nodes without an edge form components of their own."""
    ids = nodes.select(F.col(node).cast("long").alias("node")).where("node is not null").distinct()
    return ids.join(component_labels(edges), "node", "left").select(
        "node", F.coalesce("component", "node").alias("component")
    )
