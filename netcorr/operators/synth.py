"""Synthetic events with a known answer."""

from __future__ import annotations

from itertools import count

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netcorr.functions.draws import with_mix
from netcorr.plans.runtime import cut


def seeds(nodes: DataFrame, k: int, seed: int = 42) -> DataFrame:
    return with_mix(nodes.select("node"), "draw", "node", 0, 5, seed).orderBy("draw", "node").limit(k).select("node")


def cascade(arcs: DataFrame, first: DataFrame, p: float, stop_size: int, seed: int = 42) -> DataFrame:
    """(node, round, died): nodes that joined in the last round try each neighbour once, with probability p.

    There is one coin for each arc, so rounds are the levels of a search over arcs that came up. Ends when more than
    ``stop_size`` joined, or when nobody did (died).
    """
    live = with_mix(arcs.select("src", "dst"), "coin", "src", "dst", 13, seed).where(F.col("coin") < F.lit(int(p * 2**32))).select("src", "dst")
    seen = cut(first.select("node").withColumn("round", F.lit(0)))
    died = False
    for k in count(1):
        new = live.join(seen.where(F.col("round") == k - 1).select(F.col("node").alias("src")), "src").select(F.col("dst").alias("node")).distinct()
        new = new.join(seen.select("node"), "node", "left_anti").withColumn("round", F.lit(k))
        after = cut(seen.unionByName(new))
        grown, size = after.where(F.col("round") == k).count(), after.count()
        seen = after
        if not grown:
            died = True
            break
        if size > stop_size:
            break
    return seen.withColumn("died", F.lit(died))


def random_expansion(nodes: DataFrame, first: DataFrame, size: int, seed: int = 42) -> DataFrame:
    """(node): the same seeds and random other nodes up to a size."""
    rest = with_mix(nodes.select("node").join(first.select("node"), "node", "left_anti"), "draw", "node", 1, 17, seed)
    return first.select("node").unionByName(rest.orderBy("draw", "node").limit(max(0, size - first.count())).select("node"))
