"""The raw measure of an event: mean proximity of its members to the rest of them."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netcorr.functions.accuracy import DECAY, sampling_error
from netcorr.operators import events as ev
from netcorr.operators import proximity as px


def _fixed_mean(column: str):
    """The mean of a column of numbers from 0 to 1; a sum to 18 places does not depend on the order of rows."""
    return F.sum(F.col(column).cast("decimal(20,18)")).cast("double") / F.count(column)


def rho(bounds: DataFrame, occ: DataFrame) -> DataFrame:
    """bounds(set_id, start, lo, hi) -> (event, m, starts_used, rho_lo, rho_hi, se_rho): means over starts.

    se_rho is the error of having sampled members, with the correction for a finite set. Means are of fixed-point numbers,
    so that events with the same values tie whatever order their rows come in.
    """
    sizes = ev.event_sizes(occ)
    mid = (F.col("lo") + F.col("hi")) / 2
    means = bounds.groupBy(F.col("set_id").alias("event")).agg(F.count("*").alias("starts_used"), _fixed_mean("lo").alias("rho_lo"), _fixed_mean("hi").alias("rho_hi"), F.stddev_samp(mid).alias("sd"))
    short = F.sqrt(F.greatest(F.lit(0.0), 1 - F.col("starts_used") / F.col("m")))
    return sizes.join(means, "event").select("event", "m", "starts_used", "rho_lo", "rho_hi", (F.col("sd") / F.sqrt("starts_used") * short).alias("se_rho"))


def rho_iterative(moves: DataFrame, occ: DataFrame, starts: int | None = 50, iterations: int = 9, seed: int = 42, decay: float = DECAY) -> DataFrame:
    picked = ev.sample_starts(occ, starts, seed) if starts else occ.select("event", "node")
    return rho(px.dht_iterative(moves, ev.problems(picked), ev.targets(occ), iterations, decay), occ)


def rho_walks(adjacency: DataFrame, occ: DataFrame, starts: int | None = 50, walks: int = 600, max_steps: int = 12, seed: int = 42, decay: float = DECAY, local: bool = False) -> DataFrame:
    picked = ev.sample_starts(occ, starts, seed) if starts else occ.select("event", "node")
    return rho(px.dht_walks(adjacency, ev.problems(picked), ev.targets(occ), walks, max_steps, seed, decay, local), occ)


def rho_exact(moves: DataFrame, nodes: DataFrame, occ: DataFrame, decay: float = DECAY, dense: bool = True) -> DataFrame:
    """Every member's exact value: one set for each member, its event's other nodes."""
    pairs = occ.select("event", F.col("node").alias("start"))
    name = F.concat_ws("#", "event", F.col("start").cast("string"))
    rest = pairs.join(occ.select("event", "node"), "event").where("node <> start").select(name.alias("set_id"), "node")
    h = px.dht_exact_dense(moves, nodes, rest, decay) if dense else px.dht_all_starts(moves, rest, decay)
    at = pairs.select("event", "start", name.alias("set_id"))
    own = at.join(h.withColumnRenamed("node", "start"), ["set_id", "start"], "left")
    values = own.select(F.col("event").alias("set_id"), "start", F.coalesce("h", F.lit(0.0)).alias("lo")).withColumn("hi", F.col("lo"))
    return rho(values, occ)


def rho_pairwise(contributions: DataFrame, occ: DataFrame) -> DataFrame:
    """The decomposable form: contributions(start, node, score) summed over an event's other members, then averaged."""
    # From the contributions outwards: the pairs of an event are never made.
    starts, others = occ.select("event", F.col("node").alias("start")), occ.select("event", "node")
    summed = contributions.where("node <> start").join(starts, "start").join(others, ["event", "node"]).groupBy("event").agg(F.sum("score").alias("s"))
    return ev.event_sizes(occ).join(summed, "event", "left").select("event", "m", (F.coalesce("s", F.lit(0.0)) / F.col("m")).alias("rho"))


def with_confidence(scores: DataFrame, walks: int | None, delta: float = 0.05) -> DataFrame:
    """With conf_lo and conf_hi, which hold the measure with probability 1 - delta at least.

    All starts' walks must keep their error at once and the sampled members theirs: the chance of either, multiplied, is
    1 - delta. Where both can fail each holds with the root of it; where all members are starts, or bounds are certain
    (walks None), the other has all of it.
    """
    sampled, k = F.col("starts_used") < F.col("m"), F.col("starts_used")
    root = F.lit((1 - delta) ** 0.5)
    own_holds = root if walks else F.lit(1 - delta)
    own = F.when(sampled, F.sqrt(F.log(2 / (1 - own_holds)) / (2 * k))).otherwise(0.0)
    walks_hold = F.pow(F.when(sampled, root).otherwise(F.lit(1 - delta)), 1 / k)
    eps = F.sqrt(F.log(2 / (1 - walks_hold)) / F.lit(2.0 * walks)) if walks else F.lit(0.0)
    return scores.withColumn("conf_lo", F.greatest(F.lit(0.0), F.col("rho_lo") - own - eps)).withColumn("conf_hi", F.least(F.lit(1.0), F.col("rho_hi") + own + eps))


__all__ = ["rho", "rho_exact", "rho_iterative", "rho_pairwise", "rho_walks", "sampling_error", "with_confidence"]
