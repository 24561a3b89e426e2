"""What a random set of the same size would score: by enumeration, random sets, random pairs, or in closed form."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netcorr.functions.accuracy import DECAY
from netcorr.operators import events as ev
from netcorr.operators import proximity as px


def null_enumerate(moves: DataFrame, nodes: DataFrame, m: int, decay: float = DECAY, most: int = 200_000, sweeps: int = 30) -> DataFrame:
    """(set_key, rho) of every m-set, by the fixed point for each different rest; refuses more than ``most`` sets."""
    n = nodes.count()
    if math.comb(n, m) > most:
        raise ValueError(f"{math.comb(n, m)} sets of {m} among {n} nodes")
    ids = nodes.select("node")

    def sets(size: int) -> DataFrame:
        out = ids.select(F.array("node").alias("s"))
        for _ in range(size - 1):
            out = out.join(ids, F.element_at("s", -1) < F.col("node")).select(F.concat("s", F.array("node")).alias("s"))
        return out

    rest = sets(m - 1).select(F.array_join(F.col("s").cast("array<string>"), ",").alias("set_id"), F.explode("s").alias("node"))
    h = px.dht_all_starts(moves, rest, decay, sweeps=sweeps)
    whole = sets(m).select(F.array_join(F.col("s").cast("array<string>"), ",").alias("set_key"), "s")
    pairs = whole.select("set_key", "s", F.explode("s").alias("node")).withColumn("set_id", F.array_join(F.array_remove("s", F.col("node")).cast("array<string>"), ","))
    return pairs.join(h, ["set_id", "node"], "left").groupBy("set_key").agg((F.sum(F.coalesce("h", F.lit(0.0))) / m).alias("rho"))


def enumerated_moments(every: DataFrame, m: int) -> DataFrame:
    return every.agg(F.lit(m).alias("m"), F.count("*").alias("sets"), F.avg("rho").alias("mean"), F.var_pop("rho").alias("var_rho"))


def _moments(bounds: DataFrame, m: int, mode: str) -> DataFrame:
    mid = (F.col("lo") + F.col("hi")) / 2
    return bounds.agg(F.lit(m).cast("long").alias("m"), F.avg("lo").alias("mean_lo"), F.avg("hi").alias("mean_hi"), F.var_samp(mid).alias("var_h"), (F.var_samp(mid) / m).alias("var_rho"), F.lit(mode).alias("mode"), F.count("*").alias("pairs"))


def random_problems(nodes: DataFrame, m: int, pairs: int, seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """(problems, targets): random sets of m of which the first drawn node is the start."""
    sets = ev.random_sets(nodes, m, pairs, seed)
    return sets.where("r = 1").select("set_id", F.col("node").alias("start")), sets.select("set_id", "node")


def null_by_pairs(nodes: DataFrame, m: int, pairs: int = 1500, seed: int = 42, moves: DataFrame | None = None, adjacency: DataFrame | None = None, iterations: int = 9, walks: int = 600, max_steps: int = 12, decay: float = DECAY, local: bool = False, noise: bool = False, cliques: DataFrame | None = None) -> DataFrame:
    """A background row from random (node, rest) pairs: mean of H, its variance, and the variance of a mean of m.

    By iteration where moves are given, else by walks, over the groups of cliques where these are given. noise: take the walks' own variance out of the sample variance.
    """
    problems, targets = random_problems(nodes, m, pairs, seed)
    if moves is not None:
        return _moments(px.dht_iterative(moves, problems, targets, iterations, decay), m, "pairs")
    if cliques is not None:
        bounds = px.dht_walks_cliques(cliques, problems, targets, walks, max_steps, seed, decay)
    else:
        bounds = px.dht_walks(adjacency, problems, targets, walks, max_steps, seed, decay, local)
    if not noise:
        return _moments(bounds, m, "pairs")
    second = sum((F.col("hit_at")[k] * F.lit(decay ** (2 * k)) for k in range(max_steps)), F.lit(0.0)) / F.col("walks")
    own = bounds.withColumn("own", (second - F.col("lo") * F.col("lo")) / F.col("walks"))
    raw = _moments(own, m, "pairs")
    mean_own = own.agg(F.avg("own").alias("own"))
    return raw.join(mean_own, how="cross").withColumn("var_h", F.greatest(F.lit(0.0), F.col("var_h") - F.col("own"))).withColumn("var_rho", F.col("var_h") / m).drop("own")


def null_by_sets(nodes: DataFrame, m: int, sets: int, starts: int | None, moves: DataFrame, seed: int = 42, iterations: int = 9, decay: float = DECAY) -> DataFrame:
    """(set_id, rho): the measure of random sets, from ``starts`` members each (all where None)."""
    drawn = ev.random_sets(nodes, m, sets, seed)
    picked = drawn.where(F.col("r") <= starts) if starts else drawn
    bounds = px.dht_iterative(moves, picked.select("set_id", F.col("node").alias("start")), drawn.select("set_id", "node"), iterations, decay)
    return bounds.groupBy("set_id").agg(F.avg((F.col("lo") + F.col("hi")) / 2).alias("rho"), F.avg("lo").alias("rho_lo"), F.avg("hi").alias("rho_hi"))


def set_moments(rhos: DataFrame, m: int) -> DataFrame:
    """A background row from random sets: the variance is that of the measure itself."""
    return rhos.agg(F.lit(m).cast("long").alias("m"), F.avg("rho_lo").alias("mean_lo"), F.avg("rho_hi").alias("mean_hi"), (F.var_samp("rho") * m).alias("var_h"), F.var_samp("rho").alias("var_rho"), F.lit("sets").alias("mode"), F.count("*").alias("pairs"))


def null_by_all_starts(nodes: DataFrame, m: int, sets: int, moves: DataFrame, seed: int = 42, sweeps: int = 12, decay: float = DECAY) -> DataFrame:
    """Mean of H over all nodes outside random sets of m - 1, each set giving every outside start at once."""
    drawn = ev.random_sets(nodes, m - 1, sets, seed).select("set_id", "node")
    h = px.dht_all_starts(moves, drawn, decay, sweeps=sweeps)
    n = nodes.count()
    return h.agg(F.lit(m).cast("long").alias("m"), (F.sum("h") / F.lit(float(sets * (n - m + 1)))).alias("mean"))


def null_heuristic(sizes: DataFrame, n: int, decay: float = DECAY, linked_share: float = 1.0) -> DataFrame:
    """sizes(m) with mean_lo = mean_hi = the closed-form mean, times the share of non-isolated nodes if given."""
    p = (F.col("m") - 1) / F.lit(float(n - 1))
    value = F.lit(linked_share) * p / (1 - F.lit(decay) * (1 - p))
    return sizes.withColumn("mean_lo", value).withColumn("mean_hi", value)


def linked_share(degrees: DataFrame) -> float:
    return degrees.agg(F.avg(F.when(F.col("deg") > 0, 1.0).otherwise(0.0))).first()[0] or 0.0


def size_grid(low: int, high: int, points: int) -> list[int]:
    """Sizes evenly spaced on a log scale."""
    if high <= low:
        return [low]
    return sorted({round(low * (high / low) ** (k / (points - 1))) for k in range(points)})


def build_background(nodes: DataFrame, grid: list[int], **how) -> DataFrame:
    """A background row for every size of a grid."""
    nodes, out = ev.with_places(nodes), None
    for m in grid:
        row = null_by_pairs(nodes, m, **how)
        out = row if out is None else out.unionByName(row)
    return out


def interpolate(background: DataFrame, sizes: DataFrame) -> DataFrame:
    """sizes(m) with mean_lo, mean_hi, var_h, var_rho, linear between grid sizes and level outside.

    The grid is a handful of rows; it becomes one array of segments that every row is looked up in.
    """
    w = Window.orderBy("m")
    cols = ("mean_lo", "mean_hi", "var_h")
    seg = background.select("m", *cols).withColumns({f"next_{c}": F.lead(c).over(w) for c in ("m", *cols)}).withColumn("first", F.row_number().over(w) == 1)
    seg = seg.select(F.col("m").alias("m0"), F.col("next_m").alias("m1"), F.col("first"), *[F.col(c).alias(f"{c}0") for c in cols], *[F.col(f"next_{c}").alias(f"{c}1") for c in cols])
    here = (F.col("m") >= F.col("m0")) & (F.col("m1").isNull() | (F.col("m") < F.col("m1")))
    joined = sizes.join(F.broadcast(seg), here | (F.col("first") & (F.col("m") < F.col("m0"))), "left")
    t = F.when(F.col("m1").isNull() | (F.col("m") < F.col("m0")), 0.0).otherwise((F.col("m") - F.col("m0")) / (F.col("m1") - F.col("m0")))
    out = joined.withColumns({c: F.col(f"{c}0") + F.when(t > 0, t * (F.col(f"{c}1") - F.col(f"{c}0"))).otherwise(0.0) for c in cols})
    return out.withColumn("var_rho", F.col("var_h") / F.col("m")).select(*sizes.columns, *cols, "var_rho")


def non_decreasing(background: DataFrame) -> DataFrame:
    """The mean grows with the size; repair sampling noise by a running maximum."""
    w = Window.orderBy("m").rowsBetween(Window.unboundedPreceding, 0)
    return background.withColumns({c: F.max(c).over(w) for c in ("mean_lo", "mean_hi")})
