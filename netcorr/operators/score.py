"""Standardized scores, significance, ranking, ties, and comparisons over networks and time."""

from __future__ import annotations

from collections.abc import Callable
from itertools import accumulate

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from netcorr.functions.accuracy import DECAY
from netcorr.operators import beside
from netcorr.operators import proximity as px
from netcorr.plans.runtime import cut, in_ranges, numbered, stored


def adjusted_score(rho: DataFrame, background: DataFrame) -> DataFrame:
    """rho(event, m, rho_lo, rho_hi, ...) and background(m, mean_lo, mean_hi, var_rho), a row for each size -> z_lo, z_hi.

    Null where the null model does not vary.
    """
    b = background.select("m", ((F.col("mean_lo") + F.col("mean_hi")) / 2).alias("e_rho"), "var_rho")
    z = lambda c: F.when(F.col("var_rho") > 0, (F.col(c) - F.col("e_rho")) / F.sqrt("var_rho"))
    return rho.join(b, "m", "left").withColumn("z_lo", z("rho_lo")).withColumn("z_hi", z("rho_hi"))


def exact_pvalue(every: DataFrame, rho: float, tolerance: float = 1e-12) -> DataFrame:
    """Share of all sets that score at least rho."""
    return every.agg(F.avg(F.when(F.col("rho") >= F.lit(rho - tolerance), 1.0).otherwise(0.0)).alias("p"))


def mc_pvalue(null_rhos: DataFrame, rho: float) -> DataFrame:
    """(1 + sets that score at least rho) / (1 + sets)."""
    return null_rhos.agg(((1 + F.count(F.when(F.col("rho") >= F.lit(rho), 1))) / (1 + F.count("*"))).alias("p"))


def normal_pvalue(z) -> F.col:
    """Upper tail of the normal law by a rational polynomial (error below 1.5e-7); an approximation of the null."""
    z = F.col(z) if isinstance(z, str) else z
    x = F.abs(z) / F.sqrt(F.lit(2.0))
    t = 1 / (1 + F.lit(0.3275911) * x)
    # Fixed values of the approximation.
    series = t * (F.lit(0.254829592) + t * (F.lit(-0.284496736) + t * (F.lit(1.421413741) + t * (F.lit(-1.453152027) + t * F.lit(1.061405429)))))
    upper = series * F.exp(-x * x) / 2
    return F.when(z >= 0, upper).otherwise(1 - upper)


def is_correlated(scores: DataFrame, alpha: float = 0.05, p: str = "p") -> DataFrame:
    return scores.withColumn("correlated", F.col(p) <= alpha)


def rank_events(scores: DataFrame, k: int | None = None, ascending: bool = False) -> DataFrame:
    """Rank by the middle of the score's bounds, ties by event; null scores come last."""
    mid = (F.col("z_lo") + F.col("z_hi")) / 2
    order = [mid.asc_nulls_last() if ascending else mid.desc_nulls_last(), F.col("event")]
    if k:
        few = scores.orderBy(*order).limit(k)
        return few.withColumn("rank", F.row_number().over(Window.orderBy(*order)).cast("long"))
    return numbered(scores, "rank", *order).withColumn("rank", F.col("rank") + 1)


def find_ties(scores: DataFrame) -> DataFrame:
    """With tied: the bounds overlap those of another event. Events without a score are never tied.

    Ranges of the lower bound are looked at apart; of the others a range needs the largest upper bound before it and the
    first lower bound after it, one small row a range.
    """
    kept = in_ranges(scores, "z_lo", "event")
    ends = sorted(tuple(r) for r in kept.where("z_lo is not null").groupBy("__range").agg(F.coalesce(F.max("z_hi"), F.lit(float("-inf"))), F.min("z_lo")).collect())
    tops = [None, *accumulate((top for _, top, _ in ends), max)]
    firsts = [first for _, _, first in ends[1:]] + [None]
    around = scores.sparkSession.createDataFrame([(part, top, first) for (part, _, _), top, first in zip(ends, tops, firsts)], "__range int, __top double, __first double")
    order = Window.partitionBy("__range").orderBy("__place")
    before = F.greatest(F.max("z_hi").over(order.rowsBetween(Window.unboundedPreceding, -1)), "__top")
    after = F.coalesce(F.lead("z_lo").over(order), "__first")
    overlap = F.coalesce(before >= F.col("z_lo"), F.lit(False)) | F.coalesce(after <= F.col("z_hi"), F.lit(False))
    marked = kept.join(F.broadcast(around), "__range", "left").withColumn("tied", overlap & F.col("z_lo").isNotNull())
    return marked.select(*scores.columns, "tied")


def resolve_ties(rescore: Callable[[DataFrame, int, int], DataFrame], scores: DataFrame, walks: int, max_steps: int, growth: int = 2, max_rounds: int = 3) -> tuple[DataFrame, list[int]]:
    """Score tied events again with more walks and steps; rescore(events, walks, max_steps) gives their new rows.

    Returns the scores and the number of ties before every round and after the last. Only tied events are walked again.
    """
    left = []
    current = find_ties(scores)
    for _ in range(max_rounds):
        ties = current.where("tied").select("event")
        left.append(ties.count())
        if not left[-1]:
            break
        walks, max_steps = walks * growth, max_steps + 4
        new = rescore(ties, walks, max_steps)
        kept = current.join(ties, "event", "left_anti").select(*new.columns)
        current = find_ties(kept.unionByName(new))
    else:
        left.append(current.where("tied").count())
    return current, left


def compare_networks(first: DataFrame, second: DataFrame) -> DataFrame:
    """(event, z_g1, z_g2, winner) of two networks over the same nodes."""
    mid = (F.col("z_lo") + F.col("z_hi")) / 2
    a, b = first.select("event", mid.alias("z_g1")), second.select("event", mid.alias("z_g2"))
    return a.join(b, "event", "full").withColumn("winner", F.when(F.col("z_g1") >= F.col("z_g2"), 1).when(F.col("z_g2") > F.col("z_g1"), 2))


def _span(step: str):
    return F.expr({"year": "interval 1 year", "quarter": "interval 3 months", "month": "interval 1 month", "week": "interval 7 days", "day": "interval 1 day"}[step])


def snapshots(occ: DataFrame, step: str = "quarter") -> DataFrame:
    """(event, node, period): the event's nodes before the end of each calendar period from its own first on.

    The calendar is built per event from its first to the data's last period.
    """
    last = occ.agg(F.max(F.date_trunc(step, "first_ts")).alias("last"))
    rows = occ.where("first_ts is not null").join(F.broadcast(last))
    return rows.select("event", "node", F.explode(F.sequence(F.date_trunc(step, "first_ts"), "last", _span(step))).alias("period"))


def score_evolution(index: DataFrame, occ: DataFrame, max_steps: int, step: str = "quarter", decay: float = DECAY, background: DataFrame | None = None) -> DataFrame:
    """(event, period, m, starts_used, rho_lo, rho_hi) of each snapshot, from walks made once (index).

    With background(m, mean_lo, mean_hi, var_h), interpolated to the snapshots' sizes, also e_rho, var_rho, z_lo and z_hi.
    """
    from netcorr.operators import nulls

    sizes = snapshots(occ, step)
    members = occ.where("first_ts is not null").select("event", "node", F.date_trunc(step, "first_ts").alias("since"))
    last = members.agg(F.max("since").alias("last"))
    starts = members.select("event", F.col("node").alias("start"), F.col("since").alias("own"))
    # A walk meets members of its start's event at a few steps only; each counts from the period both are in.
    met = (
        starts.join(index, "start")
        .select("event", "start", "own", "walk", F.size("path").alias("steps"), F.posexplode("path").alias("pos", "node"))
        .where("node <> start")
        .join(members, ["event", "node"])
        .groupBy("event", "start", "walk", F.greatest("own", "since").alias("since"))
        .agg(F.min("pos").alias("pos"), F.first("steps").alias("steps"))
    )
    hits = met.join(F.broadcast(last)).select("event", "start", "walk", "pos", "steps", F.explode(F.sequence("since", "last", _span(step))).alias("period")).groupBy("event", "start", "period", "walk").agg(F.min("pos").alias("pos"), F.first("steps").alias("steps"))
    counted = hits.groupBy("event", "start", "period").agg(
        *[F.count(F.when(F.col("pos") == k, 1)).alias(f"at{k}") for k in range(max_steps)], F.count(F.when(F.col("steps") >= max_steps, 1)).alias("whole_hits")
    )
    walked = index.groupBy("start").agg(F.count("*").alias("walks"), F.count(F.when(F.size("path") >= max_steps, 1)).alias("whole"))
    problems = sizes.withColumnRenamed("node", "start").join(walked, "start").join(counted, ["event", "start", "period"], "left")
    got = sum((F.coalesce(f"at{k}", F.lit(0)) * F.lit(decay**k) for k in range(max_steps)), F.lit(0.0)) / F.col("walks")
    missed = (F.col("whole") - F.coalesce("whole_hits", F.lit(0))) * F.lit(decay**max_steps) / F.col("walks")
    each = problems.select("event", "period", got.alias("lo"), missed.alias("rest"))
    means = each.groupBy("event", "period").agg(F.count("*").alias("starts_used"), F.avg("lo").alias("rho_lo"), F.avg(F.col("lo") + F.col("rest")).alias("rho_hi"))
    out = sizes.groupBy("event", "period").agg(F.count("*").alias("m")).join(means, ["event", "period"], "left")
    return out if background is None else adjusted_score(out, nulls.interpolate(background, out.select("m").distinct()))


def score_evolution_beside(adjacency: DataFrame, occ: DataFrame, walks: int, max_steps: int, step: str = "quarter", decay: float = DECAY, background: DataFrame | None = None, seed: int = 42, limit_bytes: int = 64 << 20) -> DataFrame:
    """As :func:`score_evolution`, by walks beside a small adjacency; beyond ``limit_bytes`` by an index of paths.

    Periods are numbered, and counts change only where members come in, so rows are members; an event's counts of all periods are sums over
    its changes.
    """
    from netcorr.operators import nulls

    arcs = adjacency.agg(F.sum(F.size("nbrs"))).first()[0] or 0
    months = {"month": 1, "quarter": 3, "year": 12}.get(step)
    if arcs * 8 > limit_bytes or months is None:
        index = cut(px.walk_paths_local(adjacency, occ.select(F.col("node").alias("start")), walks, max_steps, seed))
        return score_evolution(index, occ, max_steps, step, decay, background)
    spark = adjacency.sparkSession
    ts = F.col("first_ts")
    rows = occ.where("first_ts is not null").select("event", "node", F.floor(((F.year(ts) - 1) * 12 + F.month(ts) - 1) / months).cast("long").alias("since"))
    lists = beside.Lists(*px._listed(adjacency), cores=spark.sparkContext.defaultParallelism)
    # What brings components together is not kept while changes are summed.
    changes = stored(beside.evolution_counts(spark, lists, rows, walks, max_steps, seed), "changes")
    last = changes.agg(F.max("since")).first()[0]
    counts = ["n", "miss", *[f"at{k}" for k in range(max_steps)]]
    each = changes.select("event", "since", "n", "miss", *[F.coalesce(F.col("at")[k], F.lit(0)).alias(f"at{k}") for k in range(max_steps)])
    summed = each.groupBy("event", "since").agg(*[F.sum(c).alias(c) for c in counts])
    order = Window.partitionBy("event").orderBy("since")
    held = summed.select("event", "since", F.lead("since", 1, (last or 0) + 1).over(order).alias("until"), *[F.sum(c).over(order).alias(c) for c in counts])
    got = sum((F.col(f"at{k}") * F.lit(decay**k) for k in range(max_steps)), F.lit(0.0))
    rest, of = F.col("miss") * F.lit(decay**max_steps), F.lit(walks) * F.col("n")
    means = held.select("event", "since", "until", F.col("n").alias("m"), F.col("n").alias("starts_used"), (got / of).alias("rho_lo"), ((got + rest) / of).alias("rho_hi"))
    if background is not None:
        means = nulls.interpolate(background, means).withColumn("e_rho", (F.col("mean_lo") + F.col("mean_hi")) / 2)
        z = lambda c: F.when(F.col("var_rho") > 0, (F.col(c) - F.col("e_rho")) / F.sqrt("var_rho"))
        means = means.withColumn("z_lo", z("rho_lo")).withColumn("z_hi", z("rho_hi")).drop("mean_lo", "mean_hi", "var_h")
    period = F.expr(f"cast(add_months(date'0001-01-01', cast(k * {months} as int)) as timestamp)").alias("period")
    every = means.withColumn("k", F.explode(F.sequence("since", F.col("until") - 1)))
    return every.select("event", period, *[c for c in means.columns if c not in ("event", "since", "until")])


def newcomer_kinds(arcs: DataFrame, occ: DataFrame, step: str = "quarter") -> DataFrame:
    """(event, period, newcomers, linked): new nodes of each period, and those with a neighbour that was there before."""
    new = occ.where("first_ts is not null").select("event", "node", F.date_trunc(step, "first_ts").alias("period"))
    friend = new.select("event", F.col("node").alias("dst"), F.col("period").alias("since"))
    linked = new.join(arcs.select(F.col("src").alias("node"), "dst"), "node").join(friend, ["event", "dst"]).where("since < period").select("event", "node", "period").distinct().withColumn("linked", F.lit(1))
    return new.join(linked, ["event", "node", "period"], "left").groupBy("event", "period").agg(F.count("*").alias("newcomers"), F.count("linked").alias("linked"))


def score_events(
    nodes: DataFrame,
    arcs: DataFrame | None,
    occ: DataFrame,
    *,
    grid: list[int],
    pairs: int = 1500,
    starts: int | None = 50,
    method: str = "iterative",
    iterations: int = 9,
    walks: int = 600,
    max_steps: int = 12,
    mean: str = "pairs",
    weighted: bool = False,
    seed: int = 42,
    decay: float = DECAY,
    projected: tuple[DataFrame, DataFrame] | None = None,
    cliques: DataFrame | None = None,
    lists: beside._Beside | None = None,
) -> DataFrame:
    """Scores of all events, their sampled members and the null model's random pairs solved as one batch of problems.

    grid: set sizes for which the null model is sampled; others are interpolated. mean: "pairs" or the closed form,
    "heuristic" (or "heuristic_linked", times the share of linked nodes). method: "iterative", "walks", "local_walks", or
    "projected_walks" over the (groups, members) of a projection, which needs no arcs (None). cliques: the network as
    separate groups, which needs none either and is iterated or walked without its edges. lists: the network as
    :mod:`netcorr.operators.beside` has it, walked or iterated where it is, which needs none either. occ may say which
    members are sampled (picked), as ``graph.bought`` does for as many starts.
    """
    from netcorr.operators import events as ev
    from netcorr.operators import graph as gr
    from netcorr.operators import measure, nulls

    nodes = ev.with_places(nodes)
    if starts and "picked" in occ.columns:
        picked = occ.where("picked").select("event", "node")
    else:
        # What ranks the members is not kept on disk while their walks are counted.
        picked = stored(ev.sample_starts(occ, starts, seed), "picked") if starts else occ.select("event", "node")
    problems, targets = ev.problems(picked), ev.targets(occ)
    for m in grid:
        p, t = nulls.random_problems(nodes, m, pairs, seed)
        problems, targets = problems.unionByName(p), targets.unionByName(t)
    if lists is not None and method == "iterative":
        bounds = beside.dht_iterative(nodes.sparkSession, lists, problems, targets, iterations, decay)
    elif lists is not None:
        bounds = px.bracket(beside.hit_counts(nodes.sparkSession, lists, problems, targets, walks, max_steps, seed), max_steps, decay)
    elif cliques is not None and method == "iterative":
        bounds = px.dht_iterative_cliques(cliques, problems, targets, iterations, decay)
    elif cliques is not None:
        bounds = px.dht_walks_cliques(cliques, problems, targets, walks, max_steps, seed, decay)
    elif method == "iterative":
        bounds = px.dht_iterative(gr.transition(arcs, weighted), problems, targets, iterations, decay)
    elif method == "projected_walks":
        bounds = px.dht_walks_projected(*projected, problems, targets, walks, max_steps, seed, decay)
    else:
        bounds = px.dht_walks(gr.adjacency(arcs, weighted), problems, targets, walks, max_steps, seed, decay, method == "local_walks", weighted)
    # Bounds of a set are brought together as they are: sums of parts of a set are many times their size.
    bounds = stored(bounds.select("set_id", "lo", "hi").repartition("set_id"), "bounds")
    is_null = F.col("set_id").startswith("null#")
    rho = measure.rho(bounds.where(~is_null), occ)
    sizes = rho.select("m").distinct()
    mid = (F.col("lo") + F.col("hi")) / 2
    sampled = bounds.where(is_null).groupBy(F.split("set_id", "#")[1].cast("long").alias("m")).agg(F.avg("lo").alias("mean_lo"), F.avg("hi").alias("mean_hi"), F.var_samp(mid).alias("var_h"))
    background = nulls.interpolate(sampled, sizes)
    if mean != "pairs":
        if lists is not None:
            linked = nodes.select("node").withColumn("deg", lists.linked(nodes.sparkSession)("node"))
        elif cliques is not None:
            linked = nodes.select("node").join(cliques.select("node", (F.col("size") - 1).alias("deg")), "node", "left").fillna(0)
        else:
            linked = gr.degrees(nodes, arcs) if projected is None else nodes.select("node").join(projected[0].where("block = 0").select("node", "deg"), "node", "left").fillna(0)
        share = nulls.linked_share(linked) if mean == "heuristic_linked" else 1.0
        background = nulls.null_heuristic(background, nodes.count(), decay, share)
    return adjusted_score(rho, background)
