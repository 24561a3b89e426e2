"""Proximity of a start to a set: the decayed first-hit expectation, exactly, by iteration, and by sampled walks.

``H(v, B)`` is the expectation of ``decay ** (T - 1)`` over random walks from v, T the first step inside B; it is 0 for
a start inside B, for a node without neighbours and where B cannot be reached. Targets are stored once per set
(``targets(set_id, node)``); a start that is a member of its set is no target of its own problem, which is a predicate
and not a table. All problems of a batch run in one plan.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from netcorr.functions.accuracy import DECAY
from netcorr.functions.draws import mix_numpy, with_mix
from netcorr.operators import beside
from netcorr.operators.components import all_component_labels
from netcorr.plans.runtime import cut, stored

PROBLEM = ["set_id", "start"]


# --- iteration ------------------------------------------------------------------------------------------------------


#: Arcs of a node that one task handles for all problems that stand on it.
HUB = 1024


def split_hubs(moves: DataFrame) -> tuple[DataFrame, DataFrame | None]:
    """moves with each arc's part of its node, and (hub, parts) of the nodes with more than ``HUB`` arcs, None where none has."""
    # Every step reads the moves: they are made once.
    moves = stored(moves.select("src", "dst", "p"), "moves")
    sizes = moves.groupBy(F.col("src").alias("hub")).agg(F.ceil(F.count("*") / HUB).cast("int").alias("parts"))
    if (sizes.agg(F.max("parts")).first()[0] or 0) <= 1:
        return moves.withColumn("part", F.lit(0)), None
    hubs = cut(sizes.where("parts > 1"))
    known = moves.join(hubs, F.col("src") == F.col("hub"), "left")
    return known.withColumn("part", F.pmod(F.xxhash64("dst"), F.coalesce("parts", F.lit(1))).cast("int")).drop("hub", "parts"), hubs


def _step(state: DataFrame, split: tuple[DataFrame, DataFrame | None], targets: DataFrame, weight: float, column: str = "lo") -> DataFrame:
    """Push the mass one step; what enters the set is added to ``column`` with a weight and leaves.

    A problem's sums travel in its row with a null node, so that a step is one linear plan: nothing is computed twice.
    In the joins these rows have a key of their own each and match nothing, and mass on a hub is handed to all parts of
    its arcs, so that neither gathers in one task.
    """
    moves, hubs = split
    marked = targets.select("set_id", F.col("node").alias("to"), F.lit(True).alias("member"))
    own = F.xxhash64(*PROBLEM)
    here = state.withColumn("live", F.col("node").isNotNull()).withColumn("at", F.coalesce("node", own))
    if hubs is None:
        here = here.withColumn("turn", F.lit(0))
    else:
        here = here.join(hubs, (F.col("at") == F.col("hub")) & F.col("live"), "left").withColumn("turn", F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1))).drop("hub", "parts")
    moved = here.join(moves, (F.col("at") == F.col("src")) & (F.col("turn") == F.col("part")) & F.col("live"), "left")
    pushed = moved.withColumn("to", F.coalesce("dst", own)).join(marked, ["set_id", "to"], "left").withColumn("member", F.col("member") & F.col("dst").isNotNull())
    hit = F.coalesce(F.col("member") & (F.col("dst") != F.col("start")), F.lit(False))
    gone = F.coalesce(F.col("mass") * F.col("p"), F.lit(0.0))
    rest = pushed.select(
        *PROBLEM,
        F.when(~hit, F.col("dst")).alias("node"),
        F.when(hit, 0.0).otherwise(gone).alias("mass"),
        *[(F.col(c) + (F.when(hit, gone * F.lit(weight)).otherwise(0.0) if c == column else F.lit(0.0))).alias(c) for c in ("lo", "ahead")],
    )
    return rest.groupBy(*PROBLEM, "node").agg(*[F.sum(c).alias(c) for c in ("mass", "lo", "ahead")])


def _begin(problems: DataFrame) -> DataFrame:
    """Mass 1 at each start, and the row that holds the sums."""
    p = problems.select(*PROBLEM).distinct()
    return p.withColumn("node", F.explode(F.array(F.col("start"), F.lit(None).cast("long")))).withColumn("mass", F.when(F.col("node").isNotNull(), 1.0).otherwise(0.0)).withColumn("lo", F.lit(0.0)).withColumn("ahead", F.lit(0.0))


def _bounds(state: DataFrame, moves: DataFrame, targets: DataFrame, t: int, decay: float) -> DataFrame:
    """Lower bound: what was collected. Upper bound: the look-ahead; mass left hits in the next step or one later."""
    ahead = _step(state, moves, targets, decay**t, "ahead")
    return ahead.groupBy(*PROBLEM).agg(F.sum("lo").alias("lo"), (F.sum("lo") + F.sum("ahead") + F.lit(decay ** (t + 1)) * F.sum("mass")).alias("hi"))


def _stored_starts(problems: DataFrame, targets: DataFrame) -> tuple[DataFrame, DataFrame]:
    return problems.select(*PROBLEM).distinct(), targets.select("set_id", "node").distinct()


def dht_iterative(moves: DataFrame, problems: DataFrame, targets: DataFrame, iterations: int = 9, decay: float = DECAY, cut_every: int = 3, every: bool = False, start_is_target: bool = False, tol: float | None = None) -> DataFrame:
    """(set_id, start, lo, hi) after so many iterations; with ``every`` also t and the bounds after each.

    moves(src, dst, p). Lineage is cut on shared storage after every ``cut_every`` steps. With ``start_is_target`` a
    start inside its set has bounds [0, 0] instead of being left out of the set. With ``tol``, problems whose bounds are
    no further apart leave when lineage is cut, and the loop ends when none is left.
    """
    moves = split_hubs(moves)
    problems, targets = _stored_starts(problems, targets)
    inside = None
    if start_is_target:
        inside = problems.join(targets.withColumnRenamed("node", "start"), PROBLEM, "left_semi")
        problems = problems.join(inside, PROBLEM, "left_anti")
    state, out, settled = _begin(problems), None, None
    for t in range(1, iterations + 1):
        state = _step(state, moves, targets, decay ** (t - 1))
        if every or t % cut_every == 0 and t < iterations:
            state = cut(state)
            if tol is not None and not every:
                sums = state.groupBy(*PROBLEM).agg(F.sum("lo").alias("lo"), (F.lit(decay**t) * F.sum("mass")).alias("rest"))
                near = cut(sums.where(F.col("rest") <= tol).select(*PROBLEM, "lo", (F.col("lo") + F.col("rest")).alias("hi")))
                settled = near if settled is None else settled.unionByName(near)
                state = cut(state.join(near, PROBLEM, "left_anti"))
                if not state.take(1):
                    break
        if every:
            row = _bounds(state, moves, targets, t, decay).withColumn("t", F.lit(t))
            out = row if out is None else out.unionByName(row)
    if not every:
        out = _bounds(state, moves, targets, t, decay)
    if settled is not None:
        out = out.unionByName(settled)
    if inside is not None:
        zero = inside.withColumn("lo", F.lit(0.0)).withColumn("hi", F.lit(0.0))
        out = out.unionByName(zero, allowMissingColumns=True)
    return out


def dht_iterative_one(moves: DataFrame, start: int, members: list[int], iterations: int = 9, decay: float = DECAY) -> DataFrame:
    """Bounds of one problem, given in the driver's hands."""
    spark = moves.sparkSession
    targets = spark.createDataFrame([("one", int(x)) for x in members], "set_id string, node long")
    return dht_iterative(moves, spark.createDataFrame([("one", int(start))], "set_id string, start long"), targets, iterations, decay, start_is_target=True)


def crude_bounds(moves: DataFrame, problems: DataFrame, targets: DataFrame, iterations: int, decay: float = DECAY) -> DataFrame:
    """(set_id, start, lo, hi) with all mass left counted as hitting in the next step."""
    problems, targets = _stored_starts(problems, targets)
    state, split = _begin(problems), split_hubs(moves)
    for t in range(1, iterations + 1):
        state = _step(state, split, targets, decay ** (t - 1))
    # Mass at nodes without a way out can never hit.
    ways = moves.select(F.col("src").alias("node")).distinct().withColumn("way", F.lit(1.0))
    left = state.join(ways, "node", "left").withColumn("mass", F.col("mass") * F.coalesce("way", F.lit(0.0)))
    return left.groupBy(*PROBLEM).agg(F.sum("lo").alias("lo"), (F.sum("lo") + F.lit(decay**iterations) * F.sum("mass")).alias("hi"))


def dht_all_starts(moves: DataFrame, targets: DataFrame, decay: float = DECAY, tol: float = 1e-12, sweeps: int | None = None, cut_every: int = 4) -> DataFrame:
    """(set_id, node, h): H of every node outside a set at once, by sweeps of the one-step equation.

    A sweep shrinks the error by the decay, so their number follows from ``tol``. Nodes without a row have 0.
    """
    sweeps = sweeps or math.ceil(math.log(tol) / math.log(decay))
    marks = targets.select("set_id", "node").distinct()
    fixed = marks.select("set_id", F.col("node").alias("dst"), F.lit(1.0 / decay).alias("h"))
    h = fixed
    for k in range(1, sweeps + 1):
        # A member counts as 1 when stepped on: decay * (1 / decay).
        back = h.join(moves, "dst").groupBy("set_id", "src").agg((F.lit(decay) * F.sum(F.col("p") * F.col("h"))).alias("h"))
        outside = back.join(marks.withColumnRenamed("node", "src"), ["set_id", "src"], "left_anti").select("set_id", F.col("src").alias("dst"), "h")
        h = outside.unionByName(fixed)
        if k % cut_every == 0:
            h = cut(h)
    return h.join(marks.withColumnRenamed("node", "dst"), ["set_id", "dst"], "left_anti").select("set_id", F.col("dst").alias("node"), "h")


def _dense(moves: DataFrame, nodes: DataFrame, targets: DataFrame, kind: str, decay: float, limit: int) -> DataFrame:
    comp = all_component_labels(nodes, moves.select("src", "dst"))
    largest = comp.groupBy("component").count().agg(F.max("count")).first()[0] or 0
    if largest > limit:
        raise ValueError(f"a component has {largest} nodes; dense solving ends at {limit}")
    marks = targets.select("set_id", "node").distinct()
    # A set meets only the components that hold a member of it; a component is one bounded group.
    held = marks.join(comp, "node").select("set_id", "component").distinct()
    cells = comp.join(held, "component").join(marks.withColumn("member", F.lit(True)), ["set_id", "node"], "left")
    arcs = moves.join(comp.withColumnRenamed("node", "src"), "src").groupBy("component").agg(F.collect_list("src").alias("s"), F.collect_list("dst").alias("d"), F.collect_list("p").alias("p"))
    rows = cells.groupBy("set_id", "component").agg(F.collect_list("node").alias("nodes"), F.collect_list(F.coalesce("member", F.lit(False))).alias("member")).join(arcs, "component", "left")

    def solve(batches: Iterator[pd.DataFrame]):
        for b in batches:
            for r in b.itertuples():
                ids = np.asarray(r.nodes)
                order = np.argsort(ids)
                ids, member = ids[order], np.asarray(r.member)[order]
                n = len(ids)
                p = np.zeros((n, n))
                if r.s is not None:
                    np.add.at(p, (np.searchsorted(ids, np.asarray(r.s)), np.searchsorted(ids, np.asarray(r.d))), np.asarray(r.p))
                h, out = np.zeros(n), ~member
                if kind == "dht":
                    if out.any():
                        h[out] = np.linalg.solve(np.eye(out.sum()) - decay * p[np.ix_(out, out)], p[np.ix_(out, member)].sum(axis=1))
                elif out.any():
                    h[out] = np.linalg.solve(np.eye(out.sum()) - p[np.ix_(out, out)], np.ones(out.sum()))
                yield pd.DataFrame({"set_id": r.set_id, "node": ids[out], "h": h[out]})

    return rows.mapInPandas(solve, "set_id string, node long, h double")


def dht_exact_dense(moves: DataFrame, nodes: DataFrame, targets: DataFrame, decay: float = DECAY, limit: int = 2000) -> DataFrame:
    """(set_id, node, h) by solving the linear system of every component that holds a member of the set.

    Nodes without a row have 0, as in :func:`dht_all_starts`. Components beyond ``limit`` are refused.
    """
    return _dense(moves, nodes, targets, "dht", decay, limit)


def hitting_time_exact(moves: DataFrame, nodes: DataFrame, targets: DataFrame, limit: int = 2000) -> DataFrame:
    """(set_id, node, h): expected steps to the set (undirected graphs). Nodes without a row cannot reach it."""
    return _dense(moves, nodes, targets, "steps", 1.0, limit)


# --- walks ----------------------------------------------------------------------------------------------------------


def walk_paths(adjacency: DataFrame, starts: DataFrame, walks: int = 600, max_steps: int = 12, seed: int = 42, cut_every: int = 4, weighted: bool = False) -> DataFrame:
    """(start, walk, path): walks of up to ``max_steps`` steps from each different start; a dead end cuts a path short.

    A path does not depend on any set: it is walked once and read for every set and every snapshot. Each step joins the
    walkers with the one block of their node's neighbours that the draw points to, so a hub is spread over its blocks.
    Blocks are as long as the adjacency was built with; with weights the draw is a share, and the block is the first
    whose shares go beyond it.
    """
    spark = starts.sparkSession
    walkers = starts.select("start").distinct().join(spark.range(walks).select(F.col("id").alias("walk")), how="cross")
    state = walkers.withColumn("node", F.col("start")).withColumn("path", F.array().cast("array<long>"))
    move = _stepper(adjacency, weighted)
    for step in range(1, max_steps + 1):
        state = move(with_mix(state, "__draw", "start", "walk", step, seed))
        state = _appended(state)
        if step % cut_every == 0 and step < max_steps:
            state = cut(state)
    return state.select("start", "walk", "path")


def _appended(state: DataFrame) -> DataFrame:
    """Walkers that stand on ``next``, which their path now ends with."""
    path = F.when(F.col("next").isNotNull(), F.concat("path", F.array("next"))).otherwise(F.col("path"))
    return state.select("start", "walk", F.col("next").alias("node"), path.alias("path"))


def _stepper(adjacency: DataFrame, weighted: bool) -> Callable[[DataFrame], DataFrame]:
    """A function that adds ``next`` to walkers with node and __draw: the neighbour that the draw points to.

    Walkers that have ended stand nowhere; they have a key each in the join, so that they gather in no task.
    """
    # Degrees first: the draw needs them to name the block.
    upto = F.transform(F.sort_array(F.collect_list(F.struct("block", F.element_at("cum", -1).alias("upto")))), lambda x: x["upto"])
    size = adjacency.groupBy("node").agg(F.first("deg").alias("deg"), upto.alias("uppers"))
    blocks = adjacency.select(F.col("node").alias("at"), F.col("block").alias("part"), "nbrs", "cum")
    one_block = adjacency.where("block > 0").limit(1).count() == 0
    # Where a node has several blocks its first is full.
    width = 1 << 31 if one_block else adjacency.agg(F.max(F.size("nbrs"))).first()[0]
    share = F.col("__draw").cast("double") / F.lit(2.0**32)
    place = F.expr("(__draw * deg) div 4294967296")

    whole = adjacency.select(F.col("node").alias("at"), "deg", "nbrs", "cum")
    sized = size.withColumnRenamed("node", "at")

    def move(state: DataFrame) -> DataFrame:
        state = state.withColumn("key", F.coalesce("node", F.xxhash64("start", "walk")))
        if one_block:
            state = state.join(whole, F.col("key") == F.col("at"), "left").drop("at")
        else:
            block = F.least(F.size(F.filter("uppers", lambda c: c <= share)), F.size("uppers") - 1) if weighted else F.floor(place / F.lit(width))
            state = state.join(sized, F.col("key") == F.col("at"), "left").drop("at").withColumn("turn", F.coalesce(block.cast("int"), F.lit(0)))
            state = state.join(blocks, (F.col("key") == F.col("at")) & (F.col("turn") == F.col("part")), "left").drop("at", "part", "turn")
        if weighted:
            chosen = F.least(F.size(F.filter("cum", lambda c: c <= share)), F.size("nbrs") - 1) + 1
        else:
            chosen = (place % F.lit(width)).cast("int") + 1
        return state.withColumn("next", F.when(F.col("node").isNotNull() & F.col("deg").isNotNull(), F.element_at("nbrs", chosen))).drop("key", "deg", "nbrs", "cum", "uppers", "__draw")

    return move


def walk_paths_projected(groups: DataFrame, members: DataFrame, starts: DataFrame, walks: int = 600, max_steps: int = 12, seed: int = 42, cut_every: int = 3) -> DataFrame:
    """(start, walk, path) on the graph that links all members of a group, weighted by shared groups, without its edges.

    groups and members as :func:`netcorr.operators.graph.projection` gives them. A step draws one of the node's groups in
    proportion to its other members, then one of these by place, so its rows are walkers, and a large group is spread
    over its places.
    """
    spark = starts.sparkSession
    walkers = starts.select("start").distinct().join(spark.range(walks).select(F.col("id").alias("walk")), how="cross")
    state = walkers.withColumn("node", F.col("start")).withColumn("path", F.array().cast("array<long>"))
    move = _stepper(groups, True)
    own = members.select(F.col("grp").alias("g"), F.col("node").alias("v"), "place", "size")
    at = members.select(F.col("grp").alias("g"), F.col("place").alias("p"), F.col("node").alias("next"))
    for step in range(1, max_steps + 1):
        state = move(with_mix(state, "__draw", "start", "walk", 2 * step - 1, seed)).withColumnRenamed("next", "grp")
        # Ended walkers have a key each here too; no group has a number below 0.
        state = state.withColumn("grp", F.coalesce("grp", F.least(F.xxhash64("start", "walk"), F.lit(-1))))
        state = state.join(own, (F.col("grp") == F.col("g")) & (F.coalesce("node", F.lit(0)) == F.col("v")), "left").drop("g", "v")
        state = with_mix(state, "__draw", "start", "walk", 2 * step, seed)
        # The others are numbered past the walker's own place.
        other = F.expr("(__draw * (size - 1)) div 4294967296")
        to = F.coalesce(other + (other >= F.col("place")).cast("long"), F.lit(0))
        state = _appended(state.withColumn("to", to).join(at, (F.col("grp") == F.col("g")) & (F.col("to") == F.col("p")), "left"))
        if step % cut_every == 0 and step < max_steps:
            state = cut(state)
    return state.select("start", "walk", "path")


def walk_paths_local(adjacency: DataFrame, starts: DataFrame, walks: int = 600, max_steps: int = 12, seed: int = 42, limit_bytes: int = 64 << 20) -> DataFrame:
    """The same paths where the whole adjacency is small: its size is checked, it is broadcast, and a start's walks are
    stepped together in one task, with no shuffle. Beyond ``limit_bytes`` they are made by :func:`walk_paths`."""
    arcs = adjacency.agg(F.sum(F.size("nbrs"))).first()[0] or 0
    if arcs * 8 > limit_bytes:
        return walk_paths(adjacency, starts, walks, max_steps, seed)
    shared = _shared_lists(adjacency)

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            if len(b):
                path, length = _steps_beside(shared.value, b["start"].to_numpy(np.int64), walks, max_steps, seed)
                yield pd.DataFrame({"start": np.repeat(b["start"].to_numpy(np.int64), walks), "walk": np.tile(np.arange(walks), len(b)), "path": [list(p[:n]) for p, n in zip(path, length)]})

    return starts.select("start").distinct().mapInPandas(run, "start long, walk long, path array<long>")


def _shared_lists(adjacency: DataFrame):
    """A broadcast of (node, place of its first neighbour, degree, all neighbours), for an adjacency that is small."""
    node, flat = _listed(adjacency)
    ids, first, deg = np.unique(node, return_index=True, return_counts=True)
    return adjacency.sparkSession.sparkContext.broadcast((ids, first, deg, flat))


def _listed(adjacency: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """The arcs of an adjacency that is small, in the order of both ends."""
    rows = adjacency.orderBy("node", "block").select("node", "nbrs").toArrow()
    flat = rows.column("nbrs").combine_chunks()
    if not len(flat):
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return np.repeat(rows.column("node").to_numpy(), flat.value_lengths().to_numpy(zero_copy_only=False)), flat.flatten().to_numpy(zero_copy_only=False)


def _steps_beside(lists: tuple, starts: np.ndarray, walks: int, max_steps: int, seed: int) -> tuple[np.ndarray, np.ndarray]:
    """Paths of all walks of some starts, a row a walk, which are back at the start where they have ended, and their lengths."""
    ids, first, deg, flat = lists
    start, walk = np.repeat(starts, walks), np.tile(np.arange(walks), len(starts))
    at, alive = start.copy(), np.ones(len(start), bool)
    path, length = np.repeat(start[:, None], max_steps, axis=1), np.zeros(len(start), np.int64)
    for step in range(1, max_steps + 1):
        if not len(ids):
            break
        k = np.searchsorted(ids, at).clip(max=len(ids) - 1)
        alive &= ids[k] == at
        place = (mix_numpy(start, walk, step, seed) * deg[k]) >> 32
        at = np.where(alive, flat[(first[k] + place).clip(max=len(flat) - 1)], start)
        path[:, step - 1] = at
        length += alive
    return path, length


#: Targets that may be broadcast, and members of a set that may travel in one array.
BROADCAST_TARGETS = 1 << 20
ARRAY_MEMBERS = 1 << 16


def first_hits(paths: DataFrame, problems: DataFrame, targets: DataFrame, membership: str = "join") -> DataFrame:
    """(set_id, start, walk, hit, steps): first step of each walk inside the set of each problem, null for none.

    membership: "join" shuffles visited nodes to the targets; "broadcast" sends the targets to the walks, up to
    ``BROADCAST_TARGETS`` rows; "array" looks a path up in an array of its set's members, up to ``ARRAY_MEMBERS`` a set.
    Beyond its bound a variant falls back to the join; results are the same.
    """
    if membership not in ("join", "broadcast", "array"):
        raise ValueError(f"membership {membership!r}")
    problems, targets = _stored_starts(problems, targets)
    walked = problems.join(paths, "start")
    if membership == "array" and (targets.groupBy("set_id").count().agg(F.max("count")).first()[0] or 0) <= ARRAY_MEMBERS:
        held = walked.join(targets.groupBy("set_id").agg(F.collect_list("node").alias("members")), "set_id", "left")
        inside = F.filter(F.sequence(F.lit(1), F.size("path")), lambda k: F.array_contains("members", F.element_at("path", k)) & (F.element_at("path", k) != F.col("start")))
        hit = F.when(F.col("members").isNotNull() & (F.size("path") > 0), F.array_min(inside))
        return held.select("set_id", "start", "walk", hit.alias("hit"), F.size("path").alias("steps"))
    steps = walked.select("set_id", "start", "walk", F.size("path").alias("steps"), F.posexplode_outer("path").alias("pos", "node"))
    marked = targets.withColumn("member", F.lit(True))
    if membership == "broadcast" and targets.limit(BROADCAST_TARGETS + 1).count() <= BROADCAST_TARGETS:
        marked = F.broadcast(marked)
    marked = steps.join(marked, ["set_id", "node"], "left")
    hit = F.col("member") & (F.col("node") != F.col("start"))
    return marked.groupBy("set_id", "start", "walk").agg(F.min(F.when(hit, F.col("pos") + 1)).alias("hit"), F.first("steps").alias("steps"))


def hit_histogram(hits: DataFrame, max_steps: int) -> DataFrame:
    """(set_id, start, walks, hits, misses, dead, hit_at): whole numbers, so nothing depends on order."""
    found = F.col("hit") <= max_steps
    return hits.groupBy("set_id", "start").agg(
        F.count("*").alias("walks"),
        F.count(F.when(found, 1)).alias("hits"),
        F.count(F.when(~F.coalesce(found, F.lit(False)) & (F.col("steps") >= max_steps), 1)).alias("misses"),
        F.count(F.when(~F.coalesce(found, F.lit(False)) & (F.col("steps") < max_steps), 1)).alias("dead"),
        F.array(*[F.count(F.when(F.col("hit") == k, 1)) for k in range(1, max_steps + 1)]).alias("hit_at"),
    )


#: Cells of paths that a task holds at once.
CELLS = 1 << 20


def hit_counts(paths: DataFrame, problems: DataFrame, targets: DataFrame, walks: int, max_steps: int) -> DataFrame:
    """As :func:`hit_histogram` of :func:`first_hits`, without a row for each problem and step of a walk.

    A start's walks are looked at once for all its sets: only where a start and a node that it reaches share a set are
    steps brought to the problem.
    """
    problems, targets = _stored_starts(problems, targets)
    paths, ours = stored(paths, "paths"), _sets_of_starts(problems)
    reached = paths.select("start", F.explode(F.array_distinct("path")).alias("node")).distinct()
    whole = paths.groupBy("start").agg(F.count(F.when(F.size("path") >= max_steps, 1)).alias("whole"))
    at = F.array(*[F.count(F.when(F.col("pos") == k, 1)) for k in range(max_steps)])

    def count(met: DataFrame) -> DataFrame:
        steps = paths.select("start", "walk", F.size("path").alias("steps"), F.posexplode("path").alias("pos", "node"))
        first = steps.join(met, ["start", "node"]).groupBy("start", "code", "walk").agg(F.min("pos").alias("pos"), F.first("steps").alias("steps"))
        return first.groupBy("start", "code").agg(at.alias("hit_at"), F.count(F.when(F.col("steps") >= max_steps, 1)).alias("whole_hits"))

    def plainly(problems: DataFrame) -> DataFrame:
        return hit_histogram(first_hits(paths, problems, targets), max_steps)

    return _counted(ours, targets, reached, whole, count, plainly, walks, max_steps)


def hit_counts_local(adjacency: DataFrame, problems: DataFrame, targets: DataFrame, walks: int, max_steps: int, seed: int = 42, limit_bytes: int = 64 << 20) -> DataFrame:
    """As :func:`hit_counts` on the paths of :func:`walk_paths_local`, which are walked in the tasks and not kept.

    What walks in one component is brought together, so that neither paths nor nodes they reach are shuffled.
    """
    arcs = adjacency.agg(F.sum(F.size("nbrs"))).first()[0] or 0
    if arcs * 8 > limit_bytes:
        return hit_counts(walk_paths(adjacency, problems, walks, max_steps, seed), problems, targets, walks, max_steps)
    spark = adjacency.sparkSession
    lists = beside.Lists(*_listed(adjacency), cores=spark.sparkContext.defaultParallelism)
    return beside.hit_counts(spark, lists, problems, targets, walks, max_steps, seed)


def _sets_of_starts(problems: DataFrame) -> DataFrame:
    """(start, sets), stored: a row for each start."""
    return stored(problems.groupBy("start").agg(F.collect_list("set_id").alias("sets")), "problems")


def _code(name: Column) -> Column:
    """Four bytes for a set, which may be those of another set too."""
    return F.xxhash64(name).bitwiseAND((1 << 31) - 1).cast("int")


def _counted(ours: DataFrame, targets: DataFrame, reached: DataFrame, whole: DataFrame, count: Callable[[DataFrame], DataFrame], plainly: Callable[[DataFrame], DataFrame], walks: int, max_steps: int) -> DataFrame:
    """The histogram of all problems in ours(start, sets) from reached(start, node) and whole(start, whole), how many walks are whole.

    count(met) gives (start, code, hit_at, whole_hits) for met(start, node, code). Sets travel as codes; those that share one are left
    to plainly.
    """
    names = ours.select(F.explode("sets").alias("set_id")).unionByName(targets.select("set_id")).distinct()
    twice = cut(names.groupBy(_code(F.col("set_id")).alias("code")).agg(F.count("*").alias("n")).where("n > 1").select("code"))
    clash = bool(twice.take(1))
    each = ours.select("start", F.explode("sets").alias("set_id"))
    codes = F.transform("sets", _code)
    theirs = targets.groupBy("node").agg(F.collect_list(_code(F.col("set_id"))).alias("theirs"))
    both = reached.where("start <> node").join(ours.select("start", codes.alias("ours")), "start").join(theirs, "node")
    met = both.select("start", "node", F.explode(F.array_intersect("ours", "theirs")).alias("code"))
    found = count(met).groupBy("start").agg(F.map_from_entries(F.collect_list(F.struct("code", F.struct("hit_at", "whole_hits")))).alias("found"))
    known = ours.join(whole, "start", "left").join(found, "start", "left").select("start", F.explode("sets").alias("set_id"), F.coalesce("whole", F.lit(0)).alias("whole"), "found")
    own, none = F.col("found")[_code(F.col("set_id"))], F.lit(0).cast("long")
    known = known.select("set_id", "start", "whole", F.coalesce(own["hit_at"], F.array_repeat(none, max_steps)).alias("hit_at"), F.coalesce(own["whole_hits"], none).alias("whole_hits"))
    hits, misses = F.aggregate("hit_at", none, lambda a, x: a + x), F.col("whole") - F.col("whole_hits")
    out = known.select("set_id", "start", F.lit(walks).cast("long").alias("walks"), hits.alias("hits"), misses.alias("misses"), (F.lit(walks) - hits - misses).alias("dead"), "hit_at")
    if clash:
        same = F.col("code") == _code(F.col("set_id"))
        few = plainly(cut(each.join(F.broadcast(twice), same, "left_semi")))
        out = out.join(F.broadcast(twice), same, "left_anti").unionByName(few.select(*out.columns))
    return out


def bracket(histogram: DataFrame, max_steps: int, decay: float = DECAY) -> DataFrame:
    """With lo and hi: hits have their weight, a miss lies between 0 and ``decay ** max_steps``, a dead end is 0."""
    got = sum((F.col("hit_at")[k] * F.lit(decay**k) for k in range(max_steps)), F.lit(0.0))
    return histogram.withColumn("lo", got / F.col("walks")).withColumn("hi", F.col("lo") + F.col("misses") * F.lit(decay**max_steps) / F.col("walks"))


def dht_walks(adjacency: DataFrame, problems: DataFrame, targets: DataFrame, walks: int = 600, max_steps: int = 12, seed: int = 42, decay: float = DECAY, local: bool = False, weighted: bool = False) -> DataFrame:
    """(set_id, start, walks, hits, misses, dead, hit_at, lo, hi) by capped walks.

    local: step them beside a broadcast adjacency where that is small enough (unweighted graphs).
    """
    if not max_steps or max_steps < 1 or walks < 1:
        raise ValueError("walks and max_steps must be positive; uncapped walks need a safety cap as max_steps")
    if local and not weighted:
        counts = hit_counts_local(adjacency, problems, targets, walks, max_steps, seed)
    else:
        counts = hit_counts(walk_paths(adjacency, problems, walks, max_steps, seed, weighted=weighted), problems, targets, walks, max_steps)
    return bracket(counts, max_steps, decay)


def dht_walks_projected(groups: DataFrame, members: DataFrame, problems: DataFrame, targets: DataFrame, walks: int = 600, max_steps: int = 12, seed: int = 42, decay: float = DECAY) -> DataFrame:
    """As :func:`dht_walks`, over groups instead of edges."""
    paths = walk_paths_projected(groups, members, problems, walks, max_steps, seed)
    return bracket(hit_histogram(first_hits(paths, problems, targets), max_steps), max_steps, decay)


# --- graphs of separate groups --------------------------------------------------------------------------------------


def _in_cliques(cliques: DataFrame, problems: DataFrame, targets: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Problems with their start's group and place, and targets with theirs: a walk never leaves its start's group."""
    problems, targets = _stored_starts(problems, targets)
    at = problems.join(cliques.withColumnRenamed("node", "start"), "start", "left")
    return at, targets.join(cliques.select("node", "grp", "place"), "node")


def dht_iterative_cliques(cliques: DataFrame, problems: DataFrame, targets: DataFrame, iterations: int = 9, decay: float = DECAY) -> DataFrame:
    """As :func:`dht_iterative` on the graph that ``graph.cliques`` stands for, without its edges.

    All nodes of a group but the start and the targets hold the same mass after every step, so a step is done with two
    numbers: the start's mass and that of all these.
    """
    at, inside = _in_cliques(cliques, problems, targets)
    held = inside.groupBy("set_id", "grp").agg(F.count("*").alias("k"))
    own = inside.select("set_id", F.col("node").alias("start"), F.lit(1).alias("own"))
    state = at.join(held, ["set_id", "grp"], "left").join(own, PROBLEM, "left")
    state = state.select(*PROBLEM, F.coalesce("size", F.lit(1)).alias("size"), (F.coalesce("k", F.lit(0)) - F.coalesce("own", F.lit(0))).alias("k"))
    state = state.withColumn("rest", F.col("size") - 1 - F.col("k"))
    # A node alone in its group goes nowhere.
    p = F.when(F.col("size") > 1, 1 / (F.col("size") - 1)).otherwise(0.0)
    state = state.withColumns({"p": p, "first": F.lit(1.0), "others": F.lit(0.0), "lo": F.lit(0.0)})
    for t in range(iterations + 1):
        hit = (F.col("first") + F.col("others")) * F.col("p") * F.col("k")
        kept = {"first": F.col("others") * F.col("p"), "others": (F.col("first") * F.col("rest") + F.col("others") * (F.col("rest") - 1)) * F.col("p")}
        if t < iterations:
            state = state.withColumns({"lo": F.col("lo") + hit * F.lit(decay**t), **kept})
    ahead = hit * F.lit(decay**iterations) + (kept["first"] + kept["others"]) * F.lit(decay ** (iterations + 1))
    return state.select(*PROBLEM, "lo", (F.col("lo") + ahead).alias("hi"))


def dht_iterative_stars(edges: DataFrame, problems: DataFrame, targets: DataFrame, iterations: int = 9, decay: float = DECAY) -> DataFrame:
    """As :func:`dht_iterative` on separate stars, edges(src, dst) from hubs to leaves of their own.

    The leaves that are neither start nor target hold the same mass after every step, so a step is done with three
    numbers a problem: the mass of the hub, of a start that is a leaf, and of these.
    """
    problems, targets = _stored_starts(problems, targets)
    leaves = edges.select(F.col("src").alias("hub"), F.col("dst").alias("node"))
    sizes = leaves.groupBy("hub").agg(F.count("*").alias("n"))
    places = leaves.select("hub", F.col("node").alias("start"), F.lit(1).alias("leaf")).unionByName(sizes.select("hub", F.col("hub").alias("start"), F.lit(0).alias("leaf")))
    held = targets.join(leaves, "node").groupBy("set_id", "hub").agg(F.count("*").alias("k"))
    middle = targets.select("set_id", F.col("node").alias("hub"), F.lit(1).alias("middle"))
    own = targets.select("set_id", F.col("node").alias("start"), F.lit(1).alias("own"))
    rows = problems.join(places, "start", "left").join(sizes, "hub", "left").join(held, ["set_id", "hub"], "left").join(middle, ["set_id", "hub"], "left").join(own, PROBLEM, "left")
    rows = rows.select(*PROBLEM, *[F.coalesce(c, F.lit(0)).cast("double").alias(c) for c in ("n", "leaf", "k", "middle", "own")])

    def solve(batches: Iterator[pd.DataFrame]):
        for b in batches:
            leaf, n = b["leaf"].to_numpy(), b["n"].to_numpy()
            k = b["k"].to_numpy() - leaf * b["own"].to_numpy()
            # A start is no target of its own problem, the hub neither.
            middle = b["middle"].to_numpy() * leaf
            each = np.divide(1.0, n, out=np.zeros(len(b)), where=n > 0)
            hub, first, others, lo = (1 - leaf) * (n > 0), leaf.copy(), np.zeros(len(b)), np.zeros(len(b))
            for t in range(iterations + 1):
                hit = (first + others) * middle + hub * k * each
                hub, first, others = (first + others) * (1 - middle), hub * leaf * each, hub * (n - k - leaf) * each
                if t < iterations:
                    lo = lo + decay**t * hit
            hi = lo + decay**iterations * hit + decay ** (iterations + 1) * (hub + first + others)
            yield pd.DataFrame({"set_id": b["set_id"], "start": b["start"], "lo": lo, "hi": hi})

    return rows.mapInPandas(solve, "set_id string, start long, lo double, hi double")


def dht_walks_cliques(cliques: DataFrame, problems: DataFrame, targets: DataFrame, walks: int = 600, max_steps: int = 12, seed: int = 42, decay: float = DECAY) -> DataFrame:
    """As :func:`dht_walks` on the graph that ``graph.cliques`` stands for, by the same walks, without its edges.

    A set's members in a group and the starts that walk there meet in one row, and hits are counted beside the walks, so
    what is shuffled is problems and targets, never steps. Starts with no target in their group are not walked.
    """
    at, inside = _in_cliques(cliques, problems, targets)
    held = inside.groupBy("set_id", "grp").agg(F.collect_list("place").alias("members"))
    own = inside.select("set_id", F.col("node").alias("start"), F.lit(1).alias("own"))
    known = at.join(own, PROBLEM, "left").join(held.select("set_id", "grp", F.size("members").alias("k")), ["set_id", "grp"], "left")
    known = known.withColumn("some", F.coalesce(F.col("k") > F.coalesce("own", F.lit(0)), F.lit(False)))
    some = known.where("some").groupBy("set_id", "grp").agg(F.first("size").alias("size"), F.collect_list(F.struct("start", "place")).alias("s"))
    rows = some.join(held, ["set_id", "grp"]).select("set_id", "size", F.col("s.start").alias("starts"), F.col("s.place").alias("places"), "members")
    at_once = max(1, (1 << 20) // walks)

    def run(batches: Iterator[pd.DataFrame]):
        for b in batches:
            if not len(b):
                continue
            row = np.repeat(np.arange(len(b)), [len(x) for x in b["starts"]])
            start, place = (np.concatenate([np.asarray(x, np.int64) for x in b[c]]) for c in ("starts", "places"))
            size, names = b["size"].to_numpy(np.int64)[row], b["set_id"].to_numpy()[row]
            # A member is a number of its row and its place.
            span = int(b["size"].max())
            members = np.sort(np.concatenate([np.asarray(x, np.int64) + k * span for k, x in enumerate(b["members"])]))
            for i in range(0, len(start), at_once):
                part = slice(i, i + at_once)
                n = len(start[part])
                who, walk = np.repeat(np.arange(n), walks), np.tile(np.arange(walks), n)
                first, home, others, base = start[part][who], place[part][who], size[part][who] - 1, row[part][who] * span
                here, hit = home.copy(), np.zeros(len(who), np.int64)
                for step in range(1, max_steps + 1):
                    other = (mix_numpy(first, walk, step, seed) * others) >> 32
                    here = other + (other >= here)
                    met = members[np.searchsorted(members, base + here).clip(max=len(members) - 1)] == base + here
                    hit = np.where((hit == 0) & met & (here != home), step, hit)
                counts = np.bincount(who * (max_steps + 1) + hit, minlength=n * (max_steps + 1)).reshape(n, max_steps + 1)
                yield pd.DataFrame({"set_id": names[part], "start": start[part], "walks": walks, "hits": walks - counts[:, 0], "misses": counts[:, 0], "dead": 0, "hit_at": counts[:, 1:].tolist()})

    found = rows.mapInPandas(run, "set_id string, start long, walks long, hits long, misses long, dead long, hit_at array<long>")
    stays = F.when(F.col("size") > 1, walks).otherwise(0).cast("long")
    nothing = known.where("not some").select(*PROBLEM, F.lit(walks).cast("long").alias("walks"), F.lit(0).cast("long").alias("hits"), stays.alias("misses"), (F.lit(walks) - stays).alias("dead"), F.array_repeat(F.lit(0).cast("long"), max_steps).alias("hit_at"))
    return bracket(found.unionByName(nothing), max_steps, decay)


def dht_from_index(index: DataFrame, occ: DataFrame, max_steps: int, decay: float = DECAY) -> DataFrame:
    """Brackets of every event at every indexed start that is its member, from walks made before.

    Members without indexed walks are no starts: the index is what was sampled.
    """
    from netcorr.operators.events import targets

    problems = occ.select(F.col("event").alias("set_id"), F.col("node").alias("start")).join(index.select("start").distinct(), "start", "left_semi")
    return bracket(hit_histogram(first_hits(index, problems, targets(occ)), max_steps), max_steps, decay)


def hitting_time_truncated(adjacency: DataFrame, problems: DataFrame, targets: DataFrame, cap: int = 10, walks: int = 600, seed: int = 42) -> DataFrame:
    """(set_id, start, steps): mean of the smaller of hitting time and cap, over sampled walks."""
    hits = first_hits(walk_paths(adjacency, problems, walks, cap, seed), problems, targets)
    return hits.groupBy("set_id", "start").agg((F.sum(F.coalesce("hit", F.lit(cap))) / F.count("*")).alias("steps"))


# --- pairwise proximities -------------------------------------------------------------------------------------------


def personalized_pagerank(moves: DataFrame, starts: DataFrame, alpha: float = 0.15, iterations: int = 10, cut_every: int = 3) -> DataFrame:
    """(start, node, score): mass that restarts at the start with probability alpha in each step."""
    s = starts.select("start").distinct()
    mass = s.select("start", F.col("start").alias("node"), F.lit(1.0).alias("mass"), F.lit(alpha).alias("score"))
    # Rows carry both the walking mass and what has settled; a step moves the one and keeps the other.
    for k in range(1, iterations + 1):
        moved = mass.where("mass > 0").join(moves, F.col("node") == F.col("src")).select("start", F.col("dst").alias("node"), (F.col("mass") * F.col("p") * (1 - alpha)).alias("mass"), F.lit(0.0).alias("score"))
        kept = mass.select("start", "node", F.lit(0.0).alias("mass"), "score")
        mass = moved.unionByName(kept).groupBy("start", "node").agg(F.sum("mass").alias("mass"), F.sum("score").alias("score")).withColumn("score", F.col("score") + F.lit(alpha) * F.col("mass"))
        if k % cut_every == 0:
            mass = cut(mass)
    return mass.select("start", "node", "score")


def hitting_time_truncated_iterative(moves: DataFrame, problems: DataFrame, targets: DataFrame, cap: int = 10, cut_every: int = 3) -> DataFrame:
    """(set_id, start, steps): the same mean without sampling.

    The mean of min(T, cap) is the sum over k < cap of the chance that k steps have not hit: 1, and 1 less all that was
    collected up to k.
    """
    problems, targets = _stored_starts(problems, targets)
    state, split = _begin(problems), split_hubs(moves)
    for t in range(1, cap):
        # What enters at step t saves the cap - t steps that are left.
        state = _step(state, split, targets, float(cap - t))
        state = cut(state) if t % cut_every == 0 else state
    return state.groupBy(*PROBLEM).agg((F.lit(float(cap)) - F.sum("lo")).alias("steps"))


def katz(arcs: DataFrame, starts: DataFrame, beta: float = 0.05, length: int = 4) -> DataFrame:
    """(start, node, score): walks of each length up to ``length``, weighted by beta to their length.

    beta must lie below the inverse of the largest eigenvalue, which is no larger than the largest degree.
    """
    top = arcs.groupBy("src").count().agg(F.max("count")).first()[0] or 0
    if beta * top >= 1 and beta * spectral_bound(arcs) >= 1:
        raise ValueError(f"beta {beta} is not below the inverse of the largest eigenvalue")
    front = starts.select("start").distinct().select("start", F.col("start").alias("node"), F.lit(1.0).alias("n"))
    out = None
    for k in range(1, length + 1):
        front = front.join(arcs.select("src", "dst"), F.col("node") == F.col("src")).groupBy("start", F.col("dst").alias("node")).agg(F.sum("n").alias("n"))
        front = cut(front)
        part = front.select("start", "node", (F.col("n") * F.lit(beta**k)).alias("score"))
        out = part if out is None else out.unionByName(part)
    return out.groupBy("start", "node").agg(F.sum("score").alias("score"))


def spectral_bound(arcs: DataFrame, iterations: int = 20) -> float:
    """Largest eigenvalue by power iteration, which Katz' beta must stay below the inverse of."""
    x = arcs.select(F.col("src").alias("node")).distinct().withColumn("x", F.lit(1.0))
    top = 0.0
    for k in range(iterations):
        y = arcs.join(x, F.col("dst") == F.col("node")).groupBy(F.col("src").alias("node")).agg(F.sum("x").alias("x"))
        y = cut(y)
        norm = y.agg(F.sqrt(F.sum(F.col("x") ** 2))).first()[0]
        if not norm:
            return 0.0
        before = x.agg(F.sqrt(F.sum(F.col("x") ** 2))).first()[0]
        top = norm / before
        x = y.withColumn("x", F.col("x") / norm)
    return top


def distances(arcs: DataFrame, starts: DataFrame, cap: int = 3) -> DataFrame:
    """(start, node, dist): nodes within ``cap`` steps of each start, by breadth-first levels."""
    front = starts.select("start").distinct().select("start", F.col("start").alias("node"))
    seen = front.withColumn("dist", F.lit(0))
    for k in range(1, cap + 1):
        step = front.join(arcs.select("src", "dst"), F.col("node") == F.col("src")).select("start", F.col("dst").alias("node")).distinct()
        front = cut(step.join(seen, ["start", "node"], "left_anti"))
        seen = seen.unionByName(front.withColumn("dist", F.lit(k)))
    return seen
