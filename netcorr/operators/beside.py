"""Hits counted beside a graph that is small enough to be sent to every task.

Nodes that have arcs are numbered in the order of their ids. A walk never leaves its component, so what shares one is
brought together once: its starts, with the sets they walk to, and its members. A component with a large share of the nodes
is cut by starts, and its members go to every part.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netcorr.functions.accuracy import DECAY
from netcorr.functions.draws import mix_numpy

#: Cells of paths that a task holds at once, nodes of one bucket of small components, and the most parts of a large one.
CELLS = 1 << 22
BUCKET = 1 << 12
MOST_PARTS = 64
#: Members of a set in one bucket that are looked up one by one; where there are more, paths are looked up among them.
FEW = 64
#: Bytes of neighbour lists that a task keeps, made from groups.
KEPT = 64 << 20


def _components(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The least node of each node's component: roots are hooked onto lesser ones and paths to them shortened."""
    label = np.arange(n)
    while len(a):
        x, y = label[a], label[b]
        apart = x != y
        if not apart.any():
            break
        a, b, x, y = a[apart], b[apart], x[apart], y[apart]
        np.minimum.at(label, np.maximum(x, y), np.minimum(x, y))
        while not np.array_equal(nearer := label[label], label):
            label = nearer
    return label


class _Beside:
    """ids, and where each node's component is worked on."""

    def deal(self, component: np.ndarray, cores: int) -> None:
        """where: a node's first bucket and, less one, the parts of its component, as one number."""
        n = len(self.ids)
        sizes = np.bincount(component, minlength=max(1, n))
        parts = np.clip(-(-sizes * min(cores, MOST_PARTS) // max(1, n)), 1, MOST_PARTS)
        small = max(1, min(cores, n // 64), n // BUCKET)
        large = parts > 1
        first = np.where(large, small + np.cumsum(np.where(large, parts, 0)) - parts, np.arange(len(sizes)) % small)
        self.where = ((first << 6) | (parts - 1))[component] if n else np.zeros(0, np.int64)
        #: Starts without arcs go to buckets of their own.
        self.alone = int(small + parts[large].sum())
        self.buckets = self.alone + small

    def linked(self, spark):
        """A column function: 1 for nodes that have arcs, else 0."""
        ids = spark.sparkContext.broadcast(self.ids)

        @F.pandas_udf("int")
        def known(node: pd.Series) -> pd.Series:
            return node.isin(ids.value).astype("int32")

        return known

    def paths(self, at: np.ndarray, walks: int, max_steps: int, seed: int) -> np.ndarray:
        """Nodes of all walks from some starts, (starts, walks, steps), -1 from where a walk has ended."""
        start, walk = np.repeat(self.ids[at], walks), np.tile(np.arange(walks), len(at))
        here, path = np.repeat(at, walks), np.full((len(at) * walks, max_steps), -1, np.int32)
        live = np.arange(len(here))
        for step in range(1, max_steps + 1):
            to = self.step(here, mix_numpy(start[live], walk[live], step, seed))
            if (to < 0).any():
                live, to = live[to >= 0], to[to >= 0]
            here = to
            path[live, step - 1] = to
        return path.reshape(len(at), walks, max_steps)


class Lists(_Beside):
    """The neighbours of every node, given as arcs in the order of both ends."""

    def __init__(self, node: np.ndarray, nbr: np.ndarray, cores: int):
        self.ids = np.unique(np.concatenate([node, nbr]))
        at = np.searchsorted(self.ids, node)
        self.flat = np.searchsorted(self.ids, nbr).astype(np.int32)
        self.deg = np.bincount(at, minlength=len(self.ids))
        self.first = np.cumsum(self.deg) - self.deg
        self.deal(_components(len(self.ids), at, self.flat), cores)

    def step(self, at: np.ndarray, draw: np.ndarray) -> np.ndarray:
        deg = self.deg[at]
        place = self.first[at] + ((draw * deg) >> 32)
        return np.where(deg > 0, self.flat[place.clip(max=len(self.flat) - 1)], -1)


class Groups(_Beside):
    """The graph that links all members of a group, from its memberships: a node's neighbours are made when they are asked for.

    Nodes that lie in the same groups have the same neighbours but for themselves, so a list is made for each class of these.
    Of an edge whose draw is below ``removed`` nothing is left.
    """

    def __init__(self, grp: np.ndarray, node: np.ndarray, cores: int, removed: int = 0, seed: int = 42):
        self.removed, self.seed = removed, seed
        self.ids, at = np.unique(node, return_inverse=True)
        order = np.lexsort((at, grp))
        grp, at = grp[order], at[order].astype(np.int32)
        # Groups of the same members are one.
        begin = np.flatnonzero(np.r_[True, grp[1:] != grp[:-1]]) if len(grp) else np.zeros(0, np.int64)
        names: dict[bytes, int] = {}
        self.members, number = [], np.zeros(len(begin), np.int64)
        for k, m in enumerate(np.split(at, begin[1:]) if len(at) else []):
            number[k] = names.setdefault(m.tobytes(), len(names))
            if number[k] == len(self.members):
                self.members.append(m)
        own = np.unique(at.astype(np.int64) * max(1, len(names)) + np.repeat(number, np.diff(np.r_[begin, len(at)])))
        of, g = own // max(1, len(names)), own % max(1, len(names))
        begin = np.flatnonzero(np.r_[True, of[1:] != of[:-1]]) if len(of) else np.zeros(0, np.int64)
        kinds: dict[bytes, int] = {}
        self.groups, self.kind = [], np.zeros(len(self.ids), np.int64)
        for k, x in enumerate(np.split(g, begin[1:]) if len(g) else []):
            self.kind[k] = kinds.setdefault(x.tobytes(), len(kinds))
            if self.kind[k] == len(self.groups):
                self.groups.append(x)
        # A group is held together by its least member.
        least = np.array([m[0] for m in self.members], np.int64)[g] if len(g) else g
        self.deal(_components(len(self.ids), of, least), cores)
        self.kept: dict[int, np.ndarray] = {}
        self.kinds: list[np.ndarray] | None = None
        self.bytes = 0

    def closed(self, kind: int) -> np.ndarray:
        """All members of a class's groups, its own nodes included."""
        parts = [self.members[g] for g in self.groups[kind]]
        if len(parts) == 1:
            return parts[0]
        if sum(map(len, parts)) < len(self.ids) // 16:
            return np.unique(np.concatenate(parts))
        inside = np.zeros(len(self.ids), bool)
        for m in parts:
            inside[m] = True
        return np.flatnonzero(inside).astype(np.int32)

    def _list(self, key: int, make: Callable[[int], np.ndarray]) -> np.ndarray:
        if (got := self.kept.get(key)) is None:
            got = make(key)
            if self.bytes + got.nbytes > KEPT:
                self.kept.clear()
                self.bytes = 0
            self.kept[key] = got
            self.bytes += got.nbytes
        return got

    def left(self, node: int) -> np.ndarray:
        """Neighbours of a node by the edges that were not removed."""
        near = self.closed(self.kind[node])
        near = near[near != node]
        own, other = self.ids[node], self.ids[near]
        return near[mix_numpy(np.minimum(own, other), np.maximum(own, other), 7, self.seed) >= self.removed]

    def step(self, at: np.ndarray, draw: np.ndarray) -> np.ndarray:
        to = np.full(len(at), -1, np.int32)
        by = at if self.removed else self.kind[at]
        order = np.argsort(by, kind="stable")
        begin = np.flatnonzero(np.r_[True, by[order][1:] != by[order][:-1]]) if len(order) else []
        for rows in np.split(order, begin[1:]) if len(order) else []:
            key = int(by[rows[0]])
            near = self._list(key, self.left if self.removed else self.closed)
            if self.removed:
                if len(near):
                    to[rows] = near[(draw[rows] * len(near)) >> 32]
            elif len(near) > 1:
                # The others are numbered past the walker's own place.
                place = (draw[rows] * (len(near) - 1)) >> 32
                to[rows] = near[place + (place >= np.searchsorted(near, at[rows]))]
        return to


    def pushed(self, mass: np.ndarray) -> np.ndarray:
        """mass(nodes, problems), one step on: every node hands equal parts to its neighbours."""
        if self.kinds is None:
            self.order = np.argsort(self.kind, kind="stable")
            sizes = np.bincount(self.kind)
            self.begin = np.cumsum(sizes) - sizes
            # Classes among a class's neighbours: one node of each stands for it.
            one = np.zeros(len(self.ids), bool)
            one[self.order[self.begin]] = True
            self.kinds = [self.kind[near[one[near]]].astype(np.int32) for near in map(self.closed, range(len(self.groups)))]
            self.degree = np.array([sizes[k].sum() - 1 for k in self.kinds])[self.kind]
        part = mass / self.degree[:, None]
        sums = np.add.reduceat(part[self.order], self.begin, axis=0)
        got = np.stack([sums[k].sum(axis=0) for k in self.kinds])
        # Where nothing comes in, rounding may leave less than nothing.
        return np.maximum(got[self.kind] - part, 0.0)


def first_steps(path: np.ndarray, row: np.ndarray, event: np.ndarray, of: np.ndarray, member: np.ndarray, n: int) -> np.ndarray:
    """(problems, walks): the first step, from 0, at which a walk is at a member of the problem's set; all steps where at none.

    path(starts, walks, steps) does not hold the starts themselves. Problems are a row of path and a set each; of and
    member are the sets' members.
    """
    _, walks, steps = path.shape
    first = np.full((len(row), walks), steps, np.int16)
    order = np.argsort(of, kind="stable")
    of, member = of[order], member[order]
    sizes = np.bincount(of, minlength=int(event.max(initial=-1)) + 1)
    begin = np.cumsum(sizes) - sizes
    k = sizes[event]
    few = np.flatnonzero((k > 0) & (k <= FEW))
    if len(few):
        flat = path.reshape(len(path), -1)
        reached = (np.arange(len(path))[:, None] * n + flat)[flat >= 0]
        reached = np.unique(reached) if len(reached) else np.full(1, -1)
        for i in range(0, len(few), CELLS // FEW):
            some = few[i : i + CELLS // FEW]
            problem = np.repeat(some, k[some])
            place = np.arange(len(problem)) - np.repeat(np.cumsum(k[some]) - k[some], k[some])
            node = member[begin[event[problem]] + place]
            key = row[problem].astype(np.int64) * n + node
            met = reached[np.searchsorted(reached, key).clip(max=len(reached) - 1)] == key
            problem, node = problem[met], node[met]
            at_once = max(1, CELLS // (walks * steps))
            for j in range(0, len(problem), at_once):
                p = problem[j : j + at_once]
                cells = path[row[p]] == node[j : j + at_once, None, None]
                found = np.where(cells.any(axis=2), cells.argmax(axis=2), steps).astype(np.int16)
                new = np.flatnonzero(np.r_[True, p[1:] != p[:-1]])
                first[p[new]] = np.minimum(first[p[new]], np.minimum.reduceat(found, new, axis=0))
    # The place after the last stands for ended walks.
    inside, many = np.zeros(n + 1, bool), np.flatnonzero(k > FEW)
    many = many[np.argsort(event[many], kind="stable")]
    for some in np.split(many, np.flatnonzero(event[many][1:] != event[many][:-1]) + 1) if len(many) else []:
        e = event[some[0]]
        inside[member[begin[e] : begin[e] + sizes[e]]] = True
        for j in range(0, len(some), max(1, CELLS // (walks * steps))):
            p = some[j : j + max(1, CELLS // (walks * steps))]
            cells = inside[path[row[p]]]
            first[p] = np.where(cells.any(axis=2), cells.argmax(axis=2), steps)
        inside[member[begin[e] : begin[e] + sizes[e]]] = False
    return first


def _lists(x: np.ndarray) -> pa.Array:
    """Rows of a matrix as lists."""
    return pa.ListArray.from_arrays(pa.array(np.arange(len(x) + 1) * x.shape[1], pa.int32()), pa.array(np.ascontiguousarray(x).ravel(), pa.int64()))


def together(spark, shared, problems: DataFrame, targets: DataFrame, work: Callable, schema: str) -> DataFrame:
    """work(problems, targets) of what walks in the same components, as Arrow tables; problems(set_id, start, ...), targets(set_id, node, ...).

    Targets on nodes without arcs are in no bucket. Rows may be repeated.
    """
    alone, buckets = shared.value.alone, shared.value.buckets

    @F.pandas_udf("long")
    def place(node: pd.Series) -> pd.Series:
        x, ids = node.fillna(0).to_numpy(np.int64), shared.value.ids
        if not len(ids):
            return pd.Series(np.full(len(x), -1))
        k = np.searchsorted(ids, x).clip(max=len(ids) - 1)
        return pd.Series(np.where((ids[k] == x) & node.notna().to_numpy(), shared.value.where[k], -1))

    # Both sides may come from the same table: the columns of one get names of their own.
    targets = targets.select(*[F.col(c).alias(c) for c in targets.columns])
    first, parts = F.expr("cast(shiftright(__at, 6) as int)"), F.expr("cast(__at & 63 as int)")
    part = F.pmod(F.xxhash64("start"), parts + 1).cast("int")
    own = F.pmod(F.xxhash64("start"), F.lit(buckets - alone)).cast("int")
    left = problems.withColumn("__at", place("start")).withColumn("bucket", F.when(F.col("__at") >= 0, first + part).otherwise(F.lit(alone) + own)).drop("__at")
    right = targets.withColumn("__at", place("node")).where("__at >= 0").withColumn("bucket", F.explode(F.sequence(first, first + parts))).drop("__at")
    n = min(2 * buckets, 4000)
    return left.repartition(n, "bucket").groupBy("bucket").cogroup(right.repartition(n, "bucket").groupBy("bucket")).applyInArrow(work, schema)


def coded(problems: pa.Table, targets: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """The sets of problems and of targets, by the same numbers."""
    names = pa.concat_arrays([*problems.column("set_id").chunks, *targets.column("set_id").chunks]).dictionary_encode().indices.to_numpy(zero_copy_only=False)
    return names[: len(problems)].astype(np.int64), names[len(problems) :].astype(np.int64)


def hit_counts(spark, lists: _Beside, problems: DataFrame, targets: DataFrame, walks: int, max_steps: int, seed: int = 42) -> DataFrame:
    """(set_id, start, walks, hits, misses, dead, hit_at), as :func:`netcorr.operators.proximity.hit_histogram` has it.

    A start is walked once, in the task that has its component, for all its sets.
    """
    shared = spark.sparkContext.broadcast(lists)

    def work(ours: pa.Table, theirs: pa.Table) -> pa.Table:
        g, n = shared.value, len(shared.value.ids)
        event, of = coded(ours, theirs)
        start = ours.column("start").to_numpy()
        # Repeated problems are one.
        once = np.lexsort((event, start))
        once = once[np.r_[True, (np.diff(start[once]) != 0) | (np.diff(event[once]) != 0)]] if len(once) else once
        start, event = start[once], event[once]
        at = np.searchsorted(g.ids, start).clip(max=max(0, n - 1))
        known = g.ids[at] == start if n else np.zeros(len(start), bool)
        member = np.searchsorted(g.ids, theirs.column("node").to_numpy()).astype(np.int64)
        wanted = np.zeros(int(max(event.max(initial=-1), of.max(initial=-1))) + 1, bool)
        wanted[event] = True
        of, member = of[wanted[of]], member[wanted[of]]
        hit_at, whole, whole_hits = np.zeros((len(start), max_steps), np.int64), np.zeros(len(start), np.int64), np.zeros(len(start), np.int64)
        linked = np.flatnonzero(known)
        every, back = np.unique(at[linked], return_inverse=True)
        # Problems come by their starts.
        ends = np.searchsorted(back, np.arange(len(every) + 1))
        at_once = max(1, CELLS // (walks * max_steps))
        for i in range(0, len(every), at_once):
            path = g.paths(every[i : i + at_once], walks, max_steps, seed)
            full = path[:, :, -1] >= 0
            path[path == every[i : i + at_once, None, None]] = -1
            for a in range(ends[i], ends[min(i + at_once, len(every))], CELLS // walks):
                span = slice(a, min(a + CELLS // walks, ends[min(i + at_once, len(every))]))
                p, row = linked[span], back[span] - i
                first = first_steps(path, row, event[p], of, member, n)
                whole[p] = full.sum(axis=1)[row]
                whole_hits[p] = ((first < max_steps) & full[row]).sum(axis=1)
                for k in range(max_steps):
                    hit_at[p, k] = (first == k).sum(axis=1)
        hits, misses = hit_at.sum(axis=1), whole - whole_hits
        names = ours.column("set_id").combine_chunks().take(pa.array(once))
        return pa.table({"set_id": names, "start": start, "walks": np.full(len(start), walks), "hits": hits, "misses": misses, "dead": walks - hits - misses, "hit_at": _lists(hit_at)})

    return together(spark, shared, problems.select("set_id", "start"), targets.select("set_id", "node"), work, "set_id string, start long, walks long, hits long, misses long, dead long, hit_at array<long>")


def dht_iterative(spark, lists: Groups, problems: DataFrame, targets: DataFrame, iterations: int = 9, decay: float = DECAY) -> DataFrame:
    """(set_id, start, lo, hi), as :func:`netcorr.operators.proximity.dht_iterative` has it, on a graph of groups.

    What enters a node is what leaves all members of its groups but itself, so a step sums over the classes that a class's
    groups hold, once for all problems of a task.
    """
    if lists.removed:
        raise ValueError("iteration needs all edges")
    shared = spark.sparkContext.broadcast(lists)

    def work(ours: pa.Table, theirs: pa.Table) -> pa.Table:
        g, n = shared.value, len(shared.value.ids)
        event, of = coded(ours, theirs)
        start = ours.column("start").to_numpy()
        once = np.lexsort((event, start))
        once = once[np.r_[True, (np.diff(start[once]) != 0) | (np.diff(event[once]) != 0)]] if len(once) else once
        start, event = start[once], event[once]
        at = np.searchsorted(g.ids, start).clip(max=max(0, n - 1))
        linked = np.flatnonzero(g.ids[at] == start) if n else np.zeros(0, np.int64)
        member = np.searchsorted(g.ids, theirs.column("node").to_numpy()).astype(np.int64)
        lo, hi = np.zeros(len(start)), np.zeros(len(start))
        order = np.argsort(of, kind="stable")
        of, member = of[order], member[order]
        some_at_once = max(1, CELLS // max(1, n))
        for i in range(0, len(linked), some_at_once):
            p = linked[i : i + some_at_once]
            inside = np.zeros((n, len(p)), bool)
            for j, e in enumerate(event[p]):
                inside[member[np.searchsorted(of, e) : np.searchsorted(of, e, "right")], j] = True
            # A start is no target of its own problem.
            inside[at[p], np.arange(len(p))] = False
            mass = np.zeros((n, len(p)))
            mass[at[p], np.arange(len(p))] = 1.0
            for t in range(iterations + 1):
                mass = g.pushed(mass)
                hit = np.where(inside, mass, 0.0).sum(axis=0)
                mass[inside] = 0.0
                if t < iterations:
                    lo[p] += decay**t * hit
            hi[p] = lo[p] + decay**iterations * hit + decay ** (iterations + 1) * mass.sum(axis=0)
        names = ours.column("set_id").combine_chunks().take(pa.array(once))
        return pa.table({"set_id": names, "start": start, "lo": lo, "hi": hi})

    return together(spark, shared, problems.select("set_id", "start"), targets.select("set_id", "node"), work, "set_id string, start long, lo double, hi double")


def _met(path: np.ndarray, row: np.ndarray, event: np.ndarray, of: np.ndarray, member: np.ndarray, n: int, most: int):
    """(problem, walk, step, member's place in of) wherever a walk is at a member of its problem's set, in parts of whole problems.

    Arguments are those of :func:`first_steps`; later visits of the same node may be left out. most: members that are looked up one by one.
    """
    _, walks, steps = path.shape
    order = np.argsort(of, kind="stable")
    sizes = np.bincount(of, minlength=int(event.max(initial=-1)) + 1)
    begin = np.cumsum(sizes) - sizes
    k = sizes[event]
    at_once = max(1, CELLS // (4 * walks * steps))
    few = np.flatnonzero((k > 0) & (k <= most))
    if len(few):
        flat = path.reshape(len(path), -1)
        reached = (np.arange(len(path))[:, None] * n + flat)[flat >= 0]
        reached = np.unique(reached) if len(reached) else np.full(1, -1)
        for i in range(0, len(few), CELLS // most):
            some = few[i : i + CELLS // most]
            problem = np.repeat(some, k[some])
            place = np.arange(len(problem)) - np.repeat(np.cumsum(k[some]) - k[some], k[some])
            which = order[begin[event[problem]] + place]
            key = row[problem].astype(np.int64) * n + member[which]
            met = reached[np.searchsorted(reached, key).clip(max=len(reached) - 1)] == key
            problem, which = problem[met], which[met]
            j = 0
            while j < len(problem):
                end = np.searchsorted(problem, problem[min(j + at_once, len(problem)) - 1], "right")
                p, w = problem[j:end], which[j:end]
                j = end
                cells = path[row[p]] == member[w][:, None, None]
                at, walk = np.nonzero(cells.any(axis=2))
                yield p[at], walk, cells.argmax(axis=2)[at, walk], w[at]
    # The place after the last stands for ended walks.
    held, many = np.full(n + 1, -1), np.flatnonzero(k > most)
    many = many[np.argsort(event[many], kind="stable")]
    for some in np.split(many, np.flatnonzero(event[many][1:] != event[many][:-1]) + 1) if len(many) else []:
        e = event[some[0]]
        own = order[begin[e] : begin[e] + sizes[e]]
        held[member[own]] = own
        for j in range(0, len(some), at_once):
            p = some[j : j + at_once]
            w = held[path[row[p]]]
            at, walk, pos = np.nonzero(w >= 0)
            yield p[at], walk, pos, w[at, walk, pos]
        held[member[own]] = -1


def evolution_counts(spark, lists: _Beside, occ: DataFrame, walks: int, max_steps: int, seed: int = 42) -> DataFrame:
    """(event, since, n, miss, at) from occ(event, node, since): what the members that come at a time change in an event's counts.

    From since on there are n more starts, miss more whole walks that hit nothing, and at[k] more that hit first in
    step k + 1: a walk counts members from when both they and its start are in. Sums over all times up to one are the counts of that time, so
    there is no row for the times between. at is null where nothing is hit; a time may have several rows. Nodes of an event must differ.
    """
    shared, most = spark.sparkContext.broadcast(lists), FEW
    marked = occ.select("event", "node", "since").withColumn("__linked", lists.linked(spark)("node"))

    def work(ours: pa.Table, theirs: pa.Table) -> pa.Table:
        g, n = shared.value, len(shared.value.ids)
        event, of = coded(ours, theirs)
        start, own = ours.column("start").to_numpy(), ours.column("own").to_numpy().astype(np.int64)
        at, member = np.searchsorted(g.ids, start), np.searchsorted(g.ids, theirs.column("node").to_numpy()).astype(np.int64)
        since = theirs.column("since").to_numpy().astype(np.int64)
        low = min(own.min(initial=0), since.min(initial=0))
        span = int(max(own.max(initial=0), since.max(initial=0)) - low) + 1
        order = np.argsort(at, kind="stable")
        every, back = np.unique(at[order], return_inverse=True)
        ends = np.searchsorted(back, np.arange(len(every) + 1))
        # Changes: an event's time, what changes (a step, or max_steps for misses), and by how much.
        keys, kinds, by = [], [], []

        def change(key: np.ndarray, kind, value) -> None:
            keys.append(key), kinds.append(np.broadcast_to(kind, len(key))), by.append(np.broadcast_to(value, len(key)))

        at_once = max(1, CELLS // (walks * max_steps))
        for i in range(0, len(every), at_once):
            path = g.paths(every[i : i + at_once], walks, max_steps, seed)
            full = path[:, :, -1] >= 0
            path[path == every[i : i + at_once, None, None]] = -1
            span_of = order[ends[i] : ends[min(i + at_once, len(every))]]
            row = back[ends[i] : ends[min(i + at_once, len(every))]] - i
            change(event[span_of] * span + own[span_of] - low, max_steps, full.sum(axis=1)[row])
            for p, walk, pos, which in _met(path, row, event[span_of], of, member, n, most):
                if not len(p):
                    continue
                # All steps of a problem are in one part, so a walk's are looked at together.
                both = np.maximum(own[span_of[p]], since[which])
                met = np.lexsort((pos, both, walk, p))
                p, walk, pos, both = p[met], walk[met], pos[met], both[met]
                same = np.r_[False, (p[1:] == p[:-1]) & (walk[1:] == walk[:-1])]
                best = np.minimum.accumulate(pos - np.cumsum(~same) * (max_steps + 1)) + np.cumsum(~same) * (max_steps + 1)
                new = np.flatnonzero(~same | np.r_[False, best[1:] < best[:-1]])
                key = event[span_of[p]] * span + both - low
                change(key[new], best[new], 1)
                again = new[same[new]]
                change(key[again], best[again - 1], -1)
                once = new[~same[new]]
                change(key[once], max_steps, -full[row[p[once]], walk[once]].astype(np.int64))
        key, kind, value = (np.concatenate(x) if x else np.zeros(0, np.int64) for x in (keys, kinds, by))
        times, starts_at = np.unique(event * span + own - low, return_counts=True)
        rows, place = np.unique(np.concatenate([times, key]), return_inverse=True)
        counts = np.zeros((len(rows), max_steps + 1), np.int64)
        np.add.at(counts, (place[len(times) :], kind), value)
        started = np.zeros(len(rows), np.int64)
        started[place[: len(times)]] = starts_at
        keep = np.flatnonzero((started > 0) | counts.any(axis=1))
        names = np.zeros(int(event.max(initial=-1)) + 1, np.int64)
        names[event] = np.arange(len(event))
        hit = counts[keep, :max_steps]
        lists_ = pa.array([x.tolist() if x.any() else None for x in hit], pa.list_(pa.int64()))
        return pa.table({"set_id": ours.column("set_id").combine_chunks().take(pa.array(names[rows[keep] // span])), "since": rows[keep] % span + low, "n": started[keep], "miss": counts[keep, max_steps], "at": lists_})

    linked = marked.where("__linked = 1")
    problems, targets = linked.select(F.col("event").alias("set_id"), F.col("node").alias("start"), F.col("since").alias("own")), linked.select(F.col("event").alias("set_id"), F.col("node").alias("node"), F.col("since").alias("since"))
    walked = together(spark, shared, problems, targets, work, "set_id string, since long, n long, miss long, at array<long>")
    still = marked.where("__linked = 0").select("event", F.col("since").cast("long").alias("since"), F.lit(1).cast("long").alias("n"), F.lit(0).cast("long").alias("miss"), F.lit(None).cast("array<long>").alias("at"))
    return walked.withColumnRenamed("set_id", "event").unionByName(still)
