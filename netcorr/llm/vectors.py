"""Near-duplicate vectors by NN-descent, with the links above a cosine threshold kept.

1. Equal vectors of a label are one representative with a count; copies are never paired.
2. Neighbour lists start from a forest: in each of ``TREES`` trees a vector joins the cell of its nearest pivot (pivots
   are vectors of its label, drawn by hash), cells are dealt by hash into blocks of about ``BLOCK``, and blocks are
   compared inside.
3. NN-descent: every node introduces the neighbours it knows, in both directions, to each other; better pairs enter the
   lists. After the first round entries beyond twice the threshold's angle go, as no two links of one node are further
   apart. Rounds go on until hardly a list gains a link.
4. A list full of links is saturated: its node may have more. Lists of saturated nodes are enlarged to ``WIDEST`` and
   descent goes on. Nodes that are saturated even then lie in dense groups; these are packed into blocks by their
   linked component, and two blocks are compared whole unless the angle of their centres less both radii is beyond the
   threshold's, when by the triangle inequality they hold no link. Only counts and the joints of components leave a pair
   of blocks, never its pairs.
5. Recall is audited: nodes drawn by hash, from all and from linked ones, are compared with all of their label. Where
   the links fall short the search goes on from more trees, and at last all blocks are compared as in 4, which is exact.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netcorr.operators.components import component_labels
from netcorr.plans.runtime import stored

LIST = 10
#: Neighbours that a saturated list is enlarged to; denser groups are compared in blocks.
WIDEST = 40
TREES = 4
#: Labels of so many vectors are one cell.
LEAF = 96
BLOCK = 512
#: Numbers in the pivots of all labels and trees together, which are broadcast.
MOST_PIVOT_VALUES = 1 << 22
AUDITED = 200
LEAST_RECALL = 0.995
#: New links, as a share of all, at which rounds end, and the rounds after which the audit decides.
LEAST_CHANGE = 0.001
MOST_ROUNDS = 12
TRIES = 2
#: Angles are compared with this to spare, as their rounding must not part a pair of blocks that holds a link.
SLACK = 1e-6
EDGES = "a long, b long, sim double"
FOUND = "rid long, n long, other long"


def usable(vec_col: str = "embedding") -> Column:
    v = F.col(vec_col)
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf"))))
    return F.coalesce(F.col("label").isNotNull() & v.isNotNull() & finite & F.exists(v, lambda x: x != 0), F.lit(False))


def _unit(col: pa.Array) -> np.ndarray:
    """Rows of a list column as unit vectors in double precision."""
    flat = col.flatten().to_numpy(zero_copy_only=False).astype(np.float64)
    m = flat.reshape(len(col), -1)
    big = np.abs(m).max(axis=1, keepdims=True)
    m = m / np.where(big > 0, big, 1)
    return m / np.sqrt((m * m).sum(axis=1, keepdims=True))


def _runs(batches: Iterator[pa.RecordBatch], keys: list[str], rows: int = 20_000):
    """Whole groups of sorted batches, gathered into tables of about so many rows."""
    held: list[pa.RecordBatch] = []
    count = 0
    for b in batches:
        if not b.num_rows:
            continue
        held.append(b)
        count += b.num_rows
        if count < rows:
            continue
        t = pa.Table.from_batches(held)
        cols = [t.column(k).to_numpy() for k in keys]
        change = np.zeros(t.num_rows, bool)
        for c in cols:
            change[1:] |= c[1:] != c[:-1]
        cut = int(np.flatnonzero(change)[-1]) if change.any() else 0
        if cut:
            yield t.slice(0, cut).combine_chunks()
            held = t.slice(cut).combine_chunks().to_batches()
            count = t.num_rows - cut
    if held:
        yield pa.Table.from_batches(held).combine_chunks()


def _groups(t: pa.Table, keys: list[str]):
    change = np.zeros(t.num_rows, bool)
    change[:1] = True
    for k in keys:
        c = t.column(k).to_numpy()
        change[1:] |= c[1:] != c[:-1]
    at = np.append(np.flatnonzero(change), t.num_rows)
    return list(zip(at[:-1].tolist(), at[1:].tolist()))


def _by_label(b: pa.RecordBatch, label: str = "label", vec: str = "vec"):
    """(label, places, unit vectors) of each label of a batch, as lengths agree only within labels."""
    own = b.column(b.schema.get_field_index(label)).to_numpy()
    for x in np.unique(own).tolist():
        at = np.flatnonzero(own == x)
        yield x, at, _unit(b.column(b.schema.get_field_index(vec)).take(pa.array(at)))


def _found(rid: np.ndarray, n: np.ndarray, other: np.ndarray | None = None) -> pa.RecordBatch:
    last = pa.nulls(len(rid), pa.int64()) if other is None else pa.array(other.astype(np.int64))
    return pa.RecordBatch.from_arrays([pa.array(rid.astype(np.int64)), pa.array(n.astype(np.int64)), last], names=["rid", "n", "other"])


def _ints(b: bytes) -> np.ndarray:
    return np.frombuffer(b, np.int64)


def cells(reps: DataFrame, trees: range) -> DataFrame:
    """reps with the cell of each vector in each tree: its nearest pivot, about as many a label as it has blocks, at most the root of its rows."""
    n = F.col("size")
    sized = reps.groupBy("label").agg(F.count("*").alias("size")).withColumn("wanted", F.least(F.floor(F.sqrt(n)), F.floor(n / BLOCK))).where((n > LEAF) & (F.col("wanted") > 1))
    wanted = sized.agg(F.sum("wanted")).first()[0] or 0
    longest = reps.agg(F.max(F.size("vec"))).first()[0] or 1
    scale = min(1.0, MOST_PIVOT_VALUES / max(1, wanted * longest * len(trees)))
    drawn = reps.join(sized, "label").select("rid", "label", "vec", (F.col("wanted") / n * (scale * (1 << 31))).alias("share"))
    shared = []
    for t in trees:
        few = drawn.where(F.pmod(F.xxhash64("rid", F.lit(5 + t)), F.lit(1 << 31)) < F.col("share")).toArrow().sort_by([("label", "ascending"), ("rid", "ascending")]).combine_chunks()
        shared.append(reps.sparkSession.sparkContext.broadcast({x: u for b in few.to_batches() for x, _, u in _by_label(b)}))

    def place(batches: Iterator[pa.RecordBatch]):
        for whole in batches:
            for start in range(0, whole.num_rows, 1024):
                b = whole.slice(start, 1024)
                for t, pivots in zip(trees, shared):
                    cell = np.zeros(b.num_rows, np.int64)
                    for x, at, u in _by_label(b):
                        if x in pivots.value:
                            cell[at] = (u @ pivots.value[x].T).argmax(axis=1)
                    yield pa.RecordBatch.from_arrays([*b.columns, pa.array([t] * b.num_rows, pa.int32()), pa.array(cell)], names=["rid", "label", "vec", "count", "tree", "cell"])

    return stored(reps.select("rid", "label", "vec", "count").mapInArrow(place, "rid long, label int, vec array<double>, count long, tree int, cell long"), "cells")


def _edges(a: np.ndarray, b: np.ndarray, s: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(a.astype(np.int64)), pa.array(b.astype(np.int64)), pa.array(s)], names=["a", "b", "sim"])


def _one_length(t: pa.Table) -> Iterator[pa.Table]:
    """The rows of a table by the length of their vectors, which is one within a group."""
    sizes = pa.compute.list_value_length(t.column("vec").combine_chunks()).to_numpy()
    for n in np.unique(sizes).tolist():
        yield t if (sizes == n).all() else t.take(pa.array(np.flatnonzero(sizes == n))).combine_chunks()


def forest_pairs(reps: DataFrame, trees: range) -> DataFrame:
    """Best ``LIST`` pairs (a, b, sim) of each node inside its block of each tree."""
    placed = cells(reps, trees)
    keys = ["label", "tree", "cell", "part"]
    parts = placed.groupBy("label", "tree", "cell").agg(F.ceil(F.count("*") / BLOCK).alias("parts"))
    dealt = placed.join(parts, ["label", "tree", "cell"]).withColumn("part", F.pmod(F.xxhash64("rid", "tree"), F.col("parts")))

    def meet(batches: Iterator[pa.RecordBatch]):
        for t in _runs(batches, keys):
            vec, rid = t.column("vec").combine_chunks(), t.column("rid").to_numpy()
            for lo, hi in _groups(t, keys):
                if hi - lo < 2:
                    continue
                u = _unit(vec.slice(lo, hi - lo))
                s = u @ u.T
                np.fill_diagonal(s, -2)
                k = min(LIST, hi - lo - 1)
                best = np.argpartition(-s, k - 1, axis=1)[:, :k]
                rows = np.repeat(np.arange(hi - lo), k)
                yield _edges(rid[lo + rows], rid[lo + best.reshape(-1)], s[rows, best.reshape(-1)])

    return dealt.select("rid", "vec", *keys).repartition(*keys).sortWithinPartitions(*keys, "rid").mapInArrow(meet, EDGES)


def top_lists(pairs: DataFrame, wide: DataFrame | None = None) -> DataFrame:
    """Each node's best neighbours as rows (a, b, sim, size), in both directions of what is given; wide(a, size): the larger lists."""
    both = pairs.select("a", "b", "sim").unionByName(pairs.select(F.col("b").alias("a"), F.col("a").alias("b"), "sim")).groupBy("a", "b").agg(F.max("sim").alias("sim"))
    order = Window.partitionBy("a").orderBy(F.desc("sim"), "b")
    ranked = both.withColumn("r", F.row_number().over(order)).where(F.col("r") <= (LIST if wide is None else WIDEST))
    sized = ranked.withColumn("size", F.lit(LIST)) if wide is None else ranked.join(wide, "a", "left").withColumn("size", F.coalesce("size", F.lit(LIST)))
    return sized.where(F.col("r") <= F.col("size")).drop("r")


def introduce(lists: DataFrame, reps: DataFrame, least: float) -> DataFrame:
    """Pairs (a, b, sim) above least of nodes that a third one knows, where they would enter the list of either."""
    reverse = lists.select(F.col("b").alias("a"), F.col("a").alias("b"), "sim")
    order = Window.partitionBy("a").orderBy(F.desc("sim"), "b")
    heard = reverse.withColumn("r", F.row_number().over(order)).where(F.col("r") <= LIST).select("a", "b")
    known = lists.select("a", "b").unionByName(heard).distinct()
    worst = lists.groupBy("a").agg(F.when(F.count("*") >= F.max("size"), F.min("sim")).otherwise(F.lit(-2.0)).alias("worst"))
    guests = reps.select(F.col("rid").alias("b"), "vec").join(worst.withColumnRenamed("a", "b"), "b")
    table = known.join(guests, "b").select(F.col("a").alias("host"), F.col("b").alias("rid"), "vec", "worst")

    def meet(batches: Iterator[pa.RecordBatch]):
        for whole in _runs(batches, ["host"]):
            for t in _one_length(whole):
                u, rid, worst = _unit(t.column("vec").combine_chunks()), t.column("rid").to_numpy(), t.column("worst").to_numpy()
                by_size: dict[int, list[int]] = {}
                for lo, hi in _groups(t, ["host"]):
                    by_size.setdefault(hi - lo, []).append(lo)
                for size, starts in by_size.items():
                    if size < 2:
                        continue
                    at = np.array(starts)[:, None] + np.arange(size)[None, :]
                    s = u[at] @ u[at].transpose(0, 2, 1)
                    i, j = np.triu_indices(size, 1)
                    a, b, v = at[:, i].reshape(-1), at[:, j].reshape(-1), s[:, i, j].reshape(-1)
                    better = (v > least) & ((v > worst[a]) | (v > worst[b]))
                    a, b, v = a[better], b[better], v[better]
                    # Many hosts introduce one pair: once a batch is enough.
                    _, first = np.unique(np.stack((rid[a], rid[b])), axis=1, return_index=True) if len(a) else (None, np.zeros(0, int))
                    yield _edges(rid[a[first]], rid[b[first]], v[first])

    return table.repartition("host").sortWithinPartitions("host", "rid").mapInArrow(meet, EDGES)


def descend(lists: DataFrame, reps: DataFrame, threshold: float, wide: DataFrame | None = None) -> DataFrame:
    """Rounds of introductions until hardly a list that is not full of links gains one."""
    near = max(-1.0, 2 * threshold * threshold - 1) - SLACK if threshold > 0 else -1.0
    least = -2.0 if wide is None else near
    for _ in range(MOST_ROUNDS):
        new = top_lists(lists.select("a", "b", "sim").unionByName(introduce(lists, reps, least)), wide)
        least = near
        new = stored(new.where(F.col("sim") >= near), "lists")
        links = new.where(F.col("sim") >= threshold)
        gained = links.join(saturated(new, threshold).select("a"), "a", "left_anti").join(lists.select("a", "b"), ["a", "b"], "left_anti").count()
        lists = new
        if gained <= LEAST_CHANGE * links.count():
            break
    return lists


def saturated(lists: DataFrame, threshold: float) -> DataFrame:
    """(a, size) of the nodes whose lists hold links alone."""
    return lists.groupBy("a").agg(F.max("size").alias("size"), F.count("*").alias("n"), F.min("sim").alias("worst")).where((F.col("n") >= F.col("size")) & (F.col("worst") >= threshold)).select("a", "size")


def neighbour_lists(reps: DataFrame, trees: range, threshold: float, known: DataFrame | None = None) -> DataFrame:
    """Lists (a, b, sim, size) after descent, enlarged to ``WIDEST`` where they were saturated."""
    start = forest_pairs(reps, trees)
    lists = descend(stored(top_lists(start if known is None else start.unionByName(known.select("a", "b", "sim"))), "lists"), reps, threshold)
    full = stored(saturated(lists, threshold).select("a", F.lit(WIDEST).alias("size")), "full")
    if full.take(1):
        lists = descend(lists.drop("size").join(full, "a", "left").withColumn("size", F.coalesce("size", F.lit(LIST))), reps, threshold, full)
    return lists


def list_links(lists: DataFrame, reps: DataFrame, threshold: float) -> DataFrame:
    """(rid, n, other) of the links in the lists; those between two saturated nodes join components but count nothing here."""
    links = lists.where(F.col("sim") >= threshold)
    both = links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
    full = saturated(lists, threshold).select("a", F.lit(True).alias("full"))
    named = both.join(full, "a", "left").join(full.select(F.col("a").alias("b"), F.col("full").alias("full_b")), "b", "left")
    counted = named.join(reps.select(F.col("rid").alias("b"), "count"), "b")
    inner = F.coalesce(F.col("full") & F.col("full_b"), F.lit(False))
    return stored(counted.select(F.col("a").alias("rid"), F.when(inner, F.lit(0).cast("long")).otherwise(F.col("count")).alias("n"), F.col("b").alias("other")), "links")


def pack(placed: DataFrame, threshold: float) -> DataFrame:
    """Blocks of a cell as packed rows: members by id, with their copies, their links inside (n) and the least member linked (root)."""
    parts = placed.groupBy("label", "cell").agg(F.ceil(F.count("*") / BLOCK).alias("parts"))
    keys = ["label", "cell", "part"]
    dealt = placed.join(parts, ["label", "cell"]).withColumn("part", F.pmod(F.xxhash64("rid"), F.col("parts"))).select(*keys, "rid", "vec", "count")

    def run(batches: Iterator[pa.RecordBatch]):
        for t in _runs(batches, keys):
            label, rid, count = (t.column(c).to_numpy() for c in ("label", "rid", "count"))
            vec = t.column("vec").combine_chunks()
            for lo, hi in _groups(t, keys):
                u, own, times = _unit(vec.slice(lo, hi - lo)), rid[lo:hi], count[lo:hi]
                near = u @ u.T >= threshold
                np.fill_diagonal(near, False)
                root, i, j = np.arange(hi - lo), *np.nonzero(near)
                while True:
                    low = root.copy()
                    np.minimum.at(low, i, root[j])
                    low = low[low]
                    if (low == root).all():
                        break
                    root = low
                centre = u.mean(axis=0)
                size = np.sqrt(centre @ centre)
                centre = centre / size if size > 1e-9 else u[0]
                radius = float(np.arccos(np.clip(u @ centre, -1, 1)).max())
                packed = [x.tobytes() for x in (centre, own, times, near @ times, own[root], u)]
                yield pa.RecordBatch.from_arrays(
                    [pa.array([int(label[lo])], pa.int32()), pa.array([int(own[0])]), pa.array([radius]), *[pa.array([x], pa.binary()) for x in packed]],
                    names=["label", "block", "radius", "centre", "rid", "count", "n", "root", "vec"],
                )

    schema = "label int, block long, radius double, centre binary, rid binary, count binary, n binary, root binary, vec binary"
    return stored(dealt.repartition(*keys).sortWithinPartitions(*keys, "rid").mapInArrow(run, schema), "blocks")


def partners(blocks: DataFrame, threshold: float) -> DataFrame:
    """(owner, guest): each pair of blocks of a label that may hold a link, once; either owns about half of its pairs.

    A block has one head of a few hundred bytes, and all heads are broadcast.
    """
    widest = float(np.arccos(np.clip(threshold, -1, 1))) + SLACK
    heads: dict[int, list] = {}
    for r in blocks.select("label", "block", "radius", "centre").toArrow().to_pylist():
        heads.setdefault(r["label"], []).append((r["block"], r["radius"], np.frombuffer(r["centre"])))
    shared = blocks.sparkSession.sparkContext.broadcast({x: (np.array([h[0] for h in hs]), np.array([h[1] for h in hs]), np.stack([h[2] for h in hs])) for x, hs in heads.items()})

    def run(batches: Iterator[pa.RecordBatch]):
        for b in batches:
            for label, block, radius, centre in zip(*(c.to_pylist() for c in b.columns)):
                ids, radii, centres = shared.value[label]
                apart = np.arccos(np.clip(centres @ np.frombuffer(centre), -1, 1))
                odd = ((np.minimum(ids, block) * 40_503 + np.maximum(ids, block) * 30_011) >> 3 & 1) == 1
                mine = (ids != block) & (odd == (ids < block)) & (apart - radii - radius <= widest)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(int(mine.sum()), block)), pa.array(ids[mine])], names=["owner", "guest"])

    return blocks.select("label", "block", "radius", "centre").mapInArrow(run, "owner long, guest long")


def _joints(near: np.ndarray, x: np.ndarray, y: np.ndarray):
    """(root, least root it is joined to) of the roots x and y of two blocks' members, by the links between them."""
    names, at = np.unique(np.concatenate([x, y]), return_inverse=True)
    i, j = np.nonzero(near)
    pair = np.unique(at[i] * len(names) + at[len(x) + j])
    a, b = pair // len(names), pair % len(names)
    low = np.arange(len(names))
    while True:
        new = low.copy()
        np.minimum.at(new, a, low[b])
        np.minimum.at(new, b, low[a])
        new = new[new]
        if (new == low).all():
            break
        low = new
    moved = low != np.arange(len(names))
    return names[moved], names[low[moved]]


def block_links(placed: DataFrame, threshold: float) -> DataFrame:
    """placed(rid, label, vec, count, cell) -> (rid, n, other) of all links among them.

    Rows are to be summed up as n, the links of rid with copies counted; other, where set, is of its component.
    """
    blocks = pack(placed, threshold)
    cols = ["rid", "count", "root", "vec"]
    met = partners(blocks, threshold)
    guests = met.join(blocks.select(F.col("block").alias("guest"), *cols), "guest").select("owner", F.lit(1).alias("side"), *cols)
    own = blocks.select(F.col("block").alias("owner"), F.lit(0).alias("side"), *cols).join(met.select("owner").distinct(), "owner", "left_semi")

    def compare(batches: Iterator[pa.RecordBatch]):
        host = None
        for b in batches:
            for i in range(b.num_rows):
                side, rid, count, root, vec = (b.column(k)[i].as_py() for k in range(1, 6))
                this = [_ints(rid), _ints(count), _ints(root), np.frombuffer(vec).reshape(len(rid) // 8, -1)]
                if side == 0:
                    host = this
                    continue
                near = host[3] @ this[3].T >= threshold
                if near.any():
                    n, m = near @ this[1], host[1] @ near
                    yield _found(host[0][n > 0], n[n > 0])
                    yield _found(this[0][m > 0], m[m > 0])
                    a, low = _joints(near, host[2], this[2])
                    yield _found(a, np.zeros(len(a)), low)

    def inside(batches: Iterator[pa.RecordBatch]):
        for b in batches:
            for rid, n, root in zip(*(c.to_pylist() for c in b.columns)):
                rid, n, root = _ints(rid), _ints(n), _ints(root)
                yield _found(rid[n > 0], n[n > 0], root[n > 0])

    across = own.unionByName(guests).repartition("owner").sortWithinPartitions("owner", "side").mapInArrow(compare, FOUND)
    return stored(blocks.select("rid", "n", "root").mapInArrow(inside, FOUND).unionByName(across), "found")


def audit(reps: DataFrame, linked: DataFrame, threshold: float) -> float:
    """Share of the true links of the audited nodes that linked(rid, n) counts.

    Nodes are drawn by hash, half from all and half from those with a link, as where few have one a draw from all meets
    none; ``AUDITED`` of each, and more in tables beyond the square of that.
    """
    draw = F.pmod(F.xxhash64("rid", F.lit(5)), F.lit(1 << 31))

    def drawn(rows: DataFrame) -> DataFrame:
        n = rows.count()
        return rows.where(draw <= int(max(AUDITED, n**0.5) / max(n, 1) * (1 << 31))).select("rid")

    few = drawn(reps).unionByName(drawn(linked)).distinct()
    return _share_counted(reps, reps.join(few, "rid").select("rid", "label", "vec"), linked, threshold)


def _share_counted(reps: DataFrame, asked: DataFrame, linked: DataFrame, threshold: float) -> float:
    local = asked.toArrow().combine_chunks()
    if not local.num_rows:
        return 1.0
    shared = reps.sparkSession.sparkContext.broadcast({x: (b.column(0).to_numpy()[at], u) for b in local.to_batches() for x, at, u in _by_label(b)})

    def truth(batches: Iterator[pa.RecordBatch]):
        for b in batches:
            rid, count = b.column(0).to_numpy(), b.column(3).to_numpy()
            for x, at, u in _by_label(b):
                if x in shared.value:
                    q, v = shared.value[x]
                    near = (v @ u.T >= threshold) & (q[:, None] != rid[at][None, :])
                    yield _found(q, near @ count[at])

    true = reps.select("rid", "label", "vec", "count").mapInArrow(truth, FOUND).groupBy("rid").agg(F.sum("n").alias("true"))
    n, hit = true.join(linked, "rid", "left").agg(F.sum("true"), F.sum(F.least("true", F.coalesce("n", F.lit(0))))).first()
    return hit / n if n else 1.0


def lengths_agree(reps: DataFrame) -> DataFrame:
    """reps with lengths told apart: vectors of a label that differ in length never meet, as if their labels differed.

    Labels are numbered anew only where some label has several lengths.
    """
    kinds = stored(reps.groupBy("label", F.size("vec").alias("length")).count(), "kinds")
    if not kinds.groupBy("label").count().where("count > 1").take(1):
        return reps
    told = kinds.select("label", "length", F.xxhash64("label", "length").alias("hash"))
    names = told.select("hash").distinct().withColumn("own", F.row_number().over(Window.orderBy("hash")).cast("int"))
    own = told.join(names, "hash").select("label", "length", "own")
    return stored(reps.withColumn("length", F.size("vec")).join(own, ["label", "length"]).select("rid", F.col("own").alias("label"), "vec", "count"), "reps")


def found_links(reps: DataFrame, threshold: float) -> tuple[DataFrame, DataFrame, float]:
    """(rid, n, other) of the links, their sums (rid, n), and the audited share of the true links that they hold."""
    lists, trees = None, TREES
    for attempt in range(TRIES):
        lists = neighbour_lists(reps, range(attempt * trees, (attempt + 1) * trees), threshold, lists)
        found = list_links(lists, reps, threshold)
        full = stored(saturated(lists, threshold).select(F.col("a").alias("rid")), "full")
        if full.take(1):
            near = component_labels(found.where("other is not null"), "rid", "other").select(F.col("node").alias("rid"), F.col("component").alias("cell"))
            dense = stored(reps.join(full, "rid").join(near, "rid").select("rid", "label", "vec", "count", "cell"), "dense")
            found = found.unionByName(block_links(dense, threshold))
        linked = stored(found.groupBy("rid").agg(F.sum("n").alias("n")).where("n > 0"), "linked")
        recall = audit(reps, linked, threshold)
        if recall >= LEAST_RECALL:
            return found, linked, recall
    found = block_links(cells(reps, range(1)), threshold)
    linked = stored(found.groupBy("rid").agg(F.sum("n").alias("n")).where("n > 0"), "linked")
    return found, linked, audit(reps, linked, threshold)


def cosine_links(vectors: DataFrame, threshold: float = 0.98, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """(vec_id, n_links, component_id, kept, audited_recall) of every row with an id.

    Vectors are compared only within a label. Those that are null, zero, or hold null or non-finite components, or have
    no label, link with nothing, nor do vectors of a label that differ in length. Rows that repeat, or share an id, are
    vectors of their own that link with each other; an empty table gives no rows; other columns are ignored, whatever
    their names. audited_recall is the share of the true links of the audited nodes that were counted.
    """
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col("label").cast("int").alias("label"), F.col(vec_col).cast("array<double>").alias("embedding")).where("vec_id is not null")
    fine = rows.where(usable())
    reps = stored(fine.groupBy("label", F.col("embedding").alias("vec")).agg(F.min("vec_id").alias("rid"), F.count("*").alias("count")).select("rid", "label", "vec", "count", F.col("rid").alias("low")), "reps")
    clash = bool(reps.groupBy("rid").count().where("count > 1").take(1))
    if clash:
        # An id that different vectors share names none of them: they are numbered, and a component is told by its least id.
        reps = stored(reps.withColumn("rid", F.monotonically_increasing_id()), "reps")
    told_apart = lengths_agree(reps.drop("low"))
    found, linked, recall = found_links(told_apart.select("rid", "label", "vec", "count"), threshold)
    components = component_labels(found.where("other is not null"), "rid", "other").select(F.col("node").alias("rid"), "component")
    told = (
        reps.select("rid", "label", F.col("vec").alias("embedding"), "count", "low")
        .join(linked, "rid", "left")
        .join(components, "rid", "left")
        .select("label", "embedding", "low", (F.coalesce("n", F.lit(0)) + F.col("count") - 1).cast("long").alias("n_links"), F.coalesce("component", "rid").alias("component_id"))
    )
    if clash:
        told = stored(told, "told")
        told = told.join(told.groupBy("component_id").agg(F.min("low").alias("least")), "component_id").withColumn("component_id", F.col("least")).drop("least")
    told = told.drop("low")
    out = fine.join(told, ["label", "embedding"]).select("vec_id", "n_links", "component_id")
    alone = rows.where(~usable()).select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return out.unionByName(alone).select("vec_id", "n_links", "component_id", (F.col("vec_id") == F.col("component_id")).alias("kept"), F.lit(float(recall)).alias("audited_recall"))


def op7_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cosine_links(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))


QUERIES: dict[str, Callable] = {"op7_embedding_near_dedup": op7_embedding_near_dedup}
