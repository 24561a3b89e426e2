"""Graphs from ordinary tables: edges, degrees, transitions, blocked adjacency, and their upkeep.

An undirected graph is kept canonical, ``src < dst`` with a weight, one row an edge; ``symmetrize`` gives both arcs.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netcorr.functions.draws import with_mix
from netcorr.plans.runtime import discard, numbered, stored
from netcorr.sources.tables import load

BLOCK = 65_536
#: Arcs of one node that may be numbered in one task.
HUB_ARCS = 1 << 20
#: Pairs of members that one task makes, both ways, and the most tasks for them.
PAIRS_A_TASK = 1 << 24
MOST_TASKS = 10_000


def canonical_edges(df: DataFrame, directed: bool = False) -> DataFrame:
    """One row an edge: no self-loops, nulls or repeats (weights of repeats are kept at their largest)."""
    weight = F.col("weight").cast("double") if "weight" in df.columns else F.lit(1.0)
    e = df.where("src is not null and dst is not null and src <> dst").withColumn("weight", weight)
    if not directed:
        e = e.select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst"), "weight")
    return e.groupBy("src", "dst").agg(F.max("weight").alias("weight")).where("weight > 0")


def symmetrize(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst", "weight").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "weight"))


def memberships(df: DataFrame, group: str | list[str], node: str) -> DataFrame:
    """(group, node), stored: the different members of all groups of two or more."""
    keys = [group] if isinstance(group, str) else list(group)
    members = df.select(*keys, F.col(node).cast("long").alias("node")).dropna()
    # Groups of one have no pairs; where they are most, what is read again is far less than the table.
    several = members.groupBy(*keys).agg(F.min("node").alias("low"), F.max("node").alias("high")).where("low < high").select(*keys)
    return stored(members.join(several, keys, "left_semi").distinct(), "members")


#: Memberships that may be sent to every task.
MEMBERSHIPS = 1 << 22


def groups_beside(df: DataFrame, group: str | list[str], node: str) -> tuple[np.ndarray, np.ndarray] | None:
    """(group, node) as arrays, which stand for the graph of :func:`edges_from_groups`; None beyond ``MEMBERSHIPS``."""
    keys = [group] if isinstance(group, str) else list(group)
    members = memberships(df, keys, node)
    if members.count() > MEMBERSHIPS:
        return None
    ids = numbered(members.select(*keys).distinct(), "grp", *keys)
    rows = members.join(ids, keys).select("grp", "node").toArrow()
    return rows.column("grp").to_numpy(), rows.column("node").to_numpy()


def edges_from_groups(df: DataFrame, group: str | list[str], node: str, max_group: int | None = None) -> DataFrame:
    """All pairs of a group's members are linked; weight is the number of shared groups.

    Pairs grow with the square of a group, so ``max_group`` leaves larger groups out where set; :func:`two_hop_arcs`
    walks the same graph without making the pairs. Where no node lies in several groups a pair is made once, so pairs are
    not brought together to be counted.
    """
    keys = [group] if isinstance(group, str) else list(group)
    members = memberships(df, keys, node)
    if max_group:
        fit = members.groupBy(*keys).count().where(F.col("count") <= max_group).select(*keys)
        members = members.join(fit, keys)
    pairs = _pairs(members, keys)
    if not _shared_members(members):
        return pairs.withColumn("weight", F.lit(1.0))
    return pairs.groupBy("src", "dst").agg(F.count("*").cast("double").alias("weight"))


def _pairs(members: DataFrame, keys: list[str]) -> DataFrame:
    """(src, dst): all pairs within groups, src below dst.

    Tasks are made by pairs, because members are few where their pairs are not: a large group's members are dealt into
    parts, each of which meets the whole group.
    """
    sizes = members.groupBy(*keys).agg(F.count("*").alias("size"))
    total = sizes.agg(F.sum(F.col("size").cast("double") * F.col("size"))).first()[0] or 0.0
    other = members.withColumnRenamed("node", "other")
    if total <= PAIRS_A_TASK:
        return members.join(other, keys).where("node < other").select(F.col("node").alias("src"), F.col("other").alias("dst"))
    tasks = min(MOST_TASKS, int(total // PAIRS_A_TASK) + 1)
    dealt = sizes.withColumn("parts", F.ceil(F.col("size").cast("double") * F.col("size") / F.lit(float(PAIRS_A_TASK))).cast("int")).drop("size")
    left = members.join(dealt, keys).withColumn("part", F.pmod(F.xxhash64("node"), F.col("parts")).cast("int")).drop("parts")
    right = other.join(dealt, keys).withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).drop("parts")
    met = left.repartition(tasks, *keys, "part").join(right.repartition(tasks, *keys, "part"), [*keys, "part"])
    return met.where("node < other").select(F.col("node").alias("src"), F.col("other").alias("dst"))


def _shared_members(members: DataFrame) -> bool:
    """Whether a node lies in several groups."""
    return bool(members.groupBy("node").count().where("count > 1").take(1))


def cliques(df: DataFrame, group: str | list[str], node: str) -> DataFrame | None:
    """(node, grp, size, place): each node's only group, with its place among the group's sorted members.

    It stands for the graph of :func:`edges_from_groups` in as many rows as there are nodes. None where a node lies in
    several groups, so that its neighbours are not those of one. Rows are numbered by ranges, whatever the groups' sizes.
    """
    keys = [group] if isinstance(group, str) else list(group)
    members = df.select(*keys, F.col(node).cast("long").alias("node")).dropna().distinct()
    if _shared_members(members):
        return None
    rows = numbered(members, "at", *keys, "node")
    sized = rows.groupBy(*keys).agg(F.min("at").alias("grp"), F.count("*").alias("size"))
    return stored(rows.join(sized, keys).select("node", "grp", "size", (F.col("at") - F.col("grp")).alias("place")), "cliques")


def two_hop_arcs(df: DataFrame, group: str, node: str) -> tuple[DataFrame, DataFrame]:
    """(node to group arcs, group to node arcs) whose two-step walk equals the walk on the count-weighted projection.

    A group is drawn in proportion to its size less one, then another of its members uniformly. Rows grow with the
    sum of group sizes, not of their squares.
    """
    members = df.select(F.col(group).alias("grp"), F.col(node).cast("long").alias("node")).dropna().distinct()
    sized = members.join(members.groupBy("grp").agg(F.count("*").alias("size")), "grp").where("size > 1")
    total = sized.groupBy("node").agg(F.sum(F.col("size") - 1).alias("total"))
    return sized.join(total, "node").select("node", "grp", ((F.col("size") - 1) / F.col("total")).alias("p")), sized.select("grp", "node", "size")


def projection(df: DataFrame, group: str | list[str], node: str, block: int = BLOCK) -> tuple[DataFrame, DataFrame]:
    """(groups, members) to walk the graph of :func:`edges_from_groups` by its weights without making the pairs.

    groups: each node's groups as a weighted adjacency, a group weighing its other members. members(grp, node, place,
    size): the place of each node in its group. Rows are memberships; rows with a null group or node are left out, and
    so are groups of one. Large groups are numbered by ranges, as :func:`adjacency` does it.
    """
    keys = [group] if isinstance(group, str) else list(group)
    rows = df.select(*keys, F.col(node).cast("long").alias("node")).dropna().distinct()
    ids = numbered(rows.groupBy(*keys).agg(F.count("*").alias("size")).where("size > 1"), "grp", *keys)
    inside = stored(rows.join(ids.select(*keys, "grp"), keys).select(F.col("grp").alias("src"), F.col("node").alias("dst"), F.lit(1.0).alias("weight")), "members")
    lists = adjacency(inside, block=block)
    placed = lists.select(F.col("node").alias("grp"), F.col("deg").alias("size"), "block", F.posexplode("nbrs").alias("pos", "node"))
    members = stored(placed.select("grp", "node", (F.col("block").cast("long") * block + F.col("pos")).alias("place"), "size"), "members")
    groups = adjacency(members.select(F.col("node").alias("src"), F.col("grp").alias("dst"), (F.col("size") - 1).cast("double").alias("weight")), weighted=True, block=block)
    return stored(groups, "groups"), members


#: Vectors of one block of the nearest-neighbour join.
KNN_BLOCK = 1 << 17


def edges_from_knn(df: DataFrame, id_col: str, vec_col: str, k: int = 5, parts: int = 4) -> DataFrame:
    """Directed arcs to the k nearest by cosine (rounded to 9 places, ties by id).

    Vectors are dealt into ``parts`` blocks, more where a block would be large; every block meets every block, and only
    the k best of a block pair go on. See :func:`_nearest` for a pair of blocks.
    """
    rows = df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("v")).where("id is not null and v is not null and not exists(v, x -> x is null)")
    parts = max(parts, -(-rows.count() // KNN_BLOCK))
    rows = rows.withColumn("part", F.pmod(F.xxhash64("id"), F.lit(parts)).cast("int"))
    blocks = F.explode(F.sequence(F.lit(0), F.lit(parts - 1)))
    left = rows.withColumn("other", blocks)
    right = rows.select(F.col("id").alias("to"), F.col("v").alias("w"), F.col("part").alias("theirs"), blocks.alias("ours"))

    def best(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        return _nearest(a, b.rename(columns={"to": "id", "w": "v"}), k)

    tasks = parts * parts
    met = left.repartition(tasks, "part", "other").groupBy("part", "other").cogroup(right.repartition(tasks, "ours", "theirs").groupBy("ours", "theirs"))
    near = met.applyInPandas(best, "id long, to long, sim double").withColumn("sim", F.round("sim", 9))
    found = near.withColumn("r", F.row_number().over(Window.partitionBy("id").orderBy(F.desc("sim"), "to"))).where(F.col("r") <= k)
    return found.select(F.col("id").alias("src"), F.col("to").alias("dst"), F.lit(1.0).alias("weight"))


def _nearest(a: pd.DataFrame, b: pd.DataFrame, k: int, rows: int = 512, columns: int = 8192) -> pd.DataFrame:
    """(id, to, sim): the k nearest rows of b to each of a, by double precision.

    Products in single precision screen: an entry is kept while it is within twice their error of the k-th best so far, and
    all that were kept are computed again in double.
    """
    nothing = pd.DataFrame({"id": np.zeros(0, np.int64), "to": np.zeros(0, np.int64), "sim": np.zeros(0)})
    if not len(a) or not len(b):
        return nothing
    sides = []
    for x in (a, b):
        v = np.stack([np.asarray(y, np.float64) for y in x["v"]])
        norm = np.sqrt(np.einsum("ij,ij->i", v, v))
        has = ~(norm <= 0)
        with np.errstate(invalid="ignore"):
            sides.append((x["id"].to_numpy(np.int64)[has], v[has], norm[has], (v[has] / norm[has, None]).astype(np.float32)))
    (ids, v, norm, unit), (ids_b, w, norm_b, unit_b) = sides
    # A product of n single-precision terms of units errs by at most about n rounding units.
    slack = np.float32(4 * (v.shape[1] + 4) * 2.0**-24)
    same = bool(np.isin(ids, ids_b).any())
    out = []
    for i in range(0, len(ids), rows):
        n = len(ids[i : i + rows])
        top, at, col, val = np.full((n, k), -np.inf, np.float32), [], [], []
        for j in range(0, len(ids_b), columns):
            s = unit[i : i + n] @ unit_b[j : j + columns].T
            floor = top[:, :1] - slack
            if j == 0 and s.shape[1] > k + 1:
                floor = np.partition(s, -k - 1, axis=1)[:, -k - 1 : -k] - slack
                floor = np.where(np.isnan(floor), -np.inf, floor)
            # Not below, so that what is no number is kept.
            r, c = np.nonzero(~(s < floor))
            if same:
                other = ids[i + r] != ids_b[j + c]
                r, c = r[other], c[other]
            x = s[r, c]
            at.append(r), col.append(j + c), val.append(x)
            # The k best so far, worst first.
            every, of = np.concatenate([top.ravel(), np.where(np.isnan(x), np.inf, x)]), np.concatenate([np.repeat(np.arange(n), k), r])
            order = np.lexsort((-every, of))
            rank = np.arange(len(of)) - np.searchsorted(of[order], of[order])
            top = every[order][rank < k].reshape(n, k)[:, ::-1]
        r, c, x = np.concatenate(at), np.concatenate(col), np.concatenate(val)
        keep = ~(x < top[r, 0] - slack)
        r, c = r[keep], c[keep]
        with np.errstate(invalid="ignore"):
            sim = np.einsum("ij,ij->i", v[i + r], w[c]) / (norm[i + r] * norm_b[c])
        order = np.lexsort((ids_b[c], -np.where(np.isnan(sim), np.inf, np.round(sim, 9)), r))
        r, c, sim = r[order], c[order], sim[order]
        first = np.arange(len(r)) - np.searchsorted(r, r) < k
        out.append(pd.DataFrame({"id": ids[i + r[first]], "to": ids_b[c[first]], "sim": sim[first]}))
    return pd.concat(out) if out else nothing


def degrees(nodes: DataFrame, arcs: DataFrame) -> DataFrame:
    """(node, deg, wdeg) of every node, isolated ones with 0; arcs in both directions for undirected graphs."""
    d = arcs.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("deg"), F.sum("weight").alias("wdeg"))
    return nodes.select("node").join(d, "node", "left").select("node", F.coalesce("deg", F.lit(0)).alias("deg"), F.coalesce("wdeg", F.lit(0.0)).alias("wdeg"))


def transition(arcs: DataFrame, weighted: bool = False) -> DataFrame:
    """(src, dst, p): the step probabilities; degrees are summed first, so a hub is not gathered in one task."""
    w = F.col("weight") if weighted else F.lit(1.0)
    d = arcs.groupBy("src").agg(F.sum(w).alias("total"))
    return arcs.join(d, "src").select("src", "dst", (w / F.col("total")).alias("p"))


def adjacency(arcs: DataFrame, weighted: bool = False, block: int = BLOCK) -> DataFrame:
    """(node, block, deg, nbrs, cum): sorted neighbours in blocks of bounded length; cum are shares up to each.

    No task sorts more of a node than a bucket: where a node has more than ``HUB_ARCS`` arcs, ids are cut into ranges,
    numbered within, and moved on by what lies in the ranges before.
    """
    deg = arcs.groupBy("src").agg(F.count("*").alias("deg"), F.sum("weight").alias("mass"))
    low, high, top = arcs.agg(F.min("dst"), F.max("dst")).join(deg.agg(F.max("deg")), how="cross").first()
    ranges = 1 if not top or top <= HUB_ARCS else min(1 << 14, -(-top // (HUB_ARCS // 16)))
    bucket = F.floor((F.col("dst") - F.lit(low or 0)) / F.lit(((high or 0) - (low or 0)) // ranges + 1)) if ranges > 1 else F.lit(0).cast("long")
    placed = arcs.withColumn("bucket", bucket)
    here = Window.partitionBy("src", "bucket").orderBy("dst").rowsBetween(Window.unboundedPreceding, 0)
    before = Window.partitionBy("src").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    ranked = placed.withColumn("at", F.row_number().over(here) - 1).withColumn("upto", F.sum("weight").over(here) if weighted else F.lit(None).cast("double"))
    if ranges > 1:
        held = placed.groupBy("src", "bucket").agg(F.count("*").alias("n"), F.sum("weight").alias("w"))
        held = held.select("src", "bucket", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("n0"), F.coalesce(F.sum("w").over(before), F.lit(0.0)).alias("w0"))
        ranked = ranked.join(held, ["src", "bucket"]).withColumn("at", F.col("at") + F.col("n0")).withColumn("upto", F.col("upto") + F.col("w0"))
    if weighted:
        ranked = ranked.join(deg.select("src", "mass"), "src").withColumn("upto", F.col("upto") / F.col("mass"))
    deg = deg.drop("mass")
    packed = (
        ranked.groupBy("src", F.floor(F.col("at") / block).cast("int").alias("block"))
        .agg(F.sort_array(F.collect_list(F.struct("dst", "upto"))).alias("x"))
        .select("src", "block", F.col("x.dst").alias("nbrs"), F.col("x.upto").alias("cum"))
    )
    return packed.join(deg, "src").select(F.col("src").alias("node"), "block", "deg", "nbrs", "cum")


def drop_edges(edges: DataFrame, p: float, seed: int = 42) -> DataFrame:
    """Remove each canonical edge with probability p; removals at a smaller p are among those at a larger."""
    return with_mix(edges, "coin", "src", "dst", 7, seed).where(F.col("coin") >= F.lit(int(p * 2**32))).drop("coin")


def induced_subgraph(nodes: DataFrame, edges: DataFrame, n: int, seed: int = 42) -> tuple[DataFrame, DataFrame]:
    """n nodes of lowest draw and the edges among them."""
    few = with_mix(nodes.select("node"), "draw", "node", 0, 3, seed).orderBy("draw", "node").limit(n).select("node")
    inside = edges.join(few.withColumnRenamed("node", "src"), "src", "left_semi").join(few.withColumnRenamed("node", "dst"), "dst", "left_semi")
    return few, inside.select(*edges.columns)


def graph_asof(edges: DataFrame, until: Column, ts: str = "first_ts") -> DataFrame:
    """Edges that exist before a time."""
    return edges.where(F.col(ts) < until)


def graph_stats(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """One row: nodes, edges, isolated nodes, largest and mean degree, and the degree's median."""
    d = degrees(nodes, symmetrize(edges))
    return d.agg(
        F.count("*").alias("nodes"),
        F.expr("cast(sum(deg) div 2 as bigint)").alias("edges"),
        F.count(F.when(F.col("deg") == 0, 1)).alias("isolated"),
        F.max("deg").alias("max_deg"),
        F.avg("deg").alias("mean_deg"),
        F.expr("percentile(deg, 0.5)").alias("median_deg"),
    )


def assign_ids(df: DataFrame, key: str, out: str = "node") -> DataFrame:
    """A dense number for every different key, in key order."""
    return df.join(numbered(df.select(key).dropna().distinct(), out, key), key)


def validate_graph(nodes: DataFrame, edges: DataFrame, occurrences: DataFrame) -> DataFrame:
    """(problem, rows): what a graph and its events should not hold."""
    known = nodes.select("node").distinct()
    checks = {
        "edge_end_unknown": symmetrize(edges).join(known.withColumnRenamed("node", "src"), "src", "left_anti"),
        "self_loop": edges.where("src = dst"),
        "weight_not_positive": edges.where("not (weight > 0)"),
        "repeated_edge": edges.groupBy("src", "dst").count().where("count > 1"),
        "occurrence_unknown": occurrences.join(known, "node", "left_anti"),
    }
    out = None
    for name, bad in checks.items():
        row = bad.agg(F.count("*").alias("rows")).select(F.lit(name).alias("problem"), "rows")
        out = row if out is None else out.unionByName(row)
    return out


# --- the graphs of the given tables ---------------------------------------------------------------------------------


def customer_nodes(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "customer", "c_custkey").select(F.col("c_custkey").alias("node"))


def part_nodes(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "part", "p_partkey").select(F.col("p_partkey").alias("node"))


def doc_nodes(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "documents", "doc_id").select(F.col("doc_id").alias("node"))


def nation_nodes(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "nation", "n_nationkey").select(F.col("n_nationkey").cast("long").alias("node"))


def lines_of_customers(spark: SparkSession, d: str, dates: bool = False) -> DataFrame:
    """(l_partkey, l_suppkey, o_custkey) of all lines, stored; dates: also o_orderdate."""
    more = ["o_orderdate"] if dates else []
    o = load(spark, d, "orders", "o_orderkey", "o_custkey", *more)
    li = load(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_suppkey")
    return stored(li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).select("l_partkey", "l_suppkey", "o_custkey", *more), "lines")


def _several(*group: str):
    """Whether a group, named in full, holds different customers."""
    w = Window.partitionBy(*group)
    whole = F.lit(True)
    for c in group:
        whole = whole & F.col(c).isNotNull()
    return F.coalesce(whole & (F.min("o_custkey").over(w) < F.max("o_custkey").over(w)), F.lit(False))


def bought(spark: SparkSession, d: str, dates: bool = False, starts: int = 0, seed: int = 42) -> DataFrame:
    """(l_partkey, o_custkey, l_suppkey, first, picked), stored: what purchases, their sampled members and the network need.

    first is true once for a part and a customer, with dates beside first_ts. l_suppkey is left where different customers bought the part from
    the supplier, else null. picked: the members that ``events.sample_starts`` takes. Lines are brought together by part
    once; all else is sorted in that place.
    """
    lines = lines_of_customers(spark, d, dates)
    least = [F.min("o_orderdate").cast("timestamp").alias("first_ts")] if dates else []
    here = lines.where("l_partkey is not null and o_custkey is not null").repartition("l_partkey")
    once = here.groupBy("l_partkey", "l_suppkey", "o_custkey").agg(F.count("*").alias("n"), *least).drop("n")
    shared = once.withColumn("l_suppkey", F.when(_several("l_partkey", "l_suppkey"), F.col("l_suppkey")))
    own = Window.partitionBy("l_partkey", "o_custkey")
    rows = shared.withColumn("first", F.row_number().over(own.orderBy(F.col("l_suppkey").asc_nulls_last())) == 1)
    if dates:
        rows = rows.withColumn("first_ts", F.min("first_ts").over(own))
    rows = rows.where("first or l_suppkey is not null")
    if starts:
        drawn = with_mix(rows, "draw", F.col("o_custkey").cast("long"), 0, 11, seed)
        place = F.row_number().over(Window.partitionBy("l_partkey").orderBy(F.desc("first"), "draw", "o_custkey"))
        rows = drawn.withColumn("picked", F.col("first") & (place <= starts)).drop("draw")
    out = stored(rows, "bought")
    discard(lines)
    return out


def co_purchase(spark: SparkSession, d: str, rows: DataFrame | None = None) -> DataFrame:
    """Customers who bought the same part from the same supplier; weight: shared pairs. rows as :func:`bought` gives them."""
    keys = ["l_partkey", "l_suppkey"]
    if rows is not None:
        return edges_from_groups(rows.where("l_suppkey is not null"), keys, "o_custkey")
    lines = lines_of_customers(spark, d)
    # Most pairs of part and supplier have one customer: lines are brought together once to leave these out.
    here = lines.dropna().repartition(*keys).withColumn("several", _several(*keys))
    members = stored(here.where("several").drop("several"), "members")
    discard(lines)
    return edges_from_groups(members, keys, "o_custkey")


def segment_nation(spark: SparkSession, d: str) -> DataFrame:
    """Customers of one nation and market segment."""
    c = load(spark, d, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
    return edges_from_groups(c, ["c_nationkey", "c_mktsegment"], "c_custkey")


def segment_cliques(spark: SparkSession, d: str) -> DataFrame | None:
    """The same network as groups, where each customer lies in one."""
    c = load(spark, d, "customer", "c_custkey", "c_nationkey", "c_mktsegment")
    return cliques(c, ["c_nationkey", "c_mktsegment"], "c_custkey")


def co_order(spark: SparkSession, d: str, returned: bool = False, year: int | None = None) -> DataFrame:
    """Parts of one order; returned: both lines returned and final; year: orders of that year."""
    li = load(spark, d, "lineitem", "l_orderkey", "l_partkey", "l_returnflag", "l_linestatus")
    if returned:
        li = li.where("l_returnflag = 'R' and l_linestatus = 'F'")
    if year is not None:
        o = load(spark, d, "orders", "o_orderkey", "o_orderdate").where(F.year("o_orderdate") == year)
        li = li.join(o, F.col("l_orderkey") == F.col("o_orderkey"), "left_semi")
    return edges_from_groups(li, "l_orderkey", "l_partkey")


def document_lines(spark: SparkSession, d: str, least: int = 20) -> DataFrame:
    """(line, doc_id): the different trimmed lines of some length of each document."""
    lines = load(spark, d, "documents", "doc_id", "text").select("doc_id", F.explode(F.split("text", "\n")).alias("line"))
    return lines.select("doc_id", F.trim("line").alias("line")).where(F.length("line") >= least)


def shared_lines(spark: SparkSession, d: str, least: int = 20) -> DataFrame:
    """Documents that share a trimmed line of some length, however many have it."""
    return edges_from_groups(document_lines(spark, d, least), "line", "doc_id")


def stars_from_groups(df: DataFrame, group: str, node: str) -> DataFrame:
    """Edges with the same components as :func:`edges_from_groups`: a group's members linked to the least, no pairs."""
    members = df.select(group, F.col(node).cast("long").alias("dst")).dropna().distinct()
    hub = members.groupBy(group).agg(F.min("dst").alias("src"))
    return members.join(hub, group).where("src < dst").select("src", "dst").distinct()


def shared_line_stars(spark: SparkSession, d: str, least: int = 20) -> DataFrame:
    """Edges with the same components as :func:`shared_lines`: each line's documents linked to the least of them, no pairs."""
    return stars_from_groups(document_lines(spark, d, least), "line", "doc_id")


def page_hosts(spark: SparkSession, d: str) -> DataFrame:
    return load(spark, d, "pages", "page_id", "url").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/?#:]+)", 1).alias("host"))


def same_site(spark: SparkSession, d: str) -> DataFrame:
    return edges_from_groups(page_hosts(spark, d), "host", "page_id")


def same_site_stars(spark: SparkSession, d: str) -> DataFrame:
    """Edges with the same components as :func:`same_site`, without its pairs."""
    return stars_from_groups(page_hosts(spark, d), "host", "page_id")


def same_moment(spark: SparkSession, d: str, seconds: int = 60) -> DataFrame:
    """Users with an event of one type in one time bucket."""
    e = load(spark, d, "events", "ts", "user_id", "event_type")
    return edges_from_groups(e.withColumn("bucket", F.floor(F.unix_timestamp("ts") / seconds)), ["bucket", "event_type"], "user_id")


def nation_ring(spark: SparkSession, d: str) -> DataFrame:
    """Nations of one region, and neighbours by key."""
    n = load(spark, d, "nation", "n_nationkey", "n_regionkey").select(F.col("n_nationkey").cast("long").alias("node"), "n_regionkey")
    by_region = edges_from_groups(n, "n_regionkey", "node")
    by_key = n.select(F.col("node").alias("src"), (F.col("node") + 1).alias("dst"), F.lit(1.0).alias("weight")).join(n.select(F.col("node").alias("dst")), "dst", "left_semi").select("src", "dst", "weight")
    return by_region.unionByName(by_key).groupBy("src", "dst").agg(F.lit(1.0).alias("weight"))


def supplier_star(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """A hub, -1, and all suppliers around it."""
    s = load(spark, d, "supplier", "s_suppkey").select(F.col("s_suppkey").cast("long").alias("dst"))
    hub = spark.range(1).select(F.lit(-1).cast("long").alias("node"))
    return hub.unionByName(s.select(F.col("dst").alias("node"))), s.select(F.lit(-1).cast("long").alias("src"), "dst", F.lit(1.0).alias("weight"))


def complete(nodes: DataFrame) -> DataFrame:
    """Every pair of a few nodes (a clique, as one group)."""
    return edges_from_groups(nodes.withColumn("all", F.lit(1)), "all", "node")


def turn_chain(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    """Turns of a conversation, each pointing to the next; directed, with dangling ends."""
    t = load(spark, d, "conversations", "conv_id", "turn", "role").select((F.col("conv_id") * (1 << 32) + F.col("turn")).alias("node"), "role").dropDuplicates(["node"])
    arcs = t.select(F.col("node").alias("src"), (F.col("node") + 1).alias("dst")).join(t.select(F.col("node").alias("dst")), "dst", "left_semi")
    return t.select("node", "role"), arcs.select("src", "dst", F.lit(1.0).alias("weight"))
