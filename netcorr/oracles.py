"""DuckDB SQL for the registered queries, put together from named parts."""

from __future__ import annotations

from netcorr.functions.accuracy import DECAY
from netcorr.functions.draws import mix_sql

D = repr(DECAY)


def pairs_of(source: str, keys: str, node: str = "node", cap: int | None = None) -> str:
    """Edges between members of the same group; weight: number of shared groups."""
    fit = f"QUALIFY count(*) OVER (PARTITION BY {keys}) <= {cap}" if cap else ""
    on = " AND ".join(f"a.{k.strip()} = b.{k.strip()}" for k in keys.split(","))
    return f"""SELECT a.node AS src, b.node AS dst, CAST(count(*) AS DOUBLE) AS weight
    FROM (SELECT * FROM (SELECT DISTINCT {keys}, CAST({node} AS BIGINT) AS node FROM {source}) {fit}) a
    JOIN (SELECT * FROM (SELECT DISTINCT {keys}, CAST({node} AS BIGINT) AS node FROM {source}) {fit}) b ON {on} AND a.node < b.node
    GROUP BY 1, 2"""


EDGES = {
    "customer": pairs_of("lineitem JOIN orders ON l_orderkey = o_orderkey", "l_partkey, l_suppkey", "o_custkey"),
    "segment": pairs_of("customer", "c_nationkey, c_mktsegment", "c_custkey"),
    "part": pairs_of("lineitem", "l_orderkey", "l_partkey"),
    "part_returned": pairs_of("(SELECT * FROM lineitem WHERE l_returnflag = 'R' AND l_linestatus = 'F')", "l_orderkey", "l_partkey"),
    "doc": pairs_of("(SELECT doc_id, trim(line) AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(trim(line)) >= 20)", "line", "doc_id"),
    "site": pairs_of("(SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#:]+)', 1) AS host FROM pages)", "host", "page_id"),
    "user": pairs_of("(SELECT CAST(floor(epoch(ts) / 60) AS BIGINT) AS bucket, event_type, user_id FROM events)", "bucket, event_type", "user_id"),
    "nation": "SELECT CAST(a.n_nationkey AS BIGINT) AS src, CAST(b.n_nationkey AS BIGINT) AS dst, 1.0::DOUBLE AS weight FROM nation a JOIN nation b ON a.n_nationkey < b.n_nationkey AND (a.n_regionkey = b.n_regionkey OR b.n_nationkey = a.n_nationkey + 1)",
    "star": "SELECT -1::BIGINT AS src, CAST(s_suppkey AS BIGINT) AS dst, 1.0::DOUBLE AS weight FROM supplier",
}

NODES = {
    "customer": "SELECT c_custkey AS node FROM customer",
    "segment": "SELECT c_custkey AS node FROM customer",
    "part": "SELECT p_partkey AS node FROM part",
    "part_returned": "SELECT p_partkey AS node FROM part",
    "doc": "SELECT doc_id AS node FROM documents",
    "site": "SELECT page_id AS node FROM pages",
    "nation": "SELECT CAST(n_nationkey AS BIGINT) AS node FROM nation",
    "star": "SELECT -1::BIGINT AS node UNION ALL SELECT CAST(s_suppkey AS BIGINT) FROM supplier",
}

OCC = {
    "segments": "SELECT c_mktsegment AS event, c_custkey AS node, NULL::TIMESTAMP AS first_ts FROM customer",
    "languages": "SELECT lang AS event, doc_id AS node, NULL::TIMESTAMP AS first_ts FROM documents WHERE lang IS NOT NULL",
    "purchases": "SELECT CAST(l_partkey AS VARCHAR) AS event, o_custkey AS node, min(o_orderdate) AS first_ts FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2",
    "types": "SELECT p_type AS event, o_custkey AS node, min(o_orderdate) AS first_ts FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY 1, 2",
    "brands": "SELECT p_brand AS event, p_partkey AS node, NULL::TIMESTAMP AS first_ts FROM part",
    "words": "SELECT DISTINCT event, node, NULL::TIMESTAMP AS first_ts FROM (SELECT doc_id AS node, unnest(regexp_extract_all(lower(text), '[a-z]{4,}')) AS event FROM documents)",
    "nation_sets": "SELECT * FROM (VALUES " + ", ".join(f"('{e}', {n}::BIGINT, NULL::TIMESTAMP)" for e, s in (("A", (0, 5, 10, 15)), ("B", (0, 3, 5, 8)), ("C", (0, 6, 12, 18))) for n in s) + ") v(event, node, first_ts)",
    "props": "SELECT CAST(json_extract(props, '$.k') AS VARCHAR) AS event, user_id AS node, min(ts) AS first_ts FROM events WHERE event_type = 'purchase' GROUP BY 1, 2",
}


def query(parts: list[tuple[str, str]], final: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(f"{n} AS {'' if ' UNION' in n else 'MATERIALIZED '}({s})" if not n.endswith("*") else f"{n[:-1]} AS ({s})" for n, s in parts) + "\n" + final


def graph(name: str, weighted: bool = False) -> list[tuple[str, str]]:
    w = "weight" if weighted else "1.0"
    return [
        ("e", EDGES[name]),
        ("arcs", "SELECT src, dst, weight FROM e UNION ALL SELECT dst, src, weight FROM e"),
        ("moves", f"SELECT src, dst, {w} / sum({w}) OVER (PARTITION BY src) AS p FROM arcs"),
        *([("nodes", NODES[name])] if name in NODES else []),
    ]


def starts(k: int | None) -> list[tuple[str, str]]:
    """occ -> sizes, picked."""
    rank = f"row_number() OVER (PARTITION BY event ORDER BY {mix_sql('node', '0', '11')}, node)"
    return [
        ("sizes", "SELECT event, count(*) AS m FROM occ GROUP BY 1"),
        ("picked", f"SELECT event, node FROM (SELECT event, node, {rank} AS r FROM occ) WHERE r <= {k}" if k else "SELECT event, node FROM occ"),
    ]


def random_sets(m: int, sets: int, name: str) -> list[tuple[str, str]]:
    """Sets of at most half of all nodes: the first m different of 2m + 32 drawn places."""
    draw = mix_sql("k", "j", str(m + 101))
    return [
        (f"{name}_at", "SELECT node, row_number() OVER (ORDER BY node) - 1 AS place, count(*) OVER () AS n FROM nodes"),
        (f"{name}_draw", f"SELECT k, place, min(j) AS j FROM (SELECT k, j, ({draw} * (SELECT max(n) FROM {name}_at)) >> 32 AS place FROM range({sets}) s(k), range({2 * m + 32}) t(j)) GROUP BY 1, 2"),
        (name, f"SELECT 'null#{m}#' || k AS set_id, node, r FROM (SELECT k, place, row_number() OVER (PARTITION BY k ORDER BY j) AS r FROM {name}_draw) JOIN {name}_at USING (place) WHERE r <= {m}"),
    ]


def batch(problems: str, targets: str) -> list[tuple[str, str]]:
    return [("pb", f"SELECT DISTINCT set_id, start FROM ({problems})"), ("tg", f"SELECT DISTINCT set_id, node FROM ({targets})")]


OWN = ("SELECT event AS set_id, node AS start FROM picked", "SELECT event AS set_id, node FROM occ")


def iterate(t: int, every: bool = False, crude: bool = False) -> list[tuple[str, str]]:
    """pb, tg, moves -> bounds(set_id, start, lo, hi[, t])."""
    parts = [("s0", "SELECT set_id, start, start AS node, 1.0::DOUBLE AS mass FROM pb")]
    for k in range(1, t + 2):
        parts.append((f"m{k}", f"SELECT s.set_id, s.start, v.dst AS node, s.mass * v.p AS mass, (tg.node IS NOT NULL AND tg.node <> s.start) AS hit FROM s{k - 1} s JOIN moves v ON s.node = v.src LEFT JOIN tg ON tg.set_id = s.set_id AND tg.node = v.dst"))
        parts.append((f"s{k}", f"SELECT set_id, start, node, sum(mass) AS mass FROM m{k} WHERE NOT hit GROUP BY 1, 2, 3"))
    parts.append(("got", " UNION ALL ".join(f"SELECT {k} AS k, set_id, start, sum(CASE WHEN hit THEN mass ELSE 0 END) AS hit, sum(CASE WHEN hit THEN 0 ELSE mass END) AS rest FROM m{k} GROUP BY 2, 3" for k in range(1, t + 2))))
    steps = range(1, t + 1) if every else [t]
    rows = []
    for s in steps:
        low = f"sum(CASE WHEN k <= {s} THEN hit * power({D}, k - 1) ELSE 0 END)"
        if crude:
            ahead = f"sum(CASE WHEN k = {s + 1} THEN (hit + rest) * power({D}, {s}) ELSE 0 END)"
        else:
            ahead = f"sum(CASE WHEN k = {s + 1} THEN hit * power({D}, {s}) + rest * power({D}, {s + 1}) ELSE 0 END)"
        rows.append(f"SELECT pb.set_id, pb.start, coalesce({low}, 0) AS lo, coalesce({low} + {ahead}, 0) AS hi, {s} AS t FROM pb LEFT JOIN got USING (set_id, start) GROUP BY 1, 2")
    return [*parts, ("bounds", " UNION ALL ".join(rows))]


def walk(walks: int, steps: int, weighted: bool = False) -> list[tuple[str, str]]:
    """pb, tg, arcs -> hits(set_id, start, walk, hit, steps), hist, bounds."""
    draw = mix_sql("w.start", "w.walk", "w.step + 1")
    if weighted:
        pick = f"nbrs[least(len(list_filter(cum, lambda c: c <= {draw}::DOUBLE / 4294967296.0)), len(nbrs) - 1) + 1]"
    else:
        pick = f"nbrs[(({draw} * deg) >> 32) + 1]"
    ranked = "SELECT src, dst, sum(weight) OVER (PARTITION BY src ORDER BY dst ROWS UNBOUNDED PRECEDING) / sum(weight) OVER (PARTITION BY src) AS upto FROM arcs"
    return [
        ("nb", f"SELECT src, list(dst ORDER BY dst) AS nbrs, list(upto ORDER BY dst) AS cum, count(*) AS deg FROM ({ranked}) GROUP BY src"),
        ("w*", f"SELECT DISTINCT start, k AS walk, 0::BIGINT AS step, start AS node FROM pb, range({walks}) r(k) UNION ALL SELECT w.start, w.walk, w.step + 1, {pick} FROM w JOIN nb ON nb.src = w.node WHERE w.step < {steps}"),
        *_read(steps),
    ]


def walk_groups(walks: int, steps: int, source: str, keys: str, node: str) -> list[tuple[str, str]]:
    """As walk, over the memberships (keys, node) of source: a group by its other members, then one of them."""
    first, second = mix_sql("w.start", "w.walk", "2 * w.step + 1"), mix_sql("w.start", "w.walk", "2 * w.step + 2")
    grp = f"grps[least(len(list_filter(cum, lambda c: c <= {first}::DOUBLE / 4294967296.0)), len(grps) - 1) + 1]"
    return [
        ("gm", f"SELECT row_number() OVER (ORDER BY {keys}) - 1 AS grp, * FROM (SELECT {keys}, list(DISTINCT CAST({node} AS BIGINT) ORDER BY CAST({node} AS BIGINT)) AS members, count(DISTINCT {node}) AS size FROM {source} GROUP BY {keys} HAVING count(DISTINCT {node}) > 1)"),
        ("gu", "SELECT node, grp, sum(size - 1) OVER (PARTITION BY node ORDER BY grp ROWS UNBOUNDED PRECEDING)::DOUBLE / sum(size - 1) OVER (PARTITION BY node) AS upto FROM (SELECT unnest(members) AS node, grp, size FROM gm)"),
        ("gn", "SELECT node, list(grp ORDER BY grp) AS grps, list(upto ORDER BY grp) AS cum FROM gu GROUP BY node"),
        ("w*", f"SELECT DISTINCT start, k AS walk, 0::BIGINT AS step, start AS node FROM pb, range({walks}) r(k) UNION ALL SELECT w.start, w.walk, w.step + 1, list_filter(members, lambda x: x <> w.node)[(({second} * (size - 1)) >> 32) + 1] FROM w JOIN gn ON gn.node = w.node JOIN gm ON gm.grp = {grp} WHERE w.step < {steps}"),
        *_read(steps),
    ]


def _read(steps: int) -> list[tuple[str, str]]:
    """w -> paths, hits, hist, bounds."""
    count = lambda k: f"count(*) FILTER (WHERE hit = {k})"
    got = " + ".join(f"{count(k)} * power({D}, {k - 1})" for k in range(1, steps + 1))
    missed = f"count(*) FILTER (WHERE (hit IS NULL OR hit > {steps}) AND steps >= {steps})"
    return [
        ("paths", "SELECT * FROM w"),
        ("hits", "SELECT pb.set_id, pb.start, p.walk, min(CASE WHEN tg.node IS NOT NULL AND p.node <> pb.start AND p.step > 0 THEN p.step END) AS hit, max(p.step) AS steps FROM pb JOIN paths p ON p.start = pb.start LEFT JOIN tg ON tg.set_id = pb.set_id AND tg.node = p.node GROUP BY 1, 2, 3"),
        ("hist", f"SELECT set_id, start, count(*) AS walks, count(*) FILTER (WHERE hit <= {steps}) AS hits, {missed} AS misses, count(*) FILTER (WHERE (hit IS NULL OR hit > {steps}) AND steps < {steps}) AS dead FROM hits GROUP BY 1, 2"),
        ("bounds", f"SELECT set_id, start, ({got}) / count(*) AS lo, ({got}) / count(*) + {missed} * power({D}, {steps}) / count(*) AS hi FROM hits GROUP BY 1, 2"),
    ]


RHO = [("rho", "SELECT b.set_id AS event, sizes.m, count(*) AS starts_used, avg(lo) AS rho_lo, avg(hi) AS rho_hi FROM bounds b JOIN sizes ON sizes.event = b.set_id GROUP BY 1, 2")]


def scores(name: str, occ: str, grid: list[int], pairs: int, k: int | None, method: list[tuple[str, str]], mean: str = "pairs", edges: str | None = None, weighted: bool = False) -> list[tuple[str, str]]:
    """The whole chain from tables to scores(event, m, rho_lo, rho_hi, e_rho, var_rho, z_lo, z_hi)."""
    g = graph(name, weighted)
    if edges:
        g = [("e", edges) if n == "e" else (n, s) for n, s in g]
    parts = [*g, ("occ", occ), *starts(k)]
    problems, targets = OWN
    for m in grid:
        parts += random_sets(m, pairs, f"n{m}")
        problems += f" UNION ALL SELECT set_id, node FROM n{m} WHERE r = 1"
        targets += f" UNION ALL SELECT set_id, node FROM n{m}"
    parts += [*batch(problems, targets), *method, *RHO]
    return [*parts, *standardized(mean)]


def standardized(mean: str = "pairs") -> list[tuple[str, str]]:
    """bounds, rho -> scores."""
    e = "(mean_lo + mean_hi) / 2"
    if mean != "pairs":
        n = "(SELECT count(*) - 1.0 FROM nodes)"
        p = f"((m - 1) / {n})"
        e = f"{p} / (1 - {D} * (1 - {p}))"
        if mean == "heuristic_linked":
            e = f"{e} * (SELECT avg(CASE WHEN node IN (SELECT src FROM arcs) THEN 1.0 ELSE 0.0 END) FROM nodes)"
    lin = lambda c: f"CASE WHEN s.m1 IS NULL OR r.m < s.m0 THEN s.{c}0 ELSE s.{c}0 + (r.m - s.m0) / CAST(s.m1 - s.m0 AS DOUBLE) * (s.{c}1 - s.{c}0) END AS {c}"
    return [
        ("bg", "SELECT CAST(split_part(set_id, '#', 2) AS BIGINT) AS m, avg(lo) AS mean_lo, avg(hi) AS mean_hi, var_samp((lo + hi) / 2) AS var_h FROM bounds WHERE starts_with(set_id, 'null#') GROUP BY 1"),
        ("seg", "SELECT m AS m0, lead(m) OVER (ORDER BY m) AS m1, row_number() OVER (ORDER BY m) AS place, mean_lo AS mean_lo0, lead(mean_lo) OVER (ORDER BY m) AS mean_lo1, mean_hi AS mean_hi0, lead(mean_hi) OVER (ORDER BY m) AS mean_hi1, var_h AS var_h0, lead(var_h) OVER (ORDER BY m) AS var_h1 FROM bg"),
        ("looked", f"SELECT r.event, r.m, {lin('mean_lo')}, {lin('mean_hi')}, {lin('var_h')} FROM rho r JOIN seg s ON (r.m >= s.m0 AND (s.m1 IS NULL OR r.m < s.m1)) OR (s.place = 1 AND r.m < s.m0)"),
        ("scores", f"SELECT event, m, starts_used, rho_lo, rho_hi, e_rho, var_rho, CASE WHEN var_rho > 0 THEN (rho_lo - e_rho) / sqrt(var_rho) END AS z_lo, CASE WHEN var_rho > 0 THEN (rho_hi - e_rho) / sqrt(var_rho) END AS z_hi FROM (SELECT rho.*, {e} AS e_rho, var_h / m AS var_rho FROM rho JOIN looked USING (event, m))"),
    ]


SCORE_COLUMNS = "event, CAST(m AS BIGINT) AS m, round(rho_lo, 9) AS rho_lo, round(rho_hi, 9) AS rho_hi, round(e_rho, 9) AS e_rho, round(var_rho, 12) AS var_rho, round(z_lo, 6) AS z_lo, round(z_hi, 6) AS z_hi"


def heuristic(n: str, m: str) -> str:
    p = f"(({m} - 1) / CAST({n} - 1 AS DOUBLE))"
    return f"{p} / (1 - {D} * (1 - {p}))"

