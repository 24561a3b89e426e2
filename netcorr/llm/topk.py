"""Exact top-k search over binary codes by incremental multi-index hashing.

A 64-bit code is cut into m segments of about log2(rows) bits. Round a asks, for every unfinished query and segment,
for all codes whose segment lies at distance exactly a, and verifies their full distance. After round a every code
within ``m * (a + 1) - 1`` bits has been seen, so a query ends once its k-th verified distance is no more than that.
The loop ends by itself: at radius of a whole segment everything has been seen.

Codes are stored once, with at most k + 1 of the smallest ids that have them (no answer needs more). Segment values
are dealt to index blocks; a chunk of queries sends a block one row with all its probes, the block answers with the best
it holds, in one row again, and the chunk merges answers into its running lists.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from netcorr.plans.runtime import cut, shuffle_width, stored

BITS = 64
CHUNK_QUERIES = 128
CODES_A_BLOCK = 1 << 15


def sign_codes(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """(id, code): a bit for each of up to 64 components, set where it is positive, first component highest.

    Vectors that are null, empty, longer than 64 or hold null or non-finite components have no code and no row, nor
    have null ids.
    """
    v = F.col(vec_col)
    fine = v.isNotNull() & F.size(v).between(1, BITS) & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) != F.lit(float("inf"))))
    code = F.aggregate(v, F.lit(0).cast("long"), lambda a, x: F.shiftleft(a, 1).bitwiseOR(F.when(x > 0, F.lit(1).cast("long")).otherwise(F.lit(0).cast("long"))))
    return vectors.where(F.col(id_col).isNotNull() & F.coalesce(fine, F.lit(False))).select(F.col(id_col).cast("long").alias("id"), code.alias("code"))


def _segments(m: int) -> list[tuple[int, int]]:
    """(shift, width) of each segment."""
    cuts = [BITS * j // m for j in range(m + 1)]
    return [(BITS - b, b - a) for a, b in zip(cuts, cuts[1:])]


def _masks(width: int, weight: int) -> np.ndarray:
    """All masks of a width with a number of bits."""
    return np.array([sum(1 << b for b in c) for c in combinations(range(width), weight)], np.uint64)


def _slot(segment: int, value: np.ndarray, blocks: int) -> np.ndarray:
    mixed = (value.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(segment * 0x632BE59BD9B4E019 % 2**64)) >> np.uint64(40)
    return (mixed * np.uint64(blocks)) >> np.uint64(24)


def _best(query: np.ndarray, distance: np.ndarray, ident: np.ndarray, k: int) -> np.ndarray:
    """Indices of each query's k nearest, by distance and id, each id once."""
    order = np.lexsort((ident, distance, query))
    q, d, i = query[order], distance[order], ident[order]
    fresh = np.ones(len(q), bool)
    fresh[1:] = (q[1:] != q[:-1]) | (d[1:] != d[:-1]) | (i[1:] != i[:-1])
    order, q = order[fresh], q[fresh]
    first = np.ones(len(q), bool)
    first[1:] = q[1:] != q[:-1]
    start = np.flatnonzero(first)
    rank = np.arange(len(q)) - np.repeat(start, np.diff(np.append(start, len(q))))
    return order[rank < k]


STATE = "chunk long, ids binary, codes binary, round int, open int, query binary, distance binary, found binary"


def _state(chunk, ids, codes, rnd, query, distance, found, k, m) -> pa.Table:
    kept = _best(query, distance, found, k) if len(query) else np.zeros(0, np.int64)
    query, distance, found = query[kept], distance[kept], found[kept]
    last = np.full(len(ids), BITS + 1)
    full = np.flatnonzero(np.bincount(query, minlength=len(ids)) == k)
    worst = np.zeros(len(ids), np.int64)
    np.maximum.at(worst, query, distance)
    last[full] = worst[full]
    # Before the first round nothing is covered; after round a, m * (a + 1) - 1 bits are.
    unfinished = (last > m * (rnd + 1) - 1) if rnd >= 0 else np.ones(len(ids), bool)
    row = [chunk, ids.tobytes(), codes.tobytes(), rnd, int(unfinished.sum()), query.astype(np.int64).tobytes(), distance.astype(np.int64).tobytes(), found.tobytes()]
    kinds = [pa.int64(), pa.binary(), pa.binary(), pa.int32(), pa.int32(), pa.binary(), pa.binary(), pa.binary()]
    return pa.table([pa.array([v], t) for v, t in zip(row, kinds)], names=[f.split()[0] for f in STATE.split(", ")])


def _last(n: int, query: np.ndarray, distance: np.ndarray, k: int) -> np.ndarray:
    """Distance of each query's k-th so far; more than any where there are fewer."""
    worst = np.zeros(n, np.int64)
    np.maximum.at(worst, query, distance)
    return np.where(np.bincount(query, minlength=n) >= k, worst, BITS + 1)


def search(codes: DataFrame, queries: DataFrame, k: int = 10) -> DataFrame:
    """codes(id, code), queries(id, code) -> (query_id, rank, id, distance): each query's k nearest other ids.

    By Hamming distance, ties by id; fewer rows where there are fewer other ids. An id that repeats with one code counts
    once. No codes or no queries give no rows.
    """
    spark = codes.sparkSession
    need = k + 1
    # The smallest ids of a code: first within salted parts of it, so that a common code is never in one task.
    part = Window.partitionBy("code", "salt").orderBy("id")
    whole = Window.partitionBy("code").orderBy("id")
    small = (
        codes.distinct()
        .withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(64)))
        .withColumn("r", F.row_number().over(part))
        .where(F.col("r") <= need)
        .withColumn("r", F.row_number().over(whole))
        .where(F.col("r") <= need)
        .groupBy("code")
        .agg(F.sort_array(F.collect_list("id")).alias("ids"))
    )
    small = stored(small, "codes")
    n = small.count()
    m = max(2, min(8, round(BITS / max(1.0, math.log2(max(2, n))))))
    segments = _segments(m)
    blocks = max(16, -(-n * m // CODES_A_BLOCK))

    def deal(batches):
        for b in batches:
            code = b.column(0).to_numpy().view(np.uint64)
            slots = [_slot(j, (code >> np.uint64(s)) & np.uint64((1 << w) - 1), blocks) for j, (s, w) in enumerate(segments)]
            at = np.tile(np.arange(len(code)), m)
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.concatenate(slots).astype(np.int64)), pa.array(np.repeat(np.arange(m), len(code)).astype(np.int32)), b.column(0).take(pa.array(at)), b.column(1).take(pa.array(at))],
                names=["block", "segment", "code", "ids"],
            )

    index = stored(small.mapInArrow(deal, "block long, segment int, code long, ids array<long>").repartition(max(shuffle_width(spark), blocks // 4), "block"), "segments")
    chunks = max(1, -(-queries.count() // CHUNK_QUERIES))

    def begin(key, t):
        ids, code = t.column("id").to_numpy(), t.column("code").to_numpy()
        order = np.argsort(ids, kind="stable")
        none = np.zeros(0, np.int64)
        return _state(key[0].as_py(), ids[order], code[order], -1, none, none, none, need, m)

    state = cut(queries.distinct().withColumn("chunk", F.pmod(F.xxhash64("id"), F.lit(chunks))).groupBy("chunk").applyInArrow(begin, STATE))

    def unpack(row: dict):
        return [np.frombuffer(row[c], np.int64) for c in ("ids", "codes", "query", "distance", "found")]

    def ask(batches):
        for b in batches:
            for row in b.to_pylist():
                if not row["open"]:
                    continue
                ids, code, query, distance, _ = unpack(row)
                radius = row["round"] + 1
                last = _last(len(ids), query, distance, need)
                live = np.flatnonzero(last > m * radius - 1)
                said, slots = [], []
                for j, (shift, width) in enumerate(segments):
                    if radius > width:
                        continue
                    masks = _masks(width, radius)
                    own = (code[live].view(np.uint64) >> np.uint64(shift)) & np.uint64((1 << width) - 1)
                    value = (own[:, None] ^ masks[None, :]).reshape(-1)
                    slots.append(_slot(j, value, blocks))
                    said.append(np.stack([np.repeat(live, len(masks)).astype(np.uint64), np.full(len(value), j, np.uint64), value]))
                if not slots:
                    continue
                slot, said = np.concatenate(slots), np.concatenate(said, axis=1)
                order = np.argsort(slot, kind="stable")
                slot, said = slot[order], said[:, order]
                at = np.concatenate(([0], np.flatnonzero(np.diff(slot)) + 1, [len(slot)]))
                spans = list(zip(at[:-1].tolist(), at[1:].tolist()))
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array([int(slot[a]) for a, _ in spans], pa.int64()),
                        pa.array([row["chunk"]] * len(spans), pa.int64()),
                        pa.array([row["codes"]] * len(spans), pa.binary()),
                        pa.array([last.astype(np.int64).tobytes()] * len(spans), pa.binary()),
                        pa.array([said[0, a:b].astype(np.uint16).tobytes() for a, b in spans], pa.binary()),
                        pa.array([said[1, a:b].astype(np.uint8).tobytes() for a, b in spans], pa.binary()),
                        pa.array([said[2, a:b].astype(np.uint32).tobytes() for a, b in spans], pa.binary()),
                    ],
                    names=["block", "chunk", "codes", "last", "query", "segment", "value"],
                )

    def answer(key, entries, asked):
        out: list[tuple] = []
        if entries.num_rows:
            code = entries.column("code").to_numpy().view(np.uint64)
            segment = entries.column("segment").to_numpy()
            shift = np.array([s for s, _ in segments], np.uint64)[segment]
            mask = np.array([(1 << w) - 1 for _, w in segments], np.uint64)[segment]
            own = (segment.astype(np.uint64) << np.uint64(32)) | ((code >> shift) & mask)
            order = np.argsort(own, kind="stable")
            own, code = own[order], code[order]
            lists = entries.column("ids").to_pylist()
            lists = [lists[i] for i in order]
            sizes = np.array([len(x) for x in lists])
            flat, begin_at = np.concatenate([np.array(x, np.int64) for x in lists]), np.cumsum(sizes) - sizes
            for row in asked.to_pylist():
                wanted = (np.frombuffer(row["segment"], np.uint8).astype(np.uint64) << np.uint64(32)) | np.frombuffer(row["value"], np.uint32).astype(np.uint64)
                q = np.frombuffer(row["query"], np.uint16).astype(np.int64)
                a, b = np.searchsorted(own, wanted, "left"), np.searchsorted(own, wanted, "right")
                hit = b > a
                a, b, q = a[hit], b[hit], q[hit]
                if not len(q):
                    continue
                size = b - a
                entry = np.repeat(a, size) + np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
                q = np.repeat(q, size)
                d = np.bitwise_count(code[entry] ^ np.frombuffer(row["codes"], np.uint64)[q]).astype(np.int64)
                near = d <= np.frombuffer(row["last"], np.int64)[q]
                entry, q, d = entry[near], q[near], d[near]
                size = sizes[entry]
                ids = flat[np.repeat(begin_at[entry], size) + np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)]
                q, d = np.repeat(q, size), np.repeat(d, size)
                if len(q):
                    kept = _best(q, d, ids, need)
                    out.append((row["chunk"], q[kept].tobytes(), d[kept].tobytes(), ids[kept].tobytes()))
        cols = list(zip(*out)) or [()] * 4
        return pa.table([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.binary(), pa.binary(), pa.binary()))], names=["chunk", "query", "distance", "found"])

    def merge(key, states, answers):
        if not states.num_rows:
            return states
        row = states.to_pylist()[0]
        if not row["open"]:
            return states
        ids, code, query, distance, found = unpack(row)
        more = [answers.column(c).to_pylist() for c in ("query", "distance", "found")]
        parts = [np.concatenate([old, *[np.frombuffer(x, np.int64) for x in new]]) for old, new in zip((query, distance, found), more)]
        return _state(row["chunk"], ids, code, row["round"] + 1, *parts, need, m)

    for _ in range(max(w for _, w in segments) + 1):
        if not state.where("open > 0").limit(1).count():
            break
        asked = state.mapInArrow(ask, "block long, chunk long, codes binary, last binary, query binary, segment binary, value binary")
        answers = index.groupBy("block").cogroup(asked.groupBy("block")).applyInArrow(answer, "chunk long, query binary, distance binary, found binary")
        state = cut(state.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(merge, STATE))

    def rows(batches):
        for b in batches:
            for row in b.to_pylist():
                ids, _, query, distance, found = unpack(row)
                other = ids[query] != found
                query, distance, found = query[other], distance[other], found[other]
                first = np.ones(len(query), bool)
                first[1:] = query[1:] != query[:-1]
                start = np.flatnonzero(first)
                rank = np.arange(len(query)) - np.repeat(start, np.diff(np.append(start, len(query)))) + 1
                fine = rank <= k
                yield pa.RecordBatch.from_arrays([pa.array(ids[query[fine]]), pa.array(rank[fine].astype(np.int32)), pa.array(found[fine]), pa.array(distance[fine].astype(np.int32))], names=["query_id", "rank", "id", "distance"])

    return state.mapInArrow(rows, "query_id long, rank int, id long, distance int")


def op2_topk_hamming(spark: SparkSession, sf_dir: str) -> DataFrame:
    codes = sign_codes(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
    found = search(codes, codes.where(F.pmod(F.col("id"), F.lit(20)) == 0), k=10)
    return found.select("query_id", "rank", F.col("id").alias("vec_id"), "distance")


QUERIES: dict[str, Callable] = {"op2_topk_hamming": op2_topk_hamming}

ORACLES = {
    "op2_topk_hamming": """
WITH e AS (
  SELECT vec_id, embedding FROM embeddings
  WHERE embedding IS NOT NULL AND vec_id IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), d AS (
  SELECT q.vec_id AS query_id, b.vec_id,
         CAST(list_sum(list_transform(range(1, 65), lambda i: CASE WHEN (q.embedding[i] > 0) <> (b.embedding[i] > 0) THEN 1 ELSE 0 END)) AS INTEGER) AS distance
  FROM e q JOIN e b ON q.vec_id <> b.vec_id
  WHERE q.vec_id % 20 = 0
), r AS (
  SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY distance, vec_id) AS INTEGER) AS rank, vec_id, distance FROM d
)
SELECT query_id, rank, vec_id, distance FROM r WHERE rank <= 10
""",
}
