"""SimHash near-duplicates: 64-bit fingerprints joined by walking binary tries in pairs.

Two fingerprints that differ in at most ``budget`` bits agree fully on one of ``budget + 1`` bit blocks.
Each fingerprint therefore enters ``budget + 1`` tries, with another block leading in each. The levels of
the leading block admit no error, so each value of that block is a subtree of its own, and the subtrees are
the unit of distribution. Inside a subtree pairs of nodes are walked down together, errors add up where the
two sides take different branches, and a pair of nodes is dropped once the errors exceed the budget or all of
both sides is already one component. Equal texts meet as one fingerprint before the walk. A subtree yields a
spanning forest of its links, never all pairs of a group, so the output is bounded by the number of
fingerprints; components are then joined across subtrees.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netcorr.llm.text import pieces, texts
from netcorr.operators.components import component_labels
from netcorr.plans.runtime import stored

BITS = 64
PAIRS_AT_ONCE = 1 << 19
LEAF = 64

# Byte value -> eight one-byte lanes, one for each bit (most significant first).
_LANES = np.array([sum(((b >> (7 - i)) & 1) << (8 * i) for i in range(8)) for b in range(256)], dtype=np.uint64)


def shingle_hashes(data: bytes, width: int = 4, seed: int = 42) -> np.ndarray:
    """XXH64 of each run of ``width`` lower-cased words, repeats included; fewer words make one run."""
    words = data.lower().split()
    if not words:
        return np.empty(0, np.uint64)
    line, h = b" ".join(words), xxhash.xxh64_intdigest
    if len(words) <= width:
        return np.array([h(line, seed)], np.uint64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[: -width] + 1))
    return np.array([h(line[a:b], seed) for a, b in zip(starts.tolist(), ends[width - 1 :].tolist())], np.uint64)


def majority(hashes: np.ndarray) -> int:
    """Bits set in over half of the hashes; none: 0."""
    n = len(hashes)
    if not n:
        return 0
    lanes = _LANES[hashes.astype(">u8").view(np.uint8).reshape(n, 8)]
    sums = np.zeros((8, 8), np.int64)
    for lo in range(0, n, 255):
        sums += lanes[lo : lo + 255].sum(axis=0, dtype=np.uint64).astype("<u8").view(np.uint8).reshape(8, 8)
    return int.from_bytes(np.packbits((sums * 2 > n).reshape(64)).tobytes(), "big")


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 4) -> DataFrame:
    """(doc_id, fp long, as signed bits) of every row with an id; whole texts; null and empty texts have 0."""

    def run(batches: Iterator[pa.RecordBatch]):
        for b in pieces(batches):
            fps = np.array([majority(shingle_hashes(t, width)) for t in texts(b)], np.uint64)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(fps.view(np.int64))], names=["doc_id", "fp"])

    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return src.where("doc_id is not null").mapInArrow(run, "doc_id long, fp long")


def _components(n: int, a: np.ndarray, b: np.ndarray, label: np.ndarray) -> np.ndarray:
    """Smallest label over links (a, b), starting from labels that point at roots."""
    while len(a):
        la, lb = label[a], label[b]
        keep = la != lb
        if not keep.any():
            break
        a, b = a[keep], b[keep]
        la, lb = la[keep], lb[keep]
        low = np.minimum(la, lb)
        np.minimum.at(label, np.maximum(la, lb), low)
        while True:
            up = label[label]
            if np.array_equal(up, label):
                break
            label = up
    return label


def trie_forest(prints: np.ndarray, groups: np.ndarray, start: int, budget: int) -> np.ndarray:
    """Component label (an index) of each print among those of its group.

    prints: uint64, sorted within each run of equal groups; the first ``start`` bits are equal within a group.
    """
    n = len(prints)
    label = np.arange(n)
    if n < 2:
        return label
    edge = np.flatnonzero(np.diff(groups)) + 1
    lo = np.concatenate(([0], edge))
    hi = np.concatenate((edge, [n]))
    many = hi - lo > 1
    lo, hi = lo[many], hi[many]
    stack = [(start, np.stack([lo, hi, lo, hi, np.zeros_like(lo)]))]
    while stack:
        depth, f = stack.pop()
        if f.shape[1] > PAIRS_AT_ONCE:
            half = f.shape[1] // 2
            stack += [(depth, f[:, half:]), (depth, f[:, :half])]
            continue
        # Nothing is left to find between two nodes whose members are one component already.
        turns = np.concatenate(([0], np.cumsum(label[1:] != label[:-1])))
        same = (turns[f[1] - 1] == turns[f[0]]) & (turns[f[3] - 1] == turns[f[2]]) & (label[f[0]] == label[f[2]])
        f = f[:, ~same]
        if not f.shape[1]:
            continue
        # All bits that are left may differ: every pair is within the budget.
        if BITS - depth <= 0:
            whole = np.ones(f.shape[1], bool)
        else:
            whole = f[4] + (BITS - depth) <= budget
        if whole.any():
            w = f[:, whole]
            sizes_a, sizes_b = w[1] - w[0], w[3] - w[2]
            ones = np.concatenate((_spread(w[0], sizes_a), _spread(w[2], sizes_b)))
            hubs = np.concatenate((np.repeat(w[0], sizes_a), np.repeat(w[0], sizes_b)))
            label = _components(n, ones, hubs, label)
            f = f[:, ~whole]
        area = (f[1] - f[0]) * (f[3] - f[2])
        small = area <= LEAF
        if small.any():
            s, k = f[:, small], area[small]
            at = np.arange(int(k.sum())) - np.repeat(np.cumsum(k) - k, k)
            wide = np.repeat(s[3] - s[2], k)
            i, j = np.repeat(s[0], k) + at // wide, np.repeat(s[2], k) + at % wide
            near = np.bitwise_count(prints[i] ^ prints[j]) <= budget
            label = _components(n, i[near], j[near], label)
            f = f[:, ~small]
        if not f.shape[1]:
            continue
        ones = np.concatenate(([0], np.cumsum((prints >> np.uint64(BITS - 1 - depth)) & np.uint64(1), dtype=np.int64)))
        a0, a2, b0, b2, err = f
        a1, b1 = a2 - (ones[a2] - ones[a0]), b2 - (ones[b2] - ones[b0])
        apart = a0 != b0
        nxt = [
            np.stack([a0, a1, b0, b1, err]),
            np.stack([a1, a2, b1, b2, err]),
            np.stack([a0, a1, b1, b2, err + 1]),
            np.stack([a1, a2, b0, b1, err + 1])[:, apart],
        ]
        f = np.concatenate(nxt, axis=1)
        f = f[:, (f[1] > f[0]) & (f[3] > f[2]) & (f[4] <= budget)]
        # A node against itself needs two members.
        f = f[:, (f[0] != f[2]) | (f[1] - f[0] > 1)]
        if f.shape[1]:
            stack.append((depth + 1, f))
    return label


def _spread(lo: np.ndarray, size: np.ndarray) -> np.ndarray:
    return np.repeat(lo, size) + np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)


def _blocks(budget: int) -> list[tuple[int, int]]:
    """(offset, width) of budget + 1 bit blocks."""
    cuts = [BITS * i // (budget + 1) for i in range(budget + 2)]
    return [(a, b - a) for a, b in zip(cuts, cuts[1:])]


def near_links(prints: DataFrame, budget: int = 4) -> DataFrame:
    """prints(fp, rep), one row per fingerprint -> links (src, dst) of reps that span the components."""
    blocks = _blocks(budget)
    sides = []
    for offset, width in blocks:
        turned = F.shiftleft("fp", offset).bitwiseOR(F.shiftrightunsigned("fp", BITS - offset)) if offset else F.col("fp")
        sides.append(F.struct(F.lit(offset).alias("turn"), F.shiftrightunsigned(turned, BITS - width).alias("lead"), turned.alias("bits")))
    widths = dict(blocks)

    def walk(batches: Iterator[pa.RecordBatch]):
        def solve(parts: list[tuple]):
            turn, lead, bits, rep = (np.concatenate(x) for x in zip(*parts))
            for offset, width in blocks:
                own = turn == offset
                if own.sum() < 2:
                    continue
                r = rep[own]
                label = trie_forest(bits[own].view(np.uint64), lead[own], widths[offset], budget)
                child = np.flatnonzero(label != np.arange(len(label)))
                if len(child):
                    yield pa.RecordBatch.from_arrays([pa.array(r[child]), pa.array(r[label[child]])], names=["src", "dst"])

        held: list[tuple] = []
        rows = 0
        for b in batches:
            if not b.num_rows:
                continue
            cols = tuple(c.to_numpy(zero_copy_only=False) for c in b.columns)
            if rows + b.num_rows > 100_000:
                # Close the batch where the last subtree begins, so that no subtree is cut.
                change = np.flatnonzero((np.diff(cols[0]) != 0) | (np.diff(cols[1]) != 0))
                same = held and (held[-1][0][-1], held[-1][1][-1]) == (cols[0][0], cols[1][0])
                at = int(change[-1]) + 1 if len(change) else (0 if held and not same else -1)
                if at >= 0:
                    if at:
                        held.append(tuple(c[:at] for c in cols))
                    if held:
                        yield from solve(held)
                    held, rows, cols = [], 0, tuple(c[at:] for c in cols)
            held.append(cols)
            rows += len(cols[0])
        if held:
            yield from solve(held)

    return (
        prints.select("rep", F.explode(F.array(*sides)).alias("s"))
        .select(F.col("s.turn").alias("turn"), F.col("s.lead").alias("lead"), F.col("s.bits").alias("bits"), "rep")
        .repartition("turn", "lead")
        .withColumn("order", F.col("bits").bitwiseXOR(F.lit(-(2**63))))
        .sortWithinPartitions("turn", "lead", "order")
        .drop("order")
        .mapInArrow(walk, "src long, dst long")
    )


def simhash_components(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 4, budget: int = 4) -> DataFrame:
    """(doc_id, fp, component_id): the smallest id reachable by fingerprints within ``budget`` bits.

    Null ids give no row; repeated ids keep their rows; empty texts share fingerprint 0 and link like any other;
    an empty table gives no rows. Other columns are ignored.
    """
    fps = stored(fingerprints(docs, id_col, text_col, width), "simhash")
    prints = fps.groupBy("fp").agg(F.min("doc_id").alias("rep"))
    labels = component_labels(near_links(prints, budget))
    by_print = prints.join(labels.withColumnRenamed("node", "rep"), "rep", "left").select(
        "fp", F.coalesce("component", "rep").alias("component_id")
    )
    return fps.join(by_print, "fp").select("doc_id", "fp", "component_id")


def one_of_each_group(docs: DataFrame, width: int = 4, budget: int = 4) -> DataFrame:
    """The rows of docs whose id is the smallest of its near-duplicate group; rows with a null id stay.

    A kept id that occurs in several rows keeps one of them, the one with the smallest text (the first in the table among
    equals). Columns of any type and name are kept; an empty table gives no rows.
    """
    keep = simhash_components(docs, width=width, budget=budget).where("doc_id = component_id").select("doc_id")
    repeated = keep.groupBy("doc_id").count().where("count > 1").select("doc_id")
    kept = docs.join(keep.distinct(), "doc_id", "left_semi")
    again = kept.join(repeated, "doc_id", "left_semi")
    placed = again.select(F.col("doc_id").alias("id"), F.struct(*docs.columns).alias("r"), F.struct("text", F.monotonically_increasing_id()).alias("rank"))
    one = placed.groupBy("id").agg(F.min_by("r", "rank").alias("r")).select("r.*")
    single = kept.join(repeated, "doc_id", "left_anti").select(*docs.columns)
    return single.unionByName(one).unionByName(docs.where("doc_id is null"))


def hex_components(docs: DataFrame) -> DataFrame:
    """The rows of simhash_components with fingerprints in hexadecimal."""
    return simhash_components(docs).select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def op8_simhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hex_components(spark.read.parquet(f"{sf_dir}/documents.parquet"))


QUERIES: dict[str, Callable] = {"op8_simhash_near_dedup": op8_simhash_near_dedup}
