"""Repeated passages: a partitioned count-min sketch picks the windows that an exact pass then groups.

A window is ``width`` consecutive words of one text. Texts are dealt into chunks by id, once; that exchange serves
all three passes of the plan.

1. Every chunk turns its windows into counters of a count-min sketch with ``depth`` rows, each row about eight
   counters a window. The sketch is never held whole: its rows are cut into blocks of 2^22 counters (more beyond a terabyte), a chunk sends a
   block the sorted offsets it touches as 16-bit steps (about two bytes a window and row), and the block's owner adds
   up all chunks and answers each with one bit an offset: is the merged count above one? Work and bytes stay
   proportional to the input at any size, because counters are added as the input grows.
2. A window is a candidate if every row says so, which overestimates but loses none. Candidates go to owners again,
   now by the XXH3-128 digest of the window's bytes, and are grouped by it. A chunk sends each different window once:
   windows that it holds twice are settled on the spot, so a passage of the whole corpus costs an owner one entry
   a chunk.
3. The chunks drop the words that a repeated window covers.

The sketch takes a cheaper hash, a 64-bit rolling sum over the bytes with random byte values and an odd multiplier,
mixed afterwards: where it collides a window becomes a candidate for nothing, and the digest tells.
"""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator
from functools import lru_cache
from itertools import compress, groupby

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from netcorr.llm.text import texts
from netcorr.plans.runtime import shuffle_width

CHUNK_BYTES = 4 << 20
OFFSET_BITS = 22
SLICE_BYTES = 1 << 20
STEP = 65_535


#: Beyond so many bytes chunks and sketch blocks grow together, so that a list of the exchange stays long.
GROW_BYTES = 1 << 40
MOST_GROWTH = 16


@lru_cache(1)
def _tables(size: int = 2 * SLICE_BYTES):
    values = np.random.Generator(np.random.PCG64(20_240_607)).integers(0, 2**64, 256, dtype=np.uint64)
    r = 0x9E3779B97F4A7C15
    return values, _powers(r, size), _powers(pow(r, -1, 2**64), size)


def _powers(base: int, n: int) -> np.ndarray:
    p = np.ones(n, np.uint64)
    p[1:] = np.uint64(base)
    return np.multiply.accumulate(p)


def _mix(x: np.ndarray) -> np.ndarray:
    """The finalizer of a common 64-bit mixer."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


def _slice(lines: list[bytes], width: int) -> tuple[bytes, np.ndarray, np.ndarray]:
    """Lines (words joined by one space, at least ``width`` words) as one buffer, and where each window begins and ends."""
    raw = b" ".join(lines)
    gaps = np.flatnonzero(np.frombuffer(raw, np.uint8) == 32)
    starts, ends = np.concatenate(([0], gaps + 1)), np.concatenate((gaps, [len(raw)]))
    line_ends = np.cumsum([len(x) + 1 for x in lines]) - 1
    line = np.searchsorted(line_ends, starts, side="right")
    first = np.flatnonzero(line[: len(line) - width + 1] == line[width - 1 :])
    return raw, starts[first], ends[first + width - 1]


def slices(words: list[list[bytes]], width: int) -> Iterator[tuple[bytes, np.ndarray, np.ndarray]]:
    """Every window of every text, in order of text and position, in buffers of about ``SLICE_BYTES``."""
    lines: list[bytes] = []
    held = 0
    for w in words:
        if len(w) >= width:
            lines.append(b" ".join(w))
            held += len(lines[-1])
            if held >= SLICE_BYTES:
                yield _slice(lines, width)
                lines, held = [], 0
    if lines:
        yield _slice(lines, width)


def window_hashes(parts: list[tuple[bytes, np.ndarray, np.ndarray]]) -> np.ndarray:
    """The sketch's hash of every window."""
    out = [np.empty(0, np.uint64)]
    for raw, a, b in parts:
        buf = np.frombuffer(raw, np.uint8)
        values, up, down = _tables() if len(buf) <= 2 * SLICE_BYTES else _tables.__wrapped__(len(buf))
        sums = np.zeros(len(buf) + 1, np.uint64)
        np.cumsum(values[buf] * up[: len(buf)], out=sums[1:])
        out.append(_mix((sums[b] - sums[a]) * down[a]))
    return np.concatenate(out)


def window_digests(parts: list[tuple[bytes, np.ndarray, np.ndarray]], ords: np.ndarray) -> np.ndarray:
    """The digest of the bytes of each window named by ords (ascending), as two numbers."""
    out, before = [], 0
    for raw, a, b in parts:
        lo, hi = np.searchsorted(ords, (before, before + len(a)))
        own = ords[lo:hi] - before
        out += [xxhash.xxh3_128_digest(raw[i:j]) for i, j in zip(a[own].tolist(), b[own].tolist())]
        before += len(a)
    return np.frombuffer(b"".join(out), [("h", "u8"), ("g", "u8")])


def _place(h: np.ndarray, row: int, blocks: int, bits: int) -> np.ndarray:
    """Sketch counter of each hash in a row: block and offset as one number."""
    x = _mix(h + np.uint64(0x632BE59BD9B4E019 * (row + 1) % 2**64)) if row else h
    block = ((x >> np.uint64(40)) * np.uint64(blocks)) >> np.uint64(24)
    return (block << np.uint64(bits)) | (x & np.uint64((1 << bits) - 1))


def pack(offsets: np.ndarray) -> bytes:
    """Sorted distinct offsets as 16-bit steps; a full step adds STEP and names no offset."""
    steps = np.diff(offsets, prepend=0)
    full = steps // STEP
    if full.any():
        out = np.full(len(steps) + int(full.sum()), STEP, np.uint16)
        out[np.cumsum(full + 1) - 1] = steps % STEP
        return out.tobytes()
    return steps.astype(np.uint16).tobytes()


def unpack(data: bytes) -> np.ndarray:
    steps = np.frombuffer(data, np.uint16)
    return np.cumsum(steps, dtype=np.int64)[steps != STEP]


def _runs(keys: np.ndarray):
    """(key, from, to) of the runs of a sorted array."""
    if len(keys):
        at = np.concatenate(([0], np.flatnonzero(np.diff(keys)) + 1, [len(keys)]))
        yield from zip(keys[at[:-1]].tolist(), at[:-1].tolist(), at[1:].tolist())


def _ordered(t: pa.Table) -> pa.Table:
    """The chunk's rows in an order that does not depend on how they arrived."""
    return t.take(pa.compute.sort_indices(t, sort_keys=[("__id", "ascending"), ("__text", "ascending")]))


def _words(t: pa.Table) -> list[list[bytes]]:
    out = []
    for b in t.select(["__text"]).to_batches():
        out += [x.split() for x in texts(b, "__text")]
    return out


LISTS = "chunk long, row int, block long, data binary"
FLAGS = "chunk long, row int, block long, data binary"
KEYS = "chunk long, block long, data binary, ords binary"
HITS = "chunk long, ords binary"


def _table(schema: str, rows: list[tuple]) -> pa.Table:
    kinds = {"long": pa.int64(), "int": pa.int32(), "binary": pa.binary()}
    fields = [f.split() for f in schema.split(", ")]
    cols = list(zip(*rows)) or [()] * len(fields)
    return pa.table([pa.array(c, kinds[k]) for c, (_, k) in zip(cols, fields)], names=[n for n, _ in fields])


def _sketch_lists(width: int, depth: int, blocks: int, bits: int):
    def run(key, t):
        h = window_hashes(slices(_words(_ordered(t)), width))
        rows = []
        for r in range(depth):
            c = np.unique(_place(h, r, blocks, bits))
            rows += [(key[0].as_py(), r, k, pack((c[a:b] & np.uint64((1 << bits) - 1)).astype(np.int64))) for k, a, b in _runs(c >> np.uint64(bits))]
        return _table(LISTS, rows)

    return run


def _grouped(batches: Iterator[pa.RecordBatch], width: int):
    """Rows of sorted batches, a list for each value of the first ``width`` columns."""
    flat = (row for b in batches for row in zip(*(c.to_pylist() for c in b.columns)))
    for key, rows in groupby(flat, key=lambda r: r[:width]):
        yield key, list(rows)


def _merge_sketch(bits: int):
    """Add up a block's counters over all chunks; answer each list with bits: above one or not."""

    def run(batches: Iterator[pa.RecordBatch]):
        for (row, block), rows in _grouped(batches, 2):
            count = np.zeros(1 << bits, np.uint8)
            lists = [unpack(d) for *_, d in rows]
            for at in lists:
                count[at] = np.minimum(count[at] + 1, 2)
            out = [(chunk, row, block, np.packbits(count[at] > 1).tobytes()) for (_, _, chunk, _), at in zip(rows, lists)]
            yield from _table(FLAGS, out).to_batches()

    return run


def _candidate_keys(width: int, depth: int, blocks: int, bits: int):
    def run(key, docs, flags):
        if not docs.num_rows:
            return _table(KEYS, [])
        chunk = key[0].as_py()
        parts = list(slices(_words(_ordered(docs)), width))
        h = window_hashes(parts)
        told = {(r, k): d for r, k, d in zip(*(flags.column(c).to_pylist() for c in ("row", "block", "data")))}
        maybe = np.ones(len(h), bool)
        for r in range(depth):
            c, back, n = np.unique(_place(h, r, blocks, bits), return_inverse=True, return_counts=True)
            seen = n > 1
            for k, a, b in _runs(c >> np.uint64(bits)):
                # A list without an answer would leave all its windows candidates: none can be lost.
                d = told.get((r, k))
                seen[a:b] |= np.unpackbits(np.frombuffer(d, np.uint8), count=b - a).astype(bool) if d is not None else True
            maybe &= seen[back]
        ords = np.flatnonzero(maybe)
        both = window_digests(parts, ords)
        order = np.lexsort((both["g"], both["h"]))
        both, ords = both[order], ords[order].astype(np.uint32)
        new = np.ones(len(both), bool)
        new[1:] = both[1:] != both[:-1]
        group = np.cumsum(new) - 1
        times = np.bincount(group, minlength=1)
        local = times[group] > 1 if len(group) else np.zeros(0, bool)
        rows = [(chunk, -1 - chunk, b"", np.sort(ords[local]).tobytes())]
        # One entry for each different window; those settled here carry no position.
        keys, at, settled = both[new], ords[new], local[new]
        block = ((keys["h"] >> np.uint64(40)) * np.uint64(blocks)) >> np.uint64(24)
        at = np.where(settled, np.uint32(2**32 - 1), at)
        rows += [(chunk, k, keys[a:b].tobytes(), at[a:b].tobytes()) for k, a, b in _runs(block)]
        return _table(KEYS, rows)

    return run


def _merge_keys(batches: Iterator[pa.RecordBatch]):
    """Group a block's windows exactly; tell each chunk which of its positions occur elsewhere too."""
    for (block,), rows in _grouped(batches, 1):
        if block < 0:
            yield from _table(HITS, [(chunk, ords) for _, chunk, _, ords in rows]).to_batches()
            continue
        keys = np.concatenate([np.frombuffer(d, [("h", "u8"), ("g", "u8")]) for _, _, d, _ in rows])
        ords = np.concatenate([np.frombuffer(o, np.uint32) for *_, o in rows])
        owner = np.repeat(np.arange(len(rows)), [len(r[3]) // 4 for r in rows])
        order = np.lexsort((keys["g"], keys["h"]))
        keys = keys[order]
        same = np.zeros(len(keys), bool)
        if len(keys) > 1:
            eq = keys[1:] == keys[:-1]
            same[1:] |= eq
            same[:-1] |= eq
        hit = np.zeros(len(keys), bool)
        hit[order] = same
        hit &= ords != 2**32 - 1
        out = [(rows[k][1], ords[a:b][hit[a:b]].tobytes()) for k, a, b in _runs(owner) if hit[a:b].any()]
        yield from _table(HITS, out).to_batches()


def _strip(width: int, emit: str, columns: list[str]):
    def run(key, docs, hits):
        docs = _ordered(docs) if docs.num_rows else docs
        words = _words(docs)
        n = np.array([len(w) for w in words], np.int64)
        windows = np.maximum(n - width + 1, 0)
        word0, win0 = np.cumsum(n) - n, np.cumsum(windows) - windows
        marks = np.zeros(int(n.sum()) + 1, np.int32)
        ords = np.sort(np.frombuffer(b"".join(hits.column("ords").to_pylist()), np.uint32).astype(np.int64))
        if len(ords):
            owner = np.searchsorted(win0 + windows, ords, side="right")
            at = word0[owner] + ords - win0[owner]
            np.add.at(marks, at, 1)
            np.add.at(marks, at + width, -1)
        gone = np.cumsum(marks[:-1]) > 0
        total = np.concatenate(([0], np.cumsum(gone)))
        removed = total[word0 + n] - total[word0]
        kept = []
        original = docs.column("__text").to_pylist() if emit == "text" else None
        for i, w in enumerate(words):
            if emit == "text" and not removed[i]:
                kept.append(original[i])
                continue
            line = b" ".join(compress(w, (~gone[word0[i] : word0[i] + n[i]]).tolist()) if removed[i] else w)
            kept.append(line.decode() if emit == "text" else hashlib.sha256(line).hexdigest())
        out = docs.select(columns)
        for name, col in (("__words", pa.array(n)), ("__gone", pa.array(removed.astype(np.int64))), ("__kept", pa.array(kept, pa.string()))):
            out = out.append_column(name, col)
        return out

    return run


def strip_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", width: int = 35, depth: int = 2, emit: str = "text") -> DataFrame:
    """docs with __words, __gone (removed words) and __kept instead of the text.

    emit="text": __kept is the text, untouched where nothing goes, else the kept words joined by one space.
    emit="digest": SHA-256 of the kept words joined by one space; only the id is carried along.
    Null texts have no words (and stay null as text); texts shorter than the window lose nothing; rows that repeat are
    each other's repeats, and are dealt by their place in the table too, as are null ids; an empty table gives an empty
    table. docs must give the same rows in the same order when a lost task is run again, as files do.
    """
    spark = docs.sparkSession
    size = docs.select(F.sum(F.octet_length(text_col))).first()[0] or 0
    growth = min(MOST_GROWTH, 1 << max(0, (size // GROW_BYTES).bit_length()))
    bits = OFFSET_BITS + growth.bit_length() - 1
    chunks = max(1, -(-size // (growth * CHUNK_BYTES)))
    blocks = min(1 << 24, max(1, -(-size // (6 << (bits - 3)))))
    others = [c for c in docs.columns if c != text_col] if emit == "text" else [id_col]
    columns = [f"__{i}" for i in range(len(others))]
    dealt = docs.select(
        F.pmod(F.xxhash64(id_col, text_col, F.monotonically_increasing_id()), F.lit(chunks)).alias("chunk"),
        F.col(id_col).cast("string").alias("__id"),
        F.col(text_col).cast("string").alias("__text"),
        *[F.col(c).alias(k) for c, k in zip(others, columns)],
    ).repartition(max(shuffle_width(spark), chunks // 16), "chunk")
    # All three passes read the same columns, so that they share one exchange.
    lists = dealt.groupBy("chunk").applyInArrow(_sketch_lists(width, depth, blocks, bits), LISTS)
    flags = (
        lists.select("row", "block", "chunk", "data")
        .repartition("row", "block")
        .sortWithinPartitions("row", "block")
        .mapInArrow(_merge_sketch(bits), FLAGS)
    )
    keys = (
        dealt.groupBy("chunk")
        .cogroup(flags.groupBy("chunk"))
        .applyInArrow(_candidate_keys(width, depth, blocks, bits), KEYS)
    )
    hits = (
        keys.select("block", "chunk", "data", "ords")
        .repartition("block")
        .sortWithinPartitions("block")
        .mapInArrow(_merge_keys, HITS)
    )
    schema = T.StructType(
        [T.StructField(k, docs.schema[c].dataType) for c, k in zip(others, columns)]
        + [T.StructField("__words", T.LongType()), T.StructField("__gone", T.LongType()), T.StructField("__kept", T.StringType())]
    )
    out = dealt.groupBy("chunk").cogroup(hits.groupBy("chunk")).applyInArrow(_strip(width, emit, columns), schema)
    return out.select(*[F.col(k).alias(c) for c, k in zip(others, columns)], "__words", "__gone", "__kept")


def without_repeats(docs: DataFrame, width: int = 35) -> DataFrame:
    """docs with the same columns, repeated passages cut out of the text."""
    out = strip_repeats(docs, width=width)
    return out.select(*[F.col("__kept").alias(c) if c == "text" else F.col(c) for c in docs.columns])


def op9_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return strip_repeats(docs, emit="digest").select(
        "doc_id", F.col("__words").alias("n_words"), F.col("__gone").alias("n_removed"), F.col("__kept").alias("kept_sha256")
    )


QUERIES: dict[str, Callable] = {"op9_substring_dedup": op9_substring_dedup}
