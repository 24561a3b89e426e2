"""Prediction by partial matching over bytes: language-model scores and language identification.

A text is coded as the stream of its lower-cased words, a terminator (0x20) after each, and one end symbol (0x0A). The
context of a byte is the up to ``ORDER`` bytes before it in the document, across tokens; before its start stand
terminators. At each order a seen symbol has probability ``(2c - 1) / 2T`` and an escape ``d / 2T``: c the symbol's
count, T and d the count and number of the context's symbols, both without the symbols of the longer context that was
just left (exclusion). Contexts never seen are passed for free; below order 0 the rest of the alphabet is uniform.
Statistics are frozen when learned; :class:`AdaptiveCoder` is the same coder learning as it goes, one document at a time.

A position's price depends on its ``ORDER + 1`` bytes, its key, alone, so prices are looked up by key:

1. Training rows are counted in chunks: a chunk sends each block of contexts (by their last two bytes) one packed list
   of its distinct keys with counts. Owners merge the lists, in two levels where there are many chunks; what they keep
   grows with the different keys of the input and is written to shared storage. Orders 0 and 1 are at most 65,536
   numbers a class, which are broadcast.
2. All texts are packed into compressed chunks, dealt once. A chunk asks each block for the prices of its distinct keys
   (one packed list), the owner holds the block's trie and answers list by list, and the chunk prices its positions.
   Blocks that many chunks ask are salted: the trie is copied to each salt.

Language-model scores put the whole token above the byte contexts, and beside both a memory of the document: the
tokens seen so far in it. Token counts take the same two exchanges as keys.

Prices are whole numbers of 1e-6 (negative log10 units), so sums do not depend on their order.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
import zstandard
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from netcorr.llm.text import held_out, pieces, texts
from netcorr.plans.runtime import shuffle_width, stored

ORDER = 4
STOP = 0x20
END = 0x0A
END_TOKEN = b"\n"
#: Bytes that are no space, the terminator and the end symbol.
ALPHABET = 252
UNIT = 1e6
#: Bytes of text that are counted, or asked for and priced, as one; positions are worked through in ranges.
CHUNK_BYTES = 8 << 20
RANGE_BYTES = 1 << 20
MOST_BLOCKS = 1 << 10
CHUNKS_A_SALT = 1 << 10
#: Share of the document's memory once many tokens are seen, and the tokens at which it has half of it.
MEMORY, WARM_UP = 0.3, 30.0
#: Coders of a mixture; the values of least rows share the last one.
MOST_CODERS = 64
KEY_BITS = 8 * (ORDER + 1)


# --- streams, keys and packed numbers -------------------------------------------------------------------------------


def stream(text: bytes) -> bytes:
    words = text.lower().split()
    return b" ".join(words) + b" \n" if words else END_TOKEN


def symbol_keys(buf: np.ndarray, starts: np.ndarray, lo: int, hi: int) -> np.ndarray:
    """Context and symbol, as one number, of positions lo to hi of streams that begin at starts (ascending)."""
    a = max(0, lo - ORDER)
    seg = np.concatenate((np.full(ORDER - (lo - a), STOP, np.uint8), buf[a:hi]))
    n = hi - lo
    key = np.zeros(n, np.int64)
    for j in range(ORDER + 1):
        key = (key << 8) | seg[j : j + n]
    # The first bytes of a stream see terminators instead of the stream before.
    near = starts[np.searchsorted(starts, lo - ORDER + 1) : np.searchsorted(starts, hi)] - lo
    blank = int.from_bytes(bytes([STOP]) * (ORDER + 1), "big")
    for o in range(ORDER - 1, -1, -1):
        at = near + o
        at = at[(at >= 0) & (at < n)]
        own = (1 << 8 * (o + 1)) - 1
        key[at] = (blank & ~own) | (key[at] & own)
    return key


def squeeze(a: np.ndarray) -> bytes:
    """Integers as compressed planes of their bytes."""
    a = np.ascontiguousarray(a)
    return zstandard.ZstdCompressor(level=1).compress(np.ascontiguousarray(a.view(np.uint8).reshape(-1, a.itemsize).T).tobytes())


def expand(data: bytes, kind=np.int64) -> np.ndarray:
    size = np.dtype(kind).itemsize
    planes = np.frombuffer(zstandard.ZstdDecompressor().decompress(data), np.uint8).reshape(size, -1)
    return np.ascontiguousarray(planes.T).reshape(-1).view(kind)


def _pack_sorted(a: np.ndarray) -> bytes:
    return squeeze(np.diff(a, prepend=0))


def _open_sorted(data: bytes) -> np.ndarray:
    return np.cumsum(expand(data))


def _block(keys: np.ndarray, blocks: int) -> np.ndarray:
    """Block of a key, by its last two context bytes."""
    return (((keys >> 8) & 0xFFFF) * 40_503 % 65_536 * blocks) >> 16


def _sums(values: np.ndarray, weights: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values, sorted, and the sum of the weights of each."""
    out, back = np.unique(values, return_inverse=True)
    total = np.zeros(len(out), np.int64)
    np.add.at(total, back, weights)
    return out, total


def _tokens(data, ends: np.ndarray) -> pa.Array:
    """Tokens of a buffer with the byte that ends each, given where they end."""
    offsets = np.concatenate((np.zeros(1, np.int64), ends)).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(ends), [None, pa.py_buffer(offsets), pa.py_buffer(data)])


def _token_ends(buf: np.ndarray) -> np.ndarray:
    return np.flatnonzero((buf == STOP) | (buf == END)) + 1


def _pack_words(words: pa.Array) -> bytes:
    return zstandard.ZstdCompressor(level=1).compress(b"".join(words.to_pylist()))


def _open_words(data: bytes) -> pa.Array:
    raw = zstandard.ZstdDecompressor().decompress(data)
    return _tokens(raw, _token_ends(np.frombuffer(raw, np.uint8)))


def _word_blocks(words: pa.Array, blocks: int) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words.to_pylist()), np.uint64, len(words)).astype(np.int64) % blocks


def _word_sums(parts: list[tuple[pa.Array, np.ndarray]]) -> tuple[pa.Array, np.ndarray]:
    if not parts:
        return pa.array([], pa.binary()), np.zeros(0, np.int64)
    coded = pa.concat_arrays([w for w, _ in parts]).dictionary_encode()
    return coded.dictionary, np.bincount(coded.indices.to_numpy(), np.concatenate([n for _, n in parts]), len(coded.dictionary)).astype(np.int64)


def _spans(sorted_keys: np.ndarray):
    """(key, from, to) of the runs of a sorted array."""
    if len(sorted_keys):
        at = np.concatenate(([0], np.flatnonzero(np.diff(sorted_keys)) + 1, [len(sorted_keys)]))
        yield from zip(sorted_keys[at[:-1]].tolist(), at[:-1].tolist(), at[1:].tolist())


def _by_block(block: np.ndarray):
    """(block, places) of each block."""
    order = np.argsort(block, kind="stable")
    for k, a, b in _spans(block[order]):
        yield k, order[a:b]


# --- counting -------------------------------------------------------------------------------------------------------

KEYS, WORDS, VOCABULARY = 0, 1, 2
#: A list of a block: keys of all classes (class above the key's bits), or the words of one class, with counts.
LISTS = "kind int, block int, salt int, k int, data binary, n binary"
#: The same when merged, with the tokens and different tokens of word lists; VOCABULARY: different words of all classes.
COUNTS = "kind int, block int, k int, data binary, n binary, tokens long, different long"


def _batch(schema: str, rows: list[tuple]) -> pa.RecordBatch:
    kinds = {"int": pa.int32(), "long": pa.int64(), "binary": pa.binary(), "string": pa.string(), "double": pa.float64(), "boolean": pa.bool_()}
    fields = [f.split() for f in schema.split(", ")]
    cols = list(zip(*rows)) or [()] * len(fields)
    return pa.RecordBatch.from_arrays([pa.array(c, kinds[t]) for c, (_, t) in zip(cols, fields)], names=[n for n, _ in fields])


def _count_lists(blocks: int, salts: int, with_words: bool):
    def run(batches: Iterator[pa.RecordBatch]):
        salt = TaskContext.get().partitionId()
        keys, words, held = [], {}, 0

        def out():
            if not keys:
                return
            named, n = _sums(np.concatenate([k for k, _ in keys]), np.concatenate([c for _, c in keys]))
            rows = [(KEYS, b, salt % salts, -1, _pack_sorted(named[at]), squeeze(n[at])) for b, at in _by_block(_block(named & ((1 << KEY_BITS) - 1), blocks))]
            yield _batch(LISTS, rows)
            for j, parts in words.items():
                w, n = _word_sums(parts)
                rows = [(WORDS, b, salt % salts, j, _pack_words(w.take(pa.array(at))), squeeze(n[at])) for b, at in _by_block(_word_blocks(w, blocks))]
                yield _batch(LISTS, rows)
            keys.clear()
            words.clear()

        for b in pieces(batches, most_bytes=RANGE_BYTES):
            each: dict[int, list[bytes]] = {}
            for t, j in zip(texts(b), b.column(b.schema.get_field_index("k")).to_pylist()):
                each.setdefault(j, []).append(stream(t))
            for j, lines in each.items():
                sizes = np.array([len(x) for x in lines], np.int64)
                raw = b"".join(lines)
                buf, starts = np.frombuffer(raw, np.uint8), np.cumsum(sizes) - sizes
                for lo in range(0, len(buf), RANGE_BYTES):
                    named, n = np.unique(symbol_keys(buf, starts, lo, min(len(buf), lo + RANGE_BYTES)), return_counts=True)
                    keys.append((named + (j << KEY_BITS), n))
                if with_words:
                    words.setdefault(j, []).append(_word_sums([(_tokens(raw, e := _token_ends(buf)), np.ones(len(e), np.int64))]))
                held += len(buf)
            if held >= 2 * CHUNK_BYTES:
                salt += 1
                held = 0
                yield from out()
        yield from out()

    return run


def _merge(last: bool):
    """Add up sorted lists, group by group, holding no more than the different keys of one."""

    def run(batches: Iterator[pa.RecordBatch]):
        at, keys, words, pending = None, [], {}, 0

        def tidy():
            if keys:
                keys[:] = [_sums(np.concatenate([k for k, _ in keys]), np.concatenate([c for _, c in keys]))]
            for j in words:
                words[j] = [_word_sums(words[j])]

        def out():
            tidy()
            rows = [(KEYS, -1, _pack_sorted(k), squeeze(n), None, None) for k, n in keys]
            rows += [(WORDS, j, _pack_words(w), squeeze(n), int(n.sum()), len(w)) for j, ((w, n),) in words.items()]
            if last and words:
                rows.append((VOCABULARY, -1, None, None, None, len(pa.concat_arrays([w for ((w, _),) in words.values()]).unique())))
            if rows:
                block, salt = at[1], 0 if last else at[2]
                yield _batch(COUNTS, [(kind, block, *r) for kind, *r in rows]) if last else _batch(LISTS, [(kind, block, salt, *r[:3]) for kind, *r in rows])
            keys.clear()
            words.clear()

        for b in batches:
            for kind, block, salt, j, data, n in zip(*(c.to_pylist() for c in b.columns)):
                here = (kind, block) if last else (kind, block, salt)
                if here != at:
                    if at is not None:
                        yield from out()
                    at, pending = here, 0
                count = expand(n)
                if kind == KEYS:
                    keys.append((_open_sorted(data), count))
                else:
                    words.setdefault(j, []).append((_open_words(data), count))
                pending += len(count)
                if pending > 2_000_000:
                    tidy()
                    pending = 0
        if at is not None:
            yield from out()

    return run


def sizes_of(docs: DataFrame) -> tuple[int, int, int]:
    """(chunks, blocks, salts) for the text of docs."""
    size = docs.select(F.sum(F.octet_length("text"))).first()[0] or 0
    chunks = max(1, -(-size // CHUNK_BYTES))
    return chunks, min(MOST_BLOCKS, max(8, 2 * chunks)), max(1, -(-chunks // CHUNKS_A_SALT))


def learn(rows: DataFrame, blocks: int, salts: int, with_words: bool = False) -> DataFrame:
    """rows(text, k) with a class each -> the merged counts of keys, and of words, by block; written to shared storage."""
    lists = rows.select("text", "k").mapInArrow(_count_lists(blocks, salts, with_words), LISTS)
    if salts > 1:
        lists = lists.repartition("kind", "block", "salt").sortWithinPartitions("kind", "block", "salt").mapInArrow(_merge(False), LISTS)
    return stored(lists.repartition("kind", "block").sortWithinPartitions("kind", "block").mapInArrow(_merge(True), COUNTS), "counts")


def low_counts(counts: DataFrame, classes: int) -> np.ndarray:
    """counts[class, last context byte, symbol], at most 65,536 numbers a class."""

    def run(batches: Iterator[pa.RecordBatch]):
        for b in batches:
            for data, n in zip(b.column(0).to_pylist(), b.column(1).to_pylist()):
                keys = _open_sorted(data)
                pair, total = _sums((keys >> KEY_BITS << 16) | (keys & 0xFFFF), expand(n))
                yield pa.RecordBatch.from_arrays([pa.array(pair), pa.array(total)], names=["pair", "n"])

    found = counts.where(F.col("kind") == KEYS).select("data", "n").mapInArrow(run, "pair long, n long").groupBy("pair").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(classes << 16, np.int64)
    out[found.column("pair").to_numpy()] = found.column("n").to_numpy()
    return out.reshape(classes, 256, 256)


# --- prices ---------------------------------------------------------------------------------------------------------


def _find(table: np.ndarray, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Place of each x in a sorted table, and whether it is there."""
    if not len(table):
        return np.zeros(len(x), np.int64), np.zeros(len(x), bool)
    i = np.minimum(np.searchsorted(table, x), len(table) - 1)
    return i, table[i] == x


class Trie:
    """Contexts of one class that share their last two bytes' block, with all that prices need."""

    def __init__(self, keys: np.ndarray, counts: np.ndarray, low: np.ndarray):
        self.pair, self.codes, self.n, self.contexts, self.total, self.kinds, self.shadow = low, {}, {}, {}, {}, {}, {}
        self.single = low.sum(axis=0)
        self.last, self.last_kinds = low.sum(axis=1), (low > 0).sum(axis=1)
        self.last_shadow = ((low > 0) * self.single[None, :]).sum(axis=1)
        codes, n = keys, counts
        for k in range(ORDER, 1, -1):
            if k < ORDER:
                codes, n = _sums(codes & ((1 << 8 * (k + 1)) - 1), n)
            self.codes[k], self.n[k] = codes, n
            self.contexts[k], back = np.unique(codes >> 8, return_inverse=True)
            self.total[k] = np.bincount(back, n, len(self.contexts[k]))
            self.kinds[k] = np.bincount(back, minlength=len(self.contexts[k])).astype(np.float64)
        # What the symbols seen in a context count one order lower.
        for k in range(ORDER, 1, -1):
            lower = self._seen(k - 1, self.codes[k])
            self.shadow[k] = np.bincount(np.searchsorted(self.contexts[k], self.codes[k] >> 8), lower, len(self.contexts[k]))

    def _seen(self, k: int, codes: np.ndarray) -> np.ndarray:
        if k == 1:
            return self.pair.reshape(-1)[codes & 0xFFFF]
        if k == 0:
            return self.single[codes & 0xFF]
        i, there = _find(self.codes[k], codes & ((1 << 8 * (k + 1)) - 1))
        return np.where(there, self.n[k][i], 0) if len(self.n[k]) else np.zeros(len(codes), np.int64)

    def _context(self, k: int, codes: np.ndarray):
        """(total, kinds, what its symbols count one order lower) of each code's context."""
        if k == 0:
            return np.full(len(codes), float(self.single.sum())), np.full(len(codes), float((self.single > 0).sum())), None
        if k == 1:
            last = (codes >> 8) & 0xFF
            return self.last[last].astype(float), self.last_kinds[last].astype(float), self.last_shadow[last].astype(float)
        i, there = _find(self.contexts[k], (codes & ((1 << 8 * (k + 1)) - 1)) >> 8)
        if not len(self.contexts[k]):
            return (np.zeros(len(codes)),) * 3
        return tuple(np.where(there, x[i], 0.0) for x in (self.total[k], self.kinds[k], self.shadow[k]))

    def prices(self, keys: np.ndarray) -> np.ndarray:
        bits, done, left = np.zeros(len(keys)), np.zeros(len(keys), bool), np.zeros(len(keys), bool)
        hidden = hidden_kinds = 0.0
        for k in range(ORDER, -1, -1):
            total, kinds, below = self._context(k, keys)
            seen = self._seen(k, keys)
            t, d = total - np.where(left, hidden, 0.0), kinds - np.where(left, hidden_kinds, 0.0)
            live = ~done & (t > 0)
            hit = live & (seen > 0)
            bits[hit] -= np.log10((2.0 * seen[hit] - 1) / (2 * t[hit]))
            miss = live & ~hit
            bits[miss] -= np.log10(d[miss] / (2 * t[miss]))
            done |= hit
            left, hidden, hidden_kinds = total > 0, below, kinds
        bits[~done] += math.log10(max(1.0, ALPHABET - float((self.single > 0).sum())))
        return np.rint(bits * UNIT).astype(np.int32)


ASKS = "kind int, block int, salt int, side int, chunk long, k int, data binary, n binary"
ANSWERS = "chunk long, kind int, block int, k int, data binary"


def _answer(classes: int, shared):
    """Rows sorted by kind, block, salt and side: a block's statistics, then the lists of those who ask."""

    def run(batches: Iterator[pa.RecordBatch]):
        low = shared.value
        at, tries, words, lists, pending = None, None, [], [], 0

        def out():
            nonlocal tries
            if not lists:
                return
            kind, block, _ = at
            if kind == KEYS:
                if tries is None:
                    tries = {}
                own = [_open_sorted(d) for _, d in lists]
                distinct, back = np.unique(np.concatenate(own), return_inverse=True)
                ends = np.cumsum([len(x) for x in own])
                for j in range(classes):
                    if j not in tries:
                        tries[j] = Trie(np.zeros(0, np.int64), np.zeros(0, np.int64), low[j])
                    prices = tries[j].prices(distinct)[back]
                    yield _batch(ANSWERS, [(chunk, kind, block, j, squeeze(prices[e - len(x) : e])) for (chunk, _), x, e in zip(lists, own, ends.tolist())])
            else:
                own = [_open_words(d) for _, d in lists]
                asked, ends = pa.concat_arrays(own), np.cumsum([len(x) for x in own])
                for j, w, n in words:
                    i = pc.index_in(asked, value_set=w).fill_null(-1).to_numpy()
                    count = np.append(n, 0)[i]
                    rows = [(chunk, kind, block, j, squeeze(c)) for (chunk, _), x, e in zip(lists, own, ends.tolist()) if (c := count[e - len(x) : e]).any()]
                    yield _batch(ANSWERS, rows)
            lists.clear()

        for b in batches:
            for kind, block, salt, side, chunk, j, data, n in zip(*(c.to_pylist() for c in b.columns)):
                if (kind, block, salt) != at:
                    if at is not None:
                        yield from out()
                    at, tries, words, pending = (kind, block, salt), None, [], 0
                if side == 0 and kind == KEYS:
                    named, count = _open_sorted(data), expand(n)
                    of, key = named >> KEY_BITS, named & ((1 << KEY_BITS) - 1)
                    tries = {c: Trie(key[a:z], count[a:z], low[c]) for c, a, z in _spans(of)}
                elif side == 0:
                    words.append((j, _open_words(data), expand(n)))
                else:
                    lists.append((chunk, data))
                    pending += len(data)
                    if pending > 1 << 20:
                        yield from out()
                        pending = 0
        if at is not None:
            yield from out()

    return run


# --- texts ----------------------------------------------------------------------------------------------------------

PACKED = "chunk long, ids binary, flags binary, sizes binary, text binary"
HELD, LETTERS, NO_ID = 1, 2, 4


def pack_texts(docs: DataFrame, held: Column, letters: bool) -> DataFrame:
    """docs(doc_id, text) -> compressed chunks of whole streams, numbered by the task and their place in it."""

    def run(batches: Iterator[pa.RecordBatch]):
        number, lines, ids, flags, size = TaskContext.get().partitionId() << 32, [], [], [], 0

        def out():
            nonlocal number
            raw = b"".join(lines)
            sizes = np.array([len(x) for x in lines], np.int64)
            row = (number, squeeze(np.array(ids, np.int64)), squeeze(np.array(flags, np.uint8)), squeeze(sizes), zstandard.ZstdCompressor(level=3).compress(raw))
            number += 1
            yield _batch(PACKED, [row])
            lines.clear()
            ids.clear()
            flags.clear()

        for b in pieces(batches, most_bytes=CHUNK_BYTES):
            for i, t, h in zip(b.column(0).to_pylist(), texts(b), b.column(2).to_pylist()):
                if lines and size + len(t) > CHUNK_BYTES:
                    yield from out()
                    size = 0
                spoken = letters and any(map(str.isalpha, t.decode()))
                lines.append(stream(t))
                ids.append(i or 0)
                flags.append(HELD * h + LETTERS * spoken + NO_ID * (i is None))
                size += len(t) + 32
        if lines:
            yield from out()

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.coalesce(held, F.lit(True)).alias("held"))
    return rows.mapInArrow(run, PACKED)


class Chunk:
    """An opened chunk: its streams, tokens, distinct keys by block and distinct words by block."""

    def __init__(self, row: dict, blocks: int, with_words: bool):
        self.ids, self.flags, self.sizes = expand(row["ids"]), expand(row["flags"], np.uint8), expand(row["sizes"])
        self.raw = zstandard.ZstdDecompressor().decompress(row["text"])
        self.buf = np.frombuffer(self.raw, np.uint8)
        self.starts = np.cumsum(self.sizes) - self.sizes
        self.ends = _token_ends(self.buf)
        # Ranges end with a token.
        cut = self.ends[np.unique(np.searchsorted(self.ends, np.arange(RANGE_BYTES, len(self.buf), RANGE_BYTES)))]
        self.ranges = list(zip([0, *cut.tolist()], [*cut.tolist(), len(self.buf)]))
        self.ranges = [(a, b) for a, b in self.ranges if a < b]
        keys = np.unique(np.concatenate([np.unique(symbol_keys(self.buf, self.starts, a, b)) for a, b in self.ranges]))
        self.keys, self.place = self._arranged(keys, _block(keys, blocks))
        self.sorted_keys = keys
        if with_words:
            coded = _tokens(self.raw, self.ends).dictionary_encode()
            self.word_of = coded.indices.to_numpy()
            words = coded.dictionary
            self.words, self.word_place = self._arranged(words, _word_blocks(words, blocks))

    @staticmethod
    def _arranged(values, block: np.ndarray):
        """[(block, values)] and each value's place in their sequence."""
        out, place, n = [], np.empty(len(block), np.int64), 0
        for k, at in _by_block(block):
            place[at] = np.arange(n, n + len(at))
            n += len(at)
            out.append((k, values[at] if isinstance(values, np.ndarray) else values.take(pa.array(at))))
        return out, place

    def asks(self, with_words: bool):
        yield from ((KEYS, b, _pack_sorted(k)) for b, k in self.keys)
        if with_words:
            yield from ((WORDS, b, _pack_words(w)) for b, w in self.words)

    def spelled(self, answers: dict, classes: int) -> np.ndarray:
        """Price of the bytes of each token in each class."""
        each = np.stack([np.concatenate([expand(answers[KEYS, b, j], np.int32) for b, _ in self.keys])[self.place] for j in range(classes)])
        if each.shape[1] != len(self.sorted_keys):
            raise ValueError("a block of contexts gave no answer")
        out, first = np.zeros((classes, len(self.ends)), np.int64), 0
        for a, b in self.ranges:
            named, back = np.unique(symbol_keys(self.buf, self.starts, a, b), return_inverse=True)
            known = np.searchsorted(self.sorted_keys, named)
            last = int(np.searchsorted(self.ends, b, side="right"))
            begin = np.concatenate(([a], self.ends[first : last - 1])) - a
            for j in range(classes):
                out[j, first:last] = np.add.reduceat(each[j][known].astype(np.int64)[back], begin)
            first = last
        return out

    def said(self, answers: dict, classes: int) -> np.ndarray:
        """Count of each token in each class."""
        none = {b: np.zeros(len(w), np.int64) for b, w in self.words}
        each = [np.concatenate([expand(answers[WORDS, b, j]) if (WORDS, b, j) in answers else none[b] for b, _ in self.words]) for j in range(classes)]
        return np.stack([c[self.word_place][self.word_of] for c in each])

    @property
    def first_tokens(self) -> np.ndarray:
        """The first token of each document."""
        return np.searchsorted(self.ends, self.starts, side="right")

    def recalled(self, n_tokens: np.ndarray) -> np.ndarray:
        """How often each token stood in its document before."""
        owner = np.repeat(np.arange(len(n_tokens)), n_tokens)
        group = owner * (int(self.word_of.max(initial=0)) + 1) + self.word_of
        order = np.argsort(group, kind="stable")
        new = np.concatenate(([True], group[order][1:] != group[order][:-1]))
        begin = np.flatnonzero(new)
        rank = np.arange(len(order)) - np.repeat(begin, np.diff(np.append(begin, len(order))))
        out = np.empty(len(order), np.int64)
        out[order] = rank
        return out

    def id_list(self) -> list:
        return [None if f & NO_ID else i for i, f in zip(self.ids.tolist(), self.flags.tolist())]


def price_texts(packed: DataFrame, counts: DataFrame, low: np.ndarray, sizes: tuple[int, int, int], with_words: bool, schema: str, result: Callable) -> DataFrame:
    """Rows that result(chunk, spelled, said) gives for every chunk of packed texts."""
    spark = packed.sparkSession
    chunks, blocks, salts = sizes
    classes = len(low)
    shared = spark.sparkContext.broadcast(low)
    dealt = packed.repartition(max(shuffle_width(spark), chunks // 8), "chunk")

    def ask(batches: Iterator[pa.RecordBatch]):
        for b in batches:
            for i in range(b.num_rows):
                row = {c: b.column(c)[i].as_py() for c in b.schema.names}
                salt = xxhash.xxh3_64_intdigest(row["chunk"].to_bytes(8, "big")) % salts
                yield _batch(ASKS, [(kind, block, salt, 1, row["chunk"], -1, data, None) for kind, block, data in Chunk(row, blocks, with_words).asks(with_words)])

    def price(key, docs, answers):
        rows = []
        got = {(kind, b, j): d for kind, b, j, d in zip(*(answers.column(c).to_pylist() for c in ("kind", "block", "k", "data")))}
        for row in docs.to_pylist():
            chunk = Chunk(row, blocks, with_words)
            rows.append(result(chunk, chunk.spelled(got, classes), chunk.said(got, classes) if with_words else None))
        return pa.Table.from_batches(rows) if rows else _batch(schema, []).schema.empty_table()

    kept = counts.where(F.col("kind") != VOCABULARY).select(
        "kind", "block", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("salt"), F.lit(0).alias("side"), F.lit(0).cast("long").alias("chunk"), "k", "data", "n"
    )
    asked = dealt.mapInArrow(ask, ASKS)
    answers = (
        kept.unionByName(asked)
        .repartition("kind", "block", "salt")
        .sortWithinPartitions("kind", "block", "salt", "side")
        .mapInArrow(_answer(classes, shared), ANSWERS)
    )
    return dealt.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(price, schema)


# --- scores ---------------------------------------------------------------------------------------------------------


def _values(rows: DataFrame, by: str) -> list[tuple[str | None, int]]:
    """(value, rows) of a column, most rows first, null last among equals."""
    found = [(r[0], r[1]) for r in rows.groupBy(by).count().collect()]
    return sorted(found, key=lambda x: (-x[1], x[0] is None, x[0] or ""))


def lm_scores(docs: DataFrame, training: Column, by: str | None = None) -> DataFrame:
    """(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score) of every row of docs(doc_id, text[, by]).

    ``training`` marks the rows that are learned from (null: not). With ``by`` the model is a mixture: the training rows
    of each value of that column (null is a value; values beyond the ``MOST_CODERS`` - 1 of most rows are one) teach a
    coder of their own, and a text's probability is the sum over coders, weighted by their share of training rows; the
    column is never read for the row that is scored. In a coder a token has ``(2c - 1) / 2T`` of the T training tokens
    and ``d / 2T``, d their kinds, times what its bytes cost; and a share of up to ``MEMORY`` goes to the document's own
    tokens so far. Null and empty texts are the end token alone; without training rows bytes are uniform and the base
    knows nothing; very long tokens are priced by their bytes; repeated rows count and score as rows; null ids are rows
    like any; other columns are ignored, whatever their names; an empty table gives no rows. docs must give the same
    rows in the same order when a lost task is run again, as files do.
    """
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text"), F.coalesce(training, F.lit(False)).alias("learned"), *([F.col(by).alias("by")] if by else [F.lit(None).cast("string").alias("by")]))
    learned = rows.where("learned")
    found = _values(learned, "by")
    own, rest = found[: MOST_CODERS - 1], found[MOST_CODERS - 1 :]
    share = [n for _, n in own] + ([sum(n for _, n in rest)] if rest else [])
    classes, all_rows = max(1, len(share)), max(1, sum(share))
    weights = np.log10(np.array(share or [1]) / all_rows)
    k = F.coalesce(*[F.when(F.col("by").eqNullSafe(F.lit(x)), j) for j, (x, _) in enumerate(own)], F.lit(classes - 1)) if own else F.lit(0)
    sizes = sizes_of(rows)
    counts = learn(learned.select("text", k.cast("int").alias("k")), sizes[1], sizes[2], with_words=True)
    tokens, kinds, different = np.zeros(classes), np.zeros(classes), 0
    for kind, j, n, d in counts.where(F.col("kind") != KEYS).groupBy("kind", "k").agg(F.sum("tokens"), F.sum("different")).collect():
        if kind == WORDS:
            tokens[j], kinds[j] = n, d
        else:
            different = d
    n_all = int(tokens.sum())
    schema = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"

    def result(chunk: Chunk, spelled: np.ndarray, said: np.ndarray) -> pa.RecordBatch:
        first = chunk.first_tokens
        n_tokens = np.diff(np.append(first, len(chunk.ends)))
        place = np.arange(len(chunk.ends)) - np.repeat(first, n_tokens)
        memory = MEMORY * place / (place + WARM_UP)
        recalled = memory * chunk.recalled(n_tokens) / np.maximum(place, 1)
        known = said.sum(axis=0)
        sides = np.empty((classes, len(first)))
        for j in range(classes):
            escape = math.log10(kinds[j] / (2 * tokens[j])) if tokens[j] else 0.0
            whole = np.maximum(2.0 * said[j] - 1, 0) / (2 * tokens[j]) if tokens[j] else 0.0
            bytes_ = escape - spelled[j] / UNIT
            p = (1 - memory) * (whole + 10.0 ** np.maximum(bytes_, -290)) + recalled
            # A very long token that is new has no probability left as a double: its price is the sum of its bytes'.
            log = np.where((p > 1e-280) & (bytes_ > -290) | (whole + recalled > 0), np.log10(np.maximum(p, 1e-300)), bytes_ + np.log10(1 - memory))
            sides[j] = np.add.reduceat(log, first) + weights[j]
        best = sides.max(axis=0)
        score = best + np.log10((10.0 ** (sides - best)).sum(axis=0))
        base = np.add.reduceat(np.log10(known + 1.0), first) - n_tokens * math.log10(n_all + different + 1)
        return pa.RecordBatch.from_arrays(
            [
                pa.array(chunk.id_list(), pa.int64()),
                pa.array((chunk.flags & HELD) > 0),
                pa.array(n_tokens),
                pa.array(np.add.reduceat((known > 0).astype(np.int64), first)),
                pa.array(np.full(len(first), n_all, np.int64)),
                pa.array(base),
                pa.array(score),
            ],
            names=[f.split()[0] for f in schema.split(", ")],
        )

    return price_texts(pack_texts(rows, ~F.col("learned"), False), counts, low_counts(counts, classes), sizes, True, schema, result)


def language_ids(docs: DataFrame, training: Column) -> DataFrame:
    """(doc_id, held_out, lang_pred, score): the language whose frozen statistics code the text shortest.

    score is the winner's share of the probability of the text over all languages. Texts that are null or hold no
    letter, and all texts where no language could be learned, are ``und`` with score 0. Ties go to the first language
    by name. Languages are learned from training rows with a language, however few rows or many languages; each costs a
    trie and an answer to every list. Repeated rows are rows, null ids are rows like any, other columns are ignored, and
    an empty table gives no rows. docs must give the same rows in the same order when a lost task is run again, as
    files do.
    """
    rows = docs.select("doc_id", F.col("text").cast("string").alias("text"), "lang", F.coalesce(training, F.lit(False)).alias("learned"))
    learned = rows.where(F.col("learned") & F.col("lang").isNotNull())
    names = sorted(x for x, _ in _values(learned, "lang"))
    if not names:
        return rows.select(F.col("doc_id").cast("long").alias("doc_id"), (~F.col("learned")).alias("held_out"), F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"))
    number = F.create_map(*[F.lit(x) for j, name in enumerate(names) for x in (name, j)])
    sizes = sizes_of(rows)
    counts = learn(learned.select("text", F.element_at(number, F.col("lang")).cast("int").alias("k")), sizes[1], sizes[2])
    schema = "doc_id long, held_out boolean, lang_pred string, score double"

    def result(chunk: Chunk, spelled: np.ndarray, said: None) -> pa.RecordBatch:
        costs = np.add.reduceat(spelled, chunk.first_tokens, axis=1)
        best = costs.min(axis=0)
        spoken = (chunk.flags & LETTERS) > 0
        score = np.where(spoken, 1 / (10.0 ** ((best - costs) / UNIT)).sum(axis=0), 0.0)
        told = [names[j] if s else "und" for j, s in zip(costs.argmin(axis=0).tolist(), spoken.tolist())]
        return pa.RecordBatch.from_arrays(
            [pa.array(chunk.id_list(), pa.int64()), pa.array((chunk.flags & HELD) > 0), pa.array(told), pa.array(score)], names=[f.split()[0] for f in schema.split(", ")]
        )

    return price_texts(pack_texts(rows, ~F.col("learned"), True), counts, low_counts(counts, len(names)), sizes, False, schema, result)


# --- one document at a time -----------------------------------------------------------------------------------------


class AdaptiveCoder:
    """The same coder with a trie of contexts that learns each symbol after coding it."""

    def __init__(self, order: int = ORDER):
        self.order, self.seen = order, {}

    def price(self, context: bytes, symbol: int) -> float:
        """Negative log10 probability of a symbol after a context of ``order`` bytes."""
        out, hidden = 0.0, frozenset()
        for k in range(self.order, -1, -1):
            table = self.seen.get(context[self.order - k :])
            if not table:
                continue
            open_ = {s: c for s, c in table.items() if s not in hidden}
            t, d = sum(open_.values()), len(open_)
            if t:
                if symbol in open_:
                    return out - math.log10((2 * open_[symbol] - 1) / (2 * t))
                out -= math.log10(d / (2 * t))
            hidden = frozenset(table)
        return out + math.log10(max(1, ALPHABET - len(self.seen.get(b"", ()))))

    def learn(self, context: bytes, symbol: int, times: int = 1) -> None:
        for k in range(self.order + 1):
            table = self.seen.setdefault(context[self.order - k :], {})
            table[symbol] = table.get(symbol, 0) + times

    def steps(self, text: bytes):
        """(context, symbol) of each byte of a text's stream."""
        line = bytes([STOP]) * self.order + stream(text)
        for i in range(len(line) - self.order):
            yield line[i : i + self.order], line[i + self.order]

    def code(self, text: bytes, learn: bool = True) -> float:
        out = 0.0
        for context, symbol in self.steps(text):
            out += self.price(context, symbol)
            if learn:
                self.learn(context, symbol)
        return out


def adaptive_scores(docs: DataFrame) -> DataFrame:
    """(doc_id, n_tokens, score): log10 probability of each whole text under a coder that starts empty and adapts."""

    def run(batches: Iterator[pa.RecordBatch]):
        for b in pieces(batches):
            all_texts = texts(b)
            n = [len(t.split()) + 1 for t in all_texts]
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(n, pa.int64()), pa.array([-AdaptiveCoder().code(t) for t in all_texts], pa.float64())], names=["doc_id", "n_tokens", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, n_tokens long, score double")


def op3_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    return lm_scores(docs, ~held_out("doc_id", 7, 2), by="lang")


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    return language_ids(docs, ~held_out("doc_id", 5, 0))


QUERIES: dict[str, Callable] = {"op3_lm_scoring": op3_lm_scoring, "op6_language_id": op6_language_id}
