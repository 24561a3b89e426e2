"""Toxicity: a linear classifier of character n-grams scaled by naive Bayes log-count ratios.

A feature is whether a character n-gram (inside a word, whose ends count as a character) occurs in a text, hashed to
``2**hash_bits`` numbers. Log-count ratios come from every labelled training row, summed by Spark; the weights of the
scaled features are fitted by logistic regression with an L2 penalty on a bounded sample, ``max_fit_rows``, of the
labelled training rows, those of lowest hash in each class. Model arrays have fixed sizes, so broadcasting them is safe.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netcorr.llm.text import held_out, pieces
from netcorr.plans.runtime import stored


@dataclass(frozen=True)
class Settings:
    sizes: tuple[int, ...] = (3, 4, 5, 7, 9)
    hash_bits: int = 20
    #: Texts added to each n-gram, in the shares of the classes, so that rare n-grams say little.
    smoothing: float = 4.0
    #: n-grams in fewer labelled texts than this have no weight.
    least_texts: int = 3
    #: n-grams whose counts are nearer than so many standard deviations to the classes' shares have no weight: in a long
    #: text thousands of neutral n-grams would else add up.
    least_sigma: float = 3.5
    penalty: float = 0.1
    #: How much of the log odds of the classes the bias takes over from the labelled rows (0: classes alike).
    prior: float = 0.5
    steps: int = 100
    #: Rows, at most, that the weights are fitted on (half from each class where there are as many).
    max_fit_rows: int = 4000


def features(text: str, s: Settings, stamp: np.ndarray | None = None) -> np.ndarray:
    """Numbers of the different n-grams of a text."""
    words = dict.fromkeys(text.lower().split())
    if not words:
        return np.empty(0, np.int64)
    a = np.frombuffer((" " + " ".join(words) + " ").encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    blank = a == 32
    out = []
    code, inner = a, None
    for n in range(2, max(s.sizes) + 1):
        if len(a) < n:
            break
        code = code[:-1] * np.uint64(0x9E3779B97F4A7C15) + a[n - 1 :]
        # Blanks may stand at the ends only.
        inner = np.zeros(len(code), bool) if inner is None else inner[:-1] | blank[n - 2 : -1]
        if n in s.sizes:
            h = code[~inner] * np.uint64(0xD6E8FEB86659FD95 + 2 * n)
            out.append((h >> np.uint64(64 - s.hash_bits)).astype(np.int64))
    if not out:
        return np.empty(0, np.int64)
    idx = np.concatenate(out)
    if stamp is None:
        return np.unique(idx)
    at = np.arange(len(idx), dtype=np.int32)
    stamp[idx] = at
    return idx[stamp[idx] == at]


def _stamp(s: Settings) -> np.ndarray:
    return np.zeros(1 << s.hash_bits, np.int32)


def _strings(b: pa.RecordBatch, name: str = "text") -> list[str]:
    return [x or "" for x in b.column(b.schema.get_field_index(name)).to_pylist()]


BLOCK_BITS = 14


def class_ratios(rows: DataFrame, s: Settings, n1: int, n0: int) -> DataFrame:
    """rows(text, label) -> (feature, ratio) of the n-grams that tell the classes apart.

    A task sends its counts as compressed blocks of features, a block's owner adds them up: at most
    ``2**(hash_bits - 14)`` rows a task, whatever it has read.
    """

    def count(batches: Iterator[pa.RecordBatch]):
        import zstandard

        counts, stamp = np.zeros((2, 1 << s.hash_bits), np.int32), _stamp(s)
        for b in pieces(batches):
            for t, y in zip(_strings(b), b.column(b.schema.get_field_index("label")).to_pylist()):
                counts[y][features(t, s, stamp)] += 1
        squeeze, width = zstandard.ZstdCompressor(), 1 << min(BLOCK_BITS, s.hash_bits)
        found = [(k, squeeze.compress(np.ascontiguousarray(counts[:, k * width : (k + 1) * width]).tobytes())) for k in range(counts.shape[1] // width) if counts[:, k * width : (k + 1) * width].any()]
        yield pa.RecordBatch.from_arrays([pa.array([k for k, _ in found], pa.int32()), pa.array([d for _, d in found], pa.binary())], names=["block", "data"])

    def add(key, t):
        import zstandard

        open_, width = zstandard.ZstdDecompressor(), 1 << min(BLOCK_BITS, s.hash_bits)
        total = np.zeros((2, width), np.int64)
        for d in t.column("data").to_pylist():
            total += np.frombuffer(open_.decompress(d), np.int32).reshape(2, width)
        neg, pos = total
        n, share = pos + neg, n1 / (n1 + n0)
        keep = (n >= s.least_texts) & (np.abs(pos - n * share) >= s.least_sigma * np.sqrt(n * share * (1 - share)))
        ratio = np.log(((pos + s.smoothing * share) / n1) / ((neg + s.smoothing * (1 - share)) / n0))[keep]
        return pa.table([pa.array((np.flatnonzero(keep) + key[0].as_py() * width).astype(np.int32)), pa.array(ratio.astype(np.float32))], names=["feature", "ratio"])

    return rows.select("text", "label").mapInArrow(count, "block int, data binary").groupBy("block").applyInArrow(add, "feature int, ratio float")


def _fit(x: list[np.ndarray], y: np.ndarray, ratio: np.ndarray, s: Settings) -> tuple[np.ndarray, np.ndarray, float]:
    """The features in use, the weights of the scaled features, and the bias: Nesterov steps on the penalized logistic loss."""
    used, idx = np.unique(np.concatenate([*x, np.zeros(1, np.int32)]).astype(np.int64), return_inverse=True)
    idx = idx[:-1]
    row = np.repeat(np.arange(len(x)), [len(v) for v in x])
    val = ratio[used].astype(np.float64)[idx]
    share = np.where(y == 1, 0.5 / max(1, (y == 1).sum()), 0.5 / max(1, (y == 0).sum()))
    # The steepest curvature, by power iteration, sets the step.
    u, top = np.ones(len(used)) / np.sqrt(len(used)), 1.0
    for _ in range(12):
        u = np.bincount(idx, val * (share * np.bincount(row, val * u[idx], len(x)))[row], len(used)) + 1e-12
        top = np.linalg.norm(u)
        u /= top
    rate = 3.0 / (top + 1.0)
    w, b = np.zeros(len(used)), 0.0
    v, c = w, b
    for k in range(s.steps):
        z = np.bincount(row, val * v[idx], len(x)) + c
        g = (1 / (1 + np.exp(-np.clip(z, -40, 40))) - y) * share
        gw = np.bincount(idx, val * g[row], len(used)) + s.penalty / max(1, len(x)) * v
        w2, b2 = v - rate * gw, c - rate * g.sum()
        m = k / (k + 3)
        v, c, w, b = w2 + m * (w2 - w), b2 + m * (b2 - b), w2, b2
    return used, w, b


@dataclass
class Model:
    weight: np.ndarray
    bias: float
    settings: Settings

    def score(self, text: str, stamp: np.ndarray | None = None) -> float:
        z = self.bias + float(self.weight[features(text, self.settings, stamp)].sum(dtype=np.float64))
        return float(round(1 / (1 + np.exp(-np.clip(z, -40.0, 40.0))), 9))


def train(docs: DataFrame, marks: DataFrame, s: Settings = Settings()) -> Model:
    """docs(doc_id, text) to learn from, marks(doc_id, label 0/1), an id once -> model.

    Without rows of both classes every text scores the share of label 1 (none: 0). Texts cross the network once, to
    meet their labels and be counted; the sample is fetched by its ids.
    """
    docs = docs.select("doc_id", F.col("text").cast("string").alias("text"))
    ids = stored(docs.select("doc_id").join(marks, "doc_id").select("doc_id", "label"), "labelled")
    n = {r[0]: r[1] for r in ids.groupBy("label").count().collect()}
    n1, n0 = n.get(1, 0), n.get(0, 0)
    if not n1 or not n0:
        share = n1 / (n1 + n0) if n1 + n0 else 0.0
        return Model(np.zeros(1 << s.hash_bits, np.float32), float(np.log(max(share, 1e-9) / max(1 - share, 1e-9))), s)
    # At most 2**hash_bits rows of two numbers.
    # A shuffle at any size: how labels reach texts does not change when they outgrow a broadcast.
    known = class_ratios(docs.join(marks.hint("merge"), "doc_id"), s, n1, n0).toArrow()
    ratio = np.zeros(1 << s.hash_bits, np.float32)
    ratio[known.column("feature").to_numpy()] = known.column("ratio").to_numpy()
    del known
    half = s.max_fit_rows // 2
    order = F.xxhash64(F.col("doc_id"), F.lit(7))
    picked = [ids.where(F.col("label") == y).orderBy(order, "doc_id").limit(int(max(half, s.max_fit_rows - other))) for y, other in ((1, n0), (0, n1))]
    rows = docs.join(F.broadcast(picked[0].unionByName(picked[1]).distinct()), "doc_id")
    shared = rows.sparkSession.sparkContext.broadcast(ratio)

    def pick(batches: Iterator[pa.RecordBatch]):
        stamp, r = _stamp(s), shared.value
        for b in pieces(batches):
            idx = []
            for t in _strings(b):
                f = features(t, s, stamp)
                # Scaled by zero, all others are the same in every text.
                idx.append(np.sort(f[r[f] != 0]).astype(np.int32).tobytes())
            yield pa.RecordBatch.from_arrays([b.column(b.schema.get_field_index("label")), pa.array(idx, pa.binary())], names=["label", "idx"])

    def fit(batches: Iterator[pa.RecordBatch]):
        # max_fit_rows rows at most, so one task holds them all.
        rows = sorted(row for b in batches for row in zip(*(c.to_pylist() for c in b.columns)))
        if rows:
            y = np.array([r[0] for r in rows], float)
            used, w, bias = _fit([np.frombuffer(r[1], np.int32) for r in rows], y, shared.value, s)
            yield pa.RecordBatch.from_arrays([pa.array([used.tobytes()], pa.binary()), pa.array([w.tobytes()], pa.binary()), pa.array([bias])], names=["used", "weight", "bias"])

    sample = rows.select("text", "label").mapInArrow(pick, "label int, idx binary")
    got = sample.repartition(1).mapInArrow(fit, "used binary, weight binary, bias double").first()
    weight = np.zeros(1 << s.hash_bits, np.float32)
    used = np.frombuffer(got["used"], np.int64)
    weight[used] = (np.frombuffer(got["weight"], np.float64) * ratio[used]).astype(np.float32)
    shared.unpersist()
    # The fit sees both classes alike; the bias puts part of the classes' shares back.
    return Model(weight, got["bias"] + s.prior * float(np.log(n1 / n0)), s)


def score(docs: DataFrame, model: Model) -> DataFrame:
    """(doc_id, score) of every row, whole texts; null and empty texts score the bias alone."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]):
        m = shared.value
        stamp = _stamp(m.settings)
        for b in pieces(batches):
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([m.score(t, stamp) for t in _strings(b)], pa.float64())], names=["doc_id", "score"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, score double")


def training_data(docs: DataFrame, labels: DataFrame, column: str = "toxic") -> tuple[DataFrame, DataFrame]:
    """(docs, marks) to learn from: rows whose id is not held out (crc32 mod 5 is not 0), and one label for each id.

    An id with several labels has the largest; labels other than 0 and 1 are none.
    """
    marks = labels.where(F.col("doc_id").isNotNull() & F.col(column).isin(0, 1)).groupBy("doc_id").agg(F.max(column).cast("int").alias("label"))
    return docs.where(~held_out("doc_id", 5, 0)).select("doc_id", "text"), marks.where(~held_out("doc_id", 5, 0))


def toxicity(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row.

    Null and empty texts score the bias alone; whole texts count, however long; rows that repeat are rows, and score
    alike; null ids are held out; other columns are ignored, whatever their names; without labels nothing is toxic; an
    empty table gives no rows.
    """
    model = train(*training_data(docs, labels), s)
    return score(docs, model).select(
        "doc_id", held_out("doc_id", 5, 0).alias("held_out"), "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted")
    )


def not_toxic(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> DataFrame:
    """The rows of docs that the model does not call toxic, with the same columns; one pass, no join."""
    model = train(*training_data(docs, labels), s)
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]):
        m = shared.value
        stamp = _stamp(m.settings)
        for b in pieces(batches):
            yield b.filter(pa.array([m.score(t, stamp) < 0.5 for t in _strings(b)], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))


QUERIES: dict[str, Callable] = {"op10_toxicity": op10_toxicity}
