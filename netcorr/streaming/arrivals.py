"""Occurrences that arrive: first times, counts of newcomers, sessions, and scores kept up to date."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from typing import NamedTuple

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle
from pyspark.sql.streaming.query import StreamingQuery

from netcorr.functions.accuracy import DECAY
from netcorr.operators import proximity as px
from netcorr.operators.nulls import interpolate
from netcorr.operators.score import adjusted_score
from netcorr.plans.runtime import cut, stored


def occurrences_of(events: DataFrame) -> DataFrame:
    """(event, node, ts) of purchases in an event stream or table."""
    return events.where("event_type = 'purchase'").select(F.from_json("props", "k INT")["k"].cast("string").alias("event"), F.col("user_id").alias("node"), F.col("ts").cast("timestamp").alias("ts")).where("event is not null")


def first_occurrences(occ: DataFrame, late: str = "40 days") -> DataFrame:
    """Earliest time of each (event, node); late rows lower it within the watermark. Update mode."""
    return occ.withWatermark("ts", late).groupBy("event", "node").agg(F.min("ts").alias("first_ts"))


def memberships(occ: DataFrame, late: str = "40 days") -> DataFrame:
    """Each (event, node) once, where only membership matters."""
    return occ.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event", "node"])


def tumbling_counts(occ: DataFrame, size: str = "1 day", late: str = "40 days") -> DataFrame:
    w = occ.withWatermark("ts", late).groupBy(F.window("ts", size), "event").agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").alias("period"), "event", "n")


def sliding_counts(occ: DataFrame, size: str = "7 days", slide: str = "1 day", late: str = "40 days") -> DataFrame:
    w = occ.withWatermark("ts", late).groupBy(F.window("ts", size, slide), "event").agg(F.count("*").alias("n"))
    return w.select(F.col("window.start").alias("period"), "event", "n")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "40 days") -> DataFrame:
    """(user_id, started, ended, n) of each user's sessions."""
    s = events.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count("*").alias("n"))
    return s.select("user_id", F.col("session_window.start").alias("started"), F.col("session_window.end").alias("ended"), "n")


def view_then_purchase(events: DataFrame, within: str = "1 hour", late: str = "2 days") -> DataFrame:
    """Purchases that follow a view by the same user within a time: an interval join of two streams."""
    e = events.withColumn("ts", F.col("ts").cast("timestamp"))
    v = e.where("event_type = 'view'").select(F.col("user_id"), F.col("ts").alias("viewed")).withWatermark("viewed", late)
    p = e.where("event_type = 'purchase'").select(F.col("user_id").alias("buyer"), F.col("ts").alias("bought")).withWatermark("bought", late)
    return v.join(p, (F.col("user_id") == F.col("buyer")) & (F.col("bought") >= F.col("viewed")) & (F.col("bought") <= F.col("viewed") + F.expr(f"interval {within}"))).select("user_id", "viewed", "bought")


class _Block(NamedTuple):
    """All sessions of some users, in the order of their begins.

    Times are doubled microseconds; a begin is odd where the session has a length, because one without any overlaps only
    those that began before it.
    """

    users: np.ndarray
    who: np.ndarray
    begins: np.ndarray
    ends: np.ndarray

    def cut(self, parts: int) -> Iterator[_Block]:
        """Blocks of ranges of the users with about equally many sessions; two at least where two users and parts are."""
        if parts < 2 or len(self.users) < 2:
            yield self
            return
        upto = np.cumsum(np.bincount(self.who, minlength=len(self.users)))
        at = np.searchsorted(upto, len(self.who) * np.arange(1, parts) / parts, "right")
        ends = [*np.unique(np.clip(at, 1, len(self.users) - 1)), len(self.users)]
        for first, end in zip([0, *ends], ends):
            own = (self.who >= first) & (self.who < end)
            yield _Block(self.users[first:end], self.who[own] - first, self.begins[own], self.ends[own])


def _begun_within(x: _Block, y: _Block, side: str) -> tuple[np.ndarray, np.ndarray]:
    """For each session of x the first of y that begins while it lasts, and their number.

    Those that begin with it are counted where side is left.
    """
    first = np.searchsorted(y.begins, x.begins, side)
    return first, np.maximum(np.searchsorted(y.begins, x.ends, "left") - first, 0)


def _places(first: np.ndarray, n: np.ndarray) -> np.ndarray:
    return np.arange(n.sum()) + np.repeat(first + n - np.cumsum(n), n)


def _overlaps(a: _Block, b: _Block, at_once: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(user of a, user of b, number of their overlaps), where there are any.

    Of two sessions that overlap one begins while the other lasts, so those that a session meets stand together. Where there
    are too many the larger block is cut.
    """
    (first, n), (first_, n_) = _begun_within(a, b, "left"), _begun_within(b, a, "right")
    total = int(n.sum() + n_.sum())
    if not total:
        return
    if total > at_once and max(len(a.users), len(b.users)) > 1:
        parts, larger = -(-total // at_once), len(a.users) >= len(b.users)
        for part in (a if larger else b).cut(parts):
            yield from _overlaps(part, b, at_once) if larger else _overlaps(a, part, at_once)
        return
    width, row = len(b.users), a.who * len(b.users)
    cells = np.concatenate([np.repeat(row, n) + b.who[_places(first, n)], np.repeat(b.who, n_) + row[_places(first_, n_)]])
    if len(a.users) * width <= 4 * total:
        weight = np.bincount(cells)
        at = np.flatnonzero(weight)
        weight = weight[at]
    else:
        at, weight = np.unique(cells, return_counts=True)
    yield a.users[at // width], b.users[at % width], weight


def _pack(block: int):
    """Blocks of the sessions of a task, which has all of its users."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = pa.Table.from_batches(batches, _SPANS)
        if not rows.num_rows:
            return
        user, begins, ends = (rows.column(c).to_numpy() for c in _SPANS.names)
        users, who = np.unique(user, return_inverse=True)
        begins = 2 * begins + (ends > begins)
        order = np.argsort(begins, kind="stable")
        for x in _Block(users, who[order], begins[order], 2 * ends[order]).cut(round(len(user) / block)):
            yield pa.RecordBatch.from_arrays([pa.array([x.users[0]]), *(pa.array([v.astype(np.int64).tobytes()]) for v in x)], names=["low", *_Block._fields])

    return run


def _meet(at_once: int):
    """The overlaps of pairs of blocks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for k in range(batch.num_rows):
                a, b = (_Block(*(np.frombuffer(batch.column(f"{side}_{c}")[k].as_buffer(), np.int64) for c in _Block._fields)) for side in "ab")
                for src, dst, weight in _overlaps(a, b, at_once):
                    # A block meets itself too, both ways.
                    own = slice(None) if a.users[-1] < b.users[0] else src < dst
                    yield pa.RecordBatch.from_arrays([pa.array(src[own]), pa.array(dst[own]), pa.array(weight[own].astype(np.float64))], names=["src", "dst", "weight"])

    return run


#: Sessions of a block, and overlaps that are counted at once.
SESSIONS = 1 << 15
OVERLAPS = 1 << 21
_SPANS = pa.schema([("user_id", pa.int64()), ("started", pa.int64()), ("ended", pa.int64())])


def session_edges(spans: DataFrame, block: int = SESSIONS, at_once: int = OVERLAPS) -> DataFrame:
    """(src, dst, weight): users with sessions (user_id, started, ended) at the same time; weight counts overlaps.

    All sessions of a range of users are one row, and every two rows meet in one task, which counts all overlaps of their
    users. So an edge is made once, where it is counted, and neither overlaps nor edges are sent or written on the way.
    """
    s = spans.select(F.col("user_id").cast("long").alias("user_id"), *(F.unix_micros(F.col(c).cast("timestamp")).alias(c) for c in ("started", "ended"))).dropna()
    n = s.count()
    # Few sessions may have many edges, so they make some blocks too.
    block = min(block, max(n // 8, 1024))
    # Ranges, not hashes, of users: then of two blocks one has all the lower ones.
    dealt = s.repartitionByRange(max(1, n // block), "user_id")
    binary = ", ".join(f"{c} binary" for c in _Block._fields)
    blocks = stored(dealt.mapInArrow(_pack(block), f"low long, {binary}"), "sessions")
    a, b = (blocks.select(*(F.col(c).alias(f"{side}_{c}") for c in blocks.columns)) for side in "ab")
    # A broadcast would hold all blocks in one place, and any join by keys would send each to every other.
    met = a.join(b.hint("shuffle_replicate_nl"), F.col("a_low") <= F.col("b_low"))
    return met.drop("a_low", "b_low").mapInArrow(_meet(at_once), "src long, dst long, weight double")


def with_static(occ: DataFrame, nodes: DataFrame) -> DataFrame:
    """Arriving occurrences beside a static table of their nodes, for example degrees; unknown nodes have nulls."""
    return occ.join(nodes, "node", "left")


class SizeKeeper(StatefulProcessor):
    """Running number of different nodes of each event."""

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.nodes = handle.getMapState("nodes", "node long", "seen boolean")
        self.size = handle.getValueState("size", "m long")

    def handleInputRows(self, key, rows, timer_values) -> Iterator[pd.DataFrame]:
        m = self.size.get()[0] if self.size.exists() else 0
        for part in rows:
            for node in part["node"].tolist():
                if not self.nodes.containsKey((int(node),)):
                    self.nodes.updateValue((int(node),), (True,))
                    m += 1
        self.size.update((m,))
        yield pd.DataFrame({"event": [key[0]], "m": [m]})

    def close(self) -> None:
        pass


def running_sizes(occ: DataFrame) -> DataFrame:
    """(event, m) after every batch that touches an event; state per key, update mode (needs the RocksDB state store)."""
    return occ.groupBy("event").transformWithStateInPandas(statefulProcessor=SizeKeeper(), outputStructType="event string, m long", outputMode="Update", timeMode="None")


def rescoring_batch(index: DataFrame, store: str, max_steps: int, decay: float = DECAY, background: DataFrame | None = None) -> Callable[[DataFrame, int], None]:
    """A foreachBatch function: adds a batch's occurrences to ``store`` and writes the scores of touched events.

    Batches are partitions named by their number and overwritten when replayed, so a repeated batch changes nothing.
    Walks do not depend on sets, so only hits are looked up again. With background(m, mean_lo, mean_hi, var_h) the scores
    are standardized as well.
    """

    def run(batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        batch.select("event", "node", "ts").write.mode("overwrite").parquet(f"{store}/occurrences/batch={batch_id}")
        known = spark.read.parquet(f"{store}/occurrences").where(F.col("batch") <= batch_id)
        touched = batch.select("event").distinct()
        occ = known.join(touched, "event", "left_semi").groupBy("event", "node").agg(F.min("ts").alias("first_ts"))
        means = px.dht_from_index(index, occ, max_steps, decay).groupBy(F.col("set_id").alias("event")).agg(F.count("*").alias("m"), F.avg("lo").alias("rho_lo"), F.avg("hi").alias("rho_hi"))
        if background is not None:
            means = adjusted_score(means, interpolate(background, means.select("m").distinct()))
        means.write.mode("overwrite").parquet(f"{store}/scores/batch={batch_id}")

    return run


def latest_scores(spark: SparkSession, store: str) -> DataFrame:
    """The newest row of each event."""
    rows = spark.read.parquet(f"{store}/scores")
    values = [c for c in rows.columns if c not in ("event", "batch")]
    return rows.groupBy("event").agg(F.max_by(F.struct(*values), "batch").alias("r")).select("event", "r.*")


def late_rows(query: StreamingQuery) -> int:
    """Rows that a finished or running query has dropped as later than its watermark, by its progress reports."""
    return sum(int(op.get("numRowsDroppedByWatermark", 0)) for p in query.recentProgress for op in p["stateOperators"])


def backfill(occ: DataFrame, store: str, run: Callable[[DataFrame, int], None]) -> int:
    """Hand rows of the batch table occ(event, node, ts) that a store lacks to its batch function, as one more batch.

    Only events that gained a row are scored again. Returns the number of rows; none leaves the store as it is.
    """
    spark = occ.sparkSession
    known = spark.read.parquet(f"{store}/occurrences")
    gone = cut(occ.select("event", "node", "ts").join(known.select("event", "node", "ts"), ["event", "node", "ts"], "left_anti"))
    n = gone.count()
    if n:
        run(gone, known.agg(F.max("batch")).first()[0] + 1)
    return n
