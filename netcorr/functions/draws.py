"""Reproducible draws: a counter-based 32-bit mixer of (seed and start, walk, step) in BIGINT arithmetic.

The same integers come out of Spark, DuckDB and numpy, so sampled quantities can be held against exact oracles.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Fixed values of the mixer.
MASK = 4294967295
MULTIPLIER = 73244475
ADDENDS = (2654435769, 1013904223, 362437)
FACTORS = (1, 40503, 69069)
SEED_FACTOR = 1000003


def _masked(c: Column) -> Column:
    return c.bitwiseAND(F.lit(MASK))


def _fold(x: str) -> Column:
    return F.col(x).bitwiseXOR(F.shiftright(x, 16))


def with_mix(df: DataFrame, out: str, a, b, c, seed: int = 42) -> DataFrame:
    """df with a column of draws in [0, 2^32) from three integer columns.

    Every step is a projection of its own, because its input is used twice; as one expression the tree would double
    with each step. The projections run in one generated stage. The result passes through a one-element explode, past
    which the optimizer pushes no predicate: a filter on the draw would else be expanded into that one expression.
    """
    a, b, c = (x if isinstance(x, Column) else F.col(x) if isinstance(x, str) else F.lit(x) for x in (a, b, c))
    t = f"__{out}"
    df = df.withColumn(t, _masked(a.cast("long") + F.lit(seed * SEED_FACTOR + ADDENDS[0])))
    for k, extra in enumerate((b, c, None)):
        for _ in range(2):
            df = df.withColumn(t, _masked(_fold(t) * F.lit(MULTIPLIER)))
        df = df.withColumn(t, _fold(t))
        if extra is not None:
            df = df.withColumn(t, _masked(F.col(t) + extra.cast("long") * F.lit(FACTORS[k + 1]) + F.lit(ADDENDS[k + 1])))
    return df.withColumn(out, F.explode(F.array(t))).drop(t)


def mix_sql(a: str, b: str, c: str, seed: int = 42) -> str:
    """The same draw as a DuckDB expression; single-element lists name what a step uses twice."""

    def fold(x: str, times: bool) -> str:
        body = f"xor(v, v >> 16) * {MULTIPLIER} & {MASK}" if times else "xor(v, v >> 16)"
        return f"list_transform([{x}], lambda v: {body})[1]"

    x = f"((CAST({a} AS BIGINT) + {seed * SEED_FACTOR + ADDENDS[0]}) & {MASK})"
    for k, extra in enumerate((b, c, None)):
        x = fold(fold(fold(x, True), True), False)
        if extra is not None:
            x = f"(({x} + CAST({extra} AS BIGINT) * {FACTORS[k + 1]} + {ADDENDS[k + 1]}) & {MASK})"
    return x


def mix_numpy(a, b, c, seed: int = 42) -> np.ndarray:
    """The same draw for numpy arrays, as int64."""
    x = (np.asarray(a, np.int64) + (seed * SEED_FACTOR + ADDENDS[0])) & MASK
    for k, extra in enumerate((b, c, None)):
        for _ in range(2):
            x = ((x ^ (x >> 16)) * MULTIPLIER) & MASK
        x = x ^ (x >> 16)
        if extra is not None:
            x = (x + np.asarray(extra, np.int64) * FACTORS[k + 1] + ADDENDS[k + 1]) & MASK
    return x
