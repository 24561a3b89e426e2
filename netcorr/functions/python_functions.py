"""Python functions where built-in ones cannot say it: a grouped aggregate and two table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import DoubleType, LongType, StructType

from netcorr.functions.draws import mix_numpy


@pandas_udf(DoubleType())
def kendall_tau(a: pd.Series, b: pd.Series) -> float:
    """Kendall's tau with its correction for ties, null where a column is constant; pairs with a null are left out.

    A group is one task and is compared pair by pair: for groups of bounded size, such as the periods of a calendar.
    """
    whole = ~(a.isna() | b.isna())
    x, y = a[whole].to_numpy(float), b[whole].to_numpy(float)
    agree = moved_x = moved_y = 0
    for k in range(1, len(x)):
        dx, dy = np.sign(x[k:] - x[:-k]), np.sign(y[k:] - y[:-k])
        agree += int((dx * dy).sum())
        moved_x += int(np.abs(dx).sum())
        moved_y += int(np.abs(dy).sum())
    return agree / float(moved_x * moved_y) ** 0.5 if moved_x and moved_y else None


@udtf(returnType=StructType().add("m", LongType()))
class SizeGrid:
    """Up to ``points`` different sizes from low to high, each about the same factor above the one before."""

    def eval(self, low: int, high: int, points: int):
        seen = set()
        for k in range(points):
            m = round(low * (high / low) ** (k / max(1, points - 1)))
            if m not in seen:
                seen.add(m)
                yield (m,)


@udtf(returnType=StructType().add("step", LongType()).add("node", LongType()))
class WalkTrace:
    """The steps of one walk over adjacency given as arrays: nodes, and the sorted neighbours of each."""

    def eval(self, start: int, walk: int, max_steps: int, nodes: list, nbrs: list):
        around, at = dict(zip(nodes, nbrs)), start
        for step in range(1, max_steps + 1):
            here = around.get(at)
            if not here:
                return
            at = here[int(mix_numpy(start, walk, step)) * len(here) >> 32]
            yield (step, at)


def register_python(spark: SparkSession) -> None:
    """Names for SQL: kendall_tau, size_grid, walk_trace."""
    spark.udf.register("kendall_tau", kendall_tau)
    spark.udtf.register("size_grid", SizeGrid)
    spark.udtf.register("walk_trace", WalkTrace)
