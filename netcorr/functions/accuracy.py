"""Sample sizes and errors of the sampled estimates, and the scalar SQL functions of the engine."""

from __future__ import annotations

import math

from pyspark.sql import SparkSession

DECAY = math.exp(-1)


def walks_needed(eps: float, delta: float) -> int:
    """Walks for an error of at most eps with probability 1 - delta."""
    return math.ceil(math.log(2 / delta) / (2 * eps * eps))


def walk_error(walks: int, delta: float) -> float:
    """The error that so many walks keep with probability 1 - delta."""
    return math.sqrt(math.log(2 / delta) / (2 * walks))


def starts_needed(eps: float, delta: float, delta2: float, most: int = 1_000_000) -> int | None:
    """Fewest sampled members for an error eps of the mean, given that each member's own error fails with delta.

    None where no number suffices: the chance that all members' estimates hold falls with their number.
    """
    for k in range(1, most):
        held = (1 - delta) ** k
        if held < 1 - delta2:
            return None
        if held * (1 - 2 * math.exp(-2 * k * eps * eps)) >= 1 - delta2:
            return k
    return None


def starts_needed_iterative(eps: float, delta2: float) -> int:
    """As above when a member's value comes with certain bounds."""
    return math.ceil(math.log(2 / delta2) / (2 * eps * eps))


def sets_needed(eps: float, delta_inner: float, delta: float) -> int | None:
    """Random sets for an error eps of the null mean, given inner failures with delta_inner."""
    return starts_needed(eps, delta_inner, delta)


def sampling_error(starts: int, delta2: float) -> float:
    return math.sqrt(math.log(2 / delta2) / (2 * starts))


def null_heuristic(n: int, m: int, decay: float = DECAY) -> float:
    """Mean proximity in a random set of m, if every step hit with the chance that a random other node is a member."""
    p = (m - 1) / (n - 1)
    return p / (1 - decay * (1 - p))


def normal_tail(z: float) -> float:
    return 0.5 * math.erfc(z / math.sqrt(2))


def register_sql(spark: SparkSession) -> None:
    """Temporary SQL scalar functions; Catalyst inlines them."""
    for text in (
        f"decay_weight(step INT) RETURNS DOUBLE RETURN power({DECAY!r}, step - 1)",
        f"null_mean(n BIGINT, m BIGINT) RETURNS DOUBLE RETURN ((m - 1) / (n - 1)) / (1 - {DECAY!r} * (1 - (m - 1) / (n - 1)))",
        "walks_needed(e DOUBLE, d DOUBLE) RETURNS BIGINT RETURN CAST(ceil(ln(2 / d) / (2 * e * e)) AS BIGINT)",
        "z_score(r DOUBLE, e DOUBLE, v DOUBLE) RETURNS DOUBLE RETURN CASE WHEN v > 0 THEN (r - e) / sqrt(v) END",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
