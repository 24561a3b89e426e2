"""Which algorithm to run, from sizes that are known before it runs."""

from __future__ import annotations

from dataclasses import dataclass


@dataclass(frozen=True)
class Sizes:
    nodes: int
    arcs: int
    problems: int
    starts: int
    sets: int
    largest_component: int | None = None
    target_share: float = 0.0


@dataclass(frozen=True)
class Choice:
    method: str
    why: str
    max_steps: int | None = None


def frontier_rows(s: Sizes, iterations: int) -> float:
    """Rows that iteration would push through its joins: each problem's frontier grows with the mean degree."""
    mean = s.arcs / max(1, s.nodes)
    return s.problems * sum(min(float(s.arcs), mean ** (k + 1)) for k in range(iterations))


def choose(s: Sizes, exact: bool = False, iterations: int = 9, walks: int = 600, max_steps: int = 12, broadcast_bytes: int = 64 << 20) -> Choice:
    """A proximity method for a batch of problems."""
    if s.target_share > 0.05:
        # Large sets stop walks early; deeper steps move almost nobody.
        max_steps = min(max_steps, 8)
    if exact and s.largest_component is not None and s.largest_component <= 2000:
        return Choice("dense", "every component can be solved densely")
    if s.sets == 1 and s.starts > 50:
        return Choice("all_starts", "one sweep serves all starts of one set")
    if s.problems > 1.5 * s.starts:
        return Choice("walk_index", "events share starts, so walks are made once", max_steps)
    if s.arcs * 8 <= broadcast_bytes:
        return Choice("local_walks", "the adjacency may be broadcast", max_steps)
    if frontier_rows(s, iterations) < float(s.problems) * walks * max_steps:
        return Choice("iterative", "the frontier stays smaller than the walkers")
    return Choice("walks", "cost does not depend on the number of nodes", max_steps)
