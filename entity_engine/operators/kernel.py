"""The sequential resolution of a small set of records, and what it costs."""

from __future__ import annotations

from collections import deque
from collections.abc import Callable
from dataclasses import dataclass


@dataclass
class MergeResult:
    entities: list
    n_comparisons: int


def match_merge(records: list, match: Callable, merge: Callable) -> MergeResult:
    """Fuse records until no two of the result match.

    One record at a time is held against the settled ones. At the first match the settled partner is
    taken out and the fusion waits its turn as a new record; without a match the record settles.
    """
    waiting, settled, count = deque(records), [], 0
    while waiting:
        record = waiting.popleft()
        for i, other in enumerate(settled):
            count += 1
            if match(record, other):
                del settled[i]
                waiting.append(merge(record, other))
                break
        else:
            settled.append(record)
    return MergeResult(settled, count)


def kernel_comparison_bounds(x: int, x_entities: int = 1) -> dict[str, float]:
    """Comparisons for ``x`` records of which ``x_entities`` remain: best, worst, and the average of the cost model."""
    return {"best": x - 1, "worst": (x - 1) ** 2 - (x_entities - 1) * (x_entities - 2) / 2, "average": x * (x - 1) / 2}
