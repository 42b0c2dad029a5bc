"""Which processor takes which range: round robin, or by estimated cost with the longest first."""

from __future__ import annotations

import heapq
from collections import Counter
from collections.abc import Callable

from .splitters import SplitTable


def assign_round_robin(parts: int, k: int) -> list[int]:
    return [i % k for i in range(parts)]


def assign_lpt(costs: list[float], k: int) -> list[int]:
    """Ranges by falling cost, each to the processor with the least load so far; ties by number."""
    loads = [(0.0, p) for p in range(k)]
    chosen = [0] * len(costs)
    for i in sorted(range(len(costs)), key=lambda i: (-costs[i], i)):
        load, p = heapq.heappop(loads)
        chosen[i] = p
        heapq.heappush(loads, (load + costs[i], p))
    return chosen


def uniform_output(build: float, probe: float, low: int, high: int) -> float:
    """Output rows of a range if both sides' keys were uniform between its ends."""
    return build * probe / max(1, high - low + 1)


def _estimate(table: SplitTable, sample: list, scale: float, replicated: bool) -> list[float]:
    out = [0.0] * table.parts
    for value, n in Counter(sample).items():
        for r, share in table.candidates(value).items():
            out[r] += scale * n * (1.0 if replicated else share)
    return out


def range_costs(build_sample: list, probe_sample: list, table: SplitTable, n_build: int, n_probe: int, output: str | Callable = "uniform") -> list[dict]:
    """Estimated build, probe and output rows of each range, and their sum.

    output="uniform" takes keys as uniform between a range's ends (for keys without arithmetic: over the distinct
    sampled keys); "joint" multiplies the two samples' counts for each key that both hold, which sees hot keys.
    """
    to_build, to_probe = n_build / max(1, len(build_sample)), n_probe / max(1, len(probe_sample))
    build, probe = _estimate(table, build_sample, to_build, False), _estimate(table, probe_sample, to_probe, True)
    seen: list[set] = [set() for _ in range(table.parts)]
    b_counts, p_counts = Counter(build_sample), Counter(probe_sample)
    joint = [0.0] * table.parts
    for value in {*b_counts, *p_counts}:
        for r, share in table.candidates(value).items():
            seen[r].add(value)
            joint[r] += share * b_counts[value] * to_build * p_counts[value] * to_probe
    low, high = min([*b_counts, *p_counts], default=0), max([*b_counts, *p_counts], default=0)
    ends = [low, *table.splits, high]
    out = []
    for r in range(table.parts):
        if callable(output):
            rows = output(build[r], probe[r], ends[r], ends[r + 1])
        elif output == "joint" and any(v in b_counts and v in p_counts for v in seen[r]):
            rows = joint[r]
        elif isinstance(ends[r], int) and not isinstance(ends[r], bool):
            rows = uniform_output(build[r], probe[r], ends[r], ends[r + 1])
        else:
            rows = build[r] * probe[r] / max(1.0, len(seen[r]) * max(1.0, to_build))
        out.append({"range": r, "build": build[r], "probe": probe[r], "output": rows, "cost": build[r] + probe[r] + rows})
    return out
