"""Space of each summary in 8-byte words (seeds counted), parameters that fit a budget, and parameters that give an accuracy."""

from __future__ import annotations

import math


def moment_words(places: int, groups: int, reps: int = 20, cap: int = 100) -> int:
    """Each estimator: seed, minimum, edge; a list of ``cap`` neighbours; a counter for the others."""
    return reps + places * groups * (3 + cap + reps)


def tugofwar_words(buckets: int, groups: int, reps: int) -> int:
    return 2 * buckets * groups * reps + 4 * groups


def sample_words(places: int, reps: int = 20) -> int:
    return reps + 4 * places


def grid_words(rows: int, buckets: int, reps: int) -> int:
    return rows * buckets * reps + 2 * rows


def tree_words(bits: int, rows: int, buckets: int, reps: int) -> int:
    return sum(rows * min(buckets, 1 << (bits - v)) * reps for v in range(bits + 1))


def lossy_words(entries: int, reps: int) -> int:
    return entries * (reps + 2)


def _words(kb: float) -> int:
    return int(kb * 1000 / 8)


def fit_moment(kb: float, reps: int = 20, groups: int = 5, cap: int = 100) -> int:
    """Places per group."""
    return max(1, (_words(kb) - reps) // (groups * (3 + cap + reps)))


def fit_tugofwar(kb: float, reps: int = 20, groups: int = 5) -> int:
    return max(1, (_words(kb) - 4 * groups) // (2 * groups * reps))


def fit_sample(kb: float, reps: int = 20) -> int:
    return max(1, (_words(kb) - reps) // 4)


def fit_grid(kb: float, reps: int = 10, rows: int = 5) -> int:
    return max(1, (_words(kb) - 2 * rows) // (rows * reps))


def plan_moment(eps: float, delta: float, n: int, k: int = 2) -> dict[str, int]:
    """Places, groups, exact neighbours and bitmaps for a relative error of eps but for a chance of delta."""
    places = math.ceil(k * k * n ** (1 - 1 / k) / eps**2)
    return {"places": places, "groups": max(1, math.ceil(math.log(1 / delta))), "cap": math.ceil(1 / eps**2), "reps": math.ceil((0.78 / eps) ** 2)}


def plan_sample(eps: float, delta: float) -> dict[str, int]:
    return {"places": math.ceil(math.log(2 / delta) / (2 * eps**2))}


def plan_grid(eps: float, delta: float) -> dict[str, int]:
    return {"buckets": math.ceil(2 / eps), "rows": max(1, math.ceil(math.log2(1 / delta))), "reps": math.ceil((0.78 / eps) ** 2)}
