"""Bounds of a target's rank from rank samples or bands; all are column expressions.

With c sampled scores above the target's, at least position c objects are ahead, and the
target is before the next sampled position, or at it when the scores are equal. A region with
fewer objects than a position tells nothing there; its own count caps the worst rank.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _array(positions: list[int]) -> Column:
    return F.array(*[F.lit(p).cast("long") for p in positions]) if positions else F.array().cast("array<bigint>")


def from_samples(score: Column, sample: Column, n_objects: Column, positions: list[int], closed: bool = True, cap: Column | None = None) -> tuple[Column, Column]:
    """(best, worst) rank; score and sample carry the order's sign. cap: worst rank without a sampled position (default n_objects)."""
    cap = n_objects if cap is None else cap
    at = _array(positions)
    above = F.size(F.filter(sample, lambda x: x > score))
    best = F.when(above > 0, F.try_element_at(at, F.greatest(above, F.lit(1))) + 1).otherwise(F.lit(1).cast("long"))
    if not positions:
        return best, cap.cast("long")
    following = F.try_element_at(at, F.least(above + 1, F.lit(len(positions))))
    same = F.try_element_at(sample, F.least(above + 1, F.greatest(F.size(sample), F.lit(1)))) == score if closed else F.lit(False)
    worst = F.when(above < F.size(sample), F.when(same, following).otherwise(following - 1)).otherwise(cap)
    return best, F.least(F.greatest(worst, best), cap).cast("long")


def from_bands(score: Column, head: Column, shift: Column, norm: Column, half: Column, n_objects: Column, positions: list[int], exact_first: bool = True) -> tuple[Column, Column]:
    """(best, worst) rank where each sampled score lies within half of norm * head + shift; the first one is exact where bands keep it."""
    at = _array(positions)
    first = lambda i: F.when((i == 0) & F.lit(exact_first), 0.0).otherwise(half)
    low = F.transform(norm, lambda c, i: c * head + shift - first(i))
    high = F.transform(norm, lambda c, i: c * head + shift + first(i))
    above = F.size(F.filter(low, lambda x: x > score))
    best = F.when(above > 0, F.try_element_at(at, F.greatest(above, F.lit(1))) + 1).otherwise(F.lit(1).cast("long"))
    not_below = F.size(F.filter(high, lambda x: x >= score))
    worst = F.when(not_below < F.size(norm), F.try_element_at(at, F.least(not_below + 1, F.lit(max(len(positions), 1)))) - 1).otherwise(n_objects)
    return best, F.least(F.greatest(worst, best), n_objects).cast("long")
