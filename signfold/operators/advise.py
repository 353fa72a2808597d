"""Which method to use, from what a sample or exact vectors say."""

from __future__ import annotations


def recommend(skew: float, median_length: float, domain: int, mapped_ratio: float | None = None, needs_constant_update: bool = False) -> str:
    """skew: Zipf coefficient of the points. mapped_ratio: variance of the mapping by that of direct
    sketches, if it was computed; it decides.

    Direct pairor3 sketches are best for short intervals or points that aren't skewed. For long intervals
    and skewed points the mapping can win. For skew above 1 all schemes err alike, so that linear3, whose
    updates cost a constant, may be taken; below, its errors are unusable.
    """
    if mapped_ratio is not None:
        if mapped_ratio < 1:
            return "dyadic_map"
    elif skew > 1 and median_length > domain / 16:
        return "dyadic_map"
    if needs_constant_update and skew > 1:
        return "linear3"
    return "pairor3"
