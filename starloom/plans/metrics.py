"""Cost and accuracy measures of searches."""

from __future__ import annotations

import math


def recall_at_k(found: list[tuple], best: list[tuple]) -> float:
    """Share of the best matches that were found. Rows: ids."""
    return len(set(found) & set(best)) / max(1, len(best))


def precision_at_k(found: list[tuple], best: list[tuple]) -> float:
    return len(set(found) & set(best)) / max(1, len(found))


def score_ratio(found: list[int], best: list[int]) -> float:
    return sum(found) / max(1, sum(best))


def first_rank_error(found: list[int], best: list[int]) -> int:
    """The first rank (from 1) whose score is not the best one's, 0 if there is none."""
    return next((i + 1 for i, b in enumerate(best) if i >= len(found) or found[i] != b), 0)


def kendall_tau(a: list, b: list) -> float:
    """Agreement of two orders over what both hold."""
    both = [x for x in a if x in set(b)]
    at = {x: i for i, x in enumerate(b)}
    n = len(both)
    if n < 2:
        return 1.0
    good = sum(1 if at[both[i]] < at[both[j]] else -1 for i in range(n) for j in range(i + 1, n))
    return good / (n * (n - 1) / 2)


def depth_summary(depths: list[list[int]]) -> dict:
    """Total, mean per star and its standard deviation over runs of several stars."""
    flat = [d for run in depths for d in run]
    mean = sum(flat) / max(1, len(flat))
    return {"total": sum(flat), "mean": mean, "deviation": math.sqrt(sum((d - mean) ** 2 for d in flat) / max(1, len(flat)))}
