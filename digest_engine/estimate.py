"""Estimated sizes of seed relations, from index frequencies only."""

from __future__ import annotations

from digest_engine.index import TermHit


def seed_size(hits: list[TermHit]) -> float:
    """Rows of one relation that hold all the terms, if attributes and terms were independent."""
    if not hits or not hits[0].rows:
        return 0.0
    n, share = hits[0].rows, 1.0
    for h in hits:
        miss = 1.0
        for _, _, df in h.attributes:
            miss *= 1 - min(1.0, df / n)
        share *= 1 - miss
    return n * share


def q_error(estimate: float, actual: float) -> float:
    low, high = sorted((max(estimate, 1.0), max(actual, 1.0)))
    return high / low
