"""Samples as units of merging: small merges, large merges, and the cascade of classes.

A sample is drawn with one rate from its ground set. Every value keeps one uniform for life, so lowering the rate
from p to p' is the filter u < p': given u < p it has probability p'/p, and the outcome of a merge does not depend
on where or how often it runs.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

SPAN = float(1 << 32)


@dataclass
class Sample:
    """Entries sorted by (value, tie): value, tie, rank (in the ground set; exact or estimated) and uniform."""

    n: int
    p: float
    value: np.ndarray
    tie: np.ndarray
    rank: np.ndarray
    u: np.ndarray
    name: int = 0

    def __len__(self) -> int:
        return len(self.value)


def merged(samples: list[Sample], p: float) -> Sample:
    """One sample of the union of the ground sets with rate ``p``.

    An entry's rank is the one it carries plus, for every other sample, the rank of its strict predecessor there
    and 1/p of that sample, or nothing where it has none. One pass over all entries in order gives every such sum.
    """
    value, tie, rank, u = (np.concatenate([getattr(s, c) for s in samples]) for c in ("value", "tie", "rank", "u"))
    own_before = np.concatenate([np.concatenate([[0.0], s.rank[:-1] + 1 / s.p]) if len(s) else s.rank for s in samples])
    after = np.concatenate([s.rank + 1 / s.p for s in samples])
    order = np.lexsort((tie, value))
    rise = (after - own_before)[order]
    total_before = np.cumsum(rise) - rise
    estimate = total_before - own_before[order] + rank[order]
    keep = u[order] < np.floor(p * SPAN)
    pick = order[keep]
    return Sample(sum(s.n for s in samples), p, value[pick], tie[pick], estimate[keep], u[pick], min(s.name for s in samples))


def sample_class(n: int, limit: float) -> int:
    """-1 for a small sample, else the c with limit * 2^c <= n < limit * 2^(c+1), by exact doubling."""
    if n < limit:
        return -1
    c = 0
    while n >= limit * 2.0 ** (c + 1):
        c += 1
    return c


def large_rate(n: int, eps: float, boost: float, parts: list[Sample]) -> float:
    return min(1.0, boost / (eps * n), *[s.p for s in parts])


def merge_small(samples: list[Sample], eps: float, boost: float = 1.0, unite=merged) -> Sample:
    return unite(samples, large_rate(sum(s.n for s in samples), eps, boost, samples))


def merge_large(a: Sample, b: Sample, eps: float, boost: float = 1.0, unite=merged) -> Sample:
    return unite([a, b], large_rate(a.n + b.n, eps, boost, [a, b]))


def cascade(samples: list[Sample], limit: float, eps: float, boost: float = 1.0, unite=merged) -> list[Sample]:
    """What a node sends on: its small samples, merged if their ground sets reach ``limit`` together, and at most
    one large sample of each class. Order is by (class, ground size, name), so the outcome is the same anywhere.
    ``unite`` makes one sample of several at a rate; only sizes, rates and names are read here."""
    small = sorted((s for s in samples if s.n < limit), key=lambda s: (s.n, s.name))
    large = [s for s in samples if s.n >= limit]
    if small and sum(s.n for s in small) >= limit:
        large.append(merge_small(small, eps, boost, unite) if len(small) > 1 else small[0])
        small = []
    by_class: dict[int, list[Sample]] = {}
    for s in large:
        by_class.setdefault(sample_class(s.n, limit), []).append(s)
    c, done = 0, []
    while by_class and c <= max(by_class):
        held = sorted(by_class.pop(c, []), key=lambda s: (s.n, s.name))
        while len(held) > 1:
            a, b = held.pop(0), held.pop(0)
            new = merge_large(a, b, eps, boost, unite)
            by_class.setdefault(sample_class(new.n, limit), []).append(new)
        done += held
        c += 1
    return small + done


def swept(samples: list[Sample]) -> tuple[np.ndarray, np.ndarray]:
    """The entries' values in order, and their estimated ranks among all ground sets, by one sweep."""
    held = [s for s in samples if len(s)]
    if not held:
        return np.zeros(0), np.zeros(0)
    value, tie, rank = (np.concatenate([getattr(s, c) for s in held]) for c in ("value", "tie", "rank"))
    own = np.concatenate([np.concatenate([[0.0], s.rank[:-1] + 1 / s.p]) for s in held])
    after = np.concatenate([s.rank + 1 / s.p for s in held])
    order = np.lexsort((tie, value))
    rise = (after - own)[order]
    return value[order], np.cumsum(rise) - rise - own[order] + rank[order]
