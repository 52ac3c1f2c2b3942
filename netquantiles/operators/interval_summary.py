"""Summaries of values with bounds on their ranks, in three variants that differ in when they prune."""

from __future__ import annotations

import math

import numpy as np

from netquantiles.operators.cost import Codec
from netquantiles.operators.network import Method

# A summary is (values, lo, hi, n): entry i has a 1-based rank between lo[i] and hi[i] among n values.


def exact(values: np.ndarray):
    v = np.sort(values)
    at = np.arange(1, len(v) + 1)
    return v, at, at, len(v)


def ranked_from_counts(values: np.ndarray, counts: np.ndarray, budget: int):
    """The pruned summary of counted values, without spelling their copies out: the values at the ranks it keeps."""
    order = np.argsort(values)
    upto = np.cumsum(counts[order])
    n = int(upto[-1])
    ranks = np.arange(1, n + 1) if n <= budget + 1 else wanted_ranks(n, budget)
    return values[order][np.searchsorted(upto, ranks)], ranks, ranks, n


def wanted_ranks(n: int, budget: int) -> np.ndarray:
    return np.unique(np.concatenate([[1], np.ceil(np.arange(1, budget + 1) * n / budget).astype(np.int64)]))


def combined(a, b):
    """One summary of both: an entry adds the bounds of its neighbours in the other."""
    parts = []
    for (v, lo, hi, n), (w, wlo, whi, m), side in ((a, b, "left"), (b, a, "right")):
        at = np.searchsorted(w, v, side)
        below = np.where(at > 0, wlo[np.maximum(at - 1, 0)], 0)
        above = np.where(at < len(w), whi[np.minimum(at, len(w) - 1)] - 1, m)
        parts.append((v, lo + below, hi + above))
    v, lo, hi = (np.concatenate(x) for x in zip(*parts))
    order = np.lexsort((lo, v))
    return v[order], lo[order], hi[order], a[3] + b[3]


def pruned(s, budget: int):
    """Keep the entries nearest to ranks 1, n/B, 2n/B, ..., n."""
    v, lo, hi, n = s
    if len(v) <= budget + 1:
        return s
    keep = np.unique(nearest(lo, hi, wanted_ranks(n, budget)))
    return v[keep], lo[keep], hi[keep], n


def nearest(lo, hi, ranks):
    """The entry whose bounds stray least from each rank."""
    middle = (lo + hi) / 2
    at = np.clip(np.searchsorted(middle, ranks), 1, max(1, len(middle) - 1))
    left = at - 1
    at = np.minimum(at, len(middle) - 1)
    stray = lambda i: np.maximum(hi[i] - ranks, ranks - lo[i])
    return np.where(stray(left) <= stray(at), left, at)


class IntervalSummary(Method):
    """variant "height": one summary, pruned at every hop to h/eps. "log2": one summary per size class, equal classes
    joined and pruned to log2(n)/eps. "loghe": as "log2" with twice that budget, and a node drops the classes below a
    quarter of eps * (values below it) / h, so that about log(h/eps) classes travel; what is dropped counts as lost.
    "fitted": as "loghe" with ``per_eps`` / eps entries a class: the published bound leaves its constant open, and its
    worst case lies far above the errors met, so this constant is fitted to an average error near eps / 2.
    """

    columns = ("value",)
    counted = True

    def __init__(self, variant: str, eps: float, n: int, h: int, codec: Codec = Codec(), per_eps: float = 1.0):
        self.name, self.variant, self.eps, self.h, self.codec = f"interval_{variant}", variant, eps, max(1, h), codec
        bits = max(1.0, math.log2(max(2, n)))
        self.budget = math.ceil({"height": self.h, "log2": bits, "loghe": 2 * bits, "fitted": per_eps}[variant] / eps)

    def own(self, grp, node, columns):
        s = ranked_from_counts(columns["value"], columns["cnt"], self.budget) if "cnt" in columns else exact(columns["value"])
        return [s], 0, s[3]

    def join(self, grp, states, n_below):
        """States are (summaries, values lost, values below)."""
        lost, n = sum(s[1] for s in states), sum(s[2] for s in states)
        held = [s for state in states for s in state[0]]
        if self.variant == "height":
            while len(held) > 1:
                held.sort(key=lambda s: s[3], reverse=True)
                held.append(combined(held.pop(), held.pop()))
            return [pruned(held[0], self.budget)], 0, n
        by_class: dict[int, list] = {}
        for s in held:
            by_class.setdefault(s[3].bit_length() - 1, []).append(pruned(s, self.budget))
        c = 0
        while c <= max(by_class):
            while len(by_class.get(c, ())) > 1:
                new = combined(by_class[c].pop(), by_class[c].pop())
                by_class.setdefault(new[3].bit_length() - 1, []).append(pruned(new, self.budget))
            c += 1
        left = [s for c in sorted(by_class) for s in by_class[c]]
        if self.variant in ("loghe", "fitted"):
            limit = self.eps * n / (4 * self.h)
            dropped = [s for s in left if s[3] < limit and s is not left[-1]]
            lost += sum(s[3] for s in dropped)
            left = [s for s in left if s[3] >= limit or s is left[-1]]
        return left, lost, n

    def cost(self, state):
        items = sum(len(s[0]) for s in state[0])
        return items, items * (self.codec.value_bytes + 2 * self.codec.rank_bytes) + (self.codec.size_bytes * len(state[0]) if self.codec.sizes == "sent" else 0)

    def quantiles(self, state, percents=range(1, 100), answer: str = "nearest") -> list[tuple[int, float]]:
        """``answer="floor"`` takes the largest entry not above the target, as the ideal summary does."""
        held, _, n = list(state[0]), state[1], state[2]
        while len(held) > 1:
            held.sort(key=lambda s: s[3], reverse=True)
            held.append(combined(held.pop(), held.pop()))
        v, lo, hi, m = held[0]
        ranks = np.array([q * m // 100 for q in percents]) + 1
        at = nearest(lo, hi, ranks) if answer == "nearest" else np.maximum(np.searchsorted((lo + hi) / 2, ranks, "right") - 1, 0)
        return [(q, float(v[i])) for q, i in zip(percents, at)]
