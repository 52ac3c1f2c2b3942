"""Cost formulas with constant one: total and per-node communication in values sent."""

from __future__ import annotations

from math import log2, sqrt

#: Fixed values: (total, largest node) of each method as functions of k, h, n, u, eps.
FORMULAS = {
    "trie_digest": (lambda k, h, n, u, e: k * log2(u) / e, lambda k, h, n, u, e: log2(u) / e),
    "interval_v1": (lambda k, h, n, u, e: k * log2(n) ** 2 / e, lambda k, h, n, u, e: log2(n) ** 2 / e),
    "interval_v2": (lambda k, h, n, u, e: k * log2(n) * log2(h / e) / e, lambda k, h, n, u, e: log2(n) * log2(h / e) / e),
    "interval_v3": (lambda k, h, n, u, e: k * h / e, lambda k, h, n, u, e: h / e),
    "clustered": (lambda k, h, n, u, e: sqrt(k * h) / e, lambda k, h, n, u, e: log2(k / h) / e),
    "tree": (lambda k, h, n, u, e: h * sqrt(k) / e, lambda k, h, n, u, e: log2(k) / e),
    "tree_auto": (lambda k, h, n, u, e: min(sqrt(k * h) / e, h / e**2), lambda k, h, n, u, e: min(log2(k) / e, 1 / e**2)),
    "flat": (lambda k, h, n, u, e: sqrt(k) / e, lambda k, h, n, u, e: 1 / e),
    "forward_flat": (lambda k, h, n, u, e: h * sqrt(k) / e, lambda k, h, n, u, e: sqrt(k) / e),
    "plain_sample": (lambda k, h, n, u, e: h / e**2, lambda k, h, n, u, e: 1 / e**2),
    "simple_aggregate": (lambda k, h, n, u, e: float(k), lambda k, h, n, u, e: 1.0),
    "count_n_and_k": (lambda k, h, n, u, e: float(k), lambda k, h, n, u, e: 1.0),
    "bound_decomposable": (lambda k, h, n, u, e: k / e, lambda k, h, n, u, e: 1 / e),
}


def predict_cost(method: str, k: int, h: int, n: int, u: int, eps: float) -> tuple[float, float]:
    total, most = FORMULAS[method]
    return float(total(k, h, n, u, eps)), float(most(k, h, n, u, eps))
