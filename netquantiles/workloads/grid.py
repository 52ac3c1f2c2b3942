"""Experiments: methods x networks x eps on one set of readings, every run with its costs and errors."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame

from netquantiles.operators.accuracy import error_report
from netquantiles.operators.clustered import clustered_summary
from netquantiles.operators.cost import Codec, measures
from netquantiles.operators.interval_summary import IntervalSummary
from netquantiles.operators.network import run_in_network
from netquantiles.operators.tree import tree_summary
from netquantiles.operators.trie_digest import TrieDigest
from netquantiles.plans.rates import Plan, choose_rate
from netquantiles.sources.topology import Topology

SERIES = ("tree", "clustered", "trie_digest", "interval_fitted")
RUNS = "method string, data string, k bigint, h int, eps double, seed int, total_bytes bigint, max_node_bytes bigint, total_items bigint, avg_error double, max_error double, clamped boolean, seconds double"


def answers_of(rows: DataFrame, method, run) -> DataFrame:
    """The 99 percents of a digest or interval run, from the collector's state."""
    found = [(g, q, v) for g, state in run.states().items() for q, v in method.quantiles(state)]
    return rows.sparkSession.createDataFrame(found, "grp string, phi int, value double")


def run_method(name: str, rows: DataFrame, topo: Topology, plan: Plan, n: int, universe: int, codec: Codec = Codec(), strategy: str = "bucket"):
    """(answers, ledger) of one method by name."""
    if name in ("tree", "clustered", "forward_flat"):
        run = clustered_summary(rows, topo, plan, codec=codec, strategy=strategy) if name == "clustered" else tree_summary(rows, topo, plan, codec=codec, merge=name == "tree", strategy=strategy)
        return run.quantiles(), run.ledger
    method = TrieDigest(plan.eps, universe, codec) if name == "trie_digest" else IntervalSummary(name.removeprefix("interval_"), plan.eps, n, topo.height, codec)
    run = run_in_network(rows, topo, method)
    return answers_of(rows, method, run), run.ledger


def run_grid(rows: DataFrame, topo: Topology, eps_list, data: str, universe: int, methods=SERIES, seed: int = 42, codec: Codec = Codec(), boost: float = 1.0) -> DataFrame:
    """One row of ``RUNS`` per method and eps; ``clamped`` marks runs whose rate reached one.
    ``seconds`` is the wall time of a run and of reading its costs and errors."""
    rows = rows.persist()
    out = []
    try:
        n = rows.count()
        for eps in eps_list:
            for name in methods:
                plan, start = Plan(eps, boost=boost, seed=seed), time.perf_counter()
                answers, ledger = run_method(name, rows, topo, plan, n, universe, codec)
                cost, error = measures(ledger).first(), error_report(answers, rows).first()
                clamped = choose_rate(plan, topo.k, n) >= 1.0
                out.append((name, data, topo.k, topo.height, float(eps), seed, cost["total_bytes"], cost["max_node_bytes"], cost["total_items"], error["avg_error"], error["max_error"], clamped, round(time.perf_counter() - start, 3)))
    finally:
        rows.unpersist()
    return rows.sparkSession.createDataFrame(out, RUNS)
