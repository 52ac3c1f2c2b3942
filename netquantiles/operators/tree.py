"""The tree method: samples are merged class by class on their way up."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquantiles.operators import flat
from netquantiles.operators.cost import Codec
from netquantiles.operators.flat import Summary, local_entries
from netquantiles.operators.merge import Sample, cascade
from netquantiles.operators.network import Method, run_in_network
from netquantiles.operators.planned import planned_tree
from netquantiles.plans.rates import Plan, node_rates, node_sizes
from netquantiles.schema import ENTRIES
from netquantiles.sources.topology import Topology


class SamplingMethod(Method):
    """States are lists of samples; ``limits`` maps a group to the size from which its samples are large."""

    columns = ("sample_id", "n_ground", "p", "value", "tie", "rhat", "u", "header")

    def __init__(self, limits: dict[str, float], plan: Plan, codec: Codec, merge: bool = True, name: str = "tree"):
        self.limits, self.plan, self.codec, self.merge, self.name = limits, plan, codec, merge, name

    def own(self, grp, node, columns):
        samples = []
        for s in np.unique(columns["sample_id"]):
            mine = columns["sample_id"] == s
            at = np.flatnonzero(mine & (columns["header"] == 0))
            at = at[np.lexsort((columns["tie"][at], columns["value"][at]))]
            first = np.flatnonzero(mine)[0]
            parts = (columns[c][at] for c in ("value", "tie", "rhat", "u"))
            samples.append(Sample(int(columns["n_ground"][first]), float(columns["p"][first]), *parts, name=int(s)))
        return samples

    def join(self, grp, states, n_below):
        samples = [s for state in states for s in state]
        return cascade(samples, self.limits[grp], self.plan.eps, self.plan.boost) if self.merge else samples

    def cost(self, state):
        items = sum(map(len, state))
        return items, self.codec.pairs(items, len(state))


@dataclass(frozen=True)
class TreeSummary:
    """The collector's summary, every link's cost, and the samples it holds (small ones, one large per class)."""

    summary: Summary
    ledger: DataFrame
    states: Callable[[], dict]

    @cached_property
    def samples(self) -> dict:
        return self.states()

    def quantiles(self, percents=range(1, 100)) -> DataFrame:
        return self.summary.quantiles(percents)


def with_headers(entries: DataFrame, rates: DataFrame) -> DataFrame:
    """Entries as network rows on their nodes, plus one header row a sample, for those without entries."""
    drawn = entries.withColumns({"node": F.col("sample_id"), "header": F.lit(0)})
    nothing = {"value": F.lit(0.0), "tie": F.lit(0).cast("long"), "rhat": F.lit(0.0), "u": F.lit(0).cast("long"), "header": F.lit(1)}
    heads = rates.select("grp", "node", F.col("node").alias("sample_id"), F.col("n_node").alias("n_ground"), "p").withColumns(nothing)
    return drawn.unionByName(heads)


def summary_of(spark, states: dict, totals: DataFrame) -> Summary:
    """A summary from the collector's samples, whose size is bounded by the method."""
    held = [(grp, i, s) for grp, samples in states.items() for i, s in enumerate(samples) if len(s)]
    each = lambda f: np.concatenate([np.zeros(0), *[np.full(len(s), f(i, s)) for _, i, s in held]])
    whole = lambda c, kind: np.concatenate([np.zeros(0, kind), *[getattr(s, c).astype(kind) for _, _, s in held]])
    table = pa.table({
        "grp": pa.array([g for g, _, s in held for _ in range(len(s))], pa.string()), "sample_id": each(lambda i, s: i).astype(np.int64), "n_ground": each(lambda i, s: s.n).astype(np.int64),
        "p": each(lambda i, s: s.p), "value": whole("value", float), "tie": whole("tie", np.int64), "rhat": whole("rank", float), "u": whole("u", np.int64),
    })
    return Summary(spark.createDataFrame(table, ENTRIES), totals)


def entries_as_samples(entries: DataFrame) -> dict:
    """The collector's entries as samples of every group, on the driver."""
    found: dict = {}
    for (grp, i), s in entries.orderBy("value", "tie").toPandas().groupby(["grp", "sample_id"]):
        found.setdefault(grp, []).append(Sample(int(s["n_ground"].iloc[0]), float(s["p"].iloc[0]), *(s[c].to_numpy() for c in ("value", "tie", "rhat", "u")), name=int(i)))
    return found


def tree_summary(
    rows: DataFrame, topo: Topology, plan: Plan, codec: Codec = Codec(), merge: bool = True, strategy: str = "bucket", pack_nodes: int | None = None
) -> TreeSummary:
    """One round, leaves to root. ``merge=False`` forwards every initial sample (the flat method on a tree). Where more
    than ``flat.MAX_ENTRIES`` entries are drawn, merges are planned by size and run as sweeps (``planned``)."""
    sizes = node_sizes(rows)
    rates = node_rates(sizes, plan, k=plan.k or topo.k)
    totals = sizes.groupBy("grp").agg(F.sum("n_node").alias("n"), F.count("*").alias("k"))
    known = rates.groupBy("grp").agg(F.sum("n_node").alias("n"), F.sum(F.col("n_node") * F.col("p")).alias("drawn")).collect()
    limits = {r["grp"]: r["n"] / float(np.sqrt(plan.k or topo.k)) for r in known}
    name = "tree" if merge else "forward_flat"
    if sum(r["drawn"] for r in known) > flat.MAX_ENTRIES:
        entries, ledger = planned_tree(local_entries(rows, rates, plan, "window"), rates, limits, topo, plan, codec, merge, name)
        return TreeSummary(Summary(entries, totals), ledger, lambda: entries_as_samples(entries))
    method = SamplingMethod(limits, plan, codec, merge, name)
    run = run_in_network(with_headers(local_entries(rows, rates, plan, strategy), rates), topo, method, pack_nodes)
    states = run.states()
    return TreeSummary(summary_of(rows.sparkSession, states, totals), run.ledger, lambda: states)
