"""The clustered method: components of the tree prepare exact joint ranks, then their samples merge up the tree."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquantiles.operators.cost import Codec
from netquantiles.operators.flat import draw, local_entries
from netquantiles.operators.network import run_in_network
from netquantiles.operators.tree import SamplingMethod, TreeSummary, summary_of, with_headers
from netquantiles.plans.partitioner import Parts, partition_tree
from netquantiles.plans.rates import Plan, node_rates, node_sizes
from netquantiles.sources.topology import Topology


def on_components(rows: DataFrame, parts: Parts) -> DataFrame:
    """Readings with their component as node; the node itself stays as ``at``."""
    table = rows.sparkSession.createDataFrame([(int(v), int(c)) for v, c in enumerate(parts.component) if c >= 0], "node bigint, component bigint")
    return rows.join(F.broadcast(table), "node").select("grp", F.col("component").alias("node"), "value", "tie", F.col("node").alias("at"))


def component_ledger(drawn_at: dict, topo: Topology, parts: Parts, codec: Codec) -> list[tuple]:
    """Link costs of the three rounds inside components: values up, values down, sums of ranks up.

    ``drawn_at`` maps a node to its drawn values. Links cross from a node to its parent inside the component, or to
    the component's clone of its parent; a clone lives on its host.
    """
    counts = np.zeros(len(topo.parent), np.int64)
    for v, n in drawn_at.items():
        counts[v] = n
    of = parts.component
    whole = np.bincount(of[of >= 0], weights=counts[of >= 0], minlength=parts.t).astype(np.int64)
    rows, carried = [], counts.copy()
    for v in map(int, topo.bottom_up):
        c, up = int(of[v]), int(topo.parent[v])
        inside = up >= 0 and (of[up] == c or parts.virtual[c] and parts.root_of[c] == up)
        if not inside:
            continue
        if of[up] == c:
            carried[up] += carried[v]
        up_n, all_n = int(carried[v]), int(whole[c])
        rows.append(("clustered", "draws_up", v, up, up_n, codec.values(up_n)))
        rows.append(("clustered", "broadcast", up, v, all_n, codec.values(all_n)))
        rows.append(("clustered", "sum_up", v, up, all_n, codec.ranks(all_n)))
    return rows


def clustered_summary(
    rows: DataFrame, topo: Topology, plan: Plan, parts: Parts | None = None, codec: Codec = Codec(), merge: bool = True, strategy: str = "bucket",
    pack_nodes: int | None = None,
) -> TreeSummary:
    """Three rounds inside each component, then one round of the tree method between component roots.

    ``parts``: natural clusters or another cut; by default components of about the tree's height. Ranks inside a
    component are exact sums over its nodes, which in Spark is a broadcast of few values and one aggregate
    (``strategy="window"``: one window over the component).
    """
    spark = rows.sparkSession
    parts = partition_tree(topo) if parts is None else parts
    joint = on_components(rows, parts)
    sizes = node_sizes(joint)
    rates = node_rates(sizes, plan, k=parts.t)
    totals = sizes.groupBy("grp").agg(F.sum("n_node").alias("n"), F.count("*").alias("k"))
    limits = {r["grp"]: r["n"] / float(np.sqrt(parts.t)) for r in totals.collect()}
    entries = local_entries(joint, rates, plan, strategy)
    placed = with_headers(entries, rates)
    tops = spark.createDataFrame([(c, int(r)) for c, r in enumerate(parts.root_of)], "component bigint, top bigint")
    placed = placed.join(F.broadcast(tops), placed["node"] == tops["component"]).drop("node", "component").withColumnRenamed("top", "node")
    run = run_in_network(placed, topo, SamplingMethod(limits, plan, codec, merge, "clustered"), pack_nodes)
    drawn = draw(joint, rates, plan).groupBy("grp", "at").agg(F.count("*").alias("n")).collect()
    inside = [(g, *r) for g in limits for r in component_ledger({r["at"]: r["n"] for r in drawn if r["grp"] == g}, topo, parts, codec)]
    schema = "grp string, method string, phase string, src bigint, dst bigint, items bigint, bytes bigint"
    columns = ["grp", "method", "phase", "src", "dst", "items", "bytes"]
    rounds = spark.createDataFrame(pd.DataFrame(inside, columns=columns), schema) if inside else spark.createDataFrame([], schema)
    states = run.states()
    return TreeSummary(summary_of(spark, states, totals), rounds.unionByName(run.ledger), lambda: states)
