"""Run an in-network method on a routing tree in two shuffles, whatever the tree's height.

Subtrees of bounded size run whole inside one task, deepest node first; what is left near the root runs in one more
task on the messages of those subtrees, which the methods keep short. Draws and merges do not depend on where they
run, so the result equals that of a level-by-level run (``pack_nodes=0`` runs the whole tree in the last task).
"""

from __future__ import annotations

import pickle
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquantiles.plans.partitioner import subtree_packs
from netquantiles.sources.topology import Topology

OUT = "grp string, kind string, src bigint, dst bigint, items bigint, bytes bigint, payload binary"


class Method:
    """A method says what a node makes of its own rows, how it joins that with its children's messages, and what a
    message costs. States travel pickled between tasks. A ``counted`` method takes equal values of a node as one with
    a count (column ``cnt``); every node's own state is then worked out in a task of its own before the walk."""

    name = "method"
    columns: tuple[str, ...] = ()
    counted = False

    def own(self, grp: str, node: int, columns: dict[str, np.ndarray]):
        raise NotImplementedError

    def join(self, grp: str, states: list, n_below: int):
        raise NotImplementedError

    def cost(self, state) -> tuple[int, int]:
        raise NotImplementedError


@dataclass(frozen=True)
class Run:
    """``root``: (grp, payload) with the collector's state; ``ledger``: every link's items and bytes."""

    root: DataFrame
    ledger: DataFrame

    def states(self) -> dict:
        return {r["grp"]: pickle.loads(r["payload"]) for r in self.root.collect()}


def _walk(method: Method, grp: str, nodes, parent, own: dict, inbox: dict):
    """States of ``nodes`` in the given bottom-up order; yields (node, parent, state of the message)."""
    for v in nodes:
        states = inbox.pop(v, [])
        if v in own:
            states.append(own.pop(v))
        if not states:
            continue
        state = method.join(grp, states, 0)
        up = int(parent[v])
        yield v, up, state
        if up >= 0:
            inbox.setdefault(up, []).append(state)


def _counted_states(rows: DataFrame, method: Method) -> DataFrame:
    """(grp, node, state): equal values are counted by built-ins, so no raw row reaches a walk."""

    def of_node(table: pa.Table) -> pa.Table:
        grp, node = table.column("grp")[0].as_py(), table.column("node")[0].as_py()
        state = method.own(grp, node, {c: table.column(c).to_numpy() for c in (*method.columns, "cnt")})
        return pa.table({"grp": pa.array([grp], pa.string()), "node": pa.array([node], pa.int64()), "state": pa.array([pickle.dumps(state, 4)], pa.binary())})

    counted = rows.groupBy("grp", "node", *method.columns).agg(F.count("*").alias("cnt"))
    return counted.groupBy("grp", "node").applyInArrow(of_node, "grp string, node bigint, state binary")


def run_in_network(rows: DataFrame, topo: Topology, method: Method, pack_nodes: int | None = None) -> Run:
    """``rows``: grp, node and the method's columns, each on its node."""
    spark = rows.sparkSession
    columns = method.columns
    if method.counted:
        rows, columns = _counted_states(rows, method), ("state",)
    most = max(1, topo.k // (4 * max(1, spark.sparkContext.defaultParallelism))) if pack_nodes is None else pack_nodes
    pack = subtree_packs(topo, most)
    place = np.empty(len(topo.parent), np.int64)
    place[topo.bottom_up] = np.arange(len(topo.bottom_up))
    shared = spark.sparkContext.broadcast((pack, place, topo.parent, topo.bottom_up))

    def results(grp, links, last):
        g, kind, src, dst, items, size, load = [], [], [], [], [], [], []
        for v, up, state in links:
            n, b = method.cost(state)
            g.append(grp)
            kind.append("root" if up < 0 else "link")
            src.append(v)
            dst.append(up)
            items.append(0 if up < 0 else n)
            size.append(0 if up < 0 else b)
            load.append(pickle.dumps(state, 4) if up < 0 or (up not in last) else None)
        return pa.table(
            {"grp": pa.array(g, pa.string()), "kind": pa.array(kind, pa.string()), "src": pa.array(src, pa.int64()), "dst": pa.array(dst, pa.int64()),
             "items": pa.array(items, pa.int64()), "bytes": pa.array(size, pa.int64()), "payload": pa.array(load, pa.binary())})

    def own_states(table: pa.Table, grp: str) -> dict:
        if method.counted:
            return {v: pickle.loads(s) for v, s in zip(table.column("node").to_pylist(), table.column("state").to_pylist())}
        columns = {c: table.column(c).to_numpy() for c in ("node", *method.columns)}
        order = np.argsort(columns["node"], kind="stable")
        columns = {c: v[order] for c, v in columns.items()}
        starts = np.flatnonzero(np.diff(columns["node"], prepend=columns["node"][:1] - 1)) if len(order) else []
        return {int(columns["node"][i]): method.own(grp, int(columns["node"][i]), {c: v[i:j] for c, v in columns.items()}) for i, j in zip(starts, [*starts[1:], len(order)])}

    def subtree(table: pa.Table) -> pa.Table:
        pack, place, parent, order = shared.value
        grp, me = table.column("grp")[0].as_py(), table.column("pack")[0].as_py()
        own = own_states(table, grp)
        inside = np.flatnonzero(pack == me)
        nodes = inside[np.argsort(place[inside])].tolist()
        return results(grp, _walk(method, grp, nodes, parent, own, {}), set(nodes))

    def top(left: pa.Table, right: pa.Table) -> pa.Table:
        pack, place, parent, order = shared.value
        grp = (left if left.num_rows else right).column("grp")[0].as_py()
        inbox: dict = {}
        for dst, src, load in sorted(zip(right.column("dst").to_pylist(), right.column("src").to_pylist(), right.column("payload").to_pylist())):
            inbox.setdefault(dst, []).append(pickle.loads(load))
        nodes = order[pack[order] == -1].tolist()
        return results(grp, _walk(method, grp, nodes, parent, own_states(left, grp), inbox), set(nodes))

    of_node = spark.createDataFrame([(int(v), int(pack[v])) for v in topo.bottom_up], "node bigint, pack bigint")
    placed = rows.select("grp", "node", *columns).join(F.broadcast(of_node), "node")
    low = placed.where("pack >= 0").groupBy("grp", "pack").applyInArrow(subtree, OUT).persist()
    messages = low.where("payload is not null and dst >= 0").select("grp", "src", "dst", "payload")
    high = placed.where("pack < 0").drop("pack").groupBy("grp").cogroup(messages.groupBy("grp")).applyInArrow(top, OUT).persist()
    both = low.union(high)
    ledger = both.where("kind = 'link'").select("grp", F.lit(method.name).alias("method"), F.lit("up").alias("phase"), "src", "dst", "items", "bytes")
    return Run(both.where("kind = 'root'").select("grp", "payload"), ledger)
