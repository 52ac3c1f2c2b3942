"""Cut a routing tree into connected components of a wanted size."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from netquantiles.schema import PARTS
from netquantiles.sources.topology import Topology


@dataclass(frozen=True)
class Parts:
    """component[v] of each node; root_of[c] is the top node of component c, or its host where virtual[c]."""

    component: np.ndarray
    root_of: list[int]
    virtual: list[bool]

    @property
    def t(self) -> int:
        return len(self.root_of)

    def sizes(self) -> np.ndarray:
        return np.bincount(self.component[self.component >= 0], minlength=self.t)

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [(int(v), int(c), int(self.root_of[c]), bool(self.virtual[c])) for v, c in enumerate(self.component) if c >= 0]
        return spark.createDataFrame(rows, PARTS)


def partition_tree(topo: Topology, size: int | None = None) -> Parts:
    """Components of size/2 to size nodes (size: the height, if not given); the last one has 1 to size + 1.

    Nodes are settled deepest first. A node whose open part exceeds the size sheds children's open parts: one that
    fits alone, if there is one, else light ones in order until they reach half the size. A group of several hangs
    below a clone of the node, which holds no data.
    """
    size = max(1, topo.height if size is None else size)
    open_part = np.zeros(len(topo.parent), np.int64)
    component = np.full(len(topo.parent), -1)
    children = topo.children()
    root_of: list[int] = []
    virtual: list[bool] = []

    def close(tops: list[int], root: int, clone: bool) -> None:
        pending = list(tops)
        while pending:
            v = pending.pop()
            if component[v] < 0:
                component[v] = len(root_of)
                pending += [c for c in children.get(v, ()) if open_part[c] > 0]
        for v in tops:
            open_part[v] = 0
        root_of.append(root)
        virtual.append(clone)

    for u in map(int, topo.bottom_up):
        below = [c for c in children.get(u, ()) if open_part[c] > 0]
        open_part[u] = 1 + sum(int(open_part[c]) for c in below)
        while open_part[u] > size:
            fitting = next((c for c in below if size <= 2 * open_part[c]), None)
            if fitting is not None:
                group = [fitting]
            else:
                group, weight = [], 0
                for c in below:
                    group.append(c)
                    weight += int(open_part[c])
                    if 2 * weight >= size:
                        break
            open_part[u] -= sum(int(open_part[c]) for c in group)
            close(group, group[0] if len(group) == 1 else u, len(group) > 1)
            below = [c for c in below if c not in group]
    close([topo.root], topo.root, False)
    return Parts(component, root_of, virtual)


def contract(topo: Topology, parts: Parts) -> np.ndarray:
    """The parent component of each component, -1 for the one that holds the root."""
    up = np.full(parts.t, -1)
    for c, (root, clone) in enumerate(zip(parts.root_of, parts.virtual)):
        above = root if clone else topo.parent[root]
        if above >= 0:
            up[c] = parts.component[above]
    return up


def given_parts(topo: Topology, labels) -> Parts:
    """Natural clusters as components: equal labels that hang together in the tree; top nodes found by depth."""
    labels = np.asarray(labels)
    component = np.full(len(topo.parent), -1)
    root_of: list[int] = []
    for v in topo.bottom_up[::-1]:
        up = topo.parent[v]
        if up >= 0 and labels[up] == labels[v]:
            component[v] = component[up]
        else:
            component[v] = len(root_of)
            root_of.append(int(v))
    return Parts(component, root_of, [False] * len(root_of))


def subtree_packs(topo: Topology, most: int) -> np.ndarray:
    """The pack of each node: the highest ancestor whose subtree has at most ``most`` nodes; -1 for nodes above."""
    fits = topo.subtree_sizes <= most
    pack = np.full(len(topo.parent), -1)
    for v in topo.bottom_up[::-1]:
        if fits[v]:
            up = topo.parent[v]
            pack[v] = pack[up] if up >= 0 and pack[up] >= 0 else v
    return pack
