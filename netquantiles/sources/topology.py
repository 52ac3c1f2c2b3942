"""Routing trees: generators, breadth-first search, depths and subtree sizes.

A topology is tiny beside the data and changes rarely, so up to MAX_NODES nodes it lives as arrays on the driver and
is handed out as a frame (see ``frame``). Finding radio neighbours of many sensors is a join and runs in Spark.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netquantiles.functions.uniform import SPAN, uniform32
from netquantiles.schema import TOPOLOGY

MAX_NODES = 2_000_000


@dataclass(frozen=True)
class Topology:
    """parent[i] is the parent of node i, -1 at the root. ``orphans``: nodes that no path reached (parent -2)."""

    parent: np.ndarray
    x: np.ndarray | None = None
    y: np.ndarray | None = None

    def __post_init__(self):
        if len(self.parent) > MAX_NODES:
            raise ValueError("too many nodes for a topology on the driver")

    @property
    def k(self) -> int:
        return int((self.parent > -2).sum())

    @cached_property
    def root(self) -> int:
        return int(np.flatnonzero(self.parent == -1)[0])

    @cached_property
    def orphans(self) -> np.ndarray:
        return np.flatnonzero(self.parent == -2)

    @cached_property
    def depth(self) -> np.ndarray:
        """Hops to the root; -1 for orphans. Pointer doubling: log h rounds."""
        up = np.where(self.parent < 0, np.arange(len(self.parent)), self.parent)
        hops = (self.parent >= 0).astype(np.int64)
        while True:
            further = hops + hops[up]
            if (further == hops).all():
                break
            hops, up = further, up[up]
        hops[self.parent == -2] = -1
        return hops

    @property
    def height(self) -> int:
        return int(self.depth.max())

    @cached_property
    def bottom_up(self) -> np.ndarray:
        """Reached nodes, deepest first, then by number: children always before parents."""
        order = np.lexsort((np.arange(len(self.parent)), -self.depth))
        return order[self.depth[order] >= 0]

    def subtree_sums(self, weights: np.ndarray) -> np.ndarray:
        total = weights.copy()
        for v in self.bottom_up:
            if self.parent[v] >= 0:
                total[self.parent[v]] += total[v]
        return total

    @cached_property
    def subtree_sizes(self) -> np.ndarray:
        return self.subtree_sums(np.where(self.depth >= 0, 1, 0).astype(np.int64))

    def children(self) -> dict[int, list[int]]:
        found: dict[int, list[int]] = {}
        for v in np.flatnonzero(self.parent >= 0):
            found.setdefault(int(self.parent[v]), []).append(int(v))
        return found

    def frame(self, spark: SparkSession) -> DataFrame:
        rows = [
            (int(v), int(p) if p >= 0 else None, int(d), int(v), False, float(self.x[v]) if self.x is not None else None, float(self.y[v]) if self.y is not None else None)
            for v, (p, d) in enumerate(zip(self.parent, self.depth))
            if d >= 0
        ]
        return spark.createDataFrame(rows, TOPOLOGY)


def star(k: int) -> Topology:
    """Node 0 is the collector's neighbour-less root; all others hang on it."""
    return Topology(np.array([-1] + [0] * (k - 1)))


def chain(k: int) -> Topology:
    return Topology(np.arange(-1, k - 1))


def kary(k: int, fan: int = 2) -> Topology:
    return Topology(np.array([-1] + [(i - 1) // fan for i in range(1, k)]))


def grid(width: int) -> Topology:
    """width x width sensors, root in a corner, first along the row and then along the column."""
    i = np.arange(width * width)
    return Topology(np.where(i == 0, -1, np.where(i % width > 0, i - 1, i - width)), i % width / width, i // width / width)


def from_pairs(pairs, k: int) -> Topology:
    """A topology of (node, parent) pairs; parent None at the root."""
    parent = np.full(k, -2)
    for node, up in pairs:
        parent[node] = -1 if up is None else up
    return Topology(parent)


def breadth_first(edges: np.ndarray, k: int, root: int) -> np.ndarray:
    """Parents of a breadth-first tree over undirected edges; of several possible parents the least number."""
    both = np.concatenate([edges, edges[:, ::-1]]) if len(edges) else np.zeros((0, 2), np.int64)
    both = both[np.lexsort((both[:, 1], both[:, 0]))]
    first = np.searchsorted(both[:, 0], np.arange(k + 1))
    parent = np.full(k, -2)
    parent[root] = -1
    level = np.array([root])
    while len(level):
        pairs = np.concatenate([both[first[v] : first[v + 1]] for v in level])
        pairs = pairs[parent[pairs[:, 1]] == -2]
        pairs = pairs[np.lexsort((pairs[:, 0], pairs[:, 1]))]
        level, at = np.unique(pairs[:, 1], return_index=True)
        parent[level] = pairs[at, 0]
    return parent


def geometric(k: int, degree: float = 12.0, seed: int = 1) -> Topology:
    """k sensors at random in the unit square, joined within a radius that gives ``degree`` neighbours on average,
    a random root, and the breadth-first tree. Sensors out of reach are orphans, reported and without data."""
    rng = np.random.default_rng(seed)
    return among(rng.random((k, 2)), int(rng.integers(k)), degree)


def among(spots: np.ndarray, root: int, degree: float = 12.0) -> Topology:
    """The breadth-first tree from ``root`` over given spots of the unit square, joined as in ``geometric``."""
    k = len(spots)
    radius = float(np.sqrt(degree / (np.pi * k)))
    cells = max(1, int(1 / radius))
    cell = np.minimum((spots * cells).astype(np.int64), cells - 1)
    code = cell[:, 0] * cells + cell[:, 1]
    order = np.argsort(code, kind="stable")
    start = np.searchsorted(code[order], np.arange(cells * cells + 1))
    found = []
    for dx, dy in ((0, 0), (0, 1), (1, -1), (1, 0), (1, 1)):
        nx, ny = cell[:, 0] + dx, cell[:, 1] + dy
        inside = np.flatnonzero((nx < cells) & (ny >= 0) & (ny < cells))
        there = nx[inside] * cells + ny[inside]
        counts = start[there + 1] - start[there]
        a = np.repeat(inside, counts)
        offset = np.arange(len(a)) - np.repeat(np.cumsum(counts) - counts, counts)
        b = order[np.repeat(start[there], counts) + offset]
        near = (((spots[a] - spots[b]) ** 2).sum(axis=1) <= radius * radius) & ((a < b) if (dx, dy) == (0, 0) else True)
        found.append(np.column_stack([a[near], b[near]]))
    edges = np.concatenate(found)
    return Topology(breadth_first(edges, k, root), spots[:, 0], spots[:, 1])


def splits(df: DataFrame, fan_in: int) -> Topology:
    """The input splits of a table as a tree of the given fan-in, split 0 at its root; node numbers are those that
    ``tables.by_split`` gives to the rows of the same plan."""
    return kary(max(1, df.rdd.getNumPartitions()), fan_in)


# -- the same in Spark -----------------------------------------------------------------------------------------


def positions(spark: SparkSession, k: int, seed: int = 1) -> DataFrame:
    """(node, x, y) in the unit square from hashes, for joins that other engines repeat."""
    ids = spark.range(k).select(F.col("id").alias("node"))
    return ids.select("node", (uniform32(F.col("node"), seed) / F.lit(float(SPAN))).alias("x"), (uniform32(F.col("node"), seed + 1) / F.lit(float(SPAN))).alias("y"))


def spots_of(keys: DataFrame, *more: str, seed: int = 1) -> DataFrame:
    """(node, x, y): a place in the unit square for every ``node`` of a table, as ``positions`` gives to numbers; and
    ``more`` columns."""
    place = lambda i: uniform32(F.col("node"), seed + i) / F.lit(float(SPAN))
    return keys.select("node", place(0).alias("x"), place(1).alias("y"), *more)


def radio_neighbours(spots: DataFrame, radius: float) -> DataFrame:
    """(a, b), a < b, of nodes within the radius: an equi-join on grid cells, never all pairs."""
    cell = lambda c: F.floor(F.col(c) / F.lit(radius)).cast("long")
    left = spots.select(F.col("node").alias("a"), F.col("x").alias("xa"), F.col("y").alias("ya"), cell("x").alias("cx"), cell("y").alias("cy"))
    near = F.explode(F.sequence(F.lit(-1), F.lit(1)))
    right = spots.select(F.col("node").alias("b"), F.col("x").alias("xb"), F.col("y").alias("yb"), cell("x").alias("bx"), cell("y").alias("by"))
    right = right.withColumn("dx", near).withColumn("dy", near).withColumns({"cx": F.col("bx") + F.col("dx"), "cy": F.col("by") + F.col("dy")})
    dx, dy = F.col("xa") - F.col("xb"), F.col("ya") - F.col("yb")
    return left.join(right, ["cx", "cy"]).where((F.col("a") < F.col("b")) & (dx * dx + dy * dy <= F.lit(radius * radius))).select("a", "b")


def hierarchy(spark: SparkSession, region: DataFrame, nation: DataFrame, supplier: DataFrame) -> DataFrame:
    """base -> regions -> nations -> suppliers as (node, parent, depth, kind): node numbers are 0 for the base,
    1000000 + region, 2000000 + nation, 3000000 + supplier."""
    base = spark.range(1).select(F.lit(0).cast("long").alias("node"), F.lit(None).cast("long").alias("parent"), F.lit(0).alias("depth"), F.lit("base").alias("kind"))
    regions = region.select((F.col("r_regionkey") + 1_000_000).cast("long").alias("node"), F.lit(0).cast("long").alias("parent"), F.lit(1).alias("depth"), F.lit("region").alias("kind"))
    nations = nation.select(
        (F.col("n_nationkey") + 2_000_000).cast("long").alias("node"), (F.col("n_regionkey") + 1_000_000).cast("long").alias("parent"), F.lit(2).alias("depth"), F.lit("nation").alias("kind")
    )
    leaves = supplier.select(
        (F.col("s_suppkey") + 3_000_000).cast("long").alias("node"), (F.col("s_nationkey") + 2_000_000).cast("long").alias("parent"), F.lit(3).alias("depth"), F.lit("supplier").alias("kind")
    )
    return base.union(regions).union(nations).union(leaves)


def as_topology(frame: DataFrame) -> tuple[Topology, list[int]]:
    """Arrays of a (node, parent) frame, renumbered from 0, and the original numbers."""
    rows = frame.select("node", "parent").orderBy("node").limit(MAX_NODES + 1).collect()
    names = [r["node"] for r in rows]
    number = {n: i for i, n in enumerate(names)}
    return from_pairs([(number[r["node"]], None if r["parent"] is None else number[r["parent"]]) for r in rows], len(rows)), names


def subtree_sizes(frame: DataFrame, max_depth: int) -> DataFrame:
    """(node, n_below): nodes of every subtree, by closing ancestor links level by level and one count."""
    links = frame.select(F.col("node").alias("low"), F.col("node").alias("top"))
    ups = frame.where("parent is not null").select(F.col("node").alias("top"), "parent")
    closed, step = links, links
    for _ in range(max_depth):
        step = step.join(F.broadcast(ups), "top").select("low", F.col("parent").alias("top"))
        closed = closed.union(step)
    return closed.groupBy(F.col("top").alias("node")).agg(F.count("*").alias("n_below"))
