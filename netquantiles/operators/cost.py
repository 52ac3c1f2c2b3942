"""The ledger of a run: what every link carried, and the measures over it."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Codec:
    """Bytes of a value, a rank (or count) and a sample header. ``sizes``: "sent" counts a header per sample and at
    least one per message; "known" takes ground sizes as metadata, so a node without drawn values is silent."""

    value_bytes: int = 4
    rank_bytes: int = 4
    size_bytes: int = 4
    sizes: str = "known"

    def values(self, items: int) -> int:
        return items * self.value_bytes

    def ranks(self, items: int) -> int:
        return items * self.rank_bytes

    def pairs(self, items: int, samples: int = 0) -> int:
        return items * (self.value_bytes + self.rank_bytes) + (max(1, samples) * self.size_bytes if self.sizes == "sent" else 0)


def measures(ledger: DataFrame) -> DataFrame:
    """(method, total_items, total_bytes, max_node_bytes, max_node_both, phases): sent in all, the most that one
    node sent, and the most that one sent and received. The collector (src -1) is not a node."""
    sent = ledger.groupBy("method", F.col("src").alias("node")).agg(F.sum("bytes").alias("sent"), F.lit(0).cast("long").alias("got"))
    got = ledger.groupBy("method", F.col("dst").alias("node")).agg(F.lit(0).cast("long").alias("sent"), F.sum("bytes").alias("got"))
    most = (
        sent.unionByName(got).where("node >= 0").groupBy("method", "node").agg(F.sum("sent").alias("sent"), F.sum("got").alias("got"))
        .groupBy("method").agg(F.max("sent").alias("max_node_bytes"), F.max(F.col("sent") + F.col("got")).alias("max_node_both"))
    )
    total = ledger.groupBy("method").agg(F.sum("items").alias("total_items"), F.sum("bytes").alias("total_bytes"), F.count_distinct("phase").alias("phases"))
    return total.join(most, "method", "left")


def by_phase(ledger: DataFrame) -> DataFrame:
    return ledger.groupBy("method", "phase").agg(F.sum("items").alias("items"), F.sum("bytes").alias("bytes"), F.count("*").alias("links"))


def setup_ledger(topology: DataFrame, codec: Codec = Codec()) -> DataFrame:
    """What it takes before a quantile run, apart from its own ledger, on a (node, parent) tree.

    Phase ``setup`` cuts the tree: every node tells its parent the size of what is open below it, and hears the name of
    its component. Phase ``discover`` finds n and k: both counts go up, both totals come down. O(k) messages each.
    """
    links = topology.where("parent is not null").select(F.col("node").alias("src"), F.col("parent").alias("dst"))
    steps = F.array(*[F.struct(F.lit(p).alias("phase"), F.lit(up).alias("up"), F.lit(i).cast("long").alias("items")) for p, i in (("setup", 1), ("discover", 2)) for up in (True, False)])
    sent = links.select("src", "dst", F.explode(steps).alias("s")).select("src", "dst", "s.*")
    ends = {"src": F.when(F.col("up"), F.col("src")).otherwise(F.col("dst")), "dst": F.when(F.col("up"), F.col("dst")).otherwise(F.col("src"))}
    return sent.withColumns(ends).select(F.lit("network").alias("method"), "phase", "src", "dst", "items", (F.col("items") * codec.rank_bytes).alias("bytes"))


def silent_nodes(ledger: DataFrame, nodes: DataFrame) -> DataFrame:
    """Nodes that sent no value."""
    talking = ledger.where("items > 0").select(F.col("src").alias("node")).distinct()
    return nodes.select("node").join(talking, "node", "left_anti")


def forward_flat(drawn: DataFrame, topology: DataFrame, codec: Codec = Codec()) -> DataFrame:
    """Ledger totals of the flat method run on a tree without merging: every drawn value hops to the root.

    ``drawn`` has grp and node; returns (grp, items, hops, bytes) with hops = items x depth summed.
    """
    depth = topology.select("node", "depth")
    counted = drawn.groupBy("grp", "node").agg(F.count("*").alias("items")).join(F.broadcast(depth), "node")
    return counted.groupBy("grp").agg(
        F.sum("items").alias("items"), F.sum(F.col("items") * F.col("depth")).alias("hops"),
        (F.sum(F.col("items") * F.col("depth")) * (codec.value_bytes + codec.rank_bytes)).alias("bytes"),
    )
