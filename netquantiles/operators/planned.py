"""The tree method for summaries that one task cannot hold: merges planned on the driver, run merge by merge in Spark.

Which samples meet, and at what rate, follows from ground sizes alone. So the cascade is first run on heads (size, rate
and name of a sample), then every level of the planned merges is one sweep over the entries, cut by value.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from netquantiles.operators.cost import Codec
from netquantiles.operators.merge import SPAN, cascade
from netquantiles.operators.ranks import sweep
from netquantiles.plans.rates import Plan
from netquantiles.schema import ENTRIES
from netquantiles.sources.topology import Topology


@dataclass(frozen=True, eq=False)
class Head:
    """A sample without its entries; ``parts`` are the heads it was merged from, ``level`` the merges below it."""

    n: int
    p: float
    name: int
    parts: tuple = ()
    level: int = 0


def united(parts: list[Head], p: float) -> Head:
    return Head(sum(h.n for h in parts), p, min(h.name for h in parts), tuple(parts), 1 + max(h.level for h in parts))


def planned_merges(heads: dict, limit: float, topo: Topology, plan: Plan, merge: bool):
    """(links, held): the heads of every link's message as (node, parent, heads), and those the collector holds."""
    links, held, inbox = [], [], {}
    for v in map(int, topo.bottom_up):
        below = inbox.pop(v, [])
        if v in heads:
            below.append(heads[v])
        if not below:
            continue
        state, up = (cascade(below, limit, plan.eps, plan.boost, united) if merge else below), int(topo.parent[v])
        if up < 0:
            held = state
        else:
            inbox.setdefault(up, []).extend(state)
            links.append((v, up, state))
    return links, held


def planned_tree(entries: DataFrame, rates: DataFrame, limits: dict, topo: Topology, plan: Plan, codec: Codec, merge: bool, method: str) -> tuple[DataFrame, DataFrame]:
    """(entries of the collector, ledger). What reaches the driver are the nodes' sizes and rates. Estimated ranks are
    rounded at their sixth decimal after every merge; whole ones, as at full rate, are exact."""
    spark = entries.sparkSession
    own: dict = {}
    for r in rates.select("grp", "node", "n_node", "p").collect():
        own.setdefault(r["grp"], {})[r["node"]] = Head(r["n_node"], r["p"], r["node"])
    number, steps, messages, kept = {}, {}, [], []

    def named(grp: str, head: Head) -> int:
        if not head.parts:
            return head.name
        if id(head) not in number:
            number[id(head)] = len(topo.parent) + len(number)
            steps.setdefault(head.level, []).extend((grp, named(grp, part), number[id(head)], head.n, head.p) for part in head.parts)
        return number[id(head)]

    plans = {g: planned_merges(heads, limits[g], topo, plan, merge) for g, heads in own.items()}  # keeps the heads, whose ids name them
    for grp, (links, held) in plans.items():
        messages += [(grp, v, up, len(state), named(grp, head)) for v, up, state in links for head in state]
        kept += [(grp, named(grp, head)) for head in held]
    now, counts = entries, [entries.groupBy("grp", "sample_id").agg(F.count("*").alias("n"))]
    for level in sorted(steps):
        bins = spark.createDataFrame(steps[level], "grp string, sample_id bigint, bin bigint, size bigint, rate double")
        placed = now.join(F.broadcast(bins), ["grp", "sample_id"], "left").persist()
        met = placed.where("bin is not null").withColumns({"of": F.col("grp"), "grp": F.col("bin").cast("string")})
        met = sweep(met, two_level=True).where(F.col("u") < F.floor(F.col("rate") * F.lit(SPAN)))
        new = met.select(F.col("of").alias("grp"), F.col("bin").alias("sample_id"), F.col("size").alias("n_ground"), F.col("rate").alias("p"), "value", "tie", F.col("rank_est").alias("rhat"), "u").persist()
        counts.append(new.groupBy("grp", "sample_id").agg(F.count("*").alias("n")))
        now = placed.where("bin is null").select(*now.columns).unionByName(new)
    last = spark.createDataFrame(kept, "grp string, sample_id bigint")
    final = now.join(F.broadcast(last), ["grp", "sample_id"], "left_semi").select(*[c.split()[0] for c in ENTRIES.split(", ")])
    sent = spark.createDataFrame(messages, "grp string, src bigint, dst bigint, samples bigint, sample_id bigint")
    items = sent.join(reduce(DataFrame.unionByName, counts), ["grp", "sample_id"], "left").groupBy("grp", "src", "dst").agg(F.coalesce(F.sum("n"), F.lit(0)).cast("long").alias("items"), F.first("samples").alias("samples"))
    headers = F.greatest(F.lit(1), F.col("samples")) * codec.size_bytes if codec.sizes == "sent" else F.lit(0)
    size = F.col("items") * (codec.value_bytes + codec.rank_bytes) + headers
    return final, items.select("grp", F.lit(method).alias("method"), F.lit("up").alias("phase"), "src", "dst", "items", size.cast("long").alias("bytes"))
