"""The flat method: every node one hop below the collector."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from netquantiles.functions.gaps import entry_positions
from netquantiles.functions.uniform import threshold, uniform32
from netquantiles.operators import ranks
from netquantiles.plans.rates import Plan, node_rates, node_sizes

#: Entries that the driver collects and broadcasts, or that one task merges. Beyond, windows and planned merges run.
MAX_ENTRIES = 500_000


@dataclass(frozen=True)
class Summary:
    """What the collector holds: drawn entries, and n per group. Query it as often as wanted; it is small."""

    entries: DataFrame
    totals: DataFrame

    def quantiles(self, percents=range(1, 100)) -> DataFrame:
        return ranks.quantiles(self.entries, self.totals, percents)

    percentiles99 = quantiles

    def value_to_rank(self, probes: DataFrame) -> DataFrame:
        return ranks.value_to_rank(self.entries, probes)

    def entry_ranks(self) -> DataFrame:
        return ranks.sweep(self.entries)

    def histogram(self, buckets: int) -> DataFrame:
        return ranks.equi_depth_histogram(self.entries, self.totals, buckets)


def draw(rows: DataFrame, rates: DataFrame, plan: Plan) -> DataFrame:
    """Rows kept with their node's rate: a hash filter, so another run or partitioning keeps the same rows."""
    cut = rates.select("grp", "node", "n_node", "p", threshold(F.col("p")).alias("cut"))
    hashed = rows.withColumn("u", uniform32(F.col("tie"), plan.seed, plan.fast_hash))
    return hashed.join(F.broadcast(cut), ["grp", "node"]).where(F.col("u") < F.col("cut")).drop("cut")


def window_ranks(rows: DataFrame, drawn: DataFrame, key: str = "node") -> DataFrame:
    """Exact local ranks by numbering every row of a node: the whole data is shuffled by node and sorted."""
    order = Window.partitionBy("grp", key).orderBy("value", "tie")
    numbered = rows.select("grp", key, "value", "tie", (F.row_number().over(order) - 1).alias("rank"))
    return drawn.join(numbered, ["grp", key, "value", "tie"])


def bucket_ranks(rows: DataFrame, drawn: DataFrame, key: str = "node") -> DataFrame:
    """Exact local ranks without sorting or shuffling the data.

    The drawn entries, about sqrt(k)/eps of them, are broadcast if no more than ``MAX_ENTRIES`` (else the window
    form runs); every task counts its rows in their gaps, ties included, and sums of gaps give ranks.
    """
    keyed = lambda df: df.withColumn("at", F.concat_ws("\x1f", "grp", F.col(key).cast("string")))
    entries = keyed(drawn).select("at", F.col("value").cast("double"), "tie").limit(MAX_ENTRIES + 1).collect()
    if len(entries) > MAX_ENTRIES:
        return window_ranks(rows, drawn, key)
    found = entry_positions(keyed(rows), [tuple(r) for r in entries], "at")
    tie = dict(drawn.dtypes)["tie"]
    ranks_of = drawn.sparkSession.createDataFrame(list(dict.fromkeys(found)), f"at string, v double, t {tie}, rank bigint")
    marked = keyed(drawn).withColumns({"v": F.col("value").cast("double"), "t": F.col("tie")})
    return marked.join(ranks_of, ["at", "v", "t"]).drop("at", "v", "t")


def split_ranks(rows: DataFrame, plan: Plan, p: float) -> DataFrame:
    """Draw and rank in one pass where a node is an input split: sort inside each partition, no exchange.

    Returns entries; the sample of a split is named by the least tie it holds, which does not depend on its number.
    """
    import pyarrow as pa

    cut = int(p * (1 << 32))

    def rank(batches):
        tables = [pa.Table.from_batches([b]) for b in batches if b.num_rows]
        if not tables:
            return
        table = pa.concat_tables(tables).sort_by([("value", "ascending"), ("tie", "ascending")])
        n, ties = table.num_rows, table.column("tie").to_numpy()
        keep = np.flatnonzero(table.column("u").to_numpy() < cut)
        picked = table.take(pa.array(keep))
        yield pa.RecordBatch.from_arrays(
            [picked.column("grp").combine_chunks(), pa.array(np.full(len(keep), ties.min())), pa.array(np.full(len(keep), n)), pa.array(np.full(len(keep), p)),
             picked.column("value").combine_chunks(), picked.column("tie").combine_chunks(), pa.array(keep.astype(float)), picked.column("u").combine_chunks()],
            names=["grp", "sample_id", "n_ground", "p", "value", "tie", "rhat", "u"])

    hashed = rows.withColumn("u", uniform32(F.col("tie"), plan.seed, plan.fast_hash)).select("grp", "value", "tie", "u")
    return hashed.mapInArrow(rank, "grp string, sample_id bigint, n_ground bigint, p double, value double, tie bigint, rhat double, u bigint")


def local_entries(rows: DataFrame, rates: DataFrame, plan: Plan, strategy: str = "bucket") -> DataFrame:
    """Initial samples as entries, one sample per node."""
    drawn = draw(rows, rates, plan)
    ranked = {"window": window_ranks, "bucket": bucket_ranks}[strategy](rows, drawn)
    return ranked.select(
        "grp", F.col("node").alias("sample_id"), F.col("n_node").alias("n_ground"), "p", "value", "tie", F.col("rank").cast("double").alias("rhat"), "u"
    )


def flat_summary(rows: DataFrame, plan: Plan, strategy: str = "bucket", rates: DataFrame | None = None) -> Summary:
    """Rates, draw, local ranks. The only shuffles are of counts, unless ``strategy="window"`` sorts every row by node."""
    sizes = node_sizes(rows)
    rates = node_rates(sizes, plan) if rates is None else rates
    totals = sizes.groupBy("grp").agg(F.sum("n_node").alias("n"), F.count("*").alias("k"))
    return Summary(local_entries(rows, rates, plan, strategy), totals)
