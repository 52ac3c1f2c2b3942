"""Exact answers and the ideal summary: ground truth for everything else."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from netquantiles.functions.gaps import MAX_BOUNDARIES, boundary_ranks, gap_counts, piece_of, quantile_marks
from netquantiles.operators.ranks import percent_targets


def exact_quantiles(rows: DataFrame, percents=range(1, 100)) -> DataFrame:
    """(grp, phi, target_rank, value): the value with floor(phi n) smaller ones, by numbering all rows of a group."""
    order = Window.partitionBy("grp").orderBy("value", "tie")
    ranked = rows.select("grp", "value", (F.row_number().over(order) - 1).cast("long").alias("target_rank"))
    targets = percent_targets(rows.groupBy("grp").agg(F.count("*").alias("n")), percents)
    return ranked.join(F.broadcast(targets), ["grp", "target_rank"]).select("grp", "phi", "target_rank", "value")


def exact_quantiles_selected(rows: DataFrame, percents=range(1, 100), pieces: int = 1000) -> DataFrame:
    """The same without numbering everything: approximate marks cut the values into pieces, pieces are counted, and
    only those that hold a target are numbered, spread over as many tasks. For ungrouped data of any size."""
    placed = rows.select("grp", "value", "tie").withColumn("piece", piece_of(F.col("grp"), F.col("value"), quantile_marks(rows, pieces)))
    counts = placed.groupBy("grp", "piece").agg(F.count("*").alias("n"))
    ahead = Window.partitionBy("grp").orderBy("piece").rowsBetween(Window.unboundedPreceding, -1)
    spans = counts.withColumn("first", F.coalesce(F.sum("n").over(ahead), F.lit(0)))
    targets = percent_targets(counts.groupBy("grp").agg(F.sum("n").alias("n")), percents)
    wanted = spans.join(F.broadcast(targets), "grp").where("target_rank >= first and target_rank < first + n").select("grp", "piece", "first", "phi", "target_rank")
    hit = placed.join(F.broadcast(wanted.select("grp", "piece", "first").distinct()), ["grp", "piece"])
    order = Window.partitionBy("grp", "piece").orderBy("value", "tie")
    numbered = hit.withColumn("target_rank", F.col("first") + F.row_number().over(order) - 1)
    return numbered.select("grp", "target_rank", "value").join(F.broadcast(wanted.select("grp", "phi", "target_rank")), ["grp", "target_rank"]).select("grp", "phi", "target_rank", "value")


def exact_value_to_rank(rows: DataFrame, probes: DataFrame) -> DataFrame:
    """(grp, x, rank): values below each probe. Tasks count their rows between the probes; groups and probes are few,
    which ``gap_counts`` checks."""
    asked = sorted({float(r["x"]) for r in probes.select("x").where("x is not null").limit(MAX_BOUNDARIES + 1).collect()})
    groups = [r["grp"] for r in rows.select("grp").distinct().limit(MAX_BOUNDARIES + 1).collect()]
    edges = {g: np.array(asked, float) for g in groups}
    below = boundary_ranks(gap_counts(rows, edges).collect(), edges)
    found = [(g, x, int(n)) for g in groups for x, n in zip(asked, below[g][0])]
    return rows.sparkSession.createDataFrame(found, f"grp {dict(rows.dtypes)['grp']}, x double, rank bigint")


def ideal_summary(rows: DataFrame, eps: float) -> DataFrame:
    """(grp, rank, value): the values at ranks 0, eps n, 2 eps n, ..., the least summary there is."""
    order = Window.partitionBy("grp").orderBy("value", "tie")
    sized = F.count("*").over(Window.partitionBy("grp"))
    step = F.greatest(F.lit(1), F.floor(F.lit(eps) * sized)).cast("long")
    numbered = rows.select("grp", "value", (F.row_number().over(order) - 1).cast("long").alias("rank"), step.alias("step"))
    return numbered.where(F.col("rank") % F.col("step") == 0).select("grp", "rank", "value")


def ideal_quantiles(rows: DataFrame, eps: float, percents=range(1, 100)) -> DataFrame:
    """The kept value with the largest rank not above the target."""
    targets = percent_targets(rows.groupBy("grp").agg(F.count("*").alias("n")), percents)
    kept = ideal_summary(rows, eps)
    met = targets.join(kept, "grp").where(F.col("rank") <= F.col("target_rank"))
    return met.groupBy("grp", "phi", "target_rank").agg(F.max_by("value", "rank").alias("value"))


def simple_aggregates(rows: DataFrame, topology: DataFrame, max_depth: int) -> DataFrame:
    """Decomposable aggregates of every subtree of (node, parent): min, max, sum, count, and average from the last
    two. Rows combine on their own node first; only node aggregates climb the ancestor links."""
    own = rows.groupBy("node").agg(F.min("value").alias("lo"), F.max("value").alias("hi"), F.sum("value").alias("total"), F.count("*").alias("n"))
    links = topology.select(F.col("node").alias("low"), F.col("node").alias("top"))
    ups = topology.where("parent is not null").select(F.col("node").alias("top"), "parent")
    closed, step = links, links
    for _ in range(max_depth):
        step = step.join(F.broadcast(ups), "top").select("low", F.col("parent").alias("top"))
        closed = closed.union(step)
    met = own.join(F.broadcast(closed), own["node"] == closed["low"])
    return met.groupBy(F.col("top").alias("node")).agg(
        F.min("lo").alias("min_value"), F.max("hi").alias("max_value"), F.sum("total").alias("sum_value"), F.sum("n").alias("n_values"), (F.sum("total") / F.sum("n")).alias("avg_value")
    )
