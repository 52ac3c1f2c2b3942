"""Plain random sample without ranks, and Spark's own quantile sketches, as comparators."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from netquantiles.functions.uniform import threshold, uniform32
from netquantiles.operators.ranks import percent_targets
from netquantiles.plans.rates import Plan


def plain_sample(rows: DataFrame, plan: Plan) -> DataFrame:
    """Every value with probability boost / (eps^2 n)."""
    totals = rows.groupBy("grp").agg(F.count("*").alias("n"))
    p = F.least(F.lit(1.0), F.lit(plan.boost) / (F.lit(plan.eps * plan.eps) * F.col("n")))
    hashed = rows.withColumn("u", uniform32(F.col("tie"), plan.seed, plan.fast_hash))
    return hashed.join(F.broadcast(totals.withColumn("p", p)), "grp").where(F.col("u") < threshold(F.col("p")))


def plain_sample_quantiles(rows: DataFrame, plan: Plan, percents=range(1, 100)) -> DataFrame:
    """Quantiles of the sample: its value at rank floor(phi m) of m."""
    sample = plain_sample(rows, plan)
    order = Window.partitionBy("grp").orderBy("value", "tie")
    ranked = sample.select("grp", "value", (F.row_number().over(order) - 1).cast("long").alias("target_rank"))
    targets = percent_targets(sample.groupBy("grp").agg(F.count("*").alias("n")), percents)
    return ranked.join(targets, ["grp", "target_rank"]).select("grp", "phi", "target_rank", "value")


def engine_quantiles(rows: DataFrame, kind: str = "approx_percentile", percents=range(1, 100), accuracy: int = 10_000) -> DataFrame:
    """(grp, phi, value) by a built-in: approx_percentile, kll, or percentile (exact, interpolated)."""
    phis = [q / 100 for q in percents]
    if kind == "approx_percentile":
        found = rows.groupBy("grp").agg(F.percentile_approx("value", F.lit(phis), F.lit(accuracy)).alias("v"))
    elif kind == "percentile":
        found = rows.groupBy("grp").agg(F.percentile("value", F.lit(phis)).alias("v"))
    elif kind == "kll":
        sketch = rows.groupBy("grp").agg(F.kll_sketch_agg_double("value").alias("s"))
        found = sketch.select("grp", F.array(*[F.kll_sketch_get_quantile_double("s", F.lit(q)) for q in phis]).alias("v"))
    else:
        raise ValueError(kind)
    return found.select("grp", F.posexplode("v").alias("i", "value")).select("grp", (F.col("i") + min(percents)).alias("phi"), "value")
