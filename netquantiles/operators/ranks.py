"""Ranks from samples that carry local ranks: every sample is a step function of the value, and their sum is swept.

Entries are rows (grp, sample_id, n_ground, p, value, tie, rhat, u), one per drawn value; ``rhat`` is its rank in the
ground set of its sample, exact or estimated. Order is (value, tie) throughout, and a predecessor is strict.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from netquantiles.functions.gaps import piece_of, quantile_marks

ORDER = ("value", "tie", "sample_id")


def steps(entries: DataFrame) -> DataFrame:
    """Entries with what each adds to the sum of all step functions: ``rise`` to the ranks, ``bonus`` (1/p, once per
    sample, at its first entry). Rises of exact ranks are whole numbers, so their sums do not depend on order."""
    own = Window.partitionBy("grp", "sample_id").orderBy("value", "tie")
    before = F.lag("rhat").over(own)
    return entries.withColumns({"before": before, "rise": F.col("rhat") - F.coalesce(before, F.lit(0.0)), "bonus": F.when(before.isNull(), 1 / F.col("p")).otherwise(F.lit(0.0))})


def sweep(entries: DataFrame, two_level: bool = False, pieces: int = 64) -> DataFrame:
    """Entries with ``rank_est``, the estimated rank of each in the union of all ground sets.

    The own sample counts with the carried rank, without the 1/p of a predecessor. ``two_level`` replaces the
    running sum of a whole group in one task by sums inside value ranges plus the totals of the ranges before.
    """
    rows = steps(entries)
    if not two_level:
        run = Window.partitionBy("grp").orderBy(*ORDER).rowsBetween(Window.unboundedPreceding, -1)
        summed = rows.withColumns({"ranks": F.coalesce(F.sum("rise").over(run), F.lit(0.0)), "extra": F.coalesce(F.sum("bonus").over(run), F.lit(0.0))})
    else:
        placed = rows.withColumn("piece", piece_of(F.col("grp"), F.col("value"), quantile_marks(entries, pieces)))
        totals = placed.groupBy("grp", "piece").agg(F.sum("rise").alias("all_rise"), F.sum("bonus").alias("all_bonus"))
        ahead = Window.partitionBy("grp").orderBy("piece").rowsBetween(Window.unboundedPreceding, -1)
        offsets = totals.select(
            "grp", "piece", F.coalesce(F.sum("all_rise").over(ahead), F.lit(0.0)).alias("rise0"), F.coalesce(F.sum("all_bonus").over(ahead), F.lit(0.0)).alias("bonus0")
        )
        run = Window.partitionBy("grp", "piece").orderBy(*ORDER).rowsBetween(Window.unboundedPreceding, -1)
        summed = placed.join(F.broadcast(offsets), ["grp", "piece"]).withColumns(
            {"ranks": F.col("rise0") + F.coalesce(F.sum("rise").over(run), F.lit(0.0)), "extra": F.col("bonus0") + F.coalesce(F.sum("bonus").over(run), F.lit(0.0))}
        ).drop("rise0", "bonus0", "piece")
    own = F.coalesce(F.col("before") + 1 / F.col("p"), F.lit(0.0))
    estimate = (F.col("ranks") + F.col("extra")) - own + F.col("rhat")
    return summed.withColumn("rank_est", F.round(estimate, 6)).drop("before", "rise", "bonus", "ranks", "extra")


def value_to_rank(entries: DataFrame, probes: DataFrame) -> DataFrame:
    """(grp, x, rank_est): the estimated number of values below each probe x of ``probes`` (x)."""
    rows = steps(entries).select("grp", F.col("value").alias("at"), F.lit(1).alias("kind"), "rise", "bonus")
    groups = entries.select("grp").distinct()
    asked = groups.crossJoin(F.broadcast(probes.select(F.col("x").cast("double").alias("at")).distinct()))
    asked = asked.select("grp", "at", F.lit(0).alias("kind"), F.lit(0.0).alias("rise"), F.lit(0.0).alias("bonus"))
    run = Window.partitionBy("grp").orderBy("at", "kind").rowsBetween(Window.unboundedPreceding, -1)
    total = F.coalesce(F.sum("rise").over(run), F.lit(0.0)) + F.coalesce(F.sum("bonus").over(run), F.lit(0.0))
    return rows.unionByName(asked).withColumn("rank_est", F.round(total, 6)).where("kind = 0").select("grp", F.col("at").alias("x"), "rank_est")


def rank_to_value(ranked: DataFrame, targets: DataFrame) -> DataFrame:
    """The drawn value whose estimate lies nearest to each target, ties by (value, tie).

    ``targets`` has columns grp, phi, target_rank. Estimates need not grow with the value, so the search runs over
    rows sorted by estimate: each target looks at the last estimate not above it and the first not below it.
    """
    spots = ranked.groupBy("grp", "rank_est").agg(F.min(F.struct("value", "tie")).alias("hit"))
    spots = spots.select("grp", F.col("rank_est").alias("at"), F.lit(1).alias("kind"), F.struct("rank_est", "hit").alias("spot"), F.lit(None).cast("int").alias("phi"))
    asked = targets.select("grp", F.col("target_rank").cast("double").alias("at"), F.lit(0).alias("kind"), F.lit(None).cast(spots.schema["spot"].dataType).alias("spot"), "phi")
    # both look back: a frame that reaches ahead to the end is worked out anew for every row
    up, down = Window.partitionBy("grp").orderBy("at", "kind"), Window.partitionBy("grp").orderBy(F.desc("at"), F.desc("kind"))
    below, above = (F.last("spot", ignorenulls=True).over(order.rowsBetween(Window.unboundedPreceding, -1)) for order in (up, down))
    choice = lambda s: F.when(s.isNotNull(), F.struct(F.abs(s["rank_est"] - F.col("at")).alias("gap"), s["hit"]["value"].alias("value"), s["hit"]["tie"].alias("tie"), s["rank_est"].alias("rank_est")))
    best = spots.unionByName(asked).withColumns({"below": below, "above": above}).where("kind = 0").withColumn("best", F.least(choice(F.col("below")), choice(F.col("above"))))
    return best.select("grp", "phi", F.col("at").cast("long").alias("target_rank"), F.col("best.value").alias("value"), F.col("best.rank_est").alias("rank_est"))


def percent_targets(totals: DataFrame, percents=range(1, 100)) -> DataFrame:
    """(grp, phi, target_rank): floor(phi * n) in whole numbers, phi in percent; ``totals`` has grp and n."""
    phis = F.explode(F.array(*[F.lit(int(q)) for q in percents])).alias("phi")
    return totals.select("grp", "n", phis).select("grp", "phi", F.floor(F.col("phi") * F.col("n") / 100).cast("long").alias("target_rank"))


def quantiles(entries: DataFrame, totals: DataFrame, percents=range(1, 100)) -> DataFrame:
    """(grp, phi, target_rank, value, rank_est) for each percent."""
    return rank_to_value(sweep(entries), percent_targets(totals, percents))


def equi_depth_histogram(entries: DataFrame, totals: DataFrame, buckets: int) -> DataFrame:
    """(grp, bucket, low, high, n_est): boundaries at ranks 0, n/b, 2n/b, ...; the last bucket is open above."""
    at = F.explode(F.sequence(F.lit(0), F.lit(buckets - 1))).alias("phi")
    targets = totals.select("grp", "n", at).select("grp", "phi", F.floor(F.col("phi") * F.col("n") / buckets).cast("long").alias("target_rank"))
    found = rank_to_value(sweep(entries), targets).join(F.broadcast(totals.select("grp", "n")), "grp")
    order = Window.partitionBy("grp").orderBy("phi")
    return found.select(
        "grp", F.col("phi").alias("bucket"), F.col("value").alias("low"), F.lead("value").over(order).alias("high"),
        (F.coalesce(F.lead("target_rank").over(order), F.col("n")) - F.col("target_rank")).alias("n_est"),
    )
