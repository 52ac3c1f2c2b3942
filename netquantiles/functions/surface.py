"""SQL text entry, a grouped sample aggregate, and table functions."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netquantiles.functions.uniform import uniform01
from netquantiles.operators.flat import Summary, flat_summary
from netquantiles.plans.rates import Plan
from netquantiles.sources.tables import readings


def quantiles_sql(spark: SparkSession, sql: str, value: str, node: str, tie: str, eps: float, percents=range(1, 100), grp: str | None = None) -> DataFrame:
    """Approximate percentiles of any SELECT, its columns named as value, node, tie and group."""
    rows = readings(spark.sql(sql), F.col(value), F.col(node), F.col(tie), None if grp is None else F.col(grp))
    return flat_summary(rows, Plan(eps)).quantiles(percents)


def register_views(summary: Summary, ledger: DataFrame | None = None, prefix: str = "nq") -> None:
    """``{prefix}_entries``, ``{prefix}_totals`` and, if given, ``{prefix}_ledger`` as temporary views."""
    summary.entries.createOrReplaceTempView(f"{prefix}_entries")
    summary.totals.createOrReplaceTempView(f"{prefix}_totals")
    if ledger is not None:
        ledger.createOrReplaceTempView(f"{prefix}_ledger")


def sample_quantile_agg(percents=(25, 50, 75)):
    """A grouped aggregate for small groups: the values at ranks floor(q n / 100) of a group."""
    wanted = tuple(percents)

    @F.pandas_udf("array<double>")
    def agg(values: pd.Series) -> list:
        v = np.sort(values.dropna().to_numpy())
        return [float(v[min(len(v) - 1, q * len(v) // 100)]) for q in wanted] if len(v) else []

    return agg


def register_functions(spark: SparkSession) -> None:
    """Table functions ``routing_tree(k, degree, seed)``, ``dyadic_ranges(value, levels)`` and
    ``summary_quantiles(TABLE(entries with n) PARTITION BY grp)`` for SQL, and the function ``uniform01(tie)`` of seed 42."""

    @F.udtf(returnType="node bigint, parent bigint, depth int")
    class RoutingTree:
        def eval(self, k: int, degree: float, seed: int):
            from netquantiles.sources.topology import geometric

            topo = geometric(k, float(degree), seed)
            for v, (p, d) in enumerate(zip(topo.parent, topo.depth)):
                if d >= 0:
                    yield v, (int(p) if p >= 0 else None), int(d)

    @F.udtf(returnType="lvl int, pos bigint")
    class DyadicRanges:
        def eval(self, value: int, levels: int):
            for lvl in range(levels + 1):
                yield lvl, value >> (levels - lvl)

    @F.udtf(returnType="grp string, phi int, target_rank bigint, value double, rank_est double")
    class SummaryQuantiles:
        def __init__(self):
            self.rows = []

        def eval(self, row):
            self.rows.append((row["grp"], row["n"], row["sample_id"], row["n_ground"], row["p"], row["value"], row["tie"], row["rhat"], row["u"]))

        def terminate(self):
            from netquantiles.operators.merge import Sample, swept

            if not self.rows:
                return
            grp, n, frame = self.rows[0][0], self.rows[0][1], pd.DataFrame(self.rows, columns=["grp", "n", "at", "ground", "p", "value", "tie", "rank", "u"])
            parts = frame.sort_values(["value", "tie"]).groupby("at")
            value, estimate = swept([Sample(int(g["ground"].iloc[0]), float(g["p"].iloc[0]), *(g[c].to_numpy() for c in ("value", "tie", "rank", "u")), name=int(at)) for at, g in parts])
            estimate = np.round(estimate, 6)
            for q in range(1, 100):
                target = q * n // 100
                i = int(np.argmin(np.abs(estimate - target)))
                yield grp, q, target, float(value[i]), float(estimate[i])

    spark.udtf.register("summary_quantiles", SummaryQuantiles)
    spark.udtf.register("routing_tree", RoutingTree)
    spark.udtf.register("dyadic_ranges", DyadicRanges)
    spark.udf.register("uniform01", uniform01(42))
