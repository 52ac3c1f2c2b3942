"""Error against communication on a generated network and generated Gaussian integers, as a table.

    python -m netquantiles.workloads.experiment --k 1024 --n 2000000 --eps 0.1 0.03 0.01
"""

from __future__ import annotations

import argparse
import itertools

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from netquantiles.operators.accuracy import savings_at_error, slack
from netquantiles.sources import topology as T
from netquantiles.sources.tables import by_value, gaussian_integers
from netquantiles.workloads.grid import SERIES, run_grid


def gaussian_network(spark: SparkSession, k: int, n: int, seed: int = 1, placement: str = "hashed") -> tuple[DataFrame, T.Topology]:
    """n Gaussian integers spread over the reached nodes of a random geometric network.

    Placement is "hashed", or "by_value": nodes in strips of the field, from one side to the other, hold similar values.
    """
    topo = T.geometric(k, seed=seed)
    alive = [int(v) for v in np.flatnonzero(topo.depth >= 0)]
    rows = gaussian_integers(spark, n, len(alive), seed)
    if placement == "by_value":
        alive.sort(key=lambda v: round(topo.x[v] * 8) + topo.y[v] / 10)
        rows = by_value(rows, "value", F.col("tie"), len(alive))
    table = spark.createDataFrame([(i, v) for i, v in enumerate(alive)], "slot bigint, at bigint")
    return rows.join(F.broadcast(table), F.col("node") == F.col("slot")).select("grp", F.col("at").alias("node"), "value", "tie"), topo


def main() -> None:
    args = argparse.ArgumentParser(description=__doc__)
    args.add_argument("--k", type=int, nargs="+", default=[1024])
    args.add_argument("--n", type=int, default=2_000_000)
    args.add_argument("--eps", type=float, nargs="+", default=[0.1, 0.03, 0.01])
    args.add_argument("--placement", nargs="+", default=["hashed"], choices=["hashed", "by_value"])
    args.add_argument("--seeds", type=int, nargs="+", default=[42])
    args.add_argument("--methods", nargs="+", default=list(SERIES))
    args.add_argument("--master", default="local[8]")
    given = args.parse_args()
    spark = SparkSession.builder.master(given.master).config("spark.sql.shuffle.partitions", "16").config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    runs = None
    for k, placement, seed in itertools.product(given.k, given.placement, given.seeds):
        rows, topo = gaussian_network(spark, k, given.n, placement=placement)
        one = run_grid(rows, topo, given.eps, f"gaussian, {placement}", 1 << 32, methods=given.methods, seed=seed)
        one.show(200, False)
        runs = one if runs is None else runs.union(one)
    runs = runs.persist()
    means = [F.round(F.avg(c), 4).alias(c) for c in ("total_bytes", "max_node_bytes", "avg_error", "max_error", "seconds")]
    runs.groupBy("data", "k", "h", "eps", "method").agg(*means).orderBy("data", "k", "eps", "method").show(200, False)
    savings_at_error(runs).orderBy("k", "method", "eps", "other").show(200, False)
    slack(runs).orderBy("k", "method").show(50, False)


if __name__ == "__main__":
    main()
