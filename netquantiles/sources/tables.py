"""Tables and readings: which column is the value, which row sits on which node, and what breaks ties."""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from netquantiles.functions.gaps import piece_of, quantile_marks
from netquantiles.functions.uniform import SPAN, hash_key, uniform32
from netquantiles.schema import EVERY


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def readings(df: DataFrame, value: Column, node: Column, tie: Column, grp: Column | None = None) -> DataFrame:
    """(grp, node, value, tie) of a table; rows whose value is null or NaN are not part of the ground set."""
    number = value.cast("double")
    rows = df.select(
        (F.lit(EVERY) if grp is None else grp.cast("string")).alias("grp"), node.cast("long").alias("node"), number.alias("value"), tie.cast("long").alias("tie")
    )
    return rows.where(F.col("value").isNotNull() & ~F.isnan("value"))


def dropped_readings(df: DataFrame, value: Column) -> DataFrame:
    """(total, dropped): rows in all, and those that ``readings`` leaves out."""
    number = value.cast("double")
    return df.agg(F.count("*").alias("total"), F.count_if(number.isNull() | F.isnan(number)).alias("dropped"))


def lineitem_tie() -> Column:
    """lineitem has no unique key: all of its integer and flag columns, hashed."""
    return hash_key(
        F.col("l_orderkey"), F.col("l_partkey"), F.col("l_suppkey"), F.col("l_linenumber"), F.round(F.col("l_extendedprice") * 100).cast("long"),
        F.col("l_quantity").cast("long"), F.col("l_returnflag"), F.col("l_linestatus"),
    )


# -- deployments: rows to nodes --------------------------------------------------------------------------------


def by_hash(tie: Column, k: int, seed: int = 7) -> Column:
    """Rows spread over k nodes at random, as the synthetic workload does."""
    return F.pmod(uniform32(tie, seed), F.lit(k))


def by_zipf(tie: Column, k: int, seed: int = 9) -> Column:
    """Nodes of halving sizes: node i holds a share of about 2^-(i+1), the last one what is left."""
    u = uniform32(tie, seed) / F.lit(float(SPAN))
    return F.least(F.floor(-F.log2(F.lit(1.0) - u)).cast("long"), F.lit(k - 1))


def by_value(df: DataFrame, value: str, tie: Column, k: int, jitter: float = 0.1, seed: int = 13, cells: int = 1000) -> DataFrame:
    """``df`` with ``node``: nearby nodes hold similar values, as sensors on terrain do.

    The place of a value is its position among ``cells`` quantile marks plus a hashed jitter; positions times k give
    nodes along a line that a topology lays out in space.
    """
    number = F.col(value).cast("double")
    marks = quantile_marks(df.select(F.lit(EVERY).alias("grp"), number.alias("value")), cells)
    place = piece_of(F.lit(EVERY), number, marks) / F.lit(float(cells))
    mixed = place * (1 - jitter) + uniform32(tie, seed) / F.lit(float(SPAN)) * jitter
    return df.withColumn("node", F.least(F.floor(mixed * k), F.lit(k - 1)).cast("long"))


def dealt(df: DataFrame) -> DataFrame:
    """A table dealt over all cores before costly columns are worked out, where it comes from one or few files."""
    return df.repartition(df.sparkSession.sparkContext.defaultParallelism)


def by_split() -> Column:
    """The Spark input split that a row comes from; only for one pass, as splits are not stable between jobs."""
    return F.spark_partition_id().cast("long")


def overlapping(rows: DataFrame, k: int) -> DataFrame:
    """Every reading also on the next node, as areas of sensors overlap; the copies get ties of their own."""
    twice = rows.withColumn("_copy", F.explode(F.array(F.lit(0), F.lit(1))))
    return twice.select("grp", F.pmod(F.col("node") + F.col("_copy"), F.lit(k)).alias("node"), "value", (F.col("tie") * 2 + F.col("_copy")).alias("tie"))


def gaussian_integers(spark: SparkSession, n: int, k: int, seed: int = 42, partitions: int | None = None) -> DataFrame:
    """n normal values scaled to integers in [0, 2^32), spread over k nodes; made in place, never collected."""
    ids = spark.range(0, n, 1, partitions)
    z = F.randn(seed)
    value = F.greatest(F.lit(0.0), F.least(F.lit(float(SPAN - 1)), F.round((z + 6) / 12 * (SPAN - 1))))
    return ids.select(F.lit(EVERY).alias("grp"), F.pmod(F.xxhash64("id"), F.lit(k)).alias("node"), value.alias("value"), F.col("id").alias("tie"))


def gaussian_from_key(tie: Column, seed: int = 42) -> Column:
    """Box-Muller normals of a row's key, scaled to [0, 2^32) and rounded: the same in any engine up to its log."""
    u1 = (uniform32(tie, seed) + 1) / F.lit(float(SPAN + 1))
    u2 = uniform32(tie, seed + 1) / F.lit(float(SPAN))
    z = F.sqrt(-2 * F.log(u1)) * F.cos(u2 * 6.283185307179586)
    return F.greatest(F.lit(0.0), F.least(F.lit(float(SPAN - 1)), F.round((z + 6) / 12 * (SPAN - 1))))


@dataclass(frozen=True)
class Orders:
    """The readings most queries use: order prices on hashed nodes, the order key as tie."""

    k: int = 64

    def __call__(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        tie = F.col("o_orderkey")
        return readings(load(spark, sf_dir, "orders"), F.col("o_totalprice"), by_hash(tie, self.k), tie)


def lineitem_prices(spark: SparkSession, sf_dir: str, node: Column | None = None, grp: Column | None = None) -> DataFrame:
    """Prices in cents with md5 keys, kept: several passes follow. Where keys come straight from many files, reading
    them again is cheaper than keeping them."""
    rows = readings(dealt(load(spark, sf_dir, "lineitem")), F.round(F.col("l_extendedprice") * 100), F.col("l_suppkey") if node is None else node, lineitem_tie(), grp)
    return rows.persist()


def shared_folder(spark, kind: str) -> str:
    """A new folder below the session's ``spark.checkpoint.dir``. A temporary one of this machine stands in only in
    local mode: on a cluster other machines would not see it."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if named is None:
        if spark.sparkContext.master.partition("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        named = tempfile.mkdtemp(prefix="nq-")
    return f"{named.rstrip('/')}/{kind}-{uuid.uuid4().hex}"
