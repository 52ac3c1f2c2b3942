"""Mixing sources to target weights."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from netquantiles.llm.base import checkpointed, word_count

BROADCAST_SOURCES = 50_000
SALTS = 32

#: The weights of the contract, dealt to the sources in code point order, null last, over and over.
WEIGHTS = (3, 1, 2)


def uniform(seed: int, key):
    """A number in [0, 1) from md5 of seed and key: the first eight hex digits over 2^32."""
    digest = F.md5(F.concat(F.lit(f"{seed}:"), key.cast("string")).cast("binary"))
    return F.conv(F.substring(digest, 1, 8), 16, 10).cast("long") / F.lit(float(1 << 32))


def source_rates(sizes: DataFrame, weights=WEIGHTS, share: float = 1.5, limit: int = 2) -> DataFrame:
    """Targets and repetition rates of sources, from one row (source, source_size) each.

    The targets split ``share`` of all sizes by weight; none may pass ``limit`` times its source's size, and what
    is above is shared again by weight among the others. That settles at min(level * weight, limit * size) for one
    level: sources reach their limit in ascending order of limit * size / weight, so running sums find it. The
    windows run over one row per source, never over documents.
    """
    numbered = sizes.withColumn("no", F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1)
    choices = F.array(*[F.lit(int(w)) for w in weights])
    weighted = numbered.withColumn("weight", F.element_at(choices, (F.col("no") % len(weights) + 1).cast("int")))
    order = Window.orderBy((F.col("source_size") / F.col("weight")), "no")
    whole = Window.orderBy().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    level = (F.lit(share) * F.col("all_size") - limit * F.coalesce(F.sum("source_size").over(before), F.lit(0))) / (
        F.col("all_weight") - F.coalesce(F.sum("weight").over(before), F.lit(0))
    )
    levels = (
        weighted.withColumn("all_size", F.sum("source_size").over(whole))
        .withColumn("all_weight", F.sum("weight").over(whole))
        .withColumn("level", level)
        .withColumn("open", F.col("level") * F.col("weight") <= limit * F.col("source_size"))
    )
    settled = levels.withColumn("level", F.min(F.when(F.col("open"), F.struct(F.col("source_size") / F.col("weight"), "no", "level"))).over(whole)["level"])
    target = F.when(F.col("level").isNull(), F.col("source_size") * float(limit)).otherwise(
        F.least(F.col("level") * F.col("weight"), F.col("source_size") * float(limit))
    )
    return settled.select(
        "source", "source_size", target.alias("target"), F.when(F.col("source_size") > 0, target / F.col("source_size")).otherwise(F.lit(0.0)).alias("rate")
    )


def mix_plan(
    df: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights=WEIGHTS,
    share: float = 1.5, limit: int = 2, seed: int = 42,
) -> DataFrame:
    """All columns of ``df`` plus a struct ``mix``: size, source_size, target, rate, copies.

    ``copies`` is floor(rate) plus one more with probability rate - floor(rate), drawn from a hash of seed and id,
    so a second run or a lost executor draws the same. Size is the number of words; a null text has none. Null
    sources form one source, last in order. Rows with a null id draw as the empty id.

    Sizes gather in one row a source. Their number is counted: up to ``BROADCAST_SOURCES`` rates are broadcast, so
    that texts stay where they are; more join over ``SALTS`` copies, so that a large source is spread.
    """
    names = [c for c in df.columns if c != "mix"]
    rows = df.select(
        F.struct(*[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(names)]).alias("row"),
        F.coalesce(F.col(f"`{id_col}`").cast("string"), F.lit("")).alias("id"),
        F.col(f"`{source_col}`").alias("source"),
        word_count(F.col(f"`{text_col}`")).alias("size"),
    )
    counted = df.select(F.col(f"`{source_col}`").alias("source"), word_count(F.col(f"`{text_col}`")).alias("size"))
    sizes = checkpointed(counted.groupBy("source").agg(F.sum("size").alias("source_size")))
    rates = source_rates(sizes, weights, share, limit).withColumnRenamed("source", "of_source")
    same = rows["source"].eqNullSafe(rates["of_source"])
    if sizes.count() <= BROADCAST_SOURCES:
        joined = rows.join(F.broadcast(rates), same, "left")
    else:
        salted = rates.withColumn("of_salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        joined = rows.join(salted, same & (F.pmod(F.xxhash64(rows["id"]), F.lit(SALTS)).cast("int") == salted["of_salt"]), "left")
    whole = F.floor("rate")
    copies = (whole + F.when(uniform(seed, F.col("id")) < F.col("rate") - whole, F.lit(1)).otherwise(F.lit(0))).cast("int")
    out = [F.col(f"row.c{i}").alias(c) for i, c in enumerate(names)]
    return joined.select(*out, F.struct("size", "source_size", "target", "rate", copies.alias("copies")).alias("mix"))


def mix_documents(df: DataFrame, **options) -> DataFrame:
    """The mix itself: every row of ``df`` as many times as ``mix_plan`` says, with the same columns."""
    planned = mix_plan(df, **options)
    names = [f"`{c}`" for c in planned.columns if c != "mix"]
    return planned.where("mix.copies > 0").select(*names, F.explode(F.array_repeat(F.lit(True), F.col("mix.copies"))).alias("mix")).select(*names)
