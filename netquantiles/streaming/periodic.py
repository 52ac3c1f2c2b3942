"""Periodic summaries over a stream: one per window and group, from samples that every micro-batch adds.

A micro-batch is a ground set of its own: local ranks inside it are exact, and its sample joins the window's state
by the same merges as in a routing tree. State is O(log k / eps) entries a window and goes when the watermark passes.
"""

from __future__ import annotations

import pickle

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout
from pyspark.sql.window import Window

from netquantiles.functions.uniform import uniform32
from netquantiles.operators.merge import SPAN, Sample, cascade, swept
from netquantiles.plans.rates import Plan

ANSWER = "grp string, start timestamp, n bigint, phi int, value double"
SAMPLES = "grp string, start timestamp, part int, n bigint, p double, value array<double>, tie array<bigint>, rank array<double>"


def answers_from(samples: list[Sample], percents) -> list[tuple[int, int, float]]:
    """(n, phi, value) from samples, by one sweep over their entries."""
    n = sum(s.n for s in samples)
    value, estimate = swept(samples)
    if not len(value):
        return []
    return [(n, q, float(value[np.argmin(np.abs(estimate - q * n // 100))])) for q in percents]


def _samples_of(events: DataFrame, plan: Plan, every: str, late: str, parts: int, schema: str, closed) -> DataFrame:
    """Windows' samples as state by (grp, start, part); ``closed(key, samples)`` gives the rows of a closed window."""
    if plan.n is None or plan.k is None:
        raise ValueError("a stream needs hints for n and k")
    rate = min(1.0, plan.boost * plan.k**0.5 / (plan.eps * plan.n), plan.boost / (plan.eps**2 * plan.n))
    limit = plan.n / plan.k**0.5

    def update(key, frames, state):
        held, names = pickle.loads(state.get[0]) if state.exists else ([], 0)
        if state.hasTimedOut:
            state.remove()
            yield closed(key, held)
            return
        rows = pd.concat(list(frames), ignore_index=True).sort_values(["value", "tie"], kind="stable")
        own = min(1.0, plan.boost / (plan.eps * len(rows))) if len(rows) >= limit else 1.0
        p = min(rate, own)
        keep = np.flatnonzero(rows["u"].to_numpy() < np.floor(p * SPAN))
        value, tie, u = (rows[c].to_numpy()[keep] for c in ("value", "tie", "u"))
        held.append(Sample(len(rows), p, value, tie, keep.astype(float), u, names))
        state.update((pickle.dumps((cascade(held, limit, plan.eps, plan.boost), names + 1)),))
        state.setTimeoutTimestamp(max(int(rows["close"].max().timestamp() * 1000), state.getCurrentWatermarkMs() + 1))

    framed = events.withWatermark("ts", late).withColumn("w", F.window("ts", every))
    part = F.pmod(F.xxhash64("tie"), F.lit(parts)).cast("int") if parts > 1 else F.lit(0)
    rows = framed.select(
        "ts", "grp", F.col("w.start").alias("start"), F.col("w.end").alias("close"), part.alias("part"), "value", "tie", uniform32(F.col("tie"), plan.seed, plan.fast_hash).alias("u")
    )
    return rows.groupBy("grp", "start", "part").applyInPandasWithState(update, schema, "state binary", "append", GroupStateTimeout.EventTimeTimeout)


def stream_summary(events: DataFrame, plan: Plan, every: str = "1 day", late: str = "1 hour", percents=range(1, 100)) -> DataFrame:
    """(grp, start, n, phi, value) of a stream of (ts, grp, value, tie), appended as windows close.

    ``plan.n`` and ``plan.k`` are hints, from the period before: values a window, and micro-batches of it. Later rows
    than the watermark allows are dropped by the engine. All rows that a micro-batch adds to a window and group are
    one task; ``stream_samples`` splits groups too large for that.
    """

    def closed(key, held):
        return pd.DataFrame([(key[0], key[1], *a) for a in answers_from(held, percents)], columns=["grp", "start", "n", "phi", "value"])

    return _samples_of(events, plan, every, late, 1, ANSWER, closed)


def stream_samples(events: DataFrame, plan: Plan, parts: int, every: str = "1 day", late: str = "1 hour") -> DataFrame:
    """``SAMPLES`` of a stream, appended as windows close; ``window_answers`` reads percentiles off them.

    A window and group is split by key into ``parts`` ground sets, each with state and tasks of its own, so that a hot
    group is spread. ``plan.k`` counts them: micro-batches of a window times parts.
    """

    def closed(key, held):
        rows = [(*key, s.n, s.p, s.value.astype(float), s.tie.astype("int64"), s.rank) for s in held]
        return pd.DataFrame(rows, columns=["grp", "start", "part", "n", "p", "value", "tie", "rank"])

    return _samples_of(events, plan, every, late, parts, SAMPLES, closed)


def window_answers(samples: DataFrame, percents=range(1, 100)) -> DataFrame:
    """(grp, start, n, phi, value) from ``SAMPLES``, in batch: one sweep over the parts of a window, whose entries are
    few: O(log k / eps) a part."""

    def answers(key, rows):
        columns = zip(*(rows[c] for c in ("n", "p", "value", "tie", "rank")))
        held = [Sample(n, p, np.asarray(v, float), np.asarray(t, "int64"), np.asarray(r, float), np.zeros(len(v))) for n, p, v, t, r in columns]
        return pd.DataFrame([(*key, *a) for a in answers_from(held, percents)], columns=["grp", "start", "n", "phi", "value"])

    return samples.groupBy("grp", "start").applyInPandas(answers, ANSWER)


def summary_state(spark, checkpoint: str) -> DataFrame:
    """(grp, start, n, samples, entries): what every open window of a ``stream_summary`` holds, from its checkpoint."""

    def opened(frames):
        for frame in frames:
            held = [pickle.loads(s)[0] for s in frame["state"]]
            yield pd.DataFrame({"grp": frame["grp"], "start": frame["start"], "n": [sum(s.n for s in h) for h in held], "samples": [len(h) for h in held], "entries": [sum(len(s) for s in h) for h in held]})

    kept = spark.read.format("statestore").load(checkpoint)
    return kept.select("key.grp", "key.start", F.col("value.groupState.state").alias("state")).mapInPandas(opened, "grp string, start timestamp, n bigint, samples bigint, entries bigint")


def batch_periods(events: DataFrame, every: str = "1 day", percents=range(1, 100)) -> DataFrame:
    """The exact answers of every window, for comparison: (grp, start, n, phi, value)."""
    framed = events.withColumn("start", F.window("ts", every)["start"])
    own = Window.partitionBy("grp", "start").orderBy("value", "tie")
    ranked = framed.withColumns({"at": F.row_number().over(own) - 1, "n": F.count("*").over(Window.partitionBy("grp", "start"))})
    phis = ranked.withColumn("phi", F.explode(F.array(*[F.lit(int(q)) for q in percents])))
    return phis.where(F.col("at") == F.floor(F.col("phi") * F.col("n") / 100)).select("grp", "start", "n", "phi", "value")


def event_stream(spark, folder: str, schema, files_per_batch: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(folder)


def run_available(result: DataFrame, folder: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run a streaming result over all that is there into Parquet and read that back."""
    query = result.writeStream.outputMode(mode).format("parquet").option("path", folder).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return result.sparkSession.read.schema(result.schema).parquet(folder)


def run_counted(result: DataFrame, folder: str, checkpoint: str) -> tuple[DataFrame, int]:
    """As ``run_available``, with the number of rows that came after their watermark and were dropped."""
    query = result.writeStream.outputMode("append").format("parquet").option("path", folder).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    late = sum(op.numRowsDroppedByWatermark for progress in query.recentProgress for op in progress.stateOperators)
    return result.sparkSession.read.schema(result.schema).parquet(folder), late


def run_batches(result: DataFrame, folder: str, checkpoint: str) -> DataFrame:
    """Every micro-batch into a folder of its own, which a repeated batch overwrites: results are there once."""

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{folder}/batch={number}")

    query = result.writeStream.outputMode("append").foreachBatch(write).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    query.awaitTermination()
    return result.sparkSession.read.schema(result.schema).parquet(f"{folder}/batch=*")
