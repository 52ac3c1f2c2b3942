"""Streaming queries, run over all available files and compared with batch answers."""

from __future__ import annotations

from pyspark.sql import functions as F

from netquantiles.plans.rates import Plan
from netquantiles.queries.registry import query
from netquantiles.sources.tables import load, shared_folder
from netquantiles.streaming.periodic import batch_periods, event_stream, run_available, run_batches, run_counted, stream_samples, stream_summary, summary_state, window_answers


#: Files of one write may come in any order, so rows may be as late as the whole span.
LATE = "40 days"


#: Exact percentiles of every day.
_DAYS_SQL = """WITH numbered AS (SELECT date_trunc('day', ts)::TIMESTAMP AS start, value, row_number() OVER (PARTITION BY date_trunc('day', ts) ORDER BY value, event_id) - 1 AS pos,
count(*) OVER (PARTITION BY date_trunc('day', ts)) AS n FROM events) SELECT 'all' AS grp, start, n, phi::INT AS phi, value FROM numbered, {phis} WHERE pos = (phi * n) // 100"""


def _events(spark, sf_dir):
    """events with an instant as ts: the table's timestamps have no zone, and watermarks need one."""
    return load(spark, sf_dir, "events").select(
        F.col("ts").cast("timestamp").alias("ts"), F.lit("all").alias("grp"), "value", F.col("event_id").alias("tie"), "user_id", "event_type"
    )


def _plain(df, *names):
    """Instants back to timestamps without zone, as the table has them."""
    return df.withColumns({n: F.col(n).cast("timestamp_ntz") for n in names or ("start",)})


def _split_events(spark, sf_dir, files: int = 4, mark: bool = True):
    """events as files in time order plus, if asked for, one late mark that closes all windows."""
    folder = shared_folder(spark, "stream")
    events = _events(spark, sf_dir)
    last = events.agg(F.max("ts").alias("ts"))
    events.repartitionByRange(files, "ts").write.parquet(f"{folder}/in")
    if not mark:
        return folder, events.schema
    row = last.select((F.col("ts") + F.expr("interval 100 days")).alias("ts"), F.lit("mark").alias("grp"), F.lit(0.0).alias("value"), F.lit(-1).cast("long").alias("tie"), F.lit(-1).cast("long").alias("user_id"), F.lit("mark").alias("event_type"))
    row.coalesce(1).write.mode("append").parquet(f"{folder}/in")
    return folder, events.schema


@query("stream_tumbling", "SELECT date_trunc('day', ts)::TIMESTAMP AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def stream_tumbling(spark, sf_dir):
    folder, schema = _split_events(spark, sf_dir)
    counted = event_stream(spark, f"{folder}/in", schema).withWatermark("ts", LATE).groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n"), F.sum("value").alias("total"))
    done = run_available(counted.select(F.col("window.start").alias("start"), "event_type", "n", "total"), f"{folder}/out", f"{folder}/state")
    return _plain(done).where("event_type != 'mark'").withColumn("total", F.round("total", 4))


@query("stream_sliding", "SELECT s AS start, count(*) AS n FROM (SELECT ts, unnest(range(0, 4)) AS i FROM events) e, LATERAL (SELECT time_bucket(INTERVAL '6 hours', ts) - i * INTERVAL '6 hours' AS s) GROUP BY s")
def stream_sliding(spark, sf_dir):
    folder, schema = _split_events(spark, sf_dir)
    stream = event_stream(spark, f"{folder}/in", schema).withWatermark("ts", LATE)
    counted = stream.groupBy(F.window("ts", "1 day", "6 hours"), "grp").agg(F.count("*").alias("n"))
    return _plain(run_available(counted.select("grp", F.col("window.start").alias("start"), "n"), f"{folder}/out", f"{folder}/state")).where("grp = 'all'").select("start", "n")


@query("stream_session", """WITH marked AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL '2 hours' THEN 0 ELSE 1 END AS fresh FROM events),
numbered AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, fresh DESC ROWS UNBOUNDED PRECEDING) AS no FROM marked)
SELECT user_id, min(ts)::TIMESTAMP AS start, count(*) AS n FROM numbered GROUP BY user_id, no""")
def stream_session(spark, sf_dir):
    folder, schema = _split_events(spark, sf_dir)
    stream = event_stream(spark, f"{folder}/in", schema).withWatermark("ts", LATE)
    counted = stream.groupBy(F.session_window("ts", "2 hours"), "user_id").agg(F.count("*").alias("n"))
    return _plain(run_available(counted.select("user_id", F.col("session_window.start").alias("start"), "n"), f"{folder}/out", f"{folder}/state")).where("user_id >= 0")


@query("stream_dedup", "SELECT count(*) AS n FROM events")
def stream_dedup(spark, sf_dir):
    folder, schema = _split_events(spark, sf_dir)
    _events(spark, sf_dir).orderBy("tie").limit(500).coalesce(1).write.mode("append").parquet(f"{folder}/in")
    stream = event_stream(spark, f"{folder}/in", schema, 100).withWatermark("ts", LATE).dropDuplicatesWithinWatermark(["tie"])
    return run_available(stream.select("grp", "tie"), f"{folder}/out", f"{folder}/state").where("grp = 'all'").agg(F.count("*").alias("n"))


@query("stream_daily_percentiles", "SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS n, 99::BIGINT AS answers, true AS within FROM events GROUP BY 1")
def stream_daily_percentiles(spark, sf_dir):
    folder, schema = _split_events(spark, sf_dir)
    days = 30  # hints need be right within a constant factor only: values a day, and micro-batches
    plan = Plan(0.05, n=max(1, _events(spark, sf_dir).count() // days), k=4, boost=2.0)
    stream = event_stream(spark, f"{folder}/in", schema).select("ts", "grp", "value", "tie")
    got = run_available(stream_summary(stream, plan, late=LATE), f"{folder}/out", f"{folder}/state").where("grp = 'all'")
    errors = _window_errors(got, _events(spark, sf_dir))
    return errors.select("start", "n", "answers", ((F.col("average") <= 0.05) & (F.col("worst") <= 0.2)).alias("within"))


def _window_errors(got, events):
    """(start, n, answers, average, worst) of windows' answers: how far their ranks lie off, over n."""
    sizes = got.select("start", "n", "phi", F.col("value").alias("answer"))
    ranked = events.select("ts", "value").withColumn("start", F.window("ts", "1 day")["start"]).join(F.broadcast(sizes), "start")
    counted = ranked.groupBy("start", "n", "phi").agg(F.count_if(F.col("value") < F.col("answer")).alias("below"), F.count_if(F.col("value") <= F.col("answer")).alias("upto"))
    target = F.col("phi") * F.col("n") / 100
    error = F.greatest(F.lit(0.0), F.col("below") - target, target - F.col("upto")) / F.col("n")
    return _plain(counted.groupBy("start", "n").agg(F.count("*").alias("answers"), F.avg(error).alias("average"), F.max(error).alias("worst")))


def _split_days(spark, sf_dir, eps, parts):
    """Percentiles of every day, its one group split over ``parts`` by key."""
    folder, schema = _split_events(spark, sf_dir)
    plan = Plan(eps, n=max(1, _events(spark, sf_dir).count() // 30), k=4 * parts, boost=2.0)
    stream = event_stream(spark, f"{folder}/in", schema).select("ts", "grp", "value", "tie")
    held = run_available(stream_samples(stream, plan, parts, late=LATE), f"{folder}/out", f"{folder}/state")
    return window_answers(held).where("grp = 'all'")


@query("stream_split_percentiles", "SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS n, 99::BIGINT AS answers, true AS within FROM events GROUP BY 1")
def stream_split_percentiles(spark, sf_dir):
    """Every day's answers are within 2 eps, and on average within eps."""
    errors = _window_errors(_split_days(spark, sf_dir, 0.05, 4), _events(spark, sf_dir))
    return errors.select("start", "n", "answers", ((F.col("average") <= 0.05) & (F.col("worst") <= 0.1)).alias("within"))


@query("stream_split_at_full_rate", _DAYS_SQL.format(phis="range(1, 100) t(phi)"))
def stream_split_at_full_rate(spark, sf_dir):
    """Where eps asks for every value, the parts of a window together give its exact percentiles."""
    return _plain(_split_days(spark, sf_dir, 1e-7, 3))


@query("stream_batch_twin", _DAYS_SQL.format(phis="(VALUES (25), (50), (75)) t(phi)"))
def stream_batch_twin(spark, sf_dir):
    events = _events(spark, sf_dir).select("ts", "grp", "value", "tie")
    return _plain(batch_periods(events, percents=(25, 50, 75)))


def _daily(spark, sf_dir, folder, schema, eps: float = 0.05):
    """The stream of daily summaries over a folder's files; its hints need be right within a constant factor only."""
    plan = Plan(eps, n=max(1, _events(spark, sf_dir).count() // 30), k=4, boost=2.0)
    return stream_summary(event_stream(spark, f"{folder}/in", schema).select("ts", "grp", "value", "tie"), plan, late=LATE)


@query("stream_late_drop", "SELECT count(*) AS kept, count(*) AS dropped FROM events")
def stream_late_drop(spark, sf_dir):
    """Every event once more after the mark has closed all windows: the second ones are dropped and counted. The engine
    judges lateness by the watermark of one batch before, so a second mark stands between."""
    folder, schema = _split_events(spark, sf_dir)
    spark.read.schema(schema).parquet(f"{folder}/in").where("grp = 'mark'").coalesce(1).write.mode("append").parquet(f"{folder}/in")
    _events(spark, sf_dir).write.mode("append").parquet(f"{folder}/in")
    done, late = run_counted(_daily(spark, sf_dir, folder, schema), f"{folder}/out", f"{folder}/state")
    sizes = done.where("grp = 'all'").select("start", "n").distinct()
    return sizes.agg(F.sum("n").alias("kept"), F.lit(late).cast("long").alias("dropped"))


@query("stream_summary_state", "SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS n, true AS small FROM events GROUP BY 1")
def stream_summary_state(spark, sf_dir):
    """What open windows hold: every row is counted, and no more entries than rows or a few over eps times classes."""
    folder, schema = _split_events(spark, sf_dir, mark=False)
    run_available(_daily(spark, sf_dir, folder, schema), f"{folder}/out", f"{folder}/state")
    held = summary_state(spark, f"{folder}/state")
    return _plain(held.select("start", "n", (F.col("entries") <= F.least(F.col("n"), 4 * (F.col("samples") + 1) / F.lit(0.05))).alias("small")))


@query("stream_foreach_batch", "SELECT date_trunc('day', ts)::TIMESTAMP AS start, count(*) AS n, 99::BIGINT AS answers FROM events GROUP BY 1")
def stream_foreach_batch(spark, sf_dir):
    folder, schema = _split_events(spark, sf_dir)
    done = run_batches(_daily(spark, sf_dir, folder, schema), f"{folder}/out", f"{folder}/state")
    return _plain(done.where("grp = 'all'").groupBy("start", "n").agg(F.count("*").alias("answers")))
