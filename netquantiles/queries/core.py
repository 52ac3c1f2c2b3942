"""Queries of exact answers, the flat method, and the plain baselines."""

from __future__ import annotations

from pyspark.sql import functions as F

from netquantiles.functions.uniform import uniform32
from netquantiles.operators.accuracy import error_report, quantile_errors
from netquantiles.operators.exact import exact_quantiles, exact_quantiles_selected, exact_value_to_rank, ideal_quantiles, ideal_summary
from netquantiles.operators.flat import bucket_ranks, draw, flat_summary, window_ranks
from netquantiles.operators.ranks import sweep
from netquantiles.operators.sample import engine_quantiles, plain_sample_quantiles
from netquantiles.plans.predict import FORMULAS, predict_cost
from netquantiles.plans.rates import Plan, node_rates, node_sizes
from netquantiles.queries.registry import (
    ERRORS_SQL, RANKED_SQL, answers_sql, entries_sql, exact_sql, lineitem_sql, orders_sql, query, rates_sql, u32,
)
from netquantiles.sources.tables import Orders, by_zipf, dropped_readings, lineitem_prices, lineitem_tie, load, readings

ORDERS, PLAN = Orders(), Plan(0.05)
ZIPF_SQL = lineitem_sql(f"least(floor(-log2(1.0::DOUBLE - {u32(chr(39) + '9:' + chr(39) + ' || tie0')} / 4294967296.0::DOUBLE))::BIGINT, 15)").replace(
    "FROM lineitem", "FROM (SELECT *, ('0x' || substr(md5(concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, round(l_extendedprice * 100)::BIGINT, l_quantity::BIGINT, l_returnflag, l_linestatus)), 1, 15))::BIGINT AS tie0 FROM lineitem)"
)
EVENTS_SQL = "SELECT 'all' AS grp, user_id AS node, value, event_id AS tie FROM events"


def events(spark, sf_dir, grp=None):
    return readings(load(spark, sf_dir, "events"), F.col("value"), F.col("user_id"), F.col("event_id"), grp)


def zipf(spark, sf_dir):
    return lineitem_prices(spark, sf_dir, node=by_zipf(lineitem_tie(), 16))


def probes(spark, step: int = 10_000, n: int = 50):
    return spark.range(1, n + 1).select((F.col("id") * step).cast("double").alias("x"))


PROBES_SQL = "probes AS (SELECT (i * 10000)::DOUBLE AS x FROM range(1, 51) t(i))"


@query("exact_percentiles_orders", exact_sql(orders_sql()))
def exact_percentiles_orders(spark, sf_dir):
    return exact_quantiles_selected(ORDERS(spark, sf_dir))


@query("exact_percentiles_events", exact_sql(EVENTS_SQL))
def exact_percentiles_events(spark, sf_dir):
    return exact_quantiles_selected(events(spark, sf_dir))


@query("exact_percentiles_lineitem_price", exact_sql(lineitem_sql()))
def exact_percentiles_lineitem_price(spark, sf_dir):
    return exact_quantiles_selected(lineitem_prices(spark, sf_dir))


@query("exact_percentiles_by_flag", exact_sql(lineitem_sql(grp="l_returnflag")))
def exact_percentiles_by_flag(spark, sf_dir):
    return exact_quantiles(lineitem_prices(spark, sf_dir, grp=F.col("l_returnflag")))


@query("exact_percentiles_quantity_ties", exact_sql("SELECT 'all' AS grp, l_suppkey AS node, l_quantity AS value, l_orderkey AS tie FROM lineitem"))
def exact_percentiles_quantity_ties(spark, sf_dir):
    return exact_quantiles_selected(readings(load(spark, sf_dir, "lineitem"), F.col("l_quantity"), F.col("l_suppkey"), F.col("l_orderkey")))


@query("exact_value_to_rank", f"WITH {PROBES_SQL} SELECT 'all' AS grp, x, (SELECT count(*) FROM orders WHERE o_totalprice < x) AS rank FROM probes")
def q_exact_value_to_rank(spark, sf_dir):
    return exact_value_to_rank(ORDERS(spark, sf_dir), probes(spark))


@query("exact_node_sizes", "SELECT 'all' AS grp, l_suppkey AS node, count(*) AS n_node FROM lineitem GROUP BY l_suppkey")
def exact_node_sizes(spark, sf_dir):
    return node_sizes(lineitem_prices(spark, sf_dir))


@query("dropped_readings", "SELECT count(*) AS total, count(*) FILTER (WHERE o_totalprice IS NULL OR isnan(o_totalprice)) AS dropped FROM orders")
def q_dropped_readings(spark, sf_dir):
    return dropped_readings(load(spark, sf_dir, "orders"), F.col("o_totalprice"))


def _rounded(rates):
    return rates.withColumn("p", F.round("p", 12))


for _mode in ("balanced", "simple", "auto"):

    @query(f"node_rate_plan_{_mode}", f"WITH {rates_sql(lineitem_sql(), 0.01, mode=_mode)} SELECT grp, node, n_node, n, k, large, round(p, 12) AS p FROM rates")
    def _node_rate_plan(spark, sf_dir, mode=_mode):
        return _rounded(node_rates(node_sizes(lineitem_prices(spark, sf_dir)), Plan(0.01, mode=mode)))


@query("node_rate_plan_zipf", f"WITH {rates_sql(ZIPF_SQL, 0.02)} SELECT grp, node, n_node, n, k, large, round(p, 12) AS p FROM rates")
def node_rate_plan_zipf(spark, sf_dir):
    return _rounded(node_rates(node_sizes(zipf(spark, sf_dir)), Plan(0.02)))


@query("node_rate_plan_boost_hints", f"WITH {rates_sql(orders_sql(), 0.05, boost=2.0)} SELECT grp, node, n_node, 20000::BIGINT AS n, 100::BIGINT AS k, n_node >= 2000.0 AS large, round(least(2.0::DOUBLE * 10 / (0.05::DOUBLE * 20000), 2.0::DOUBLE / (0.05::DOUBLE * 0.05::DOUBLE * 20000)), 12) AS p FROM rates")
def node_rate_plan_boost_hints(spark, sf_dir):
    return _rounded(node_rates(node_sizes(ORDERS(spark, sf_dir)), Plan(0.05, boost=2.0, n=20_000, k=100)))


@query("flat_draw", f"WITH {entries_sql(orders_sql(), 0.05)} SELECT grp, sample_id AS node, value, tie, u FROM entries")
def flat_draw(spark, sf_dir):
    rows = ORDERS(spark, sf_dir)
    return draw(rows, node_rates(node_sizes(rows), PLAN), PLAN).select("grp", "node", "value", "tie", "u")


_LOCAL = f"WITH {entries_sql(orders_sql(), 0.05)} SELECT grp, sample_id AS node, tie, rhat::BIGINT AS rank FROM entries"


@query("flat_local_ranks", _LOCAL)
def flat_local_ranks(spark, sf_dir):
    rows = ORDERS(spark, sf_dir)
    drawn = draw(rows, node_rates(node_sizes(rows), PLAN), PLAN)
    return window_ranks(rows, drawn).select("grp", "node", "tie", F.col("rank").cast("long").alias("rank"))


@query("flat_local_ranks_bucket", _LOCAL)
def flat_local_ranks_bucket(spark, sf_dir):
    rows = ORDERS(spark, sf_dir)
    drawn = draw(rows, node_rates(node_sizes(rows), PLAN), PLAN)
    return bucket_ranks(rows, drawn).select("grp", "node", "tie", F.col("rank").cast("long").alias("rank"))


_ENTRIES = f"WITH {entries_sql(orders_sql(), 0.05)}, {RANKED_SQL} SELECT grp, sample_id, tie, rank_est FROM ranked"


@query("flat_entry_ranks", _ENTRIES)
def flat_entry_ranks(spark, sf_dir):
    return flat_summary(ORDERS(spark, sf_dir), PLAN).entry_ranks().select("grp", "sample_id", "tie", "rank_est")


@query("flat_entry_ranks_two_level", _ENTRIES)
def flat_entry_ranks_two_level(spark, sf_dir):
    return sweep(flat_summary(ORDERS(spark, sf_dir), PLAN).entries, two_level=True, pieces=16).select("grp", "sample_id", "tie", "rank_est")


_V2R = f"""WITH {entries_sql(orders_sql(), 0.05)}, {PROBES_SQL},
per_node AS (SELECT e.grp, x, sample_id, max(rhat) + 1 / any_value(p) AS est FROM probes JOIN entries e ON e.value < x GROUP BY e.grp, x, sample_id),
found AS (SELECT 'all' AS grp, x, round(coalesce(sum(est), 0), 6) AS rank_est FROM probes LEFT JOIN per_node USING (x) GROUP BY x)"""


@query("flat_value_to_rank", f"{_V2R} SELECT grp, x, rank_est FROM found")
def flat_value_to_rank(spark, sf_dir):
    return flat_summary(ORDERS(spark, sf_dir), PLAN).value_to_rank(probes(spark))


@query("flat_rank_error", f"{_V2R} SELECT x, rank_est, (SELECT count(*) FROM orders WHERE o_totalprice < x) AS rank, round(abs(rank_est - (SELECT count(*) FROM orders WHERE o_totalprice < x)) / (SELECT count(*) FROM orders), 6) AS error FROM found")
def flat_rank_error(spark, sf_dir):
    rows = ORDERS(spark, sf_dir)
    summary = flat_summary(rows, PLAN)
    met = summary.value_to_rank(probes(spark)).join(exact_value_to_rank(rows, probes(spark)), ["grp", "x"]).join(F.broadcast(summary.totals), "grp")
    return met.select("x", "rank_est", "rank", F.round(F.abs(F.col("rank_est") - F.col("rank")) / F.col("n"), 6).alias("error"))


def _flat(readings_sql, eps=0.05, **options):
    return f"WITH {entries_sql(readings_sql, eps, **options)}, {RANKED_SQL}, {answers_sql()}"


@query("flat_percentiles_orders", f"{_flat(orders_sql())} SELECT * FROM answers")
def flat_percentiles_orders(spark, sf_dir):
    return flat_summary(ORDERS(spark, sf_dir), PLAN).quantiles()


@query("flat_percentiles_orders_bucket", f"{_flat(orders_sql())} SELECT * FROM answers")
def flat_percentiles_orders_bucket(spark, sf_dir):
    return flat_summary(ORDERS(spark, sf_dir), PLAN, strategy="bucket").quantiles()


@query("flat_percentiles_lineitem", f"{_flat(lineitem_sql(), 0.02)} SELECT * FROM answers")
def flat_percentiles_lineitem(spark, sf_dir):
    return flat_summary(lineitem_prices(spark, sf_dir), Plan(0.02), strategy="bucket").quantiles()


_TIES_SQL = lineitem_sql().replace("round(l_extendedprice * 100) AS value", "l_quantity AS value")


@query("flat_percentiles_quantity_ties", f"{_flat(_TIES_SQL)}, {ERRORS_SQL} SELECT phi, value, error FROM errors")
def flat_percentiles_quantity_ties(spark, sf_dir):
    rows = readings(load(spark, sf_dir, "lineitem"), F.col("l_quantity"), F.col("l_suppkey"), lineitem_tie())
    return quantile_errors(flat_summary(rows, PLAN).quantiles(), rows).select("phi", "value", "error")


@query("flat_percentiles_grouped", f"{_flat(lineitem_sql(grp='l_returnflag'))} SELECT * FROM answers")
def flat_percentiles_grouped(spark, sf_dir):
    return flat_summary(lineitem_prices(spark, sf_dir, grp=F.col("l_returnflag")), PLAN).quantiles()


@query("flat_percentiles_event_types", f"{_flat(EVENTS_SQL.replace(chr(39) + 'all' + chr(39), 'event_type'))} SELECT * FROM answers")
def flat_percentiles_event_types(spark, sf_dir):
    return flat_summary(events(spark, sf_dir, F.col("event_type")), PLAN).quantiles()


@query("flat_percentiles_capped", f"{_flat(ZIPF_SQL)} SELECT * FROM answers")
def flat_percentiles_capped(spark, sf_dir):
    return flat_summary(zipf(spark, sf_dir), PLAN).quantiles()


@query("flat_percentiles_uncapped", f"{_flat(ZIPF_SQL, cap=False)} SELECT * FROM answers")
def flat_percentiles_uncapped(spark, sf_dir):
    return flat_summary(zipf(spark, sf_dir), Plan(0.05, cap=False)).quantiles()


_CAP = f"""WITH a AS (WITH {entries_sql(ZIPF_SQL, 0.05, mode='balanced')} SELECT sample_id, count(*) AS items FROM entries GROUP BY sample_id),
b AS (WITH {entries_sql(ZIPF_SQL, 0.05, mode='balanced', cap=False)} SELECT sample_id, count(*) AS items FROM entries GROUP BY sample_id)
SELECT 'capped' AS variant, sum(items)::BIGINT AS total_items, max(items) AS max_items FROM a UNION ALL SELECT 'uncapped', sum(items)::BIGINT, max(items) FROM b"""


@query("flat_big_node_cap", _CAP)
def flat_big_node_cap(spark, sf_dir):
    rows, out = zipf(spark, sf_dir), None
    for name, cap in (("capped", True), ("uncapped", False)):
        plan = Plan(0.05, mode="balanced", cap=cap)
        sent = draw(rows, node_rates(node_sizes(rows), plan), plan).groupBy("node").agg(F.count("*").alias("items"))
        one = sent.agg(F.sum("items").alias("total_items"), F.max("items").alias("max_items")).select(F.lit(name).alias("variant"), "total_items", "max_items")
        out = one if out is None else out.union(one)
    return out


_HIST = f"""WITH {entries_sql(orders_sql(), 0.05)}, {RANKED_SQL}, {answers_sql('range(0, 20)', '(phi * n) // 20')}
SELECT grp, phi AS bucket, value AS low, lead(value) OVER (PARTITION BY grp ORDER BY phi) AS high,
       coalesce(lead(target_rank) OVER (PARTITION BY grp ORDER BY phi), n) - target_rank AS n_est FROM answers JOIN totals USING (grp)"""


@query("flat_equidepth_histogram", _HIST)
def flat_equidepth_histogram(spark, sf_dir):
    return flat_summary(ORDERS(spark, sf_dir), PLAN).histogram(20)


@query("flat_quantile_errors", f"{_flat(orders_sql())}, {ERRORS_SQL} SELECT * FROM errors")
def flat_quantile_errors(spark, sf_dir):
    rows = ORDERS(spark, sf_dir)
    return quantile_errors(flat_summary(rows, PLAN).quantiles(), rows)


_REPORT = "SELECT grp, count(*) AS n_answers, round(avg(error), 6) AS avg_error, round(max(error), 6) AS max_error FROM errors GROUP BY grp"


@query("flat_error_report", f"{_flat(orders_sql())}, {ERRORS_SQL} {_REPORT}")
def flat_error_report(spark, sf_dir):
    rows = ORDERS(spark, sf_dir)
    return error_report(flat_summary(rows, PLAN).quantiles(), rows)


# Moments of the estimator over many nodes: blocks of 200 consecutive orders, rate 0.05, one probe.
_P, _PROBE = 0.05, 250_000
_MOMENTS = f"""WITH base AS (SELECT o_orderkey // 200 AS node, o_totalprice AS v, o_orderkey AS tie, {u32("'42:' || o_orderkey")} AS u FROM orders WHERE o_totalprice IS NOT NULL AND NOT isnan(o_totalprice)),
numbered AS (SELECT *, row_number() OVER (PARTITION BY node ORDER BY v, tie) - 1 AS rank FROM base),
est AS (SELECT node, count(*) FILTER (WHERE v < {_PROBE}) AS true_rank, coalesce(max(rank) FILTER (WHERE u < floor({_P}::DOUBLE * 4294967296.0::DOUBLE) AND v < {_PROBE}) + 1 / {_P}::DOUBLE, 0) AS est FROM numbered GROUP BY node)
SELECT count(*) AS nodes, round(avg(est - true_rank), 6) AS bias, round(avg((est - true_rank) * (est - true_rank)), 4) AS variance, round(avg((1 - pow(0.95::DOUBLE, true_rank)) * 0.95::DOUBLE / 0.0025::DOUBLE), 4) AS predicted FROM est"""


@query("flat_moment_check", _MOMENTS)
def flat_moment_check(spark, sf_dir):
    tie = F.col("o_orderkey")
    rows = readings(load(spark, sf_dir, "orders"), F.col("o_totalprice"), F.floor(tie / 200), tie)
    rates = node_sizes(rows).withColumn("p", F.lit(_P))
    found = window_ranks(rows, draw(rows, rates, PLAN)).where(F.col("value") < _PROBE).groupBy("node").agg((F.max("rank") + 1 / F.lit(_P)).alias("est"))
    true_ranks = rows.groupBy("node").agg(F.count_if(F.col("value") < _PROBE).alias("true_rank"))
    met = true_ranks.join(found, "node", "left").withColumn("off", F.coalesce("est", F.lit(0.0)) - F.col("true_rank"))
    predicted = (1 - F.pow(F.lit(0.95), F.col("true_rank"))) * 0.95 / 0.0025
    return met.agg(F.count("*").alias("nodes"), F.round(F.avg("off"), 6).alias("bias"), F.round(F.avg(F.col("off") * F.col("off")), 4).alias("variance"), F.round(F.avg(predicted), 4).alias("predicted"))


_COVER = f"{_V2R} SELECT count(*) AS probes, round(avg(CASE WHEN abs(rank_est - (SELECT count(*) FROM orders WHERE o_totalprice < x)) <= 0.05::DOUBLE * (SELECT count(*) FROM orders) THEN 1.0 ELSE 0.0 END), 6) AS within FROM found"


@query("flat_coverage", _COVER)
def flat_coverage(spark, sf_dir):
    errors = flat_rank_error(spark, sf_dir)
    n = load(spark, sf_dir, "orders").agg(F.count("*").alias("n"))
    good = F.when(F.abs(F.col("rank_est") - F.col("rank")) <= 0.05 * F.col("n"), 1.0).otherwise(0.0)
    return errors.crossJoin(F.broadcast(n)).agg(F.count("*").alias("probes"), F.round(F.avg(good), 6).alias("within"))


_PLAIN = f"""WITH readings AS ({orders_sql()}),
sample AS (SELECT grp, value, tie FROM readings, (SELECT least(1.0::DOUBLE, 1.0::DOUBLE / ({0.05 * 0.05!r}::DOUBLE * count(*))) AS p FROM readings) WHERE {u32("'42:' || tie")} < floor(p * 4294967296.0::DOUBLE)::BIGINT),
numbered AS (SELECT grp, value, row_number() OVER (ORDER BY value, tie) - 1 AS target_rank FROM sample),
targets AS (SELECT phi::INT AS phi, (phi * (SELECT count(*) FROM sample)) // 100 AS target_rank FROM range(1, 100) t(phi))
SELECT grp, phi, target_rank, value FROM numbered JOIN targets USING (target_rank)"""


@query("plain_sample_percentiles", _PLAIN)
def plain_sample_percentiles(spark, sf_dir):
    return plain_sample_quantiles(ORDERS(spark, sf_dir), PLAN)


_IDEAL = f"""WITH readings AS ({orders_sql()}),
numbered AS (SELECT grp, value, row_number() OVER (ORDER BY value, tie) - 1 AS rank, greatest(1, floor(0.01::DOUBLE * count(*) OVER ()))::BIGINT AS step FROM readings),
kept AS (SELECT grp, rank, value FROM numbered WHERE rank % step = 0)"""


@query("ideal_summary", f"{_IDEAL} SELECT * FROM kept")
def q_ideal_summary(spark, sf_dir):
    return ideal_summary(ORDERS(spark, sf_dir), 0.01)


@query("ideal_summary_percentiles", f"{_IDEAL} SELECT grp, phi::INT AS phi, target_rank, arg_max(value, rank) AS value FROM kept, (SELECT phi, (phi * (SELECT count(*) FROM readings)) // 100 AS target_rank FROM range(1, 100) t(phi)) WHERE rank <= target_rank GROUP BY grp, phi, target_rank")
def ideal_summary_percentiles(spark, sf_dir):
    return ideal_quantiles(ORDERS(spark, sf_dir), 0.01)


@query("engine_percentile_exact", "SELECT 'all' AS grp, phi::INT AS phi, round(value, 6) AS value FROM (SELECT unnest(range(1, 100)) AS phi, unnest(quantile_cont(o_totalprice, [x / 100.0::DOUBLE for x in range(1, 100)])) AS value FROM orders)")
def engine_percentile_exact(spark, sf_dir):
    return engine_quantiles(ORDERS(spark, sf_dir), "percentile").withColumn("value", F.round("value", 6))


for _kind in ("approx_percentile", "kll"):

    @query(f"engine_{_kind}_errors", "SELECT 99::BIGINT AS n_answers, true AS within")
    def _engine(spark, sf_dir, kind=_kind):
        rows = ORDERS(spark, sf_dir)
        report = error_report(engine_quantiles(rows, kind), rows)
        return report.select("n_answers", (F.col("max_error") <= 0.03).alias("within"))


# Nodes, values and universe of the line items on the natural tree of height 3, at eps 0.01.
@query("cost_table_predicted", """WITH s AS (SELECT count(DISTINCT l_suppkey)::DOUBLE AS k, 3::DOUBLE AS h, count(l_extendedprice)::DOUBLE AS n, ceil(log2(max(round(l_extendedprice * 100)) + 1)) AS bits, 0.01::DOUBLE AS e FROM lineitem),
t AS (
 SELECT 'trie_digest' AS method, k * bits / e AS total, bits / e AS max_node FROM s
 UNION ALL SELECT 'interval_v1', k * log2(n) * log2(n) / e, log2(n) * log2(n) / e FROM s
 UNION ALL SELECT 'interval_v2', k * log2(n) * log2(h / e) / e, log2(n) * log2(h / e) / e FROM s
 UNION ALL SELECT 'interval_v3', k * h / e, h / e FROM s
 UNION ALL SELECT 'clustered', sqrt(k * h) / e, log2(k / h) / e FROM s
 UNION ALL SELECT 'tree', h * sqrt(k) / e, log2(k) / e FROM s
 UNION ALL SELECT 'flat', sqrt(k) / e, 1 / e FROM s
 UNION ALL SELECT 'forward_flat', h * sqrt(k) / e, sqrt(k) / e FROM s
 UNION ALL SELECT 'plain_sample', h / 0.0001::DOUBLE, 1 / 0.0001::DOUBLE FROM s
 UNION ALL SELECT 'simple_aggregate', k, 1 FROM s
 UNION ALL SELECT 'count_n_and_k', k, 1 FROM s
 UNION ALL SELECT 'bound_decomposable', k / e, 1 / e FROM s)
SELECT method, round(total, 4) AS total, round(max_node, 4) AS max_node FROM t""")
def cost_table_predicted(spark, sf_dir):
    cents = F.round(F.col("l_extendedprice") * 100)
    k, n, bits = load(spark, sf_dir, "lineitem").agg(F.count_distinct("l_suppkey"), F.count("l_extendedprice"), F.ceil(F.log2(F.max(cents) + 1))).first()
    rows = [(m, *predict_cost(m, k, 3, n, 2**bits, 0.01)) for m in FORMULAS if m != "tree_auto"]
    return spark.createDataFrame(rows, "method string, total double, max_node double").select("method", F.round("total", 4).alias("total"), F.round("max_node", 4).alias("max_node"))


@query("hash_uniforms", f"SELECT o_orderkey AS tie, {u32(chr(39) + '42:' + chr(39) + ' || o_orderkey')} AS u FROM orders")
def hash_uniforms(spark, sf_dir):
    return load(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("tie"), uniform32(F.col("o_orderkey"), 42).alias("u"))


def _lengths(name, table, grp, value, tie, node, sql_grp, sql_value, sql_tie, sql_node):
    sql = exact_sql(f"SELECT {sql_grp} AS grp, {sql_node} AS node, ({sql_value})::DOUBLE AS value, {sql_tie} AS tie FROM {table} WHERE ({sql_value}) IS NOT NULL")

    @query(name, sql)
    def lengths(spark, sf_dir):
        return exact_quantiles(readings(load(spark, sf_dir, table), value(), node(), tie(), grp()))


_c, _none = F.col, lambda: None
_lengths("documents_length_percentiles", "documents", lambda: _c("lang"), lambda: _c("n_chars"), lambda: _c("doc_id"), lambda: F.lit(0), "lang", "n_chars", "doc_id", "0")
@query("quality_length_percentiles", exact_sql("SELECT quality::VARCHAR AS grp, 0 AS node, n_chars::DOUBLE AS value, doc_id AS tie FROM documents JOIN labels USING (doc_id) WHERE n_chars IS NOT NULL"))
def quality_length_percentiles(spark, sf_dir):
    met = load(spark, sf_dir, "documents").select("doc_id", "n_chars").join(load(spark, sf_dir, "labels"), "doc_id")
    return exact_quantiles(readings(met, F.col("n_chars"), F.lit(0), F.col("doc_id"), F.col("quality")))


_lengths("pages_length_percentiles", "pages", _none, lambda: F.char_length("html"), lambda: _c("page_id"), lambda: F.lit(0), "'all'", "length(html)", "page_id", "0")
_lengths("turn_length_percentiles", "conversations", lambda: _c("role"), lambda: F.char_length("text"), lambda: _c("conv_id") * 1000 + _c("turn"), lambda: F.lit(0), "role", "length(text)", "conv_id * 1000 + turn", "0")
_lengths("benchmark_length_percentiles", "benchmark", _none, lambda: F.char_length("text"), lambda: _c("item_id"), lambda: F.lit(0), "'all'", "length(text)", "item_id", "0")
_lengths("part_price_percentiles", "part", lambda: _c("p_brand"), lambda: _c("p_retailprice"), lambda: _c("p_partkey"), lambda: F.lit(0), "p_brand", "p_retailprice", "p_partkey", "0")
_lengths("supplier_balance_percentiles", "supplier", _none, lambda: _c("s_acctbal"), lambda: _c("s_suppkey"), lambda: F.lit(0), "'all'", "s_acctbal", "s_suppkey", "0")
_lengths("customer_balance_percentiles", "customer", lambda: _c("c_mktsegment"), lambda: _c("c_acctbal"), lambda: _c("c_custkey"), lambda: F.lit(0), "c_mktsegment", "c_acctbal", "c_custkey", "0")
_lengths("json_key_percentiles", "events", lambda: _c("event_type"), lambda: F.get_json_object("props", "$.k"), lambda: _c("event_id"), lambda: F.lit(0), "event_type", "(props::JSON->>'$.k')", "event_id", "0")
_lengths("order_month_percentiles", "orders", lambda: F.date_format("o_orderdate", "yyyy-MM"), lambda: _c("o_totalprice"), lambda: _c("o_orderkey"), lambda: F.lit(0), "strftime(o_orderdate, '%Y-%m')", "o_totalprice", "o_orderkey", "0")
_lengths("embedding_dim_percentiles", "embeddings", lambda: _c("label"), lambda: F.element_at("embedding", 1), lambda: _c("vec_id"), lambda: F.lit(0), "label::VARCHAR", "embedding[1]", "vec_id", "0")
