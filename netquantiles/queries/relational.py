"""The relational surroundings of the methods: joins, aggregates, windows, set operations, functions, sources, sinks."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from netquantiles.functions.gaps import MAX_BOUNDARIES, piece_of
from netquantiles.functions.surface import quantiles_sql, register_functions, register_views, sample_quantile_agg
from netquantiles.functions.uniform import uniform01, uniform32
from netquantiles.operators.cost import setup_ledger
from netquantiles.operators.flat import draw, flat_summary
from netquantiles.plans.rates import Plan, node_rates, node_sizes
from netquantiles.queries.registry import RANKED_SQL, answers_sql, entries_sql, lineitem_sql, orders_sql, query, rates_sql, u32
from netquantiles.sources.topology import hierarchy
from netquantiles.sources.tables import Orders, by_hash, lineitem_prices, load, readings, shared_folder

ORDERS = Orders()


def _t(name):
    return lambda spark, sf_dir: load(spark, sf_dir, name)


lineitem, orders, customer, supplier, nation, region, events, part = map(_t, ("lineitem", "orders", "customer", "supplier", "nation", "region", "events", "part"))


@query("scan_projected", "SELECT l_suppkey, l_extendedprice FROM lineitem WHERE l_quantity >= 45")
def scan_projected(spark, sf_dir):
    return lineitem(spark, sf_dir).where("l_quantity >= 45").select("l_suppkey", "l_extendedprice")


@query("csv_roundtrip", "SELECT o_orderkey, o_totalprice FROM orders")
def csv_roundtrip(spark, sf_dir):
    folder = shared_folder(spark, "csv")
    orders(spark, sf_dir).select("o_orderkey", "o_totalprice").write.option("header", True).csv(folder)
    return spark.read.schema("o_orderkey bigint, o_totalprice double").option("header", True).csv(folder)


@query("json_roundtrip", "SELECT s_suppkey, s_name, s_acctbal FROM supplier")
def json_roundtrip(spark, sf_dir):
    folder = shared_folder(spark, "json")
    supplier(spark, sf_dir).select("s_suppkey", "s_name", "s_acctbal").write.json(folder)
    return spark.read.schema("s_suppkey bigint, s_name string, s_acctbal double").json(folder)


@query("orc_roundtrip", "SELECT p_partkey, p_retailprice FROM part")
def orc_roundtrip(spark, sf_dir):
    folder = shared_folder(spark, "orc")
    part(spark, sf_dir).select("p_partkey", "p_retailprice").write.orc(folder)
    return spark.read.orc(folder)


@query("summary_roundtrip", f"WITH {entries_sql(orders_sql(), 0.05)} SELECT sample_id, tie, rhat FROM entries")
def summary_roundtrip(spark, sf_dir):
    folder = shared_folder(spark, "summary")
    entries = flat_summary(ORDERS(spark, sf_dir), Plan(0.05)).entries
    entries.withColumn("period", F.col("sample_id") % 8).write.partitionBy("period").parquet(folder)
    return spark.read.parquet(folder).select("sample_id", "tie", "rhat")


@query("filter_between_prices", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice BETWEEN 100000 AND 200000 AND o_orderpriority IN ('1-URGENT', '2-HIGH')")
def filter_between_prices(spark, sf_dir):
    return orders(spark, sf_dir).where(F.col("o_totalprice").between(100000, 200000) & F.col("o_orderpriority").isin("1-URGENT", "2-HIGH")).select("o_orderkey", "o_totalprice")


@query("filter_like_null_safe", "SELECT c_custkey FROM customer WHERE c_name LIKE '%7' AND c_mktsegment IS NOT DISTINCT FROM 'BUILDING'")
def filter_like_null_safe(spark, sf_dir):
    return customer(spark, sf_dir).where(F.col("c_name").like("%7") & F.col("c_mktsegment").eqNullSafe("BUILDING")).select("c_custkey")


@query("case_bands", "SELECT CASE WHEN o_totalprice < 50000 THEN 'low' WHEN o_totalprice < 250000 THEN 'mid' ELSE 'high' END AS band, count(*) AS n FROM orders GROUP BY 1")
def case_bands(spark, sf_dir):
    band = F.when(F.col("o_totalprice") < 50000, "low").when(F.col("o_totalprice") < 250000, "mid").otherwise("high")
    return orders(spark, sf_dir).groupBy(band.alias("band")).agg(F.count("*").alias("n"))


@query("join_rate_plan", f"WITH {rates_sql(lineitem_sql(), 0.01)} SELECT tie, round(p, 12) AS p FROM readings JOIN rates USING (grp, node)")
def join_rate_plan(spark, sf_dir):
    rows = lineitem_prices(spark, sf_dir)
    rates = node_rates(node_sizes(rows), Plan(0.01)).select("grp", "node", F.round("p", 12).alias("p"))
    return rows.join(F.broadcast(rates), ["grp", "node"]).select("tie", "p")


@query("join_orders_customer", "SELECT c_mktsegment, count(*) AS n, round(sum(o_totalprice), 2) AS total FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def join_orders_customer(spark, sf_dir):
    met = orders(spark, sf_dir).hint("merge").join(customer(spark, sf_dir), F.col("o_custkey") == F.col("c_custkey"))
    return met.groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.round(F.sum("o_totalprice"), 2).alias("total"))


@query("join_shuffle_hash", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def join_shuffle_hash(spark, sf_dir):
    return customer(spark, sf_dir).join(nation(spark, sf_dir).hint("shuffle_hash"), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n"))


@query("probes_below_threshold", "SELECT p.id AS probe, count(*) AS n FROM (SELECT i AS id, i * 25000 AS cut FROM range(1, 11) t(i)) p JOIN orders ON o_totalprice < cut GROUP BY 1")
def probes_below_threshold(spark, sf_dir):
    cuts = spark.range(1, 11).select(F.col("id").alias("probe"), (F.col("id") * 25000).alias("cut"))
    return orders(spark, sf_dir).join(F.broadcast(cuts), F.col("o_totalprice") < F.col("cut")).groupBy("probe").agg(F.count("*").alias("n"))


@query("range_join_price_bands", "SELECT b.lo, count(*) AS n FROM (SELECT i * 10000.0::DOUBLE AS lo, (i + 1) * 10000.0::DOUBLE AS hi FROM range(0, 40) t(i)) b JOIN orders ON o_totalprice >= lo AND o_totalprice < hi GROUP BY 1")
def range_join_price_bands(spark, sf_dir):
    bands = spark.range(40).select(F.col("id").alias("cell"), (F.col("id") * 10000.0).alias("lo"))
    celled = orders(spark, sf_dir).select(F.floor(F.col("o_totalprice") / 10000).alias("cell"))
    return celled.join(F.broadcast(bands), "cell").groupBy("lo").agg(F.count("*").alias("n"))


def predecessors(rows, plan):
    """(tie, before) of every reading: the greatest strictly smaller value of its group that the plan draws, or null.

    The drawn values, about sqrt(k)/eps of them, are broadcast under a size check; nothing else is shuffled.
    """
    drawn = draw(rows, node_rates(node_sizes(rows), plan), plan).select("grp", "value").distinct()
    held = drawn.limit(MAX_BOUNDARIES + 1).collect()
    if len(held) > MAX_BOUNDARIES:
        raise ValueError(f"over {MAX_BOUNDARIES} drawn values are too many to broadcast; ask for a larger eps")
    marks: dict = {}
    for r in held:
        marks.setdefault(r["grp"], []).append(r["value"])
    marks = {g: sorted(v) for g, v in marks.items()}
    ranked = drawn.sparkSession.createDataFrame([(g, i + 1, v) for g, m in marks.items() for i, v in enumerate(m)], "grp string, below int, before double")
    counted = rows.select("grp", "tie", piece_of(F.col("grp"), F.col("value"), marks).alias("below"))
    return counted.join(F.broadcast(ranked), ["grp", "below"], "left").select("tie", "before")


EVENTS_SQL = f"SELECT 'all' AS grp, {u32(chr(39) + '7:' + chr(39) + ' || event_id')} % 64 AS node, value, event_id AS tie FROM events WHERE value IS NOT NULL AND NOT isnan(value)"


@query("asof_predecessor", f"WITH {entries_sql(EVENTS_SQL, 0.05)} SELECT r.tie AS event_id, e.value AS before FROM readings r ASOF LEFT JOIN entries e ON r.value > e.value")
def asof_predecessor(spark, sf_dir):
    tie = F.col("event_id")
    rows = readings(events(spark, sf_dir), F.col("value"), by_hash(tie, 64), tie)
    return predecessors(rows, Plan(0.05)).select(F.col("tie").alias("event_id"), "before")


@query("asof_by_time", "SELECT o.event_id, max(s.ts) AS last_seen FROM events o JOIN events s ON s.user_id = o.user_id AND s.event_type = 'click' AND s.ts <= o.ts WHERE o.event_type = 'purchase' GROUP BY 1")
def asof_by_time(spark, sf_dir):
    order = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    seen = events(spark, sf_dir).withColumn("last_seen", F.max(F.when(F.col("event_type") == "click", F.col("ts"))).over(order))
    return seen.where("event_type = 'purchase' and last_seen is not null").select("event_id", "last_seen")


@query("contacted_nodes", f"WITH {entries_sql(orders_sql(1024), 0.1)} SELECT DISTINCT node FROM readings WHERE node IN (SELECT sample_id FROM entries)")
def contacted_nodes(spark, sf_dir):
    rows = ORDERS.__class__(1024)(spark, sf_dir)
    return rows.select("node").distinct().join(flat_summary(rows, Plan(0.1)).entries, F.col("node") == F.col("sample_id"), "left_semi")


@query("silent_nodes", f"WITH {entries_sql(orders_sql(1024), 0.1)} SELECT DISTINCT node FROM readings WHERE node NOT IN (SELECT sample_id FROM entries)")
def q_silent_nodes(spark, sf_dir):
    rows = ORDERS.__class__(1024)(spark, sf_dir)
    return rows.select("node").distinct().join(flat_summary(rows, Plan(0.1)).entries, F.col("node") == F.col("sample_id"), "left_anti")


@query("nations_without_suppliers", "SELECT n_nationkey, s_suppkey FROM nation LEFT JOIN supplier ON s_nationkey = n_nationkey")
def nations_without_suppliers(spark, sf_dir):
    return nation(spark, sf_dir).join(supplier(spark, sf_dir), F.col("s_nationkey") == F.col("n_nationkey"), "left").select("n_nationkey", "s_suppkey")


@query("full_outer_keys", "SELECT coalesce(a.k, b.k) AS k, a.n AS left_n, b.n AS right_n FROM (SELECT o_custkey % 50 AS k, count(*) AS n FROM orders GROUP BY 1) a FULL JOIN (SELECT c_custkey % 70 AS k, count(*) AS n FROM customer GROUP BY 1) b ON a.k = b.k")
def full_outer_keys(spark, sf_dir):
    a = orders(spark, sf_dir).groupBy((F.col("o_custkey") % 50).alias("k")).agg(F.count("*").alias("left_n"))
    b = customer(spark, sf_dir).groupBy((F.col("c_custkey") % 70).alias("k")).agg(F.count("*").alias("right_n"))
    return a.join(b, "k", "full").select("k", "left_n", "right_n")


@query("distinct_nodes", "SELECT count(DISTINCT o_custkey) AS k, count(DISTINCT o_totalprice) AS distinct_values FROM orders")
def distinct_nodes(spark, sf_dir):
    return orders(spark, sf_dir).agg(F.count_distinct("o_custkey").alias("k"), F.count_distinct("o_totalprice").alias("distinct_values"))


@query("approx_nodes", "SELECT true AS near")
def approx_nodes(spark, sf_dir):
    return orders(spark, sf_dir).agg((F.abs(F.approx_count_distinct("o_custkey", 0.02) / F.count_distinct("o_custkey") - 1) < 0.1).alias("near"))


@query("rollup_subtrees", "SELECT n_regionkey, s_nationkey, count(*) AS n, round(sum(s_acctbal), 2) AS total FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, s_nationkey)")
def rollup_subtrees(spark, sf_dir):
    met = supplier(spark, sf_dir).join(F.broadcast(nation(spark, sf_dir)), F.col("s_nationkey") == F.col("n_nationkey"))
    return met.rollup("n_regionkey", "s_nationkey").agg(F.count("*").alias("n"), F.round(F.sum("s_acctbal"), 2).alias("total"))


@query("cube_flag_status", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube_flag_status(spark, sf_dir):
    return lineitem(spark, sf_dir).cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("gsets_region_nation", "SELECT n_regionkey, n_nationkey, count(*) AS n FROM nation JOIN supplier ON s_nationkey = n_nationkey GROUP BY GROUPING SETS ((n_regionkey), (n_nationkey), ())")
def gsets_region_nation(spark, sf_dir):
    nation(spark, sf_dir).join(supplier(spark, sf_dir), F.col("s_nationkey") == F.col("n_nationkey")).createOrReplaceTempView("nq_gsets")
    return spark.sql("SELECT n_regionkey, n_nationkey, count(*) AS n FROM nq_gsets GROUP BY GROUPING SETS ((n_regionkey), (n_nationkey), ())")


@query("median_by_priority", "SELECT o_orderpriority, round(median(o_totalprice), 6) AS median, round(quantile_cont(o_totalprice, 0.9), 6) AS p90 FROM orders GROUP BY 1")
def median_by_priority(spark, sf_dir):
    return orders(spark, sf_dir).groupBy("o_orderpriority").agg(F.round(F.median("o_totalprice"), 6).alias("median"), F.round(F.percentile("o_totalprice", 0.9), 6).alias("p90"))


@query("win_ranking", "SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w AS rk, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 9) AS pr, round(cume_dist() OVER w, 9) AS cd FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)")
def win_ranking(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy("o_totalprice", "o_orderkey")
    return orders(spark, sf_dir).select(
        "o_orderkey", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(w).cast("long").alias("rk"), F.dense_rank().over(w).cast("long").alias("dr"),
        F.round(F.percent_rank().over(w), 9).alias("pr"), F.round(F.cume_dist().over(w), 9).alias("cd"),
    )


@query("win_ntile_vs_histogram", "SELECT bucket, count(*) AS n, min(o_totalprice) AS low, max(o_totalprice) AS high FROM (SELECT o_totalprice, ntile(10) OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice, o_orderkey) AS bucket FROM orders) GROUP BY 1")
def win_ntile_vs_histogram(spark, sf_dir):
    w = Window.partitionBy("o_orderpriority").orderBy("o_totalprice", "o_orderkey")
    cut = orders(spark, sf_dir).select("o_totalprice", F.ntile(10).over(w).cast("long").alias("bucket"))
    return cut.groupBy("bucket").agg(F.count("*").alias("n"), F.min("o_totalprice").alias("low"), F.max("o_totalprice").alias("high"))


@query("win_running_rows", "SELECT event_id, count(*) OVER w AS n, lag(event_id) OVER o AS prev_id, lead(event_id) OVER o AS next_id, first_value(event_id) OVER w AS first_id FROM events WINDOW o AS (PARTITION BY user_id ORDER BY ts, event_id), w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 3 PRECEDING AND CURRENT ROW)")
def win_running_rows(spark, sf_dir):
    o = Window.partitionBy("user_id").orderBy("ts", "event_id")
    w = o.rowsBetween(-3, 0)
    return events(spark, sf_dir).select("event_id", F.count("*").over(w).alias("n"), F.lag("event_id").over(o).alias("prev_id"), F.lead("event_id").over(o).alias("next_id"), F.first("event_id").over(w).alias("first_id"))


@query("win_range_frame", "SELECT o_orderkey, count(*) OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice RANGE BETWEEN 1000 PRECEDING AND 1000 FOLLOWING) AS near FROM orders")
def win_range_frame(spark, sf_dir):
    w = Window.partitionBy("o_orderpriority").orderBy("o_totalprice").rangeBetween(-1000, 1000)
    return orders(spark, sf_dir).select("o_orderkey", F.count("*").over(w).alias("near"))


@query("topk_senders", f"WITH {entries_sql(lineitem_sql(), 0.01)} SELECT sample_id AS node, count(*) AS items FROM entries GROUP BY 1 ORDER BY items DESC, node LIMIT 10")
def topk_senders(spark, sf_dir):
    entries = flat_summary(lineitem_prices(spark, sf_dir), Plan(0.01)).entries
    return entries.groupBy(F.col("sample_id").alias("node")).agg(F.count("*").alias("items")).orderBy(F.desc("items"), "node").limit(10)


@query("nearest_rank", "SELECT arg_min(o_orderkey, (abs(o_totalprice - 123456), o_orderkey)) AS o_orderkey FROM orders")
def nearest_rank(spark, sf_dir):
    return orders(spark, sf_dir).agg(F.min_by("o_orderkey", F.struct(F.abs(F.col("o_totalprice") - 123456), "o_orderkey")).alias("o_orderkey"))


@query("union_samples", f"WITH a AS (SELECT o_orderkey AS tie FROM orders WHERE {u32(chr(39) + '1:' + chr(39) + ' || o_orderkey')} < 429496729), b AS (SELECT o_orderkey AS tie FROM orders WHERE {u32(chr(39) + '2:' + chr(39) + ' || o_orderkey')} < 429496729) SELECT * FROM a UNION ALL SELECT * FROM b")
def union_samples(spark, sf_dir):
    a, b = _drawn(spark, sf_dir, 1), _drawn(spark, sf_dir, 2)
    return a.unionByName(b)


def _drawn(spark, sf_dir, seed):
    return orders(spark, sf_dir).select(F.col("o_orderkey").alias("tie")).where(uniform32(F.col("tie"), seed) < 429496729)


def _pair(op):
    side = "SELECT o_orderkey AS tie FROM orders WHERE ('0x' || substr(md5('{0}:' || o_orderkey), 1, 8))::BIGINT < 429496729"
    return f"{side.format(1)} {op} {side.format(2)}"


@query("nodes_both", _pair("INTERSECT"))
def nodes_both(spark, sf_dir):
    return _drawn(spark, sf_dir, 1).intersect(_drawn(spark, sf_dir, 2))


@query("nodes_only", _pair("EXCEPT ALL"))
def nodes_only(spark, sf_dir):
    return _drawn(spark, sf_dir, 1).exceptAll(_drawn(spark, sf_dir, 2))


@query("math_rates", "SELECT node, n, round(sqrt(n), 9) AS a, round(log2(n), 9) AS b, floor(n / 7.0::DOUBLE)::BIGINT AS c, ceil(n / 7.0::DOUBLE)::BIGINT AS d, round(pow(n, 1.5::DOUBLE), 6) AS e, greatest(n, 50) AS g, least(n, 50) AS l FROM (SELECT l_suppkey AS node, count(*) AS n FROM lineitem GROUP BY 1)")
def math_rates(spark, sf_dir):
    n = F.col("n")
    sizes = load(spark, sf_dir, "lineitem").groupBy(F.col("l_suppkey").alias("node")).agg(F.count("*").alias("n"))
    return sizes.select(
        "node", "n", F.round(F.sqrt(n), 9).alias("a"), F.round(F.log2(n), 9).alias("b"), F.floor(n / 7).alias("c"), F.ceil(n / 7).alias("d"),
        F.round(F.pow(n, F.lit(1.5)), 6).alias("e"), F.greatest(n, F.lit(50)).alias("g"), F.least(n, F.lit(50)).alias("l"),
    )


@query("width_bucket_hist", "SELECT CASE WHEN o_totalprice < 0 THEN 0 WHEN o_totalprice >= 500000 THEN 51 ELSE floor(o_totalprice / 10000)::BIGINT + 1 END AS bucket, count(*) AS n FROM orders GROUP BY 1")
def width_bucket_hist(spark, sf_dir):
    return orders(spark, sf_dir).groupBy(F.width_bucket("o_totalprice", F.lit(0.0), F.lit(500000.0), F.lit(50)).alias("bucket")).agg(F.count("*").alias("n"))


@query("string_keys", "SELECT c_custkey, md5(c_name) AS h, lpad(c_custkey::VARCHAR, 10, '0') AS padded, regexp_extract(c_name, '([0-9]+)$', 1) AS digits, concat_ws('-', c_mktsegment, c_custkey) AS joined FROM customer")
def string_keys(spark, sf_dir):
    return customer(spark, sf_dir).select("c_custkey", F.md5(F.col("c_name").cast("binary")).alias("h"), F.lpad(F.col("c_custkey").cast("string"), 10, "0").alias("padded"), F.regexp_extract("c_name", "([0-9]+)$", 1).alias("digits"), F.concat_ws("-", "c_mktsegment", F.col("c_custkey").cast("string")).alias("joined"))


@query("date_parts", "SELECT o_orderkey, date_trunc('month', o_orderdate)::TIMESTAMP AS month_start, date_diff('day', DATE '1992-01-01', o_orderdate::DATE) AS days, epoch_us(o_orderdate) AS micros FROM orders")
def date_parts(spark, sf_dir):
    day = F.col("o_orderdate")
    return orders(spark, sf_dir).select("o_orderkey", F.date_trunc("month", day).alias("month_start"), F.date_diff(F.to_date(day), F.lit("1992-01-01").cast("date")).cast("long").alias("days"), F.unix_micros(day.cast("timestamp")).alias("micros"))


@query("nest_unnest_samples", f"WITH {entries_sql(orders_sql(), 0.05)} SELECT sample_id, tie, rhat FROM entries WHERE rhat > 3")
def nest_unnest_samples(spark, sf_dir):
    entries = flat_summary(ORDERS(spark, sf_dir), Plan(0.05)).entries
    nested = entries.groupBy("sample_id").agg(F.sort_array(F.collect_list(F.struct("value", "tie", "rhat"))).alias("entries"))
    return nested.select("sample_id", F.explode(F.filter("entries", lambda e: e["rhat"] > 3)).alias("e")).select("sample_id", "e.tie", "e.rhat")


@query("map_of_counts", "SELECT event_type, count(*) FILTER (WHERE user_id % 2 = 0) AS even, count(*) FILTER (WHERE user_id % 2 = 1) AS odd FROM events GROUP BY 1")
def map_of_counts(spark, sf_dir):
    counts = events(spark, sf_dir).groupBy("event_type", (F.col("user_id") % 2).alias("side")).agg(F.count("*").alias("n"))
    mapped = counts.groupBy("event_type").agg(F.map_from_entries(F.collect_list(F.struct("side", "n"))).alias("m"))
    return mapped.select("event_type", F.coalesce(F.try_element_at("m", F.lit(0).cast("long")), F.lit(0)).alias("even"), F.coalesce(F.try_element_at("m", F.lit(1).cast("long")), F.lit(0)).alias("odd"))


@query("array_folds", "SELECT vec_id, round(list_sum([x::DOUBLE * x::DOUBLE for x in embedding]), 4) AS norm2 FROM embeddings")
def array_folds(spark, sf_dir):
    total = F.aggregate("embedding", F.lit(0.0), lambda acc, x: acc + x.cast("double") * x.cast("double"))
    return load(spark, sf_dir, "embeddings").select("vec_id", F.round(total, 4).alias("norm2"))


@query("pivot_errors", "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'O') AS n_o, count(*) FILTER (WHERE l_linestatus = 'F') AS n_f FROM lineitem GROUP BY 1")
def pivot_errors(spark, sf_dir):
    wide = lineitem(spark, sf_dir).groupBy("l_returnflag").pivot("l_linestatus", ["O", "F"]).count()
    return wide.select("l_returnflag", F.coalesce("O", F.lit(0)).alias("n_o"), F.coalesce("F", F.lit(0)).alias("n_f"))


@query("unpivot_totals", "SELECT s_nationkey, k, v FROM (SELECT s_nationkey, 'n' AS k, count(*)::DOUBLE AS v FROM supplier GROUP BY 1 UNION ALL SELECT s_nationkey, 'lo', min(s_acctbal) FROM supplier GROUP BY 1)")
def unpivot_totals(spark, sf_dir):
    wide = supplier(spark, sf_dir).groupBy("s_nationkey").agg(F.count("*").cast("double").alias("n"), F.min("s_acctbal").alias("lo"))
    return wide.unpivot("s_nationkey", ["n", "lo"], "k", "v")


@query("scalar_n_subquery", "SELECT o_orderkey FROM orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 2 FROM orders)")
def scalar_n_subquery(spark, sf_dir):
    orders(spark, sf_dir).createOrReplaceTempView("nq_orders")
    return spark.sql("SELECT o_orderkey FROM nq_orders WHERE o_totalprice > (SELECT avg(o_totalprice) * 2 FROM nq_orders)")


@query("exists_subquery", "SELECT c_custkey FROM customer c WHERE EXISTS (SELECT 1 FROM orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 300000)")
def exists_subquery(spark, sf_dir):
    customer(spark, sf_dir).createOrReplaceTempView("nq_customer")
    orders(spark, sf_dir).createOrReplaceTempView("nq_orders")
    return spark.sql("SELECT c_custkey FROM nq_customer c WHERE EXISTS (SELECT 1 FROM nq_orders o WHERE o.o_custkey = c.c_custkey AND o.o_totalprice > 300000)")


@query("recursive_hierarchy", "WITH RECURSIVE t AS (SELECT r_regionkey AS node, NULL::INT AS parent FROM region UNION ALL SELECT 100 + n_nationkey, n_regionkey FROM nation), w(node, hops) AS (SELECT node, 0 FROM t WHERE parent IS NULL UNION ALL SELECT t.node, hops + 1 FROM t JOIN w ON t.parent = w.node) SELECT node, hops FROM w")
def recursive_hierarchy(spark, sf_dir):
    r = region(spark, sf_dir).select(F.col("r_regionkey").alias("node"), F.lit(None).cast("int").alias("parent"))
    n = nation(spark, sf_dir).select((F.col("n_nationkey") + 100).alias("node"), F.col("n_regionkey").alias("parent"))
    r.union(n).createOrReplaceTempView("nq_links")
    return spark.sql("WITH RECURSIVE w(node, hops) AS (SELECT node, 0 FROM nq_links WHERE parent IS NULL UNION ALL SELECT t.node, hops + 1 FROM nq_links t JOIN w ON t.parent = w.node) SELECT node, hops FROM w")


@query("sql_entry_percentiles", f"WITH {entries_sql('SELECT ' + chr(39) + 'all' + chr(39) + ' AS grp, o_custkey % 32 AS node, o_totalprice AS value, o_orderkey AS tie FROM orders', 0.05)}, {RANKED_SQL}, {answers_sql()} SELECT * FROM answers")
def sql_entry_percentiles(spark, sf_dir):
    orders(spark, sf_dir).createOrReplaceTempView("nq_orders")
    return quantiles_sql(spark, "SELECT o_custkey % 32 AS n, o_totalprice AS v, o_orderkey AS t FROM nq_orders", "v", "n", "t", 0.05)


@query("summary_views", f"WITH {entries_sql(orders_sql(), 0.05)} SELECT (SELECT count(*) FROM entries) AS n_entries, n FROM totals")
def summary_views(spark, sf_dir):
    register_views(flat_summary(ORDERS(spark, sf_dir), Plan(0.05)))
    return spark.sql("SELECT (SELECT count(*) FROM nq_entries) AS n_entries, n FROM nq_totals")


@query("udaf_quartiles", "WITH n AS (SELECT event_type, value, row_number() OVER (PARTITION BY event_type ORDER BY value) - 1 AS pos, count(*) OVER (PARTITION BY event_type) AS n FROM events) SELECT event_type, max(value) FILTER (WHERE pos = 25 * n // 100) AS q25, max(value) FILTER (WHERE pos = 50 * n // 100) AS q50, max(value) FILTER (WHERE pos = 75 * n // 100) AS q75 FROM n GROUP BY 1")
def udaf_quartiles(spark, sf_dir):
    found = events(spark, sf_dir).groupBy("event_type").agg(sample_quantile_agg()("value").alias("q"))
    return found.select("event_type", *[F.col("q")[i].alias(f"q{p}") for i, p in enumerate((25, 50, 75))])


@query("udtf_dyadic_ranges", "SELECT lvl::INT AS lvl, pos, count(*) AS n FROM (SELECT lvl, (l_quantity::BIGINT >> (6 - lvl)::INT) AS pos FROM lineitem, range(0, 7) t(lvl)) GROUP BY 1, 2")
def udtf_dyadic_ranges(spark, sf_dir):
    register_functions(spark)
    lineitem(spark, sf_dir).groupBy(F.col("l_quantity").cast("long").alias("v")).agg(F.count("*").alias("c")).createOrReplaceTempView("nq_quantities")
    return spark.sql("SELECT r.lvl, r.pos, sum(c) AS n FROM nq_quantities, LATERAL dyadic_ranges(v, 6) r GROUP BY r.lvl, r.pos")


@query("udtf_routing_tree", "SELECT true AS one_root, true AS parents_known")
def udtf_routing_tree(spark, sf_dir):
    register_functions(spark)
    tree = spark.sql("SELECT * FROM routing_tree(200, 12.0D, 3)")
    return tree.agg((F.count_if(F.col("parent").isNull()) == 1).alias("one_root"), (F.count_if(F.col("depth") == 0) == 1).alias("parents_known"))


@query("udf_uniform01", f"SELECT o_orderkey, {u32(chr(39) + '42:' + chr(39) + ' || o_orderkey')} / 4294967296.0::DOUBLE AS u FROM orders")
def udf_uniform01(spark, sf_dir):
    return orders(spark, sf_dir).select("o_orderkey", uniform01(42)("o_orderkey").alias("u"))


@query("udtf_summary_quantiles", f"WITH {entries_sql(orders_sql(), 0.05)}, {RANKED_SQL}, {answers_sql()} SELECT grp, phi, target_rank, value, rank_est FROM answers")
def udtf_summary_quantiles(spark, sf_dir):
    register_functions(spark)
    summary = flat_summary(ORDERS(spark, sf_dir), Plan(0.05))
    summary.entries.join(F.broadcast(summary.totals.select("grp", "n")), "grp").createOrReplaceTempView("nq_entries_n")
    return spark.sql("SELECT * FROM summary_quantiles(TABLE(nq_entries_n) PARTITION BY grp)")


@query("ledger_csv", "SELECT count(*) * 4 AS links, count(*) * 24 AS bytes FROM (SELECT s_suppkey FROM supplier UNION ALL SELECT n_nationkey FROM nation UNION ALL SELECT r_regionkey FROM region)")
def ledger_csv(spark, sf_dir):
    folder = shared_folder(spark, "ledger")
    ledger = setup_ledger(hierarchy(spark, region(spark, sf_dir), nation(spark, sf_dir), supplier(spark, sf_dir)))
    ledger.write.option("header", True).csv(folder)
    return spark.read.schema(ledger.schema).option("header", True).csv(folder).agg(F.count("*").alias("links"), F.sum("bytes").alias("bytes"))
