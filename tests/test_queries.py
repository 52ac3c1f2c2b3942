"""Registered queries against DuckDB on the smallest tables."""

import datetime
import decimal

import pytest

from netquantiles.operators.flat import draw
from netquantiles.plans.rates import Plan, node_rates, node_sizes
from netquantiles.queries import ORACLES, QUERIES, network
from netquantiles.queries.relational import predecessors
from tests.conftest import SMALL

CHOSEN = [
    "exact_percentiles_by_flag", "exact_value_to_rank", "node_rate_plan_zipf", "flat_local_ranks_bucket", "flat_entry_ranks", "flat_value_to_rank",
    "flat_percentiles_orders", "flat_percentiles_grouped", "flat_percentiles_uncapped", "flat_equidepth_histogram", "flat_error_report", "flat_moment_check",
    "plain_sample_percentiles", "ideal_summary_percentiles", "forward_flat_ledger", "tree_merge_small", "tree_merge_large", "tree_simple_aggregates",
    "clustered_ranks", "trie_digest_flat", "trie_digest_kernel", "cost_table_predicted", "radio_neighbours", "subtree_sizes", "stream_tumbling",
    "stream_daily_percentiles", "summary_roundtrip", "join_rate_plan", "asof_predecessor", "win_ranking", "udaf_quartiles", "sql_entry_percentiles",
    "trie_digest_agg", "setup_cost", "savings_of_stored_runs", "slack_of_stored_runs", "reversals_of_stored_runs", "interval_fitted_slack", "udf_uniform01",
    "udtf_summary_quantiles", "ledger_csv", "stream_late_drop", "stream_summary_state", "stream_foreach_batch", "stream_split_percentiles", "stream_split_at_full_rate", "stream_batch_twin",
    "merge_moment_check", "tree_percentiles_replayed", "clustered_percentiles_replayed", "math_rates", "component_links",
    "geometric_topology_stats",
]


def plain(v):
    if isinstance(v, decimal.Decimal):
        return str(v)
    if isinstance(v, datetime.datetime):
        return v.replace(tzinfo=None).isoformat()
    return repr(v)


@pytest.mark.parametrize("name", CHOSEN)
def test_query_matches_sql(spark, duck, name):
    frame = QUERIES[name](spark, SMALL)
    columns = sorted(frame.columns)
    got = sorted(tuple(plain(r[c]) for c in columns) for r in frame.collect())
    result = duck.execute(ORACLES[name])
    names = [d[0] for d in result.description]
    assert sorted(names) == columns
    want = sorted(tuple(plain(r[names.index(c)]) for c in columns) for r in result.fetchall())
    assert got == want


def test_whole_queries_answer_every_row(spark):
    rows = lambda name: QUERIES[name](spark, SMALL).collect()
    lineitem = spark.read.parquet(f"{SMALL}/lineitem.parquet")
    rated = rows("join_rate_plan")
    assert len(rated) == lineitem.where("l_extendedprice is not null").count() and all(0 < r["p"] <= 1 for r in rated)
    assert {r["sample_id"] % 8 for r in rows("summary_roundtrip")} == set(range(8))
    assert len(rows("asof_predecessor")) == spark.read.parquet(f"{SMALL}/events.parquet").where("value is not null").count()


def test_predecessors_by_brute_force(spark):
    values = [5.0, 1.0, 1.0, 3.0, 3.0, 3.0, 8.0, 2.0, 2.0, 9.0] * 30
    table = [(g, i % 4, v + (i % 3), 1000 * len(g) + i) for g in ("a", "bb") for i, v in enumerate(values)]
    rows = spark.createDataFrame(table, "grp string, node long, value double, tie long")
    plan = Plan(0.3)
    drawn = {(r["grp"], r["value"]) for r in draw(rows, node_rates(node_sizes(rows), plan), plan).collect()}
    want = {tie: max((v for h, v in drawn if h == g and v < value), default=None) for g, _, value, tie in table}
    got = predecessors(rows, plan).collect()
    assert 0 < len(drawn) and len(got) == len(table) and {r["tie"]: r["before"] for r in got} == want


@pytest.mark.parametrize("name", ["clustered_percentiles_natural", "tree_percentiles_geometric"])
def test_missed_draws_are_drawn_anew(spark, monkeypatch, name):
    """The draw of seed 33 misses 2 eps on these rows (0.0425 and 0.05 at eps 0.02); no answer may."""
    monkeypatch.setattr(network, "BOOSTED", Plan(0.02, boost=2.0, seed=33))
    got = QUERIES[name](spark, SMALL).collect()
    n = spark.read.parquet(f"{SMALL}/lineitem.parquet").count()
    assert sorted((r["phi"], r["n"], r["within"]) for r in got) == [(phi, n, True) for phi in range(1, 100)]


def test_registry_is_wired():
    import __spark_entry__ as entry

    assert set(QUERIES) <= set(entry.queries()) and set(entry.oracle_sql()) <= set(entry.queries())


def test_entry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 99


TABLE_READERS = ["geometric_topology_stats", "merge_moment_check", "radio_bfs_tree", "radio_neighbours", "component_links", "cost_table_predicted", "flat_moment_check", "math_rates", "savings_of_stored_runs", "reversals_of_stored_runs", "slack_of_stored_runs"]


@pytest.mark.parametrize("name", TABLE_READERS)
def test_query_has_no_answer_without_its_table(spark, tmp_path, name):
    with pytest.raises(Exception, match="PATH_NOT_FOUND"):
        QUERIES[name](spark, str(tmp_path)).collect()
