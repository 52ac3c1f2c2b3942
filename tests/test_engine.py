"""The methods as Spark plans: equal forms agree, full rates are exact, ledgers add up, odd inputs have results."""

import pytest
from pyspark.sql import functions as F

from netquantiles.operators.accuracy import error_report, quantile_errors, savings_at_error
from netquantiles.operators.clustered import clustered_summary
from netquantiles.operators.cost import Codec, measures
from netquantiles.operators.exact import exact_quantiles, exact_quantiles_selected
from netquantiles.operators.flat import flat_summary, split_ranks
from netquantiles.operators.ranks import percent_targets, rank_to_value, sweep
from netquantiles.operators.tree import tree_summary
from netquantiles.plans.rates import Plan, node_rates
from netquantiles.schema import READINGS
from netquantiles.sources import topology as T
from netquantiles.sources.tables import Orders, by_zipf, gaussian_integers, overlapping, readings
from tests.conftest import SMALL


def differ(a, b):
    return a.exceptAll(b).count() + b.exceptAll(a).count()


@pytest.fixture(scope="module")
def rows(spark):
    return Orders(16)(spark, SMALL).persist()


def test_bucket_and_window_ranks_agree_with_ties(spark):
    data = [("g", i % 3, float(i % 7), i) for i in range(400)]
    rows = spark.createDataFrame(data, READINGS)
    a, b = (flat_summary(rows, Plan(0.05), strategy=s).entries for s in ("window", "bucket"))
    assert differ(a, b) == 0 and a.count() > 0


def test_two_level_sweep_agrees(rows):
    entries = flat_summary(rows, Plan(0.05)).entries
    assert differ(sweep(entries), sweep(entries, two_level=True, pieces=7)) == 0


def test_repartitioning_changes_nothing(rows):
    a, b = flat_summary(rows, Plan(0.05)).entries, flat_summary(rows.repartition(13), Plan(0.05)).entries
    assert differ(a, b) == 0


def test_split_ranks_are_exact_inside_splits(rows):
    entries = split_ranks(rows.coalesce(1), Plan(0.05), 1.0)
    want = exact_quantiles(rows, range(0, 100))
    got = entries.select(F.col("rhat").cast("long").alias("target_rank"), "value")
    assert want.join(got, ["target_rank", "value"]).count() == 100


@pytest.mark.parametrize("form", ["flat", "tree", "clustered"])
def test_full_rate_is_exact(rows, form):
    plan, topo = Plan(1e-7, mode="balanced"), T.kary(16, 3)
    run = {"flat": lambda: flat_summary(rows, plan), "tree": lambda: tree_summary(rows, topo, plan), "clustered": lambda: clustered_summary(rows, topo, plan)}[form]()
    assert differ(run.quantiles().select("phi", "value"), exact_quantiles(rows).select("phi", "value")) == 0


def test_selected_exact_agrees(rows):
    assert differ(exact_quantiles(rows), exact_quantiles_selected(rows, pieces=20)) == 0


@pytest.mark.parametrize("topo", [T.star(16), T.chain(16), T.kary(16, 2)], ids=["star", "chain", "kary"])
def test_packing_changes_nothing(rows, topo):
    a, b, c = (tree_summary(rows, topo, Plan(0.1), pack_nodes=p) for p in (0, 3, 16))
    for other in (b, c):
        assert differ(a.summary.entries, other.summary.entries) == 0 and differ(a.ledger, other.ledger) == 0


def test_forward_ledger_has_closed_form_on_star_and_chain(rows):
    plan = Plan(0.05, mode="balanced", cap=False)
    drawn = flat_summary(rows, plan).entries.groupBy("sample_id").count().collect()
    for topo in (T.star(16), T.chain(16)):
        run = tree_summary(rows, topo, plan, merge=False)
        want = sum(r["count"] * int(topo.depth[r["sample_id"]]) for r in drawn)
        assert measures(run.ledger).first()["total_items"] == want


def test_clustered_phases_sum_and_cost_widths(rows):
    topo = T.kary(16, 2)
    run = clustered_summary(rows, topo, Plan(0.05), codec=Codec(4, 8))
    by = {r["phase"]: r for r in run.ledger.groupBy("phase").agg(F.sum("items").alias("i"), F.sum("bytes").alias("b")).collect()}
    assert by["draws_up"]["b"] == 4 * by["draws_up"]["i"] and by["sum_up"]["b"] == 8 * by["sum_up"]["i"] and by["up"]["b"] == 12 * by["up"]["i"]
    assert by["broadcast"]["i"] == by["sum_up"]["i"]


def test_errors_and_report(rows):
    answers = exact_quantiles(rows)
    assert quantile_errors(answers, rows).agg(F.max("error")).first()[0] == 0
    report = error_report(flat_summary(rows, Plan(0.05, boost=2)).quantiles(), rows).first()
    assert report["n_answers"] == 99 and report["max_error"] < 0.2


def test_odd_inputs(spark):
    none = spark.createDataFrame([], READINGS)
    assert flat_summary(none, Plan(0.1)).quantiles().count() == 0
    one = spark.createDataFrame([("g", 0, 5.0, 1)], READINGS)
    assert {r["value"] for r in flat_summary(one, Plan(0.1)).quantiles().collect()} == {5.0}
    equal = spark.createDataFrame([("g", i % 2, 3.0, i) for i in range(50)], READINGS)
    assert {r["value"] for r in flat_summary(equal, Plan(1.0)).quantiles().collect()} <= {3.0}
    raw = spark.createDataFrame([(1.0, 1), (None, 2), (float("nan"), 3), (-2.0, 4)], "v double, t bigint")
    assert readings(raw, F.col("v"), F.lit(0), F.col("t")).count() == 2


def test_deployments(spark, rows):
    sizes = [r["count"] for r in rows.groupBy(by_zipf(F.col("tie"), 8).alias("n")).count().orderBy("n").collect()]
    assert sizes[0] > 0.4 * sum(sizes)
    assert overlapping(rows, 16).count() == 2 * rows.count()
    g = gaussian_integers(spark, 1000, 10).agg(F.min("value"), F.max("value"), F.avg("value")).first()
    assert 0 <= g[0] and g[1] < 2**32 and abs(g[2] / 2**32 - 0.5) < 0.02


def test_savings_interpolate(spark):
    runs = spark.createDataFrame(
        [("a", "d", 1, 0.1, 0.1, 100), ("a", "d", 1, 0.01, 0.01, 1000), ("b", "d", 1, 0.1, 0.1, 1000), ("b", "d", 1, 0.01, 0.01, 10000)],
        "method string, data string, k bigint, eps double, avg_error double, total_bytes bigint",
    )
    found = {(r["method"], r["eps"]): r["ratio"] for r in savings_at_error(runs).collect()}
    assert found[("a", 0.1)] == pytest.approx(10) and found[("b", 0.1)] == pytest.approx(0.1)


def test_ranks_of_heavily_tied_entries_by_brute_force(spark):
    from netquantiles.functions.gaps import entry_positions

    table = [("a" if i % 3 else "b", float(i % 5), i * 37 % 400) for i in range(400)]
    rows = spark.createDataFrame(table, "at string, value double, tie long").repartition(5)
    entries = [r for r in table if r[2] % 7 == 0]
    got = entry_positions(rows, entries, "at")
    assert sorted(got) == sorted((k, v, t, sum(x[0] == k and x[1:] < (v, t) for x in table)) for k, v, t in entries)


def test_grouped_digest_equals_the_flat_one(spark):
    from netquantiles.operators.trie_digest import flat_digest, trie_digest_agg

    rows = spark.createDataFrame([("a" if i % 4 else "b", 0, float(i * i % 64), i) for i in range(900)], READINGS)
    want = flat_digest(rows, 0.2, 64)
    for block in (1, 8, 64):
        assert differ(want, trie_digest_agg(rows, 0.2, 64, block)) == 0


def test_counted_values_make_the_summary_of_spelled_ones():
    import numpy as np

    from netquantiles.operators.interval_summary import exact, pruned, ranked_from_counts

    rng = np.random.default_rng(3)
    for size in (1, 7, 30, 400):
        values = rng.integers(0, 25, size).astype(float)
        for budget in (1, 5, 29, 1000):
            got = ranked_from_counts(*np.unique(values, return_counts=True), budget)
            want = pruned(exact(values), budget)
            assert all(np.array_equal(a, b) for a, b in zip(got, want))


def test_splits_as_a_tree(spark, rows):
    from netquantiles.sources.tables import by_split

    placed = readings(rows.repartition(6), F.col("value"), by_split(), F.col("tie"))
    topo = T.splits(placed, 2)
    assert topo.k == 6 and topo.height == 2
    run = tree_summary(placed.persist(), topo, Plan(1e-7, mode="balanced"))
    assert differ(run.quantiles().select("phi", "value"), exact_quantiles(rows).select("phi", "value")) == 0


def test_uniforms_of_both_forms_agree(spark):
    from netquantiles.functions.uniform import SPAN, uniform01, uniform32

    ids = spark.createDataFrame([(-5,), (0,), (12345678901,), (None,)], "t bigint")
    both = ids.select((uniform32(F.col("t"), 7) / F.lit(float(SPAN))).alias("a"), uniform01(7)("t").alias("b")).collect()
    assert all(r["a"] == r["b"] for r in both)


@pytest.mark.parametrize(("topo", "eps", "merge"), [(T.kary(16, 2), 0.05, True), (T.kary(16, 3), 0.05, False)])
def test_planned_merges_equal_those_in_tasks(rows, topo, eps, merge, monkeypatch):
    plan, codec = Plan(eps, mode="balanced"), Codec(sizes="sent")
    usual = tree_summary(rows, topo, plan, codec, merge)
    monkeypatch.setattr("netquantiles.operators.flat.MAX_ENTRIES", 0)
    planned = tree_summary(rows, topo, plan, codec, merge)
    columns = ["grp", "n_ground", F.round("p", 9), "value", "tie", F.round("rhat", 4), "u"]
    assert differ(usual.summary.entries.select(*columns), planned.summary.entries.select(*columns)) == 0 and planned.summary.entries.count() > 0
    assert differ(usual.ledger, planned.ledger) == 0 and differ(usual.quantiles().drop("rank_est"), planned.quantiles().drop("rank_est")) == 0
    assert sorted(s.n for s in planned.samples["all"]) == sorted(s.n for s in usual.samples["all"] if len(s))


def test_rank_search_has_no_frame_reaching_ahead(spark):
    """Such a frame costs the square of the entries: 900,000 of them did not end within four minutes."""
    ranked = spark.range(1000).selectExpr("'g' AS grp", "double(id) AS rank_est", "double(id * 2) AS value", "id AS tie")
    found = rank_to_value(ranked, percent_targets(spark.createDataFrame([("g", 1000)], "grp string, n bigint")))
    assert "unboundedfollowing" not in found._jdf.queryExecution().toString().lower()
    assert all(r["value"] == 2 * r["target_rank"] == 20.0 * r["phi"] for r in found.collect())


def test_a_low_hint_makes_no_node_dominating(spark):
    sizes = spark.createDataFrame([("g", i, 3000) for i in range(64)], "grp string, node long, n_node long")
    got = node_rates(sizes, Plan(0.05, boost=2.0, n=20_000, k=100)).select("large", F.round("p", 12)).distinct().collect()
    assert [tuple(r) for r in got] == [(True, 0.02)]
    one = sizes.union(spark.createDataFrame([("g", 99, 900_000)], sizes.schema))
    capped = {r["node"]: r["p"] for r in node_rates(one, Plan(0.05, boost=2.0, n=20_000, k=100)).collect()}
    assert capped[0] == pytest.approx(0.02) and capped[99] == pytest.approx(2 / (0.05 * 900_000))
