"""Merges, classes, tree cutting, topologies, digests and interval summaries, without Spark."""

import math

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from netquantiles.operators.interval_summary import IntervalSummary, combined, exact, pruned
from netquantiles.operators.merge import SPAN, Sample, cascade, merge_large, merge_small, merged, sample_class
from netquantiles.operators.trie_digest import TrieDigest, compress
from netquantiles.plans.partitioner import contract, given_parts, partition_tree, subtree_packs
from netquantiles.plans.predict import predict_cost
from netquantiles.plans.rates import Plan, choose_rate, rate_balanced, rate_simple
from netquantiles.sources import topology as T


def drawn(values, p, seed, name=0):
    values = np.sort(np.asarray(values, float))
    u = np.random.default_rng(seed).integers(0, 1 << 32, len(values))
    keep = np.flatnonzero(u < math.floor(p * SPAN))
    return Sample(len(values), p, values[keep], keep.copy(), keep.astype(float), u[keep], name)


def rank_at(sample, x):
    at = np.searchsorted(sample.value, x, "left")
    return sample.rank[at - 1] + 1 / sample.p if at else 0.0


def test_worked_rank_query():
    """Three nodes at rate 1/2; the estimate of 80 is 4 + 0 + 2 where the true rank is 7."""
    nodes = [([10, 30, 42, 60, 95], [42, 95]), ([55, 90], [90]), ([20, 70, 85], [20, 85])]
    total = 0
    for values, kept in nodes:
        at = [values.index(v) for v in kept]
        s = Sample(len(values), 0.5, np.array(kept, float), np.arange(len(kept)), np.array(at, float), np.zeros(len(kept)))
        total += rank_at(s, 80)
    assert total == 6
    assert sum(v < 80 for values, _ in nodes for v in values) == 7


def test_estimator_moments_need_a_strict_predecessor():
    estimates = [rank_at(drawn(range(200), 0.05, s), 150) for s in range(20_000)]
    assert abs(np.mean(estimates) - 150) < 0.5
    assert abs(np.var(estimates) - 379.83) < 15


def test_merge_trace():
    sizes = (80, 400, 800, 60, 400, 3200)
    left = cascade([drawn(np.arange(n) + 1e6 * i, 1.0, i, i) for i, n in enumerate(sizes)], 100, 0.01)
    assert sorted((s.n, sample_class(s.n, 100)) for s in left) == [(140, 0), (1600, 4), (3200, 5)]


def test_class_boundaries_are_exact():
    assert [sample_class(n, 100) for n in (99, 100, 199, 200, 399, 400)] == [-1, 0, 0, 1, 1, 2]


@pytest.mark.parametrize("merge", [lambda s: merge_small(s, 0.02), lambda s: merge_large(s[0], s[1], 0.02)])
def test_merges_keep_sizes_rates_and_unbiased_ranks(merge):
    rng = np.random.default_rng(5)
    sets = [rng.random(300) for _ in range(2)]
    union = np.sort(np.concatenate(sets))
    errors = []
    for seed in range(400):
        s = merge([drawn(v, 0.3, 10 * seed + i, i) for i, v in enumerate(sets)])
        assert s.n == 600 and s.p == pytest.approx(1 / (0.02 * 600))
        errors += list(s.rank - np.searchsorted(union, s.value))
    spread = np.std(errors) / math.sqrt(len(errors) / 50)
    assert abs(np.mean(errors)) < 5 * max(spread, 0.05)


def test_full_rate_merges_are_exact():
    rng = np.random.default_rng(1)
    sets = [rng.integers(0, 50, 200) + rng.random(200) for _ in range(5)]
    union = np.sort(np.concatenate(sets))
    s = merged([drawn(v, 1.0, i, i) for i, v in enumerate(sets)], 1.0)
    assert np.allclose(s.value, union)
    # a predecessor's rank plus one is the number of smaller values when everything is drawn
    assert np.allclose(s.rank, np.arange(1000))


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(1, 500), min_size=1, max_size=25), st.integers(0, 1000))
def test_cascade_leaves_one_large_sample_a_class(sizes, seed):
    samples = [drawn(np.random.default_rng(seed + i).random(n), 0.5, seed + i, i) for i, n in enumerate(sizes)]
    left = cascade(samples, 100, 0.05)
    large = [sample_class(s.n, 100) for s in left if s.n >= 100]
    assert len(large) == len(set(large))
    assert sum(s.n for s in left) == sum(sizes)
    small = [s for s in left if s.n < 100]
    assert sum(s.n for s in small) < 100


def test_small_tree_is_cut_as_drawn():
    names = "abcdefgjlmop"
    at = {c: i for i, c in enumerate(names)}
    links = {"a": "bc", "b": "defg", "c": "jo", "j": "l", "l": "m", "o": "p"}
    topo = T.from_pairs([(0, None)] + [(at[c], at[p]) for p, kids in links.items() for c in kids], 12)
    parts = partition_tree(topo, 4)
    members = ["".join(names[v] for v in np.flatnonzero(parts.component == c)) for c in range(parts.t)]
    assert members == ["de", "jlm", "bfg", "acop"] and parts.virtual == [True, False, False, False]
    assert list(contract(topo, parts)) == [2, 3, 3, -1]


@settings(max_examples=40, deadline=None)
@given(st.integers(2, 300), st.integers(0, 10_000), st.integers(1, 40))
def test_components_cover_connect_and_fit(k, seed, size):
    rng = np.random.default_rng(seed)
    topo = T.Topology(np.array([-1] + [int(rng.integers(0, i)) for i in range(1, k)]))
    parts = partition_tree(topo, size)
    sizes = parts.sizes()
    assert sizes.sum() == k and (parts.component >= 0).all()
    assert all(size <= 2 * s and s <= size for s in sizes[:-1]) and 1 <= sizes[-1] <= size + 1
    assert parts.t <= 2 * k / size + 1
    for c in range(parts.t):
        tops = [v for v in np.flatnonzero(parts.component == c) if topo.parent[v] < 0 or parts.component[topo.parent[v]] != c]
        ups = {int(topo.parent[v]) for v in tops}
        assert ups == {parts.root_of[c]} if parts.virtual[c] else tops == [parts.root_of[c]]


def test_natural_parts_and_packs():
    topo = T.kary(31, 2)
    parts = given_parts(topo, [0] + [1 + (v % 2) for v in range(1, 31)])
    assert sum(parts.sizes()) == 31
    pack = subtree_packs(topo, 7)
    assert (np.bincount(pack[pack >= 0])[3:7] == 7).all() and (pack == -1).sum() == 3


def test_topologies():
    assert [t.height for t in (T.star(12), T.chain(12), T.kary(15), T.grid(4))] == [1, 11, 3, 6]
    topo = T.geometric(500, seed=2)
    inner = np.flatnonzero(topo.parent >= 0)
    assert (topo.depth[topo.parent[inner]] + 1 == topo.depth[inner]).all() and topo.subtree_sizes[topo.root] == topo.k
    assert T.chain(1).height == 0 and T.chain(1).k == 1


def test_rates():
    plan = Plan(0.01)
    assert rate_balanced(plan, 100, 10**6) == pytest.approx(10 / 10**4)
    assert rate_simple(plan, 10**6) == pytest.approx(0.01)
    assert choose_rate(plan, 100, 10**6) == rate_balanced(plan, 100, 10**6)
    assert choose_rate(plan, 20_000, 10**6) == rate_simple(plan, 10**6)
    assert choose_rate(Plan(1e-9), 4, 10) == 1.0
    assert predict_cost("clustered", 16384, 83, 10**9, 2**32, 0.01)[0] < predict_cost("tree", 16384, 83, 10**9, 2**32, 0.01)[0]


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(0, 63), min_size=1, max_size=300), st.sampled_from([0.5, 0.2, 0.05]))
def test_digest_size_and_error(values, eps):
    method = TrieDigest(eps, 64)
    half = len(values) // 2
    parts = [method.own("g", i, {"value": np.array(v, float)}) for i, v in enumerate((values[:half], values[half:])) if v]
    state = method.join("g", parts, 0)
    ids, counts, n = state
    assert n == len(values) == counts.sum() and len(ids) <= 3 * method.factor
    for q, v in method.quantiles(state):
        below, upto = sum(x < v for x in values), sum(x <= v for x in values)
        assert max(0, below - q * n / 100 - 1, q * n / 100 - upto) <= eps * n + 1e-9


def test_digest_keeps_counts_that_exceed_the_cap():
    ids, counts = compress(np.array([64, 65, 70]), np.array([5, 5, 1]), 64, 4)
    assert dict(zip(ids, counts))[64] == 5 and dict(zip(ids, counts))[65] == 5 and counts.sum() == 11


@settings(max_examples=40, deadline=None)
@given(st.lists(st.lists(st.integers(0, 1000), min_size=1, max_size=60), min_size=1, max_size=8))
def test_interval_bounds_hold(sets):
    sets = [np.array(s) + np.random.default_rng(i).random(len(s)) for i, s in enumerate(sets)]
    whole = np.sort(np.concatenate(sets))
    s = pruned(exact(sets[0]), 5)
    for other in sets[1:]:
        s = pruned(combined(s, pruned(exact(other), 5)), 20)
    v, lo, hi, n = s
    true = np.searchsorted(whole, v) + 1
    assert n == len(whole) and (lo <= true).all() and (true <= hi).all()


@pytest.mark.parametrize("variant", ["height", "log2", "loghe"])
def test_interval_variants_meet_eps(variant):
    rng, eps, topo = np.random.default_rng(3), 0.05, T.kary(63, 2)
    sets = {v: rng.normal(size=40) for v in range(63)}
    method = IntervalSummary(variant, eps, 63 * 40, topo.height)
    inbox: dict = {}
    for v in topo.bottom_up:
        state = method.join("g", [*inbox.get(v, []), method.own("g", v, {"value": sets[v]})], 0)
        inbox.setdefault(int(topo.parent[v]), []).append(state)
    whole = np.sort(np.concatenate(list(sets.values())))
    for answer in ("nearest", "floor"):
        for q, x in method.quantiles(inbox[-1][0], answer=answer):
            assert abs(np.searchsorted(whole, x) - q * len(whole) / 100) <= eps * len(whole)
