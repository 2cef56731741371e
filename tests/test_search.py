"""Searches against exhaustive ones, and the properties that hold for every input."""

import itertools
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from evencut.operators import bounds, costs, pair, search
from evencut.operators.search import Ranks


def ranks_from(keys):
    values, counts = np.unique(keys, return_counts=True) if len(keys) else ([], np.zeros(0, np.int64))
    return search.ranks_of(np.asarray(counts, np.int64)), list(values)


def breadth_of(keys, chosen):
    parts = [0] * (len(chosen) + 1)
    for x in keys:
        if x not in chosen:
            parts[sum(c < x for c in chosen)] += 1
    return max(parts)


@settings(max_examples=150, deadline=None)
@given(st.lists(st.integers(0, 9), max_size=14), st.integers(0, 5))
def test_optimum_is_exhaustive_optimum(keys, k):
    ranks, values = ranks_from(keys)
    bound, ordinals = search.optimum(ranks, k)
    best = min(breadth_of(keys, c) for r in range(min(k, len(values)) + 1) for c in itertools.combinations(values, r))
    assert bound == best == breadth_of(keys, [values[j] for j in ordinals])
    assert bound <= bounds.guarantee(len(keys), k) or not keys
    sizes = search.part_sizes(ranks, ordinals)
    assert sum(sizes) == len(keys) and max(sizes[0::2]) <= bound
    if bound:
        assert search.chain(ranks, bound - 1, k) is None


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(0, 30), min_size=1, max_size=60), st.integers(0, 6))
def test_feasibility_is_monotone_and_forced_keys_are_in(keys, k):
    ranks, values = ranks_from(keys)
    verdicts = search.feasible(ranks, np.arange(len(keys) + 1), k)
    assert sorted(verdicts) == verdicts.tolist()
    assert [search.chain(ranks, b, k) is not None for b in range(len(keys) + 1)] == verdicts.tolist()
    _, ordinals = search.optimum(ranks, k)
    if 0 < k <= len(keys):
        need = -(-len(keys) // k)
        assert all(j in ordinals for j in range(len(values)) if ranks.hi[j] - ranks.lo[j] >= need)


@pytest.mark.parametrize(("d", "keys_left"), [(2048, 4), (2040, 3)])
def test_uniform_closed_form(d, keys_left):
    bound, _ = search.optimum(search.ranks_of(np.full(d, 4, np.int64)), 511)
    assert bound == 4 * keys_left == 4 * bounds.keys_guarantee(d, 511)


def test_edges():
    for keys, k, want in (([], 3, 0), ([5], 0, 1), ([5] * 9, 1, 0), ([1, 2, 3], 5, 0), ([1, 1, 2], 0, 3)):
        assert search.optimum(ranks_from(keys)[0], k)[0] == want
    assert search.optimum(ranks_from([1, 2, 3])[0], 5, min_bound=1)[0] == 1


def test_optimal_sets_do_not_nest():
    ranks, values = ranks_from(range(1, 7))
    assert [[int(values[j]) for j in search.optimum(ranks, k)[1]] for k in (1, 2, 3)] == [[4], [3, 6], [2, 4, 6]]


def test_probes_grow_with_k():
    ranks = search.ranks_of(np.random.default_rng(0).integers(1, 9, 20_000))
    probes = []
    for k in (63, 127, 255, 511):
        before = ranks.effort.probes
        search.optimum(ranks, k)
        probes.append(ranks.effort.probes - before)
    assert all(1.2 < b / a < 3 for a, b in zip(probes, probes[1:], strict=False))


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 6), min_size=1, max_size=80), st.integers(1, 5), st.integers(1, 12))
def test_slow_and_fast_walks_enclose_the_true_one(counts, k, spacing):
    ranks = search.ranks_of(np.array(counts, np.int64))
    keep = (ranks.hi - 1) // spacing != (ranks.lo - 1) // spacing
    some = Ranks(ranks.lo[keep], ranks.hi[keep], ranks.n)
    true, top = search.optimum(ranks, k)[0], ranks.n
    assert search.least_bound(some, k, 0, top, "fast") <= true <= search.least_bound(some, k, 0, top + spacing, "slow")


def pair_brute(a, b, k, cost):
    values = sorted(set(a) | set(b))

    def worst(chosen):
        parts = [[0, 0] for _ in range(len(chosen) + 1)]
        for side, keys in enumerate((a, b)):
            for x in keys:
                if x not in chosen:
                    parts[sum(c < x for c in chosen)][side] += 1
        return max(int(cost.of(np.int64(x), np.int64(y))) for x, y in parts)

    return min(worst(c) for r in range(min(k, len(values)) + 1) for c in itertools.combinations(values, r))


def pair_ranks(a, b):
    values = sorted(set(a) | set(b))
    return pair._ranks(np.array([a.count(v) for v in values], np.int64), np.array([b.count(v) for v in values], np.int64)), values


@pytest.mark.parametrize("cost", [costs.total, costs.largest, costs.product, costs.left_only, costs.hash_join(), costs.hash_join(cache_rows=2, probe_miss=5, width2=2)])
def test_pair_optimum_is_exhaustive_optimum(cost):
    rng = random.Random(6)
    for _ in range(60):
        a, b, k = [rng.randrange(8) for _ in range(rng.randrange(9))], [rng.randrange(8) for _ in range(rng.randrange(9))], rng.randrange(4)
        ranks, _ = pair_ranks(a, b)
        bound, ordinals = pair.optimum(ranks, k, cost)
        assert bound == pair_brute(a, b, k, cost) and len(ordinals) <= k


def test_pair_agrees_with_single_searches():
    rng = random.Random(8)
    for _ in range(100):
        a, b, k = [rng.randrange(12) for _ in range(20)], [rng.randrange(12) for _ in range(15)], rng.randrange(5)
        assert pair.optimum(pair_ranks(a, b)[0], k, costs.total)[0] == search.optimum(ranks_from(a + b)[0], k)[0]
        assert pair.optimum(pair_ranks(a, [])[0], k, costs.left_only)[0] == search.optimum(ranks_from(a)[0], k)[0]


def test_pair_fixture():
    a, b = [1] * 6 + list(range(2, 9)), [2, 2] + [5] * 5 + [7, 9, 9, 10]
    for cost, k, bound, keys in ((costs.total, 2, 7, [2, 5]), (costs.hash_join(), 2, 13, [3, 6]), (costs.total, 3, 5, [1, 5, 9]), (costs.hash_join(), 3, 6, [2, 5, 9])):
        ranks, values = pair_ranks(a, b)
        got, ordinals = pair.optimum(ranks, k, cost)
        assert (got, [values[j] for j in ordinals]) == (bound, keys)


def test_costs_are_monotone():
    assert all(costs.check_monotone(make()) for make in costs.NAMED.values())
    assert not costs.check_monotone(costs.Cost("falling", lambda a, b: a - b, lambda a, b: a - b))
    with pytest.raises(ValueError, match="cannot cost less"):
        costs.hash_join(probe=3, probe_miss=1)
