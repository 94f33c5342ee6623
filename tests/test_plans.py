"""The plan search: worked examples, invariants on random histograms, brute force."""

import itertools
import math
from fractions import Fraction

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from spark_perturb.functions import params
from spark_perturb.plans import search
from spark_perturb.workloads import fixtures as fx

TEN = fx.TEN_VALUES
PRIOR, POST = fx.TEN_CAPS


def test_published_keep_and_swap():
    keep = [round(100 * params.solve_keep(m, 5)) for m in fx.DOMAIN_SIZES]
    swap = [round(100 * params.solve_swap(m, 5)) for m in fx.DOMAIN_SIZES]
    assert keep == [5, 5, 7, 22, 31, 36, 40, 67] and swap == [1, 1, 2, 6, 8, 9, 10, 17]
    assert f"{params.solve_swap(15000, 5):.1e}" == "6.7e-05" and f"{5 / 15004:.1e}" == "3.3e-04"
    assert f"{params.solve_swap(5390, 5):.1e}" == "1.9e-04" and f"{params.solve_keep(5390, 5):.1e}" == "7.4e-04"


def test_published_whole_keep():
    got = [100 * params.solve_keep(50, params.max_amp(1 / 13.5, 1 / k)) for k in fx.POST_LEVELS]
    assert [round(x, 2) for x in got] == [2.91, 4.08, 5.96, 9.50]


def test_worked_example():
    assert search.spread_level(TEN, set(TEN)) == 3
    blocks = search.carve_blocks(TEN, 3)
    assert blocks == [{1: 6, 2: 6, 3: 6}, {1: 4, 4: 4, 5: 4}, {1: 2, 2: 2, 6: 2}, {4: 1, 6: 1, 7: 1}, {8: 1, 9: 1, 10: 1}]
    assert [b + 1 for b in search.order_blocks(blocks)] == [1, 3, 2, 4, 5]
    plan = search.plan_split(TEN, PRIOR, POST)
    assert [s.counts for s in plan.subs] == list(fx.PRINTED_SPLIT)
    assert [round(s.amp, 9) for s in plan.subs] == [4, 10]
    assert [Fraction(s.keep + s.swap).limit_denominator(100) for s in plan.subs] == [Fraction(4, 9), Fraction(2, 3)]
    assert [Fraction(s.swap).limit_denominator(100) for s in plan.subs] == [Fraction(1, 9), Fraction(1, 15)]
    a = params.confidence_factor(0.05)
    assert round(plan.bound / a, 5) == 0.52577
    assert round(search.whole_plan(TEN, PRIOR, POST).bound / a, 5) == 0.54006
    stated = search.whole_plan(TEN, PRIOR, POST, prior_mode="stated").subs[0]
    assert Fraction(stated.keep + stated.swap).limit_denominator(100) == Fraction(4, 13)


hists = st.dictionaries(st.integers(0, 40), st.integers(1, 60), min_size=1, max_size=14)


@settings(max_examples=150, deadline=None)
@given(hists, st.sampled_from([1.0, 0.5, 0.2, 0.1]))
def test_blocks(hist, cap):
    protected = search.protected_values(hist, cap)
    theta = search.spread_level(hist, protected)
    blocks = search.carve_blocks(hist, theta, protected)
    total = {}
    for b in blocks:
        for c, f in b.items():
            assert f > 0
            total[c] = total.get(c, 0) + f
    assert total == hist
    left = dict(hist)
    for k, b in enumerate(blocks):
        if theta:
            assert search.is_balanced(b, theta, protected)
        for c, f in b.items():
            left[c] -= f
        rest = {c: f for c, f in left.items() if f}
        if rest and theta:
            assert search.is_balanced(rest, theta, protected)
        if theta and k < len(blocks) - 1 and all(c in protected for c in hist):
            # one row more of each value would unbalance the rest or is not there
            more = {c: left.get(c, 0) - (1 if c in b else 0) for c in hist}
            assert min(more.values()) < 0 or not search.is_balanced({c: f for c, f in more.items() if f}, theta, protected)


@settings(max_examples=100, deadline=None)
@given(hists, st.sampled_from([(0.3, 0.6), (0.2, 0.9), (0.1, 0.3)]))
def test_split(hist, caps):
    prior, post = caps
    plan = search.plan_split(hist, prior, post)
    whole = search.whole_plan(hist, prior, post)
    assert plan.bound <= whole.bound + 1e-9
    assert sorted(b for r in plan.runs for b in r) == list(range(len(plan.blocks)))
    for s in plan.subs:
        assert s.attained < post
        for c, f in s.counts.items():
            if c in plan.protected and not math.isinf(s.amp):
                assert params.posterior_same(s.amp, f / s.n) <= post + 1e-9
                for y, g in s.counts.items():
                    if y != c:
                        assert params.posterior_other(s.amp, f / s.n, g / s.n) <= post + 1e-9
    by_code = {}
    for c, _, _, lo, hi in plan.quotas():
        by_code.setdefault(c, []).append((lo, hi))
    assert all(sorted(v)[0][0] == 0 and sorted(v)[-1][1] == hist[c] for c, v in by_code.items())


@settings(max_examples=40, deadline=None)
@given(hists)
def test_best_cuts(hist):
    protected = search.protected_values(hist, 0.4)
    blocks = search.carve_blocks(hist, search.spread_level(hist, protected), protected)[:9]
    order = search.order_blocks(blocks)
    n = sum(sum(b.values()) for b in blocks)

    def cost(run):
        counts = {}
        for b in run:
            for c, f in blocks[b].items():
                counts[c] = counts.get(c, 0) + f
        size = sum(counts.values())
        return size / n * search.run_error(size, len(counts), max((f for c, f in counts.items() if c in protected), default=0), 0.8, 0.05)

    best = math.inf
    for cuts in itertools.product([0, 1], repeat=len(order) - 1):
        runs, at = [], 0
        for k, c in enumerate(cuts):
            if c:
                runs.append(order[at : k + 1])
                at = k + 1
        best = min(best, sum(map(cost, [*runs, order[at:]])))
    if math.isinf(best):
        with pytest.raises(ValueError):
            search.merge_blocks(blocks, order, protected, 0.8)
    else:
        assert abs(search.merge_blocks(blocks, order, protected, 0.8)[1] - best) < 1e-12


def test_edges():
    assert search.plan_split({7: 5}, 0.2, 0.5).subs[0].keep == 1.0  # one value, not protected
    assert search.plan_split({1: 50, 2: 50}, 0.1, 0.5).subs[0].keep == 1.0  # nothing protected
    flat = search.plan_split({c: 10 for c in range(50)}, 1 / 13, 1 / 6)
    assert len(flat.subs) == 1
    with pytest.raises(ValueError):
        search.plan_split(TEN, 0.5, 0.4)
    with pytest.raises(ValueError):
        search.plan_split(TEN, *fx.TEN_CAPS, target="predicate")
    assert search.carve_blocks({3: 2, 1: 2, 2: 2}, 2)[0] == {1: 1, 2: 1}  # ties: the smaller code
    assert search.suppression_cap({1: 100, 2: 10, 3: 10}, 3) == 10


@settings(max_examples=100, deadline=None)
@given(hists, st.integers(2, 5))
def test_suppression_cap(hist, k):
    c = search.suppression_cap(hist, k)
    ok = [x for x in range(max(hist.values()) + 1) if k * x <= sum(min(f, x) for f in hist.values())]
    assert c == max(ok)


@settings(max_examples=60, deadline=None)
@given(hists, st.sampled_from([0.4, 0.2]))
def test_remainder_per_value(hist, cap):
    protected = search.protected_values(hist, cap)
    theta = search.spread_level(hist, protected)
    one, many = (search.carve_blocks(hist, theta, protected, r) for r in ("single", "per_value"))
    if theta:
        same = 0
        while same < min(len(one), len(many)) and one[same] == many[same]:
            same += 1
        assert len(one) - same <= 1 and all(len(b) == 1 for b in many[same:])
        assert search.pooled(many, list(range(same, len(many)))) == search.pooled(one, list(range(same, len(one))))


@settings(max_examples=60, deadline=None)
@given(hists, st.integers(1, 4))
def test_longest_run(hist, longest):
    protected = search.protected_values(hist, 0.4)
    blocks = search.carve_blocks(hist, search.spread_level(hist, protected), protected)
    order = search.order_blocks(blocks)
    try:
        runs, bound, cells = search.merge_blocks(blocks, order, protected, 0.8, max_run=longest)
    except ValueError:
        return
    assert max(map(len, runs), default=0) <= longest and cells <= longest * len(order)
    assert bound >= search.merge_blocks(blocks, order, protected, 0.8)[1] - 1e-12
