"""Worked examples, published runs, bounds, and equalities between selectors."""

import math

import pytest

from grainwise.operators import costs
from grainwise.operators.cube import FLAT, HIER
from grainwise.operators.order import Dimension, GrainOrder, OrderError, hypercube_catalog, hypercube_covers
from grainwise.plans import bounds, hypercube, select_baselines
from grainwise.plans.catalogue import PAPER_FLAT, PAPER_HIER, WEIGHTS
from grainwise.plans.select_distributed import greedy_frames
from grainwise.plans.select_greedy import (
    advise_k,
    greedy_count,
    greedy_lazy,
    greedy_order,
    greedy_space,
    greedy_space_guarded,
    plan_for,
)


def test_toy_gains_round_by_round():
    order, sizes = bounds.toy_case()
    assert [int(costs.gain(order, g, ["a"], sizes)) for g in "bcdefgh"] == [250, 125, 160, 210, 120, 99, 90]
    assert [int(costs.gain(order, g, ["a", "b"], sizes)) for g in "cdefgh"] == [50, 60, 60, 70, 49, 40]
    assert [int(costs.gain(order, g, ["a", "b", "f"], sizes)) for g in "cdegh"] == [25, 60, 50, 49, 30]
    run = greedy_count(order, sizes, 3)
    assert run.picks == ["b", "f", "d"] and [s.time for s in run.steps] == [800, 550, 480, 420]
    assert select_baselines.optimum_count(order, sizes, 3).steps[-1].time == 420
    assert costs.set_gain(order, run.picks, sizes) == 380 == run.gain


def test_hard_case():
    order, sizes = bounds.hard_case_two()
    run = greedy_count(order, sizes, 2)
    assert len(order) == 84 and [s.gain for s in run.steps[1:]] == [4141, 2100] and run.gain == 6241
    assert costs.set_gain(order, ["b", "d"], sizes) == 8200


def test_published_run():
    run = greedy_order(HIER.order, PAPER_HIER)
    assert run.stored == ["c,p", "n,s", "n,t", "c", "p", "c,s", "n,p", "c,t", "t", "n", "s", "none"]
    times = [72, 48, 36, 30.1, 24.3, 23.3, 22.3, 22.3]
    spaces = [6, 6, 6, 6.1, 6.3, 11.3, 16.3, 22.3]
    for step, t, s in zip(run.steps, times, spaces, strict=False):
        assert abs(step.time / 1e6 - t) <= 0.06 and abs(step.space / 1e6 - s) <= 0.06
    assert advise_k(run) == 4


def test_published_flat_sizes():
    run = greedy_order(FLAT.order, PAPER_FLAT)
    assert run.picks[:5] == ["p,s", "c", "s", "p", "none"] and [s.gain for s in run.steps[-2:]] == [0, 0]
    assert set(select_baselines.prune_useless(FLAT.order, PAPER_FLAT)) == {"p,c", "s,c"}
    kept = [g for g in PAPER_FLAT if g not in ("p,c", "s,c")]
    assert round(costs.space_saving(kept, PAPER_FLAT), 3) == 0.628
    assert round(costs.dependent_share("p,s,c", PAPER_FLAT), 3) == 0.686
    assert costs.total_time(FLAT.order, kept, PAPER_FLAT) == costs.total_time(FLAT.order, list(PAPER_FLAT), PAPER_FLAT)


def test_bounds():
    assert [round(bounds.greedy_floor(k), 4) for k in (1, 2, 3, 4, 10)] == [1, 0.75, 0.7037, 0.6836, 0.6513]
    assert round(bounds.greedy_floor(), 2) == 0.63
    for seed in range(60):
        order, sizes = bounds.random_case(seed)
        for k in (1, 2, 3, 4):
            assert bounds.gain_ratio(order, sizes, k) >= bounds.greedy_floor(k) - 1e-12
            run = greedy_count(order, sizes, k)
            best = select_baselines.optimum_count(order, sizes, k).gain
            assert best <= bounds.online_bound(order, sizes, run, k) + 1e-9
    for k in (2, 3):
        greedy, columns, ratio = bounds.hard_ratio(k, 30)
        assert bounds.greedy_floor(k) <= ratio < bounds.greedy_floor(k) + 0.02


def test_overshoot_reaches_its_share():
    for seed in range(40):
        order, sizes = bounds.random_case(seed)
        run = greedy_space(order, sizes, 600, "overshoot")
        best = select_baselines.optimum_space(order, sizes, run.notes["used"])
        assert run.gain >= bounds.greedy_floor() * best.gain - 1e-9
        assert greedy_space_guarded(order, sizes, 600).gain >= greedy_space(order, sizes, 600).gain


def test_certificates():
    star = [("r", x) for x in "abc"]
    order, sizes = GrainOrder.from_edges(star), {"r": 10, "a": 1, "b": 1, "c": 1}
    told = bounds.certificate(greedy_count(order, sizes, 2))
    assert told["all_equal"] and bounds.gain_ratio(order, sizes, 2) == 1
    sizes = {"r": 1000, "a": 1, "b": 999, "c": 999}
    assert bounds.certificate(greedy_count(order, sizes, 3))["first_dominates"]


def test_selectors_agree(spark):
    for seed in range(8):
        order, sizes = bounds.random_case(seed)
        want = [(s.grain, s.gain) for s in greedy_count(order, sizes, 5).steps]
        assert [(s.grain, s.gain) for s in greedy_lazy(order, sizes, 5).steps] == want
    order, sizes = bounds.toy_case()
    frame = spark.createDataFrame(list(sizes.items()), "grain string, rows bigint")
    weights = spark.createDataFrame([(g, 1.0) for g in order], "grain string, weight double")
    for w in (None, weights):
        got = greedy_frames(spark, order.covers_frame(spark), frame, "a", 3, w).collect()
        assert [(r["grain"], r["gain"]) for r in got] == [("a", None), ("b", 250), ("f", 70), ("d", 60)]


def test_masks_agree_with_names(spark):
    names = list("abcdef")
    order = GrainOrder.hypercube(names)
    sizes = {g: float(min(3 ** order.rank(g) + order.mask(g), 500)) for g in order}
    catalog = hypercube_catalog(spark, names)
    assert hypercube_covers(catalog).count() == 3**6
    frame = catalog.join(spark.createDataFrame(list(sizes.items()), "grain string, rows double"), "grain").selectExpr("mask AS grain", "cast(rows AS bigint) AS rows")
    got = greedy_frames(spark, hypercube_covers(catalog), frame, 63, 4).collect()
    assert [r["gain"] for r in got[1:]] == [s.gain for s in greedy_count(order, sizes, 4).steps[1:]]


def test_weights():
    order, sizes = HIER.order, PAPER_HIER
    even = {g: 1 / 12 for g in order}
    assert greedy_count(order, sizes, 5, even).picks == greedy_count(order, sizes, 5).picks
    assert greedy_count(order, sizes, 1, {"t": 1.0}).picks == ["t"]
    assert costs.weighted_time(order, ["c,p"], sizes, WEIGHTS) == sum(WEIGHTS.values()) * 6_000_000


def test_sizes_of_the_given_cube():
    sizes = dict(zip(["c,p", "c,s", "c,t", "c", "n,p", "n,s", "n,t", "n", "p", "s", "t", "none"], [59391, 39907, 8930, 1500, 34730, 1250, 150, 25, 2000, 50, 6, 1], strict=True))
    run = greedy_order(HIER.order, sizes)
    assert run.picks == ["c,t", "n,s", "p", "n,p", "c,s", "n,t", "c", "s", "t", "n", "none"] and run.steps[-1].time == 147_940
    assert greedy_space(HIER.order, sizes, math.inf).picks == ["none", "t", "n", "s", "n,t", "n,s", "c", "p", "c,t", "n,p", "c,s"]
    tenth = greedy_space(HIER.order, sizes, 5939.1)
    assert tenth.steps[-1].time == 242_546 and tenth.steps[-1].space == 64_373
    few = greedy_space(HIER.order, sizes, 0.05 * 59391)
    assert few.steps[-1].time == 357_828 and select_baselines.optimum_space(HIER.order, sizes, 0.05 * 59391).steps[-1].time == 300_062
    assert plan_for(HIER.order, sizes, k=2).picks == ["c,t", "n,s"] and plan_for(HIER.order, sizes, budget=10).picks == ["none", "t"]
    with pytest.raises(ValueError):
        plan_for(HIER.order, sizes)


def test_order_rules():
    days = Dimension.calendar("time", "at")
    assert days.derives("year", "day") and not days.derives("month", "week") and not days.derives("week", "month") and days.derives("none", "week")
    order = HIER.order
    names = list(order)
    for a in names:
        assert order.derives(a, a) and order.derives(a, order.base) and a in order.coverage(a) and a in order.ancestors(a)
        for b in names:
            assert not (a != b and order.derives(a, b) and order.derives(b, a))
            assert (b in order.coverage(a)) == order.derives(b, a) == (a in order.ancestors(b))
            for c in names:
                assert not (order.derives(a, b) and order.derives(b, c)) or order.derives(a, c)
    assert order.is_lattice() and order.join("n,s", "c") == "c,s" and order.meet("c,s", "n,t") == "n"
    assert order.parse("t, c") == "c,t" and order.parse("none,n") == "n" and order.parse("") == "none"
    assert GrainOrder.hypercube("zbnmo").rank_counts() == {0: 1, 1: 5, 2: 10, 3: 10, 4: 5, 5: 1}
    assert not GrainOrder.from_edges([("r", "a"), ("r", "b"), ("a", "x"), ("a", "y"), ("b", "x"), ("b", "y")]).is_lattice()
    for bad in ([("a", "b"), ("b", "a")], [("a", "c"), ("b", "c")]):
        with pytest.raises(OrderError):
            GrainOrder.from_edges(bad)
    with pytest.raises(OrderError):
        order.parse("p,s")
    assert '"c,p" -> "n,p"' in order.to_dot()


def test_hypercubes_against_enumeration():
    for n, r, m in [(4, 4, 200), (6, 3, 100), (10, 2, 64), (10, 2, 16), (5, 10, 1e4), (8, 2, 1e9)]:
        masks = range(1 << n)
        own = [min(float(r) ** bin(x).count("1"), m) for x in masks]
        space, time = hypercube.time_best(n, r, m)
        assert time == sum(own) and space == sum(s for x, s in zip(masks, own, strict=True) if s < m and x != (1 << n) - 1) + m
        assert hypercube.base_only(n, m) == (m, m * 2**n)
        x = hypercube.regime(n, r, m)
        if x.case == "cliff above peak":
            assert x.exact_time <= x.printed_time
        if x.case == "cliff at or below half":
            assert 0.5 < x.exact_time / x.printed_time <= 1
    assert hypercube.cliff_rank(10, 10**7) == 7 and hypercube.cliff_rank(10, 10**7 + 1) == 8 and hypercube.cliff_rank(2, 64) == 6
    assert hypercube.peak_rank(10, 10) == 9 and hypercube.peak_rank(10, 2) == 7
    assert hypercube.time_best(4, 4, 200, True)[1] == hypercube.time_best(4, 4, 200)[1]


def test_cost_models():
    assert costs.LinearCost({"a": 10}, 2, 1).of("a") == 21 and costs.ByteCost({"a": 10}, {"a": 8}).of("a") == 80
    assert [costs.point_cost(10, m) for m in ("full", "half", "indexed")] == [10, 5, 1]
    rows = [(10_000, 2.38), (800_000, 20.77), (6_000_000, 226.23)]
    assert [round(costs.time_ratio(t, s, 2.07) * 1e5, 2) for s, t in rows] == [3.1, 2.34, 3.74]
