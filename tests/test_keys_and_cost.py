"""Key calculus, range translation, cost model: worked examples, brute force and properties. No Spark."""

import datetime
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from cubeblocks.dsl import parse_graph
from cubeblocks.keys import BlockKey, generalize, is_feasible, measure_keys, merge, minimal_key, record_side, widen
from cubeblocks.plans import cost
from cubeblocks.plans.blocks import block_accounting
from cubeblocks.plans.optimizer import Stats, candidate_keys, choose_plan
from cubeblocks.schema import ALL, CubeSchema, Grain, Hierarchy, Offset, date_levels, integer_levels, level
from cubeblocks.workloads import graphs
from cubeblocks.workloads.cubes import EV, SALES

DATES = Hierarchy("D", date_levels("d"))
TIME = EV["T"]


def test_running_example_keys():
    keys = measure_keys(graphs.running_example())
    assert str(keys["m1"]) == "<E:type, T:minute>" and str(keys["m3"]) == "<E:type, T:hour>"
    assert str(minimal_key(graphs.running_example())) == "<E:type, T:hour(0,1)>"


def test_feasibility():
    g = graphs.running_example()
    assert is_feasible(BlockKey.of(E="type"), g) and is_feasible(BlockKey.of(), g)
    assert is_feasible(BlockKey.of({"T": (0, 1)}, T="hour"), g) and is_feasible(BlockKey.of({"T": (-1, 2)}, E="type", T="hour"), g)
    assert is_feasible(BlockKey.of({"T": (0, 1)}, E="type", T="day"), g)
    assert not is_feasible(BlockKey.of(E="type", T="hour"), g)
    assert not is_feasible(BlockKey.of({"T": (0, 10)}, E="type", T="minute"), g)


@pytest.mark.parametrize(("make", "key"), [(graphs.q1_events, "<E:type, T:hour>"), (graphs.q1_sales, "<B:part>"), (graphs.q2, "<C:customer, O:month>"), (graphs.q3, "<B:brand, S:month>"), (graphs.q4, "<L:supplier, S:month>"), (graphs.q5, "<E:type, T:hour(-6,0)>"), (graphs.q6, "<E:type, T:hour(-24,0)>")])
def test_workload_keys(make, key):
    assert str(minimal_key(make())) == key


def test_calendar_translation():
    assert DATES.translate(Offset(-10, 60), "day", "month") == Offset(-1, 3)
    assert DATES.translate(Offset(-1, 2), "month", "day") == Offset(-61, 91)


@given(st.integers(-90, 0), st.integers(0, 90))
@settings(max_examples=60, deadline=None)
def test_day_to_month_is_sound_and_tight(lo, hi):
    got = DATES.translate(Offset(lo, hi), "day", "month") if (lo, hi) != (0, 0) else Offset()
    start = datetime.date(1999, 1, 1)
    month = lambda d: d.year * 12 + d.month
    deltas = [month(start + datetime.timedelta(i + o)) - month(start + datetime.timedelta(i)) for i in range(0, 1500) for o in (lo, hi)]
    assert (min(deltas), max(deltas)) == (got.lo, got.hi)


@given(st.integers(-200, 200), st.integers(0, 100))
@settings(max_examples=60, deadline=None)
def test_uniform_translation_covers(lo, width):
    o = Offset(lo, lo + width)
    up = TIME.translate(o, "minute", "hour") if o else Offset()
    for x in range(0, 180):
        for y in (x + o.lo, x + o.hi):
            assert up.lo <= y // 60 - x // 60 <= up.hi
    down = TIME.translate(o, "hour", "minute") if o else Offset(-59, 59)
    for x in (0, 59, 60):
        for y in ((x // 60 + o.lo) * 60, (x // 60 + o.hi) * 60 + 59):
            assert not o or down.lo <= y - x <= down.hi


def _small_schema():
    return CubeSchema((Hierarchy("X", integer_levels("x", {"x1": 1, "x2": 2, "x4": 4})), Hierarchy("Y", (level("y", "y"), level("yy", "yy")))))


def _all_keys(schema):
    for x in ("x1", "x2", "x4", ALL):
        for y in ("y", "yy", ALL):
            for lo in range(-4, 1) if x != ALL else (0,):
                for hi in range(0, 5) if x != ALL else (0,):
                    yield BlockKey.of({"X": (lo, hi)}, X=x, Y=y)


@given(st.integers(0, 10_000))
@settings(max_examples=25, deadline=None)
def test_minimal_key_against_coverage(seed):
    """Over a small domain: the minimal key's blocks cover every measure's records, and every feasible key covers the minimal key's."""
    r, schema = random.Random(seed), _small_schema()
    steps = {"x1": 1, "x2": 2, "x4": 4}
    from cubeblocks.graph import MeasureGraph

    g = MeasureGraph(schema)
    g.basic("b", Grain.of(X="x1", Y="y"), "count")
    src, at = "b", "x1"
    cover = {"b": lambda x: {x}}
    for i in range(r.randint(1, 3)):
        name, kind = f"m{i}", r.choice(["siblings", "children"])
        f = cover[src]
        if kind == "children" and at != "x4":
            up = {"x1": "x2", "x2": "x4"}[at]
            g.from_children(name, Grain.of(X=up, Y="y"), "sum", src)
            cover[name] = lambda x, f=f: f(2 * x) | f(2 * x + 1)
            at = up
        else:
            lo, hi = r.randint(-2, 0), r.randint(0, 2)
            g.from_siblings(name, "sum", src, {"X": Offset(lo, hi)})
            cover[name] = lambda x, f=f, lo=lo, hi=hi: set().union(*[f(x + k) for k in range(lo, hi + 1)])
        src = name
    key = minimal_key(g)
    assert key.grain.level("X") != ALL

    def feasible(k):
        x = k.grain.level("X")
        if x == ALL:
            return True
        o = k.range("X")
        for m in g.topo():
            for region in range(0, 8):
                first = region * steps[m.grain.level("X")]
                home = first // steps[x]
                if steps[m.grain.level("X")] > steps[x]:
                    return False
                if any(not home + o.lo <= c // steps[x] <= home + o.hi for c in cover[m.name](region)):
                    return False
        return True

    assert feasible(key)
    for k in _all_keys(schema):
        if k.covers(key, schema):
            assert feasible(k)
        elif k.grain.level("X") in (key.grain.level("X"),):
            assert not feasible(k)


def test_merge_properties():
    a, b, c = BlockKey.of({"T": (0, 9)}, E="type", T="minute"), BlockKey.of({"T": (-2, 0)}, E="type", T="hour"), BlockKey.of(T="minute", U="u4")
    assert merge(EV, a, b) == merge(EV, b, a) == BlockKey.of({"T": (-2, 1)}, E="type", T="hour")
    assert merge(EV, merge(EV, a, b), c) == merge(EV, a, merge(EV, b, c))
    assert merge(EV, a, a) == a
    assert widen(a, Grain.of(E="type", T="minute"), {"T": Offset(-1, 3)}, EV) == BlockKey.of({"T": (-1, 12)}, E="type", T="minute")
    assert record_side(a)["T"] == Offset(-9, 0)
    assert generalize(a, EV, "T", "hour") == BlockKey.of({"T": (0, 1)}, E="type", T="hour")


def test_alternative_chains():
    assert SALES["B"].common("brand", "type") == ALL and SALES["B"].common("part", "type") == "type"


def test_dsl_and_validation():
    with pytest.raises(ValueError, match="source"):
        parse_graph("a @ E:type = sum children nothing", EV)
    with pytest.raises(ValueError, match="numeric"):
        parse_graph("a @ E:type = count(1)\nb = sum siblings a E(0,1)", EV)
    g = parse_graph([{"kind": "basic", "name": "a", "grain": {"E": "type", "T": "hour"}, "agg": "count"}, {"kind": "siblings", "name": "b", "agg": "sum", "source": "a", "offsets": {"T": (-1, 0)}}], EV)
    assert "a -> b" in g.to_dot() and g.components() == [["a", "b"]]


def test_block_accounting():
    assert block_accounting(6, 0, 2, 1) == (12, 4) and block_accounting(6, 0, 2, 2) == (8, 2)
    assert block_accounting(6, 0, 2, 1, "partial") == (15, 6) and block_accounting(6, 0, 2, 2, "partial") == (10, 3)


@pytest.mark.parametrize(("n", "m"), [(1000, 10), (10_000, 50)])
def test_model_against_simulation(n, m):
    assert cost.model_peak(n, n, m) == pytest.approx(cost.simulated_peak(n, n, m, 150), rel=0.03)


@pytest.mark.parametrize(("n", "m", "d"), [(480, 50, 10), (1000, 50, 4), (720, 8, 1), (3600, 50, 24), (10_000, 100, 60)])
def test_best_cf_against_brute_force(n, m, d):
    best = min(range(1, n + 1), key=lambda cf: (cost.model_peak(1.0, n, m, d, cf), cf))
    assert cost.model_peak(1.0, n, m, d, cost.best_cf(n, m, d)) <= cost.model_peak(1.0, n, m, d, best) * 1.0001
    assert cost.model_peak(1.0, n, m, d, 1) > 1.3 * cost.model_peak(1.0, n, m, d, best)


def test_peak_falls_with_regions():
    peaks = [cost.model_peak(1e6, n, 50) for n in (100, 1000, 10_000, 100_000)]
    assert peaks == sorted(peaks, reverse=True)


def test_candidates_and_choice():
    g = graphs.running_example()
    assert [str(k) for k in candidate_keys(minimal_key(g))] == ["<E:type>", "<E:type, T:hour(0,1)>"]
    stats = Stats(10_000, {(h.name, x.name): 1 for h in EV.hierarchies for x in h.levels} | {("E", "type"): 5, ("T", "hour"): 720})
    p = choose_plan(g, stats, 8)
    assert str(p.key) == "<E:type, T:hour(0,1)>" and p.cf == 10 and p.peak == pytest.approx(1687, abs=2)
    assert choose_plan(g, stats, 50).cf == 5
    assert choose_plan(g, stats, 50, policy="min_blocks", x=4).blocks >= 200
