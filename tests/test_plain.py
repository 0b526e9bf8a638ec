"""Driver-side logic without Spark: covers, splits, intervals, costs, recipes, workloads."""

import math
import statistics

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from agglib import metrics, workloads
from agglib.functions import recipes
from agglib.functions.keys import AggKey, pair
from agglib.operators.memory import DirtyBits
from agglib.operators.tree import cover, height_of, layout_cost
from agglib.plans import cost, planner
from agglib.plans.planner import Options
from agglib.plans.query import IntervalSet, Query, split_range
from agglib.plans.sql import parse


@pytest.mark.parametrize("h", [8, 16, 64])
def test_covers_are_exact_disjoint_and_short(h):
    for a in range(h + 1):
        for b in range(a, h + 1):
            nodes = cover(a, b)
            chunks = sorted(c for level, node in nodes for c in range(node << level, (node + 1) << level))
            assert chunks == list(range(a, b))
            assert len(nodes) <= max(1, 2 * math.log2(h) - 2) or h <= 2


def test_wider_covers():
    for fanout in (4, 16):
        for a in range(0, 70, 3):
            for b in range(a, 200, 7):
                got = sorted(c for level, node in cover(a, b, 0, fanout) for c in range(node * fanout**level, (node + 1) * fanout**level))
                assert got == list(range(a, b))
    assert height_of(469) == 9 and height_of(469, 16) == 3 and height_of(1) == 0


@given(st.integers(0, 500), st.integers(0, 600), st.integers(1, 40), st.integers(0, 500), st.integers(0, 3))
def test_split_covers_the_range_once(lo, hi, w, rows, level):
    s = split_range(lo, hi, w, rows, level)
    got = [p for a, b in s.rest for p in range(a, b)] + list(range(s.first * w, s.last * w))
    assert sorted(got) == list(range(lo, min(hi, rows)))
    assert s.first % (1 << level) == 0 and s.last % (1 << level) == 0
    assert s.last <= rows // w


@given(st.lists(st.tuples(st.integers(0, 40), st.integers(0, 40)), max_size=12), st.integers(0, 40), st.integers(0, 40))
def test_interval_sets(parts, a, b):
    s, plain = IntervalSet(parts), {x for p in parts for x in range(*p)}
    assert {x for p in s.parts for x in range(*p)} == plain and s.size() == len(plain)
    assert {x for p in s.missing(a, b) for x in range(*p)} == set(range(a, b)) - plain
    assert all(y < x for (_, y), (x, _) in zip(s.parts, s.parts[1:], strict=False))
    s.remove(a, b)
    assert {x for p in s.parts for x in range(*p)} == plain - set(range(a, b))
    assert all(x % 4 == 0 and y % 4 == 0 for x, y in s.aligned(4).parts)


def test_cost_equations():
    assert cost.best_chunk(5, 2, 64) == pytest.approx(230.83, abs=0.01)
    assert cost.best_chunk(1, 1, 64) == cost.default_chunk(64) == pytest.approx(92.33, abs=0.01)
    grid = [x / 2 for x in range(20, 4000)]
    best = min(cost.curve(5, 2, 4e7, 8, 64, grid), key=lambda x: x[1])
    assert best[0] == pytest.approx(cost.best_chunk(5, 2, 64), abs=0.5)
    assert cost.synth(5, 2, 4e7, 8, 220, 64) == pytest.approx(best[1], rel=1e-3)  # the curve is flat there
    values = [c for _, c in cost.curve(5, 2, 4e7, 8, 64, [2.0**i for i in range(4, 14)])]
    turn = values.index(min(values))
    assert values[: turn + 1] == sorted(values[: turn + 1], reverse=True) and values[turn:] == sorted(values[turn:])
    shares = [s for _, s in cost.break_even_curve(5, 2, 4, 64, [1e4, 1e6, 1e9])]
    assert shares == sorted(shares, reverse=True) and shares[0] == pytest.approx(0.142, abs=0.001) and shares[2] == pytest.approx(4.1e-6, abs=1e-7)
    for r in (1e4, 1e6, 1e9):
        for s in (64, 256, 4096):
            assert s / 8 < cost.break_even(1, 1, r, 8, s, 64)
    assert cost.delete(2, 3, 1e6, 8, 256) - cost.update(2, 3, 1e6, 8, 256) == pytest.approx(2 * math.log2(1e6 * 8 / 256))
    assert cost.library_bytes(100, 8, 4e7, 8, 256, 1) == pytest.approx(2.0e9, rel=0.01)
    assert cost.chunk_values(1, 1, 1e6, 8, 64) in (8, 16) and cost.trees_per_column(["mean", "var", "std", "corr"]) == (2, 1)


def test_layout_costs_prefer_a_tree_for_each_key():
    got = {name: layout_cost(2, 10, 64, name) for name in ("single", "per_column", "per_stat", "per_column_stat")}
    assert got["per_column_stat"] == (2 * 2 * 10 * 64 - 20, 6.0)
    assert min(got, key=lambda k: got[k][0]) == min(got, key=lambda k: got[k][1]) == "per_column_stat"


def test_choice_and_depth():
    o = Options(width=32)
    edge = cost.break_even(1, 1, 1e5, 8, 256, 64)
    assert planner.choose(Query(("a",), 0, int(edge) - 1, "mean"), 100_000, o)[0] == "scan"
    assert planner.choose(Query(("a",), 0, int(edge) + 2, "mean"), 100_000, o)[0] == "library"
    assert planner.choose(Query(("a",), 0, 5, "mean"), 100_000, Options(allow_scan=False))[0] == "library"
    assert planner.choose(Query(("a",), 0, 9000, "median"), 100_000, o)[0] == "scan"
    assert planner.depth(Query(("a",), 0, 5, "kurtosis"), Options(width=8)) == 2 and planner.depth(Query(("a",), 0, 5, "mean"), Options(width=32)) == 0
    # stopping early never costs more under the model
    for b, k in ((2, 1), (3, 2), (5, 2), (4, 1)):
        s_q, s = cost.best_chunk(b, k, 64), 64.0
        level = cost.min_level(s_q, s)
        assert cost.synth(b, k, 1e6, 8, s * 2**level, 64) <= cost.synth(b, k, 1e6, 8, s, 64) + 1e-9


def test_recipes_share_aggregates():
    keys = lambda s, *c: set(recipes.lookup(s).keys(c).values())
    assert keys("mean", "a") < keys("var", "a") == keys("std", "a") < keys("corr", "a", "b")
    assert keys("cov", "a", "b") | keys("slope", "a", "b") | keys("var", "b") <= keys("corr", "b", "a")
    assert pair("b", "a") == pair("a", "b") and AggKey("a~b", "pxy") in keys("corr", "b", "a")
    assert len(keys("corr", "a", "b")) == 5 and len(keys("kurtosis", "a")) == 4
    assert set(recipes.lookup("slope").keys(("b", "a"), pairwise=True).values()) == {AggKey("a~b", k) for k in ("pxy", "p1a", "p1b", "p2b")}
    assert recipes.route("median") == "scan" and recipes.route("corr") == "library"
    assert recipes.routed_share() > 0.75
    with pytest.raises(KeyError):
        recipes.lookup("median")
    with pytest.raises(KeyError):
        recipes.route("nothing")


@settings(max_examples=60)
@given(st.lists(st.tuples(st.integers(-50, 50), st.integers(-50, 50)), min_size=1, max_size=30))
def test_formulas_against_definitions(rows):
    x, y = (np.array(c, float) for c in zip(*rows, strict=True))
    n = float(len(x))
    v = {"n": n, "p1x": x.sum(), "p2x": (x**2).sum(), "p3x": (x**3).sum(), "p4x": (x**4).sum(), "p1y": y.sum(), "p2y": (y**2).sum(), "pxy": (x * y).sum(), "minx": x.min(), "maxx": x.max()}
    f = lambda s: recipes.lookup(s).finish(recipes.FloatAlgebra, {k: v[k] for k in (*recipes.lookup(s).slots, "n")})
    assert f("mean") == pytest.approx(x.mean()) and f("var") == pytest.approx(x.var(), abs=1e-9)
    assert f("cov") == pytest.approx(((x - x.mean()) * (y - y.mean())).mean(), abs=1e-9)
    assert f("spread") == x.max() - x.min() and f("rms") == pytest.approx(math.sqrt((x * x).mean()))
    assert f("distance") == pytest.approx(np.linalg.norm(x - y), abs=1e-5)
    if x.var() > 0:
        z = (x - x.mean()) / x.std()
        assert f("kurtosis") == pytest.approx((z**4).mean() - 3, abs=1e-6) and f("skewness") == pytest.approx((z**3).mean(), abs=1e-6)
        assert f("slope") == pytest.approx(np.polyfit(x, y, 1)[0], abs=1e-6) and f("intercept") == pytest.approx(np.polyfit(x, y, 1)[1], abs=1e-6)
        if y.var() > 0:
            assert f("corr") == pytest.approx(np.corrcoef(x, y)[0, 1], abs=1e-7) and f("r2") == pytest.approx(f("corr") ** 2)
    else:
        assert f("kurtosis") is None and f("slope") is None and f("corr") is None
    if n > 1:
        assert f("var_samp") == pytest.approx(statistics.variance(x), abs=1e-9)
    else:
        assert f("var_samp") is None and f("var") == 0


def test_undefined_results():
    f = lambda s, **v: recipes.lookup(s).finish(recipes.FloatAlgebra, v)
    assert f("mean", p1x=0.0, n=0.0) is None and f("mean", p1x=None, n=3.0) is None
    assert f("geomean", logx=1.0, negx=1.0, zerox=0.0, n=3.0) is None and f("harmonic", invx=1.0, zerox=2.0, n=3.0) is None
    assert f("product", logx=math.log(6), negx=1.0, zerox=0.0, n=2.0) == pytest.approx(-6) and f("product", logx=0.0, negx=0.0, zerox=1.0, n=2.0) == 0


def test_user_statistics():
    recipes.register("half_mean", 1, ("p1x",), lambda o, v: o.div(v["p1x"], 2.0 * v["n"]))
    assert recipes.lookup("half_mean").finish(recipes.FloatAlgebra, {"p1x": 8.0, "n": 2.0}) == 2.0
    with pytest.raises(ValueError):
        recipes.register("bad", 1, ("nox",), lambda o, v: None)


def test_zoom_sequences():
    got = workloads.zoom(0, 80, 3, 1)
    assert got[:3] == [(0, 80), (0, 40), (40, 80)] and len(got) == 7
    for (a, b), (c, d) in ((got[1], got[2]), (got[3], got[4]), (got[5], got[6])):
        assert b == c and b - a == d - c
    assert (got[3][0], got[4][1]) in got[1:3] and (got[5][0], got[6][1]) in got[3:5]


def test_workloads_follow_their_table():
    cols = [f"c{i}" for i in range(10)]
    u, z = workloads.make("U", 10_000, cols, 3000), workloads.make("Z", 10_000, cols, 3000)
    assert all(500 <= q.hi - q.lo <= 1000 and 0 <= q.lo and q.hi <= 10_000 for q in u + z)
    count = lambda qs: sorted((sum(q.cols[0] == c for q in qs) for c in cols), reverse=True)
    assert count(u)[0] < 1.3 * count(u)[-1] and 1.7 < count(z)[0] / count(z)[1] < 2.4
    up = workloads.make("U+", 10_000, cols, 250)
    assert all((q.lo, q.hi) == (0, 10_000) for q in up[:50]) and all(q.hi - q.lo == 5000 for q in up[50:150]) and all(q.hi - q.lo == 2500 for q in up[150:])
    assert workloads.make("Z+", 10_000, cols, 40) == workloads.make("Z+", 10_000, cols, 40)
    assert all(q.cols[1] == cols[(cols.index(q.cols[0]) + 1) % 10] for q in u if len(q.cols) == 2)
    overlap = {k: metrics.chunk_overlap(workloads.make(k, 10_000, cols, 400), 32) for k in ("U", "Z", "U+", "Z+")}
    assert overlap["U"] < overlap["Z"] and overlap["U"] < overlap["U+"] < 1 and overlap["Z"] < overlap["Z+"]


def test_sql_is_parsed_or_refused():
    t, qs = parse("SELECT mean(a) AS m, corr(a, b) FROM t WHERE pos >= 5 AND pos < 90", 1000)
    assert t == "t" and [(q.cols, q.lo, q.hi, q.stat, n) for q, n in qs] == [(("a",), 5, 90, "mean", "m"), (("a", "b"), 5, 90, "corr", "corr_a_b")]
    assert parse("select var(a) from t where pos between 3 and 9", 1000)[1][0][0].hi == 10
    assert parse("select var(a) from t", 1000)[1][0][0].hi == 1000
    for bad in ("SELECT a FROM t", "SELECT mean(a) FROM t WHERE x > 3", "DELETE FROM t"):
        with pytest.raises((ValueError, KeyError)):
            parse(bad, 10)


def test_queries_are_validated():
    with pytest.raises(KeyError):
        Query(("z",), 0, 5, "mean").validate(["a"])
    with pytest.raises(ValueError):
        Query(("a",), 0, 5, "corr").validate(["a"])
    with pytest.raises(KeyError):
        Query(("a",), 0, 5, "nothing").validate(["a"])


def test_small_measures():
    bits = DirtyBits(100)
    bits.mark([0, 7, 99])
    assert bits.dirty() == [0, 7, 99] and bits.nbytes == 13
    bits.clear()
    assert bits.dirty() == []
    assert metrics.growth([1, 2, 6]) == [2, 3] and metrics.speedup([2.0] * 10, [1.0] * 10, (5, 20)) == {5: 2.0}
    t = metrics.Timer()
    t.run(sum, [1])
    assert len(t.seconds) == 1 and t.running() == t.seconds and t.total >= 0
