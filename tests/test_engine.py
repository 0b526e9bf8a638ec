"""The engine on the tables: golden values, modes, edits, memory, learning, streams."""

import math

import numpy as np
import pytest
from conftest import SF, SF_SMALL
from pyspark.sql import functions as F

from agglib import metrics, workloads
from agglib import queries as Q
from agglib.functions import laws
from agglib.functions.keys import AggKey
from agglib.operators import baselines, chunks, grouped, maintain, memory, ml, positions, tree
from agglib.plans import sql as front
from agglib.plans.engine import Engine
from agglib.plans.planner import Options
from agglib.plans.query import Query
from agglib.sources import tables
from agglib.sources.tables import ColumnSpec
from agglib.streaming import appends, windows

GOLDEN = [
    (0, 15000, 250562.641337333, 20731739099.74879, -1.200781652),
    (100, 1100, 241689.61386, 20841195131.44505, -1.170139566),
    (64, 96, 278148.2134375, 24964284959.85364, -1.527947348),
    (70, 71, 62246.29, 0.0, None),
    (33, 63, 261814.953333, 16006715413.52121, -1.105116274),
    (14990, 15000, 258468.498, 16664542202.45461, -0.839741362),
]


def toy(spark, values, width=4, options=None, **spec):
    df = spark.createDataFrame([(i, *(v if isinstance(v, tuple) else (v,))) for i, v in enumerate(values)], "id long, " + ", ".join(f"c{i} double" for i in range(len(values[0]) if isinstance(values[0], tuple) else 1)))
    n = len(df.columns) - 1
    return Engine.register(df, ["id"], [ColumnSpec(f"c{i}", **spec) for i in range(n)], options=options or Options(width=width, allow_scan=False, adaptive=False))


def test_golden_values(spark):
    e = Q.engine(spark, SF, "orders")
    qs = [Query(("o_totalprice",), a, b, s, 3 * i + j) for i, (a, b, *_) in enumerate(GOLDEN) for j, s in enumerate(("mean", "var", "kurtosis"))]
    for mode in ("online", "scan"):
        got = {r.query_id: r.value for r in e.query_batch(qs, mode).collect()}
        for i, row in enumerate(GOLDEN):
            for j, want in enumerate(row[2:]):
                assert got[3 * i + j] == (pytest.approx(want, rel=1e-8) if want is not None else None)


def test_leaf_sums_of_the_first_rows(spark):
    e = Q.engine(spark, SF, "orders", width=3)
    rows = chunks.build_leaves(e.base.where("pos < 24"), [AggKey("o_totalprice", "p1")], 3, e.exact, e.unit_scales).orderBy("node").collect()
    assert [float(r.value) / 100 for r in rows] == [790772.19, 1259080.57, 379119.88, 468654.50, 674209.59, 661630.02, 544947.88, 925450.02]


def test_five_chunks_ten_columns_two_aggregates(spark):
    e = toy(spark, [tuple(float(i * j % 7) for j in range(10)) for i in range(20)], 4)
    keys = [AggKey(f"c{i}", a) for i in range(10) for a in ("p1", "p2")]
    assert chunks.build_leaves(e.base, keys, 4, e.exact, e.unit_scales).count() == 100


def test_positions_are_dense_with_ties_and_nothing(spark):
    df = spark.createDataFrame([(i % 3, i) for i in range(100)], "a long, b long")
    assert positions.verify_dense(positions.assign(df, ["a", "b"], 7)).first().ok
    assert [r.b for r in positions.assign(df, ["a", "b"], 7).orderBy("pos").limit(3).collect()] == [0, 3, 6]
    assert positions.assign(df.limit(0), ["a"]).count() == 0


def test_batch_equals_one_by_one(spark):
    qs = workloads.make("Z+", 6000, Q.LINE, 12)
    a, b = Q.engine(spark, SF_SMALL, "lineitem"), Q.engine(spark, SF_SMALL, "lineitem")
    batch = {r.query_id: r for r in a.query_batch(qs, "online").collect()}
    for q in qs:
        one = b.query(q, "online")
        r = batch[q.query_id]
        assert (one.value, one.n, one.path, one.nodes, one.base_rows, one.filled_chunks) == (pytest.approx(r.value), r.n, r.path, r.nodes, r.base_rows, r.filled_chunks)


def test_nodes_at_the_driver_answer_the_same(spark):
    e = Q.engine(spark, SF_SMALL, "lineitem")
    e.build_offline(workloads.STATS, Q.LINE)
    qs = workloads.make("U", e.rows, Q.LINE, 8)
    want = {r.query_id: r.value for r in e.query_batch(qs, "offline").collect()}
    assert e.load_hot() == 0
    for q in qs:
        assert e.query(q, "offline").value == pytest.approx(want[q.query_id], rel=1e-9)


def test_modes_read_less_and_less(spark):
    for kind in ("U", "Z", "U+", "Z+"):
        acc = {}
        for mode in ("scan", "online", "speculative", "offline"):
            e = Q.engine(spark, SF, "lineitem")
            if mode == "offline":
                for k in e.keys_of(workloads.STATS, Q.LINE):
                    e.catalog.covered(k).add(0, e.full_chunks)
            acc[mode] = metrics.access_of(e, workloads.make(kind, e.rows, Q.LINE, 500), mode)
        for a, b in (("offline", "online"), ("online", "scan"), ("speculative", "scan")):
            assert all(x <= y for x, y in zip(acc[a].cumulative(), acc[b].cumulative(), strict=True))
        assert sum(acc["scan"].rows) > 4 * sum(acc["online"].rows) > 8 * sum(acc["offline"].rows)
        if kind in ("U", "Z"):  # zoomed ranges end below the break-even, where both scan
            assert sum(acc["online"].rows[400:]) < 0.2 * sum(acc["scan"].rows[400:])


def test_a_series_twice_reads_no_chunk_again(spark):
    e = Q.engine(spark, SF, "lineitem")
    plans = [e._settle(e.plan(q), "online") for q in workloads.motivation(e.rows, "l_quantity", "l_extendedprice")]
    assert sum(p.filled_chunks for p in plans[:6]) > 0 and sum(p.filled_chunks for p in plans[6:]) == 0


def test_speculation_serves_a_later_statistic(spark):
    e = Q.engine(spark, SF_SMALL, "lineitem")
    e.query(Query(("l_tax",), 0, 5984, "mean"), "speculative")
    later = e.query(Query(("l_tax",), 0, 5984, "kurtosis"), "speculative")
    assert later.filled_chunks == 0 and later.base_rows == 0 and later.value is not None


def test_scans_and_edges_may_leave_chunks(spark):
    plain, learn = (Engine(*_parts(spark), Options(width=32, learn_on_scan=x)) for x in (False, True))
    short = Query(("o_totalprice",), 40, 170, "mean")
    for e, kept in ((plain, 0), (learn, 3)):
        got = e.query(short)
        assert got.path == "scan" and got.base_rows == 130 and got.filled_chunks == kept
        assert got.value == pytest.approx(plain.query(short, "scan").value)
    assert learn.catalog.covered(AggKey("o_totalprice", "p1")).parts == [(2, 5)]
    edges = Engine(*_parts(spark), Options(width=32, fill_edges=True))
    q = Query(("o_totalprice",), 70, 1300, "mean")
    got = edges.query(q)
    assert got.filled_chunks == 39 and got.base_rows == 39 * 32 and got.value == pytest.approx(plain.query(q, "scan").value)
    assert edges.query(Query(("o_totalprice",), 64, 1312, "mean")).filled_chunks == 0


def _parts(spark):
    e = Q.engine(spark, SF_SMALL, "orders")
    return e.base, e.rows, list(e.specs.values()), e.nulls


def test_user_aggregates(spark):
    from agglib.functions import combiners, keys, recipes, transforms

    transforms.register("root", 1, lambda x, exact: F.sqrt(F.abs(x.cast("double"))))
    keys.register("roots", keys.AggKind("root", "sum", (0, 0), exact=False))
    recipes.register("mean_root", 1, ("rootsx",), lambda o, v: o.div(v["rootsx"], v["n"]))
    e = toy(spark, [float(i) for i in range(30)])
    assert e.query(Query(("c0",), 3, 29, "mean_root")).value == pytest.approx(np.sqrt(np.arange(3, 29)).mean())
    combiners.register(combiners.Combiner("any", F.max, 0.0))
    assert combiners.get("any").inverse is None
    with pytest.raises(ValueError):
        keys.register("bad", keys.AggKind("x", "product", (1, 0)))


def test_hourly_example_reads_no_base_rows_again(spark):
    e = Q._hourly_engine(spark, SF)
    assert e.rows == 720 and e.full_chunks == 60
    daily = e.series(["temp"], "mean", 24).orderBy("query_id").collect()
    assert [r.value for r in daily[:3]] == pytest.approx([50.4457043540, 47.9112514063, 45.1406704503])
    e.series(["temp"], "var", 24).collect()
    weekly = e.series(["temp"], "mean", 168, 0, 672).orderBy("query_id").collect()
    assert [r.value for r in weekly] == pytest.approx([48.5488256591, 50.0792078806, 50.4211512024, 47.9118213884]) and all(r.base_rows == 0 for r in weekly)
    two = e.series(["temp"], "var", 336, 0, 672).orderBy("query_id").collect()
    assert [r.value for r in two] == pytest.approx([161.7658541220, 140.9547602985]) and all(r.base_rows == 0 for r in two)


def test_missing_hours_do_not_count(spark):
    e = Q._hourly_engine(spark, SF_SMALL)
    r = e.query(Query(("temp",), 0, e.rows, "mean"))
    assert e.rows == 720 and r.n == 531


def test_edges_of_ranges_and_values(spark):
    e = toy(spark, [(float(i % 5) - 2, None if i % 4 == 0 else 1e9 + i) for i in range(50)])
    ask = lambda stat, lo, hi, *c: e.query(Query(c, lo, hi, stat), "online")
    assert ask("mean", 7, 7, "c0").value is None and ask("count", 7, 7, "c0").n == 0 and ask("mean", 60, 90, "c0").value is None
    assert ask("sum", 40, 500, "c0").n == 10 and ask("var", 3, 4, "c0").value == 0 and ask("geomean", 0, 50, "c0").value is None
    assert ask("harmonic", 0, 50, "c0").value is None and ask("mean", 0, 50, "c1").n == 37
    x, y = np.array([float(i % 5) - 2 for i in range(50) if i % 4]), np.array([float(i) for i in range(50) if i % 4])
    assert ask("cov", 0, 50, "c0", "c1").value == pytest.approx(((x - x.mean()) * (y - y.mean())).mean(), abs=1e-3)
    assert ask("corr", 0, 50, "c0", "c0").value == pytest.approx(1.0)
    same = toy(spark, [7.0] * 20)
    assert same.query(Query(("c0",), 0, 20, "var")).value == 0 and same.query(Query(("c0",), 0, 20, "kurtosis")).value is None
    wide = toy(spark, [float(i) for i in range(9)], 100)
    assert wide.query(Query(("c0",), 2, 7, "sum")).value == 20 and toy(spark, [1.0, 2.0, 4.0], 1).query(Query(("c0",), 0, 3, "sum")).value == 7


def test_pivot_keeps_the_digits_of_a_small_spread(spark):
    values = [1e9 + (i % 7) * 1e-3 for i in range(4000)]
    want = float(np.var([(i % 7) * 1e-3 for i in range(4000)]))
    pivot = toy(spark, values, pivot=1e9).query(Query(("c0",), 0, 4000, "var")).value
    assert pivot == pytest.approx(want, rel=1e-3)
    assert abs(toy(spark, values).query(Query(("c0",), 0, 4000, "var")).value - want) > abs(pivot - want)


def test_laws_hold_and_break_where_they_should(spark):
    df = spark.range(1, 1001).select(F.col("id").cast("double").alias("v"))
    for f in ("sum", "count", "min", "max"):
        assert laws.check_partition(df, "v", "x", f, F.col("v") % 13).first().ok
    small = df.where("v <= 12")
    assert laws.check_partition(small, "v", "x", "product", F.col("v") % 3).first().ok
    halves = [df.where(F.col("v") % 3 == k).select(F.median("v")).first()[0] for k in range(3)] + [1000.0]
    assert np.median(halves) != df.select(F.median("v")).first()[0]


def test_save_and_load(spark, tmp_path):
    e = Q.engine(spark, SF_SMALL, "orders")
    q = Query(("o_totalprice",), 10, 1400, "std")
    want = e.query(q).value
    e.save(str(tmp_path / "lib"))
    other = Q.engine(spark, SF_SMALL, "orders")
    other.load(str(tmp_path / "lib"))
    got = other.query(q)
    assert got.value == want and got.filled_chunks == 0
    wrong = Q.engine(spark, SF_SMALL, "orders", width=64)
    with pytest.raises(ValueError):
        wrong.load(str(tmp_path / "lib"))


def test_growth_touches_no_tree_and_fills_later(spark):
    e = toy(spark, [float(i) for i in range(32)])
    assert e.query(Query(("c0",), 0, 32, "sum")).value == sum(range(32))
    more = spark.createDataFrame([(i, float(i)) for i in range(32, 70)], "id long, c0 double")
    parts = len(e.catalog.parts)
    assert maintain.append_rows(e, more, ["id"]) == 5 and e.capacity == 32 and len(e.catalog.parts) == parts + 1
    got = e.query(Query(("c0",), 0, 70, "sum"))
    assert got.value == sum(range(70)) and got.filled_chunks == 9


@pytest.mark.parametrize("exact", [2, None])
def test_edits_equal_a_rebuild(spark, exact):
    rng = np.random.default_rng(4)
    x, y = rng.integers(0, 1000, 203) / 4.0, rng.integers(0, 1000, 203) / 4.0
    stats = ("mean", "var", "min", "max", "cov", "corr")
    cols = lambda s: ("c0", "c1") if s in ("cov", "corr") else ("c0",)
    asks = [Query(cols(s), a, b, s, 10 * i + j) for i, (a, b) in enumerate([(0, 203), (8, 160), (40, 44)]) for j, s in enumerate(stats)]
    e = toy(spark, list(zip(x.tolist(), y.tolist(), strict=True)), scale=exact)
    e.query_batch(asks).collect()
    cells = {int(p): float(v) for p, v in zip(rng.choice(203, 12, replace=False), rng.integers(0, 9000, 12) / 4.0, strict=True)}
    maintain.update(e, spark.createDataFrame([(p, "c0", v) for p, v in cells.items()], "pos long, col string, new double"))
    for p, v in cells.items():
        x[p] = v
    gone = sorted(set(rng.choice(200, 15, replace=False).tolist()))
    assert maintain.delete(e, spark.createDataFrame([(g,) for g in gone], "pos long")) == len(gone)
    keep = np.setdiff1d(np.arange(203), gone)
    got = {r.query_id: r for r in e.query_batch(asks).collect()}
    for q in asks:
        own = keep[(keep >= q.lo) & (keep < q.hi)]
        a, b = x[own], y[own]
        want = {"mean": a.mean, "var": a.var, "min": a.min, "max": a.max, "cov": lambda: np.cov(a, b, bias=True)[0, 1], "corr": lambda: np.corrcoef(a, b)[0, 1]}[q.stat]() if len(own) > 1 or q.stat in ("mean", "min", "max") else None
        r = got[q.query_id]
        assert r.n == len(own) and (want is None or r.value == pytest.approx(want, rel=1e-9, abs=1e-9))
        assert r.filled_chunks == 0
    dead = {r.chunk: r.invalid for r in maintain.invalid_counts(e).collect()}
    assert sum(dead.values()) == len(gone) and maintain.valid_rows(e, 0, 50) == 200 - len([g for g in gone if g < 200])


def test_nulls_come_and_go_with_updates(spark):
    e = toy(spark, [float(i) for i in range(16)])
    q = Query(("c0",), 0, 16, "mean")
    e.query(q)
    maintain.update(e, spark.createDataFrame([(3, "c0", None)], "pos long, col string, new double"))
    assert (e.query(q).n, e.query(q).value) == (15, pytest.approx((120 - 3) / 15))
    maintain.update(e, spark.createDataFrame([(3, "c0", 8.0)], "pos long, col string, new double"))
    assert (e.query(q).n, e.query(q).value) == (16, pytest.approx(125 / 16))
    with pytest.raises(KeyError):
        maintain.update(e, spark.createDataFrame([(3, "zz", 8.0)], "pos long, col string, new double"))
    with pytest.raises(ValueError):
        maintain.apply_batch(e, spark.createDataFrame([("insert", 3, "c0", 8.0)], "op string, pos long, col string, new double"))


def test_phases_follow_each_other_and_keep_answers(spark):
    e = Q.engine(spark, SF_SMALL, "orders")
    e.build_offline(["mean", "var"])
    qs = [Query(("o_totalprice",), 5, 1400, "var", 0), Query(("o_custkey",), 64, 1300, "mean", 1)]
    want = {r.query_id: r.value for r in e.query_batch(qs, "online").collect()}
    base = e.rows * 2 * 8
    p = memory.Policy(e, budget=int(base * 1.1), page_bytes=1024)
    seen = []
    for budget in (int(base * 1.1), int(base * 1.01), int(base * 0.5), 500, 0):
        p.budget = budget
        seen.append(p.step())
        got = {r.query_id: r.value for r in e.query_batch(qs, "online").collect()}
        assert got == {k: pytest.approx(v) for k, v in want.items()}
    assert seen == sorted(seen) and seen[-1] == 3 and p.spilled
    assert [x.phase for x in p.events().where("event = 'enter'").orderBy("step").collect()] == [2, 3]
    p.drop_spilled()
    assert not p.spilled
    with pytest.warns(UserWarning):
        assert not e.preflight(e.keys_of(["corr"], ["o_totalprice", "o_custkey"]), budget=10)["fits"]


def test_a_spilled_tree_learns_of_changes(spark):
    e = toy(spark, [float(i) for i in range(64)])
    q = Query(("c0",), 0, 64, "sum")
    e.query(q)
    p = memory.Policy(e, budget=1 << 30)
    p.spill_tree(AggKey("c0", "p1"))
    maintain.update(e, spark.createDataFrame([(9, "c0", 1000.0)], "pos long, col string, new double"))
    p.mark([9 // 4])
    assert p.reload_tree(AggKey("c0", "p1")) == 1
    got = e.query(q)
    assert got.value == sum(range(64)) - 9 + 1000 and got.filled_chunks == 0


def test_pages_are_cached_and_few(spark):
    e = Q.engine(spark, SF, "orders")
    e.build_offline(["mean"])
    cache = memory.PageCache(e, capacity=2 * 8192, page_bytes=8192)
    q = Query(("o_totalprice",), 100, 9001, "mean")
    assert metrics.pages(e, q, cache.page_rows) <= 2
    v, n = cache.read("o_totalprice", 100, 128)
    assert len(v) == 28 and n == 1 and cache.misses == 1
    cache.read("o_totalprice", 100, 120)
    assert cache.hits == 1
    for page in (3, 4, 5):
        cache.get("o_totalprice", page)
    assert len(cache.pages) == 2


def test_learning_equals_learning_from_scratch(spark):
    e = Q.engine(spark, SF_SMALL, "lineitem_by_flag")
    ranges = Q._ranges_of(e, "flag", chr)
    assert sorted(h - lo for _, lo, h in ranges) and sum(h - lo for _, lo, h in ranges) == e.rows
    plain = Q.table(spark, SF_SMALL, "lineitem")
    want = {(r.l_returnflag,): (r.m, r.v) for r in plain.groupBy("l_returnflag").agg(F.avg("l_tax").alias("m"), F.var_pop("l_tax").alias("v")).collect()}
    for r in ml.train_gnb(e, ranges, ["l_tax"]).collect():
        assert (r["mean"], r["var"]) == pytest.approx(want[r["class"],], rel=1e-9)
    pairs = {(r.x, r.y): r for r in ml.regress_all_pairs(e, Q.LINE).collect()}
    assert len(pairs) == 12
    one = plain.agg(F.regr_slope("l_tax", "l_quantity").alias("s"), F.regr_r2("l_tax", "l_quantity").alias("r")).first()
    assert pairs["l_quantity", "l_tax"].slope == pytest.approx(one.s) and pairs["l_tax", "l_quantity"].r2 == pytest.approx(one.r)
    docs = Q.engine(spark, SF_SMALL, "documents")
    both = Q.table(spark, SF_SMALL, "documents").join(Q.table(spark, SF_SMALL, "labels"), "doc_id").agg(F.corr("n_chars", "quality")).first()[0]
    got = {(r.x, r.y): r["corr"] for r in ml.similarity_all_pairs(docs, ["n_chars", "quality", "toxic"]).collect()}
    assert got["n_chars", "quality"] == pytest.approx(both)


def test_many_pairs_equal_few(spark):
    e = Q.engine(spark, SF_SMALL, "embeddings", width=8)
    keys = ml.pair_keys(Q.DIMS[:14])
    a = chunks.gram_leaves(e.base, keys, 8, True).groupBy("obj", "node").agg(F.sum("value").alias("v"), F.sum("n").alias("n"), F.sum("leaves").alias("leaves"))
    b = chunks.build_leaves(e.base, keys[:40], 8, e.exact, e.unit_scales)
    diff = b.join(a.withColumnRenamed("n", "m"), ["obj", "node"]).where("value <> v OR n <> m")
    assert diff.isEmpty() and a.where("leaves <> 1").isEmpty() and a.count() == len(keys) * 63


def test_baselines_agree(spark):
    e = Q.engine(spark, SF_SMALL, "lineitem")
    q = Query(("l_quantity", "l_tax"), 100, 5000, "corr")
    want = e.query(q).value
    assert baselines.ScanOnly(e).query(q).value == pytest.approx(want)
    assert baselines.array_scan(e, q) == pytest.approx(want) and baselines.array_scan(e, q, "two_pass") == pytest.approx(want)
    assert baselines.sql_scan(e, [q]).first().value == pytest.approx(want)
    hot = baselines.cached_scan(e)
    assert hot.query(q).value == pytest.approx(want)
    hot.base.unpersist()
    cache = baselines.ResultCache(e)
    cache.query(q)
    cache.query(Query(("l_tax", "l_quantity"), 100, 5000, "corr"))
    cache.query(Query(("l_tax", "l_quantity"), 100, 4999, "corr"))
    assert (cache.hits, cache.misses) == (1, 2)


def test_sql_front_and_table_functions(spark):
    e = Q.engine(spark, SF_SMALL, "orders")
    assert front.sql({"o": e}, "SELECT mean(o_totalprice) AS m FROM o").first().m == pytest.approx(Q.table(spark, SF_SMALL, "orders").agg(F.avg("o_totalprice")).first()[0])
    front.register(e, "o")
    got = spark.sql("SELECT level, node FROM cover_nodes(3, 13)").collect()
    assert sorted((r.level, r.node) for r in got) == sorted(tree.cover(3, 13))
    assert spark.sql("SELECT count(*) AS n FROM zoom_ranges(0, 80, 3, 1)").first().n == 7
    assert spark.sql("SELECT count(*) AS n FROM o_leaves WHERE agg = 'p1'").first().n == e.full_chunks
    assert spark.sql("SELECT * FROM o_coverage").count() >= 1


def test_gaps_as_an_anti_join(spark):
    e = toy(spark, [float(i) for i in range(40)])
    e.query(Query(("c0",), 8, 24, "mean"))
    needed = spark.range(10).select(F.lit("c0").alias("obj"), F.lit("p1").alias("agg"), F.col("id").alias("chunk"))
    assert sorted(r.chunk for r in e.catalog.gaps(needed).collect()) == [0, 1, 6, 7, 8, 9]


def test_sources_and_sinks(spark, tmp_path):
    df = spark.createDataFrame([(1, 2.5, True, "abc", [1.0, 2.0], '{"k": 4}')], "a int, b double, c boolean, d string, e array<double>, f string")
    specs = tables.numeric_specs(df, {"b": 1}) + tables.array_specs("e", 2, scale=0) + [tables.json_spec("f", "$.k", "k", 0)]
    row = df.select(*[s.column() for s in specs]).first()
    assert (row.a, row.b, row.c, row.d, row.dim_01, row.k) == (1, 25, 1, 3, 2, 4)
    flat = df.select("a", "b")
    for kind in ("parquet", "json", "orc", "csv"):
        tables.save(flat, str(tmp_path / kind), kind, header=True) if kind == "csv" else tables.save(flat, str(tmp_path / kind), kind)
        back = tables.load(spark, str(tmp_path / kind), kind, "a int, b double", **({"header": True} if kind == "csv" else {}))
        assert tuple(back.first()) == (1, 2.5)
    flat.createOrReplaceTempView("flat")
    assert tables.load(spark, "flat", "table").count() == 1
    nan = spark.createDataFrame([(0, float("nan")), (1, 2.0)], "id long, v double")
    assert Engine.register(nan, ["id"], [ColumnSpec("v", nan="skip")], options=Options(width=1)).query(Query(("v",), 0, 2, "mean")).value == 2
    assert math.isnan(Engine.register(nan, ["id"], [ColumnSpec("v")], options=Options(width=1)).query(Query(("v",), 0, 2, "mean")).value)


def test_streamed_windows_equal_batch_and_take_late_rows(spark, tmp_path):
    events = Q.table(spark, SF_SMALL, "events").select("ts", "event_id", "value")
    events.repartitionByRange(4, "ts").write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(events.schema).parquet(str(tmp_path / "in"))
    query = windows.leaves(stream, "value", windows.tumbling()).writeStream.outputMode("complete").format("memory").queryName("w12").trigger(availableNow=True).start()
    query.awaitTermination()
    want = windows.leaves(events, "value", windows.tumbling())
    assert want.exceptAll(spark.table("w12")).where("n <> n").isEmpty() and spark.table("w12").count() == want.count() == 60
    week = windows.coarser(want, "7 days")
    assert week.agg(F.sum("n")).first()[0] == 1000
    late = events.where("event_id % 50 = 3")
    merged = windows.with_late(windows.leaves(events.join(late, "event_id", "left_anti"), "value", windows.tumbling()), late, "value", windows.tumbling())
    key = lambda df: sorted((r.start, r.n, round(r.p1, 6)) for r in df.collect())
    assert key(merged) == key(want)
    assert windows.leaves(events, "value", windows.session(gap="3 hours")).agg(F.sum("n")).first()[0] == 1000
    assert windows.leaves(events, "value", windows.sliding()).agg(F.sum("n")).first()[0] == 7000


def test_chunks_of_a_stream_close_when_full(spark, tmp_path):
    rows = spark.createDataFrame([("a" if i % 3 else "b", float(i)) for i in range(60)], "k string, v double")
    rows.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(rows.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    query = appends.chunk_stream(stream, "k", "v", 8).writeStream.outputMode("append").format("memory").queryName("closed").option("checkpointLocation", str(tmp_path / "ck")).trigger(availableNow=True).start()
    query.awaitTermination()
    got = spark.table("closed").groupBy("k").agg(F.count("*").alias("c"), F.sum("n").alias("n")).collect()
    assert sorted((r.k, r.c, r.n) for r in got) == [("a", 5, 40), ("b", 2, 16)]


def test_moving_spans_cross_segments(spark):
    e = toy(spark, [float(i * i % 11) for i in range(120)])
    e.build_offline(["var"])
    got = {r.node: (r.n, r["mean"]) for r in grouped.moving(e.catalog.log, "c0", 3, 4).collect()}
    v = [float(i * i % 11) for i in range(120)]
    for c in range(30):
        own = v[max(0, c - 2) * 4 : (c + 1) * 4]
        assert got[c] == (len(own), pytest.approx(sum(own) / len(own)))


def test_measures(spark):
    rep = metrics.repetition(spark, workloads.motivation(100, "a", "b")).first()
    assert (rep.queries, rep.repeated, rep.seen_columns) == (12, 6, 10)
    e = Q.engine(spark, SF_SMALL, "lineitem")
    e.query_batch(workloads.make("U", e.rows, Q.LINE, 20)).collect()
    f = metrics.footprint(e)
    assert 0 < f["used"] < f["most"] and 0 < metrics.coverage(e)["share"] <= 1
    a = e.query_batch(workloads.make("U", e.rows, Q.LINE, 6), "offline")
    assert metrics.rel_error(a, e.query_batch(workloads.make("U", e.rows, Q.LINE, 6), "scan")) < 1e-9
    why = e.explain(Query(("l_quantity", "l_tax"), 100, 5000, "corr"))
    assert why["path"] == "library" and why["nodes"] > 0 and len(why["keys"]) == 5


def test_rest_rows_are_found_by_chunk_and_pushed_down(spark):
    e = Q.engine(spark, SF_SMALL, "orders")
    e.build_offline(["mean"], ["o_totalprice"])
    df = e.query_batch([Query(("o_totalprice",), 100, 1300, "mean")], "offline")
    text = df._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(pos), GreaterThanOrEqual(pos" in text and "CartesianProduct" not in text and "BroadcastNestedLoopJoin" not in text
    scan = next(x for x in text.split("\n") if "ReadSchema" in x and "PushedFilters: [IsNotNull(pos)" in x)
    assert "o_custkey" not in scan.split("ReadSchema")[1]


# What must hold under shrinking, spilling, edits and failures


def test_a_failed_fill_leaves_the_library_as_it_was(spark, monkeypatch):
    e = toy(spark, [float(i) for i in range(64)])
    e.query(Query(("c0",), 0, 16, "sum"))
    q = Query(("c0",), 4, 60, "sum")
    before = {k: list(s.parts) for k, s in e.catalog.coverage.items()}
    with monkeypatch.context() as m:
        m.setattr(type(e.catalog), "append_leaves", lambda *a: (_ for _ in ()).throw(RuntimeError("executor lost")))
        with pytest.raises(RuntimeError):
            e.query(q)
    assert {k: s.parts for k, s in e.catalog.coverage.items()} == before
    got = e.query(q)
    assert (got.value, got.n) == (sum(range(4, 60)), 56) and got.filled_chunks > 0


def test_a_random_life_equals_a_rebuild(spark):
    """Queries, shrinking, spilling, edits and appended rows in any order, against plain Python."""
    import random

    rng = random.Random(17)
    values = [float(rng.randrange(1000)) for _ in range(300)]
    e = toy(spark, values)
    policy = memory.Policy(e, budget=1 << 40)

    def ask():
        out, n = [], len(values)
        for i in range(6):
            lo = rng.randrange(n)
            out.append(Query(("c0",), lo, min(n, lo + 1 + rng.randrange(n)), rng.choice(["sum", "min", "max", "var"]), i))
        got = {r.query_id: r for r in e.query_batch(out, rng.choice(["online", "speculative", "offline"])).collect()}
        for q in out:
            own = values[q.lo : q.hi]
            mean = sum(own) / len(own)
            want = {"sum": sum(own), "min": min(own), "max": max(own), "var": sum((x - mean) ** 2 for x in own) / len(own)}[q.stat]
            assert got[q.query_id].value == pytest.approx(want, abs=1e-6) and got[q.query_id].n == len(own), q

    ask()
    for step in ("shrink", "spill", "update", "append", "shrink", "update", "spill", "update"):
        if step == "shrink":
            memory.shrink_round(e)
            memory.drop_layers(e)
        elif step == "spill":
            for k in e.catalog.keys()[:2]:
                policy.spill_tree(k)
        elif step == "update":
            at = rng.sample(range(len(values)), 7)
            for i in at:
                values[i] = float(rng.randrange(1000))
            maintain.update(e, spark.createDataFrame([(i, "c0", values[i]) for i in at], "pos long, col string, new double"))
        else:
            more = [float(rng.randrange(1000)) for _ in range(90)]
            maintain.append_rows(e, spark.createDataFrame([(len(values) + i, v) for i, v in enumerate(more)], "id long, c0 double"), ["id"])
            values += more
        ask()


def test_the_log_stays_in_few_parts(spark):
    e = toy(spark, [float(i) for i in range(400)])
    for i in range(0, 400, 16):
        e.query(Query(("c0",), i, i + 12, "sum", i))
    assert len(e.catalog.parts) < 2 * 8
    assert e.query(Query(("c0",), 0, 400, "sum")).value == sum(range(400))
    maintain.update(e, spark.createDataFrame([(7, "c0", 0.0)], "pos long, col string, new double"))
    assert e.query(Query(("c0",), 0, 400, "sum")).value == sum(range(400)) - 7


def test_one_edit_touches_one_path(spark):
    e = toy(spark, [float(i) for i in range(256)])
    e.build_offline(["max", "sum"])
    parts = [p.rows for p in e.catalog.parts]
    maintain.update(e, spark.createDataFrame([(100, "c0", 999.0)], "pos long, col string, new double"))
    new = [p for p in e.catalog.parts if all(p.rows is not x for x in parts)]
    assert sum(p.rows.count() for p in new) == 2 * (e.height + 1)
    assert e.edited[1].count() == 1 and e.edited[2].count() == e.width
    assert e.query(Query(("c0",), 0, 256, "max")).value == 999.0


def test_high_trees_are_built_a_few_levels_at_a_time(spark, monkeypatch):
    from agglib.operators import tree

    e = toy(spark, [float(i) for i in range(300)])
    leaves = Q._leaves(e, [AggKey("c0", "p1"), AggKey("c0", "max")], 1).cache()
    want = sorted(map(tuple, tree.build_levels(leaves, 9).collect()))
    monkeypatch.setattr(tree, "STRIDE", 2)
    parts = list(tree.level_parts(leaves, 9, lambda x: x))
    assert len(parts) == 5 and sorted(tuple(r) for p in parts for r in p.collect()) == want


def test_a_stream_that_begins_anew_appends_no_batch_twice(spark, tmp_path):
    from agglib.streaming import appends

    def rows(a, b):
        return spark.createDataFrame([(i, float(i)) for i in range(a, b)], "id long, c0 double")

    class Once:
        """A stream that delivers its batches when it is started, some of them again."""

        def __init__(self, batches):
            self.batches, self.writeStream = batches, self

        def foreachBatch(self, f):
            self.f = f
            return self

        def option(self, *a):
            return self

        def trigger(self, **a):
            return self

        def start(self):
            for number, df in self.batches:
                self.f(df, number)

    e = toy(spark, [float(i) for i in range(40)])
    first = rows(40, 60)
    appends.append_stream(e, Once([(0, first), (0, first)]), ["id"], "cp")
    assert e.rows == 60
    e.query(Query(("c0",), 0, 60, "sum"))
    e.save(str(tmp_path / "lib"))
    again = type(e)(e.base, e.rows, list(e.specs.values()), e.nulls, e.options)
    again.load(str(tmp_path / "lib"))
    appends.append_stream(again, Once([(0, first), (1, rows(60, 70))]), ["id"], "cp")
    assert again.rows == 70 and again.query(Query(("c0",), 0, 70, "sum")).value == sum(range(70))


def test_variants_answer_as_the_library_does(spark):
    from agglib.operators import variants

    e = Q.engine(spark, SF_SMALL, "orders", adaptive=False, allow_scan=False)
    qs = [q for q in Q._odd(e.rows, ("mean", "std")) if q.lo < q.hi][:40]
    want = {r.query_id: (r.value, r.n) for r in e.query_batch(qs).collect()}
    for got in (variants.by_fanout(e, qs, 4), variants.by_prefix(e, qs), *[variants.by_layout(e, qs, x) for x in variants.LAYOUTS]):
        assert {r.query_id: (r.value, r.n) for r in got.collect()} == {k: (pytest.approx(v), n) for k, (v, n) in want.items()}
    with pytest.raises(ValueError):
        variants.by_prefix(e, [Query(("o_totalprice",), 0, 100, "max")])


def test_speculative_access_follows_its_rule(spark):
    """A scan fills all aggregates of a column; without a scan nothing is filled: by sets of chunks."""
    from agglib import workloads
    from agglib.functions import recipes
    from agglib.functions.keys import UNIVARIATE

    e = Q.engine(spark, SF_SMALL, "lineitem", adaptive=False, allow_scan=False)
    qs = workloads.make("Z", e.rows, Q.LINE, 120)
    held, want = {}, {}
    for q in qs:
        keys = recipes.lookup(q.stat).keys(q.cols).values()
        chunks = set(range(-(-q.lo // 32), q.hi // 32))
        rest = (q.hi - q.lo) - 32 * len(chunks) if chunks else q.hi - q.lo
        fresh = {}
        if any(chunks - held.get(k, set()) for k in keys):
            for k in {*keys, *[AggKey(c, a) for k in keys for c in k.columns for a in UNIVARIATE]}:
                for c in k.columns:
                    fresh.setdefault(c, set()).update(chunks - held.get(k, set()))
                held.setdefault(k, set()).update(chunks)
        want[q.query_id] = 32 * sum(map(len, fresh.values())) + len(q.cols) * rest
    got = {r.query_id: r.base_rows for r in e.query_batch(qs, "speculative").collect()}
    assert got == want


def test_building_in_several_plans_and_on_fewer_cores(spark):
    a, b = (Q.engine(spark, SF_SMALL, "lineitem") for _ in range(2))
    a.build_offline(["var", "corr"], Q.LINE)
    b.build_offline(["var", "corr"], Q.LINE, keys_at_once=3)
    assert a.catalog.coverage == b.catalog.coverage and len(b.catalog.parts) > 1
    q = Query(Q.LINE[:2], 5, a.rows - 5, "corr")
    assert a.query(q).value == b.query(q).value
    assert set(metrics.contexts(a, ["mean"], Q.LINE[:1], (1, 2))) == {1, 2}
