"""What shows only on large tables, on small ones: high trees, long lists of ranges, many chunks."""

from conftest import SF_SMALL

from agglib import queries as Q


def test_an_edit_of_a_high_tree_counts_all_its_nodes(spark, monkeypatch):
    from agglib.operators import tree

    monkeypatch.setattr(tree, "STRIDE", 2)  # 47 chunks make seven levels, appended in three parts
    got = {(r.obj, r.agg): (r.nodes, r.levels) for r in Q.edit_nodes(spark, SF_SMALL).collect()}
    keys = [("o_totalprice", "p1"), ("o_totalprice", "p2"), ("o_totalprice", "max"), ("o_custkey~o_totalprice", "pxy")]
    assert got == dict.fromkeys(keys, (7, 7))


def _holed(spark, options=None):
    """Exact columns with holes and a floating one; many chunks of three rows."""
    from agglib.plans.engine import Engine
    from agglib.plans.planner import Options
    from agglib.sources.tables import ColumnSpec

    rows = [(i, None if i % 7 == 3 else i * 37 % 101 - 50.25, None if i % 5 == 1 else float(10**12 + i), i / 8) for i in range(301)]
    df = spark.createDataFrame(rows, "id long, a double, b double, c double")
    return Engine.register(df, ["id"], [ColumnSpec("a", scale=2), ColumnSpec("b", scale=0), ColumnSpec("c")], options=options or Options(width=3, allow_scan=False, adaptive=False))


def _log(e):
    from agglib.operators import tree

    return sorted(map(tuple, tree.merged(["obj", "agg", "level", "node"], e.catalog.log).collect()), key=str)


def test_low_levels_of_all_keys_at_once_equal_those_of_their_leaves(spark, monkeypatch):
    from agglib.functions.keys import AggKey
    from agglib.operators import chunks, tree

    monkeypatch.setattr(tree, "STRIDE", 2)
    keys = [AggKey("a", k) for k in ("p1", "p2", "p4", "min", "max", "neg", "zero")] + [AggKey("b", "p2"), AggKey("c", "p2"), AggKey("c", "min"), AggKey("a~b", "pxy"), AggKey("a~b", "p2b")]
    missing = {k: [(3 * i, 35 + i), (50, 61)] if i % 3 else [(0, 100)] for i, k in enumerate(keys)}
    got = _holed(spark)
    # Squares of b pass 64 bits, the others do not.
    assert AggKey("b", "p2") not in chunks.short_keys(got.base, keys, got.exact, 12) >= {AggKey("a", "p2"), AggKey("a~b", "pxy")}
    joined = []
    monkeypatch.setattr(chunks, "low_levels", lambda *a, f=chunks.low_levels: joined.append(1) or f(*a))
    got.fill(missing)
    assert joined == [1]
    monkeypatch.setattr(chunks, "WIDE_KEYS", 0)
    want = _holed(spark)
    want.fill(missing)
    assert joined == [1] and _log(got) == _log(want) and got.catalog.coverage == want.catalog.coverage


def test_long_scans_read_a_row_once_for_all_queries(spark, monkeypatch):
    from agglib.plans import batch
    from agglib.plans.query import Query

    e = _holed(spark)
    ranges = [(0, 301), (0, 10), (5, 200), (100, 301), (100, 100), (299, 400)]
    stats = [("mean", ("a",)), ("min", ("c",)), ("var", ("b",)), ("corr", ("a", "b")), ("cov", ("b", "a")), ("count", ("a",))]
    queries = [Query(c, lo, hi, s, len(stats) * i + j) for i, (lo, hi) in enumerate(ranges) for j, (s, c) in enumerate(stats)]
    answers = lambda: sorted(tuple(r) for r in e.query_batch(queries, "scan").select("query_id", "stat", "n", "base_rows", "value").collect())
    want = answers()
    monkeypatch.setattr(batch, "BROADCAST_ROWS", 0)
    monkeypatch.setattr(batch, "rest_rows", None)  # not by pairs of a row and a query
    assert answers() == want and len(want) == len(queries)


def test_a_replicated_table_is_the_sorted_one(spark):
    from pyspark.sql import functions as F

    from agglib import experiments
    from agglib.plans.engine import Engine

    df, order, specs = Q._source(spark, SF_SMALL, "lineitem")
    want = Engine.register(df.withColumn("copy", F.explode(F.array(F.lit(0), F.lit(1)))), ["copy", *order], specs, width=32)
    got = experiments._replicated(spark, SF_SMALL, 2)
    rows = lambda e: sorted(map(tuple, e.base.select("pos", *Q.LINE).collect()))
    assert got.rows == want.rows and rows(got) == rows(want) and got.options.width == 32


def test_one_full_library_serves_all_offline_runs(spark, monkeypatch):
    from agglib import experiments
    from agglib.plans.catalog import Catalog

    built = []
    monkeypatch.setattr(Catalog, "append_leaves", lambda self, *a, f=Catalog.append_leaves: built.append(1) or f(self, *a))
    experiments.depth_and_choice_ablation(spark, SF_SMALL)
    assert len(built) == 1
    experiments.access_by_mode(spark, SF_SMALL)
    assert len(built) == 1 + 4 + 1  # four workloads online, and one library for offline use


def test_levels_from_arrays_of_rows_equal_those_of_their_leaves(spark, monkeypatch):
    import pytest

    from agglib.functions.keys import UNIVARIATE, AggKey
    from agglib.operators import arrays, chunks, tree
    from agglib.plans.engine import Engine
    from agglib.plans.planner import Options
    from agglib.sources.tables import ColumnSpec

    # Powers within 64 bits, in several pieces of 64 bits, and beyond pieces; holes, zeros and either sign.
    data = [(i, None if i % 7 == 3 or 60 <= i < 72 else i * 37 % 101 - 50.25, None if i % 5 == 1 else float(10**9 + i), (i * 7919 % 1000 - 500) * 4_000_003 // 1000 * 1.0) for i in range(301)]
    df = spark.createDataFrame(data, "id long, a double, b double, d double")
    specs = [ColumnSpec("a", scale=2), ColumnSpec("b", scale=0), ColumnSpec("d", scale=1)]
    keys = [AggKey(c, k) for c in "abd" for k in UNIVARIATE if (c, k) != ("b", "p4")] + [AggKey(o, k) for o in ("a~b", "a~d", "b~d") for k in ("pxy", "p1a", "p1b", "p2a", "p2b")]
    missing = {k: [(3 * (i % 4), 35 + i % 4), (50, 61)] if i % 3 else [(0, 100)] for i, k in enumerate(keys)}
    monkeypatch.setattr(tree, "STRIDE", 2)
    monkeypatch.setattr(arrays, "BLOCK_ROWS", 50)  # blocks cut chunks and nodes
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "20")
    try:
        got = Engine.register(df, ["id"], specs, options=Options(width=3, allow_scan=False, adaptive=False), partitions=3)
        assert arrays.serves(keys, got.exact) and not arrays.serves([AggKey("a", "p1")], {"b"})
        low = chunks.low_levels(got.base, missing, 3, got.exact, got.unit_scales, 2)
        assert "Exchange" not in low._jdf.queryExecution().executedPlan().toString()
        want = Engine(got.base, got.rows, specs, got.nulls, got.options)
        got.fill(missing)
    finally:
        spark.conf.unset("spark.sql.execution.arrow.maxRecordsPerBatch")
    monkeypatch.setattr(arrays, "serves", lambda *a: False)
    want.fill(missing)
    a, b = _log(got), _log(want)
    assert [r[:5] + r[6:] for r in a] == [r[:5] + r[6:] for r in b] and len(a) > 5000
    assert [r[5] for r in a] == [None if r[5] is None else pytest.approx(r[5], rel=1e-12, abs=1e-15) for r in b]
    assert max(abs(r[4]) for r in a if r[4] is not None) > 2**70


def test_products_beyond_32_bit_floats_keep_their_digits(spark):
    import math

    numbers = [1.1, -3e38, 6.123456789e96, -1.7e308, 1e-50, math.inf, -math.inf, None]
    got = [r.v for r in spark.createDataFrame([(x,) for x in numbers], "x double").select(Q.sig("x").alias("v")).collect()]
    wanted = [1.100000023841858, -3.0000000054977558e38, 6.123456789e96, -1.7e308, 0.0, math.inf, -math.inf, None]
    assert all(a == b if b is None or math.isinf(b) else math.isclose(a, b, rel_tol=6e-8) for a, b in zip(got, wanted, strict=True))
    for v in got[2:4]:
        m = math.frexp(v)[0] * 2**24
        assert m == int(m)


def test_user_aggregates_of_many_rows_are_finite(spark, tmp_path):
    rows = [(i, 10 + i % 7, "O", 9_000_000_000.0 + i, None, "5-LOW") for i in range(200)]
    spark.createDataFrame(rows, "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string").write.parquet(str(tmp_path / "orders.parquet"))
    got = {r.query_id: r for r in Q.user_aggregates(spark, str(tmp_path)).where("stat = 'growth'").collect()}
    updated = [i % 1000 + 0.25 if i % 101 == 7 else rows[i][3] for i in range(200)]
    import math

    want = math.prod(1 + x / 1e9 for x in updated)  # the first range is the whole table
    assert 1e190 < want < math.inf and got[1].n == 200 and math.isclose(got[1].value, want, rel_tol=1e-6)
