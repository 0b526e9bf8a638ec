"""The registered queries of the engine, and SQL that computes the same from base rows."""

from __future__ import annotations

import functools
from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import experiments, metrics, workloads
from .functions import combiners, keys, recipes, transforms
from .functions.keys import AggKey
from .operators import baselines, chunks, grouped, maintain, memory, ml, positions, tree
from .plans import cost, planner
from .plans.engine import Engine
from .plans.planner import Options
from .plans.query import Query, split_range
from .plans.sql import sql as engine_sql
from .sources.shared import materialise, shared_dir
from .sources.tables import ColumnSpec, array_specs, json_spec, positions_by_time
from .streaming import appends, windows

# Declared orders and columns of the tables.
LINE_ORDER = "l_shipdate l_orderkey l_linenumber l_partkey l_suppkey l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus".split()
LINE = ("l_quantity", "l_extendedprice", "l_discount", "l_tax")
DIMS = tuple(f"dim_{i:02d}" for i in range(64))
#: Rows of the tables at the scale of the correctness run, from which the SQL's range lists are made.
ROWS = {"lineitem": 60_000, "orders": 15_000, "events": 10_000, "embeddings": 500, "documents": 1_000}

_fixtures: dict[tuple, tuple] = {}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _source(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, list, list[ColumnSpec]]:
    if name == "lineitem":
        return table(spark, sf_dir, name), LINE_ORDER, [ColumnSpec(c, scale=2) for c in LINE]
    if name == "lineitem_by_flag":
        return table(spark, sf_dir, "lineitem"), ["l_returnflag", *LINE_ORDER[:9], "l_linestatus"], [ColumnSpec(c, scale=2) for c in LINE] + [ColumnSpec("flag", "ascii(l_returnflag)", 0)]
    if name == "orders":
        return table(spark, sf_dir, name), ["o_orderkey"], [ColumnSpec("o_totalprice", scale=2), ColumnSpec("o_custkey", scale=0)]
    if name == "events":
        return table(spark, sf_dir, name), ["ts", "event_id"], [ColumnSpec("value", scale=2), ColumnSpec("user_id", scale=0), json_spec("props", "$.k", "props_k", 0)]
    if name in ("embeddings", "embeddings_by_label"):
        return table(spark, sf_dir, "embeddings"), ["vec_id"] if name == "embeddings" else ["label", "vec_id"], [*array_specs("embedding", 64, scale=6), ColumnSpec("label", scale=0)]
    if name == "documents":
        docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels").withColumnRenamed("doc_id", "d")
        return docs.join(labels, F.col("doc_id") == F.col("d"), "left"), ["doc_id"], [ColumnSpec(c, scale=0) for c in ("n_chars", "quality", "toxic")]
    raise KeyError(name)


def engine(spark: SparkSession, sf_dir: str, name: str, width: int = 32, **options) -> Engine:
    """A fresh library over a base copy that is made once a session."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _fixtures:
        df, order, specs = _source(spark, sf_dir, name)
        e = Engine.register(df, order, specs, width=32)
        _fixtures[key] = (e.base, e.rows, specs, e.nulls)
    base, rows, specs, nulls = _fixtures[key]
    return Engine(base, rows, specs, nulls, Options(width=width, **options))


def sig(c: Column | str) -> Column:
    """A value to the digits of a 32-bit float; larger numbers than those keep as many digits."""
    c = F.col(c) if isinstance(c, str) else c
    near = c * 2.0**-64  # split into 24 and 29 bits, where the product still fits
    far = near * (2.0**29 + 1)
    short = c.cast("float").cast("double")
    return F.when((F.abs(short) == float("inf")) & (F.abs(c) < float("inf")), (far - (far - near)) * 2.0**64).otherwise(short)


def rounded(df: DataFrame) -> DataFrame:
    return df.select("query_id", "stat", sig("value").alias("value"), "n")


# Lists of queries, made of the number of rows


def ranges(rows: int, n: int = 40, seed: int = 3) -> list[tuple[int, int]]:
    """Random ranges, some with borders on chunks, some within one chunk, and the whole table."""
    out = [(0, rows), (64, 96 * 4), (33, 63), (70, 90), (0, 31), (rows - 50, rows)]
    for i in range(n - len(out)):
        a = int(workloads.draw(seed, "a", i) * (rows - 100))
        out.append((a, min(rows, a + 40 + int(workloads.draw(seed, "b", i) * rows * 0.3))))
    return out


def asked(rows: int, stats: Sequence[str], cols: Sequence[tuple[str, ...]], n: int = 40) -> list[Query]:
    out: list[Query] = []
    for i, (lo, hi) in enumerate(ranges(rows, n)):
        out += [Query(cols[(i + j) % len(cols)], lo, hi, s, len(out) + j) for j, s in enumerate(stats)]
    return [Query(q.cols, q.lo, q.hi, q.stat, i) for i, q in enumerate(out)]


PAIRS = [("l_quantity", "l_extendedprice"), ("l_extendedprice", "l_tax"), ("l_tax", "l_discount")]
_LISTS: dict[str, tuple[str, list[str], list[tuple[str, ...]]]] = {
    "stat_mean": ("lineitem", ["mean"], [(c,) for c in LINE]),
    "stat_rms": ("lineitem", ["rms"], [(c,) for c in LINE]),
    "stat_var": ("orders", ["var"], [("o_totalprice",), ("o_custkey",)]),
    "stat_std": ("lineitem", ["std"], [(c,) for c in LINE]),
    "stat_kurtosis": ("events", ["kurtosis"], [("value",)]),
    "stat_skew": ("events", ["skewness"], [("value",)]),
    "stat_geomean": ("orders", ["geomean"], [("o_totalprice",)]),
    "stat_harmonic": ("orders", ["harmonic"], [("o_totalprice",)]),
    "stat_min_max_count": ("orders", ["min", "max", "count", "sum", "spread"], [("o_totalprice",)]),
    "stat_sample_forms": ("orders", ["var_samp", "std_samp", "std_error", "variation", "sum_sq_dev"], [("o_totalprice",)]),
    "stat_cov": ("lineitem", ["cov", "cov_samp"], PAIRS),
    "stat_corr": ("lineitem", ["corr", "r2"], PAIRS),
    "stat_slr": ("lineitem", ["slope", "intercept"], PAIRS),
    "stat_cosine": ("lineitem", ["cosine", "distance"], PAIRS),
    "stat_with_nulls": ("documents", ["mean", "var", "count"], [("quality",), ("n_chars",), ("toxic",)]),
    "stat_pairs_with_nulls": ("documents", ["cov", "slope"], [("n_chars", "quality"), ("n_chars", "toxic")]),
    "stat_json_column": ("events", ["mean", "std"], [("props_k",)]),
}

_ORDERED = {
    "lineitem": f"SELECT row_number() OVER (ORDER BY {', '.join(LINE_ORDER)}) - 1 AS pos, {', '.join(LINE)} FROM lineitem",
    "orders": "SELECT row_number() OVER (ORDER BY o_orderkey) - 1 AS pos, o_totalprice, o_custkey FROM orders",
    "events": "SELECT row_number() OVER (ORDER BY ts, event_id) - 1 AS pos, value, user_id, (props::JSON ->> '$.k')::DOUBLE AS props_k FROM events",
    "documents": "SELECT row_number() OVER (ORDER BY d.doc_id) - 1 AS pos, n_chars, quality, toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id",
    "embeddings": "SELECT row_number() OVER (ORDER BY vec_id) - 1 AS pos, " + ", ".join(f"floor(embedding[{i + 1}]::DOUBLE * 1000000 + 0.5) / 1000000 AS {c}" for i, c in enumerate(DIMS)) + " FROM embeddings",
}

# A correlation of rows without variance is undefined: NULL, where DuckDB's corr says NaN.
_SQL_STAT = {
    "mean": "avg(x)", "rms": "sqrt(avg(x * x))", "var": "var_pop(x)", "std": "stddev_pop(x)", "kurtosis": "kurtosis_pop(x)", "min": "min(x)", "max": "max(x)", "sum": "sum(x)", "count": "count(x)::DOUBLE", "spread": "max(x) - min(x)",
    "skewness": "(avg(x * x * x) - 3 * avg(x) * avg(x * x) + 2 * avg(x) * avg(x) * avg(x)) / (var_pop(x) * stddev_pop(x))",
    "geomean": "exp(avg(ln(x)))", "harmonic": "count(x) / sum(1 / x)", "var_samp": "var_samp(x)", "std_samp": "stddev_samp(x)", "std_error": "stddev_samp(x) / sqrt(count(x))", "variation": "stddev_pop(x) / avg(x)", "sum_sq_dev": "var_pop(x) * count(x)",
    "cov": "covar_pop(x, y)", "cov_samp": "covar_samp(x, y)", "corr": "nullif(corr(x, y), 'nan'::DOUBLE)", "r2": "nullif(corr(x, y), 'nan'::DOUBLE) * corr(x, y)", "slope": "regr_slope(y, x)", "intercept": "regr_intercept(y, x)",
    "cosine": "sum(x * y) / sqrt(sum(x * x) * sum(y * y))", "distance": "sqrt(sum((x - y) * (x - y)))",
}
_SIG = "CAST(CAST({} AS FLOAT) AS DOUBLE)"


def range_sql(source: str, queries: Sequence[Query], ordered: str | None = None) -> str:
    """query_id, stat, value, n of a list of queries, by built-in aggregates over base rows."""
    cols = sorted({c for q in queries for c in q.cols})
    pick = lambda side: "CASE q." + side + " " + " ".join(f"WHEN '{c}' THEN b.{c}::DOUBLE" for c in cols) + " END"
    stats = sorted({q.stat for q in queries})
    pairs = any(len(q.cols) == 2 for q in queries)
    count = "count(CASE WHEN y IS NOT NULL THEN x END)" if pairs else "count(x)"
    value = "CASE stat " + " ".join(f"WHEN '{s}' THEN {_SQL_STAT[s]}" for s in stats) + " END"
    return f"""
        WITH b AS ({ordered or _ORDERED[source]}),
        q(query_id, c1, c2, lo, hi, stat) AS (VALUES {workloads.values_sql(queries)}),
        r AS (SELECT q.query_id::BIGINT AS query_id, q.stat, {pick('c1')} AS x, {pick('c2')} AS y FROM q JOIN b ON b.pos >= q.lo AND b.pos < q.hi)
        SELECT query_id, stat, {_SIG.format(value)} AS value, {count}::BIGINT AS n FROM r GROUP BY query_id, stat"""


def _stat_query(name: str) -> Callable[[SparkSession, str], DataFrame]:
    source, stats, cols = _LISTS[name]

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = engine(spark, sf_dir, source)
        return rounded(e.query_batch(asked(e.rows, stats, cols), "online"))

    run.__name__ = name
    return run


# Positions, leaves, trees, covers


def positions_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = positions.assign(table(spark, sf_dir, "lineitem"), LINE_ORDER)
    return x.groupBy((F.col("pos") % 97).alias("bucket")).agg(F.count("*").alias("n"), F.sum("l_orderkey").alias("keys"), F.sum(F.col("pos") * (F.col("l_partkey") % 1000)).alias("mixed"))


def _leaves(e: Engine, keys: list[AggKey], width: int) -> DataFrame:
    return chunks.build_leaves(e.base, keys, width, e.exact, e.unit_scales)


def leaf_sums_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "lineitem")
    keys = [AggKey("l_quantity", "p1"), AggKey("l_quantity", "p2"), AggKey("l_extendedprice~l_quantity", "pxy")]
    return _leaves(e, keys, 32).select("obj", "agg", F.col("node").alias("chunk"), F.col("value").cast("double").alias("value"), "n")


def leaf_minmax_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders")
    x = _leaves(e, [AggKey("o_totalprice", "min"), AggKey("o_totalprice", "max")], 32)
    return x.select("agg", F.col("node").alias("chunk"), (F.col("value").cast("double") / 100.0).alias("value"), "n")


def leaf_product_sample(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "lineitem")
    x = F.col("l_quantity") / 100.0
    out = chunks.with_chunk(e.base, 12).groupBy("chunk").agg(combiners.get("product").agg(x).alias("raw"), *[c.alias(k) for k, c in combiners.signed_log_product(x).items()])
    safe = combiners.product_of(F.col("log_abs"), F.col("negatives"), F.col("zeros"))
    return out.select("chunk", F.round(F.ln("raw"), 6).alias("raw"), F.round(F.ln(safe), 6).alias("safe"), F.col("negatives").cast("long").alias("negatives"))


def partition_law(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .functions.laws import check_partition

    df, out = table(spark, sf_dir, "orders"), None
    for f in ("sum", "count", "min", "max"):
        one = check_partition(df, "o_totalprice", "x", f, F.col("o_custkey") % 17).select(F.lit(f).alias("combiner"), sig("whole").alias("whole"), "ok")
        out = one if out is None else out.unionByName(one)
    return out


def tree_nodes_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders")
    leaves = _leaves(e, [AggKey("o_totalprice", "p1")], 32)
    return tree.build_levels(leaves, e.height).select("level", "node", F.col("value").cast("double").alias("value"), "n", "leaves")


def tree_fanout_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders")
    leaves = _leaves(e, [AggKey("o_totalprice", "p1")], 32)
    return tree.build_levels(leaves, tree.height_of(-(-e.rows // 32), 16), 16).select("level", "node", F.col("value").cast("double").alias("value"), "n")


def prefix_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders")
    return tree.prefix(_leaves(e, [AggKey("o_totalprice", "p1")], 32), 100).select("node", F.col("value").cast("double").alias("value"), "n")


def cover_nodes_small(spark: SparkSession, sf_dir: str) -> DataFrame:
    pairs = [(i, a % 57, a % 57 + 1 + (7 * a) % (64 - a % 57)) for i, a in enumerate(range(3, 53))]
    x = spark.createDataFrame(pairs, "id long, first long, last long")
    nodes = tree.cover_rows(x, "first", "last", 6)
    each = nodes.select("id", F.explode(F.sequence(F.expr("shiftleft(node, level)"), F.expr("shiftleft(node + 1, level) - 1"))).alias("chunk"))
    return each.groupBy("id").agg(F.count("*").alias("chunks"), F.countDistinct("chunk").alias("distinct_chunks"), F.min("chunk").alias("low"), F.max("chunk").alias("high"))


def layout_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nodes and depth of really built trees of the four layouts over all chunks."""
    e = engine(spark, sf_dir, "lineitem")
    leaves = _leaves(e, [AggKey(c, a) for c in LINE[:2] for a in ("p1", "p2")], 32)
    out = None
    for layout in tree.LAYOUTS:
        built = tree.build_layout(leaves, layout)
        one = built.agg(F.count("*").alias("nodes"), F.max("level").cast("long").alias("depth")).select(F.lit(layout).alias("layout"), "nodes", "depth")
        out = one if out is None else out.unionByName(one)
    return out


# Planning and costs

_CASES = [("aligned", 64, 128), ("left", 70, 128), ("right", 64, 120), ("both", 70, 250), ("inside", 33, 63), ("two", 40, 90), ("tail", 14_970, 15_000), ("empty", 50, 50), ("one", 70, 71), ("whole", 0, 15_000), ("past", 14_000, 99_999)]


def split_range_cases(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for name, lo, hi in _CASES:
        s = split_range(lo, hi, 32, 15_000)
        rows.append((name, s.first, s.last, s.rest_rows))
    return spark.createDataFrame(rows, "name string, first long, last long, rest_rows long")


_COSTS = [(b, k, r) for b, k in ((1, 1), (2, 1), (3, 2), (5, 2)) for r in (10_000, 1_000_000, 1_000_000_000)]


def cost_eqs(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for b, k, r in _COSTS:
        s = cost.best_chunk(b, k, 64)
        rows.append((b, k, r, s, cost.probe(b, r, 8, 256), cost.residual(k, 256, 64), cost.synth(b, k, r, 8, 256, 64), cost.scan(r / 10, 8, 64), cost.break_even(b, k, r, 8, 256, 64), cost.best_depth(r, 8, s), cost.library_bytes(100, 8, r, 8, 256, b), cost.update(b, k, r, 8, 256), cost.delete(b, k, r, 8, 256)))
    names = "best_chunk probe residual synth scan break_even depth bytes update del".split()
    df = spark.createDataFrame([tuple(map(float, x[3:])) + x[:3] for x in rows], ", ".join(f"{n} double" for n in names) + ", b long, k long, r long")
    return df.select("b", "k", "r", *[sig(n).alias(n) for n in names])


def synth_or_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    o = Options(width=32)
    rows = []
    for i, size in enumerate(range(20, 4000, 60)):
        for stat, cols in (("mean", ("a",)), ("corr", ("a", "b"))):
            rows.append((i, stat, planner.choose(Query(cols, 0, size, stat), 100_000, o)[0]))
    return spark.createDataFrame(rows, "id long, stat string, path string")


def depth_choice(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for width in (1, 2, 4, 8, 32):
        for stat in ("mean", "var", "cov", "corr", "kurtosis"):
            rows.append((width, stat, planner.depth(Query(("a",) * recipes.lookup(stat).arity, 0, 1, stat), Options(width=width))))
    return spark.createDataFrame(rows, "width long, stat string, level long")


def break_even_curve(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = cost.break_even_curve(5, 2, 4, 64, [10.0**i for i in range(4, 10)])
    return spark.createDataFrame([(int(r), s) for r, s in rows], "r long, share double").select("r", sig("share").alias("share"))


def footprint_trees(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(s, cost.library_bytes(c, 8, 40_000_000, 8, s, f)) for s in (256, 65536) for c, f in ((100, 2), (4950, 1))]
    return spark.createDataFrame([(int(s), float(b)) for s, b in rows], "chunk_bytes long, bytes double")


# The example of hourly readings


def _hourly_engine(spark: SparkSession, sf_dir: str) -> Engine:
    hours = workloads.hourly(table(spark, sf_dir, "events"))
    return Engine.register(hours, ["hour"], [ColumnSpec("temp")], width=12, options=Options(width=12, allow_scan=False, adaptive=False))


def _hourly(stat: str, step: int) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = _hourly_engine(spark, sf_dir)
        e.series(["temp"], "mean", 24).collect()
        e.series(["temp"], "var", 24).collect()
        out = e.series(["temp"], stat, step, 0, e.rows // step * step)
        return out.select("query_id", sig("value").alias("value"), "n", "base_rows")

    return run


# Modes, workloads, measures

#: Queries of a workload, as many as the experiments ask.
_N = 2000


def _workload(kind: str, mode: str = "online") -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = engine(spark, sf_dir, "lineitem")
        if mode in ("offline", "mixed"):
            cols = LINE if mode == "offline" else LINE[:2]
            e.build_offline(workloads.STATS, cols)
        return rounded(e.query_batch(workloads.make(kind, e.rows, LINE, _N), "online" if mode == "mixed" else mode))

    return run


def workload_embeddings(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "embeddings", width=8)
    return rounded(e.query_batch(workloads.make("Z+", e.rows, DIMS, 200), "speculative"))


def online_access_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "lineitem", adaptive=False)
    out = e.query_batch(workloads.make("U", e.rows, LINE, _N), "online")
    return out.select("query_id", "filled_chunks")


def repetition_measure(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for kind in ("U", "Z", "U+", "Z+"):
        one = metrics.repetition(spark, workloads.make(kind, ROWS["lineitem"], LINE, _N)).select(F.lit(kind).alias("kind"), "queries", "repeated", "seen_columns")
        out = one if out is None else out.unionByName(one)
    return out


def result_cache_hits(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = []
    for kind in ("U", "Z", "U+", "Z+"):
        cache = baselines.ResultCache(None)
        qs = workloads.make(kind, ROWS["lineitem"], LINE, 400)
        rows.append((kind, sum(cache.hit(q) for q in qs)))
    rows.append(("motivation", sum(map(baselines.ResultCache(None).hit, workloads.motivation(1000, "a", "b")))))
    return spark.createDataFrame(rows, "kind string, hits long")


def routed_statistics(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Statistics that do not merge are answered from the rows of the range."""
    e = engine(spark, sf_dir, "orders")
    qs = [Query(("o_totalprice",), lo, hi, s, 10 * i + j) for i, (lo, hi) in enumerate(ranges(e.rows, 8)) for j, s in enumerate(("median", "p90", "distinct"))]
    return rounded(e.query_batch(qs))


def sql_front(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders")
    out = engine_sql({"orders": e}, "SELECT mean(o_totalprice) AS m, std(o_totalprice) AS s, corr(o_totalprice, o_custkey) AS c FROM orders WHERE pos >= 100 AND pos < 9000")
    return out.select(*[sig(c).alias(c) for c in out.columns])


# Memory pressure


def _orders_answers(e: Engine, mode: str = "online", stats: Sequence[str] = ("mean", "var")) -> DataFrame:
    return rounded(e.query_batch(asked(e.rows, list(stats), [("o_totalprice",), ("o_custkey",)]), mode))


def phase1_after_shrink(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders")
    e.build_offline(["mean", "var"])
    memory.shrink_round(e)
    memory.shrink_round(e)
    memory.drop_layers(e)
    return _orders_answers(e)


def phase2_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Under pressure rests are read through the cache: values, and the pages that each query touches."""
    e = engine(spark, sf_dir, "orders", **experiments.PLAIN)
    e.build_offline(["mean", "var"])
    policy = memory.Policy(e, budget=e.rows * 8, page_bytes=4096)  # one of the two columns fits
    rows = []
    for q in _page_list(e.rows):
        before = policy.cache.hits + policy.cache.misses
        a = e.query(q)
        rows.append((q.query_id, q.stat, a.value, a.n, policy.cache.hits + policy.cache.misses - before))
    return spark.createDataFrame(rows, "query_id long, stat string, value double, n long, pages long").select("query_id", "stat", sig("value").alias("value"), "n", "pages")


def _page_list(rows: int) -> list[Query]:
    return asked(rows, ["mean", "var"], [("o_totalprice",), ("o_custkey",)], 10)


def phase3_after_reload(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders")
    e.build_offline(["mean", "var"])
    policy = memory.Policy(e, budget=1 << 30)
    keys = e.catalog.keys()
    for k in keys:
        policy.spill_tree(k)
    policy.mark([0, 5, 100])
    for k in keys:
        policy.reload_tree(k)
    return _orders_answers(e)


def _odd(rows: int, stats: Sequence[str]) -> list[Query]:
    """Ranges that end inside chunks of any size, over both columns."""
    out = []
    for i, (lo, hi) in enumerate([(0, 80), (48, 1003), (80, 4001), (3, 2999), (1_000, rows - 7), (0, rows), *ranges(rows, 20, 9)]):
        out += [Query((c,), lo, hi, s, len(out) + j) for j, (c, s) in enumerate((c, s) for c in ("o_totalprice", "o_custkey") for s in stats)]
    return out


def _partial(e: Engine, stats: Sequence[str], n: int = 24) -> None:
    """Fill parts of the trees that are no whole coarse chunks."""
    e.query_batch(_odd(e.rows, stats)[:n]).write.format("noop").mode("overwrite").save()


def _narrow_engine(spark: SparkSession, sf_dir: str) -> Engine:
    return engine(spark, sf_dir, "orders", width=16, adaptive=False, allow_scan=False)


def shrink_then_fill(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Partly filled trees lose layers and are filled again: what was cut off is not counted twice."""
    e = _narrow_engine(spark, sf_dir)
    for _ in range(2):
        _partial(e, ("mean", "max"))
        memory.shrink_round(e)
    memory.drop_layers(e)
    return rounded(e.query_batch(_odd(e.rows, ("mean", "max"))))


def shrink_then_update_minmax(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Minima and maxima of trees without their lowest layers follow changed cells."""
    e = _narrow_engine(spark, sf_dir)
    _partial(e, ("min", "max", "mean"))
    memory.shrink_round(e)
    memory.shrink_round(e)
    memory.drop_layers(e)
    maintain.update(e, _changed(e))
    return rounded(e.query_batch(_odd(e.rows, ("min", "max", "mean"))))


def _spilled(spark: SparkSession, sf_dir: str, shrinks: int) -> DataFrame:
    e = _narrow_engine(spark, sf_dir)
    policy = memory.Policy(e, budget=1 << 50)
    _partial(e, ("mean", "max"), 40)
    for _ in range(shrinks):
        memory.shrink_round(e)
    if shrinks:
        memory.drop_layers(e)
    for k in e.catalog.keys():
        policy.spill_tree(k)
    maintain.update(e, _changed(e))
    return rounded(e.query_batch(_odd(e.rows, ("mean", "max"))))


def spill_update_reload(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cells change while all trees are on disk; queries bring the trees back, which heard of the changes."""
    return _spilled(spark, sf_dir, 0)


def spill_coarse_dirty(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with trees that had lost two layers."""
    return _spilled(spark, sf_dir, 2)


def edit_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows that one changed cell adds to the log, by aggregate: a node a level in every tree of the column."""
    e = engine(spark, sf_dir, "orders", adaptive=False, allow_scan=False)
    e.build_offline(["var", "max", "corr"])
    e.catalog.journal = []  # sums, in several parts where trees are high, and what was recomputed
    maintain.update(e, spark.createDataFrame([(1234, "o_totalprice", 5.25)], "pos long, col string, new double"))
    new = functools.reduce(DataFrame.unionByName, e.catalog.journal)
    return new.groupBy("obj", "agg").agg(F.count("*").alias("nodes"), F.countDistinct("level").alias("levels"))


def describe_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders")
    out = e.describe(["o_totalprice", "o_custkey"], 77, e.rows - 50, ["mean", "std", "min", "max", "corr"])
    return out.select("cols", "stat", sig("value").alias("value"), "n")


def stat_product(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Products of short ranges of values of either sign and zeros, as sign and logarithm."""
    e = Engine.register(table(spark, sf_dir, "customer"), ["c_custkey"], [ColumnSpec("v", F.expr("c_acctbal - c_acctbal % 500"), scale=2)], options=Options(width=4, allow_scan=False))
    x = e.query_batch([Query(("v",), lo, lo + 3 + lo % 5, "product", i) for i, lo in enumerate(range(0, e.rows - 8, 7))])
    v = F.col("value")
    return x.select("query_id", F.signum(v).alias("sign"), F.round(F.ln(F.abs(F.when(v != 0, v))), 6).alias("log"), "n")


def user_aggregates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Aggregates of one's own: the least square, and a plain product of a ratio, with transforms and combiners of the registries."""
    if "least2" not in keys.KINDS:
        keys.register("least2", keys.AggKind("x2", "min", (2, 0)))
        transforms.register("near_one", 1, lambda x, exact: 1.0 + x.cast("double") / 1e9)
        keys.register("growth", keys.AggKind("near_one", "product", (0, 0), exact=False))
        recipes.register("least_square", 1, ("least2x",), lambda o, v: v["least2x"])
        recipes.register("growth", 1, ("growthx",), lambda o, v: v["growthx"])
    e = _narrow_engine(spark, sf_dir)
    qs = [Query((c,), lo, hi, s, 4 * i + j) for i, (lo, hi) in enumerate(ranges(e.rows, 12, 5)) for j, (c, s) in enumerate((c, s) for c in ("o_totalprice", "o_custkey") for s in ("least_square", "growth"))]
    e.query_batch(qs[:20]).write.format("noop").mode("overwrite").save()
    maintain.update(e, _changed(e))
    return rounded(e.query_batch(qs))


def pressure_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The phases that a shrinking budget goes through, each entered once and in this order."""
    e = engine(spark, sf_dir, "orders")
    e.build_offline(["mean", "var"])
    base = e.rows * len(e.specs) * 8
    policy = memory.Policy(e, budget=int(base * 1.1), page_bytes=4096)
    for budget in (int(base * 1.1), int(base * 1.005), int(base * 0.3), 200, 0):
        policy.budget = budget
        policy.step()
    return policy.events().where("event = 'enter'").groupBy(F.col("phase").cast("long").alias("phase")).agg(F.count("*").alias("entered"))


# Maintenance


def append_rows_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    df = table(spark, sf_dir, "orders")
    half = df.approxQuantile("o_orderkey", [0.5], 0.0)[0]
    e = Engine.register(df.where(F.col("o_orderkey") <= half), ["o_orderkey"], _source(spark, sf_dir, "orders")[2], options=Options(width=32))
    _orders_answers(e).collect()
    maintain.append_rows(e, df.where(F.col("o_orderkey") > half), ["o_orderkey"])
    return _orders_answers(e)


def add_column_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders")
    maintain.add_column(e, ColumnSpec("half_price", F.col("o_totalprice") / 200.0, 3))
    return rounded(e.query_batch(asked(e.rows, ["mean", "var"], [("half_price",)], 15)))


def _changed(e: Engine) -> DataFrame:
    return e.base.where("pos % 101 = 7").select("pos", F.lit("o_totalprice").alias("col"), (F.col("pos") % 1000 + 0.25).cast("double").alias("new"))


def update_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders")
    _orders_answers(e, stats=("mean", "var", "max")).collect()
    maintain.update(e, _changed(e))
    return _orders_answers(e, stats=("mean", "var", "max"))


def _aligned(rows: int) -> list[Query]:
    n = rows // 32
    return [Query(("o_totalprice",), 32 * (i * n // 40), 32 * (i * n // 40 + n // 4), s, 2 * i + j) for i in range(30) for j, s in enumerate(("mean", "min"))]


def _gone(e: Engine) -> str:
    """The rows to delete: one of 37 in the first 14 of 15 parts of the table."""
    return f"pos % 37 = 5 AND pos < {e.rows * 14 // 15}"


def delete_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders", allow_scan=False, adaptive=False)
    e.query_batch(_aligned(e.rows)).collect()
    maintain.delete(e, e.base.where(_gone(e)).select("pos"))
    return rounded(e.query_batch(_aligned(e.rows)))


def late_edit_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders", allow_scan=False, adaptive=False)
    e.query_batch(_aligned(e.rows)).collect()
    changes = _changed(e).select(F.lit("update").alias("op"), "pos", "col", "new")
    gone = e.base.where(_gone(e)).select(F.lit("delete").alias("op"), "pos", F.lit(None).cast("string").alias("col"), F.lit(None).cast("double").alias("new"))
    maintain.apply_batch(e, changes.unionByName(gone))
    return rounded(e.query_batch(_aligned(e.rows)))


def invalid_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders")
    maintain.delete(e, e.base.where(_gone(e)).select("pos"))
    return maintain.invalid_counts(e)


# Learning


def ml_slr_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "embeddings", width=8)
    x = ml.regress_all_pairs(e, DIMS)
    return x.select("x", "y", *[F.round(c, 6).alias(c) for c in ("slope", "intercept", "mean_x", "mean_y", "r2")])


def ml_slr_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = ml.regress_all_pairs(engine(spark, sf_dir, "lineitem"), LINE)
    return x.select("x", "y", *[sig(c).alias(c) for c in ("slope", "intercept", "mean_x", "mean_y")])


def _ranges_of(e: Engine, label: str, name: Callable[[int], str]) -> list[tuple[str, int, int]]:
    return sorted((name(r["class"]), r.lo, r.hi) for r in ml.class_ranges(e, label).collect())


def ml_gnb_params(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "lineitem_by_flag")
    model = ml.train_gnb(e, _ranges_of(e, "flag", chr), LINE)
    return model.select("class", "col", *[sig(c).alias(c) for c in ("prior", "mean", "var")])


def ml_gnb_params_labels(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "embeddings_by_label", width=8)
    model = ml.train_gnb(e, _ranges_of(e, "label", str), DIMS)
    return model.select("class", "col", *[F.round(c, 8).alias(c) for c in ("prior", "mean", "var")])


def ml_gnb_predict(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "embeddings_by_label", width=8)
    model = ml.train_gnb(e, _ranges_of(e, "label", str), DIMS)
    rows = table(spark, sf_dir, "embeddings").select("vec_id", *[(F.floor(F.get("embedding", i).cast("double") * 1e6 + 0.5) / 1e6).alias(c) for i, c in enumerate(DIMS)])
    return ml.predict_gnb(model, rows, "vec_id", DIMS)


def ml_cf_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    near = ml.neighbours(ml.similarity_all_pairs(engine(spark, sf_dir, "embeddings", width=8), DIMS), 5)
    return near.select("item", "neighbour", F.round("corr", 6).alias("corr"), F.col("rank").cast("long").alias("rank"))


def ml_cf_predict(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "embeddings", width=8)
    near = ml.neighbours(ml.similarity_all_pairs(e, DIMS), 7)
    got = e.query_batch([Query((c,), 0, e.rows, "mean", i) for i, c in enumerate(DIMS)]).collect()
    means = spark.createDataFrame([(DIMS[r.query_id], r.value) for r in got], "item string, mean double")
    wide = e.base.select(F.col("pos").alias("row"), F.expr(f"stack({len(DIMS)}, " + ", ".join(f"'{c}', {c} / 1000000.0D" for c in DIMS) + ") AS (item, value)"))
    out = ml.predict_cf(near, means, wide)
    return out.select("row", "item", F.round("estimate", 6).alias("estimate"))


# Grouping, streams, joins


def granularity_rollup(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = grouped.rollup(grouped.date_leaves(table(spark, sf_dir, "orders"), "o_orderdate", "o_totalprice"), ["y", "m", "d"])
    return x.select("y", "m", "d", "n", (F.col("p1").cast("double") / 100.0).alias("total"))


def granularity_cube(spark: SparkSession, sf_dir: str) -> DataFrame:
    x = grouped.cube(grouped.date_leaves(table(spark, sf_dir, "orders"), "o_orderdate", "o_totalprice"), ["y", "m"])
    return x.select("y", "m", "n", (F.col("p1").cast("double") / 100.0).alias("total"))


def grouped_dimension(spark: SparkSession, sf_dir: str) -> DataFrame:
    dims = [(table(spark, sf_dir, "customer"), "o_custkey", "c_custkey"), (table(spark, sf_dir, "nation"), "c_nationkey", "n_nationkey"), (table(spark, sf_dir, "region"), "n_regionkey", "r_regionkey")]
    x = grouped.by_dimension(table(spark, sf_dir, "orders"), "o_custkey", "o_totalprice", dims, ["r_name"])
    return x.select("r_name", "n", sig("mean").alias("mean"))


def moving_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "orders")
    e.build_offline(["var"], ["o_totalprice"])
    x = grouped.moving(e.catalog.log, "o_totalprice", 8, 50)
    return x.select("node", "n", sig(F.col("mean") / 100.0).alias("mean"))


def window_leaves(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Weeks merged from 12-hour leaves."""
    fine = windows.leaves(table(spark, sf_dir, "events"), "value", windows.tumbling())
    x = windows.moments(windows.coarser(fine, "1 day"))
    return x.select(F.unix_timestamp("start").alias("start"), "n", sig("mean").alias("mean"), sig("var").alias("var"))


def as_of_positions(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = positions.assign(table(spark, sf_dir, "events").select("ts", "event_id"), ["ts", "event_id"])
    days = spark.range(0, 31).select(F.expr("timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(cast(id as int))").alias("at"))
    x = positions_by_time(e, days)
    return x.select(F.datediff("at", F.lit("2024-01-01").cast("date")).cast("long").alias("day"), "pos")


def stream_append_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The second part of the table arrives as a stream of files; answers equal those of the whole table."""
    df = table(spark, sf_dir, "orders")
    cut = df.approxQuantile("o_orderkey", [0.4], 0.0)[0]
    e = Engine.register(df.where(F.col("o_orderkey") <= cut), ["o_orderkey"], _source(spark, sf_dir, "orders")[2], options=Options(width=32))
    later = materialise(df.where(F.col("o_orderkey") > cut).coalesce(1), "arrivals")
    path = later.inputFiles()[0].rsplit("/", 1)[0]
    stream = spark.readStream.schema(df.schema).parquet(path)
    appends.append_stream(e, stream, ["o_orderkey"], shared_dir(spark, "stream")).awaitTermination()
    return _orders_answers(e)


# Footprints


def footprint_measured(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes of the trees that 100 queries of U leave behind."""
    e = engine(spark, sf_dir, "lineitem", adaptive=False)
    e.query_batch(workloads.make("U", e.rows, LINE, _N), "online").write.format("noop").mode("overwrite").save()
    rows = [(f"{k.obj}/{k.agg}", e.catalog.covered(k).size(), memory.tree_bytes(e, k)) for k in e.catalog.keys()]
    return spark.createDataFrame(rows, "key string, chunks long, bytes long")


def bivariate_feasibility(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = [(c, s, float(cost.library_bytes(c * (c - 1) / 2, 8, 40_000_000, 8, s, 1))) for c in (10, 100, 400, 3200) for s in (256, 65536)]
    return spark.createDataFrame(rows, "columns long, chunk_bytes long, bytes double").withColumn("bytes", sig("bytes"))


def edits_between_queries(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Queries, changes, queries, deletions, queries: the answers after each step."""
    e = engine(spark, sf_dir, "orders", allow_scan=False, adaptive=False)
    out = None
    for step, edit in enumerate((None, lambda: maintain.update(e, _changed(e)), lambda: maintain.delete(e, e.base.where(_gone(e)).select("pos")))):
        if edit:
            edit()
        one = materialise(rounded(e.query_batch(_aligned(e.rows))).withColumn("step", F.lit(step).cast("long")), "step")
        out = one if out is None else out.unionByName(one)
    return out


# Baselines


def _baseline_list(e: Engine) -> list[Query]:
    return workloads.make("U", e.rows, LINE, 12)


def baseline_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "lineitem")
    return rounded(baselines.ScanOnly(e).query_batch(_baseline_list(e)))


def baseline_sql(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = engine(spark, sf_dir, "lineitem")
    return rounded(baselines.sql_scan(e, _baseline_list(e)))


def _array(mode: str) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = engine(spark, sf_dir, "lineitem")
        rows = [(q.query_id, q.stat, baselines.array_scan(e, q, mode), q.hi - q.lo) for q in _baseline_list(e)]
        return rounded(spark.createDataFrame(rows, "query_id long, stat string, value double, n long"))

    return run


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    **{n: _stat_query(n) for n in _LISTS},
    **{f.__name__: f for f in (positions_lineitem, leaf_sums_lineitem, leaf_minmax_orders, leaf_product_sample, partition_law, tree_nodes_orders, tree_fanout_orders, prefix_orders, cover_nodes_small, layout_counts, split_range_cases, cost_eqs, synth_or_scan, depth_choice, break_even_curve, footprint_trees)},
    "hourly_daily_mean": _hourly("mean", 24),
    "hourly_weekly_mean": _hourly("mean", 168),
    "hourly_biweekly_var": _hourly("var", 336),
    "workload_U_answers": _workload("U"),
    "workload_Z_answers": _workload("Z"),
    "workload_Uplus_answers": _workload("U+"),
    "workload_Zplus_answers": _workload("Z+"),
    "mode_offline": _workload("U", "offline"),
    "mode_online": _workload("U", "online"),
    "mode_speculative": _workload("U", "speculative"),
    "mode_mixed": _workload("U", "mixed"),
    "mode_scan": _workload("U", "scan"),
    **{f.__name__: f for f in (workload_embeddings, online_access_counts, repetition_measure, result_cache_hits, footprint_measured, bivariate_feasibility, edits_between_queries, routed_statistics, sql_front, shrink_then_fill, shrink_then_update_minmax, spill_update_reload, spill_coarse_dirty, edit_nodes, describe_orders, stat_product, user_aggregates, phase1_after_shrink, phase2_pages, phase3_after_reload, pressure_events, append_rows_answers, add_column_answers, update_answers, delete_answers, late_edit_batch, invalid_counts, ml_slr_pairs, ml_slr_lineitem, ml_gnb_params, ml_gnb_params_labels, ml_gnb_predict, ml_cf_topk, ml_cf_predict, granularity_rollup, granularity_cube, grouped_dimension, moving_chunks, window_leaves, as_of_positions, stream_append_answers, baseline_scan, baseline_sql)},
    "baseline_array": _array("one_pass"),
    "baseline_array_two_pass": _array("two_pass"),
}


def _hourly_sql(stat: str, step: int) -> str:
    f = "avg(temp)" if stat == "mean" else "var_pop(temp)"
    return f"""
        WITH h AS (SELECT date_trunc('hour', ts) AS hour, avg(value) AS temp FROM events GROUP BY 1),
        c AS (SELECT unnest(generate_series((SELECT date_trunc('day', min(hour)) FROM h), (SELECT date_trunc('day', max(hour)) + INTERVAL 23 HOUR FROM h), INTERVAL 1 HOUR)) AS hour),
        p AS (SELECT row_number() OVER (ORDER BY c.hour) - 1 AS pos, temp FROM c LEFT JOIN h ON c.hour = h.hour)
        SELECT (pos // {step})::BIGINT AS query_id, {_SIG.format(f)} AS value, count(temp)::BIGINT AS n, 0::BIGINT AS base_rows
        FROM p WHERE pos < (SELECT count(*) FROM p) // {step} * {step} GROUP BY 1"""


_UPDATED = "SELECT pos, CASE WHEN pos % 101 = 7 THEN pos % 1000 + 0.25 ELSE o_totalprice END AS o_totalprice, o_custkey FROM (" + _ORDERED["orders"] + ")"
_DELETED = "SELECT * FROM ({}) WHERE NOT (pos % 37 = 5 AND pos < 14000)"
_CUT = ", ".join(f"({q.query_id}, {q.lo}, {q.hi}, '{q.stat}')" for q in workloads.make("U", ROWS["lineitem"], LINE, _N))


def _access_sql() -> str:
    """Chunks charged to each query: those that it needs first, for each key of its statistic."""
    keys = []
    for q in workloads.make("U", ROWS["lineitem"], LINE, _N):
        keys += [f"({q.query_id}, '{k.obj}/{k.agg}', {q.lo}, {q.hi})" for k in recipes.lookup(q.stat).keys(q.cols).values()]
    return f"""
        WITH k(query_id, key, lo, hi) AS (VALUES {', '.join(keys)}),
        c AS (SELECT query_id, key, unnest(range(((lo + 31) // 32)::BIGINT, (hi // 32)::BIGINT)) AS chunk FROM k),
        f AS (SELECT query_id, (query_id = min(query_id) OVER (PARTITION BY key, chunk))::BIGINT AS own FROM c)
        SELECT query_id::BIGINT AS query_id, sum(own)::BIGINT AS filled_chunks FROM f GROUP BY query_id"""


def _footprint_sql() -> str:
    """Distinct chunks that the queries of U need of each key, and the nodes above them."""
    keys = []
    for q in workloads.make("U", ROWS["lineitem"], LINE, _N):
        keys += [f"('{k.obj}/{k.agg}', {q.lo}, {q.hi})" for k in recipes.lookup(q.stat).keys(q.cols).values()]
    return f"""
        WITH k(key, lo, hi) AS (VALUES {', '.join(keys)}),
        c AS (SELECT DISTINCT key, unnest(range(((lo + 31) // 32)::BIGINT, (hi // 32)::BIGINT)) AS chunk FROM k)
        SELECT key, count(*)::BIGINT AS chunks, (8 * (2 * count(*) - 1))::BIGINT AS bytes FROM c GROUP BY key"""


def _repetition_sql() -> str:
    rows = []
    for kind in ("U", "Z", "U+", "Z+"):
        rows += [f"('{kind}', {q.query_id}, '{','.join(sorted(q.cols))}', {q.lo}, {q.hi}, '{q.stat}')" for q in workloads.make(kind, ROWS["lineitem"], LINE, _N)]
    return f"""
        WITH q(kind, id, cols, lo, hi, stat) AS (VALUES {', '.join(rows)}),
        r AS (SELECT kind, (row_number() OVER (PARTITION BY kind, cols, lo, hi, stat ORDER BY id) > 1)::BIGINT AS e, (row_number() OVER (PARTITION BY kind, cols ORDER BY id) > 1)::BIGINT AS s FROM q)
        SELECT kind, count(*)::BIGINT AS queries, sum(e)::BIGINT AS repeated, sum(s)::BIGINT AS seen_columns FROM r GROUP BY kind"""


def _cache_sql() -> str:
    rows = []
    for kind in ("U", "Z", "U+", "Z+"):
        rows += [f"('{kind}', '{q.stat}', '{','.join(sorted(q.cols))}', {q.lo}, {q.hi})" for q in workloads.make(kind, ROWS["lineitem"], LINE, 400)]
    rows += [f"('motivation', '{q.stat}', '{','.join(q.cols)}', {q.lo}, {q.hi})" for q in workloads.motivation(1000, "a", "b")]
    return f"""
        WITH q(kind, stat, cols, lo, hi) AS (VALUES {', '.join(rows)})
        SELECT kind, (count(*) - count(DISTINCT (stat, cols, lo, hi)))::BIGINT AS hits FROM q GROUP BY kind"""


_Q = {s: range_sql(src, asked(ROWS[src], st, cols)) for s, (src, st, cols) in _LISTS.items()}
_ORDERS_LIST = asked(ROWS["orders"], ["mean", "var"], [("o_totalprice",), ("o_custkey",)])
_WORK = {k: range_sql("lineitem", workloads.make(k, ROWS["lineitem"], LINE, _N)) for k in ("U", "Z", "U+", "Z+")}
_BASE12 = range_sql("lineitem", workloads.make("U", ROWS["lineitem"], LINE, 12))
_PAIR_SQL = """SELECT a.c AS x, b.c AS y, {} FROM v a JOIN v b ON a.pos = b.pos AND {} GROUP BY a.c, b.c"""
_DIM_LONG = "WITH b AS ({}), v AS (UNPIVOT b ON {} INTO NAME c VALUE v)"


def _unpivot(source: str, cols: Sequence[str]) -> str:
    doubles = ", ".join(f"{c}::DOUBLE AS {c}" for c in cols)
    return f"WITH b AS (SELECT pos, {doubles} FROM ({_ORDERED[source]})), v AS (SELECT pos, c, v FROM (UNPIVOT b ON {', '.join(cols)} INTO NAME c VALUE v))"


_GNB = """
    WITH b AS (SELECT l_returnflag AS class, l_quantity::DOUBLE AS l_quantity, l_extendedprice::DOUBLE AS l_extendedprice, l_discount::DOUBLE AS l_discount, l_tax::DOUBLE AS l_tax FROM lineitem),
    v AS (SELECT class, c, v FROM (UNPIVOT b ON l_quantity, l_extendedprice, l_discount, l_tax INTO NAME c VALUE v))
    SELECT class, c AS col, CAST(CAST(count(*) / (SELECT count(*)::DOUBLE FROM lineitem) AS FLOAT) AS DOUBLE) AS prior, CAST(CAST(avg(v) AS FLOAT) AS DOUBLE) AS mean, CAST(CAST(var_pop(v) AS FLOAT) AS DOUBLE) AS var FROM v GROUP BY class, c"""
_LABELLED = "SELECT vec_id, label::VARCHAR AS class, " + ", ".join(f"floor(embedding[{i + 1}]::DOUBLE * 1000000 + 0.5) / 1000000 AS {c}" for i, c in enumerate(DIMS)) + " FROM embeddings"
_LABEL_LONG = f"b AS ({_LABELLED}), v AS (SELECT vec_id, class, c, v FROM (UNPIVOT b ON {', '.join(DIMS)} INTO NAME c VALUE v)), m AS (SELECT class, c, count(*) / (SELECT count(*)::DOUBLE FROM embeddings) AS prior, avg(v) AS mean, var_pop(v) AS var FROM v GROUP BY class, c)"

ORACLE_SQL: dict[str, str] = {
    **_Q,
    "positions_lineitem": f"SELECT (pos % 97)::BIGINT AS bucket, count(*)::BIGINT AS n, sum(l_orderkey)::BIGINT AS keys, sum(pos * (l_partkey % 1000))::BIGINT AS mixed FROM (SELECT row_number() OVER (ORDER BY {', '.join(LINE_ORDER)}) - 1 AS pos, l_orderkey, l_partkey FROM lineitem) GROUP BY 1",
    "leaf_sums_lineitem": f"""
        WITH b AS (SELECT pos // 32 AS chunk, floor(l_quantity * 100 + 0.5)::HUGEINT AS x, floor(l_extendedprice * 100 + 0.5)::HUGEINT AS y FROM ({_ORDERED['lineitem']}))
        SELECT 'l_quantity' AS obj, 'p1' AS agg, chunk, sum(x)::DOUBLE AS value, count(*)::BIGINT AS n FROM b GROUP BY chunk
        UNION ALL SELECT 'l_quantity', 'p2', chunk, sum(x * x)::DOUBLE, count(*)::BIGINT FROM b GROUP BY chunk
        UNION ALL SELECT 'l_extendedprice~l_quantity', 'pxy', chunk, sum(x * y)::DOUBLE, count(*)::BIGINT FROM b GROUP BY chunk""",
    "leaf_minmax_orders": f"""
        WITH b AS (SELECT pos // 32 AS chunk, floor(o_totalprice * 100 + 0.5) / 100 AS x FROM ({_ORDERED['orders']}))
        SELECT 'min' AS agg, chunk, min(x) AS value, count(*)::BIGINT AS n FROM b GROUP BY chunk UNION ALL SELECT 'max', chunk, max(x), count(*)::BIGINT FROM b GROUP BY chunk""",
    "leaf_product_sample": f"SELECT pos // 12 AS chunk, round(ln(product(l_quantity)), 6) AS raw, round(ln(product(l_quantity)), 6) AS safe, 0::BIGINT AS negatives FROM ({_ORDERED['lineitem']}) GROUP BY 1",
    "partition_law": " UNION ALL ".join(f"SELECT '{f}' AS combiner, {_SIG.format(f + '(o_totalprice)::DOUBLE')} AS whole, true AS ok FROM orders" for f in ("sum", "count", "min", "max")),
    "tree_nodes_orders": " UNION ALL ".join(f"SELECT {lv}::INTEGER AS level, pos // (32 << {lv}) AS node, sum(floor(o_totalprice * 100 + 0.5)::HUGEINT)::DOUBLE AS value, count(*)::BIGINT AS n, count(DISTINCT pos // 32)::BIGINT AS leaves FROM ({_ORDERED['orders']}) GROUP BY 2" for lv in range(10)),
    "tree_fanout_orders": " UNION ALL ".join(f"SELECT {lv}::INTEGER AS level, pos // {32 * 16**lv} AS node, sum(floor(o_totalprice * 100 + 0.5)::HUGEINT)::DOUBLE AS value, count(*)::BIGINT AS n FROM ({_ORDERED['orders']}) GROUP BY 2" for lv in range(4)),
    "prefix_orders": f"""
        WITH c AS (SELECT pos // 32 AS node, sum(floor(o_totalprice * 100 + 0.5)::HUGEINT) AS v, count(*) AS n FROM ({_ORDERED['orders']}) GROUP BY 1)
        SELECT node, coalesce(sum(v) OVER w, 0)::DOUBLE AS value, coalesce(sum(n) OVER w, 0)::BIGINT AS n FROM c WINDOW w AS (ORDER BY node ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)""",
    "cover_nodes_small": """
        SELECT i - 3 AS id, (1 + (7 * i) % (64 - i % 57))::BIGINT AS chunks, (1 + (7 * i) % (64 - i % 57))::BIGINT AS distinct_chunks, (i % 57)::BIGINT AS low, (i % 57 + (7 * i) % (64 - i % 57))::BIGINT AS high
        FROM range(3, 53) t(i)""",
    "layout_counts": """
        WITH c AS (SELECT ceil(count(*) / 32.0)::BIGINT AS h FROM lineitem),
        t AS (SELECT layout, trees, leaves * h AS leaves FROM c, (VALUES ('single', 1, 4), ('per_column', 2, 2), ('per_stat', 2, 2), ('per_column_stat', 4, 1)) v(layout, trees, leaves)),
        l AS (SELECT *, unnest(range(0, ceil(log2(leaves))::BIGINT + 1)) AS level FROM t)
        SELECT layout, sum(trees * ((leaves + (1::BIGINT << level) - 1) >> level))::BIGINT AS nodes, max(level)::BIGINT AS depth FROM l GROUP BY layout""",
    "split_range_cases": f"""
        WITH c(name, lo, hi0) AS (VALUES {', '.join(f"('{n}', {a}, {b})" for n, a, b in _CASES)}),
        s AS (SELECT name, lo, least(hi0, 15000) AS hi, (lo + 31) // 32 AS f, least(hi0, 15000) // 32 AS l FROM c)
        SELECT name, (CASE WHEN f < l THEN f ELSE 0 END)::BIGINT AS first, (CASE WHEN f < l THEN l ELSE 0 END)::BIGINT AS last, (CASE WHEN f < l THEN hi - lo - 32 * (l - f) ELSE greatest(0, hi - lo) END)::BIGINT AS rest_rows FROM s""",
    "cost_eqs": f"""
        WITH c(b, k, r) AS (VALUES {', '.join(f'({b}::BIGINT, {k}::BIGINT, {r}::BIGINT)' for b, k, r in _COSTS)}),
        d AS (SELECT *, log2(r * 8 / 256.0::DOUBLE) AS lg, b * 64 / (k * ln(2::DOUBLE)) AS s FROM c)
        SELECT b, k, r, {', '.join(_SIG.format(e) + ' AS ' + n for n, e in (('best_chunk', 's'), ('probe', '2 * b * lg'), ('residual', '2 * k * 256 / 64.0'), ('synth', '2 * b * lg + 2 * k * 256 / 64.0'), ('scan', 'r / 10.0 * 8 / 64'), ('break_even', '(2 * k * 256 + 2 * 64 * b * lg) / 8.0'), ('depth', 'log2(r * 8 / s)'), ('bytes', '100::DOUBLE * 8 * (2 * r * 8 / 256.0 - 1) * b'), ('update', '2 * (b + k) * lg + k'), ('del', '2 * (b + k) * lg + k + 2 * lg')))} FROM d""",
    "synth_or_scan": """
        SELECT i AS id, stat, CASE WHEN 20 + 60 * i > (2 * k * 256 + 128 * b * log2(100000 * 8 / 256.0::DOUBLE)) / 8.0 THEN 'library' ELSE 'scan' END AS path
        FROM range(0, 67) t(i), (VALUES ('mean', 1, 1), ('corr', 5, 2)) s(stat, b, k)""",
    "depth_choice": """
        SELECT w::BIGINT AS width, stat, greatest(0, floor(log2((b * 64 / (k * ln(2::DOUBLE))) / (w * 8))))::BIGINT AS level
        FROM (VALUES (1), (2), (4), (8), (32)) t(w), (VALUES ('mean', 1, 1), ('var', 2, 1), ('cov', 3, 2), ('corr', 5, 2), ('kurtosis', 4, 1)) s(stat, b, k)""",
    "break_even_curve": f"SELECT r, {_SIG.format('(4 * s + 640 * log2(r * 4 / s)) / 4 / r')} AS share FROM (SELECT power(10, i)::BIGINT AS r, 5 * 64 / (2 * ln(2::DOUBLE)) AS s FROM range(4, 10) t(i))",
    "footprint_trees": "SELECT s::BIGINT AS chunk_bytes, c::DOUBLE * 8 * (2 * 40000000 * 8 / s::DOUBLE - 1) * f AS bytes FROM (VALUES (256), (65536)) t(s), (VALUES (100, 2), (4950, 1)) u(c, f)",
    "hourly_daily_mean": _hourly_sql("mean", 24),
    "hourly_weekly_mean": _hourly_sql("mean", 168),
    "hourly_biweekly_var": _hourly_sql("var", 336),
    "workload_U_answers": _WORK["U"],
    "workload_Z_answers": _WORK["Z"],
    "workload_Uplus_answers": _WORK["U+"],
    "workload_Zplus_answers": _WORK["Z+"],
    **{f"mode_{m}": _WORK["U"] for m in ("offline", "online", "speculative", "mixed", "scan")},
    "workload_embeddings": range_sql("embeddings", workloads.make("Z+", ROWS["embeddings"], DIMS, 200)),
    "online_access_counts": _access_sql(),
    "repetition_measure": _repetition_sql(),
    "result_cache_hits": _cache_sql(),
    "footprint_measured": _footprint_sql(),
    "bivariate_feasibility": f"SELECT c::BIGINT AS columns, s::BIGINT AS chunk_bytes, {_SIG.format('c::DOUBLE * (c - 1) / 2 * 8 * (2 * 40000000 * 8 / s::DOUBLE - 1)')} AS bytes FROM (VALUES (10), (100), (400), (3200)) t(c), (VALUES (256), (65536)) u(s)",
    "edits_between_queries": f"SELECT *, 0::BIGINT AS step FROM ({range_sql('orders', _aligned(ROWS['orders']))}) UNION ALL SELECT *, 1::BIGINT FROM ({range_sql('orders', _aligned(ROWS['orders']), _UPDATED)}) UNION ALL SELECT *, 2::BIGINT FROM ({range_sql('orders', _aligned(ROWS['orders']), _DELETED.format(_UPDATED))})",
    "routed_statistics": f"""
        WITH b AS ({_ORDERED['orders']}), q(i, lo, hi) AS (VALUES {', '.join(f'({i}, {a}, {b})' for i, (a, b) in enumerate(ranges(ROWS['orders'], 8)))}),
        r AS (SELECT i, o_totalprice AS x FROM q JOIN b ON pos >= lo AND pos < hi)
        SELECT (10 * i)::BIGINT AS query_id, 'median' AS stat, {_SIG.format('median(x)')} AS value, count(*)::BIGINT AS n FROM r GROUP BY i
        UNION ALL SELECT (10 * i + 1)::BIGINT, 'p90', {_SIG.format('quantile_cont(x, 0.9)')}, count(*)::BIGINT FROM r GROUP BY i
        UNION ALL SELECT (10 * i + 2)::BIGINT, 'distinct', {_SIG.format('count(DISTINCT x)')}, count(*)::BIGINT FROM r GROUP BY i""",
    "sql_front": f"SELECT {_SIG.format('avg(o_totalprice)')} AS m, {_SIG.format('stddev_pop(o_totalprice)')} AS s, {_SIG.format('corr(o_totalprice, o_custkey)')} AS c FROM ({_ORDERED['orders']}) WHERE pos >= 100 AND pos < 9000",
    "phase1_after_shrink": range_sql("orders", _ORDERS_LIST),
    "phase2_pages": f"""
        WITH q(query_id, lo, hi) AS (VALUES {', '.join(f'({q.query_id}, {q.lo}, {min(q.hi, ROWS["orders"])})' for q in _page_list(ROWS["orders"]))}),
        s AS (SELECT *, (lo + 31) // 32 AS f, hi // 32 AS l FROM q),
        p AS (SELECT query_id, CASE WHEN f >= l THEN [(lo, hi)] ELSE [(lo, 32 * f), (32 * l, hi)] END AS rests FROM s),
        t AS (SELECT query_id, list_sum(list_transform(rests, lambda r: CASE WHEN r[1] < r[2] THEN (r[2] - 1) // 512 - r[1] // 512 + 1 ELSE 0 END))::BIGINT AS pages FROM p)
        SELECT a.*, t.pages FROM ({range_sql('orders', _page_list(ROWS['orders']))}) a JOIN t ON a.query_id = t.query_id""",
    "phase3_after_reload": range_sql("orders", _ORDERS_LIST),
    "pressure_events": "SELECT * FROM (VALUES (2::BIGINT, 1::BIGINT), (3::BIGINT, 1::BIGINT)) t(phase, entered)",
    "shrink_then_fill": range_sql("orders", _odd(ROWS["orders"], ("mean", "max"))),
    "shrink_then_update_minmax": range_sql("orders", _odd(ROWS["orders"], ("min", "max", "mean")), _UPDATED),
    "spill_update_reload": range_sql("orders", _odd(ROWS["orders"], ("mean", "max")), _UPDATED),
    "spill_coarse_dirty": range_sql("orders", _odd(ROWS["orders"], ("mean", "max")), _UPDATED),
    "edit_nodes": """
        WITH h AS (SELECT ceil(log2(ceil(count(*) / 32.0)))::BIGINT + 1 AS levels FROM orders)
        SELECT obj, agg, levels AS nodes, levels FROM h, (VALUES ('o_totalprice', 'p1'), ('o_totalprice', 'p2'), ('o_totalprice', 'max'), ('o_custkey~o_totalprice', 'pxy')) t(obj, agg)""",
    "describe_orders": f"""
        WITH b AS (SELECT o_totalprice AS x, o_custkey::DOUBLE AS y FROM ({_ORDERED['orders']}) WHERE pos >= 77 AND pos < (SELECT count(*) - 50 FROM orders))
        {' UNION ALL '.join(f"SELECT '{c}' AS cols, '{s}' AS stat, {_SIG.format(_SQL_STAT[s].replace('(x)', '(' + v + ')') + '::DOUBLE')} AS value, count(*)::BIGINT AS n FROM b" for c, v in (('o_totalprice', 'x'), ('o_custkey', 'y')) for s in ('mean', 'std', 'min', 'max'))}
        UNION ALL SELECT 'o_totalprice,o_custkey', 'corr', {_SIG.format('corr(x, y)')}, count(*)::BIGINT FROM b""",
    "stat_product": """
        WITH b AS (SELECT row_number() OVER (ORDER BY c_custkey) - 1 AS pos, floor((c_acctbal - c_acctbal % 500) * 100 + 0.5) / 100 AS v FROM customer),
        q AS (SELECT i::BIGINT AS query_id, 7 * i AS lo, 7 * i + 3 + (7 * i) % 5 AS hi FROM range(0, (SELECT ceil((count(*) - 8) / 7.0)::BIGINT FROM customer)) t(i)),
        r AS (SELECT query_id, product(v) AS p, count(*)::BIGINT AS n FROM q JOIN b ON pos >= lo AND pos < hi GROUP BY query_id)
        SELECT query_id, sign(p)::DOUBLE AS sign, CASE WHEN p <> 0 THEN round(ln(abs(p)), 6) END AS log, n FROM r""",
    "user_aggregates": f"""
        WITH b AS ({_UPDATED}), q(i, lo, hi) AS (VALUES {', '.join(f'({i}, {a}, {b})' for i, (a, b) in enumerate(ranges(ROWS['orders'], 12, 5)))}),
        r AS (SELECT i, min(o_totalprice * o_totalprice) AS a, product(1 + o_totalprice / 1e9) AS b, min(o_custkey * o_custkey)::DOUBLE AS c, product(1 + o_custkey / 1e9) AS d, count(*)::BIGINT AS n FROM q JOIN b ON pos >= lo AND pos < hi GROUP BY i)
        {' UNION ALL '.join(f"SELECT (4 * i + {j})::BIGINT AS query_id, '{s}' AS stat, {_SIG.format(v)} AS value, n FROM r" for j, (v, s) in enumerate((('a', 'least_square'), ('b', 'growth'), ('c', 'least_square'), ('d', 'growth'))))}""",
    "append_rows_answers": range_sql("orders", _ORDERS_LIST),
    "stream_append_answers": range_sql("orders", _ORDERS_LIST),
    "add_column_answers": range_sql("orders", asked(ROWS["orders"], ["mean", "var"], [("half_price",)], 15), f"SELECT pos, o_totalprice / 2 AS half_price FROM ({_ORDERED['orders']})"),
    "update_answers": range_sql("orders", asked(ROWS["orders"], ["mean", "var", "max"], [("o_totalprice",), ("o_custkey",)]), _UPDATED),
    "delete_answers": range_sql("orders", _aligned(ROWS["orders"]), _DELETED.format(_ORDERED["orders"])),
    "late_edit_batch": range_sql("orders", _aligned(ROWS["orders"]), _DELETED.format(_UPDATED)),
    "invalid_counts": f"SELECT pos // 32 AS chunk, count(*)::BIGINT AS invalid FROM ({_ORDERED['orders']}) WHERE pos % 37 = 5 AND pos < 14000 GROUP BY 1",
    "ml_slr_pairs": f"{_unpivot('embeddings', DIMS)} {_PAIR_SQL.format('round(regr_slope(b.v, a.v), 6) AS slope, round(regr_intercept(b.v, a.v), 6) AS intercept, round(avg(a.v), 6) AS mean_x, round(avg(b.v), 6) AS mean_y, round(regr_r2(b.v, a.v), 6) AS r2', 'a.c <> b.c')}",
    "ml_slr_lineitem": f"{_unpivot('lineitem', LINE)} {_PAIR_SQL.format(', '.join(_SIG.format(e) + ' AS ' + n for n, e in (('slope', 'regr_slope(b.v, a.v)'), ('intercept', 'regr_intercept(b.v, a.v)'), ('mean_x', 'avg(a.v)'), ('mean_y', 'avg(b.v)'))), 'a.c <> b.c')}",
    "ml_gnb_params": _GNB,
    "ml_gnb_params_labels": f"WITH {_LABEL_LONG} SELECT class, c AS col, round(prior, 8) AS prior, round(mean, 8) AS mean, round(var, 8) AS var FROM m",
    "ml_gnb_predict": f"""
        WITH {_LABEL_LONG},
        s AS (SELECT v.vec_id, m.class, ln(max(m.prior)) + sum(-0.5 * ln(2 * pi() * greatest(m.var, 1e-9 * (SELECT max(var) FROM m))) - (v.v - m.mean) * (v.v - m.mean) / (2 * greatest(m.var, 1e-9 * (SELECT max(var) FROM m)))) AS score FROM v JOIN m ON v.c = m.c GROUP BY v.vec_id, m.class)
        SELECT vec_id, arg_max(class, score) AS class FROM s GROUP BY vec_id""",
    "ml_cf_topk": f"""{_unpivot('embeddings', DIMS)}, p AS ({_PAIR_SQL.format('corr(a.v, b.v) AS corr', 'a.c <> b.c')})
        SELECT x AS item, y AS neighbour, round(corr, 6) AS corr, rank FROM (SELECT *, row_number() OVER (PARTITION BY x ORDER BY corr DESC, y) AS rank FROM p) WHERE rank <= 5""",
    "ml_cf_predict": f"""{_unpivot('embeddings', DIMS)}, c AS ({_PAIR_SQL.format('corr(a.v, b.v) AS corr', 'a.c <> b.c')}),
        p AS (SELECT x, y, corr FROM (SELECT *, row_number() OVER (PARTITION BY x ORDER BY corr DESC, y) AS rank FROM c) WHERE rank <= 7),
        m AS (SELECT c, avg(v) AS mean FROM v GROUP BY c),
        d AS (SELECT v.pos, v.c, v.v - m.mean AS off FROM v JOIN m ON v.c = m.c)
        SELECT d.pos AS row, p.x AS item, round(any_value(m.mean) + sum(corr * off) / sum(abs(corr)), 6) AS estimate FROM d JOIN p ON d.c = p.y JOIN m ON m.c = p.x GROUP BY d.pos, p.x""",
    "granularity_rollup": "SELECT year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, day(o_orderdate)::INTEGER AS d, count(*)::BIGINT AS n, sum(floor(o_totalprice * 100 + 0.5)::HUGEINT)::DOUBLE / 100 AS total FROM orders GROUP BY ROLLUP (y, m, d)",
    "granularity_cube": "SELECT year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, count(*)::BIGINT AS n, sum(floor(o_totalprice * 100 + 0.5)::HUGEINT)::DOUBLE / 100 AS total FROM orders GROUP BY CUBE (y, m)",
    "grouped_dimension": f"SELECT r_name, count(*)::BIGINT AS n, {_SIG.format('avg(o_totalprice)')} AS mean FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name",
    "moving_chunks": f"""
        WITH c AS (SELECT pos // 32 AS node, sum(o_totalprice) AS v, count(*) AS n FROM ({_ORDERED['orders']}) WHERE pos < 15000 // 32 * 32 GROUP BY 1)
        SELECT node, sum(n) OVER w::BIGINT AS n, {_SIG.format('sum(v) OVER w / sum(n) OVER w')} AS mean FROM c WINDOW w AS (ORDER BY node RANGE BETWEEN 7 PRECEDING AND CURRENT ROW)""",
    "window_leaves": f"SELECT epoch(date_trunc('day', ts))::BIGINT AS start, count(*)::BIGINT AS n, {_SIG.format('avg(value)')} AS mean, {_SIG.format('var_pop(value)')} AS var FROM events GROUP BY date_trunc('day', ts)",
    "as_of_positions": "SELECT d AS day, (SELECT count(*) FROM events WHERE ts <= TIMESTAMP '2024-01-01' + INTERVAL 1 DAY * d)::BIGINT AS pos FROM range(0, 31) t(d)",
    "baseline_scan": _BASE12,
    "baseline_sql": _BASE12,
    "baseline_array": _BASE12,
    "baseline_array_two_pass": _BASE12,
}


QUERIES |= experiments.QUERIES
ORACLE_SQL |= experiments.oracle_sql()


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The flagship: twenty queries of a workload, online, with what each read."""
    e = engine(spark, sf_dir, "lineitem")
    out = e.query_batch(workloads.make("Z+", e.rows, LINE, 20), "online")
    return out.select("query_id", "stat", "value", "n", "path", "nodes", "base_rows", "filled_chunks")
