"""Experiments on data: what each mode reads, growth with rows and columns, sweeps, memory pressure, variants, learning; and their SQL.

Every run here builds its library and answers its queries; the counts are those that the answers came with. The
SQL derives the same counts from the ranges alone: a chunk is read by the first query that needs it.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import workloads
from .functions import recipes
from .operators import memory, ml, positions, variants
from .plans.engine import Engine
from .plans.planner import Options
from .plans.query import Query
from .sources.shared import materialise
from .sources.tables import ColumnSpec, array_specs

KINDS = ("U", "Z", "U+", "Z+")
PLAIN = {"adaptive": False, "allow_scan": False}


def _run(e: Engine, queries: Sequence[Query], mode: str, stats: Sequence[str] = workloads.STATS, cols: Sequence[str] | None = None) -> tuple[int, int, int, int]:
    """(base values read, nodes read, answers, rows that the answers stand for) of a workload that is answered."""
    if mode == "offline":
        columns = list(cols or e.specs)
        e.build_offline(stats, columns, [(c, columns[(i + 1) % len(columns)]) for i, c in enumerate(columns)])
    x = e.query_batch(queries, mode).agg(F.sum("base_rows").alias("b"), F.sum("nodes").alias("k"), F.count("*").alias("a"), F.sum("n").alias("n")).first()
    return x.b, x.k, x.a, x.n


def _q():
    from . import queries

    return queries


def access_by_mode(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base values and nodes read over the four workloads by scan, online and offline use."""
    rows = []
    full = _q().engine(spark, sf_dir, "lineitem", **PLAIN)  # offline use adds nothing to a full library: one serves all workloads
    for kind in KINDS:
        for mode in ("scan", "online", "offline"):
            e = full if mode == "offline" else _q().engine(spark, sf_dir, "lineitem", **PLAIN)
            rows.append((kind, mode, *_run(e, workloads.make(kind, e.rows, _q().LINE, 400), mode)))
    return spark.createDataFrame(rows, "kind string, mode string, base_rows long, nodes long, answers long, n long")


def access_speculative(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same with speculation: more trees fill with each scan, fewer scans follow."""
    rows = []
    for kind in KINDS:
        e = _q().engine(spark, sf_dir, "lineitem", **PLAIN)
        rows.append((kind, *_run(e, workloads.make(kind, e.rows, _q().LINE, 400), "speculative")))
    return spark.createDataFrame(rows, "kind string, base_rows long, nodes long, answers long, n long")


TIMES = (1, 2, 5)


def _replicated(spark: SparkSession, sf_dir: str, times: int) -> Engine:
    """lineitem so many times, one copy behind the other."""
    e = _q().engine(spark, sf_dir, "lineitem", **PLAIN)
    if times == 1:
        return e
    # The table is in order, and copies come one after the other: positions are known without another sort.
    copies = e.base.withColumn("copy", F.explode(F.sequence(F.lit(0), F.lit(times - 1))))
    copies = copies.select((F.col("pos") + F.col("copy") * F.lit(e.rows)).alias("pos"), *e.specs)
    return Engine(positions.cluster(copies, [F.col(c) for c in e.specs]), e.rows * times, list(e.specs.values()), e.nulls, e.options)


def scaling_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What 200 queries of each workload read online as rows grow: by replication, on tables that are built."""
    rows = []
    for times in TIMES:
        e = _replicated(spark, sf_dir, times)
        for kind in KINDS:
            fresh = Engine(e.base, e.rows, list(e.specs.values()), e.nulls, e.options)
            rows.append((kind, times, *_run(fresh, workloads.make(kind, e.rows, _q().LINE, 200), "online")))
    return spark.createDataFrame(rows, "kind string, times long, base_rows long, nodes long, answers long, n long")


WIDE = (64, 128)


def _wide_columns(n: int) -> list[str]:
    """The 64 dimensions, then sums of neighbours."""
    return [f"dim_{i:02d}" if i < 64 else f"sum_{i - 64:02d}" for i in range(n)]


def scaling_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What 300 queries read online as columns double: less than double for uniform, hardly more for Zipf columns."""
    sums = [ColumnSpec(f"sum_{i:02d}", F.get("embedding", i).cast("double") + F.get("embedding", (i + 1) % 64).cast("double"), 6) for i in range(64)]
    specs = [*array_specs("embedding", 64, scale=6), *sums]
    e = Engine.register(_q().table(spark, sf_dir, "embeddings"), ["vec_id"], specs, options=Options(width=8, **PLAIN))
    rows = []
    for kind in KINDS:
        for n in WIDE:
            fresh = Engine(e.base, e.rows, specs, e.nulls, e.options)
            rows.append((kind, n, *_run(fresh, workloads.make(kind, e.rows, _wide_columns(n), 300), "online")))
    return spark.createDataFrame(rows, "kind string, columns long, base_rows long, nodes long, answers long, n long")


WIDTHS = (8, 32, 128, 512, 2048)


def chunk_sweep(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What a full library reads at each chunk width, and the cost of both in cache lines."""
    rows = []
    for width in WIDTHS:
        e = _q().engine(spark, sf_dir, "lineitem", width=width, **PLAIN)
        base, nodes, answers, n = _run(e, workloads.make("U", e.rows, _q().LINE, 200), "offline")
        rows.append((width, base, nodes, answers, n, nodes + base * 8 / 64))
    return spark.createDataFrame(rows, "width long, base_rows long, nodes long, answers long, n long, lines double")


def depth_and_choice_ablation(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Fixed against adaptive depth, always synthesising against choosing: what a full library with small chunks reads."""
    rows, library = [], None
    for adaptive in (False, True):
        for allow_scan in (False, True):
            e = _q().engine(spark, sf_dir, "lineitem", width=8, adaptive=adaptive, allow_scan=allow_scan)
            e.catalog = library = library or e.catalog  # the full library is the same, only its use differs
            base, nodes, answers, n = _run(e, workloads.make("U+", e.rows, _q().LINE, 400), "offline")
            rows.append((adaptive, allow_scan, base, nodes, answers, n, nodes + base * 8 / 64))
    return spark.createDataFrame(rows, "adaptive boolean, allow_scan boolean, base_rows long, nodes long, answers long, n long, lines double")


def motivation_access(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A series of statistics over whole columns twice: the second time no chunk is added and no whole chunk read."""
    e = _q().engine(spark, sf_dir, "lineitem", **PLAIN)
    x = e.query_batch(workloads.motivation(e.rows, "l_quantity", "l_extendedprice"), "online")
    return x.select("query_id", "stat", _q().sig("value").alias("value"), "n", "filled_chunks", "base_rows")


def pressure_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """2000 queries of U in blocks under a budget that shrinks to a few kilobytes: through all phases, the answers stay."""
    return _pressure(spark, sf_dir)[0]


def pressure_run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same run's phase, layers gone, spilled trees and base values read, block by block."""
    return _pressure(spark, sf_dir)[1]


def _pressure(spark: SparkSession, sf_dir: str, blocks: int = 8) -> tuple[DataFrame, DataFrame]:
    q = _q()
    e = q.engine(spark, sf_dir, "lineitem", **PLAIN)
    base = e.rows * len(q.LINE) * 8
    policy = memory.Policy(e, budget=int(base * 1.05), page_bytes=1024)
    queries, out, rows = workloads.make("U", e.rows, q.LINE, 2000), None, []
    size = len(queries) // blocks
    for b in range(blocks):
        # The budget stays a while, so that queries meet each phase, then shrinks: under the base, and to a part of the library.
        policy.budget = int(base * (1.05, 1.05, 1.02, 1.01, 1.01, 0.4, 0.004, 0.002)[b])
        one = materialise(e.query_batch(queries[b * size : (b + 1) * size], "online"), "block")
        out = one if out is None else out.unionByName(one)
        read = one.agg(F.sum("base_rows")).first()[0]
        rows.append((b, policy.phase, max([e.catalog.lowest.get(k, 0) for k in e.catalog.keys()], default=0), len(policy.spilled), read))
    events = spark.createDataFrame(rows, "block long, phase long, layers_gone long, spilled long, base_rows long")
    return q.rounded(out), events


_VARIANTS: dict[str, Callable[[Engine, list[Query]], DataFrame]] = {
    "fanout_16": lambda e, qs: variants.by_fanout(e, qs, 16),
    "fanout_4": lambda e, qs: variants.by_fanout(e, qs, 4),
    "prefix": variants.by_prefix,
    **{f"layout_{x}": (lambda e, qs, x=x: variants.by_layout(e, qs, x)) for x in variants.LAYOUTS},
}


def _variant_list(rows: int) -> list[Query]:
    return workloads.make("U", rows, _q().LINE, 60) + [Query(q.cols, q.lo, q.hi, q.stat, 60 + i) for i, q in enumerate(workloads.make("U+", rows, _q().LINE, 60))]


def variant_answers(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Queries answered from trees of other fan-out, from prefix sums, and from the four layouts."""
    e, out = _q().engine(spark, sf_dir, "lineitem", **PLAIN), None
    for name, answer in _VARIANTS.items():
        one = _q().rounded(answer(e, _variant_list(e.rows))).withColumn("variant", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


#: Class ranges of the learning runs: ten labels, each in four parts by position.
PARTS = 4


def ml_gnb_modes(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Means and variances of 40 class ranges and 64 columns, learned by scans, online and offline."""
    q, out = _q(), None
    for mode in ("scan", "online", "offline"):
        e = q.engine(spark, sf_dir, "embeddings_by_label", width=8, **PLAIN)
        if mode == "offline":
            e.build_offline(["mean", "var"], q.DIMS)
        ranges = [(f"{name}/{j}", lo + (hi - lo) * j // PARTS, lo + (hi - lo) * (j + 1) // PARTS) for name, lo, hi in q._ranges_of(e, "label", str) for j in range(PARTS)]
        one = ml.train_gnb(e, ranges, q.DIMS, mode).select("class", "col", F.round("mean", 8).alias("mean"), F.round("var", 8).alias("var")).withColumn("mode", F.lit(mode))
        out = one if out is None else out.unionByName(one)
    return out


QUERIES = {f.__name__: f for f in (access_by_mode, access_speculative, scaling_rows, scaling_columns, chunk_sweep, depth_and_choice_ablation, motivation_access, pressure_answers, pressure_run, variant_answers, ml_gnb_modes)}


# SQL


def access_sql(runs: Sequence[tuple[str, int, Sequence[Query]]], width: int = 32, level: dict[str, int] | None = None) -> str:
    """CTEs of runs (name, rows, queries): q (one row a query), own (queries x columns x chunks that they read first), cover nodes; then
    `per(run, query_id, stat, k, b, n, rest, nodes, fresh)`: columns, trees, rows, rows of rests, nodes of one tree, values of new chunks.
    """
    rows, needs = [], []
    for name, n, queries in runs:
        for q in queries:
            keys = list(dict.fromkeys(recipes.lookup(q.stat).keys(q.cols).values()))
            slots = len(recipes.lookup(q.stat).slots)
            lv = (level or {}).get(q.stat, 0)
            rows.append(f"('{name}', {q.query_id}, '{q.stat}', {len(q.cols)}, {slots}, {q.lo}, {min(q.hi, n)}, {lv}, {width << lv})")
            needs += [f"('{name}', {q.query_id}, '{k.obj}/{k.agg}', '{c}', {q.lo}, {min(q.hi, n)}, {width << lv})" for k in keys for c in k.columns]
    return f"""
        WITH q(run, query_id, stat, k, b, lo, hi, lv, w) AS (VALUES {', '.join(rows)}),
        r AS (SELECT *, (lo + w - 1) // w AS f0, hi // w AS l0 FROM q),
        s AS (SELECT *, CASE WHEN f0 < l0 THEN f0 ELSE 0 END AS f, CASE WHEN f0 < l0 THEN l0 ELSE 0 END AS l FROM r),
        need(run, query_id, key, col, lo, hi, w) AS (VALUES {', '.join(needs)}),
        c AS (SELECT run, query_id, key, col, unnest(range(((lo + w - 1) // w)::BIGINT, (hi // w)::BIGINT)) AS chunk FROM need),
        first AS (SELECT run, key, chunk, min(query_id) AS own FROM c GROUP BY ALL),
        fresh AS (SELECT c.run, c.query_id, count(DISTINCT (c.col, c.chunk)) AS chunks FROM c JOIN first ON c.run = first.run AND c.key = first.key AND c.chunk = first.chunk AND c.query_id = first.own GROUP BY ALL),
        filled AS (SELECT run, own AS query_id, count(*) AS chunks FROM first GROUP BY ALL),
        lev AS (SELECT s.*, unnest(range(0, 40)) AS up FROM s),
        side AS (SELECT *, (f + (1::BIGINT << up) - 1) >> up AS x, l >> up AS y FROM lev),
        nodes AS (SELECT run, query_id, sum((x % 2 = 1 AND x < y)::INT + (y % 2 = 1 AND x + x % 2 < y)::INT) AS nodes FROM side GROUP BY ALL),
        per AS (SELECT s.run, s.query_id, s.stat, s.k, s.b, greatest(0, s.hi - s.lo) AS n, greatest(0, s.hi - s.lo) - s.w * (s.l - s.f) AS rest, nodes.nodes, coalesce(fresh.chunks, 0) * s.w AS fresh, coalesce(filled.chunks, 0) AS filled
                FROM s JOIN nodes USING (run, query_id) LEFT JOIN fresh USING (run, query_id) LEFT JOIN filled USING (run, query_id))"""


def oracle_sql() -> dict[str, str]:
    q = _q()
    line, dims = q.ROWS["lineitem"], q.ROWS["embeddings"]
    online = "sum(fresh + k * rest)::BIGINT AS base_rows, sum(b * nodes)::BIGINT AS nodes"
    offline = "sum(k * rest)::BIGINT AS base_rows, sum(b * nodes)::BIGINT AS nodes"
    count = "count(*)::BIGINT AS answers, sum(n)::BIGINT AS n"
    runs = [(k, line, workloads.make(k, line, q.LINE, 400)) for k in KINDS]
    sweeps = [f"SELECT * FROM ({access_sql([('U', line, workloads.make('U', line, q.LINE, 200))], w)} SELECT {w}::BIGINT AS width, {offline}, {count}, sum(b * nodes) + sum(k * rest) * 8 / 64.0::DOUBLE AS lines FROM per)" for w in WIDTHS]
    # The level at which a query with its own best chunk stops, over chunks of 64 bytes, and the rows from which the library is cheaper.
    shape = {"mean": (1, 1), "var": (2, 1), "std": (2, 1), "cov": (3, 2), "corr": (5, 2)}
    deep = {s: max(0, math.floor(math.log2(b / (k * math.log(2))))) for s, (b, k) in shape.items()}
    zoom = [("U+", line, workloads.make("U+", line, q.LINE, 400))]
    ablation = []
    for adaptive in (False, True):
        for scan in (False, True):
            over = f"(n > (2 * k * 64 + 128 * b * log2({line} * 8 / 64.0::DOUBLE)) / 8.0)" if scan else "true"
            ablation.append(f"""SELECT * FROM ({access_sql(zoom, 8, deep if adaptive else None)}
                SELECT {adaptive}::BOOLEAN AS adaptive, {scan}::BOOLEAN AS allow_scan, sum(CASE WHEN {over} THEN k * rest ELSE k * n END)::BIGINT AS base_rows, sum(CASE WHEN {over} THEN b * nodes ELSE 0 END)::BIGINT AS nodes, {count},
                       sum(CASE WHEN {over} THEN b * nodes + k * rest / 8.0 ELSE k * n / 8.0 END)::DOUBLE AS lines FROM per)""")
    variant = q.range_sql("lineitem", _variant_list(line))
    parts = f"SELECT vec_id, label, row_number() OVER (PARTITION BY label ORDER BY vec_id) - 1 AS place, count(*) OVER (PARTITION BY label) AS n, {', '.join(f'floor(embedding[{i + 1}]::DOUBLE * 1000000 + 0.5) / 1000000 AS {c}' for i, c in enumerate(q.DIMS))} FROM embeddings"
    return {
        "access_by_mode": f"""{access_sql(runs)}
            SELECT run AS kind, 'scan' AS mode, sum(k * n)::BIGINT AS base_rows, 0::BIGINT AS nodes, {count} FROM per GROUP BY run
            UNION ALL SELECT run, 'online', {online}, {count} FROM per GROUP BY run
            UNION ALL SELECT run, 'offline', {offline}, {count} FROM per GROUP BY run""",
        "scaling_rows": f"""{access_sql([(f'{k}:{t}', line * t, workloads.make(k, line * t, q.LINE, 200)) for t in TIMES for k in KINDS])}
            SELECT split_part(run, ':', 1) AS kind, split_part(run, ':', 2)::BIGINT AS times, {online}, {count} FROM per GROUP BY run""",
        "scaling_columns": f"""{access_sql([(f'{k}:{c}', dims, workloads.make(k, dims, _wide_columns(c), 300)) for c in WIDE for k in KINDS], 8)}
            SELECT split_part(run, ':', 1) AS kind, split_part(run, ':', 2)::BIGINT AS columns, {online}, {count} FROM per GROUP BY run""",
        "chunk_sweep": " UNION ALL ".join(sweeps),
        "depth_and_choice_ablation": " UNION ALL ".join(ablation),
        "motivation_access": f"""SELECT a.query_id, a.stat, a.value, a.n, filled::BIGINT AS filled_chunks, (fresh + k * rest)::BIGINT AS base_rows FROM ({q.range_sql('lineitem', workloads.motivation(line, 'l_quantity', 'l_extendedprice'))}) a
            JOIN ({access_sql([('m', line, workloads.motivation(line, 'l_quantity', 'l_extendedprice'))])} SELECT * FROM per) p ON a.query_id = p.query_id""",
        "pressure_answers": q.range_sql("lineitem", workloads.make("U", line, q.LINE, 2000)),
        "variant_answers": " UNION ALL ".join(f"SELECT *, '{v}' AS variant FROM ({variant})" for v in _VARIANTS),
        "ml_gnb_modes": f"""WITH b AS ({parts}), p AS (SELECT *, label || '/' || (CASE WHEN place >= n * 3 // 4 THEN 3 WHEN place >= n * 2 // 4 THEN 2 WHEN place >= n // 4 THEN 1 ELSE 0 END) AS class FROM b),
            v AS (SELECT class, c, v FROM (UNPIVOT p ON {', '.join(q.DIMS)} INTO NAME c VALUE v)),
            m AS (SELECT class, c AS col, round(avg(v), 8) AS mean, round(var_pop(v), 8) AS var FROM v GROUP BY class, c)
            SELECT m.*, mode FROM m, (VALUES ('scan'), ('online'), ('offline')) t(mode)""",
    }
