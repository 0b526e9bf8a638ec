"""The engine: a registered table, its library of aggregates, and the modes in which queries use it."""

from __future__ import annotations

import warnings
from collections.abc import Sequence
from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import recipes
from ..functions.combiners import get as combiner
from ..functions.keys import AggKey, of_slot
from ..operators import chunks, positions, tree
from ..sources.shared import small
from ..sources.tables import ColumnSpec
from . import batch, cost, planner
from .catalog import Catalog
from .planner import Options
from .query import IntervalSet, Plan, Query

MODES = ("offline", "online", "speculative", "scan")


@dataclass
class Answer:
    """A query's value and what it cost."""

    query: Query
    value: float | None
    n: int
    path: str
    nodes: int
    base_rows: int
    filled_chunks: int


class Engine:
    """Statistics over position ranges of one table."""

    def __init__(self, base: DataFrame, rows: int, specs: Sequence[ColumnSpec], nulls: set[str], options: Options = Options()):
        self.spark, self.base, self.rows, self.options = base.sparkSession, base, rows, options
        self.specs = {s.name: s for s in specs}
        self.nulls = set(nulls)
        self.catalog = Catalog(self.spark)
        self.hot: dict[AggKey, dict[tuple[int, int], tuple]] | None = None
        self.hot_level = 0
        self.deleted = 0
        self.clock = 0
        self.edited = None  # chunks whose rows are no longer those of the base copy, see operators.maintain
        self.policies: list = []  # memory policies: they hear of edits and answer for spilled trees
        self.applied: dict[str, int] = {}  # the last batch of each stream that was appended

    @classmethod
    def register(cls, df: DataFrame, order_by: Sequence, specs: Sequence[ColumnSpec], width: int | None = None, options: Options | None = None, partitions: int | None = None) -> Engine:
        """Order the rows, write the clustered base copy, look for nulls. width None: by the cost model."""
        names = [s.name for s in specs]
        placed = positions.assign(df, order_by, partitions, [s.column() for s in specs])
        base = positions.cluster(placed, [F.col(c) for c in names])
        row = base.agg(F.count("*").alias("rows"), *[F.sum(F.col(c).isNull().cast("long")).alias(c) for c in names]).first()
        o = options or Options()
        if width is None and options is None:
            width = cost.chunk_values(1, 1, max(row.rows, 64), o.value_bytes, o.unit)
        o = replace(o, width=width) if width else o
        return cls(base, row.rows, specs, {c for c in names if row[c]}, o)

    # What is registered

    @property
    def width(self) -> int:
        return self.options.width

    @property
    def scales(self) -> dict[str, int | None]:
        return {n: s.scale for n, s in self.specs.items()}

    @property
    def exact(self) -> set[str]:
        return {n for n, s in self.specs.items() if s.scale is not None}

    @property
    def unit_scales(self) -> dict[str, int]:
        return {n: s.scale or 0 for n, s in self.specs.items()}

    @property
    def full_chunks(self) -> int:
        """Chunks that are whole; a short tail is read from the base until it fills."""
        return self.rows // self.width

    @property
    def height(self) -> int:
        return tree.height_of(max(1, -(-self.rows // self.width)))

    @property
    def capacity(self) -> int:
        """Chunks that the trees can hold before a new root is needed."""
        return 1 << self.height

    # Building

    def keys_of(self, stats: Sequence[str], cols: Sequence[str], pairs: Sequence[tuple[str, str]] | None = None) -> list[AggKey]:
        """All keys for stats on cols; bivariate ones on pairs, or all pairs of cols."""
        out: dict[AggKey, None] = {}
        both = pairs if pairs is not None else [(a, b) for i, a in enumerate(cols) for b in cols[i + 1 :]]
        for stat in stats:
            r = recipes.lookup(stat)
            for c in [(c,) for c in cols] if r.arity == 1 else both:
                for key in r.keys(tuple(c), bool(self.nulls & set(c))).values():
                    out[key] = None
        return list(out)

    def preflight(self, keys: Sequence[AggKey], budget: int | None = None, node_bytes: int = 8) -> dict:
        """Bytes that keys will take, and whether they fit the budget; warns where not."""
        need = cost.library_bytes(1, node_bytes, self.rows, self.options.value_bytes, self.options.chunk_bytes, len(keys))
        fits = budget is None or need <= budget
        if not fits:
            warnings.warn(f"{len(keys)} trees take {need:.0f} bytes, the budget is {budget}: fewer columns or statistics, or trees will live on disk", stacklevel=2)
        return {"keys": len(keys), "bytes": need, "budget": budget, "fits": fits, "phase": 1 if fits else 3}

    def fill(self, missing: dict[AggKey, list[tuple[int, int]]]) -> None:
        """Build the missing chunks of keys in one scan and add them, with their ancestors, to the library."""
        missing = {k: v for k, v in missing.items() if v}
        if not missing:
            return
        self.settle_cuts()
        union = IntervalSet(p for parts in missing.values() for p in parts)
        while len(union.parts) > 64:  # a few long reads rather than a condition of many
            gap = min((b[0] - a[1], a[1], b[0]) for a, b in zip(union.parts, union.parts[1:], strict=False))
            union.add(gap[1], gap[2])
        within = None
        for a, b in union.parts:
            one = (F.col("pos") >= a * self.width) & (F.col("pos") < b * self.width)
            within = one if within is None else within | one
        cols = sorted({c for k in missing for c in k.columns})
        rows = self.base.where(within).select("pos", *cols)
        leaves = chunks.leaves_of(rows, list(missing), self.width, self.exact, self.unit_scales)
        if any(parts != union.parts for parts in missing.values()):
            listed = [(k.obj, k.agg, a, b) for k, parts in missing.items() for a, b in parts]
            wanted = small(self.spark.createDataFrame(listed, "o string, g string, a long, b long"), len(listed))
            leaves = leaves.join(wanted, (F.col("obj") == F.col("o")) & (F.col("agg") == F.col("g")) & (F.col("node") >= F.col("a")) & (F.col("node") < F.col("b"))).drop("o", "g", "a", "b")
        low = (lambda top: chunks.low_levels(rows, missing, self.width, self.exact, self.unit_scales, top)) if len(missing) <= chunks.WIDE_KEYS else None
        self.catalog.append_leaves(leaves, self.height, low)
        for key, parts in missing.items():
            for a, b in parts:
                self.catalog.covered(key).add(a, b)
        self.hot = None

    def build_offline(self, stats: Sequence[str], cols: Sequence[str] | None = None, pairs: Sequence[tuple[str, str]] | None = None, lo: int = 0, hi: int | None = None, budget: int | None = None, keys_at_once: int | None = None) -> dict:
        """Fill the library for stats on cols over [lo, hi) ahead of queries; keys_at_once: in several plans of so many keys, each of which is parallel over chunks."""
        keys = self.keys_of(stats, cols or list(self.specs), pairs)
        report = self.preflight(keys, budget)
        split = planner.split_range(lo, self.rows if hi is None else hi, self.width, self.rows)
        step = keys_at_once or max(1, len(keys))
        for i in range(0, len(keys), step):
            self.fill({k: self.catalog.missing(k, split.first, split.last) for k in keys[i : i + step]})
        return report

    def load_hot(self, max_nodes: int = 1 << 20) -> int:
        """Keep the merged nodes of the upper levels at the driver, as many levels as max_nodes allows; the lowest level kept."""
        counts = {r.level: r.n for r in self.catalog.log.groupBy("level").agg(F.countDistinct("obj", "agg", "node").alias("n")).collect()}
        total, lowest = 0, self.height + 1
        for level in sorted(counts, reverse=True):
            total += counts[level]
            if total > max_nodes:
                break
            lowest = level
        nodes = tree.merged(["obj", "agg", "level", "node"], self.catalog.log.where(F.col("level") >= lowest))
        self.hot = {}
        for r in nodes.collect():
            self.hot.setdefault(AggKey(r.obj, r.agg), {})[r.level, r.node] = (r.value if r.value is not None else r.real, r.n)
        self.hot_level = lowest
        return lowest

    # Answering

    def plan(self, q: Query) -> Plan:
        q.validate(self.specs)
        lowest = 0
        if recipes.route(q.stat) == "library":
            keys = recipes.lookup(q.stat).keys(q.cols, bool(self.nulls & set(q.cols))).values()
            lowest = max([self.catalog.lowest.get(k, 0) for k in keys], default=0)
        return planner.make(q, self.rows, self.options, self.nulls, lowest)

    def explain(self, q: Query) -> dict:
        """Path, costs, nodes, rests and gaps of a query, without running it."""
        p = self.plan(q)
        gaps = {k: self.catalog.missing(k, p.split.first, p.split.last) for k in p.keys.values()}
        return {"path": p.path, "c_synth": p.c_synth, "c_scan": p.c_scan, "level": p.level, "chunks": (p.split.first, p.split.last), "nodes": len(p.nodes) * len(p.keys), "rest_rows": p.split.rest_rows, "missing_chunks": sum(b - a for g in gaps.values() for a, b in g), "keys": [tuple(k) for k in p.keys.values()]}

    def _scan_plan(self, p: Plan) -> Plan:
        hi = min(p.query.hi, self.rows)
        rest = ((p.query.lo, hi),) if p.query.lo < hi else ()
        return replace(p, path="scan", split=replace(p.split, first=0, last=0, rest=rest), nodes=[], level=0)

    def _settle(self, p: Plan, mode: str) -> Plan:
        """Charge a plan with the chunks it must add, in order; coverage changes at once, data with `fill`."""
        self.clock += 1
        if mode == "scan" or p.path == "scan":
            scanned = self._scan_plan(p)
            if self.options.learn_on_scan and p.keys and mode in ("online", "speculative"):
                inside = planner.split_range(p.query.lo, p.query.hi, self.width, self.rows)
                scanned.filled = self._claim(list(p.keys.values()), inside.first, inside.last)
            return scanned
        keys = planner.widen(p.keys) if mode == "speculative" else list(p.keys.values())
        for k in keys:
            self.catalog.used[k] = self.clock
        gaps = any(self.catalog.missing(k, p.split.first, p.split.last) for k in p.keys.values())
        if mode == "offline":
            return self._scan_plan(p) if gaps else p
        first, last = p.split.first, p.split.last
        if self.options.fill_edges:
            first, last = p.query.lo // self.width, min(self.full_chunks, -(-min(p.query.hi, self.rows) // self.width))
            gaps = any(self.catalog.missing(k, first, last) for k in p.keys.values())
        if mode == "online" or gaps:  # where nothing is scanned, nothing rides along
            p.filled = self._claim(keys, first, last)
        return p

    def _claim(self, keys: Sequence[AggKey], first: int, last: int) -> dict[AggKey, list[tuple[int, int]]]:
        """The chunks of [first, last) that keys lack, marked as covered."""
        out = {}
        for k in keys:
            unit = 1 << self.catalog.lowest.get(k, 0)
            gaps = [g for g in self.catalog.missing(k, -(-first // unit) * unit, last // unit * unit)]
            if gaps:
                out[k] = gaps
                for a, b in gaps:
                    self.catalog.covered(k).add(a, b)
        return out

    def _fill_plans(self, plans: Sequence[Plan]) -> None:
        """Build what the plans claimed. If that fails nothing was added, and the claims are given up."""
        missing: dict[AggKey, IntervalSet] = {}
        for p in plans:
            for k, parts in p.filled.items():
                for a, b in parts:
                    missing.setdefault(k, IntervalSet()).add(a, b)
        try:
            self.fill({k: s.parts for k, s in missing.items()})
        except BaseException:
            for k, s in missing.items():
                for a, b in s.parts:
                    self.catalog.covered(k).remove(a, b)
            raise

    def settle_cuts(self) -> None:
        """Take the values of chunks that shrinking cut off out of the nodes above them."""
        if any(s.parts for s in self.catalog.cut.values()):
            from ..operators.maintain import take_out

            take_out(self, {k: s for k, s in self.catalog.cut.items() if s.parts})
        self.catalog.cut = {}

    def _prepare(self, queries: Sequence[Query], mode: str) -> list[Plan]:
        """Plans of the queries, with what they need in the library."""
        if self.policies:
            needed = {k for q in queries for k in self.plan(q).keys.values()}
            for p in self.policies:
                p.bring(needed)
        plans = [self._settle(self.plan(q), mode) for q in queries]
        self._fill_plans(plans)
        self.settle_cuts()
        return plans

    def _log(self) -> DataFrame | None:
        return self.catalog.log if self.catalog.parts else None

    def query_batch(self, queries: Sequence[Query], mode: str = "online") -> DataFrame:
        """All queries in one plan; values and costs equal those of one query after the other.

        Returns query_id, stat, value, n, path, nodes, base_rows, filled_chunks.
        """
        if mode not in MODES:
            raise ValueError(mode)
        plans = self._prepare(queries, mode)
        library = [p for p in plans if recipes.route(p.query.stat) == "library"]
        other = [p for p in plans if recipes.route(p.query.stat) == "scan"]
        out = None
        if library:
            out = batch.answer(self.spark, library, self.base, self._log(), self.width, self.height, list(self.specs), self.scales, bool(self.nulls))
        for p in other:
            one = self._routed(p)
            out = one if out is None else out.unionByName(one)
        costs = self.spark.createDataFrame([(p.query.query_id, p.path, len(p.nodes) * len(p.keys), p.base_rows(self.width), p.filled_chunks) for p in plans], "q long, path string, nodes long, base_rows long, filled_chunks long")
        out = out.join(small(costs, len(plans)), F.col("query_id") == F.col("q")).drop("q")
        for policy in self.policies:
            policy.step()
        return out

    def _routed(self, p: Plan) -> DataFrame:
        """A statistic that does not merge, from the rows of its range."""
        q = p.query
        c = F.col(q.cols[0]) / float(10 ** (self.scales[q.cols[0]] or 0))
        x = self.base.where((F.col("pos") >= q.lo) & (F.col("pos") < q.hi))
        return x.agg(recipes.SCAN_ONLY[q.stat](c).cast("double").alias("value"), F.count(q.cols[0]).alias("n")).select(F.lit(q.query_id).cast("long").alias("query_id"), F.lit(q.stat).alias("stat"), "value", "n")

    def query(self, q: Query, mode: str = "online") -> Answer:
        """One query, closed at the driver from its nodes and rests. With nodes at the driver (`load_hot`) only the rests are read by Spark."""
        (p,) = self._prepare([q], mode)
        answer = self._answer(p)
        for policy in self.policies:
            policy.step()
        return answer

    def _answer(self, p: Plan) -> Answer:
        q = p.query
        if recipes.route(q.stat) == "scan":
            row = self._routed(p).first()
            return Answer(q, row.value, row.n, p.path, 0, p.base_rows(self.width), 0)
        paged = next((x for x in self.policies if x.phase > 1), None)
        # A combiner of the user's own may have no way to merge at the driver.
        if all(combiner(of_slot(s).combiner).fold is not sum or of_slot(s).combiner in ("sum", "count") for s in p.keys):
            value, n = self._at_driver(p, paged if p.path == "library" else None)
        else:
            row = batch.answer(self.spark, [p], self.base, self._log(), self.width, self.height, list(self.specs), self.scales, bool(self.nulls)).first()
            value, n = row.value, row.n
        return Answer(q, value, n, p.path, len(p.nodes) * len(p.keys), p.base_rows(self.width), p.filled_chunks)

    def _nodes(self, p: Plan) -> dict[AggKey, list[tuple]]:
        """(value, n) of the nodes of a plan: those at the driver if it has them, otherwise read from the log: a few a key and part, which the driver merges."""
        keys = list(dict.fromkeys(p.keys.values()))
        if self.hot is not None and all(level >= self.hot_level for level, _ in p.nodes):
            return {k: [self.hot[k][node] for node in p.nodes if node in self.hot.get(k, {})] for k in keys}
        out: dict[AggKey, list[tuple]] = {k: [] for k in keys}
        if p.nodes and self.catalog.parts:
            by_level: dict[int, list[int]] = {}
            for level, node in p.nodes:
                by_level.setdefault(level, []).append(node)
            at = mine = None
            for level, some in by_level.items():
                one = (F.col("level") == level) & F.col("node").isin(some)
                at = one if at is None else at | one
            for k in keys:
                one = (F.col("obj") == k.obj) & (F.col("agg") == k.agg)
                mine = one if mine is None else mine | one
            for r in self.catalog.log.where(mine & at).select("obj", "agg", "value", "real", "n").collect():
                out[AggKey(r.obj, r.agg)].append((r.value if r.value is not None else r.real, r.n))
        return out

    def _at_driver(self, p: Plan, paged=None) -> tuple[float | None, int]:
        """A plan closed at the driver: nodes and rests, the rests through a policy's cache of pages where there is one."""
        q = p.query
        nodes = self._nodes(p)
        parts: dict[str, list[tuple]] = {s: list(nodes[key]) for s, key in p.keys.items()}
        keys = list(dict.fromkeys(p.keys.values()))
        if paged:
            rests = [paged.cache.aggregate(keys, a, b) for a, b in p.split.rest]
        else:
            rests = [chunks.aggregate_ranges(self.base, keys, p.split.rest, self.exact, self.unit_scales)] if p.split.rest else []
        for got in rests:
            for s, k in p.keys.items():
                parts[s].append(got[k])
        scale = [self.scales[p.query.cols[0]] or 0, self.scales[p.query.cols[-1]] or 0]
        values: dict[str, float | None] = {}
        whole: dict[str, int] = {}
        n = 0
        for s in p.keys:
            got = [v for v, _ in parts[s] if v is not None]
            merged = combiner(of_slot(s).combiner).fold(got) if got else None
            px, py = recipes.slot_power(s)
            unit = float(10 ** (scale[0] * px + scale[1] * py)) if of_slot(s).exact else 1.0
            values[s] = None if merged is None else float(merged) / unit
            if merged is not None and chunks.is_exact(p.keys[s], self.exact):
                whole[s] = int(merged)
        first = next(iter(p.keys))
        n = sum(c for _, c in parts[first])
        for name, (a, b, c) in recipes.SPREADS.items():
            if n and {a, b, c} <= set(whole):
                px, py = recipes.slot_power(a)
                values[name] = (n * whole[a] - whole[b] * whole[c]) / (n * n * 10 ** (scale[0] * px + scale[1] * py))
        if not n:
            return 0.0 if q.stat == "count" else None, n
        return recipes.lookup(q.stat).finish(recipes.FloatAlgebra, values | {"n": float(n)}), n

    def describe(self, cols: Sequence[str], lo: int, hi: int, stats: Sequence[str], mode: str = "online") -> DataFrame:
        """Several statistics of a range in one plan: single columns, or the pair of two."""
        queries = []
        for stat in stats:
            arity = recipes.lookup(stat).arity if recipes.route(stat) == "library" else 1
            for c in [(c,) for c in cols] if arity == 1 else [tuple(cols[:2])]:
                queries.append(Query(c, lo, hi, stat, len(queries)))
        names = self.spark.createDataFrame([(q.query_id, ",".join(q.cols)) for q in queries], "q long, cols string")
        out = self.query_batch(queries, mode)
        return out.join(small(names, len(queries)), F.col("query_id") == F.col("q")).drop("q")

    def series(self, cols: Sequence[str], stat: str, step: int, lo: int = 0, hi: int | None = None, mode: str = "online", every: int | None = None) -> DataFrame:
        """A statistic of each run of `step` rows (windows that begin every `every` rows)."""
        hi = self.rows if hi is None else hi
        starts = range(lo, hi - (step if every else 0) + (1 if every else 0), every or step)
        return self.query_batch([Query(tuple(cols), a, min(a + step, hi), stat, i) for i, a in enumerate(starts)], mode)

    # State

    def save(self, path: str) -> None:
        self.settle_cuts()
        self.catalog.save(path, {"rows": self.rows, "width": self.width, "nulls": sorted(self.nulls), "applied": self.applied})

    def load(self, path: str) -> None:
        """Take over a saved library of the same table."""
        catalog, state = Catalog.load(self.spark, path)
        if state["rows"] != self.rows or state["width"] != self.width:
            raise ValueError("the saved library is of other rows or chunks")
        self.catalog, self.hot, self.applied = catalog, None, state.get("applied", {})

    def totals(self, keys: Sequence[AggKey]) -> DataFrame:
        """(obj, agg, value, real, n) of each key over all rows: the few nodes under the root, and the tail."""
        nodes = tree.cover(0, self.full_chunks)
        at = None
        for level, node in nodes:
            one = (F.col("level") == level) & (F.col("node") == node)
            at = one if at is None else at | one
        self.fill({k: self.catalog.missing(k, 0, self.full_chunks) for k in keys})
        wanted = self.spark.createDataFrame([(k.obj, k.agg) for k in keys], "obj string, agg string")
        rows = self.catalog.log.where(at).join(small(wanted, len(keys)), ["obj", "agg"]) if at is not None and self.catalog.parts else None
        if self.rows % self.width:
            cols = sorted({c for k in keys for c in k.columns})
            tail = chunks.leaves_of(self.base.where(F.col("pos") >= self.full_chunks * self.width).select("pos", *cols), keys, self.width, self.exact, self.unit_scales)
            rows = tail if rows is None else rows.unionByName(tail.select(*rows.columns))
        return tree.merged(["obj", "agg"], rows)
