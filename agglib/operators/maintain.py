"""Incremental maintenance: appended rows, new columns, changed cells, deleted rows.

Sums take deltas: the transforms of the new rows minus those of the old, lifted to all ancestors and
appended to the aggregate log. Minima, maxima and products have no inverse: the touched chunks are
recomputed, and the nodes above them from these and the nodes beside their paths; the old nodes are
retired from the log. Rows of edited chunks are kept beside the base copy until they are many.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.keys import AggKey, combiner_of
from ..plans.engine import Engine
from ..plans.query import IntervalSet
from ..sources.shared import materialise, small
from ..sources.tables import ColumnSpec
from . import positions
from .chunks import leaves_of
from .tree import height_of, lifted, merged

INVALID = AggKey("__table__", "invalid")


def append_rows(engine: Engine, new: DataFrame, order_by: list) -> int:
    """Add rows behind the last one. No tree is touched: capacity doubles as a number, and new chunks fill when asked for.

    Rows in the middle of the order are refused, as positions would shift. Returns the new height.
    """
    start = engine.rows
    placed = positions.assign(new, order_by)
    rows = placed.count()
    shifted = placed.withColumn("pos", F.col("pos") + start)
    names = list(engine.specs)
    more = positions.cluster(shifted, [s.column() for s in engine.specs.values()])
    if engine.edited is not None:
        engine.edited = (engine.edited[0].unionByName(more), *engine.edited[1:])
    engine.base = engine.base.unionByName(more)
    engine.nulls |= {c for c, n in more.agg(*[F.sum(F.col(c).isNull().cast("long")).alias(c) for c in names]).first().asDict().items() if n}
    engine.rows += rows
    grown = engine.height
    # Nodes above the old root: the old root's value again, one level up, as the left-most node.
    old = height_of(max(1, -(-start // engine.width)))
    if grown > old and engine.catalog.parts:
        roots = engine.catalog.log.where((F.col("level") == old) & (F.col("node") == 0))
        lifted = roots.select("obj", "agg", F.explode(F.sequence(F.lit(old + 1), F.lit(grown))).alias("level"), "node", "value", "real", "n", "leaves")
        engine.catalog.append(lifted.select("obj", "agg", F.col("level").cast("int").alias("level"), "node", "value", "real", "n", "leaves"))
    engine.hot = None
    return grown


def add_column(engine: Engine, spec: ColumnSpec, values: DataFrame | None = None) -> None:
    """A new column, from an expression of base columns or from values(pos, ...). Its trees come when it is asked for."""
    if spec.name in engine.specs:
        raise ValueError(f"{spec.name} exists")
    column = spec.column()
    fold(engine)
    if values is None:
        base = engine.base.withColumn(spec.name, column)
    else:
        base = engine.base.join(values.select(F.col("pos").alias("__p"), column), F.col("pos") == F.col("__p"), "left").drop("__p")
    engine.base = materialise(base.select("pos", *engine.specs, spec.name, "seg"), "base", partition_by=["seg"])
    engine.specs[spec.name] = spec
    if not engine.base.where(F.col(spec.name).isNull()).isEmpty():
        engine.nulls.add(spec.name)


def _covered(engine: Engine, keys: Iterable[AggKey]) -> DataFrame:
    rows = [(k.obj, k.agg, a, b) for k in keys for a, b in engine.catalog.covered(k).parts]
    return small(engine.spark.createDataFrame(rows, "o string, g string, first long, last long"), len(rows))


def _in_coverage(engine: Engine, leaves: DataFrame, keys: list[AggKey], level: int = 0) -> DataFrame:
    """The rows of leaves, which are nodes of `level`, that lie in the coverage of their keys."""
    first = F.col("node") * (1 << level)
    at = (F.col("obj") == F.col("o")) & (F.col("agg") == F.col("g")) & (first >= F.col("first")) & (first < F.col("last"))
    return leaves.join(_covered(engine, keys), at, "left_semi")


def chunk_of(engine: Engine, pos: str = "pos") -> Column:
    return F.floor(F.col(pos) / engine.width).cast("long")


def _apply(engine: Engine, before: DataFrame, after: DataFrame, columns: set[str] | None, touched: DataFrame) -> None:
    """Bring the library from rows `before` to rows `after` (pos and all columns) in the chunks `touched` (node); columns: those that differ, or all."""
    keys = [k for k in engine.catalog.keys() if k != INVALID and (columns is None or columns & set(k.columns))]
    sums = [k for k in keys if combiner_of(k.agg).inverse is not None]
    others = [k for k in keys if k not in sums]
    if sums:
        old = leaves_of(before, sums, engine.width, engine.exact, engine.unit_scales)
        new = leaves_of(after, sums, engine.width, engine.exact, engine.unit_scales)
        minus = old.select("obj", "agg", "level", "node", (-F.col("value")).cast("decimal(38,0)").alias("value"), (-F.col("real")).alias("real"), (-F.col("n")).alias("n"), "leaves")
        delta = _in_coverage(engine, new.unionByName(minus), sums).withColumn("leaves", F.lit(0).cast("long"))
        engine.catalog.append_leaves(delta, engine.height)
    if others:
        rebuild_chunks(engine, touched, others)
    if engine.policies:
        chunks = [r.node for r in touched.collect()] if any(p.spilled for p in engine.policies) else []  # as many as bits are set
        for p in engine.policies:
            p.mark(chunks)
    engine.hot = None


def _path_rows(engine: Engine, targets: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(nodes: targets and all nodes above them; rows of the log, lifted to the nodes above them, of the nodes beside these paths).

    targets: (obj, agg, level, node). A node on a path is made of the targets and the whole subtrees beside
    the path below it, log(height) rows a target, whatever the size of the tree.
    """
    path = materialise(lifted(targets, F.col("level"), F.lit(engine.height)).distinct(), "paths")
    beside = path.where(F.col("level") < engine.height).select("obj", "agg", "level", F.col("node").bitwiseXOR(F.lit(1).cast("long")).alias("node")).distinct()
    beside = beside.join(path, ["obj", "agg", "level", "node"], "left_anti")
    rows = engine.catalog.log.join(beside, ["obj", "agg", "level", "node"], "left_semi")
    return path, lifted(rows, F.col("level") + 1, F.lit(engine.height))


def rebuild_chunks(engine: Engine, touched: DataFrame, keys: list[AggKey]) -> None:
    """Recompute the chunks (node) of keys from the base, and the nodes on the paths above them from these and the nodes beside."""
    engine.settle_cuts()
    columns = ["obj", "agg", "level", "node", "value", "real", "n", "leaves"]
    targets, fresh = None, None
    by_level: dict[int, list[AggKey]] = {}
    for k in keys:
        by_level.setdefault(engine.catalog.lowest.get(k, 0), []).append(k)
    for level, some in by_level.items():  # a tree without its lowest layers has chunks of a larger size
        wide = engine.width << level
        coarse = touched.select(F.call_function("shiftright", F.col("node"), F.lit(level)).alias("node")).distinct()
        cols = sorted({c for k in some for c in k.columns})
        rows = engine.base.select("pos", *cols).withColumn("node", F.floor(F.col("pos") / wide).cast("long")).join(coarse, "node", "left_semi")
        new = leaves_of(rows.select("pos", *cols), some, wide, engine.exact, engine.unit_scales)
        new = _in_coverage(engine, new.withColumn("level", F.lit(level)).withColumn("leaves", F.lit(1 << level).cast("long")), some, level).select(*columns)
        each = F.explode(F.array(*[F.struct(F.lit(k.obj).alias("obj"), F.lit(k.agg).alias("agg")) for k in some]))
        gone = coarse.withColumn("k", each).select("k.obj", "k.agg", F.lit(level).alias("level"), "node")
        gone = _in_coverage(engine, gone, some, level)
        targets = gone if targets is None else targets.unionByName(gone)
        fresh = new if fresh is None else fresh.unionByName(new)
    _replace_paths(engine, targets, fresh)


def _replace_paths(engine: Engine, targets: DataFrame, fresh: DataFrame | None) -> None:
    path, beside = _path_rows(engine, targets)
    columns = ["obj", "agg", "level", "node", "value", "real", "n", "leaves"]
    rows = beside.select(*columns)
    if fresh is not None:
        rows = rows.unionByName(lifted(fresh, F.col("level"), F.lit(engine.height)).select(*columns))
    again = materialise(merged(["obj", "agg", "level", "node"], rows).select(*columns), "library")
    engine.catalog.retire(path)
    engine.catalog.append(again)
    engine.hot = None


def take_out(engine: Engine, cut: dict[AggKey, IntervalSet]) -> None:
    """Take chunks out of the nodes above them: these are made anew of the nodes beside their paths. A few chunks a key, at the ends of its intervals."""
    rows = []
    for k, s in cut.items():
        level = engine.catalog.lowest.get(k, 0)
        rows += sorted({(k.obj, k.agg, level, c) for a, b in s.parts for c in range(a >> level, ((b - 1) >> level) + 1)})
    _replace_paths(engine, engine.spark.createDataFrame(rows, "obj string, agg string, level int, node long"), None)


#: Share of the table that edits may keep beside the base copy before it is written anew.
FOLD = 0.1


def _replace_chunks(engine: Engine, touched: DataFrame, rows: DataFrame) -> None:
    """rows (pos, all columns, seg) stand for all rows of the chunks `touched` (node) from now on.

    They are kept beside the base copy, which is not rewritten until edits hold FOLD of the table: an edit costs the chunks
    that it touches, and reading costs one join with the edited chunks and the rows of these.
    """
    touched, n = touched.select(F.col("node").alias("edited")), None
    if engine.edited is not None:
        main, nodes, kept = engine.edited
        kept = kept.join(touched, chunk_of(engine) == F.col("edited"), "left_anti").unionByName(rows)
        nodes = materialise(nodes.unionByName(touched).distinct(), "edited-chunks")
    else:
        main, nodes, kept = engine.base, materialise(touched.distinct(), "edited-chunks"), rows
    kept = materialise(kept.select("pos", *engine.specs, "seg"), "edited-rows")
    n = nodes.count()
    engine.edited = (main, nodes, kept)
    engine.base = main.join(small(nodes, n), chunk_of(engine) == F.col("edited"), "left_anti").unionByName(kept)
    if n * engine.width > FOLD * max(engine.rows, 1):
        fold(engine)


def fold(engine: Engine) -> None:
    """Write the base copy with its edits."""
    if engine.edited is not None:
        engine.base = materialise(engine.base.select("pos", *engine.specs, "seg").repartition("seg").sortWithinPartitions("pos"), "base", partition_by=["seg"])
        engine.edited = None


def _rows_of(engine: Engine, touched: DataFrame) -> DataFrame:
    """All rows of chunks (node); only the folders of their segments are read."""
    at = F.floor(F.col("node") * engine.width / positions.SEGMENT_ROWS).cast("long")
    segments = [r.seg for r in touched.select(at.alias("seg")).distinct().limit(10_001).collect()]
    base = engine.base.where(F.col("seg").isin(segments)) if len(segments) <= 10_000 else engine.base
    return base.withColumn("node", chunk_of(engine)).join(touched, "node", "left_semi")


def update(engine: Engine, changes: DataFrame) -> None:
    """changes: (pos, col, new) with new in the column's own units, NULL to clear; the last of several changes of a cell is not defined."""
    names = sorted(r.col for r in changes.select("col").distinct().collect())
    if unknown := [c for c in names if c not in engine.specs]:
        raise KeyError(f"unknown column(s) {unknown}")
    news = []
    for c in names:
        spec = ColumnSpec(c, F.col("new"), engine.specs[c].scale, engine.specs[c].pivot, engine.specs[c].nan)
        mine = F.col("col") == c
        news += [F.max(F.when(mine, spec.column())).alias(f"new_{c}"), F.max(mine.cast("int")).alias(f"has_{c}")]
    wide = materialise(changes.groupBy(F.col("pos").alias("p")).agg(*news), "changes")
    changed = lambda c: F.when(F.col(f"has_{c}") == 1, F.col(f"new_{c}")).otherwise(F.col(c)) if c in names else F.col(c)
    touched = materialise(wide.select(chunk_of(engine, "p").alias("node")).distinct(), "touched")
    own = materialise(_rows_of(engine, touched).select("pos", *engine.specs, "seg"), "before")
    before = own.join(wide.select("p"), F.col("pos") == F.col("p"), "left_semi")
    after = materialise(before.join(wide, F.col("pos") == F.col("p")).select("pos", *[changed(c).alias(c) for c in engine.specs], "seg"), "after")
    same = own.join(wide.select("p"), F.col("pos") == F.col("p"), "left_anti")
    _replace_chunks(engine, touched, same.unionByName(after))
    engine.nulls |= {c for c in names if not after.where(F.col(c).isNull()).isEmpty()}
    _apply(engine, before, after, set(names), touched)


def delete(engine: Engine, victims: DataFrame) -> int:
    """victims: (pos). The last valid rows of a chunk move, whole, into the holes, so that valid rows come first.

    Holes from the highest down take the valid rows behind the chunk's new length from the highest down.
    Positions of a chunk behind its valid rows hold no row; whole chunks are counted as before, and the
    invalidity tree tells how many rows a range lacks. Returns the number of deleted rows.
    """
    w = engine.width
    chunk = F.floor(F.col("pos") / w).cast("long")
    wanted = victims.select(F.col("pos").alias("p")).distinct()
    nodes = materialise(wanted.select(chunk_of(engine, "p").alias("node")).distinct(), "touched")
    rows = materialise(_rows_of(engine, nodes).drop("node").withColumn("chunk", chunk), "chunks-now")
    gone = materialise(rows.join(wanted, F.col("pos") == F.col("p"), "left_semi"), "deleted")
    n = gone.count()
    if not n:
        return 0
    touched = materialise(gone.groupBy("chunk").agg(F.count("*").alias("dead")).withColumnRenamed("chunk", "c"), "dead")
    own = rows.join(touched, F.col("chunk") == F.col("c")).drop("c")
    length = Window.partitionBy("chunk")
    own = materialise(own.withColumn("valid", F.count("*").over(length)), "chunks-before")
    left = own.join(gone.select(F.col("pos").alias("p")), F.col("pos") == F.col("p"), "left_anti").withColumn("limit", F.col("chunk") * w + F.col("valid") - F.col("dead"))
    # A chunk is at most w rows, so ranking within it is bounded.
    down = Window.partitionBy("chunk").orderBy(F.desc("pos"))
    movers = left.where(F.col("pos") >= F.col("limit")).withColumn("r", F.row_number().over(down))
    holes = own.join(gone.select(F.col("pos").alias("p")), F.col("pos") == F.col("p"), "left_semi").where(F.col("pos") < F.col("chunk") * w + F.col("valid") - F.col("dead"))
    holes = holes.withColumn("r", F.row_number().over(down)).select(F.col("chunk").alias("c"), F.col("r").alias("r2"), F.col("pos").alias("hole"), F.col("seg").alias("hole_seg"))
    moved = movers.join(holes, (F.col("chunk") == F.col("c")) & (F.col("r") == F.col("r2"))).select(F.col("hole").alias("pos"), *engine.specs, F.col("hole_seg").alias("seg"))
    after = materialise(left.where(F.col("pos") < F.col("limit")).select("pos", *engine.specs, "seg").unionByName(moved), "chunks-after")
    hit = touched.select(F.col("c").alias("node"))
    _replace_chunks(engine, hit, after)
    _apply(engine, own.select("pos", *engine.specs), after.select("pos", *engine.specs), None, hit)
    counts = touched.select(F.lit(INVALID.obj).alias("obj"), F.lit(INVALID.agg).alias("agg"), F.lit(0).alias("level"), F.col("c").alias("node"), F.col("dead").cast("decimal(38,0)").alias("value"), F.lit(None).cast("double").alias("real"), F.col("dead").alias("n"), F.lit(0).cast("long").alias("leaves"))
    engine.catalog.append_leaves(counts, engine.height)
    engine.catalog.coverage[INVALID] = IntervalSet([(0, engine.capacity)])
    engine.deleted += n
    return n


def invalid_counts(engine: Engine) -> DataFrame:
    """(chunk, invalid) of the chunks with deleted rows."""
    return engine.catalog.log.where((F.col("obj") == INVALID.obj) & (F.col("level") == 0)).groupBy(F.col("node").alias("chunk")).agg(F.sum("n").alias("invalid"))


def valid_rows(engine: Engine, first: int, last: int) -> int:
    """Rows that the chunks [first, last) still hold, from the invalidity tree."""
    from .tree import cover

    nodes = cover(first, last)
    at = F.lit(False)
    for level, node in nodes:
        at = at | ((F.col("level") == level) & (F.col("node") == node))
    dead = engine.catalog.log.where((F.col("obj") == INVALID.obj) & at).agg(F.sum("n").alias("n")).first().n or 0
    return min(last * engine.width, engine.rows) - first * engine.width - dead


def apply_batch(engine: Engine, edits: DataFrame) -> None:
    """edits: (op, pos, col, new) with op 'update' or 'delete'. All updates come first, then all deletions."""
    edits = materialise(edits.select("op", "pos", "col", "new"), "edits")
    ops = {r.op for r in edits.select("op").distinct().collect()}
    if ops - {"update", "delete"}:
        raise ValueError(f"unknown edits {ops}; rows are inserted at the end only, by append_rows")
    if "update" in ops:
        update(engine, edits.where("op = 'update'").select("pos", "col", "new"))
    if "delete" in ops:
        delete(engine, edits.where("op = 'delete'").select("pos"))
