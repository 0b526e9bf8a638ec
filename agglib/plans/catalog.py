"""What the library holds: coverage of each key, the parts of the log, and its manifest."""

from __future__ import annotations

import json
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.keys import AggKey
from ..operators.chunks import LOG
from ..operators.tree import level_parts, merged
from ..sources.shared import materialise, small
from .query import IntervalSet

NODE = ["obj", "agg", "level", "node"]
#: Parts of one size that are merged into a part of the next.
FAN_IN = 8


@dataclass
class Part:
    """Rows of the log in the shared folder; retired nodes and dropped keys of theirs are left out when read."""

    rows: DataFrame
    tier: int = 0
    retired: list[DataFrame] = field(default_factory=list)
    dropped: set[AggKey] = field(default_factory=set)

    def read(self) -> DataFrame:
        out = self.rows
        if self.dropped:
            gone = F.concat_ws("\x00", "obj", "agg").isin(sorted(f"{k.obj}\x00{k.agg}" for k in self.dropped))
            out = out.where(~gone)
        for nodes in self.retired:
            out = out.join(nodes, NODE, "left_anti")
        return out


class Catalog:
    """Keys -> covered chunks; the aggregate log as parts that merge when read.

    The log is append-only. Edits of aggregates without an inverse retire nodes of the parts so far and append
    new ones. Parts are merged FAN_IN at a time, so the log has few parts, however many fills there were, and a
    row is rewritten once for each size of part.
    """

    def __init__(self, spark: SparkSession):
        self.spark = spark
        self.coverage: dict[AggKey, IntervalSet] = {}
        self.parts: list[Part] = []
        self.lowest: dict[AggKey, int] = {}
        self.used: dict[AggKey, int] = {}
        #: Chunks that shrinking took out of coverage and whose values are still in the nodes above them.
        self.cut: dict[AggKey, IntervalSet] = {}
        #: Where set, the rows of each append are noted here too, whatever parts they are merged into.
        self.journal: list[DataFrame] | None = None

    def __contains__(self, key: AggKey) -> bool:
        return key in self.coverage

    def keys(self) -> list[AggKey]:
        return list(self.coverage)

    def covered(self, key: AggKey) -> IntervalSet:
        return self.coverage.setdefault(key, IntervalSet())

    def missing(self, key: AggKey, first: int, last: int) -> list[tuple[int, int]]:
        return self.coverage.get(key, IntervalSet()).missing(first, last)

    def append_leaves(self, leaves: DataFrame, height: int, low: Callable[[int], DataFrame] | None = None) -> None:
        """Add leaves and what they contribute to the nodes above them; low: see `level_parts`."""
        written = list(level_parts(leaves, height, lambda x: materialise(x, "library"), low))  # all or none
        for part in written:
            self._add(part)

    def append(self, rows: DataFrame) -> None:
        """Add rows of the log; nodes that exist already are merged with them at read."""
        self._add(materialise(rows, "library"))

    def _add(self, rows: DataFrame) -> None:
        self.parts.append(Part(rows))
        if self.journal is not None:
            self.journal.append(rows)
        while len(self.parts) >= FAN_IN and len({p.tier for p in self.parts[-FAN_IN:]}) == 1:
            tail = self.parts[-FAN_IN:]
            self.parts[-FAN_IN:] = [Part(self._merge(tail), tail[0].tier + 1)]

    def retire(self, nodes: DataFrame, rows_bound: int | None = None) -> None:
        """Leave out nodes (obj, agg, level, node) of all parts so far; rows appended from now on stand for them."""
        nodes = materialise(nodes.select(*NODE).distinct(), "retired")
        nodes = small(nodes, nodes.count() if rows_bound is None else rows_bound)
        for p in self.parts:
            p.retired.append(nodes)
        if any(len(p.retired) >= FAN_IN for p in self.parts):
            self.compact()

    def replace(self, rows: DataFrame) -> None:
        """One part that stands for all."""
        self.parts = [Part(materialise(rows, "library"), max([p.tier for p in self.parts], default=0))]

    def _merge(self, parts: list[Part]) -> DataFrame:
        out = parts[0].read()
        for p in parts[1:]:
            out = out.unionByName(p.read())
        return materialise(merged(NODE, out).select(*NODE, "value", "real", "n", "leaves"), "library")

    @property
    def log(self) -> DataFrame:
        if not self.parts:
            return self.spark.createDataFrame([], LOG)
        out = self.parts[0].read()
        for p in self.parts[1:]:
            out = out.unionByName(p.read())
        return out

    def compact(self) -> None:
        """Merge all parts into one."""
        if self.parts:
            self.parts = [Part(self._merge(self.parts), max(p.tier for p in self.parts) + 1)]

    def drop(self, key: AggKey) -> None:
        """Forget a key; its rows are left out from now on, and go with the next merge."""
        self.coverage.pop(key, None)
        self.lowest.pop(key, None)
        self.cut.pop(key, None)
        for p in self.parts:
            p.dropped.add(key)

    def coarsen(self, key: AggKey) -> int:
        """Give up the lowest layer of a key's tree: only whole chunks of twice the size stay covered. The level after it."""
        level = self.lowest.get(key, 0) + 1
        before, after = self.covered(key), self.covered(key).aligned(1 << level)
        lost = self.cut.setdefault(key, IntervalSet())
        for a, b in before.parts:
            for x, y in after.missing(a, b):
                lost.add(x, y)
        self.lowest[key], self.coverage[key] = level, after
        return level

    def coverage_rows(self) -> DataFrame:
        """(obj, agg, first, last) intervals, as a DataFrame."""
        return self.spark.createDataFrame([(k.obj, k.agg, a, b) for k, s in self.coverage.items() for a, b in s.parts], "obj string, agg string, first long, last long")

    def save(self, path: str, state: dict) -> None:
        """The log, partitioned by key and level, and a manifest; the manifest is written last."""
        self.log.write.mode("overwrite").partitionBy("obj", "agg", "level").parquet(f"{path}/log")
        manifest = {"coverage": [[k.obj, k.agg, s.parts, self.lowest.get(k, 0)] for k, s in self.coverage.items()], "state": state}
        self.spark.createDataFrame([(json.dumps(manifest),)], "manifest string").coalesce(1).write.mode("overwrite").parquet(f"{path}/manifest")

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> tuple[Catalog, dict]:
        manifest = json.loads(spark.read.parquet(f"{path}/manifest").first().manifest)
        out = cls(spark)
        for obj, agg, parts, lowest in manifest["coverage"]:
            key = AggKey(obj, agg)
            out.coverage[key] = IntervalSet(tuple(p) for p in parts)
            out.lowest[key] = lowest
        if out.coverage:
            out.parts = [Part(spark.read.schema(LOG).parquet(f"{path}/log").select(*NODE, "value", "real", "n", "leaves"))]
        return out, manifest["state"]

    def gaps(self, needed: DataFrame) -> DataFrame:
        """needed: (obj, agg, chunk) -> the rows that no stored leaf covers, as an anti join with the log."""
        leaves = self.log.where(F.col("level") == 0).select("obj", "agg", F.col("node").alias("chunk"))
        return needed.join(leaves, ["obj", "agg", "chunk"], "left_anti")
