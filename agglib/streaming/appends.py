"""Rows that arrive as a stream: appended to an engine's table, or cut into chunks by a stateful operator."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.query import StreamingQuery
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.maintain import append_rows
from ..plans.engine import Engine


def append_stream(engine: Engine, stream: DataFrame, order_by: Sequence, checkpoint: str) -> StreamingQuery:
    """Append each micro-batch behind the rows so far, in its own declared order.

    Positions follow from the engine's row count and the order in the batch. Batches come in the order of their
    numbers; the last one appended is part of the engine's state (`applied`, by checkpoint), which `save` and
    `load` keep: a batch that is delivered again after a failure, in this process or the next, is left out.
    """

    def batch(rows: DataFrame, number: int) -> None:
        if number > engine.applied.get(checkpoint, -1):
            if not rows.isEmpty():
                append_rows(engine, rows, list(order_by))
            engine.applied[checkpoint] = number

    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def chunk_stream(stream: DataFrame, key: str, value: str, width: int) -> DataFrame:
    """(key, chunk, n, p1, p2): a row each time `width` values of a key are there; the open chunk is state."""

    def step(k: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        chunk, n, p1, p2 = state.get if state.exists else (0, 0, 0.0, 0.0)
        out = []
        for pdf in batches:
            for v in pdf[value]:
                n, p1, p2 = n + 1, p1 + v, p2 + v * v
                if n == width:
                    out.append((k[0], chunk, n, p1, p2))
                    chunk, n, p1, p2 = chunk + 1, 0, 0.0, 0.0
        state.update((chunk, n, p1, p2))
        yield pd.DataFrame(out, columns=[key, "chunk", "n", "p1", "p2"])

    kind = stream.schema[key].dataType.simpleString()
    rows = stream.select(key, F.col(value).cast("double").alias(value))
    return rows.groupBy(key).applyInPandasWithState(step, f"{key} {kind}, chunk long, n long, p1 double, p2 double", "chunk long, n long, p1 double, p2 double", "append", GroupStateTimeout.NoTimeout)
