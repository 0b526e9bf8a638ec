"""Helpers that the corpus operators share: the shared folder, files in it, and word rules."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Iterable, Iterator, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word: a run of characters other than space and the ASCII controls tab to carriage return.
WORD = r"[^\x20\x09-\x0D]+"


def shared_dir(spark: SparkSession, purpose: str) -> str:
    """A fresh folder under the checkpoint folder of the session, which every executor sees.

    Only where the session has none (tests in one process) a temporary folder is set as it.
    """
    sc = spark.sparkContext
    base = spark.conf.get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not base:
        base = tempfile.mkdtemp(prefix="agglib-shared-")
        sc.setCheckpointDir(base)
        atexit.register(shutil.rmtree, base, True)
    return f"{base.rstrip('/')}/{purpose}-{uuid.uuid4().hex}"


def open_filesystem(uri: str):
    """(file system, path) for a URI or a plain path, usable on an executor."""
    from pyarrow import fs

    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    if "://" in uri:
        return fs.FileSystem.from_uri(uri)
    return fs.LocalFileSystem(), uri


def materialise(df: DataFrame, purpose: str) -> DataFrame:
    """Write df to the shared folder and read it again: cuts the lineage, survives lost executors."""
    spark = df.sparkSession
    path = shared_dir(spark, purpose)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def few_tasks(df: DataFrame, rows: int, each: int = 20_000) -> DataFrame:
    """df, which has at most so many rows, in no more tasks and files than they need: `each` rows a task."""
    return df.coalesce(max(1, -(-rows // each)))


def fits(df: DataFrame, limit: int) -> bool:
    """Whether the rows of df, which is written already, take at most `limit` bytes in memory: what a broadcast may be."""
    size: Column = F.lit(16 + 8 * len(df.columns))
    for f in df.schema.fields:
        kind = f.dataType.simpleString()
        if kind in ("string", "binary"):
            size = size + F.coalesce(F.octet_length(f.name), F.lit(0))
        elif kind.startswith("array"):
            size = size + 16 * F.greatest(F.lit(0), F.size(f.name))
    return (df.agg(F.sum(size.cast("long"))).first()[0] or 0) <= limit


def trimmed(run):
    """A partition function that hands the memory it freed back at its end: workers live on, and stages after it need room."""

    def wrapped(batches: Iterator) -> Iterator:
        try:
            yield from run(batches)
        finally:
            release()

    return wrapped


def release() -> None:
    """Give freed memory of this process back to the system, where it can."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass


def deal(spark: SparkSession, rows: Sequence[tuple], schema: str, per_task: int = 1) -> DataFrame:
    """A small list of work items as a DataFrame with per_task items to a task."""
    n = max(1, -(-len(rows) // per_task))
    return spark.createDataFrame(spark.sparkContext.parallelize(list(rows), n), schema)


def ascii_lower(text: Column) -> Column:
    """Lower-case A-Z only."""
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def words(text: Column) -> Column:
    """The words of an ASCII-lower-cased text; an empty array for null or blank texts."""
    spaced = F.translate(F.coalesce(text, F.lit("")), "ABCDEFGHIJKLMNOPQRSTUVWXYZ\t\n\x0b\x0c\r", "abcdefghijklmnopqrstuvwxyz     ")
    return F.filter(F.split(spaced, " +"), lambda w: w != "")


def fresh_names(df: DataFrame, wanted: Iterable[str]) -> dict[str, str]:
    """Column names that df does not have yet, for helper columns beside unknown extra ones."""
    have = {c.lower() for c in df.columns}
    out = {}
    for name in wanted:
        new = f"__{name}"
        while new.lower() in have:
            new = f"_{new}"
        out[name] = new
        have.add(new.lower())
    return out
