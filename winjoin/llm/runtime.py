"""Session helpers: shared scratch tables, fold columns and broadcast size checks."""

from __future__ import annotations

import re
import tempfile
import uuid
from collections.abc import Callable, Iterator
from urllib.parse import unquote

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType

#: Rows and entries of lists up to which a narrow key table (some tens of bytes each) may be broadcast.
BROADCAST_ROWS = 1_000_000
#: Run-time setting under which a query's shuffle files are removed when it ends.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


def scratch_root(spark: SparkSession) -> str:
    """The cluster's shared checkpoint folder; a temporary one only where the session names none (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        root = spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="winjoin-scratch-")
        spark.conf.set("winjoin.scratch.dir", root)
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def materialise(df: DataFrame, name: str = "table") -> DataFrame:
    """Write df as Parquet in the shared folder and read it again: lineage ends there and lost executors cost nothing.

    The write's own shuffle files go as soon as it is done, as nothing will read them again.
    The caller may still hold lazy frames over the files, so they stay until drop() or until the folder is cleared."""
    spark = df.sparkSession
    path = f"{scratch_root(spark)}/{name}-{uuid.uuid4().hex}"
    before = spark.conf.get(CLEANUP, "false")
    spark.conf.set(CLEANUP, "true")
    try:
        df.write.parquet(path)
    finally:
        spark.conf.set(CLEANUP, before)
    return spark.read.schema(df.schema).parquet(path)


def drop(*tables: DataFrame) -> None:
    """Empty the files of written tables that nothing will read again; a frame that still does fails, as its files are gone."""
    for df in tables:
        for path in {unquote(f).rsplit("/", 1)[0] for f in df.inputFiles()}:
            if re.search(r"-[0-9a-f]{32}$", path):  # written by materialise
                df.sparkSession.range(0).write.mode("overwrite").parquet(path)


class Tables:
    """The written tables of one step, which go together once its result is written."""

    def __init__(self):
        self.held: list[DataFrame] = []

    def __call__(self, df: DataFrame, name: str) -> DataFrame:
        self.held.append(materialise(df, name))
        return self.held[-1]

    def drop(self) -> None:
        drop(*self.held)
        self.held.clear()


def bound_batches(spark: SparkSession, size: int = 2 << 20) -> None:
    """Lower the bytes of an Arrow batch (a run-time setting), so that long texts come a few at a time; a smaller value stays."""
    key = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = spark.conf.get(key).rstrip("bB")
    if not (now.isdigit() and int(now) <= size):
        spark.conf.set(key, str(size))


def entries(df: DataFrame) -> int:
    """Rows of a materialised narrow table, entries of lists counted too."""
    lists = [F.coalesce(F.size(F.col(f"`{f.name}`")), F.lit(0)) for f in df.schema.fields if isinstance(f.dataType, ArrayType)]
    return df.select(F.coalesce(F.sum(sum(lists, F.lit(1).cast("long"))), F.lit(0))).first()[0] if lists else df.count()


def small_enough(df: DataFrame, rows: int = BROADCAST_ROWS) -> bool:
    """Whether a materialised narrow table has so few rows, entries of lists counted too, that a broadcast is safe."""
    return entries(df) <= rows


def broadcast_if_small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    return F.broadcast(df) if small_enough(df, rows) else df


def slices(df: DataFrame, key: str) -> Iterator[tuple[DataFrame, Callable[[Column], Column] | None]]:
    """A narrow table as broadcasts of about BROADCAST_ROWS rows and entries each, and which keys (longs) a slice is for.

    Wide rows that meet the slices one after the other are read again for each, but never shuffled."""
    n = -(-entries(df) // BROADCAST_ROWS)
    if n <= 1:
        yield F.broadcast(df), None
        return
    for i in range(n):
        mine = lambda c, i=i: F.pmod(F.xxhash64(c.cast("long")), F.lit(n)) == i
        yield F.broadcast(df.where(mine(F.col(key)))), mine


def fold(id_col: str, modulus: int) -> Column:
    """crc32 of the id as text, modulo: a stable fold number (null ids: null)."""
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % F.lit(modulus)


def in_fold(id_col: str, modulus: int, remainder: int) -> Column:
    return F.coalesce(fold(id_col, modulus) == remainder, F.lit(False))


def with_columns(schema_df: DataFrame, extra: str) -> str:
    """DDL of a frame's columns followed by extra ones, for Arrow maps that pass rows through."""
    return ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in schema_df.schema.fields) + (", " + extra if extra else "")
