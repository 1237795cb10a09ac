"""What the operators of this subpackage share: the folder all machines see, tables cut from
their lineage, and column expressions for words and letters."""

from __future__ import annotations

import atexit
import ctypes
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The six white-space characters that separate words.
SPACE = r"\x20\x09-\x0D"
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

_made: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the one for checkpoints, else one in the warehouse, which they share too."""
    conf = spark.conf.get("spark.checkpoint.dir", None) or spark.conf.get("spark.sql.warehouse.dir") + "/autok-tables"
    return conf.rstrip("/")


def new_path(spark: SparkSession, label: str) -> str:
    """A path in the shared folder that no other call gets; removed when the driver ends."""
    path = f"{shared_dir(spark)}/autok-{label}-{uuid.uuid4().hex}"
    _made.append((spark, path))
    return path


def remove(spark: SparkSession, *paths: str) -> None:
    """Delete tables that no later step reads."""
    for path in paths:
        p = spark._jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


@atexit.register
def _clean() -> None:
    for spark, path in _made:
        try:
            remove(spark, path)
        except Exception:  # noqa: BLE001  the session may have ended before
            return


def cut(df: DataFrame, label: str) -> DataFrame:
    """Write a table to the shared folder and read it again: later steps neither repeat its work
    nor depend on an executor that may be lost."""
    path = new_path(df.sparkSession, label)
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out.cut_path = path
    return out


def drop(*tables: DataFrame | None) -> None:
    """Delete cut tables. Only for tables of which everything derived is itself written: a lost executor then needs none of them."""
    for t in tables:
        if t is not None:
            remove(t.sparkSession, t.cut_path)


def small_side(df: DataFrame, most_rows: int = 500_000) -> DataFrame:
    """A table of narrow rows that was cut before, marked for broadcast only if its counted rows are few."""
    return F.broadcast(df) if df.count() <= most_rows else df


def ascii_lower(c: Column) -> Column:
    """A-Z lower-cased, all other characters as they are."""
    return F.translate(c, UPPER, LOWER)


def is_training(doc_id: Column) -> Column:
    """Rows from which labels may be learned: crc32 of the id as text, modulo 4, is not 2."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 4 != 2, F.lit(False))


def whole_rows(df: DataFrame, carry: list[str] | None = None, **named: Column) -> DataFrame:
    """The rows (or the columns of them to carry) as one struct beside the named columns, so that no name can clash."""
    return df.select(F.struct(*[F.col(f"`{c}`") for c in carry or df.columns]).alias("__row"), *[c.alias(k) for k, c in named.items()])


def unpacked(df: DataFrame, columns: list[str], *more: str | Column) -> DataFrame:
    """The struct's columns again, with others beside them."""
    return df.select(*[F.col("__row").getField(c).alias(c) for c in columns], *more)


def text_slices(batch: pa.RecordBatch, column: int, most_chars: int = 1 << 21) -> Iterator[tuple[int, int]]:
    """Row ranges of a batch with a bounded amount of text, or one row."""
    sizes = np.cumsum(pc.fill_null(pc.binary_length(batch.column(column)), 0).to_numpy(zero_copy_only=False))
    at = 0
    while at < batch.num_rows:
        stop = max(at + 1, int(np.searchsorted(sizes, (sizes[at - 1] if at else 0) + most_chars, "right")))
        yield at, stop
        at = stop


def give_back() -> None:
    """Return freed memory to the system: a worker that waits for its next task holds what its last one used otherwise."""
    pa.default_memory_pool().release_unused()
    trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # of glibc
    if trim:
        trim(0)
