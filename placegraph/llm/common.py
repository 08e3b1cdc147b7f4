"""Helpers shared by the training-data operators."""

from __future__ import annotations

import atexit
import re
import tempfile
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared checkpoint folder; one of our own only where none is set and the
    session runs in one process (elsewhere a local folder would not be seen by executors)."""
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir")
    if not found:
        current = sc._jsc.sc().getCheckpointDir()
        if current.isEmpty():
            if not re.fullmatch(r"local(\[.*\])?", sc.master):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            sc.setCheckpointDir(tempfile.mkdtemp(prefix="pg-checkpoint-"))
            current = sc._jsc.sc().getCheckpointDir()
        found = current.get()
    return found.rstrip("/")


_WRITTEN: list[tuple[SparkSession, str]] = []
_CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


@contextmanager
def _own_shuffles(spark: SparkSession) -> Iterator[None]:
    """Shuffle files of what runs inside end with it (a setting of the session, put back)."""
    before = spark.conf.get(_CLEAN, "false")
    spark.conf.set(_CLEAN, "true")
    try:
        yield
    finally:
        spark.conf.set(_CLEAN, before)


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends there and
    a lost executor costs a re-read, not a recomputation."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    with _own_shuffles(spark):
        df.write.parquet(path)
    _WRITTEN.append((spark, path))
    out = spark.read.schema(df.schema).parquet(path)
    out._written_to = path
    return out


def by_bytes(batch: pa.RecordBatch, text: int, rows: int = 1000, size: int = 4 << 20) -> Iterator[pa.RecordBatch]:
    """Slices of a batch with at most ``rows`` rows and, beyond one row, ``size`` bytes of the
    text column: what a Python worker holds at once does not follow the batch."""
    column = batch.column(text)
    lengths = pa.compute.fill_null(pa.compute.binary_length(column), 0).to_numpy(zero_copy_only=False)
    first, held = 0, 0
    for i, n in enumerate(lengths):
        if i > first and (i - first >= rows or held + n > size):
            yield batch.slice(first, i - first)
            first, held = i, 0
        held += int(n)
    if first < batch.num_rows:
        yield batch.slice(first)


#: A key is hot from this share of all rows on, so there are at most so many hot keys.
HOT_SHARE = 4096


def semi_join_salted(rows: DataFrame, keys: DataFrame, on: list[str], total: int, count: str = "n") -> DataFrame:
    """Rows whose key is among ``keys``, which come with their number of rows. Keys with over
    1/``HOT_SHARE`` of all rows, of which there are at most ``HOT_SHARE``, are looked up
    where the rows are; the rest is a merge join in which no key is large."""
    hot = F.col(count) * HOT_SHARE > total
    listed = F.broadcast(keys.where(hot).select(*on))  # at most HOT_SHARE rows
    cold = rows.join(listed, on, "left_anti").join(keys.where(~hot).select(*on).hint("merge"), on, "left_semi")
    return rows.join(listed, on, "left_semi").unionByName(cold)


def discard(df: DataFrame) -> None:
    """Delete a table that ``materialize`` wrote and that nothing reads any more."""
    spark, path = df.sparkSession, df._written_to
    p = spark._jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
    _WRITTEN.remove((spark, path))


def drop_materialized() -> None:
    """Delete every table that ``materialize`` wrote (call when results are stored)."""
    while _WRITTEN:
        spark, path = _WRITTEN.pop()
        try:
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
        except Exception:  # the session or its gateway may be gone already
            return


atexit.register(drop_materialized)


def with_text(df: DataFrame, keep: list[str], text_col: str) -> tuple[DataFrame, int]:
    """``keep`` columns by place, whatever their names, and the text beside them unless it is
    one of them; its place."""
    kept = [F.col(f"`{c}`").alias(f"_kept{i}") for i, c in enumerate(keep)]
    if text_col in keep:
        return df.select(*kept), keep.index(text_col)
    return df.select(*kept, F.col(text_col).alias("_text")), len(keep)


def schema_of(df: DataFrame, columns: list[str]) -> list[str]:
    return [f"`{c}` {df.schema[c].dataType.simpleString()}" for c in columns]


def row_key(id_col: str, text_col: str) -> Column:
    """64-bit identity of a document row; repeated equal rows share it by design."""
    return F.xxhash64(F.col(id_col), F.coalesce(F.col(text_col), F.lit("")))


def text_key(text: Column) -> list[Column]:
    """128 bits that stand for a whole text: two independent 64-bit hashes."""
    return [F.xxhash64(text), F.xxhash64(F.lit("second"), text, F.length(text))]


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))
