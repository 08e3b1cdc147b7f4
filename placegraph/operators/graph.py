"""Connected components of an edge table by contraction."""

from __future__ import annotations

import atexit
import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_WRITTEN: list[tuple[SparkSession, str]] = []


def shared_folder(spark: SparkSession) -> str:
    """The cluster's checkpoint folder; one of our own only where none is set and the session
    runs in one process (elsewhere executors would not see it)."""
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir")
    if not found:
        current = sc._jsc.sc().getCheckpointDir()
        if current.isEmpty():
            if not re.fullmatch(r"local(\[.*\])?", sc.master):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            sc.setCheckpointDir(tempfile.mkdtemp(prefix="placegraph-"))
            current = sc._jsc.sc().getCheckpointDir()
        found = current.get()
    return found.rstrip("/")


def cut(df: DataFrame) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: what is used several times is
    computed once, and a lost executor costs a re-read."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    _WRITTEN.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


def spread(df: DataFrame, *keys: str) -> DataFrame:
    """``df`` dealt to all cores: a short file is read by one task, which would go on alone."""
    spark = df.sparkSession
    return df.repartition(max(int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism), *keys)


def drop_written() -> None:
    """Delete every table that ``cut`` wrote (call when results are stored)."""
    while _WRITTEN:
        spark, path = _WRITTEN.pop()
        try:
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
        except Exception:  # the session or its gateway may be gone already
            return


atexit.register(drop_written)


def components(edges: DataFrame) -> DataFrame:
    """``node, component`` of undirected ``(a, b)``; the component is its least node.

    Each round renames every node to the least of its neighbourhood and keeps the edges
    between different names; composing the rounds gives the component.
    """
    edges = cut(edges.where("a <> b").select("a", "b").distinct())
    levels = []
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        names = cut(both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("low")).select("node", F.least("node", "low").alias("name")))
        levels.append(names)
        renamed = edges.join(names.toDF("a", "na"), "a").join(names.toDF("b", "nb"), "b").where("na <> nb")
        edges = cut(renamed.select(F.least("na", "nb").alias("a"), F.greatest("na", "nb").alias("b")).distinct())
        if edges.isEmpty():
            break
    out = levels.pop().withColumnRenamed("name", "component")
    while levels:
        later = out.select(F.col("node").alias("name"), "component")
        out = levels.pop().join(later, "name", "left").select("node", F.coalesce("component", "name").alias("component"))
    return out
