"""Connected components of an edge table by repeated contraction."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.llm.common import materialize


#: Edges that one task finishes; rounds shrink any larger table to this.
FINISHED = 100_000


def _finished(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Least node of the component of every node of at most ``FINISHED`` edges."""
    up: dict[int, int] = {}

    def root(x: int) -> int:
        while up[x] != x:
            up[x] = x = up[up[x]]
        return x

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            up.setdefault(a, a), up.setdefault(b, b)
            x, y = root(a), root(b)
            up[max(x, y)] = min(x, y)
    if up:
        yield pa.RecordBatch.from_arrays([pa.array(list(up), pa.int64()), pa.array([root(x) for x in up], pa.int64())], ["node", "name"])


def connected_components(edges: DataFrame) -> DataFrame:
    """``node, component`` for every node of ``(a, b)``; the component is its least node.

    In a round each node is renamed to the least node of its closed neighbourhood and the
    edges follow; the names of the rounds are then composed from the last to the first.
    The least node of a component keeps its name, so it names the component in the end.
    Once few edges are left, one task finishes them. Only their number comes to the driver.
    """
    levels = []
    edges = materialize(edges.where("a <> b").select("a", "b").distinct(), "cc-edges")
    while edges.count() > FINISHED:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        named = both.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("low")).select("node", F.least("node", "low").alias("name"))
        named = materialize(named, "cc-names")
        levels.append(named)
        left = named.select(F.col("node").alias("a"), F.col("name").alias("na"))
        right = named.select(F.col("node").alias("b"), F.col("name").alias("nb"))
        renamed = edges.join(left, "a").join(right, "b").where("na <> nb")
        edges = materialize(renamed.select(F.least("na", "nb").alias("a"), F.greatest("na", "nb").alias("b")).distinct(), "cc-edges")
    levels.append(materialize(edges.coalesce(1).mapInArrow(_finished, "node bigint, name bigint"), "cc-names"))
    out = levels.pop().withColumnRenamed("name", "component")
    while levels:
        later = out.select(F.col("node").alias("name"), "component")
        out = levels.pop().join(later, "name", "left").select("node", F.coalesce("component", "name").alias("component"))
    return materialize(out, "cc-components")
