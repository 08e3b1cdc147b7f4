"""Exact top-k inner-product search by a Voronoi partition.

Equal vectors are first merged: of a vector only its ``k + 1`` smallest ids can ever be
reported. The distinct vectors are dealt to the cells of pivots, a bounded sample of
vectors that grows with the root of their number. Each cell is summed up by its radius r
around its pivot p, which bounds every score of a query q in it: q.x <= q.p + |q| r. Every
query is first solved in its own cell; its k-th score there is the bar, and the query is
then sent only to cells whose bound reaches the bar, where it is solved exactly. Data and
queries of a cell are each cut into blocks by their counted numbers and every block of data
meets every block of queries, so no task holds more than one block of either.

Null vectors and vectors with null or non-finite components take no part. Vectors of
differing lengths are compared as if padded with zeros. A table without queries or
candidates gives no rows. A row is known by id and vector: rows with the same two count
once, and an id with several vectors is a query and a candidate once for each.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import isqrt

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from placegraph.llm.common import materialize

#: Vectors of a block of data, queries of a block of queries.
BLOCK_ROWS, QUERY_ROWS = 4096, 4096


def pivots_of(n: int) -> int:
    """Pivots for n vectors: they and their summaries are all that the driver sees."""
    return max(1, isqrt(n) // 4)


def quantized(df: DataFrame, id_col: str = "vec_id", vector_col: str = "embedding", levels: int = 256) -> DataFrame:
    """``id, v``: floor(levels * x) of every component of the usable vectors."""
    whole = F.transform(F.col(vector_col), lambda x: F.floor(x.cast("double") * levels))
    fine = F.forall(F.col(vector_col), lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x.cast("double")) < float("inf")))
    rows = df.where(F.col(vector_col).isNotNull() & F.col(id_col).isNotNull() & fine)
    return rows.select(F.col(id_col).cast("bigint").alias("id"), whole.cast("array<bigint>").alias("v"))


def _matrix(vectors: pd.Series, width: int) -> np.ndarray:
    out = np.zeros((len(vectors), width))
    for i, v in enumerate(vectors):
        out[i, : len(v)] = v
    return out


def _best(scores: np.ndarray, ids: np.ndarray, k: int) -> list[tuple[list[int], list[int]]]:
    """Of each row the k highest scores, ties to the smaller id (ids may repeat rows)."""
    out = []
    for row in scores:
        if len(row) > 4 * k:
            bar = np.partition(row, len(row) - k)[len(row) - k]
            at = np.flatnonzero(row >= bar)
        else:
            at = np.arange(len(row))
        at = at[np.lexsort((ids[at], -row[at]))[:k]]
        out.append((row[at].astype(np.int64).tolist(), ids[at].tolist()))
    return out


def top_k(rows: DataFrame, is_query: Column, k: int = 5) -> DataFrame:
    """``query_id, rank, id, score`` for rows ``(id, v)``; a row is no candidate of its own."""
    spark = rows.sparkSession
    marked = rows.withColumn("q", is_query)
    # smallest ids of each distinct vector; the rank is limited in each task before the shuffle
    least = F.dense_rank().over(Window.partitionBy("v", "q").orderBy("id"))
    few = marked.withColumn("r", least).where(F.col("r") <= k + 1)
    distinct = few.groupBy("v").agg(F.slice(F.array_sort(F.collect_set("id")), 1, k + 1).alias("ids"), F.max("q").alias("q"))
    # a number of its own for each vector, fixed by the write; an id may stand with several
    distinct = materialize(distinct.withColumn("key", F.monotonically_increasing_id()), "knn-distinct")
    n, width = distinct.agg(F.count(F.lit(1)), F.max(F.size("v"))).first()
    if not n:
        return rows.select(F.col("id").alias("query_id"), F.lit(1).alias("rank"), "id", F.lit(0).cast("bigint").alias("score")).limit(0)
    sample = distinct.orderBy(F.xxhash64("v"), "v").select("v").limit(pivots_of(n)).collect()  # as many as the root of n
    pivots = np.zeros((len(sample), width))
    for i, r in enumerate(sample):
        pivots[i, : len(r[0])] = r[0]
    held = spark.sparkContext.broadcast(pivots)
    half = (pivots**2).sum(1) / 2

    def assign(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            x = _matrix(b.v, width)
            near = np.argmin(half - x @ held.value.T, 1)
            gap = np.sqrt(((x - held.value[near]) ** 2).sum(1))
            yield b.assign(cell=near.astype(np.int32), gap=gap)

    dealt = materialize(distinct.mapInPandas(assign, "v array<bigint>, ids array<bigint>, q boolean, key bigint, cell int, gap double"), "knn-cells")
    summary = {r["cell"]: (r["radius"], r["n"]) for r in dealt.groupBy("cell").agg(F.max("gap").alias("radius"), F.count(F.lit(1)).alias("n")).collect()}  # a row a cell
    radius = np.full(len(pivots), -np.inf)
    for c, (r, _) in summary.items():
        radius[c] = r
    cells = spark.createDataFrame([(c, max(1, -(-m // BLOCK_ROWS))) for c, (_, m) in sorted(summary.items())], "cell int, parts int")
    cells = F.broadcast(cells)  # a row a cell
    data = dealt.join(cells, "cell").withColumn("block", F.pmod(F.xxhash64("key"), "parts").cast("int")).select("cell", "block", "v", "ids")
    # all rows of a queried vector get its answers, so a vector is asked once
    asked = materialize(dealt.where("q").select(F.col("key").alias("query"), "v", "cell"), "knn-asked")

    def solve(key, mine: pd.DataFrame, theirs: pd.DataFrame) -> pd.DataFrame:
        if mine.empty or theirs.empty:
            return pd.DataFrame({"query": pd.Series(dtype="int64"), "scores": pd.Series(dtype=object), "found": pd.Series(dtype=object)})
        lengths = theirs.ids.map(len).to_numpy()
        ids = np.concatenate(theirs.ids.to_numpy())
        at = np.repeat(np.arange(len(theirs)), lengths)
        x = _matrix(theirs.v, width)
        parts = []
        for s in range(0, len(mine), 256):
            some = mine.iloc[s : s + 256]
            scores = _matrix(some.v, width) @ x.T
            best = _best(scores[:, at], ids, k + 1)
            parts.append(pd.DataFrame({"query": some["query"].to_numpy(), "scores": [b[0] for b in best], "found": [b[1] for b in best]}))
        return pd.concat(parts)

    def solved(wanted: DataFrame) -> DataFrame:
        """``wanted`` is a written table of queries by cell."""
        # a row a cell: blocks of queries; data goes to each of its cell's
        batches = wanted.groupBy("cell").agg(F.ceil(F.count(F.lit(1)) / QUERY_ROWS).cast("int").alias("batches"))
        batches = F.broadcast(batches)
        spread = wanted.join(cells, "cell").join(batches, "cell").withColumn("batch", F.pmod(F.xxhash64("query"), "batches").cast("int"))
        spread = spread.withColumn("block", F.explode(F.sequence(F.lit(0), F.col("parts") - 1))).select("cell", "block", "batch", "query", "v")
        copied = data.join(batches, "cell").withColumn("batch", F.explode(F.sequence(F.lit(0), F.col("batches") - 1))).select("cell", "block", "batch", "v", "ids")
        on = ["cell", "block", "batch"]
        return spread.groupBy(*on).cogroup(copied.groupBy(*on)).applyInPandas(solve, "query bigint, scores array<bigint>, found array<bigint>")

    def flat(found: DataFrame) -> DataFrame:
        each = found.select("query", F.explode(F.arrays_zip("scores", "found")).alias("x"))
        return each.select("query", F.col("x.scores").alias("score"), F.col("x.found").alias("id"))

    def best(found: DataFrame) -> DataFrame:
        order = Window.partitionBy("query").orderBy(F.col("score").desc(), "id")
        return found.withColumn("r", F.row_number().over(order)).where(F.col("r") <= k + 1).drop("r")

    own = materialize(best(flat(solved(asked))), "knn-own")
    bar = own.groupBy("query").agg(F.when(F.count(F.lit(1)) > k, F.min("score")).alias("bar"))

    def reach(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            x = _matrix(b.v, width)
            # the small slack covers rounding of the root; scores themselves are exact integers
            top = x @ held.value.T + np.sqrt((x**2).sum(1))[:, None] * radius[None, :] * (1 + 1e-9) + 1e-6
            bars = b.bar.astype(float).fillna(-np.inf).to_numpy()
            top[np.arange(len(b)), b.cell.to_numpy()] = -np.inf
            hit = (top >= bars[:, None]) & np.isfinite(top)
            q, c = np.nonzero(hit)
            yield pd.DataFrame({"query": b["query"].to_numpy()[q], "v": b.v.to_numpy()[q], "cell": c.astype(np.int32)})

    others = asked.join(bar, "query", "left").mapInPandas(reach, "query bigint, v array<bigint>, cell int")
    others = materialize(others, "knn-others")
    answers = best(own.unionByName(flat(solved(others))))
    answers = answers.groupBy("query").agg(F.array_sort(F.collect_list(F.struct((-F.col("score")).alias("less"), "id"))).alias("best"))
    # back to every query row of the vector, less the row itself
    rows_of = marked.where("q").select(F.col("id").alias("query_id"), "v").distinct().join(asked.select("query", "v"), "v").join(answers, "query")
    own_score = F.aggregate("v", F.lit(0).cast("bigint"), lambda a, x: a + x * x)
    own_place = F.array_position("best", F.struct((-own_score).alias("less"), F.col("query_id").alias("id")))
    rows_of = rows_of.withColumn("_own", own_place)
    kept = F.slice(F.filter("best", lambda _, i: i + 1 != F.col("_own")), 1, k)
    out = rows_of.select("query_id", F.posexplode(kept).alias("pos", "x"))
    return out.select("query_id", (F.col("pos") + 1).cast("int").alias("rank"), F.col("x.id").alias("id"), (-F.col("x.less")).cast("bigint").alias("score"))
