"""Splits, corruptions, repeated runs and sweeps."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from placegraph.operators.graph import cut

#: Hex digits of a digest by which ranks are dealt.
DIGITS = 3


def _draw(seed: int, *columns: str) -> Column:
    return F.md5(F.concat_ws("/", F.lit(str(seed)), *(F.col(c).cast("string") for c in columns)).cast("binary"))


def digest_ranked(df: DataFrame, by: str, seed: int, key: tuple[str, ...]) -> DataFrame:
    """Add ``_r``, the rank of a row in its class by digest (ties by key), and ``_n``, the rows
    of the class. Ranks are taken within the ``DIGITS`` first hex digits of the digest and
    shifted by the rows before them, so no task sorts a class."""
    rows = df.withColumn("_d", _draw(seed, *key)).withColumn("_b", F.substring("_d", 1, DIGITS))
    counts = rows.groupBy(by, "_b").agg(F.count(F.lit(1)).alias("_k"))  # at most 16^DIGITS rows a class
    upto = Window.partitionBy(by).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    before = counts.select(by, "_b", F.coalesce(F.sum("_k").over(upto), F.lit(0)).alias("_before"), F.sum("_k").over(Window.partitionBy(by)).alias("_n"))
    local = F.row_number().over(Window.partitionBy(by, "_b").orderBy("_d", *key))
    ranked = rows.withColumn("_local", local).join(before.withColumnRenamed(by, "_by"), F.expr(f"_by <=> `{by}`") & (rows["_b"] == before["_b"])).drop(before["_b"])
    return ranked.withColumn("_r", F.col("_before") + F.col("_local")).drop("_by", "_b", "_d", "_local", "_before")


def stratified_split(df: DataFrame, by: str = "relation", fractions: tuple[float, float, float] = (0.5, 0.2, 0.3), seed: int = 1, key: tuple[str, ...] = ("head", "tail")) -> DataFrame:
    """Add ``split`` (train, valid, test) with the same proportions in every class.

    Exact: rows of a class are ranked by a digest. The cut is on (2 rank - 1) / (2 n). Where all
    ranks of a digest bucket fall into one split, the bucket gives it; only rows of the buckets
    that a cut goes through are ranked one by one. ``df`` is read three times.
    """
    train, valid = round(1000 * fractions[0]), round(1000 * (fractions[0] + fractions[1]))

    def split(rank: Column) -> Column:
        at = 1000 * (2 * rank - 1)
        return F.when(at < train * 2 * F.col("_n"), "train").when(at < valid * 2 * F.col("_n"), "valid").otherwise("test")

    rows = df.withColumn("_b", F.substring(_draw(seed, *key), 1, DIGITS))
    counts = rows.groupBy(F.col(by).alias("_by"), F.col("_b").alias("_at")).agg(F.count(F.lit(1)).alias("_k"))  # at most 16^DIGITS rows a class
    counts = counts.withColumn("_before", F.coalesce(F.sum("_k").over(Window.partitionBy("_by").orderBy("_at").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    counts = counts.withColumn("_n", F.sum("_k").over(Window.partitionBy("_by")))
    low, high = split(F.col("_before") + 1), split(F.col("_before") + F.col("_k"))
    counts = cut(counts.withColumn("split", F.when(low == high, low)))
    whole, parted = counts.where("split is not null").select("_by", "_at", "split"), counts.where("split is null").drop("split", "_k")
    same = F.expr(f"_by <=> `{by}` and _at = _b")
    sure = rows.join(F.broadcast(whole), same).select(*df.columns, "split")
    rest = rows.join(F.broadcast(parted), same).withColumn("_d", _draw(seed, *key))
    rank = F.row_number().over(Window.partitionBy(by, "_b").orderBy("_d", *key))
    return sure.unionByName(rest.withColumn("split", split(F.col("_before") + rank)).select(*df.columns, "split"))


def sample_negatives(df: DataFrame, label: str, k: int, seed: int = 1, key: str = "place_id") -> DataFrame:
    """All positives and ``k`` negatives for each, without replacement, by digest rank."""
    wanted = df.agg(F.count_if(F.col(label) == 1).alias("_pos"))  # one row
    ranked = digest_ranked(df, label, seed, (key,)).crossJoin(F.broadcast(wanted))
    return ranked.where((F.col(label) == 1) | (F.col("_r") <= k * F.col("_pos"))).drop("_r", "_n", "_pos")


def corrupt_relation(df: DataFrame, n: int, relations: list[str], seed: int = 1) -> DataFrame:
    """``n`` wrong relations of each positive, picked by digest: ``head, relation, tail, label``."""
    wrong = F.filter(F.array(*(F.lit(r) for r in relations)), lambda r: r != F.col("relation"))
    keyed = F.transform(wrong, lambda r: F.struct(F.md5(F.concat_ws("/", F.lit(str(seed)), F.col("head").cast("string"), F.col("tail").cast("string"), r).cast("binary")).alias("d"), r.alias("r")))
    picked = F.transform(F.slice(F.array_sort(keyed), 1, n), lambda x: x["r"])
    negative = df.select("head", F.explode(picked).alias("relation"), "tail", F.lit(0).alias("label"))
    return df.select("head", "relation", "tail", F.lit(1).alias("label")).unionByName(negative)


def labelled(candidates: DataFrame, truth: DataFrame) -> DataFrame:
    """Candidates with their true relation, ``unknown`` where none holds."""
    joined = candidates.join(truth, ["head", "tail"], "left")
    return joined.withColumn("relation", F.coalesce("relation", F.lit("unknown")))


def labeller(relations: list[str], regions=None):
    """``labelled`` for ``names.scored_candidates``: rows ``head, tail, relation, region`` of heads in
    ``regions``. Places have ``id``, ``region`` and the ``to`` and ``code`` of their true edges, a
    code being the position of a relation from 1, 0 that of one not among ``relations``."""
    names = pa.array([None, *relations])
    unknown = relations.index("unknown") + 1

    def scored(heads: pa.Table, tails: pa.Table, i: np.ndarray, j: np.ndarray, metres: np.ndarray) -> Iterator[pa.RecordBatch]:
        region = heads.column("region").combine_chunks()
        if regions is not None:
            kept = pc.is_in(region, pa.array(regions, region.type)).to_numpy(zero_copy_only=False)[i]
            i, j = i[kept], j[kept]
        if not len(i):
            return
        ids, n = tails.column("id").to_numpy(), tails.num_rows
        to, code = heads.column("to").combine_chunks(), heads.column("code").combine_chunks()
        row = pc.list_parent_indices(to).to_numpy(zero_copy_only=False)
        to, code = (pc.list_flatten(x).to_numpy(zero_copy_only=False) for x in (to, code))
        order = np.argsort(ids, kind="stable")
        at = order[np.minimum(np.searchsorted(ids, to, sorter=order), n - 1)]
        here = ids[at] == to
        key, code = row[here] * n + at[here], code[here]
        order = np.argsort(key, kind="stable")
        key, code = key[order], code[order]
        # a pair has a row for each of its true edges, or one where there is none
        first = np.searchsorted(key, i * n + j)
        times = np.searchsorted(key, i * n + j, "right") - first
        row = np.repeat(np.arange(len(i)), np.maximum(times, 1))
        true = first[row] + np.arange(len(row)) - np.searchsorted(row, row)
        said = np.full(len(row), unknown)
        some = times[row] > 0
        said[some] = code[true[some]]
        i, j = i[row], j[row]
        yield pa.RecordBatch.from_arrays([pa.array(heads.column("id").to_numpy()[i]), pa.array(ids[j]), names.take(pa.array(said)), region.take(pa.array(i))], names=["head", "tail", "relation", "region"])

    return scored
