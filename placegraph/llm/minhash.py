"""Near-duplicate groups by min-max hashing.

Under each permutation both the least and the greatest value of a shingle set are kept,
so ``HASHES`` evaluations give twice as many signature values. Bands of ``BAND`` values
name the buckets. Documents with equal sets form a class and only its first goes on.

Candidates are linear in the bucket sizes: first each member is held against the first of
its bucket, estimated by signature and confirmed on the full sets, and what links is
contracted to components. Then, in buckets that still hold several components, members of
different components are held against each other: by a join where the bucket is small;
what larger buckets hold together is gathered to clusters and compared on the full sets in
tiles of bounded size. Pairs that end in one component need no test, so no link between
components is lost. A pair at the threshold shares no bucket with
probability (1 - t^BAND)^bands, 3e-6 at 0.8.

Null and empty texts have an empty set and link with nothing. Rows of one id are one
document. Rows with a null id stay alone, with a null component, and are kept.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from placegraph.llm.common import by_bytes, materialize
from placegraph.llm.components import connected_components
from placegraph.llm.shingles import shingle_set

HASHES, BAND = 80, 5
#: Members up to which a bucket's components are compared by a join; members of a tile.
JOINED, TILE = 8, 256

_RANDOM = np.random.default_rng(20_240_229)
_MULTIPLY = _RANDOM.integers(0, 1 << 63, HASHES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_ADD = _RANDOM.integers(0, 1 << 63, HASHES, dtype=np.uint64)


def signature(shingles: np.ndarray) -> np.ndarray:
    """Least and greatest value under each permutation, side by side."""
    low, high = np.full(HASHES, np.uint64(0xFFFFFFFFFFFFFFFF)), np.zeros(HASHES, np.uint64)
    for at in range(0, len(shingles), 512):
        x = shingles[at : at + 512, None] * _MULTIPLY + _ADD
        np.minimum(low, x.min(0), out=low)
        np.maximum(high, x.max(0), out=high)
    return np.stack([low, high], 1).ravel()


def _bands(values: np.ndarray) -> np.ndarray:
    rows = np.ascontiguousarray(values.reshape(-1, BAND)).view(np.uint8).reshape(len(values) // BAND, -1)
    return np.array([xxhash.xxh3_64_intdigest(r.tobytes(), seed=i) for i, r in enumerate(rows)], np.uint64).view(np.int64)


def signatures(df: DataFrame, words: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, n, s1, s2, bands, brief``: set size, 128-bit name of the set, band keys, and a
    byte of each signature value for estimates."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in by_bytes(whole, 1):
                n, s1, s2, bands, brief = [], [], [], [], []
                for t in batch.column(1):
                    s = shingle_set(t.as_py(), words)
                    digest = xxhash.xxh3_128_intdigest(s.tobytes())
                    n.append(len(s))
                    s1.append((digest >> 64) - (1 << 63))
                    s2.append((digest & 0xFFFFFFFFFFFFFFFF) - (1 << 63))
                    values = signature(s) if len(s) else None
                    bands.append(_bands(values) if len(s) else [])
                    brief.append((values >> np.uint64(29)).astype(np.uint8).view(np.int8) if len(s) else [])
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(s1, pa.int64()), pa.array(s2, pa.int64()), pa.array(bands, pa.list_(pa.int64())), pa.array(brief, pa.list_(pa.int8()))], ["id", "n", "s1", "s2", "bands", "brief"])

    return df.select(F.col(id_col).cast("bigint").alias("id"), F.col(text_col).alias("text")).mapInArrow(run, "id bigint, n bigint, s1 bigint, s2 bigint, bands array<bigint>, brief array<tinyint>")


def shingle_sets(df: DataFrame, words: int, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for whole in batches:
            for batch in by_bytes(whole, 1):
                sets = [shingle_set(t.as_py(), words).view(np.int64) for t in batch.column(1)]
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sets, pa.list_(pa.int64()))], ["id", "shingles"])

    return df.select(F.col(id_col).cast("bigint").alias("id"), F.col(text_col).alias("text")).mapInArrow(run, "id bigint, shingles array<bigint>")


def _could_reach(na: Column, nb: Column, percent: int) -> Column:
    return 100 * F.least(na, nb) >= percent * F.greatest(na, nb)


def _slack(percent: int) -> int:
    """Signature values out of 2 * HASHES that a pair at the threshold agrees in, less six
    standard deviations."""
    t = percent / 100
    return int(2 * HASHES * t - 6 * (2 * HASHES * t * (1 - t)) ** 0.5)


def _likely(pairs: DataFrame, briefs: DataFrame, percent: int) -> DataFrame:
    a, b = briefs.toDF("a", "brief_a"), briefs.toDF("b", "brief_b")
    agree = F.size(F.filter(F.zip_with("brief_a", "brief_b", lambda x, y: x == y), lambda e: e))
    return pairs.join(a, "a").join(b, "b").where(agree >= _slack(percent)).select("a", "b")


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    a, b = sets.toDF("a", "set_a"), sets.toDF("b", "set_b")
    both = F.size(F.array_intersect("set_a", "set_b"))
    joined = pairs.join(a, "a").join(b, "b").select("a", "b", both.alias("both"), (F.size("set_a") + F.size("set_b")).alias("sum"))
    return joined.where(100 * F.col("both") >= percent * (F.col("sum") - F.col("both"))).select("a", "b")


def _across_small(members: DataFrame, percent: int) -> DataFrame:
    """Pairs of one small bucket, of different components, that no tile compares.
    ``members``: key, id, n, component, cluster."""
    a, b = (members.toDF("key", *(f"{c}{x}" for c in ("id", "n", "component", "cluster"))) for x in "ab")
    apart = (F.col("ida") < F.col("idb")) & (F.col("componenta") != F.col("componentb")) & ~F.coalesce(F.col("clustera") == F.col("clusterb"), F.lit(False))
    joined = a.join(b, "key").where(apart & _could_reach(F.col("na"), F.col("nb"), percent))
    return joined.select(F.col("ida").alias("a"), F.col("idb").alias("b")).distinct()


def _across_tiles(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links between the components of a cluster, compared exactly on the full sets, tile by
    tile. A tile gives a spanning forest of its links, so its output is linear in its
    members. ``members``: id, component, cluster, size (of the cluster)."""
    tiles = F.ceil(F.col("size") / TILE).cast("int")
    rows = members.join(sets, "id").withColumn("tile", F.pmod(F.xxhash64("id"), tiles).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), tiles - 1)))
    tiled = rows.select("cluster", F.least("tile", "other").alias("t1"), F.greatest("tile", "other").alias("t2"), "id", "component", "shingles")

    def compare(rows: pd.DataFrame) -> pd.DataFrame:
        rows = rows.sort_values("id").reset_index(drop=True)
        ids, sets_ = rows["id"].to_numpy(), [np.asarray(s, np.int64) for s in rows["shingles"]]
        sizes = np.array([len(s) for s in sets_])
        starts = np.concatenate([[0], np.cumsum(sizes)[:-1]])
        names, at = np.unique(np.concatenate(sets_), return_inverse=True)
        parent = pd.factorize(rows["component"])[0]
        out = []
        for i in range(len(ids) - 1):
            if (parent == parent[i]).all():
                continue
            held = np.zeros(len(names), np.int64)
            held[at[starts[i] : starts[i] + sizes[i]]] = 1
            both = np.add.reduceat(held[at], starts)
            linked = 100 * both >= percent * (sizes + sizes[i] - both)
            for j in np.flatnonzero(linked & (parent != parent[i])):
                if parent[j] != parent[i]:
                    out.append((ids[i], ids[j]))
                    parent[parent == parent[j]] = parent[i]
        return pd.DataFrame({"a": [x for x, _ in out], "b": [y for _, y in out]}, dtype=np.int64)

    return tiled.groupBy("cluster", "t1", "t2").applyInPandas(compare, "a bigint, b bigint")


def groups(df: DataFrame, words: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, n_shingles, component_id, kept`` for every row of ``df``."""
    signed = materialize(signatures(df, words, id_col, text_col), "minhash-signed")
    usable = signed.where("n > 0 and id is not null")
    names = usable.groupBy("s1", "s2").agg(F.min("id").alias("first"))
    names = materialize(names, "minhash-classes")
    firsts = usable.join(names.select(F.col("first").alias("id"), "s1", "s2"), ["id", "s1", "s2"], "left_semi").select("id", "n", "bands", "brief")
    firsts = materialize(firsts, "minhash-firsts")
    placed = firsts.select("id", "n", F.explode("bands").alias("key"))
    buckets = placed.groupBy("key").agg(F.count(F.lit(1)).alias("size"), F.min(F.struct("id", "n")).alias("pivot")).where("size > 1")
    # written first: Spark can then split a hot bucket in the join
    buckets = materialize(buckets, "minhash-buckets")
    shared = materialize(placed.join(buckets, "key").select("key", "id", "n", "size", F.col("pivot.id").alias("pivot"), F.col("pivot.n").alias("pivot_n")), "minhash-shared")
    briefs = firsts.select("id", "brief")
    star = shared.where((F.col("id") != F.col("pivot")) & _could_reach(F.col("n"), F.col("pivot_n"), percent)).select(F.col("pivot").alias("a"), F.col("id").alias("b")).distinct()
    star = materialize(_likely(star, briefs, percent), "minhash-star")
    texts = df.select(F.col(id_col).cast("bigint").alias("id"), F.col(text_col).alias("text"))

    # the full sets of all that may still be compared; the merge join is asked for because
    # the ids are too many to broadcast at any real size
    wanted = star.select(F.col("a").alias("id")).union(star.select("b")).union(shared.where("size > 2").select("id")).distinct()
    sets = materialize(shingle_sets(texts.join(wanted.hint("merge"), "id", "left_semi"), words, "id"), "minhash-sets")
    links = materialize(_confirmed(star, sets, percent), "minhash-links")
    component = connected_components(links)
    placed_in = shared.join(component.select(F.col("node").alias("id"), "component"), "id", "left").withColumn("component", F.coalesce("component", "id"))
    mixed = placed_in.groupBy("key").agg(F.min("component").alias("low"), F.max("component").alias("high")).where("low <> high").select("key")
    mixed = materialize(mixed, "minhash-mixed")
    # all members were held against the pivot, so a bucket of two is done
    open_ = materialize(placed_in.where("size > 2").join(mixed, "key").select("key", "id", "pivot", "n", "size", "component"), "minhash-open")
    # what large mixed buckets hold together is compared once, whatever the number of buckets
    cluster = connected_components(open_.where(F.col("size") > JOINED).select(F.col("pivot").alias("a"), F.col("id").alias("b"))).toDF("id", "cluster")
    small = open_.where(F.col("size") <= JOINED).join(cluster, "id", "left").select("key", "id", "n", "component", "cluster")
    rest = materialize(_likely(_across_small(small, percent).join(star, ["a", "b"], "left_anti"), briefs, percent), "minhash-rest")
    sized = materialize(cluster.groupBy("cluster").agg(F.count(F.lit(1)).alias("size")), "minhash-sizes")
    members = cluster.join(component.select(F.col("node").alias("id"), "component"), "id", "left").withColumn("component", F.coalesce("component", "id")).join(sized, "cluster")
    tiled = _across_tiles(members.select("id", "component", "cluster", "size"), sets, percent)
    more = materialize(_confirmed(rest, sets, percent).unionByName(tiled), "minhash-more")
    if not more.isEmpty():
        component = connected_components(links.unionByName(more))
    rows = signed.select("id", "n", "s1", "s2").join(names, ["s1", "s2"], "left").join(component.select(F.col("node").alias("first"), "component"), "first", "left")
    group = F.when((F.col("n") == 0) | F.col("id").isNull(), F.col("id")).otherwise(F.coalesce("component", "first"))
    # one id with several texts may stand in several classes: it belongs to the least
    out = rows.select(F.col("id"), F.col("n").alias("n_shingles"), group.alias("component_id"))
    return out.select(F.col("id").alias(id_col), "n_shingles", "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"))
