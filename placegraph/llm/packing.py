"""Conflict-constrained best-fit packing of documents into fixed windows.

Documents are cut into pieces of at most ``capacity`` units; a full piece is a bin of its
own. The others go, longest first, into the open bin with the least residual that still
holds them and with which they do not conflict: a bin takes no two documents of one
duplicate cluster, and no more than ``per_source`` of one source. Open bins are kept in
order of residual; when the tightest is in conflict the search goes on to its successor
until a compatible bin is found, and only then is a new bin opened.

Work is dealt by a hash of row and place, so hot sources, clusters and repeated rows spread
evenly, and each task packs one group of bounded size. Null and empty texts take no room and get no
bin. Repeated rows are packed once each (apart, as they form one cluster).
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from placegraph.llm.common import text_key

#: Units of a bin, documents of a packing group, items of one source in a bin.
CAPACITY, GROUP_ROWS, PER_SOURCE = 8192, 4000, 3


class Packer:
    """Best fit over bins that carry a cluster set and per-source bitmaps.

    ``sources[b]`` holds one bitmap for each level: bit s of level k is set once the bin
    has more than k items of source s. Bins of equal residual share a list; an integer
    whose bit r says that residual r has bins gives the successor in one step.
    """

    def __init__(self, capacity: int, per_source: int = PER_SOURCE):
        self.capacity, self.per_source = capacity, per_source
        self.at: dict[int, list[int]] = {}
        self.present = 0
        self.residual: list[int] = []
        self.clusters: list[int] = []
        self.sources: list[list[int]] = []

    def compatible(self, b: int, cluster: int, source: int) -> bool:
        return not (self.clusters[b] >> cluster & 1 or self.sources[b][-1] >> source & 1)

    def place(self, size: int, cluster: int, source: int) -> int:
        r = size
        while rest := self.present >> r:
            r += (rest & -rest).bit_length() - 1
            bins = self.at[r]
            for k in range(len(bins)):
                if self.compatible(bins[k], cluster, source):
                    b = bins.pop(k)
                    if not bins:
                        self.present &= ~(1 << r)
                    self._add(b, r - size, cluster, source)
                    return b
            r += 1
        self.residual.append(self.capacity)
        self.clusters.append(0)
        self.sources.append([0] * self.per_source)
        self._add(len(self.residual) - 1, self.capacity - size, cluster, source)
        return len(self.residual) - 1

    def _add(self, b: int, left: int, cluster: int, source: int) -> None:
        self.residual[b] = left
        self.clusters[b] |= 1 << cluster
        levels = self.sources[b]
        for k in range(self.per_source):
            if not levels[k] >> source & 1:
                levels[k] |= 1 << source
                break
        if left > 0:
            self.at.setdefault(left, []).append(b)
            self.present |= 1 << left


def pack_group(sizes, clusters, sources, capacity: int, per_source: int = PER_SOURCE):
    """``(item, piece, start, length, bin, slot)`` for one group; clusters and sources are
    any hashable values, null sources never conflict."""
    packer = Packer(capacity, per_source)
    counts: dict = {}
    for c in clusters:
        counts[c] = counts.get(c, 0) + 1
    names = {s: i for i, s in enumerate(dict.fromkeys(s for s in sources if s is not None))}
    # bit 0 is never set, for what cannot conflict: clusters of one, unknown sources
    bit = {c: i + 1 for i, c in enumerate(c for c, k in counts.items() if k > 1)}
    out, n_full, used = [], 0, {}
    pieces = []
    for i, size in enumerate(sizes):
        full, rest = divmod(int(size), capacity)
        for p in range(full):
            out.append((i, p, p * capacity, capacity, -1 - n_full, 0))
            n_full += 1
        if rest:
            pieces.append((rest, i, full))
    pieces.sort(key=lambda x: (-x[0], x[1]))
    for rest, i, p in pieces:
        c = bit.get(clusters[i])
        s = names.get(sources[i])
        b = _place(packer, rest, c, s)
        used[b] = used.get(b, -1) + 1
        out.append((i, p, p * capacity, rest, b, used[b]))
    return [(i, p, at, n, b if b >= 0 else len(packer.residual) - 1 - b, slot) for i, p, at, n, b, slot in out]


def _place(packer: Packer, size: int, cluster: int | None, source: int | None) -> int:
    b = packer.place(size, 0 if cluster is None else cluster, 0 if source is None else source + 1)
    if cluster is None:
        packer.clusters[b] &= ~1
    if source is None:
        packer.sources[b] = [level & ~1 for level in packer.sources[b]]
    return b


def pack(df: DataFrame, capacity: int = CAPACITY, per_source: int = PER_SOURCE, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", size: Column | None = None) -> DataFrame:
    """One row per piece: ``id, piece, start, length, bin_id, slot, cluster, source``."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    alike = F.regexp_replace(F.lower(text), r"\s+", " ")
    items = df.select(F.col(id_col).alias("id"), F.col(source_col).cast("string").alias("source"), F.coalesce(size if size is not None else F.octet_length(text), F.lit(0)).cast("bigint").alias("size"), text_key(alike)[0].alias("cluster"))
    # the place in the input (the same whenever a task of a file scan is run again) deals equal
    # rows apart, else a row repeated without end would fill one group
    items = items.where("size > 0").withColumn("deal", F.xxhash64("id", "cluster", F.monotonically_increasing_id()))
    # the number of groups follows the rows: a count over one narrow column
    groups = max(1, -(-df.select(id_col).count() // GROUP_ROWS))
    dealt = items.withColumn("group", F.pmod("deal", F.lit(groups)).cast("int")).repartition(min(groups, 100_000), "group")
    id_type = df.schema[id_col].dataType.simpleString()
    schema = f"id {id_type}, piece int, start bigint, length bigint, bin_id string, slot int, cluster bigint, source string"

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        group, held = None, []
        for batch in batches:
            marks = batch.column("group").to_numpy()
            edges = [0, *(np.flatnonzero(np.diff(marks)) + 1), len(marks)]
            for a, b in zip(edges, edges[1:], strict=False):
                if b > a:
                    if group is not None and marks[a] != group:
                        yield from _packed(group, held, capacity, per_source)
                        held = []
                    group = marks[a]
                    held.append(batch.slice(a, b - a))
        if held:
            yield from _packed(group, held, capacity, per_source)

    packed = dealt.sortWithinPartitions("group", "deal", "size").mapInArrow(run, schema)
    return packed.withColumnRenamed("id", id_col)


def _packed(group, held: list[pa.RecordBatch], capacity: int, per_source: int) -> Iterator[pa.RecordBatch]:
    rows = pa.Table.from_batches(held).combine_chunks()
    clusters = rows["cluster"].to_pylist()
    sources = rows["source"].to_pylist()
    out = pack_group(rows["size"].to_pylist(), clusters, sources, capacity, per_source)
    if not out:
        return
    item, piece, start, length, bins, slot = zip(*out, strict=True)
    at = pa.array(item, pa.int64())
    columns = [rows["id"].combine_chunks().take(at) if isinstance(rows["id"], pa.ChunkedArray) else rows["id"].take(at), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array([f"{group}-{b}" for b in bins]), pa.array(slot, pa.int32()), pa.array([clusters[i] for i in item], pa.int64()), pa.array([sources[i] for i in item], pa.string())]
    columns = [c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c for c in columns]
    names = ["id", "piece", "start", "length", "bin_id", "slot", "cluster", "source"]
    for batch in pa.Table.from_arrays(columns, names).to_batches(20_000):
        yield batch
