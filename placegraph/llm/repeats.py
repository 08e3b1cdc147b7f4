"""Removal of long repeated passages by common-prefix intervals of suffix arrays.

A byte goes if a string of ``LENGTH`` bytes that covers it also starts somewhere else,
judged on the input. The work is narrowed first: every such string holds at least one
*anchor*, a ``GRAM``-byte string chosen by winnowing, a rule that looks only at the string
itself, so that equal strings hold equal anchors.

* A string belongs to the one anchor that is its least, so the strings of a document are
  dealt to its anchors without overlap; the *surroundings* of an anchor are the bytes of its
  own strings.
* Anchors with equal surroundings are counted by digest. All bytes of surroundings that
  occur twice are repeated; no text is moved for them.
* Where one anchor has different surroundings, one text of each goes to a suffix array.
  Its adjacent common prefixes of ``LENGTH`` or more form intervals; a stack scan yields
  the interval tree, and the intervals whose occurrences differ in the byte to their left
  are the maximal repeats, reported with all their occurrences.
* An anchor with over ``SHARED`` different surroundings (a passage that very many documents
  share) is not put in one task: the strings over it are counted by digest instead, dealt
  by that digest. Both ways are exact. Hot keys of joins are looked up where the rows are.

Null and empty texts have no bytes. Texts shorter than ``LENGTH`` are left alone. Repeated
rows repeat each other. Matches do not cross documents.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.llm.common import by_bytes, discard, materialize, semi_join_salted
from placegraph.llm.shingles import BLOCK, mix, powers, prefix_hashes, window_hashes

LENGTH, GRAM = 200, 40
#: Different surroundings of one anchor that still go to one suffix array.
SHARED = 2000
#: Surroundings of one suffix array.
BATCH = 400
#: Slices of one part and strings of one bucket where strings are counted by digest.
PART_SLICES, BUCKET_STRINGS = 500, 50_000


def anchors(raw: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Of each winnowed gram of ``raw``: its hash, its place, and the first and last start of
    the strings of ``length`` bytes whose least gram it is (the last of equal ones)."""
    if len(raw) < length:
        none = np.zeros(0, np.int64)
        return np.zeros(0, np.uint64), none, none, none
    h = window_hashes(raw, gram)
    least = _window_minima(h, length - gram + 1)
    edges = np.flatnonzero(np.diff(least)) + 1
    first, last = np.concatenate([[0], edges]), np.concatenate([edges, [len(least)]]) - 1
    at = least[first]
    return h[at], at, first, last


def surroundings(raw: np.ndarray, length: int = LENGTH, gram: int = GRAM) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """``(anchor, digest of its surroundings, place)`` by blocks of ``BLOCK`` starts of strings,
    so that memory does not follow the text; a run cut by a block is two."""
    for low in range(0, len(raw) - length + 1, BLOCK):
        part = raw[low : low + BLOCK + length - 1]
        h, at, first, last = anchors(part, length, gram)
        high = last + length
        c = prefix_hashes(part)
        _, down = powers(len(part) + 1)
        s = mix((c[high] - c[first]) * down[first] ^ mix(((at - first) * 1024 + (high - first)).astype(np.uint64)))
        yield h, s, (first + low) * 1024 + (high - first)


def _window_minima(h: np.ndarray, width: int) -> np.ndarray:
    """Place of the rightmost least value of each window, by blocks of the window size: a
    window is the end of one block and the start of the next."""
    n = len(h)
    pad = -n % width
    value = np.concatenate([h, np.full(pad, np.uint64(0xFFFFFFFFFFFFFFFF))]).reshape(-1, width)
    place = np.arange(n + pad).reshape(-1, width)

    def running(v: np.ndarray, later_wins: bool) -> np.ndarray:
        low = np.minimum.accumulate(v, 1)
        # a new minimum is where the running value meets the value itself; for equal
        # values the rightmost place must win in either direction
        fresh = v == low
        if not later_wins:
            fresh[:, 1:] &= low[:, 1:] < low[:, :-1]
        at = np.where(fresh, np.arange(width), 0)
        return np.maximum.accumulate(at, 1)

    left = np.take_along_axis(place, running(value, True), 1).ravel()
    back = np.take_along_axis(place[:, ::-1], running(value[:, ::-1], False), 1)[:, ::-1].ravel()
    starts = np.arange(n - width + 1)
    a, b = back[starts], left[starts + width - 1]
    flat = value.ravel()
    return np.where(flat[b] <= flat[a], b, a)


def _bytes(text: str | None) -> np.ndarray:
    return np.frombuffer((text or "").encode("utf-8", "surrogatepass"), np.uint8)


def occurrences(rows: DataFrame, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """``anchor, s, place`` and the document ``(id, mark)`` of every winnowed gram of rows
    ``(id, mark, text)``. s is the digest of the surroundings; place is their first byte
    times 1024 plus their size."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (part for whole in batches for part in by_bytes(whole, 2)):
            out, which = [], []
            for i, t in enumerate(batch.column(2)):
                for found in surroundings(_bytes(t.as_py()), length, gram):
                    out.append(found)
                    which.append(np.full(len(found[0]), i))
            if out:
                take = pa.array(np.concatenate(which))
                a, s, place = (np.concatenate(x) for x in zip(*out, strict=True))
                yield pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(s.view(np.int64)), pa.array(place), batch.column(0).take(take), batch.column(1).take(take)], ["anchor", "s", "place", "id", "mark"])

    return rows.mapInArrow(run, "anchor bigint, s bigint, place bigint, id bigint, mark bigint")


def maximal_repeats(texts: list[bytes], length: int) -> list[tuple[int, list[tuple[int, int]]]]:
    """``(size, [(text, start)])`` of the maximal repeats of at least ``length`` bytes."""
    sizes = np.array([len(t) for t in texts])
    counts = np.maximum(sizes - length + 1, 0)
    if counts.sum() < 2:
        return []
    which = np.repeat(np.arange(len(texts)), counts)
    start = np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
    at = (np.cumsum(sizes) - sizes)[which] + start
    whole = np.frombuffer(b"".join(texts), np.uint8)
    c = prefix_hashes(whole)
    _, down = powers(len(whole) + 1)
    keys = mix((c[at + length] - c[at]) * down[at])
    order = np.argsort(keys, kind="stable")
    same = keys[order][1:] == keys[order][:-1]
    # suffixes whose first bytes have a hash of their own are in no interval
    order = np.sort(order[np.concatenate([[False], same]) | np.concatenate([same, [False]])])
    if not len(order):
        return []
    # the others in order of all that follows, with the true common prefixes
    which, start = which[order].tolist(), start[order].tolist()
    tails = [texts[i][k:] for i, k in zip(which, start, strict=True)]
    rank = sorted(range(len(tails)), key=tails.__getitem__)
    tails = [tails[r] for r in rank]
    which, start = [which[r] for r in rank], [start[r] for r in rank]
    order = range(len(tails))
    prefix = [_common(a, b) for a, b in zip(tails, tails[1:], strict=False)] + [0]
    # nothing is known of the byte before a text, so it differs from all others
    before = [texts[i][k - 1] if k else -1 - n for n, (i, k) in enumerate(zip(which, start, strict=True))]
    found: list[tuple[int, list[tuple[int, int]]]] = []
    # an entry is (common prefix, first suffix, bytes to the left or None if they differ)
    stack: list[list] = []
    for k in range(len(order)):
        first, left = k, before[k]
        height = prefix[k]
        while stack and stack[-1][0] > height:
            size, first, byte = stack.pop()
            byte = byte if byte == left else None
            if byte is None:
                found.append((size, [(which[j], start[j]) for j in order[first : k + 1]]))
            left = byte
        if height >= length:
            if stack and stack[-1][0] == height:
                stack[-1][2] = stack[-1][2] if stack[-1][2] == left else None
            else:
                stack.append([height, first, left])
        elif stack:
            stack.clear()
    return found


def _common(a: bytes, b: bytes) -> int:
    n = min(len(a), len(b))
    if a[:n] == b[:n]:
        return n
    x = np.frombuffer(a, np.uint8, n) != np.frombuffer(b, np.uint8, n)
    return int(x.argmax())


def _resolve(rows: list[tuple], length: int) -> list[tuple[int, int, int, int]]:
    """Repeated spans ``(id, mark, start, end)`` in rows ``(id, mark, low, text)``."""
    out = set()
    for size, places in maximal_repeats([r[3] for r in rows], length):
        for i, k in places:
            out.add((i, k, k + size))
    # an extent inside another of the same text adds nothing
    kept, top = [], (-1, -1)
    for i, a, b in sorted(out, key=lambda x: (x[0], x[1], -x[2])):
        if i != top[0] or b > top[1]:
            top = (i, b)
            kept.append((rows[i][0], rows[i][1], rows[i][2] + a, rows[i][2] + b))
    return kept


def spans(rows: DataFrame, base: DataFrame, length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """``id, mark, start, end`` of repeated bytes of rows ``(id, mark, text)``; spans overlap.
    ``base`` has the same texts under ``_id, _mark, _text``."""
    seen = materialize(occurrences(rows, length, gram), "repeats-anchors")
    shared = materialize(seen.groupBy("anchor").agg(F.count(F.lit(1)).alias("n")).where("n > 1"), "repeats-shared")
    # merge joins are asked for throughout: none of these sides is small at any real size
    held = materialize(semi_join_salted(seen, shared, ["anchor"], seen.count()), "repeats-held")
    discard(seen)
    discard(shared)
    alike = held.groupBy("anchor", "s").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("id", "mark", "place")).alias("one"))
    alike = materialize(alike, "repeats-alike")
    first, size = F.shiftright("place", 10).cast("int"), F.col("place").bitwiseAND(F.lit(1023)).cast("int")
    known = semi_join_salted(held, alike.where("n > 1").select("anchor", "s", "n"), ["anchor", "s"], held.count())
    known = materialize(known.select("id", "mark", first.alias("start"), (first + size).alias("end")), "repeats-known")
    discard(held)
    kinds = alike.groupBy("anchor").agg(F.count(F.lit(1)).alias("kinds")).where("kinds > 1")
    kinds = materialize(kinds, "repeats-kinds")
    few = alike.join(kinds.where(F.col("kinds") <= SHARED).select("anchor").hint("merge"), "anchor", "left_semi")
    many = semi_join_salted(alike, kinds.where(F.col("kinds") > SHARED), ["anchor"], alike.count(), "kinds")
    wanted = few.withColumn("many", F.lit(False)).unionByName(many.withColumn("many", F.lit(True)))
    slices = materialize(_slices(base, wanted.select("anchor", "many", "one.id", "one.mark", "one.place")), "repeats-slices")
    discard(alike)
    discard(kinds)
    found = slices.where("not many").repartition("anchor").sortWithinPartitions("anchor").mapInArrow(_arrays(length), "id bigint, mark bigint, start int, end int")
    return known.unionByName(found).unionByName(_counted(slices.where("many"), length))


def _arrays(length: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        last = None

        def flush() -> pa.RecordBatch:
            out = _resolve(held, length)
            columns = list(zip(*out, strict=True)) if out else [[]] * 4
            types = [pa.int64(), pa.int64(), pa.int32(), pa.int32()]
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], ["id", "mark", "start", "end"])

        for batch in batches:
            for row in zip(*(batch.column(c).to_pylist() for c in ("anchor", "id", "mark", "low", "bytes")), strict=True):
                if row[0] != last and len(held) >= BATCH:
                    yield flush()
                    held.clear()
                last = row[0]
                held.append(row[1:])
        if held:
            yield flush()

    return run


_PAIR = np.dtype([("a", "<u8"), ("b", "<u8")])


def _digests(raw: bytes, length: int) -> np.ndarray:
    return np.frombuffer(b"".join(xxhash.xxh3_128_digest(raw[k : k + length]) for k in range(len(raw) - length + 1)), _PAIR)


def _counted(slices: DataFrame, length: int) -> DataFrame:
    """Spans of the strings of surroundings that occur twice, counted by digest.

    Slices are dealt to parts. A part says which digests it holds, each once, packed by
    buckets; a bucket tells every part which of them are repeated there or elsewhere; the part
    then marks its slices. Digests travel, not strings, and no part or bucket is large.
    """
    n, strings = slices.agg(F.count(F.lit(1)), F.sum(F.octet_length("bytes") - (length - 1))).first()
    parts, buckets = -(-n // PART_SLICES) or 1, -(-(strings or 0) // BUCKET_STRINGS) or 1
    dealt = slices.select(F.pmod(F.xxhash64("anchor", "id", "mark", "low"), F.lit(parts)).cast("int").alias("part"), "id", "mark", "low", "bytes")

    def pack(table: pa.Table) -> pa.Table:
        held, count = np.unique(np.concatenate([_digests(raw, length) for raw in table["bytes"].to_pylist()]), return_counts=True)
        at = (held["a"] % np.uint64(buckets)).astype(np.int64)
        order = np.argsort(at, kind="stable")
        edges = np.flatnonzero(np.diff(at[order])) + 1
        groups = np.split(order, edges)
        columns = [[table["part"][0].as_py()] * len(groups), [int(at[g[0]]) for g in groups], [held[g].tobytes() for g in groups], [np.packbits(count[g] > 1).tobytes() for g in groups]]
        return pa.table([pa.array(c, t) for c, t in zip(columns, [pa.int32(), pa.int64(), pa.binary(), pa.binary()], strict=True)], ["part", "bucket", "held", "twice"])

    def meet(table: pa.Table) -> pa.Table:
        held = [np.frombuffer(x, _PAIR) for x in table["held"].to_pylist()]
        twice = [np.unpackbits(np.frombuffer(x, np.uint8), count=len(h)) for x, h in zip(table["twice"].to_pylist(), held, strict=True)]
        names, at = np.unique(np.concatenate(held), return_inverse=True)
        repeated = np.bincount(at, 1 + np.concatenate(twice), len(names)) > 1
        edges = np.cumsum([len(h) for h in held])[:-1]
        hits = [h[repeated[i]].tobytes() for h, i in zip(held, np.split(at, edges), strict=True)]
        return pa.table([table["part"], pa.array(hits, pa.binary())], ["part", "hits"])

    def mark(mine: pa.Table, told: pa.Table) -> pa.Table:
        hits = {x[k : k + 16] for x in told["hits"].to_pylist() for k in range(0, len(x), 16)}
        out = []
        for i, m, low, raw in zip(*(mine[c].to_pylist() for c in ("id", "mark", "low", "bytes")), strict=True):
            found = [k for k in range(len(raw) - length + 1) if xxhash.xxh3_128_digest(raw[k : k + length]) in hits]
            out += [(i, m, a, b) for a, b in _merged([(low + k, low + k + length) for k in found])]
        columns = list(zip(*out, strict=True)) if out else [[]] * 4
        types = [pa.int64(), pa.int64(), pa.int32(), pa.int32()]
        return pa.table([pa.array(c, t) for c, t in zip(columns, types, strict=True)], ["id", "mark", "start", "end"])

    packed = dealt.groupBy("part").applyInArrow(pack, "part int, bucket bigint, held binary, twice binary")
    hits = packed.groupBy("bucket").applyInArrow(meet, "part int, hits binary")
    return dealt.groupBy("part").cogroup(hits.groupBy("part")).applyInArrow(mark, "id bigint, mark bigint, start int, end int")


def _slices(base: DataFrame, wanted: DataFrame) -> DataFrame:
    """The surroundings, as bytes, that documents are asked for. ``base`` has ``_id``,
    ``_mark`` and ``_text``."""
    lists = wanted.groupBy(F.col("id").alias("_id"), F.col("mark").alias("_mark")).agg(F.collect_list(F.struct("anchor", "many", "place")).alias("_wanted"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (part for whole in batches for part in by_bytes(whole, 2)):
            out = []
            for i, m, t, asked in zip(*(batch.column(c) for c in ("_id", "_mark", "_text", "_wanted")), strict=True):
                raw = (t.as_py() or "").encode("utf-8", "surrogatepass")
                i, m = i.as_py(), m.as_py()
                for w in asked.as_py():
                    low, n = divmod(w["place"], 1024)
                    out.append((w["anchor"], w["many"], i, m, low, raw[low : low + n]))
            for at in range(0, len(out), 20_000):
                columns = zip(*out[at : at + 20_000], strict=True)
                types = [pa.int64(), pa.bool_(), pa.int64(), pa.int64(), pa.int32(), pa.binary()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, types, strict=True)], ["anchor", "many", "id", "mark", "low", "bytes"])

    return base.select("_id", "_mark", "_text").join(lists.hint("merge"), ["_id", "_mark"]).mapInArrow(run, "anchor bigint, many boolean, id bigint, mark bigint, low int, bytes binary")


def _merged(found: list) -> list[tuple[int, int]]:
    """Disjoint spans in order."""
    out: list[list[int]] = []
    for a, b in sorted(found):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def remove(df: DataFrame, keep: list[str], make, schema: str, id_col: str = "doc_id", text_col: str = "text", length: int = LENGTH, gram: int = GRAM) -> DataFrame:
    """``keep`` columns, of any names, with what ``make(raw, spans)`` tells of each text, by
    ``schema``. A mark tells texts of one id (or of none) apart; equal rows share it."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    identity = [F.coalesce(F.col(id_col).cast("bigint"), F.lit(0)).alias("_id"), F.xxhash64(F.col(id_col), text).alias("_mark"), F.col(text_col).alias("_text")]
    base = df.select(*(F.col(f"`{c}`").alias(f"_kept{i}") for i, c in enumerate(keep)), *identity)
    plain = base.select(F.col("_id").alias("id"), F.col("_mark").alias("mark"), F.col("_text").alias("text"))
    found = spans(plain, base, length, gram).groupBy("id", "mark").agg(F.collect_set(F.struct("start", "end")).alias("spans"))
    joined = base.join(found.toDF("_id", "_mark", "_spans").hint("merge"), ["_id", "_mark"], "left")
    names = [*keep, *(c.split()[0] for c in schema.split(", "))]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (part for whole in batches for part in by_bytes(whole, len(keep))):
            told = []
            for t, s in zip(batch.column("_text"), batch.column("_spans"), strict=True):
                raw = (t.as_py() or "").encode("utf-8", "surrogatepass")
                told.append(make(raw, _merged([(x["start"], x["end"]) for x in s.as_py() or ()])))
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], *(pa.array(c) for c in zip(*told, strict=True))], names)

    before = ", ".join(f"`{c}` {df.schema[c].dataType.simpleString()}" for c in keep)
    return joined.select(*(f"_kept{i}" for i in range(len(keep))), "_text", "_spans").mapInArrow(run, f"{before}, {schema}" if keep else schema)


def kept_bytes(raw: bytes, removed: list[tuple[int, int]]) -> bytes:
    at, out = 0, []
    for a, b in removed:
        out.append(raw[at:a])
        at = b
    return b"".join([*out, raw[at:]])


def digest(raw: bytes, removed: list[tuple[int, int]]) -> tuple[int, int, int, str]:
    return len(raw), sum(b - a for a, b in removed), len(removed), hashlib.sha256(kept_bytes(raw, removed)).hexdigest()


def kept_text(raw: bytes, removed: list[tuple[int, int]]) -> tuple[str]:
    """What is left as text; a character that was cut in two goes with its other half."""
    return (kept_bytes(raw, removed).decode("utf-8", "ignore"),)
