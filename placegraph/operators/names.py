"""Similar names around shared anchors, compared once a pair by cells instead of once an anchor.

Two members of one anchor are within twice the threshold of each other. Cells are as high as
that, so a pair meets in one pair of cells; the anchors that reach both cells come along with
their coordinates, and no table of near pairs is shuffled. In a pair of cells each two different
names are compared once: letters in common bound the edits from below (bits and counts of bits),
what is left is measured bit-parallel, 64 letters of a name in one machine word.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from placegraph.functions import geo, text

#: Names of a block on either side, pairs of members expanded at once, letters counted exactly.
ROWS, COLUMNS, CHUNK, LETTERS = 512, 2048, 1 << 19, 256
WORD = 64
PAIRS = "head bigint, tail bigint, anchor bigint, edits int, longest int, h_lat double, h_lon double, t_lat double, t_lon double"
COUNTS = "reached int, n bigint"


def _bits(held: np.ndarray) -> np.ndarray:
    """Rows of booleans as rows of 64-bit words."""
    out = np.zeros((held.shape[0], max(1, -(-held.shape[1] // 64)) * 8), np.uint8)
    packed = np.packbits(held, axis=1, bitorder="little")
    out[:, : packed.shape[1]] = packed
    return out.view(np.uint64)


class Names:
    """Different names of one side, long ones first."""

    def __init__(self, names: list[str], sets: list[list[str]] | None):
        self.names, self.sets = names, sets
        self.size = np.array([len(n) for n in names], np.int32)
        self.codes = np.zeros((len(names), int(self.size.max(initial=0))), np.int32)
        for k, n in enumerate(names):
            self.codes[k, : len(n)] = np.frombuffer(n.encode("utf-32-le", "surrogatepass"), np.uint32)
        if sets is not None:
            self.weight = np.array([len(s) for s in sets], np.int32)

    def letters(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Row, letter and occurrence of the letter in its name, of all letters of all names."""
        row = np.repeat(np.arange(len(self.names)), self.size)
        held = np.arange(self.codes.shape[1], dtype=np.int32) < self.size[:, None]
        both = np.sort((row << 21) | self.codes[held])
        at = np.arange(len(both))
        first = np.append(True, both[1:] != both[:-1])[: len(both)]
        return row, both & ((1 << 21) - 1), at - np.maximum.accumulate(np.where(first, at, 0))


def _common_words(sides: list[Names]) -> list[tuple[np.ndarray, np.ndarray]]:
    """Bits of the words of each side; no word is without a bit."""
    at: dict = {}
    for s in sides:
        for one in s.sets:
            for x in one:
                at.setdefault(x, len(at))
    out = []
    for s in sides:
        held = np.zeros((len(s.sets), max(1, len(at))), bool)
        for k, one in enumerate(s.sets):
            held[k, [at[x] for x in one]] = True
        out.append((_bits(held), np.zeros(len(s.sets), np.int32)))
    return out


def _common_letters(sides: list[Names], most: int) -> list[tuple[np.ndarray, np.ndarray]]:
    """Bits of the letters of each side, every occurrence in a name by itself, and by name the
    number of those without a bit; only those beyond the ``most`` frequent ones have none."""
    listed = [s.letters() for s in sides]
    row, code, times = (np.concatenate([x[k] for x in listed]) for k in range(3))
    known, deep = np.zeros(int(code.max(initial=0)) + 1, np.int64), int(times.max(initial=0)) + 1
    known[code] = 1
    item = (np.cumsum(known) - 1)[code] * deep + times
    if int(known.sum()) * deep > 1 << 22:
        item = np.unique(item, return_inverse=True)[1]
    count = np.bincount(item)
    ranked = np.argsort(-count, kind="stable")[:most]
    ranked = ranked[count[ranked] > 0]
    bit = np.full(len(count), -1)
    bit[ranked] = np.arange(len(ranked))
    at, out, lo = bit[item], [], 0
    for s, (r, *_) in zip(sides, listed):
        mine = at[lo : lo + len(r)]
        lo += len(r)
        held = np.zeros((len(s.names), max(1, len(ranked))), bool)
        held[r[mine >= 0], mine[mine >= 0]] = True
        out.append((_bits(held), np.bincount(r[mine < 0], minlength=len(s.names)).astype(np.int32)))
    return out


def _common(sides: list[Names]) -> list[tuple[np.ndarray, np.ndarray]]:
    """What two names may have in common, as bits of each side, and numbers of what has none."""
    return _common_letters(sides, LETTERS) if sides[0].sets is None else _common_words(sides)


def _shared(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    out = np.zeros((len(a), len(b)), np.int32 if a.shape[1] > 255 else np.int16)
    for w in range(a.shape[1]):
        out += np.bitwise_count(a[:, None, w] & b[None, :, w])
    return out


def _edits_long(a: Names, i: np.ndarray, b: Names, j: np.ndarray) -> np.ndarray:
    """Edits by whole rows of the table, for names of which both exceed a machine word."""
    out = np.empty(len(i), np.int32)
    for lo in range(0, len(i), 4096):
        x, y = i[lo : lo + 4096], j[lo : lo + 4096]
        n, m = a.size[x], b.size[y]
        step = np.arange(int(n.max()) + 1, dtype=np.int32)
        row = np.tile(step, (len(x), 1))
        done = row[np.arange(len(x)), n].copy()
        letters = a.codes[x][:, : len(step) - 1]
        for t in range(int(m.max())):
            best = np.minimum(row[:, 1:] + 1, row[:, :-1] + (letters != b.codes[y, t][:, None]))
            new = np.concatenate([np.full((len(x), 1), t + 1, np.int32), best], axis=1)
            row = np.minimum.accumulate(new - step, axis=1) + step
            ended = m == t + 1
            done[ended] = row[ended, n[ended]]
        out[lo : lo + 4096] = done
    return out


def _edits(a: Names, i: np.ndarray, b: Names, j: np.ndarray, first: int) -> np.ndarray:
    """Edits between names ``i`` of ``a`` (a block from ``first``) and ``j`` of ``b``."""
    out = np.empty(len(i), np.int32)
    fits = a.size[i] <= WORD
    if not fits.all():
        turned = ~fits & (b.size[j] <= WORD)
        for x in np.unique(j[turned] // ROWS):
            some = np.flatnonzero(turned & (j // ROWS == x))
            some = some[np.argsort(-a.size[i[some]], kind="stable")]
            out[some] = _edits(b, j[some], a, i[some], x * ROWS)
        both = ~fits & ~turned
        if both.any():
            out[both] = _edits_long(a, i[both], b, j[both])
        if fits.any():
            out[fits] = _edits(a, i[fits], b, j[fits], first)
        return out
    block = slice(first, first + ROWS)
    letters = np.unique(a.codes[block])
    known = np.searchsorted(letters, a.codes[block])
    table = np.zeros((len(known), len(letters) + 1), np.uint64)
    for t in range(min(known.shape[1], WORD)):
        rows = np.flatnonzero(a.size[block] > t)
        table[rows, known[rows, t]] |= np.uint64(1 << t)
    wanted, back = np.unique(j, return_inverse=True)
    said = np.searchsorted(letters, b.codes[wanted])
    said = np.where(np.append(letters, -1)[said] == b.codes[wanted], said, len(letters))
    width = table.shape[1]
    flat, base = table.ravel(), (i - first) * width
    n, m = a.size[i], b.size[j]
    one = np.uint64(1)
    last = np.maximum(n - 1, 0).astype(np.uint64)
    plus, minus = np.full(len(i), ~np.uint64(0)), np.zeros(len(i), np.uint64)
    score = n.copy()
    left = -m  # ascending: the pairs come by falling length of the second name
    for t in range(int(m.max(initial=0))):
        k = int(np.searchsorted(left, -t, "left"))  # pairs whose second name is longer than t
        p, q, r = plus[:k], minus[:k], last[:k]
        eq = flat[base[:k] + said[back[:k], t]]
        v = eq | q
        h = (((eq & p) + p) ^ p) | eq
        up, down = q | ~(h | p), p & h
        score[:k] += ((up >> r) & one).astype(np.int32) - ((down >> r) & one).astype(np.int32)
        up = (up << one) | one
        plus[:k] = (down << one) | ~(v | up)
        minus[:k] = up & v
    out[:] = np.where(n == 0, m, score)
    return out


def similar(a: Names, b: Names, same: bool, percent: int) -> Iterator[tuple[np.ndarray, ...]]:
    """``i, j, edits, longest`` of similar names; once each pair if both sides are the ``same``."""
    sets = a.sets is not None
    (bits_a, rest_a), (bits_b, rest_b) = (_common([a]) * 2) if same else _common([a, b])
    for x in range(0, len(a.names), ROWS):
        for y in range(x // COLUMNS * COLUMNS if same else 0, len(b.names), COLUMNS):
            p, q = slice(x, x + ROWS), slice(y, y + COLUMNS)
            common = _shared(bits_b[q], bits_a[p])
            if sets:
                union = a.weight[p][None, :] + b.weight[q][:, None] - common
                with np.errstate(invalid="ignore", divide="ignore"):
                    keep = np.where(union == 0, 1.0, common / union) * 100 >= percent - 1e-9
            else:
                common = common + np.minimum(rest_b[q][:, None], rest_a[p][None, :])
                longest = np.maximum(b.size[q][:, None], a.size[p][None, :])
                keep = common >= longest - (100 - percent) * longest // 100
            j, i = np.nonzero(keep)
            i, j = i + x, j + y
            if same:
                once = i <= j
                i, j = i[once], j[once]
            if not len(i):
                continue
            longest = np.maximum(a.size[i], b.size[j])
            if sets:
                yield i, j, np.zeros(len(i), np.int32), longest
                continue
            edits = _edits(a, i, b, j, x)
            keep = edits <= (100 - percent) * longest // 100
            yield i[keep], j[keep], edits[keep], longest[keep]


def metres(metric: str, a: np.ndarray, b: np.ndarray, c: np.ndarray, d: np.ndarray) -> np.ndarray:
    """``geo.METRICS`` on arrays."""
    if metric == "haversine":
        a, b, c, d = (np.radians(x) for x in (a, b, c, d))
        up, along = np.sin((c - a) / 2), np.sin((d - b) / 2)
        return 2 * geo.EARTH_M * np.arcsin(np.sqrt(np.minimum(1.0, up * up + np.cos(a) * np.cos(c) * along * along)))
    up, along = c - a, d - b
    if metric == "euclidean_degrees":
        return np.sqrt(up * up + along * along)
    along = along * np.cos(np.radians((a + c) / 2))
    return geo.DEGREE_M * np.sqrt(up * up + along * along)


def _near(metric: str, d_th: float, ids, lat, lon, a_ids, a_lat, a_lon) -> np.ndarray:
    """Whether each member is within ``d_th`` of each anchor, as bits."""
    out = []
    for lo in range(0, len(ids), 1024):
        s = slice(lo, lo + 1024)
        if metric == "haversine":
            spot = lambda u, v: np.stack([np.cos(u) * np.cos(v), np.cos(u) * np.sin(v), np.sin(u)], 1)
            far = 1 - spot(np.radians(lat[s]), np.radians(lon[s])) @ spot(np.radians(a_lat), np.radians(a_lon)).T
            at = 1 - np.cos(min(d_th / geo.EARTH_M, np.pi))
            held = far <= at
            # the product has about sixteen digits of one: what is near the border is measured
            i, j = np.nonzero(np.abs(far - at) <= at * 1e-4 + 1e-14)
            held[i, j] = metres(metric, lat[s][i], lon[s][i], a_lat[j], a_lon[j]) <= d_th
        else:
            held = metres(metric, lat[s][:, None], lon[s][:, None], a_lat[None, :], a_lon[None, :]) <= d_th
        held &= ids[s][:, None] != a_ids[None, :]
        out.append(_bits(held))
    return np.concatenate(out) if out else np.zeros((0, 1), np.uint64)


def _least(a: np.ndarray, i: np.ndarray, b: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Position of the first bit that two rows share, -1 where there is none."""
    out, open_ = np.full(len(i), -1, np.int64), np.arange(len(i))
    for w in range(a.shape[1]):
        both = a[i[open_], w] & b[j[open_], w]
        hit = both != 0
        found = both[hit]
        out[open_[hit]] = np.bitwise_count((found & (~found + np.uint64(1))) - np.uint64(1)).astype(np.int64) + 64 * w
        open_ = open_[~hit]
        if not len(open_):
            break
    return out


class _Side:
    """Members of a cell ordered by name: ``start`` and ``count`` by different name."""

    def __init__(self, rows: pa.Table):
        names = rows.column("name").to_pylist()
        order = sorted(range(len(names)), key=lambda k: (-len(names[k]), names[k]))
        self.rows = rows = rows.take(pa.array(order, pa.int64()))
        names = [names[k] for k in order]
        first = [k for k in range(len(names)) if k == 0 or names[k] != names[k - 1]]
        self.ids, self.lat, self.lon = (rows.column(c).to_numpy() for c in ("id", "lat", "lon"))
        self.start = np.array(first, np.int64)
        self.count = np.diff(np.append(self.start, len(names)))
        sets = rows.column("words").take(pa.array(first, pa.int64())).to_pylist() if "words" in rows.column_names else None
        self.names = Names([names[k] for k in first], sets)


class _Met:
    """Members and anchors of a pair of cells; ``a`` and ``b`` hold the members with names."""

    def __init__(self, rows: pa.Table, metric: str, d_th: float):
        kind = rows.column("side").to_numpy()
        one = lambda k: rows.filter(pa.array(kind == k))
        self.spots, first, second = one(2).sort_by("id"), one(0), one(1)
        named = lambda x: x.filter(pc.is_valid(x.column("name")))
        # in a cell with itself, all members are on the first side
        self.own = rows.column("x")[0] == rows.column("y")[0] and rows.column("i")[0] == rows.column("j")[0]
        self.same = self.own and not second.num_rows
        self.empty = not self.spots.num_rows or not first.num_rows or not (self.same or second.num_rows)
        if self.empty:
            return
        self.a = _Side(named(first))
        self.b = self.a if self.same else _Side(named(second))
        self.nameless = first.filter(pc.is_null(first.column("name")))
        self.metric, self.d_th = metric, d_th
        self.a_ids, self.a_lat, self.a_lon = (self.spots.column(c).to_numpy() for c in ("id", "lat", "lon"))
        self.near_a = self.near(self.a.ids, self.a.lat, self.a.lon)
        self.near_b = self.near_a if self.same else self.near(self.b.ids, self.b.lat, self.b.lon)

    def near(self, ids, lat, lon) -> np.ndarray:
        return _near(self.metric, self.d_th, ids, lat, lon, self.a_ids, self.a_lat, self.a_lon)

    def similar(self, percent: int) -> Iterator[tuple[np.ndarray, ...]]:
        """``i, j, least, edits, longest`` of members with similar names that share an anchor."""
        a, b = self.a, self.b
        for u, v, edits, longest in similar(a.names, b.names, self.same, percent):
            wide = b.count[v]
            ends = np.cumsum(a.count[u] * wide)
            for lo in range(0, int(ends[-1]) if len(ends) else 0, CHUNK):
                at = np.arange(lo, min(lo + CHUNK, int(ends[-1])))
                k = np.searchsorted(ends, at, "right")
                at = at - (ends[k] - a.count[u[k]] * wide[k])
                i, j = a.start[u[k]] + at // wide[k], b.start[v[k]] + at % wide[k]
                good = a.ids[i] != b.ids[j]
                if self.same:
                    good &= (u[k] != v[k]) | (i < j)
                i, j, k = i[good], j[good], k[good]
                least = _least(self.near_a, i, self.near_b, j)
                good = least >= 0
                if good.any():
                    yield i[good], j[good], least[good], edits[k[good]], longest[k[good]]

    def close(self, near: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Members and anchors whose bit is set."""
        step = max(1, CHUNK // max(1, len(self.a_ids)))
        for lo in range(0, len(near), step):
            i, j = np.nonzero(np.unpackbits(near[lo : lo + step].view(np.uint8), axis=1, bitorder="little"))
            if len(i):
                yield i + lo, j


def _compare(percent: int, metric: str, d_th: float, counted: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met = _Met(pa.Table.from_batches(list(batches)), metric, d_th)
        if met.empty:
            return
        a, b = met.a, met.b
        for i, j, least, edits, longest in met.similar(percent):
            if counted:
                size = np.maximum(longest, 1)
                reached, n = np.unique(100 * (size - edits) // size, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(reached.astype(np.int32)), pa.array(n.astype(np.int64))], names=["reached", "n"])
                continue
            first = a.ids[i] > b.ids[j]
            pick = lambda x, y: (np.where(first, x[i], y[j]), np.where(first, y[j], x[i]))
            (head, tail), (hy, ty), (hx, tx) = pick(a.ids, b.ids), pick(a.lat, b.lat), pick(a.lon, b.lon)
            columns = [head, tail, met.a_ids[least], edits.astype(np.int32), longest.astype(np.int32), hy, hx, ty, tx]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], names=[c.split()[0] for c in PAIRS.split(", ")])

    # the type hints tell Spark to pass a group as batches
    run.__annotations__ = {"batches": Iterator[pa.RecordBatch], "return": Iterator[pa.RecordBatch]}
    return run


def _candidates(percent: int, metric: str, d_th: float, opened, scored):
    """Near pairs and similar names of a group, given to ``scored(heads, tails, i, j, metres)``
    with what ``opened`` makes of a table of places."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met = _Met(pa.Table.from_batches(list(batches)), metric, d_th)
        if met.empty:
            return
        a, b = met.a, met.b
        if met.own:
            tails = opened(met.spots)
            other = met.nameless
            sides = [(a.rows, met.near_a, a.lat, a.lon)]
            if other.num_rows:
                ids, lat, lon = (other.column(c).to_numpy() for c in ("id", "lat", "lon"))
                sides.append((other, met.near(ids, lat, lon), lat, lon))
            for rows, near, lat, lon in sides:
                heads = opened(rows)
                for i, j in met.close(near):
                    yield from scored(heads, tails, i, j, metres(metric, lat[i], lon[i], met.a_lat[j], met.a_lon[j]))
        places, held = None, []
        for i, j, *_ in met.similar(percent):
            held.append((i, j))
            if sum(len(x) for x, _ in held) >= CHUNK:
                places = places or [opened(a.rows), None if met.same else opened(b.rows)]
                yield from named(met, places, held, scored)
                held = []
        if held:
            yield from named(met, places or [opened(a.rows), None if met.same else opened(b.rows)], held, scored)

    def named(met, places, held, scored):
        a, b = met.a, met.b
        left, right = places[0], places[0] if met.same else places[1]
        i, j = (np.concatenate(x) for x in zip(*held))
        gap = metres(metric, a.lat[i], a.lon[i], b.lat[j], b.lon[j])
        first = a.ids[i] > b.ids[j]
        if first.any():
            yield from scored(left, right, i[first], j[first], gap[first])
        if not first.all():
            yield from scored(right, left, j[~first], i[~first], gap[~first])

    run.__annotations__ = {"batches": Iterator[pa.RecordBatch], "return": Iterator[pa.RecordBatch]}
    return run


def _dealt(members: DataFrame, anchors: DataFrame, d_th: float, metric: str, sim: str, tile: int, carried: tuple[str, ...] = ()) -> DataFrame:
    """Members and anchors under the pairs of cells (and tiles) in which they meet. What is
    ``carried`` comes along, that of an anchor only where a cell meets itself; members without
    a name are left out unless something is."""
    reach = d_th * 1.02 if metric == "euclidean" else d_th if metric == "haversine" else d_th * geo.DEGREE_M * 1.02
    wide, narrow = geo.Grid(2 * reach, 1.0), geo.Grid(reach, 2.0)  # the same cells
    lat, lon = F.col("lat"), F.col("lon")
    usable = lat.between(-90, 90) & lon.between(-180, 180)
    words = {"jaccard": text.words, "jaccard_qgram": text.qgrams}
    said = [F.array_distinct(words[sim](F.col("name"))).alias("words")] if sim != "edit" else []
    named = F.coalesce("name", F.lit("")) if said else F.col("name")
    m = members.where(usable).select(F.col("place_id").alias("id"), "lat", "lon", named.alias("name"), *said, *carried)
    m = (m if carried else m.where("name is not null")).withColumn("cell", wide.cell(lat, lon))
    sized = m.groupBy("cell").agg(F.ceil(F.count(F.lit(1)) / tile).cast("int").alias("tiles"))
    other = sized.toDF("other", "others")
    m = m.join(sized, "cell").withColumn("mine", F.pmod(F.col("id"), F.col("tiles")).cast("int"))
    m = m.withColumn("other", F.explode(F.array_union(F.array("cell"), wide.cover(lat, lon)))).join(other, "other")
    m = m.withColumn("k", F.explode(F.expr("sequence(0, others - 1)")))
    m = m.where(F.col("name").isNotNull() | ((F.col("cell") == F.col("other")) & (F.col("mine") == F.col("k")))) if carried else m
    low = (F.col("cell") < F.col("other")) | ((F.col("cell") == F.col("other")) & (F.col("mine") <= F.col("k")))
    ends = [F.least("cell", "other").alias("x"), F.greatest("cell", "other").alias("y"), F.when(low, F.col("mine")).otherwise(F.col("k")).alias("i"), F.when(low, F.col("k")).otherwise(F.col("mine")).alias("j")]
    m = m.select(*ends, F.when(low, 0).otherwise(1).alias("side"), "id", "lat", "lon", "name", *(["words"] if said else []), *carried)
    a = anchors.where(usable).select(F.col("place_id").alias("id"), "lat", "lon", F.array_distinct(narrow.cover(lat, lon)).alias("cells"), *carried)
    a = a.withColumn("x", F.explode("cells")).withColumn("y", F.explode(F.filter("cells", lambda c: c >= F.col("x"))))
    a = a.join(sized.toDF("x", "nx"), "x").join(sized.toDF("y", "ny"), "y")
    a = a.withColumn("i", F.explode(F.expr("sequence(0, nx - 1)"))).withColumn("j", F.explode(F.expr("sequence(if(x = y, i, 0), ny - 1)")))
    empty = [F.lit("").alias("name"), *([F.array().cast("array<string>").alias("words")] if said else [])]
    own = (F.col("x") == F.col("y")) & (F.col("i") == F.col("j"))
    a = a.select("x", "y", "i", "j", F.lit(2).alias("side"), "id", "lat", "lon", *empty, *(F.when(own, F.col(c)).alias(c) for c in carried))
    return m.unionByName(a)


def _met(rows: DataFrame):
    """Groups of ``_dealt``. Few bytes make many pairs: partitions are not merged by their bytes."""
    sc = rows.sparkSession.sparkContext
    n = max(int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions")), 8 * sc.defaultParallelism)
    return rows.repartition(n, "x", "y", "i", "j").groupBy("x", "y", "i", "j")


def around_anchors(members: DataFrame, anchors: DataFrame, d_th: float, metric: str, sim: str = "edit", sim_percent: int = 60, tile: int = 16384, counted: bool = False) -> DataFrame:
    """Pairs of members that share an anchor and have similar names, each once, head the larger
    id, with the least shared anchor (``PAIRS``); if ``counted``, numbers of pairs by the whole
    percent of similarity that they reach (``COUNTS``). Cells of more than ``tile`` members are
    dealt to tiles."""
    rows = _dealt(members, anchors, d_th, metric, sim, tile)
    return _met(rows).applyInArrow(_compare(sim_percent, metric, d_th, counted), COUNTS if counted else PAIRS)


def scored_candidates(members: DataFrame, anchors: DataFrame, d_th: float, metric: str, sim_percent: int, carried: tuple[str, ...], opened, scored, schema: str, tile: int = 16384) -> DataFrame:
    """What ``scored`` makes of all candidate pairs, near ones and similar names alike, where
    they arise: no table of pairs is shuffled. ``carried`` columns of places go to ``opened``."""
    rows = _dealt(members, anchors, d_th, metric, "edit", tile, carried)
    return _met(rows).applyInArrow(_candidates(sim_percent, metric, d_th, opened, scored), schema)
