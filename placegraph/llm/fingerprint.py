"""Document fingerprints: a threshold-scaled sketch of word shingles.

Every shingle hash below a fixed fraction of the hash range is retained, so sketches of
parts merge by union and the containment of one document in a far longer one is
estimated without bias. The ``FLOOR`` smallest hashes are retained of every document as
well: in a long one they lie below the fraction anyway, a short one would have no hash at
all without them. Two sketches are compared in the range in which both are complete. Only
DataFrame functions are used.

Null and empty texts have the empty sketch; two empty sketches are alike (1.0), an empty
and a non-empty one are not (0.0). A short text may own no hash below the threshold of a
long one: its containment is then unknown (null), not 0. Fewer words than a shingle holds form one shingle.
"""

from __future__ import annotations

from math import isqrt

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

WORDS = 5
#: One hash in so many is retained.
SCALE = 8
#: Smallest hashes that every document keeps.
FLOOR = 24
#: Documents aimed at in one bucket of the successor search, and the most quantiles by which
#: buckets are cut: the driver holds them, and beyond them buckets grow and are sorted on disk.
BUCKET_ROWS, MOST_BUCKETS = 1000, 1 << 16

_LOWEST = -(1 << 63)
THRESHOLD = _LOWEST + (1 << 64) // SCALE


def bound(value: Column, body) -> Column:
    """``body(value)`` with ``value`` computed once: inside a lambda an expression would
    otherwise be evaluated anew for every element."""
    return F.get(F.transform(F.array(value), body), 0)


def shingle_hashes(text: Column, words: int = WORDS) -> Column:
    """Distinct 64-bit hashes of the word shingles of ``text``."""
    parts = F.filter(F.split(F.lower(text), "[\\x20\\x09-\\x0D]+"), lambda w: w != "")
    none = F.array().cast("array<bigint>")

    def hashed(parts: Column) -> Column:
        starts = F.sequence(F.lit(1), F.greatest(F.size(parts) - (words - 1), F.lit(1)))
        return F.when(F.size(parts) > 0, F.array_distinct(F.transform(starts, lambda i: F.xxhash64(F.slice(parts, i, words))))).otherwise(none)

    return bound(parts, hashed)


def sketch(hashes: Column) -> Column:
    """Sorted retained hashes of an array of distinct hashes."""

    def enough(hashes: Column, kept: Column) -> Column:
        return F.when(F.size(kept) >= FLOOR, F.array_sort(kept)).otherwise(F.slice(F.array_sort(hashes), 1, FLOOR))

    return bound(hashes, lambda hs: bound(F.filter(hs, lambda h: h < THRESHOLD), lambda kept: enough(hs, kept)))


def merge(a: Column, b: Column) -> Column:
    """Sketch of the union of two documents, from their sketches."""
    return sketch(F.array_distinct(F.concat(a, b)))


def _limit(s: Column) -> Column:
    """Highest hash up to which a sketch is complete."""
    return F.when((F.size(s) < FLOOR) | (F.element_at(s, -1) < THRESHOLD), F.lit(THRESHOLD)).otherwise(F.element_at(s, -1))


def _top(a: Column, b: Column) -> Column:
    # a sketch of fewer than FLOOR hashes holds all hashes of its document
    whole = F.lit((1 << 63) - 1)
    return F.least(F.when(F.size(a) < FLOOR, whole).otherwise(_limit(a)), F.when(F.size(b) < FLOOR, whole).otherwise(_limit(b)))


def _compared(a: Column, b: Column, measure) -> Column:
    below = lambda s, top: F.size(F.filter(s, lambda h: h <= top))
    return bound(_top(a, b), lambda top: measure(below(a, top), below(b, top), below(F.array_intersect(a, b), top)))


def containment(a: Column, b: Column) -> Column:
    """Estimated share of the smaller document's shingles that the other holds; null if a
    document has shingles and none of them lies in the common range (see ``compared``)."""
    empty = (F.size(a) == 0) | (F.size(b) == 0)
    return _compared(a, b, lambda na, nb, both: F.when((na == 0) & (nb == 0), F.lit(1.0)).when(empty, F.lit(0.0)).when((na > 0) & (nb > 0), both.cast("double") / F.least(na, nb)))


def likeness(a: Column, b: Column) -> Column:
    """Containment; where it is unknown, the share of common hashes in all hashes (0)."""
    return F.coalesce(containment(a, b), jaccard(a, b))


def compared(a: Column, b: Column) -> Column:
    """Hashes of the smaller sketch on which ``containment`` rests."""
    return _compared(a, b, lambda na, nb, both: F.least(na, nb))


def jaccard(a: Column, b: Column) -> Column:
    return _compared(a, b, lambda na, nb, both: F.when((na == 0) & (nb == 0), F.lit(1.0)).otherwise(both.cast("double") / (na + nb - both)))


def as_string(s: Column) -> Column:
    return F.concat_ws(",", F.transform(s, lambda h: F.lower(F.hex(h))))


def fingerprints(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    return df.select(F.col(id_col), sketch(shingle_hashes(F.coalesce(F.col(text_col), F.lit("")))).alias("sketch"))


def _longs(values: list[int]) -> Column:
    """An array constant that is one literal in the plan, however long."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast("array<bigint>") if values else F.array().cast("array<bigint>")


def with_successor(df: DataFrame, id_col: str, carried: list[str], derived: dict[str, Column] | None = None) -> DataFrame:
    """Add ``next_<c>`` for each carried column: that column of the row that follows by
    ``id_col`` (rows of one id by their other columns), the first row's for the last.
    ``derived`` columns are computed after the shuffle and carried as well.

    Rows are dealt by id quantiles, a bounded list of ids that occur in the data; the row
    that opens a bucket is also sent to the bucket before, so one shuffle suffices.
    """
    n = df.count()
    wanted = max(1, min(MOST_BUCKETS, -(-n // BUCKET_ROWS)))
    shares = [i / wanted for i in range(1, wanted)]
    least, cuts = df.agg(F.min(id_col), F.percentile_approx(id_col, shares or [0.5], max(20_000, 4 * wanted))).first()
    bounds = sorted(set(cuts) - {least}) if cuts and shares else []
    step = max(1, isqrt(len(bounds)))
    key = F.coalesce(F.col(id_col), F.lit(_LOWEST))
    if bounds:
        coarse = _longs(bounds[step - 1 :: step])
        jump = F.size(F.filter(coarse, lambda b: b <= key))
        within = F.slice(_longs(bounds), jump * step + 1, step)
        bucket = jump * step + F.size(F.filter(within, lambda b: b <= key))
        opens = F.array_contains(within, key) | F.array_contains(coarse, key)
    else:
        bucket, opens = F.lit(0), F.lit(False)
    first = F.col(id_col).isNull() | (key == F.lit(_LOWEST if least is None else least))
    dealt = df.withColumn("_bucket", bucket).withColumn("_to", F.when(first, F.array(F.lit(-1), F.lit(len(bounds)))).when(opens, F.array(F.lit(-1), F.col("_bucket") - 1)).otherwise(F.array(F.lit(-1))))
    dealt = dealt.withColumn("_to", F.explode("_to")).withColumn("_guest", F.col("_to") >= 0).withColumn("_bucket", F.when(F.col("_guest"), F.col("_to")).otherwise(F.col("_bucket"))).drop("_to")
    out = dealt.repartition("_bucket").withColumns(derived or {})
    order = Window.partitionBy("_bucket").orderBy("_guest", F.col(id_col).asc_nulls_first(), *carried)
    for c in [*carried, *(derived or {})]:
        out = out.withColumn(f"next_{c}", F.lead(c).over(order))
    return out.where(~F.col("_guest")).drop("_guest", "_bucket")


def edited_pairs(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Each document's sketch beside that of its edited text (its last half replaced by as
    much of the next document's beginning) and of the next document."""
    base = df.select(F.col(id_col).cast("bigint").alias(id_col), F.coalesce(F.col(text_col), F.lit("")).alias("_text"))
    rows = with_successor(base, id_col, ["_text"], {"_sketch": sketch(shingle_hashes(F.col("_text")))})
    n, half = F.length("_text"), F.floor(F.length("_text") / 2).cast("int")
    edited = F.concat(F.substring(F.col("_text"), F.lit(1), n - half), F.substring(F.col("next__text"), F.lit(1), half))
    rows = rows.select(id_col, n.cast("bigint").alias("n_chars"), edited.alias("_edited"), "_sketch", "next__sketch")
    return rows.select(id_col, "n_chars", F.sha2("_edited", 256).alias("edited_sha256"), "_sketch", "next__sketch", sketch(shingle_hashes(F.col("_edited"))).alias("_edited_sketch"))
