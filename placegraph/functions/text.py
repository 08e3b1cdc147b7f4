"""Names, similarities and serialisation as column expressions."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column
from pyspark.sql import functions as F

# Markers of the serialised form.
CLASS, COLUMN, VALUE, SEPARATOR = "[CLS]", "COL", "VAL", "[SEP]"


def normalize(c: Column) -> Column:
    return F.trim(F.regexp_replace(F.regexp_replace(F.lower(c), "[^a-z0-9 ]", " "), " +", " "))


def words(c: Column) -> Column:
    """Lower-case words; null and empty give an empty array."""
    return F.filter(F.split(normalize(F.coalesce(c, F.lit(""))), " "), lambda w: w != "")


def qgrams(c: Column, q: int = 3) -> Column:
    whole = F.coalesce(c, F.lit(""))
    starts = F.when(F.length(whole) >= q, F.sequence(F.lit(1), F.length(whole) - (q - 1))).otherwise(F.array().cast("array<int>"))
    return F.array_distinct(F.transform(starts, lambda i: F.substring(whole, i, F.lit(q))))


def edit_similarity(a: Column, b: Column) -> Column:
    """One less edits over the longer length; two empty strings are equal."""
    longest = F.greatest(F.length(a), F.length(b))
    return F.when(longest == 0, F.lit(1.0)).otherwise(1.0 - F.levenshtein(a, b) / longest)


def edits_within(a: str, b: str, percent: int) -> Column:
    """Whether similarity reaches ``percent``, in whole numbers; stops early beyond the bound."""
    bound = f"((100 - {percent}) * greatest(length({a}), length({b}))) div 100"
    return F.expr(f"levenshtein({a}, {b}, cast({bound} as int)) >= 0")


def jaccard(a: Column, b: Column, unit: str = "word", q: int = 3) -> Column:
    split = {"word": words, "qgram": lambda c: qgrams(c, q)}[unit]
    x, y = F.array_distinct(split(a)), F.array_distinct(split(b))
    union = F.size(F.array_union(x, y))
    return F.when(union == 0, F.lit(1.0)).otherwise(F.size(F.array_intersect(x, y)) / union)


def serialize_attributes(attrs: Column) -> Column:
    """Text of a map of attributes in key order, missing values left out."""
    entries = F.array_sort(F.map_entries(F.map_filter(attrs, lambda k, v: v.isNotNull() & (v != ""))))
    return F.array_join(F.transform(entries, lambda e: F.concat_ws(" ", F.lit(COLUMN), e["key"], F.lit(VALUE), e["value"])), " ")


def serialize_place(columns: dict[str, Column]) -> Column:
    """Text of named attributes in the given order, nulls left out."""
    parts = [F.when(c.isNotNull() & (c != ""), F.concat_ws(" ", F.lit(COLUMN), F.lit(n), F.lit(VALUE), c)) for n, c in columns.items()]
    return F.concat_ws(" ", *parts)


def shared_room(head: Column, tail: Column, room: int) -> tuple[Column, Column]:
    """Both sides cut to ``room`` together: a short side keeps all its tokens and the long
    one takes what is left."""
    half = room // 2
    h = F.least(F.size(head), F.greatest(F.lit(half), room - F.size(tail)))
    t = F.least(F.size(tail), F.greatest(F.lit(room - half), room - F.size(head)))
    return F.slice(head, F.lit(1), h), F.slice(tail, F.lit(1), t)


def pair_tokens(head: Column, tail: Column, max_len: int = 128, longest_first: bool = False) -> Column:
    """Marker, head, separator, tail, separator; cut to ``max_len`` tokens.

    By default the end is cut. ``longest_first`` gives each side its own room instead: a
    short side keeps all its tokens and the long one takes what is left.
    """
    if longest_first:
        head, tail = shared_room(head, tail, max_len - 3)
    whole = F.concat(F.array(F.lit(CLASS)), head, F.array(F.lit(SEPARATOR)), tail, F.array(F.lit(SEPARATOR)))
    return F.slice(whole, 1, max_len)


def subword_tokens(c: Column, vocabulary: list[str]) -> Column:
    """Greedy longest pieces of each word; pieces inside a word start with ``##``. A word
    that the vocabulary cannot spell is one ``[UNK]``. The vocabulary is bounded and is
    sent with the function."""
    known = frozenset(vocabulary)
    longest = max((len(v.removeprefix("##")) for v in known), default=1)

    def pieces(word: str) -> list[str]:
        out, at = [], 0
        while at < len(word):
            for end in range(min(len(word), at + longest), at, -1):
                piece = ("##" if at else "") + word[at:end]
                if piece in known:
                    out.append(piece)
                    at = end
                    break
            else:
                return ["[UNK]"]
        return out

    @F.pandas_udf("array<string>")
    def run(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for batch in batches:
            yield batch.map(lambda ws: [p for w in (ws if ws is not None else ()) for p in pieces(w)])

    return run(words(c))


def md5_bucket(c: Column, buckets: int | Column) -> Column:
    """Bucket that other engines can compute too: first seven hex digits of MD5."""
    return F.conv(F.substring(F.md5(c.cast("binary")), 1, 7), 16, 10).cast("bigint") % buckets
