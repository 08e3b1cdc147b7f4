"""Licence scan by canonical digest.

A text is brought to a canonical form (case, punctuation, copyright lines, equivalent
spellings, blanks) and its digest is looked up among the digests of known notices and of
full licence texts. Whole documents are looked up, and so is every run of consecutive
lines, because notices stand inside longer documents and are wrapped there: a run is tried
only where the opening words of a known text stand at the start of a line, and only at that
text's length, so the work stays linear. The catalogue is small and fixed.

Null and empty texts, and lines without a letter or digit, have no canonical form and
match nothing; such lines within a run do not part it. Repeated rows are reported once each.
"""

from __future__ import annotations

import hashlib
import re
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from placegraph.llm.license_digests import FULL

# Licence ids and the notices or full texts by which they are known.
CATALOGUE = [
    ("Apache-2.0", "Licensed under the Apache License, Version 2.0."),
    ("CC-BY-NC-4.0", "Licensed under CC BY-NC 4.0."),
    ("GPL-3.0-only", "This work is licensed under the GNU General Public License, version 3."),
    ("MIT", "Released under the MIT License."),
    ("ISC", "Permission to use, copy, modify, and/or distribute this software for any purpose with or without fee is hereby granted, provided that the above copyright notice and this permission notice appear in all copies."),
    ("FSFAP", "Copying and distribution of this file, with or without modification, are permitted in any medium without royalty provided the copyright notice and this notice are preserved. This file is offered as-is, without any warranty."),
]

# Spellings that count as the same word.
EQUIVALENT = [("licence", "license"), ("licenced", "licensed"), ("sub-license", "sublicense"), ("organisation", "organization"), ("authorised", "authorized"), ("favour", "favor"), ("v2.0", "version 2.0"), ("v3", "version 3"), ("noncommercial", "nc"), ("https", "http")]

COPYRIGHT_LINE = r"(?m)^[^\n]{0,8}(copyright|\(c\)|©)[^\n]*$"

#: A line that states a copyright, and not a line of wrapped prose that begins with the word.
STATEMENT = r"(?m)^[^\p{L}\p{N}\n]{0,8}(?:(?i:copyright\b[^\p{L}\p{N}\n]*(?:\(c\)|©|\d{4}|[<\[{]|year)|(?:\(c\)|©)[^\p{L}\p{N}\n]*(?:copyright|\d{4}))|Copyright[ :,]+(?!Holder|Owner|Licen|Notice|Act|Law|Right)\p{Lu})[^\n]*$"
#: Words by which the start of a known text is found.
OPENING = 12


def canonical(text: Column) -> Column:
    out = F.regexp_replace(F.lower(text), COPYRIGHT_LINE, " ")
    for said, meant in EQUIVALENT:
        out = F.regexp_replace(out, rf"\b{said.replace('.', '[.]')}\b", meant)
    return F.trim(F.regexp_replace(out, r"[^\p{L}\p{N}]+", " "))


def canonical_lines(text: Column) -> Column:
    """Canonical forms of the lines that have one, parted by newlines. The form of a run is
    the same however it is wrapped: only copyright statements are left out."""
    out = F.lower(F.regexp_replace(text, STATEMENT, " "))
    for said, meant in EQUIVALENT:
        out = F.regexp_replace(out, rf"\b{said.replace('.', '[.]')}\b", meant)
    out = F.regexp_replace(out, r"[^\p{L}\p{N}\n]+", " ")
    return F.btrim(F.regexp_replace(out, r" ?\n[ \n]*", "\n"), F.lit(" \n"))


def entry(license_id: str, form: str) -> tuple[str, str, int, int, str]:
    """``license, opening words, characters, words, digest`` of a canonical form."""
    return (license_id, " ".join(form.split(" ")[:OPENING]), len(form), form.count(" ") + 1, hashlib.sha256(form.encode()).hexdigest())


def needles(catalogue=CATALOGUE, full=()) -> list[str]:
    """One word of each known text that any text of its canonical form must hold as it
    stands: the longest that is not the outcome of an equivalent spelling."""
    made = {w for _, meant in EQUIVALENT for w in re.findall(r"[^\W_]+", meant)}
    texts = [notice for _, notice in catalogue] + [opening for _, opening, *_ in full]
    return sorted({max((w for w in re.findall(r"[^\W_]+", text.lower()) if w not in made), key=lambda w: (len(w), w), default="") for text in texts})


def looked_up(known: dict[str, str], form: Column) -> Column:
    """The licence whose digest is that of ``form``, or null."""
    names = F.create_map(*(F.lit(x) for pair in known.items() for x in pair))
    return F.try_element_at(names, F.sha2(form, 256))


def match(license_id: Column, at: Column, n: Column, whole: Column) -> Column:
    return F.struct(license_id.alias("license"), at.cast("int").alias("at"), n.cast("int").alias("n"), whole.alias("whole"))


def scan(df: DataFrame, catalogue=CATALOGUE, full=FULL, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """``id, license, whole, n_lines`` for every licence that a document holds, with the
    number of lines that state it."""
    notice = F.col("notice")
    forms = df.sparkSession.createDataFrame(list(catalogue), "license string, notice string").select("license", canonical(notice).alias("as_whole"), F.translate(canonical_lines(notice), "\n", " ").alias("form")).collect()  # the fixed catalogue
    entries = sorted({*(entry(r["license"], r["form"]) for r in forms), *full})
    known = {digest: name for name, _, _, _, digest in entries}
    known_wholes = {hashlib.sha256(r["as_whole"].encode()).hexdigest(): r["license"] for r in forms}
    # necessary for a match, and far cheaper than the canonical form
    possible = reduce(Column.__or__, (F.contains(F.lower("_text"), F.lit(w)) for w in needles(catalogue, full)))
    first_words = sorted({opening.split(" ")[0] for _, opening, *_ in entries})

    def run(start: Column, opening: str, chars: int, words: int) -> Column:
        # every line has a word, so a run of so many words has no more lines
        ahead = F.array_join(F.slice("_lines", start["at"] + 1, words), "\n")
        said, after = F.substring(ahead, 1, chars), F.substring(ahead, chars + 1, 1)
        n = F.length(said) - F.length(F.translate(said, "\n", "")) + 1
        one = match(looked_up(known, F.translate(said, "\n", " ")), start["at"], n, (start["at"] == 0) & (n == F.size("_lines")))
        return F.when((F.substring(start["head"], 1, len(opening)) == opening) & after.isin("", "\n"), one)

    head = lambda i: F.translate(F.array_join(F.slice("_lines", i + 1, OPENING), "\n"), "\n", " ")
    starts = F.filter(F.transform("_lines", lambda x, i: F.when(F.substring_index(x, " ", 1).isin(first_words), F.struct(i.alias("at"), head(i).alias("head")))), lambda s: s.isNotNull())
    runs = sorted({(opening, chars, words) for _, opening, chars, words, _ in entries})
    at_starts = F.flatten(F.transform(starts, lambda s: F.array_distinct(F.array(*(run(s, *r) for r in runs)))))
    # a text whose other lines on copyright are left out as well
    stripped = F.regexp_replace(F.regexp_replace("_text", STATEMENT, " "), "(?i)" + COPYRIGHT_LINE, "")
    as_whole = F.when(F.length(stripped) < F.length(F.regexp_replace("_text", STATEMENT, " ")), looked_up(known_wholes, canonical(F.col("_text"))))
    matches = F.filter(F.concat("_runs", F.array(match(F.col("_as_whole"), F.lit(0), F.lit(0), F.lit(True)))), lambda m: m["license"].isNotNull())

    def summed(name: Column) -> Column:
        own = F.filter("_matches", lambda m: m["license"] == name)
        lines = F.flatten(F.transform(F.filter(own, lambda m: m["n"] > 0), lambda m: F.sequence(m["at"], m["at"] + m["n"] - 1)))
        return F.struct(name.alias("license"), F.exists(own, lambda m: m["whole"]).alias("whole"), F.size(F.array_distinct(lines)).cast("bigint").alias("n_lines"))

    rows = df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).where(F.col("_text").isNotNull() & possible)
    rows = rows.select("_id", F.split(canonical_lines(F.col("_text")), "\n").alias("_lines"), as_whole.alias("_as_whole"))
    rows = rows.select("_id", "_as_whole", at_starts.alias("_runs")).select("_id", matches.alias("_matches")).where(F.size("_matches") > 0)
    names = F.array_distinct(F.transform("_matches", lambda m: m["license"]))
    # all that is said of a row comes from that row alone: nothing is shuffled
    found = rows.select("_id", F.explode(F.transform(names, summed)).alias("found")).select("_id", "found.*")
    return found.select(F.col("_id").alias(id_col), "license", "whole", "n_lines")
