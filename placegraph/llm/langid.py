"""Language identification by sparse multinomial regression on TF-IDF n-grams.

Features are hashed character 1- to 3-grams of the folded text (letters in lower case,
runs of other characters one blank), weighted by log term frequency and by an inverse
document frequency counted over every training document, scaled to unit length. The
regression is trained by FTRL with elastic-net penalties on a bounded sample of labelled
rows (``SAMPLE`` for each language), and a temperature is fitted on a held-back fifth.

Texts that are null or hold no letter get ``und`` with score 0. Rows without a language
take no part in training. Without any training row every text gets ``und``.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from placegraph.llm import features
from placegraph.llm.common import by_bytes, schema_of, with_text
from placegraph.llm.ftrl import Ftrl, activate, temperature

BITS = 13
#: Labelled documents of each language that the regression is fitted on, at most.
SAMPLE = 1200
EPOCHS = 3


class Model:
    def __init__(self, languages: list[str], idf: np.ndarray, weights: np.ndarray, heat: float):
        self.languages, self.idf, self.weights, self.heat = languages, idf, weights, heat

    def predict(self, text: str | None) -> tuple[str, float]:
        points = features.folded(text or "")
        if not self.languages or not features.has_letter(points):
            return "und", 0.0
        counts = features.gram_counts(points, BITS)
        at = np.flatnonzero(counts)
        x = weigh(counts[at], self.idf[at])
        p = activate(x @ self.weights[at] / self.heat, "softmax")
        best = int(p.argmax())
        return self.languages[best], float(p[best])


def weigh(counts: np.ndarray, idf: np.ndarray) -> np.ndarray:
    x = (1 + np.log(counts)) * idf
    return x / max(np.sqrt((x * x).sum()), 1e-12)


def document_frequencies(df: DataFrame, text_col: str = "text") -> tuple[int, np.ndarray]:
    """Documents, and how many hold each hashed n-gram; one row of counts a task."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        n, total = 0, np.zeros(1 << BITS, np.int64)
        for batch in batches:
            for t in batch.column(0):
                total += features.gram_counts(features.folded(t.as_py() or ""), BITS) > 0
                n += 1
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array([-1, *at], pa.int32()), pa.array([n, *total[at]], pa.int64())], ["bucket", "n"])

    per_task = df.select(text_col).mapInArrow(count, "bucket int, n bigint")
    out = np.zeros((1 << BITS) + 1, np.int64)
    for bucket, n in per_task.groupBy("bucket").agg(F.sum("n")).collect():  # at most 2^BITS + 1 rows
        out[bucket] = n
    return int(out[-1]), out[:-1]


def sampled(df: DataFrame, label: str, text_col: str, per_label: int, id_col: str = "doc_id") -> DataFrame:
    """At most ``per_label`` rows of each label, by a hash of id and text: copies of a text are
    drawn one by one, so no label hangs on a few texts, and the bound holds exactly even if one
    row is repeated without end. Rows are thinned out before they are ranked."""
    sizes = {r[0]: r[1] for r in df.groupBy(label).count().collect()}  # a row a label
    draw = F.pmod(F.xxhash64(F.lit("sample"), id_col, text_col), F.lit(1 << 30))
    keep = F.lit(False)
    for value, n in sizes.items():
        # a fifth more than wanted, so that chance leaves few labels short
        keep = keep | ((F.col(label) == F.lit(value)) & (draw < int(min(1, 1.2 * per_label / n) * (1 << 30))))
    ranked = df.where(keep).withColumn("_draw", draw)
    # the limit by rank is applied in each task before the shuffle
    order = Window.partitionBy(label).orderBy("_draw", id_col)
    return ranked.withColumn("_rank", F.row_number().over(order)).where(F.col("_rank") <= per_label).drop("_draw", "_rank")


def train(df: DataFrame, label: str = "lang", text_col: str = "text", per_label: int = SAMPLE, id_col: str = "doc_id") -> Model:
    known = df.where(F.col(label).isNotNull() & F.col(text_col).isNotNull()).select(F.col(label).cast("string").alias("label"), F.col(text_col).alias("text"), F.col(id_col).alias("doc_id"))
    n, held = document_frequencies(known)
    if not n:
        return Model([], np.zeros(0), np.zeros((0, 0)), 1.0)
    idf = np.log((1 + n) / (1 + held)) + 1

    def grams(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [features.gram_counts(features.folded(t.as_py()), BITS) for t in batch.column("text")]
            at = [np.flatnonzero(r) for r in rows]
            yield pa.RecordBatch.from_arrays([batch.column("label"), pa.array([a.astype(np.int32) for a in at], pa.list_(pa.int32())), pa.array([r[a].astype(np.int32) for r, a in zip(rows, at, strict=True)], pa.list_(pa.int32()))], ["label", "at", "n"])

    sample = sampled(known, "label", "text", per_label).mapInArrow(grams, "label string, at array<int>, n array<int>").toArrow()
    labels = sample["label"].to_pylist()
    flat = lambda c: [np.asarray(x.values) for x in sample[c]]
    rows = [(a, weigh(c, idf[a])) for a, c in zip(flat("at"), flat("n"), strict=True)]
    order = sorted(range(len(rows)), key=lambda i: (labels[i], len(rows[i][0]), rows[i][0].tolist()))
    rows, labels = [rows[i] for i in order], [labels[i] for i in order]
    languages = sorted(set(labels))
    y = np.array([languages.index(x) for x in labels])
    back = np.arange(len(rows)) % 5 == 4
    one_hot = np.eye(len(languages))[y]
    fitted = Ftrl(1 << BITS, len(languages)).fit([r for r, b in zip(rows, back, strict=True) if not b], one_hot[~back], EPOCHS)
    weights = fitted.weights()
    logits = np.array([x @ weights[a] for (a, x), b in zip(rows, back, strict=True) if b]).reshape(-1, len(languages))
    return Model(languages, idf, weights, temperature(logits, y[back]))


def identify(df: DataFrame, model: Model, keep: list[str], text_col: str = "text") -> DataFrame:
    """``keep`` columns with ``lang_pred`` and ``score``; the model is broadcast (its size
    is fixed by ``BITS`` and the number of languages)."""
    shared = df.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (part for whole in batches for part in by_bytes(whole, at)):
            said = [shared.value.predict(t.as_py()) for t in batch.column(at)]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], pa.array([s[0] for s in said], pa.string()), pa.array([s[1] for s in said], pa.float64())], names)

    names = [*keep, "lang_pred", "score"]
    rows, at = with_text(df, keep, text_col)
    return rows.mapInArrow(run, ", ".join([*schema_of(df, keep), "lang_pred string", "score double"]))


def held_out(id_col: Column) -> Column:
    return F.coalesce(F.crc32(id_col.cast("string").cast("binary")) % 4 == 2, F.lit(False))
