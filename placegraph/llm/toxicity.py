"""Toxicity by a classifier chain.

Categories are predicted one after another; each is a sparse logistic regression over the
distinct words and word beginnings of the text, and over the probabilities of the
categories before it. In training those earlier probabilities are out-of-fold: each row's
come from models that were fitted without it. All models are trained by FTRL with
elastic-net penalties on a bounded sample of labelled rows (``SAMPLE`` of each outcome).

Null and empty texts have no word and get the prior of their categories. Unlabelled rows
take no part in training; without labelled rows every probability is 0.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from placegraph.llm import features
from placegraph.llm.common import by_bytes, schema_of, with_text
from placegraph.llm.ftrl import Ftrl, activate
from placegraph.llm.langid import sampled

BITS, FOLDS, EPOCHS = 17, 4, 4
#: Labelled documents of each combination of outcomes that the chain is fitted on.
SAMPLE = 2500


def label_categories() -> dict[str, Column]:
    """Chain over the label table: poor quality first, then toxicity given it."""
    return {"low_quality": 1 - F.col("quality"), "toxic": F.col("toxic")}


class Chain:
    """Linear models in order; model k has k further inputs, and all have an intercept."""

    def __init__(self, names: list[str]):
        self.names = names
        self.weights: list[np.ndarray] = []

    @staticmethod
    def _row(words: np.ndarray, earlier: list[float]) -> tuple[np.ndarray, np.ndarray]:
        base = 1 << BITS
        at = np.concatenate([words, base + np.arange(len(earlier) + 1)])
        x = np.ones(len(at))
        x[len(words) + 1 :] = earlier
        return at, x

    @staticmethod
    def _train(rows, y: np.ndarray, k: int) -> np.ndarray:
        width = (1 << BITS) + 1 + k
        return Ftrl(width, 1, "sigmoid", alpha=0.2, l1=1.0, l2=1.0).fit(rows, y[:, None].astype(float), EPOCHS).weights()[:, 0]

    def fit(self, words: list[np.ndarray], labels: np.ndarray) -> Chain:
        fold = np.arange(len(words)) % FOLDS
        earlier: list[list[float]] = [[] for _ in words]
        for k in range(len(self.names)):
            rows = [self._row(w, e) for w, e in zip(words, earlier, strict=True)]
            y = labels[:, k]
            if k + 1 < len(self.names):
                held = np.zeros(len(words))
                for f in range(FOLDS):
                    w = self._train([r for r, g in zip(rows, fold, strict=True) if g != f], y[fold != f], k)
                    for i in np.flatnonzero(fold == f):
                        held[i] = activate(rows[i][1] @ w[rows[i][0]], "sigmoid")
                for i, p in enumerate(held):
                    earlier[i].append(float(p))
            self.weights.append(self._train(rows, y, k))
        return self

    def predict(self, words: np.ndarray) -> list[float]:
        earlier: list[float] = []
        for w in self.weights:
            at, x = self._row(words, earlier)
            earlier.append(float(activate(x @ w[at], "sigmoid")))
        return earlier or [0.0] * len(self.names)


def train(df: DataFrame, labels: DataFrame, categories: dict[str, Column], id_col: str = "doc_id", text_col: str = "text", per_outcome: int = SAMPLE) -> Chain:
    """``categories``: name to a 0/1 column of ``labels``, in chain order. A document with
    several label rows counts once, by their maxima."""
    chain = Chain(list(categories))
    outcome = labels.where(F.col(id_col).isNotNull()).groupBy(F.col(id_col).alias("_id")).agg(*(F.max(c.cast("int")).alias(n) for n, c in categories.items()))
    outcome = outcome.dropna().withColumn("outcome", F.concat_ws("/", *chain.names)).withColumn("_key", F.col("_id").cast("string"))
    some = sampled(outcome, "outcome", "_key", per_outcome, "_id").drop("_key", "outcome")
    # a bounded sample: per_outcome rows for each of the 2^categories outcomes at most
    joined = df.select(F.col(id_col).alias("_id"), F.col(text_col).alias("_text")).join(F.broadcast(some), "_id")

    def words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [features.word_features(features.folded(t.as_py() or ""), BITS).astype(np.int32) for t in batch.column("_text")]
            yield pa.RecordBatch.from_arrays([batch.column("_id"), pa.array(found, pa.list_(pa.int32())), *(batch.column(n) for n in chain.names)], ["_id", "words", *chain.names])

    schema = f"_id {df.schema[id_col].dataType.simpleString()}, words array<int>, " + ", ".join(f"`{n}` int" for n in chain.names)
    got = joined.select("_id", "_text", *chain.names).mapInArrow(words, schema).toArrow()
    if not got.num_rows:
        return chain
    order = np.argsort([str(x) for x in got["_id"].to_pylist()], kind="stable")
    texts = [np.asarray(x.values, dtype=np.int64) for x in got["words"]]
    y = np.array([got[n].to_pylist() for n in chain.names]).T
    return chain.fit([texts[i] for i in order], y[order])


def score(df: DataFrame, chain: Chain, keep: list[str], text_col: str = "text") -> DataFrame:
    """``keep`` columns with one probability a category; the chain is broadcast (its size
    is fixed by ``BITS`` and the number of categories)."""
    shared = df.sparkSession.sparkContext.broadcast(chain)
    names = [*keep, *chain.names]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in (part for whole in batches for part in by_bytes(whole, at)):
            said = [shared.value.predict(features.word_features(features.folded(t.as_py() or ""), BITS)) for t in batch.column(at)]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], *(pa.array([s[k] for s in said], pa.float64()) for k in range(len(chain.names)))], names)

    rows, at = with_text(df, keep, text_col)
    return rows.mapInArrow(run, ", ".join([*schema_of(df, keep), *(f"`{n}` double" for n in chain.names)]))
