"""Corpus pipeline: toxicity, language, near-duplicates, repeated passages, packing.

Every stage takes ``(spark, docs, sf_dir)`` and works on all that its predecessor kept.
All but the last return the columns of ``documents``.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from placegraph.llm import langid, minhash, packing, repeats, toxicity
from placegraph.llm.common import documents, materialize
from placegraph.session import make_importable

#: Probabilities from which a document counts as toxic, and as being in its language.
TOXIC_FROM, LANGUAGE_FROM = 0.5, 0.5


def _apart(docs: DataFrame) -> tuple[DataFrame, dict[str, str]]:
    """The rows under column names that no operator uses, and the new name of each old one."""
    named = {c: f"column_{i}" for i, c in enumerate(docs.columns)}
    return docs.toDF(*named.values()), named


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the chain does not call toxic. Null and empty texts get the prior of
    the labels; a probability of exactly ``TOXIC_FROM`` counts as toxic; without labels, or
    on an empty table, nothing goes. Repeated rows share their fate."""
    make_importable(spark)
    inner, named = _apart(docs)
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").withColumnRenamed("doc_id", named["doc_id"])
    chain = toxicity.train(inner, labels, toxicity.label_categories(), named["doc_id"], named["text"])
    scored = toxicity.score(inner, chain, inner.columns, named["text"])
    return scored.where(F.col("toxic") < TOXIC_FROM).select(inner.columns).toDF(*docs.columns)


def drop_unknown_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose language is recognised with a probability of ``LANGUAGE_FROM`` or more.
    Null and empty texts and those without a letter go; so does all if no row has a language."""
    make_importable(spark)
    inner, named = _apart(docs)
    model = langid.train(inner, named["lang"], named["text"], id_col=named["doc_id"])
    found = langid.identify(inner, model, inner.columns, named["text"])
    return found.where((F.col("lang_pred") != "und") & (F.col("score") >= LANGUAGE_FROM)).select(inner.columns).toDF(*docs.columns)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates (five-word shingles, 0.8), the one of
    the least id. Texts that are null, empty or without words are no duplicates of anything;
    rows without an id stay unless a row equal in id and text is there."""
    make_importable(spark)
    found = materialize(minhash.groups(docs, words=5, percent=80), "pipeline-groups")
    gone = found.where(~F.col("kept")).select("doc_id").distinct()
    left = docs.join(gone, "doc_id", "left_anti")
    if not found.where("doc_id is not null").groupBy("doc_id").count().where("count > 1").isEmpty():
        # several rows of one id are one document; rows without an id are told apart by text
        left = left.dropDuplicates(["doc_id", "text"])
    return left.select(docs.columns)


def drop_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents less the passages that also stand elsewhere; every row stays, a null text
    as an empty one. ``n_chars``, where there is one, tells the new length."""
    make_importable(spark)
    others = [c for c in docs.columns if c not in ("text", "n_chars")]
    out = repeats.remove(docs, others, repeats.kept_text, "text string")
    if "n_chars" in docs.columns:
        out = out.withColumn("n_chars", F.length("text").cast("bigint"))
    return out.select(docs.columns)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of documents in bins. Null and empty texts take no room and get no bin;
    repeated rows are packed once each."""
    make_importable(spark)
    return packing.pack(docs)


STAGES = [
    ("toxicity", drop_toxic),
    ("language_id", drop_unknown_language),
    ("near_duplicates", drop_near_duplicates),
    ("repeated_passages", drop_repeats),
    ("packing", pack),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    for name, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return docs


#: No SQL: learned models and hashing; tests/llm/test_pipeline.py holds the stages against
#: brute force.
ORACLE_SQL = None
