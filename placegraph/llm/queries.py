"""Registered queries of the training-data operators: thin digests of their outputs."""

from __future__ import annotations

from placegraph import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from placegraph.llm import bpe, fingerprint, langid, licenses, minhash, packing, repeats, sharding, topk, toxicity
from placegraph.llm.common import documents


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken")
    return bpe.round_trip_digests(documents(spark, sf_dir), path, _tokenizer_assets.PATTERN)


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(documents(spark, sf_dir))


def op3_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = fingerprint.edited_pairs(documents(spark, sf_dir))
    own, edited, after = F.col("_sketch"), F.col("_edited_sketch"), F.col("next__sketch")
    return rows.select(
        "doc_id",
        "n_chars",
        "edited_sha256",
        fingerprint.as_string(own).alias("fingerprint"),
        fingerprint.as_string(edited).alias("edited_fingerprint"),
        fingerprint.likeness(own, edited).alias("near_edited"),
        fingerprint.likeness(own, after).alias("near_next"),
        fingerprint.jaccard(own, edited).alias("jaccard_edited"),
        fingerprint.jaccard(own, after).alias("jaccard_next"),
        fingerprint.compared(own, edited).alias("compared_edited"),
        fingerprint.compared(own, after).alias("compared_next"),
    )


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).withColumn("held_out", langid.held_out(F.col("doc_id")))
    model = langid.train(docs.where(~F.col("held_out")))
    return langid.identify(docs, model, ["doc_id", "held_out"])


def op5_repeats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return repeats.remove(documents(spark, sf_dir), ["doc_id"], repeats.digest, "n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string")


def op6_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    chain = toxicity.train(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), toxicity.label_categories())
    return toxicity.score(docs, chain, ["doc_id"]).withColumn("is_toxic", F.col("toxic") >= 0.5)


def op7_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    placed = sharding.shard_rows(documents(spark, sf_dir), shards=16)
    return placed.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(documents(spark, sf_dir))


def op9_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = topk.quantized(spark.read.parquet(f"{sf_dir}/embeddings.parquet"))
    found = topk.top_k(rows, F.col("id") % 50 == 0, k=5)
    return found.select("query_id", "rank", F.col("id").alias("vec_id"), "score")


def op10_min_max_hashing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.groups(documents(spark, sf_dir), words=2, percent=80)


QUERIES = {
    "op1_byte_bpe": op1_byte_bpe,
    "op2_best_fit_packing": op2_best_fit_packing,
    "op3_fingerprints": op3_fingerprints,
    "op4_language_id": op4_language_id,
    "op5_repeats": op5_repeats,
    "op6_toxicity": op6_toxicity,
    "op7_sharding": op7_sharding,
    "op8_license_scan": op8_license_scan,
    "op9_exact_top_k": op9_exact_top_k,
    "op10_min_max_hashing": op10_min_max_hashing,
}

#: op8: the canonical form by the same steps, digests compared as texts.
def _form(x: str) -> str:
    out = f"regexp_replace(lower({x}), '{licenses.COPYRIGHT_LINE.replace('(?m)', '')}', ' ', 'gm')"
    for said, meant in licenses.EQUIVALENT:
        out = f"regexp_replace({out}, '\\b{said.replace('.', '[.]')}\\b', '{meant}', 'g')"
    return rf"trim(regexp_replace({out}, '[^\p{{L}}\p{{N}}]+', ' ', 'g'))"


_KNOWN = ", ".join(f"('{name}', '{notice}')" for name, notice in licenses.CATALOGUE)

ORACLES = {
    "op8_license_scan": f"""WITH known AS (SELECT license, {_form("notice")} AS form FROM (VALUES {_KNOWN}) k(license, notice)),
        doc AS (SELECT row_number() OVER () AS r, doc_id, text FROM documents),
        unit AS (SELECT r, doc_id, true AS whole, text AS unit FROM doc UNION ALL SELECT r, doc_id, false, unnest(string_split(text, chr(10))) FROM doc)
        SELECT doc_id, license, bool_or(whole) AS whole, count(*) FILTER (WHERE NOT whole) AS n_lines FROM unit JOIN known ON form = {_form("unit")} GROUP BY r, doc_id, license""",
    "op9_exact_top_k": """WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS w FROM embeddings WHERE embedding IS NOT NULL),
        pair AS (SELECT q.vec_id AS query_id, c.vec_id, list_dot_product(q.w, c.w)::BIGINT AS score FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 50 = 0)
        SELECT query_id, rank::INT AS rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM pair) WHERE rank <= 5""",
    "op10_min_max_hashing": """WITH RECURSIVE word AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
        shingle AS (SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) = 1 THEN [w[1]] ELSE list_transform(range(1, len(w)), lambda i: w[i::INT] || ' ' || w[i::INT + 1]) END) AS s FROM word),
        size AS (SELECT doc_id, count(*) AS n FROM shingle GROUP BY 1),
        link AS (SELECT a.doc_id AS a, b.doc_id AS b FROM shingle a JOIN shingle b ON a.s = b.s AND a.doc_id < b.doc_id GROUP BY 1, 2 HAVING 100 * count(*) >= 80 * ((SELECT n FROM size WHERE doc_id = a.doc_id) + (SELECT n FROM size WHERE doc_id = b.doc_id) - count(*))),
        sides AS (SELECT a, b FROM link UNION ALL SELECT b, a FROM link),
        reach(doc_id, other) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.doc_id, sides.b FROM reach r JOIN sides ON sides.a = r.other)
        SELECT r.doc_id, coalesce(any_value(n), 0) AS n_shingles, min(other) AS component_id, r.doc_id = min(other) AS kept FROM reach r LEFT JOIN size ON size.doc_id = r.doc_id GROUP BY r.doc_id""",
}
