"""Every stage of the corpus pipeline against a plain version, on edge cases and on the table."""

import random

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline as pipeline
from placegraph.llm import langid, packing, toxicity
from placegraph.llm.common import documents
from tests.llm.test_groups import brute_groups, brute_repeats

EXTRA = ["toxic", "low_quality", "score", "lang_pred", "_id", "_text", "_mark", "kept", "component_id", "id", "mark", "spans", "cluster", "bin_id", "n", "words", "outcome"]


@pytest.fixture(scope="module")
def folder(spark, tmp_path_factory):
    rng = random.Random(3)
    speech = {"en": "the cat and of house is on with green water", "de": "der hund und das haus ist mit auf gruen wasser"}
    passage = " ".join(f"shared{i} words" for i in range(40))
    rows, labels = [], []
    for i in range(160):
        lang = "en" if i % 2 else "de"
        words = [rng.choice(speech[lang].split()) + rng.choice(["", "", "x", "y", "z"]) for _ in range(rng.randint(12, 60))]
        if i % 8 == 0:
            words += ["vile", "idiot", "scum"] * 2
        if i % 10 == 3:
            words.append(passage)
        rows.append((i, " ".join(words), lang, "hot" if i % 3 else "cold"))
        labels.append((i, int(i % 8 != 0), int(i % 8 == 0)))
    rows += [(200, rows[5][1], "en", "a"), (201, rows[5][1] + " more", "en", "a"), (202, None, None, None), (203, "", "en", "a"), (204, "12 34", "en", "a"), (205, "x " * 30_000 + "the cat", "en", "a"), (206, rows[7][1], None, None)]
    rows += [rows[9], rows[9], (None, "no id but the words of the house", "en", "a")]
    path = tmp_path_factory.mktemp("corpus")
    docs = spark.createDataFrame([(i, t, lang, s, len(t or "")) for i, t, lang, s in rows], "doc_id bigint, text string, lang string, source string, n_chars bigint")
    docs.withColumns({c: F.lit(7) for c in EXTRA}).write.parquet(str(path / "documents.parquet"))
    spark.createDataFrame(labels, "doc_id bigint, quality int, toxic int").write.parquet(str(path / "labels.parquet"))
    return str(path)


def plain(rows):
    return sorted((r["doc_id"] if r["doc_id"] is not None else -1, r["text"]) for r in rows)


def check(spark, sf_dir):
    docs = documents(spark, sf_dir)
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    order = sorted(docs.columns)

    rows = docs.collect()
    after = pipeline.drop_toxic(spark, docs, sf_dir)
    assert sorted(after.columns) == order
    chain = toxicity.train(docs.select("doc_id", "text"), labels, toxicity.label_categories())
    toxic = {r["text"]: r["toxic"] >= 0.5 for r in toxicity.score(docs.select("text"), chain, ["text"]).collect()}
    want = sorted((r["doc_id"] if r["doc_id"] is not None else -1, r["text"] or "") for r in rows if not toxic[r["text"]])
    assert [(i, t or "") for i, t in sorted(((i, t or "") for i, t in ((r["doc_id"] if r["doc_id"] is not None else -1, r["text"]) for r in after.collect())))] == want
    docs = pipeline.materialize(after, "test-toxic")

    rows = docs.collect()
    model = langid.train(docs.select("doc_id", "text", "lang"))
    kept = [r for r in rows if (lambda p: p[0] != "und" and p[1] >= 0.5)(model.predict(r["text"]))]
    after = pipeline.drop_unknown_language(spark, docs, sf_dir)
    assert sorted(after.columns) == order and plain(after.collect()) == plain(kept)
    docs = pipeline.materialize(after, "test-language")

    rows = docs.collect()
    groups = brute_groups([(r["doc_id"], r["text"]) for r in rows if r["doc_id"] is not None], 5, 80)
    kept = {(r["doc_id"], r["text"]) for r in rows if r["doc_id"] is None or groups[r["doc_id"]][1] == r["doc_id"]}
    after = pipeline.drop_near_duplicates(spark, docs, sf_dir)
    got = [(r["doc_id"], r["text"]) for r in after.collect()]
    assert sorted(after.columns) == order and len(got) == len(kept) and set(got) == kept
    docs = pipeline.materialize(after, "test-near")

    rows = docs.collect()
    raws = [r["text"].encode() for r in rows]
    left = [bytes(np.frombuffer(raw, np.uint8)[~mark]).decode("utf-8", "ignore") for raw, mark in zip(raws, brute_repeats(raws, 200), strict=True)]
    after = pipeline.drop_repeats(spark, docs, sf_dir)
    got = after.collect()
    assert sorted(after.columns) == order and sorted(r["text"] for r in got) == sorted(left)
    assert all(r["n_chars"] == len(r["text"]) for r in got)
    docs = pipeline.materialize(after, "test-repeats")

    pieces = pipeline.pack(spark, docs, sf_dir).collect()
    assert sum(p["length"] for p in pieces) == sum(len(t.encode()) for t in left)
    bins = {}
    for p in pieces:
        bins.setdefault(p["bin_id"], []).append(p)
    assert all(sum(p["length"] for p in b) <= packing.CAPACITY for b in bins.values())
    assert all(len({p["cluster"] for p in b}) == len(b) for b in bins.values())
    return len(rows)


def test_stages_on_edge_cases_and_clashing_columns(spark, folder):
    assert check(spark, folder) < 150


def test_stages_on_the_table(spark, sf):
    assert check(spark, sf) > 100


def test_stages_on_an_empty_table(spark, folder):
    none = documents(spark, folder).limit(0)
    for _, stage in pipeline.STAGES:
        assert stage(spark, none, folder).count() == 0


def test_run_gives_the_last_stage(spark, folder):
    assert pipeline.run(spark, folder).columns == pipeline.pack(spark, documents(spark, folder), folder).columns
