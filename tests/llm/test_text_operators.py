import hashlib
import math
import random
import re
import textwrap
from pathlib import Path

import numpy as np
from placegraph import _tokenizer_assets as P
import pytest
import tiktoken
import xxhash
from pyspark.sql import functions as F

from placegraph.llm import bpe, features, fingerprint, langid, licenses, packing, queries, sharding, toxicity
from placegraph.llm.ftrl import Ftrl, temperature

PATH = P.path("byte_bpe_multi_50k.tiktoken")


@pytest.fixture(scope="module")
def tokenizer():
    return bpe.tokenizer(PATH, P.PATTERN)


def test_bpe_equals_the_reference_library(tokenizer):
    theirs = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=bpe.read_ranks(PATH), special_tokens={})
    rng = random.Random(5)
    alphabet = "abcdefg hijk ABC  \n\t\x1c\x85\xa0 'sdltre0123²½ª×éßñ!?.,-_日本Ⅷ٣😀​́\x00"
    for _ in range(1500):
        text = "".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40)))
        ids = tokenizer.encode(text)
        assert ids == theirs.encode_ordinary(text)
        assert tokenizer.decode(ids) == text.encode()
    assert tokenizer.encode("ab" * 30_000) == theirs.encode_ordinary("ab" * 30_000)


def test_perfect_hash_is_minimal():
    keys = [str(i).encode() for i in range(3000)]
    table = bpe.PerfectHash(keys, list(range(3000)))
    assert [table.get(k) for k in keys] == list(range(3000)) and sorted(table.values) == list(range(3000))
    assert table.get(b"absent") is None and bpe.PerfectHash([], []).get(b"x") is None


def test_bpe_query_on_edge_cases(docs, tokenizer):
    got = bpe.round_trip_digests(docs, PATH, P.PATTERN).collect()
    assert len(got) == docs.count()
    by = {r["doc_id"]: r for r in got}
    empty = hashlib.sha256(b"").hexdigest()
    assert by[1]["n_tokens"] == 0 and by[1]["ids_sha256"] == by[2]["decoded_sha256"] == empty
    for r in docs.where("doc_id is not null").collect():
        raw = (r["text"] or "").encode()
        assert by[r["doc_id"]]["decoded_sha256"] == hashlib.sha256(raw).hexdigest()
    ids = bpe.encode_documents(docs, PATH, P.PATTERN)
    back = {r["doc_id"]: bytes(r["bytes"]) for r in bpe.decode_documents(ids, PATH).collect()}
    assert back[10].decode() == "é日本😀 ab" * 30
    assert bpe.round_trip_digests(docs.limit(0), PATH, P.PATTERN).count() == 0


def test_fingerprints(docs):
    rows = fingerprint.edited_pairs(docs).collect()
    assert len(rows) == docs.count()
    order = sorted(docs.collect(), key=lambda r: (-1 if r["doc_id"] is None else r["doc_id"], r["text"] or ""))
    want = {}
    for i, r in enumerate(order):
        text, after = r["text"] or "", order[(i + 1) % len(order)]["text"] or ""
        half = len(text) // 2
        edited = text[: len(text) - half] + after[:half]
        want.setdefault(r["doc_id"], set()).add((len(text), hashlib.sha256(edited.encode()).hexdigest()))
    for r in rows:
        assert (r["n_chars"], r["edited_sha256"]) in want[r["doc_id"]]
    assert fingerprint.edited_pairs(docs.limit(0)).count() == 0


def test_sketch_estimates(spark):
    words = [f"w{i}" for i in range(6000)]
    df = spark.createDataFrame([(" ".join(words), " ".join(words[:600])), ("", ""), ("a b", "a b"), ("a b c", "x y z")], "a string, b string")
    s = df.select(fingerprint.sketch(fingerprint.shingle_hashes(F.col("a"))).alias("a"), fingerprint.sketch(fingerprint.shingle_hashes(F.col("b"))).alias("b"))
    got = s.select(fingerprint.containment(F.col("a"), F.col("b")).alias("c"), fingerprint.jaccard(F.col("a"), F.col("b")).alias("j"), (fingerprint.merge(F.col("a"), F.col("b")) == F.col("a")).alias("m")).collect()
    assert got[0]["c"] > 0.95 and abs(got[0]["j"] - 0.1) < 0.05
    assert got[1]["c"] == got[1]["j"] == got[2]["c"] == 1.0 and got[3]["c"] == 0.0


def test_containment_of_a_short_text_is_never_a_false_zero(spark):
    words = [f"w{i}" for i in range(6000)]
    df = spark.createDataFrame([(" ".join(words[i : i + 14]), " ".join(words)) for i in range(0, 800, 20)], "a string, b string")
    s = df.select(*(fingerprint.sketch(fingerprint.shingle_hashes(F.col(c))).alias(c) for c in "ab"))
    got = s.select(fingerprint.containment(F.col("a"), F.col("b")).alias("c"), fingerprint.compared(F.col("a"), F.col("b")).alias("n")).collect()
    assert {(r["c"], r["n"] > 0) for r in got} == {(1.0, True), (None, False)}


def test_language_of_few_texts_is_sampled_by_row(spark):
    rows = [(i, f"text {i % 2} of {lang}", lang) for lang in ("aa", "bb", "cc", "dd") for i in range(3600)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    drawn = {r["lang"]: r["count"] for r in langid.sampled(df, "lang", "text", 1200).groupBy("lang").count().collect()}
    assert set(drawn) == {"aa", "bb", "cc", "dd"} and all(1000 < n <= 1200 for n in drawn.values())


def test_language(spark, docs):
    rows = [(i, ("der und die ist " if i % 2 else "the and of is ") * 5 + str(i), "de" if i % 2 else "en") for i in range(60)]
    train = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    model = langid.train(train)
    assert model.predict("die der und")[0] == "de" and model.predict("of the and")[0] == "en"
    assert model.predict(None) == model.predict("12 34 !?") == ("und", 0.0)
    got = langid.identify(docs, model, ["doc_id"]).collect()
    assert len(got) == docs.count() and all(0 <= r["score"] <= 1 for r in got)
    assert langid.train(train.limit(0)).predict("abc") == ("und", 0.0)


def test_ftrl_is_sparse_and_temperature_cools():
    rng = np.random.default_rng(0)
    rows = [(np.array([i % 2, 2 + rng.integers(0, 50)]), np.ones(2)) for i in range(400)]
    w = Ftrl(60, 1, "sigmoid", l1=2.0).fit(rows, np.array([[i % 2] for i in range(400)], float), 3).weights()[:, 0]
    assert w[1] > 0.5 > -0.5 > w[0] and (w[2:] == 0).mean() > 0.5
    noisy = rng.normal(0, 5, (300, 3))
    assert temperature(noisy, rng.integers(0, 3, 300)) > 1


def test_toxicity(spark, docs):
    rows = [(i, f"some plain words number {i}" + (" vile idiot" if i % 4 == 0 else "")) for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    labels = df.select("doc_id", F.lit(1).alias("quality"), (F.col("doc_id") % 4 == 0).cast("int").alias("toxic"))
    chain = toxicity.train(df, labels, toxicity.label_categories())
    got = {r["doc_id"]: r["toxic"] for r in toxicity.score(df, chain, ["doc_id"]).collect()}
    assert all((p >= 0.5) == (i % 4 == 0) for i, p in got.items())
    assert toxicity.score(docs, chain, ["doc_id", "text"]).count() == docs.count()
    none = toxicity.train(df, labels.limit(0), toxicity.label_categories())
    assert toxicity.score(docs, none, ["doc_id"]).where("toxic > 0").count() == 0


def test_sharding(spark, docs):
    rows = [(i, "same" if i % 10 == 0 else f"text {i // 2 if i < 40 else i}") for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = sharding.shard_rows(df, shards=5).join(df, "doc_id").collect()
    by = {}
    for r in got:
        by.setdefault(r["shard"], []).append(r["slot"])
    assert sorted(map(len, by.values())) == [40] * 5 and all(sorted(s) == list(range(40)) for s in by.values())
    where = {}
    for r in got:
        where.setdefault(r["text"], set()).add(r["shard"])
    assert all(len(s) == 1 for s in where.values())
    big = df.withColumn("text", F.when(F.col("doc_id") % 3 == 0, "same").otherwise(F.col("text")))
    cut = sharding.shard_rows(big, shards=5).join(big, "doc_id").groupBy("text", "shard").count()
    assert cut.where("text = 'same'").agg(F.max("count")).first()[0] > 67 // 5 + 1  # more together than at the start
    odd = sharding.shard_rows(docs, shards=4)
    sizes = [r["count"] for r in odd.groupBy("shard").count().collect()]
    assert odd.count() == docs.count() and max(sizes) - min(sizes) <= 1
    assert sharding.shard_rows(docs.limit(0)).count() == 0


@pytest.mark.parametrize("linked, size", [(1600, 2), (1600, 10), (1500, 5)])
def test_sharding_keeps_tables_of_copies_together(spark, linked, size):
    rows = [(i, f"copy {i // size}" if i < linked else f"single {i}") for i in range(1600)]
    placed = sharding.shard_rows(spark.createDataFrame(rows, "doc_id bigint, text string"), shards=16).collect()
    counts, where = [0] * 16, {}
    for r in placed:
        counts[r["shard"]] += 1
        where.setdefault(rows[r["doc_id"]][1], set()).add(r["shard"])
    assert len(placed) == 1600 and counts == [100] * 16 and all(len(s) == 1 for s in where.values())


def test_sharding_plan_fills_quotas_and_cuts_only_what_fits_nowhere():
    rng = random.Random(7)
    for _ in range(300):
        shards = rng.randint(1, 7)
        groups = {rng.randint(2, 40): [rng.randint(0, 9) for _ in range(shards)] for _ in range(rng.randint(0, 6))}
        linked = sum(m * sum(k) for m, k in groups.items())
        n = linked + rng.choice([0, rng.randint(0, 200)])
        quota = [n // shards + (s < n % shards) for s in range(shards)]
        whole, pieces, room = sharding.plan(groups, quota)
        used = [sum(t[s] * m for m, t in whole.items()) + sum(k[s] for _, _, k in pieces) for s in range(shards)]
        assert [u + r for u, r in zip(used, room, strict=True)] == quota and min(room) >= 0
        assert all(min(t) >= 0 and sum(t) + sum(m == p[0] for p in pieces) == sum(groups[m]) for m, t in whole.items())
        assert all(sum(k) == m and max(k) < m for m, _, k in pieces)
        if n >= 2 * linked and max(groups, default=0) <= n // (2 * shards):
            assert not pieces  # room enough everywhere


@pytest.mark.parametrize("linked, size", [(1600, 2), (1600, 4), (900, 3)])
def test_propagation_takes_rounds_and_follows_votes(spark, linked, size):
    """Equal to a plain propagation: groups in rank order, each to its best free shard."""
    rows = [(i, f"copy {i // size}" if i < linked else f"single {i}") for i in range(1600)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    placed = {r["doc_id"]: r["shard"] for r in sharding.shard_rows(df, shards=4).collect()}
    start = {r["doc_id"]: r["s"] for r in df.select("doc_id", F.pmod(F.xxhash64(F.lit("start"), "doc_id", F.xxhash64(F.lit("second"), "text", F.length("text"))), F.lit(4)).alias("s")).collect()}
    groups = {}
    for i, t in rows[:linked]:
        groups.setdefault(t, []).append(i)
    stayed = kept = 0
    for members in groups.values():
        votes = [sum(start[i] == s for i in members) for s in range(4)]
        (shard,) = {placed[i] for i in members}  # no group is cut
        stayed += votes[shard]
        kept += max(votes)
    # quotas keep some groups from their best shard, most get it
    assert stayed >= 0.85 * kept


def test_sharding_cuts_a_group_that_no_shard_holds(spark):
    rows = [(i, "hot" if i < 700 else f"t{i // 2}" if i < 1000 else f"s{i}") for i in range(1600)]
    placed = sharding.shard_rows(spark.createDataFrame(rows, "doc_id bigint, text string"), shards=16).collect()
    counts, where = [0] * 16, {}
    for r in placed:
        counts[r["shard"]] += 1
        where.setdefault(rows[r["doc_id"]][1], set()).add(r["shard"])
    assert counts == [100] * 16 and len(where["hot"]) == 7 and all(len(s) == 1 for t, s in where.items() if t != "hot")


def spark_xxhash(parts):
    h = 42
    for x in parts:
        h = xxhash.xxh64_intdigest(x.encode(), h)
    return h - (1 << 64) if h >= 1 << 63 else h


def plain_sketch(text):
    words = [w for w in re.split(r"[\x20\x09-\x0D]+", text.lower()) if w]
    k = fingerprint.WORDS
    hashes = sorted({spark_xxhash(words[i : i + k]) for i in range(max(1, len(words) - k + 1))} if words else set())
    low = [h for h in hashes if h < fingerprint.THRESHOLD]
    return low if len(low) >= fingerprint.FLOOR else hashes[: fingerprint.FLOOR]


def plain_likeness(a, b):
    def top(s):
        if len(s) < fingerprint.FLOOR:
            return 1 << 63  # all hashes of the document
        return s[-1] if s[-1] >= fingerprint.THRESHOLD else fingerprint.THRESHOLD

    limit = min(top(a), top(b))
    x, y = {h for h in a if h <= limit}, {h for h in b if h <= limit}
    if not x and not y and not (a or b):
        return 1.0
    return len(x & y) / min(len(x), len(y)) if x and y else 0.0


def test_fingerprint_query_equals_a_plain_sketch(spark, monkeypatch, tmp_path):
    """Whole query against Python, over several buckets of the successor search."""
    monkeypatch.setattr(fingerprint, "BUCKET_ROWS", 7)
    rng = random.Random(11)
    texts = [" ".join(rng.choice(["Alpha", "beta", "gamma", "delta\t", "é\n"]) + str(rng.randint(0, 60)) for _ in range(rng.choice([0, 1, 3, 12, 40, 400, 3000]))) for _ in range(90)]
    rows = [(i * 3 - 40, t) for i, t in enumerate(texts)] + [(1000, texts[8] + " and more"), (1001, texts[8]), (1002, None)]
    spark.createDataFrame(rows, "doc_id bigint, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got = {r["doc_id"]: r for r in queries.op3_fingerprints(spark, str(tmp_path)).collect()}
    assert len(got) == len(rows)
    for at, (i, t) in enumerate(rows):
        text, after = t or "", rows[(at + 1) % len(rows)][1] or ""
        half = len(text) // 2
        edited = text[: len(text) - half] + after[:half]
        own, changed, following = plain_sketch(text), plain_sketch(edited), plain_sketch(after)
        r = got[i]
        assert r["n_chars"] == len(text) and r["edited_sha256"] == hashlib.sha256(edited.encode()).hexdigest()
        assert r["fingerprint"] == ",".join(f"{h & (1 << 64) - 1:x}" for h in own)
        assert r["edited_fingerprint"] == ",".join(f"{h & (1 << 64) - 1:x}" for h in changed)
        assert r["near_edited"] == pytest.approx(plain_likeness(own, changed)) and r["near_next"] == pytest.approx(plain_likeness(own, following))


def test_letters_of_every_plane_and_whole_words_count():
    assert features.has_letter(features.folded("\U00030000")) and not features.has_letter(features.folded("12 \u2028 !"))
    assert all(features.has_letter(features.folded(chr(c))) == chr(c).isalpha() for c in (*range(0x3000), *range(0x2FA00, 0x32000)))
    a, b = ("x" * 60 + "a", "x" * 60 + "b")
    assert features.word_features(features.folded(a), 17).tolist() != features.word_features(features.folded(b), 17).tolist()
    for text in ("one two Three", "é日本 x" * 9, "q" * 100 + " w"):
        f = features.word_features(features.folded(text), 17)
        assert len(f) and f.tolist() == features.word_features(features.folded(text + " " + text), 17).tolist()


def test_a_sample_is_bounded_exactly(spark):
    rows = [(1, "the same row", "aa")] * 5000 + [(i, f"text {i}", "aa") for i in range(2, 3000)] + [(9, "only", "bb")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, lang string")
    drawn = {r["lang"]: r["count"] for r in langid.sampled(df, "lang", "text", 500).groupBy("lang").count().collect()}
    assert drawn["aa"] <= 500 and drawn["bb"] == 1


def test_language_equals_a_plain_prediction(spark, docs):
    """Features, weights and temperature put together by loops over characters."""
    rows = [(i, ("der und die ist " if i % 2 else "the and of is ") * 3 + str(i), "de" if i % 2 else "en") for i in range(80)]
    model = langid.train(spark.createDataFrame(rows, "doc_id bigint, text string, lang string"))
    for text in ("Der Hund und the cat", "of, and; IS!", "zzz", "é日本"):
        kept = "".join(c.lower() if c.isalpha() else " " for c in text)
        points = [ord(c) for c in " " + re.sub(" +", " ", kept.strip()) + " "]
        counts = {}
        for size in (1, 2, 3):
            for at in range(len(points) - size + 1):
                h = 0
                for c in points[at : at + size]:
                    h = (h * 1000003 + c) & 0xFFFFFFFF
                h = (h + size) * 0x9E3779B1 & 0xFFFFFFFF
                h ^= h >> 15
                h = (h * 0x85EBCA6B & 0xFFFFFFFF) >> (32 - langid.BITS)
                counts[h] = counts.get(h, 0) + 1
        x = {h: (1 + math.log(k)) * model.idf[h] for h, k in counts.items()}
        norm = math.sqrt(sum(v * v for v in x.values()))
        z = [sum(v / norm * model.weights[h, c] for h, v in x.items()) / model.heat for c in range(len(model.languages))]
        p = [math.exp(a) / sum(map(math.exp, z)) for a in z]
        assert model.predict(text) == (model.languages[int(np.argmax(p))], pytest.approx(max(p)))
    assert (model.weights == 0).mean() > 0.5  # sparse


def test_toxicity_chain_equals_plain_loops():
    rng = random.Random(2)
    words = [np.unique(np.array(sorted(rng.sample(range(300), 6)))) for _ in range(120)]
    labels = np.array([[int(w.min() < 30), int(w.max() > 280), int(w.min() < 30 or rng.random() < 0.1)] for w in words])
    chain = toxicity.Chain(["one", "two", "three"]).fit(words, labels)
    base = 1 << toxicity.BITS
    for w in [*words[:10], np.zeros(0, np.int64)]:
        said = []
        for k, weights in enumerate(chain.weights):
            z = weights[base] + sum(weights[i] for i in w) + sum(weights[base + 1 + j] * said[j] for j in range(k))
            said.append(1 / (1 + math.exp(-z)))
        assert chain.predict(w) == pytest.approx(said)
    assert np.mean([(chain.predict(w)[2] >= 0.5) == y[2] for w, y in zip(words, labels, strict=True)]) > 0.8


def test_licenses(spark, docs):
    rows = [(1, "Copyright (c) 2020 Someone\nRELEASED under the MIT Licence!"), (2, "intro\nLicensed under CC BY-NC 4.0.\nend"), (3, "under no licence"), (4, None), (5, "")]
    got = licenses.scan(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()
    assert {(r["doc_id"], r["license"], r["whole"], r["n_lines"]) for r in got} == {(1, "MIT", True, 1), (2, "CC-BY-NC-4.0", False, 1)}
    assert licenses.scan(docs).count() == 0 and licenses.scan(docs.limit(0)).count() == 0


MIT = """Permission is hereby granted, free of charge, to any person obtaining a copy of this software and associated documentation files (the "Software"), to deal in the Software without restriction, including without limitation the rights to use, copy, modify, merge, publish, distribute, sublicense, and/or sell copies of the Software, and to permit persons to whom the Software is furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all copies or substantial portions of the Software.

THE SOFTWARE IS PROVIDED "AS IS", WITHOUT WARRANTY OF ANY KIND, EXPRESS OR IMPLIED, INCLUDING BUT NOT LIMITED TO THE WARRANTIES OF MERCHANTABILITY, FITNESS FOR A PARTICULAR PURPOSE AND NONINFRINGEMENT. IN NO EVENT SHALL THE AUTHORS OR COPYRIGHT HOLDERS BE LIABLE FOR ANY CLAIM, DAMAGES OR OTHER LIABILITY, WHETHER IN AN ACTION OF CONTRACT, TORT OR OTHERWISE, ARISING FROM, OUT OF OR IN CONNECTION WITH THE SOFTWARE OR THE USE OR OTHER DEALINGS IN THE SOFTWARE."""


def test_licenses_over_several_lines(spark):
    isc, fsfap = (dict(licenses.CATALOGUE)[k] for k in ("ISC", "FSFAP"))
    rows = [
        (1, "intro\nLicensed under the Apache License,\nVersion 2.0.\nend"),
        (2, "/*\n" + "\n".join(" * " + x for x in textwrap.wrap(isc, 40)) + "\n */\nint main;"),
        (3, "Copyright (c) 2001 A\n\n" + textwrap.fill(fsfap, 60)),
        (4, "MIT License\n\nCopyright 2020 Some One\n\n" + textwrap.fill(MIT, 72)),
        (5, "// the code below\n" + "\n".join("// " + x for x in textwrap.wrap(MIT, 19)) + "\nrest"),
        (6, "say Licensed under the Apache License,\nVersion 2.0."),  # begins within a line
        (7, "Licensed under the Apache License,\nVersion 2.0. Or not"),  # ends within a line
        (8, "Released under the MIT License.\nReleased under the\nMIT License.\nLicensed under CC BY-NC 4.0."),
        (9, "Released under the MIT License.\r\nCopyright Some One\r\n"),
    ]
    got = {(r["doc_id"], r["license"]): (r["whole"], r["n_lines"]) for r in licenses.scan(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert got == {
        (1, "Apache-2.0"): (False, 2), (2, "ISC"): (False, len(textwrap.wrap(isc, 40))), (3, "FSFAP"): (True, len(textwrap.wrap(fsfap, 60))),
        (4, "MIT"): (True, 1 + len(textwrap.wrap(MIT, 72))), (5, "MIT"): (False, len(textwrap.wrap(MIT, 19))),
        (8, "MIT"): (False, 3), (8, "CC-BY-NC-4.0"): (False, 1), (9, "MIT"): (True, 1),
    }


def test_licenses_of_verbatim_files(spark):
    folder = Path("/usr/share/common-licenses")
    names = {"Apache-2.0": "Apache-2.0", "GPL-2": "GPL-2.0-only", "GPL-3": "GPL-3.0-only", "LGPL-2.1": "LGPL-2.1-only", "MPL-2.0": "MPL-2.0", "BSD": "BSD-3-Clause"}
    found = [(i, name, (folder / f).read_text()) for i, (f, name) in enumerate(names.items()) if (folder / f).exists()]
    if not found:
        pytest.skip("no licence files here")
    got = licenses.scan(spark.createDataFrame([(i, t) for i, _, t in found], "doc_id bigint, text string")).collect()
    assert {(r["doc_id"], r["license"]) for r in got if r["whole"]} == {(i, name) for i, name, _ in found}


def test_packing_equals_a_plain_search():
    rng = random.Random(2)
    sizes = [rng.randint(1, 140) for _ in range(300)]
    clusters = [rng.randint(0, 60) for _ in sizes]
    sources = [rng.choice(["hot", "hot", "b", "c", None]) for _ in sizes]
    got = packing.pack_group(sizes, clusters, sources, 100, 2)
    bins: list[dict] = []
    want = {}
    items = sorted(((s % 100, i) for i, s in enumerate(sizes) if s % 100), key=lambda x: (-x[0], x[1]))
    shared = {c for c in clusters if clusters.count(c) > 1}
    for size, i in items:
        fit = [b for b in bins if b["left"] >= size and not (clusters[i] in shared and clusters[i] in b["clusters"]) and (sources[i] is None or b["sources"].count(sources[i]) < 2)]
        best = min(fit, key=lambda b: b["left"])["left"] if fit else None
        want[i] = best
        # follow the packer's own choice among equally tight bins
        chosen = next(b for b in got if b[0] == i and b[3] == size and b[2] == sizes[i] // 100 * 100)
        b = next((b for b in bins if b["id"] == chosen[4]), None)
        if b is None:
            assert best is None
            b = {"id": chosen[4], "left": 100, "clusters": set(), "sources": []}
            bins.append(b)
        else:
            assert b["left"] == best and b in fit
        b["left"] -= size
        b["clusters"].add(clusters[i])
        b["sources"].append(sources[i])
    assert sum(x[3] for x in got) == sum(sizes)


def test_packing_on_edge_cases(docs):
    got = packing.pack(docs, capacity=300).collect()
    by = {}
    for r in got:
        by.setdefault(r["doc_id"], 0)
        by[r["doc_id"]] += r["length"]
    sizes = {}
    for r in docs.collect():
        sizes[r["doc_id"]] = sizes.get(r["doc_id"], 0) + len((r["text"] or "").encode())
    assert by == {k: v for k, v in sizes.items() if v}
    assert packing.pack(docs.limit(0)).count() == 0
