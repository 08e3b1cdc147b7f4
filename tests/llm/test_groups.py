import hashlib
import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from placegraph.llm import components, minhash, repeats, topk
from placegraph.llm.components import connected_components
from placegraph.llm.shingles import shingle_set


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in text or ""))


def brute_groups(rows, k, percent):
    sets = {}
    for i, t in rows:
        w = words(t)
        s = {tuple(w[j : j + k]) for j in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set())
        sets[i] = s
    up = {i: i for i in sets}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and sets[b]:
                both = len(sets[a] & sets[b])
                if 100 * both >= percent * (len(sets[a]) + len(sets[b]) - both):
                    x, y = root(a), root(b)
                    up[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), root(i)) for i in sets}


def test_shingle_sets_agree_with_tuples():
    for t in ("", None, "a", "a b", "A  b\tc\nd b c", "é É ß x y"):
        w = words(t)
        want = len({tuple(w[j : j + 2]) for j in range(len(w) - 1)}) if len(w) > 1 else len(w[:1])
        assert len(shingle_set(t, 2)) == want
    assert (shingle_set("Aa bB", 2) == shingle_set("aA Bb", 2)).all()


@pytest.mark.parametrize("joined", [8, 1])
def test_near_duplicates_equal_brute_force(spark, monkeypatch, joined):
    """Chains of edits, so that many members of one bucket are no links of its first."""
    monkeypatch.setattr(minhash, "JOINED", joined)
    monkeypatch.setattr(minhash, "TILE", 16)
    rng = random.Random(9)
    rows, base = [], [f"w{i}" for i in range(60)]
    for i in range(70):
        text = list(base)
        for _ in range(i % 9):
            text[rng.randrange(60)] = f"x{rng.randrange(40)}"
        rows.append((i, " ".join(text)))
    rows += [(100 + i, " ".join(f"u{i}v{j}" for j in range(30))) for i in range(10)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    want = brute_groups(rows, 2, 80)
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in minhash.groups(df, words=2).collect()}
    assert got == want


def test_near_duplicates_on_edge_cases(docs):
    got = minhash.groups(docs, words=2).collect()
    assert len(got) == docs.count()
    by = {r["doc_id"]: r for r in got}
    assert by[1]["n_shingles"] == 0 and by[1]["kept"] and by[2]["component_id"] == 2
    assert by[9]["component_id"] == 8 and not by[9]["kept"]
    assert by[None]["kept"] and by[None]["component_id"] is None
    assert minhash.groups(docs.limit(0)).count() == 0


@pytest.mark.parametrize("finished", [100_000, 3])
def test_components(spark, monkeypatch, finished):
    monkeypatch.setattr(components, "FINISHED", finished)
    e = spark.createDataFrame([(1, 2), (2, 3), (7, 9), (9, 8), (4, 4), (20, 21), (21, 22), (22, 23), (23, 24)], "a bigint, b bigint")
    assert dict(map(tuple, connected_components(e).collect())) == {1: 1, 2: 1, 3: 1, 7: 7, 8: 7, 9: 7, 20: 20, 21: 20, 22: 20, 23: 20, 24: 20}
    assert connected_components(e.limit(0)).count() == 0


def brute_repeats(raws, length):
    seen = {}
    for i, raw in enumerate(raws):
        for k in range(len(raw) - length + 1):
            seen.setdefault(raw[k : k + length], set()).add((i, k))
    out = []
    for i, raw in enumerate(raws):
        mark = np.zeros(len(raw), bool)
        for k in range(len(raw) - length + 1):
            if len(seen[raw[k : k + length]]) > 1:
                mark[k : k + length] = True
        out.append(mark)
    return out


@pytest.mark.parametrize("shared", [2000, 1])
def test_repeats_equal_brute_force(spark, monkeypatch, shared):
    monkeypatch.setattr(repeats, "SHARED", shared)
    monkeypatch.setattr(repeats, "PART_SLICES", 7)
    monkeypatch.setattr(repeats, "BUCKET_STRINGS", 50)
    rng = random.Random(4)
    passages = ["".join(rng.choice("abcdé ") for _ in range(n)) for n in (25, 60, 140)]
    texts = []
    for i in range(40):
        parts = ["".join(rng.choice("abcdef") for _ in range(rng.randint(0, 90)))]
        parts += [rng.choice(passages) for _ in range(i % 3)]
        parts += ["ab" * rng.randint(0, 30), "".join(rng.choice("abcdef") for _ in range(rng.randint(0, 40)))]
        texts.append("".join(parts))
    texts += ["", None, "q" * 90, texts[3], texts[3]]
    rows = [(i, t) for i, t in enumerate(texts)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r["doc_id"]: r for r in repeats.remove(df, ["doc_id"], repeats.digest, "n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string", length=30, gram=8).collect()}
    raws = [(t or "").encode() for t in texts]
    for i, mark in enumerate(brute_repeats(raws, 30)):
        kept = bytes(b for b, m in zip(raws[i], mark, strict=True) if not m)
        spans = int((np.diff(np.concatenate([[0], mark.astype(int)])) == 1).sum())
        assert (got[i]["n_bytes"], got[i]["n_removed"], got[i]["n_spans"], got[i]["kept_sha256"]) == (len(raws[i]), int(mark.sum()), spans, hashlib.sha256(kept).hexdigest())


def test_repeats_on_edge_cases(docs):
    got = repeats.remove(docs, ["doc_id", "size"], repeats.kept_text, "kept string").collect()
    by = {r["doc_id"]: r["kept"] for r in got}
    assert len(got) == docs.count() and by[1] == by[2] == "" and by[3] == "one"
    assert by[11] == "" and by[6].startswith("tail of it") and "passage" not in by[12]
    assert repeats.remove(docs.limit(0), ["doc_id"], repeats.kept_text, "kept string").count() == 0


def test_maximal_repeats():
    found = repeats.maximal_repeats([b"xxabcdefyy", b"zabcdefw", b"abcdq"], 4)
    assert {(size, tuple(sorted(p))) for size, p in found} == {(6, ((0, 2), (1, 1))), (4, ((0, 2), (1, 1), (2, 0)))}
    assert repeats.maximal_repeats([b"abc"], 4) == []


def test_top_k(spark):
    rng = np.random.default_rng(1)
    vectors = [rng.normal(0, 1, 6).round(1).tolist() for _ in range(150)] + [[0.5] * 6] * 40
    rows = [(i, v) for i, v in enumerate(vectors)] + [(900, None), (950, [1.0, None]), (1000, [float("nan")] * 6), (1050, [float("inf")] * 6)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<float>")
    got = topk.top_k(topk.quantized(df), F.col("id") % 10 == 0, k=5).collect()
    m = np.floor(256 * np.array(vectors, np.float32).astype(float)).astype(np.int64)
    for i in range(0, 190, 10):
        s = m @ m[i]
        best = [j for j in np.lexsort((np.arange(190), -s)) if j != i][:5]
        mine = sorted((r["rank"], r["id"], r["score"]) for r in got if r["query_id"] == i)
        assert mine == [(k + 1, j, int(s[j])) for k, j in enumerate(best)]
    assert {r["query_id"] for r in got} == set(range(0, 190, 10))
    assert topk.top_k(topk.quantized(df.limit(0)), F.col("id") % 10 == 0).count() == 0
    assert topk.top_k(topk.quantized(df.where("vec_id < 3")), F.col("id") % 10 == 0).count() == 2


def brute_top_k(rows, k):
    """``rows``: distinct (id, integer vector); {(query id, vector): [(id, score)]}."""
    m = np.array([v for _, v in rows], np.int64)
    ids = np.array([i for i, _ in rows])
    out = {}
    for q, (i, v) in enumerate(rows):
        if i % 20 == 0:
            s = m @ m[q]
            best = [j for j in np.lexsort((ids, -s)) if j != q][:k]
            out.setdefault(i, []).append([(int(ids[j]), int(s[j])) for j in best])
    return {i: sorted(x) for i, x in out.items()}


@pytest.mark.parametrize("spread", [1.0, 0.05])
def test_top_k_over_many_cells(spark, monkeypatch, spread):
    """Clustered vectors, so that bounds leave cells out; blocks of a few rows; ids that stand
    with two vectors; ties."""
    monkeypatch.setattr(topk, "pivots_of", lambda n: 40)
    monkeypatch.setattr(topk, "BLOCK_ROWS", 8)
    monkeypatch.setattr(topk, "QUERY_ROWS", 3)
    rng = np.random.default_rng(5)
    centres = rng.normal(0, 1, (12, 6))
    vectors = [(centres[i % 12] + spread * rng.normal(0, 1, 6)).round(2) for i in range(600)]
    rows = [(i % 590, v.tolist()) for i, v in enumerate(vectors)]
    df = spark.createDataFrame(rows + rows[:30], "vec_id bigint, embedding array<double>")
    got = {}
    for r in topk.top_k(topk.quantized(df), F.col("id") % 20 == 0, k=5).collect():
        got.setdefault(r["query_id"], []).append((r["rank"], r["id"], r["score"]))
    whole = [(i, np.floor(256 * np.array(v)).astype(np.int64)) for i, v in rows]
    want = brute_top_k(whole, 5)
    assert set(got) == set(want)
    for i, lists in want.items():
        flat = sorted((rank + 1, j, s) for one in lists for rank, (j, s) in enumerate(one))
        assert sorted(got[i]) == flat
