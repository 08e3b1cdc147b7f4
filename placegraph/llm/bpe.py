"""Byte-level BPE with two tiers.

Tier 1 asks a minimal perfect hash whether the whole pre-token is a vocabulary
entry. Tier 2 merges the bytes of every other pre-token with a heap over a doubly
linked list, so a pre-token of n bytes costs O(n log n) whatever its length.

Null texts count as empty: no ids, and the digests are those of empty input. A text
of any length is split whole; only distinct pre-tokens are memorised, in a bounded map.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator
from heapq import heapify, heappop, heappush

import numpy as np
import pyarrow as pa
import regex
import xxhash
from pyspark.sql import DataFrame

#: Entries of each of the two generations of a worker's memo of pre-tokens.
MEMO = 300_000
#: Merge pairs remembered per worker before they are forgotten.
PAIR_MEMO = 600_000

# Below U+0250 the classes of the split pattern are short lists, and the standard
# matcher with those lists is much faster than property lookups.
_LATIN_L = "A-Za-zªµºÀ-ÖØ-öø-ɏ"
_LATIN_N = "0-9²³¹¼-¾"
_LATIN_S = "\t-\r \x85\xa0"


def read_ranks(path: str) -> dict[bytes, int]:
    """Ranks of a ``.tiktoken`` file: base64 token, blank, rank."""
    with open(path, "rb") as lines:
        pairs = (line.split() for line in lines if line.strip())
        return {base64.b64decode(token): int(rank) for token, rank in pairs}


class PerfectHash:
    """Minimal perfect hash over byte strings by hash-and-displace.

    Keys are thrown into buckets; the fullest buckets first look for a displacement
    that sends all their keys to free slots; single keys take what is left directly.
    """

    def __init__(self, keys: list[bytes], values: list[int], load: int = 2):
        n = len(keys)
        self.n, self.n_buckets = n, max(1, -(-n // load))
        buckets: list[list[int]] = [[] for _ in range(self.n_buckets)]
        hashes = [xxhash.xxh3_64_intdigest(k) for k in keys]
        for i, h in enumerate(hashes):
            buckets[(h >> 40) % self.n_buckets].append(i)
        slot_of, taken = [0] * n, bytearray(n)
        shift = [0] * self.n_buckets
        singles = []
        for b in sorted(range(self.n_buckets), key=lambda b: -len(buckets[b])):
            members = buckets[b]
            if len(members) <= 1:
                singles.append(b)
                continue
            d = 0
            while True:
                slots = {self._slot(hashes[i], d) for i in members}
                if len(slots) == len(members) and not any(taken[s] for s in slots):
                    break
                d += 1
            shift[b] = d
            for i in members:
                s = self._slot(hashes[i], d)
                slot_of[i], taken[s] = s, 1
        free = (s for s in range(n) if not taken[s])
        for b in singles:
            for i in buckets[b]:
                slot_of[i] = next(free)
                shift[b] = ~slot_of[i]
        self.shift = shift
        self.keys: list[bytes] = [b""] * n
        self.values = [0] * n
        for i, s in enumerate(slot_of):
            self.keys[s], self.values[s] = keys[i], values[i]

    def _slot(self, h: int, d: int) -> int:
        return ((h & 0xFFFFF) + d * ((h >> 20 & 0xFFFFF) | 1) + (d * d)) % self.n

    def get(self, key: bytes) -> int | None:
        if not self.n:
            return None
        h = xxhash.xxh3_64_intdigest(key)
        d = self.shift[(h >> 40) % self.n_buckets]
        s = ~d if d < 0 else self._slot(h, d)
        return self.values[s] if self.keys[s] == key else None


class ByteBPE:
    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.pattern = pattern
        self.whole = PerfectHash(list(ranks), list(ranks.values()))
        self.ranks = ranks
        self.token = {i: t for t, i in ranks.items()}
        self._rebuild()

    def _rebuild(self) -> None:
        self.single = [self.ranks.get(bytes([b])) for b in range(256)]
        # regex counts U+001C to U+001F as blank, the white-space property does not
        self._any = regex.compile(self.pattern.replace(r"[^\s\p", r"[^\p{White_Space}\p").replace(r"\s", r"\p{White_Space}").replace(r"(?!\S)", r"(?!\P{White_Space})"))
        latin = self.pattern.replace(r"[^\s\p{L}\p{N}]", f"[^{_LATIN_S}{_LATIN_L}{_LATIN_N}]").replace(r"\p{L}", f"[{_LATIN_L}]").replace(r"\p{N}", f"[{_LATIN_N}]").replace(r"\s", f"[{_LATIN_S}]").replace(r"(?!\S)", f"(?![^{_LATIN_S}])")
        self._latin = re.compile(latin)
        self._beyond = re.compile("[^\x00-ɏ]")
        self._pairs: dict[int, int] = {}
        self.text_of = {str(i): t for i, t in self.token.items()}

    def __getstate__(self):
        return {k: self.__dict__[k] for k in ("pattern", "whole", "ranks", "token")}

    def __setstate__(self, state):
        self.__dict__.update(state)
        self._rebuild()

    def split(self, text: str) -> list[str]:
        return (self._any if self._beyond.search(text) else self._latin).findall(text)

    def piece(self, raw: bytes) -> list[int]:
        """Ids of one pre-token."""
        found = self.whole.get(raw)
        return [found] if found is not None else self._merge(raw)

    def _merge(self, raw: bytes) -> list[int]:
        """Merge bytes by rank, the leftmost of equal ranks first. Heap entries hold rank
        and place in one integer; an entry whose pair has changed since is skipped."""
        pairs, token, ranks = self._pairs, self.token, self.ranks
        if len(pairs) > PAIR_MEMO:
            pairs.clear()
        single = self.single
        ids = [single[b] for b in raw]
        n = len(ids)
        heap = []
        for i in range(n - 1):
            key = ids[i] << 20 | ids[i + 1]
            r = pairs.get(key)
            if r is None:
                r = pairs[key] = ranks.get(raw[i : i + 2], -1)
            if r >= 0:
                heap.append(r << 40 | i)
        heapify(heap)
        after, before = [*range(1, n + 1)], [*range(-1, n - 1)]
        while heap:
            top = heappop(heap)
            r, i = top >> 40, top & 0xFFFFFFFFFF
            j = after[i]
            if j >= n or ids[i] < 0 or pairs.get(ids[i] << 20 | ids[j], -1) != r:
                continue
            ids[i], ids[j] = r, -1
            k = after[i] = after[j]
            if k < n:
                before[k] = i
                key = r << 20 | ids[k]
                x = pairs.get(key)
                if x is None:
                    x = pairs[key] = ranks.get(token[r] + token[ids[k]], -1)
                if x >= 0:
                    heappush(heap, x << 40 | i)
            h = before[i]
            if h >= 0:
                key = ids[h] << 20 | r
                x = pairs.get(key)
                if x is None:
                    x = pairs[key] = ranks.get(token[ids[h]] + token[r], -1)
                if x >= 0:
                    heappush(heap, x << 40 | h)
        return [x for x in ids if x >= 0]

    def encode(self, text: str | None) -> list[int]:
        return [i for t in self.split(text or "") for i in self.piece(t.encode())]

    def decode(self, ids) -> bytes:
        return b"".join(map(self.token.__getitem__, ids))


class _Memo(dict):
    """Pre-token to the decimal form of its ids. A full memo becomes the old generation,
    from which what is asked for again moves back."""

    def __init__(self, bpe: ByteBPE):
        super().__init__()
        self.bpe, self.old = bpe, {}

    def __missing__(self, token: str) -> str:
        value = self.old.get(token)
        if value is None:
            value = ",".join(map(str, self.bpe.piece(token.encode())))
        if len(token) <= 64:
            if len(self) >= MEMO:
                self.old = dict(self)
                self.clear()
            self[token] = value
        return value


def tokenizer(path: str, pattern: str) -> ByteBPE:
    return ByteBPE(read_ranks(path), pattern)


def _mapper(df: DataFrame, id_col: str, text_col: str, path: str, pattern: str, out, schema: str) -> DataFrame:
    """Run ``out(bpe, memo, text)`` over every text. The tokenizer is built once on the
    driver and broadcast; its size is that of the vocabulary, not of the data."""
    shared = df.sparkSession.sparkContext.broadcast(tokenizer(path, pattern))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        bpe = shared.value
        memo = bpe.__dict__.setdefault("memo", _Memo(bpe))
        for batch in batches:
            ids, texts = batch.column(0), batch.column(1)
            for at in range(0, len(texts), 1000):
                part = texts.slice(at, 1000)
                rows = [out(bpe, memo, t.as_py() or "") for t in part]
                columns = [pa.array(c) for c in zip(*rows, strict=True)]
                yield pa.RecordBatch.from_arrays([ids.slice(at, 1000), *columns], names)

    id_type = df.schema[id_col].dataType.simpleString()
    names = [id_col, *(c.split()[0] for c in schema.split(", "))]
    return df.select(id_col, text_col).mapInArrow(run, f"`{id_col}` {id_type}, {schema}")


def encode_documents(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document with its ids."""

    def ids(bpe, memo, text):
        joined = ",".join(map(memo.__getitem__, bpe.split(text)))
        return (np.array(joined.split(","), dtype=np.int32) if joined else np.zeros(0, np.int32),)

    return _mapper(df, id_col, text_col, path, pattern, ids, "ids array<int>")


def decode_documents(df: DataFrame, path: str, id_col: str = "doc_id", ids_col: str = "ids") -> DataFrame:
    """Bytes of every id list; a null list decodes to nothing."""
    shared = df.sparkSession.sparkContext.broadcast({i: t for t, i in read_ranks(path).items()})

    def run(batches):
        token = shared.value
        for batch in batches:
            raw = [b"".join(token[i] for i in x.as_py() or ()) for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(raw, pa.binary())], [id_col, "bytes"])

    id_type = df.schema[id_col].dataType.simpleString()
    return df.select(id_col, ids_col).mapInArrow(run, f"`{id_col}` {id_type}, bytes binary")


def round_trip_digests(df: DataFrame, path: str, pattern: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Encode, decode what was encoded, and keep only counts and digests."""

    def digests(bpe, memo, text):
        joined = ",".join(map(memo.__getitem__, bpe.split(text)))
        listed = joined.split(",") if joined else []
        decoded = b"".join(map(bpe.text_of.__getitem__, listed))
        return len(listed), hashlib.sha256(joined.encode()).hexdigest(), hashlib.sha256(decoded).hexdigest()

    return _mapper(df, id_col, text_col, path, pattern, digests, "n_tokens bigint, ids_sha256 string, decoded_sha256 string")
