"""The fixed-weight forward passes over batches of pairs.

``NumPy`` renders the formulas of ``fixed.Scores`` as Python text, so the scores are those of
the SQL forms; numbers are arrays over the pairs, which lie in the last axis. Pairs of equal
numbers of tokens are scored together. Only bucket numbers of words travel with a pair; the
frozen vectors of the bounded vocabulary are sent with the function.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa

from placegraph.functions.dialect import Dialect
from placegraph.models import fixed

#: Rows gathered before they are grouped by numbers of tokens, and numbers held by a group of
#: tokens at once.
GATHERED, HELD = 1 << 16, 1 << 21


class NumPy(Dialect):
    """Vectors have their components, and sequences their tokens, in the leading axes."""

    def lambda_(self, names, body):
        return f"(lambda {', '.join(names)}: {body})"

    def let(self, value, body):
        v = self.name()
        return f"(lambda {v}: {body(v)})({value})"

    def map(self, x, body):
        return f"each({x}, {self.fn(body)})"

    def array(self, items):
        return f"stack([{', '.join(items)}])"

    def get(self, x, i):
        return f"{x}[{i}]"

    def size(self, x):
        return f"len({x})"

    def dot(self, a, b):
        return f"total({a} * {b})"

    def sum(self, x):
        return f"total({x})"

    def max(self, x):
        return f"{x}.max(axis=0)"

    def zip(self, a, b, body):
        v, w = self.name(), self.name()
        return f"{self.lambda_([v, w], body(v, w))}({a}, {b})"

    def concat(self, a, b):
        return f"joined({a}, {b})"

    def dots(self, sequence, token, by):
        return f"(products({sequence}, {token}) / {self.number(by)})"

    def weighted(self, vectors, weights, width):
        return f"weighed({vectors}, {weights})"


def stack(items: list) -> np.ndarray:
    if all(np.ndim(x) == 0 for x in items):
        return np.array(items, float)[:, None]
    return np.stack(np.broadcast_arrays(*items))


def each(x: np.ndarray, f) -> np.ndarray:
    if x.ndim == 2:  # numbers: what is done to one is done to all
        out = f(x)
        if np.shape(out) == x.shape:
            return out
    return stack([f(e) for e in x])


def total(x: np.ndarray) -> np.ndarray:
    out = np.zeros(x.shape[1:])
    for row in x:  # in order, as the engines add
        out = out + row
    return out


def joined(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    n = max(a.shape[-1], b.shape[-1])
    return np.concatenate([np.broadcast_to(x, (*x.shape[:-1], n)) for x in (a, b)])


def weighed(vectors: np.ndarray, weights: np.ndarray) -> np.ndarray:
    return np.einsum("lwn,ln->wn", vectors, weights)


def products(sequence: np.ndarray, token: np.ndarray) -> np.ndarray:
    return np.einsum("lwn,wn->ln", sequence, token)


def greatest(*x):
    out = x[0]
    for y in x[1:]:
        out = np.maximum(out, y)
    return out


_NAMES = {"stack": stack, "each": each, "total": total, "joined": joined, "weighed": weighed, "products": products, "greatest": greatest, "exp": np.exp, "sqrt": np.sqrt, "len": len}


def _compiled(text: str):
    return compile(re.sub(r"CAST\(([^() ]+) AS DOUBLE\)", r"(\1)", text), "<scores>", "eval")


def program(model: str, words: dict | None) -> list[tuple[str, object]]:
    """Values to compute in order, the last of them the probabilities."""
    d = NumPy()
    scores = fixed.Scores(d, {c: c for c in ("H", "T", "MH", "MT", "GH", "GT", "P", "S", "G", "N", "delta")}, words)
    marks = [d.array([d.vector(fixed.bias(k, fixed.WIDTH))]) for k in (1, 2)]
    steps = [("P", d.concat(d.concat(marks[0], "H"), d.concat(marks[1], "T")))] if model not in VECTORS_ONLY else []
    if model in ("full", "dot"):
        steps += [("S", scores.attended("P")), ("G", scores.distance())]
    return [(name, _compiled(text)) for name, text in [*steps, ("prob", d.softmax(scores.logits(model)))]]


#: Models that read no tokens, and what each reads beside them.
VECTORS_ONLY = ("translation", "dual_role", "complex_text", "distance_only")
BESIDE = {"translation": ["MH", "MT"], "dual_role": ["MH", "MT"], "complex_text": ["MH", "MT"], "siamese": ["MT"], "pair_geohash": ["GH", "GT"], "concat_geo": ["N"]}


def columns(model: str) -> list[str]:
    return [*([] if model in VECTORS_ONLY else ["H", "T"]), *BESIDE.get(model, [])]


def scorer(model: str, buckets: np.ndarray, vectors: np.ndarray, words: dict | None):
    """A function for ``mapInArrow`` on ``head, tail, delta`` and ``columns(model)``: token
    sequences (H, T, GH, GT) as bucket numbers, vectors (MH, MT, N) as they are."""
    wanted = columns(model)
    order = np.argsort(buckets)
    buckets, vectors = buckets[order], vectors[order]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        steps = program(model, words)
        held: list[pa.RecordBatch] = []
        for batch in batches:
            held.append(batch)
            if sum(b.num_rows for b in held) >= GATHERED:
                yield scored(held, steps)
                held = []
        if sum(b.num_rows for b in held):
            yield scored(held, steps)

    def scored(held: list[pa.RecordBatch], steps) -> pa.RecordBatch:
        rows = pa.Table.from_batches(held).combine_chunks()
        delta = rows.column("delta").to_numpy()
        flat, start, size = {}, {}, {}
        for c in wanted:
            lists = rows.column(c).combine_chunks()
            lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
            offsets = lists.offsets.to_numpy()
            values = lists.values.to_numpy(zero_copy_only=False)
            flat[c] = values if c in ("MH", "MT", "N") else np.searchsorted(buckets, values)
            start[c], size[c] = offsets[:-1].astype(np.int64), np.diff(offsets)
        shape = np.zeros(len(delta), np.int64)
        for c in wanted:
            shape = shape * 256 + size[c]
        out = np.empty((len(delta), len(fixed.RELATIONS)))
        by_shape = np.argsort(shape, kind="stable")
        ends = np.append(np.flatnonzero(np.diff(shape[by_shape])) + 1, len(delta))
        first = 0
        for end in ends:
            one = by_shape[first]
            tokens = sum(int(size[c][one]) for c in wanted) + 2
            step = max(1, HELD // (tokens * fixed.WIDTH))
            for lo in range(first, end, step):
                at = by_shape[lo : min(lo + step, end)]
                names = {"delta": delta[at]}
                for c in wanted:
                    x = flat[c][start[c][at][:, None] + np.arange(size[c][one])]
                    names[c] = np.ascontiguousarray(x.T if c in ("MH", "MT", "N") else vectors[x].transpose(1, 2, 0))
                for name, code in steps:
                    names[name] = eval(code, _NAMES | names)  # noqa: S307
                out[at] = np.broadcast_to(names["prob"], (out.shape[1], len(at))).T
            first = end
        offsets = np.arange(0, out.size + 1, out.shape[1], dtype=np.int32)
        prob = pa.ListArray.from_arrays(pa.array(offsets), pa.array(out.ravel()))
        return pa.RecordBatch.from_arrays([rows.column("head").combine_chunks(), rows.column("tail").combine_chunks(), prob], names=["head", "tail", "prob"])

    return run
