"""The fixed-weight forward passes on pairs of places that lie in arrays.

What depends on one place is computed once for the place, what depends on the pair once for the
pair. Attention is split the same way: a softmax over the tokens of both places is a quotient of
sums over either, and those over one place (or over a word and a place) serve all of its pairs.
The formulas are those of ``fixed``; ``SCORED`` names the models that have this form.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache
from math import sqrt

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from placegraph.models import fixed

W = fixed.WIDTH
#: Tokens of both places of a pair, markers not counted.
ROOM = 125
#: Numbers held at once by the tokens of a batch of pairs, few enough for a core's cache, by a
#: step of a table of words and places, and by such a table.
HELD, STEP, TABLE = 1 << 17, 1 << 17, 1 << 24


class Places:
    """Tokens as rows of the vector table, padded: ``tokens`` and ``held`` are places by tokens.
    ``letters`` likewise, -1 where there is none; ``near`` is the neighbours' vector."""

    def __init__(self, vectors: np.ndarray, tokens: np.ndarray, size: np.ndarray, letters: np.ndarray | None = None, near: np.ndarray | None = None):
        self.vectors, self.tokens, self.size, self.letters, self.near = vectors, tokens, size, letters, near
        self.held = np.arange(tokens.shape[1]) < size[:, None]

    def take(self, at: np.ndarray, size: np.ndarray | None = None) -> Places:
        """Some of the places, cut to ``size`` tokens."""
        size = self.size[at] if size is None else size
        width = int(size.max(initial=0))
        pick = lambda x: None if x is None else x[at]
        return Places(self.vectors, self.tokens[at, :width], size, pick(self.letters), pick(self.near))

    def marked(self, vectors: np.ndarray, mark: int) -> Places:
        first = np.full((len(self.tokens), 1), mark)
        return Places(vectors, np.concatenate([first, self.tokens], axis=1), self.size + 1)

    def mean(self) -> np.ndarray:
        return np.einsum("nlw,nl->nw", self.vectors[self.tokens], self.held / self.size[:, None])


@cache
def _weight(seed: int, rows: int, columns: int) -> np.ndarray:
    return np.array(fixed.weight(seed, rows, columns))


@cache
def _bias(seed: int, n: int) -> np.ndarray:
    return np.array(fixed.bias(seed, n))


def _head(x: np.ndarray, seed: int) -> np.ndarray:
    return _answer(x @ _weight(seed, fixed.HIDDEN, x.shape[1]).T, seed)


def _lag(x: np.ndarray) -> np.ndarray:
    """tanh(x) - 1 in place of ``x``; numpy's exp is far quicker than its tanh."""
    x += x
    np.exp(x, out=x)
    x += 1
    return np.divide(-2, x, out=x)


def _tanh(x: np.ndarray) -> np.ndarray:
    return _lag(x) + 1


def _answer(hidden: np.ndarray, seed: int) -> np.ndarray:
    hidden = _tanh(hidden + _bias(seed + 1, fixed.HIDDEN))
    n = len(fixed.RELATIONS)
    return hidden @ _weight(seed + 2, n, fixed.HIDDEN).T + _bias(seed + 3, n)


def _distance(delta: np.ndarray) -> np.ndarray:
    return delta[:, None] * _bias(11, fixed.D_GEO) + _bias(12, fixed.D_GEO)


def _sums(vectors: np.ndarray, held: np.ndarray | None, token: np.ndarray) -> np.ndarray:
    """Weighted sum of vectors and sum of weights, as a fixed token weighs them."""
    w = np.exp(vectors @ token / sqrt(W))
    w = w if held is None else w * held
    return np.concatenate([np.einsum("nlw,nl->nw", vectors, w), w.sum(axis=1, keepdims=True)], axis=1)


def _class_token(heads: Places, tails: Places, letters: bool = False):
    """The class marker after a layer of attention over the pair, as a function of pairs."""
    first, second = _bias(1, W), _bias(2, W)

    def side(p: Places, mark: np.ndarray) -> np.ndarray:
        out = _sums(p.vectors[p.tokens], p.held, first) + _sums(mark[None, None, :], None, first)
        return out + _sums(p.vectors[p.letters], p.letters >= 0, first) if letters else out

    h, t = side(heads, first), side(tails, second)

    def run(i, j):
        s = h[i] + t[j]
        return first + s[:, :W] / s[:, W:]

    return run


def pair_multiclass(heads, tails, words):
    token = _class_token(heads, tails)
    return lambda i, j, delta: _head(token(i, j), 51)


def pair_geohash(heads, tails, words):
    token = _class_token(heads, tails, letters=True)
    return lambda i, j, delta: _head(token(i, j), 86)


def no_interaction(heads, tails, words):
    token = _class_token(heads, tails)
    return lambda i, j, delta: _head(np.concatenate([token(i, j), _distance(delta)], axis=1), 41)


def concat_geo(heads, tails, words):
    token = _class_token(heads, tails)
    return lambda i, j, delta: _head(np.concatenate([token(i, j), _distance(delta), heads.near[i]], axis=1), 91)


def distance_only(heads, tails, words):
    n = len(fixed.RELATIONS)
    return lambda i, j, delta: delta[:, None] * _bias(96, n) + _bias(97, n)


def translation(heads, tails, words):
    h, t, r = heads.mean(), tails.mean(), _weight(61, len(fixed.RELATIONS), W)
    return lambda i, j, delta: np.stack([-np.sqrt(np.square(h[i] + x - t[j]).sum(axis=1)) for x in r], axis=1)


def dual_role(heads, tails, words):
    n = len(fixed.RELATIONS)
    f, b, ah, at = _weight(62, n, W), _weight(63, n, W), _weight(64, W, W), _weight(65, W, W)
    h, t = heads.mean(), tails.mean()
    hh, ht, th, tt = h @ ah.T, h @ at.T, t @ ah.T, t @ at.T
    return lambda i, j, delta: 0.5 * ((hh[i] * tt[j]) @ f.T + (th[j] * ht[i]) @ b.T)


def complex_text(heads, tails, words):
    n = len(fixed.RELATIONS)
    re, im, x, y = _weight(66, W, W), _weight(67, W, W), _weight(68, n, W), _weight(69, n, W)
    h, t = heads.mean(), tails.mean()
    a, b, c, e = h @ re.T, h @ im.T, t @ re.T, t @ im.T
    return lambda i, j, delta: (a[i] * c[j] + b[i] * e[j]) @ x.T + (a[i] * e[j] - b[i] * c[j]) @ y.T


def content_masking(heads, tails, words):
    said = [np.array(words[r], float) for r in fixed.RELATIONS]

    def masked(p: Places, w: np.ndarray) -> np.ndarray:
        v = p.vectors[p.tokens]
        like = 1.0 / (1.0 + np.exp(-(v @ w.T).max(axis=2)))
        return np.einsum("nlw,nl->nw", v, like * p.held / p.size[:, None])

    sides = []
    for w in said:
        h, t = masked(heads, w), masked(tails, w)
        mean = w.mean(axis=0)
        sides.append((h, t, np.sqrt((h * h).sum(axis=1)), np.sqrt((t * t).sum(axis=1)), h @ mean, t @ mean))

    def run(i, j, delta):
        return np.stack([(h[i] * t[j]).sum(axis=1) / np.maximum(nh[i] * nt[j], 1e-12) + mh[i] + mt[j] for h, t, nh, nt, mh, mt in sides], axis=1)

    return run


def _half(own: Places, other: Places, pairs: int, onto: np.ndarray):
    """The attended tokens of ``own`` in pairs with ``other``, as a function of pairs: the sum of
    weights of each token and, times this sum, the token mapped ``onto`` what is read of it."""
    v, scale = own.vectors, sqrt(W)
    read = v @ onto
    counted = np.concatenate([np.ones((len(v), 1)), read], axis=1)
    residual = np.concatenate([np.zeros((len(v), 1)), read], axis=1)

    def with_own(sums: np.ndarray, words: np.ndarray) -> np.ndarray:
        sums += sums[..., :1] * residual[words]
        return sums

    mine = v[own.tokens]
    inner = np.exp(mine @ mine.transpose(0, 2, 1) / scale) @ (counted[own.tokens] * own.held[:, :, None])
    inner = with_own(inner, own.tokens)
    others = counted[other.tokens] * other.held[:, :, None]
    used, at = np.unique(own.tokens, return_inverse=True)
    at = at.reshape(own.tokens.shape)
    n, (wide, width) = len(other.tokens), others.shape[1:]
    said, where = np.unique(other.tokens, return_inverse=True)
    where = where.reshape(other.tokens.shape)
    by_word = np.exp(v[said] @ v[used].T / scale)
    if len(used) * n <= pairs * own.tokens.shape[1] and len(used) * n * width <= TABLE:
        # sums over the other place by word: they serve all pairs with the word and the place
        table, row = np.empty((n, len(used), width)), np.empty(n, np.int64)
        by_size = np.argsort(other.size, kind="stable")
        row[by_size] = np.arange(n) * len(used)
        step = max(1, STEP // (len(used) * wide))
        for lo in range(0, n, step):
            some = by_size[lo : lo + step]
            most = int(other.size[some[-1]])
            np.matmul(by_word[where[some, :most]].transpose(0, 2, 1), others[some, :most], out=table[lo : lo + step])
            with_own(table[lo : lo + step], used)
        table = table.reshape(n * len(used), width)
        outer = lambda i, j, wide: table.take(row[j][:, None] + at[i, :wide], axis=0)
    else:

        def outer(i, j, wide):
            most = int(other.size[j].max())
            cell = (where[j, :most] * len(used))[:, None, :] + at[i, :wide, None]
            return with_own(by_word.take(cell) @ others[j, :most], own.tokens[i, :wide])

    def run(i, j, wide):
        s = outer(i, j, wide)
        s += inner[i, :wide]
        return s

    return run


def full(heads, tails, words, kind="additive"):
    n = len(heads.vectors)
    vectors = np.concatenate([heads.vectors, [_bias(1, W), _bias(2, W)]])
    h, t = heads.marked(vectors, n), tails.marked(vectors, n + 1)
    wt, wg = _weight(21, W, W), _weight(22, W, fixed.D_GEO)
    a, hidden = _bias(23, 2 * W), _weight(31, fixed.HIDDEN, W + fixed.D_GEO)
    p, q = a[:W] @ wt, a[W:] @ wg
    # the additive form reads a token's number and its part of the hidden layer, the other all of it
    onto = np.eye(W) if kind == "dot" else np.concatenate([p[:, None], hidden[:, :W].T], axis=1)
    made, held = [], [h.held.astype(float), t.held.astype(float)]

    def run(i, j, delta):
        if not made:
            made.extend((_half(h, t, run.pairs, onto), _half(t, h, run.pairs, onto)))
        g = _distance(delta)
        sides = []
        for k, p, x, y in ((0, h, i, j), (1, t, j, i)):
            size = p.size[x]
            wide = int(size.max())
            sides.append((made[k](x, y, wide), held[k][x, :wide] if (size < wide).any() else None))
        total = pooled = 0.0
        # the tanh bounds the numbers of the first form; those of the second are taken from the
        # largest of both places
        if kind == "dot":
            far = g @ wg.T @ wt / sqrt(W)
            e = [np.einsum("plw,pw->pl", s[:, :, 1:], far) / s[:, :, 0] for s, _ in sides]
            e = [x if some is None else np.where(some > 0, x, -np.inf) for x, (_, some) in zip(e, sides)]
            top = np.maximum(e[0].max(axis=1), e[1].max(axis=1))[:, None]
            e = [np.exp(x - top) for x in e]
        else:
            c, e = (g @ q)[:, None], []
            for s, some in sides:
                x = s[:, :, 1] / s[:, :, 0]
                x += c
                np.exp(_lag(x), out=x)  # the 1 falls out of the quotient
                if some is not None:
                    x *= some
                e.append(x)
        for (s, _), w in zip(sides, e):
            total = total + w.sum(axis=1)
            w /= s[:, :, 0]
            pooled = pooled + np.matmul(w[:, None, :], s)[:, 0, 1:]
        pooled /= total[:, None]
        return _answer((pooled @ hidden[:, :W].T if kind == "dot" else pooled[:, 1:]) + g @ hidden[:, W:].T, 31)

    run.tokens = h.tokens.shape[1] + t.tokens.shape[1]
    return run


def dot(heads, tails, words):
    return full(heads, tails, words, "dot")


SCORED = {f.__name__: f for f in (translation, dual_role, complex_text, content_masking, pair_multiclass, pair_geohash, concat_geo, full, dot, no_interaction, distance_only)}


def _found(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Different keys, which are small, and the position of each among them."""
    held = np.zeros(int(keys.max(initial=0)) + 1, bool)
    held[keys] = True
    return np.flatnonzero(held), (np.cumsum(held) - 1)[keys]


def _tables(heads: Places, tails: Places) -> list[int]:
    """Numbers of both tables of words, the marker among them, and places."""
    return [(W + 1) * (len(np.unique(x.tokens)) + 1) * len(y.tokens) for x, y in ((tails, heads), (heads, tails))]


def probabilities(model: str, heads: Places, tails: Places, i: np.ndarray, j: np.ndarray, delta: np.ndarray, words: dict | None = None, room: int | None = None) -> np.ndarray:
    """Probabilities of the relations of pairs ``i`` of ``heads`` with ``j`` of ``tails``; the two
    have ``room`` tokens together, a short side leaving its own to the other."""
    size = [heads.size[i], tails.size[j]]
    if room is not None and (size[0] + size[1] > room).any():
        half = room // 2
        size = [np.minimum(size[0], np.maximum(half, room - size[1])), np.minimum(size[1], np.maximum(room - half, room - size[0]))]
    # pairs of equal sizes come together: little is padded
    order = size[0].astype(np.int64) * (int(size[1].max(initial=0)) + 1) + size[1]
    order = np.argsort(order.astype(np.uint16) if order.max(initial=0) < 1 << 16 else order, kind="stable")
    mean, spread = (np.array(x) for x in fixed.CENTRES[model])
    out = np.empty((len(i), len(fixed.RELATIONS)))
    parts = [(heads, tails, i[order], j[order], *(n[order] for n in size), order)]
    while parts:
        heads, tails, i, j, *size, at = parts.pop()
        sides, ends = [], []
        for p, k, n in ((heads, i, size[0]), (tails, j, size[1])):
            wide = p.tokens.shape[1] + 1
            found, back = _found(k * wide + n)
            reads_all = model in ("translation", "dual_role", "complex_text")  # means are of whole places
            sides.append(p.take(found // wide, None if reads_all else found % wide))
            ends.append(back)
        if model in ("full", "dot") and max(sizes := _tables(*sides)) > TABLE:
            # in halves by the places of the larger table, until both are small
            k = ends[sizes[1] > sizes[0]]
            low = k < (int(k.max()) + 1) // 2
            if low.any():
                parts += [(heads, tails, i[x], j[x], size[0][x], size[1][x], at[x]) for x in (low, ~low)]
                continue
        run = SCORED[model](*sides, words)
        run.pairs = len(at)
        step = max(1, HELD // (getattr(run, "tokens", 4) * (W + 1)))
        with np.errstate(over="ignore"):
            for lo in range(0, len(at), step):
                s = slice(lo, lo + step)
                out[at[s]] = run(ends[0][s], ends[1][s], delta[at[s]])
    out -= out.sum(axis=1, keepdims=True) / out.shape[1] + mean
    out *= 1 / spread
    out -= out.max(axis=1, keepdims=True)
    np.exp(out, out=out)
    out /= out.sum(axis=1, keepdims=True)
    return out


def opener(buckets: np.ndarray, vectors: np.ndarray):
    """Places of a table with ``ids`` and, as wanted, ``letter_ids`` and ``N``; buckets without a
    vector count as no token."""
    order = np.argsort(buckets)
    buckets, vectors = buckets[order], vectors[order]

    def padded(column: pa.ChunkedArray) -> tuple[np.ndarray, np.ndarray]:
        lists = column.combine_chunks()
        lists = pa.concat_arrays(lists.chunks) if isinstance(lists, pa.ChunkedArray) else lists
        count = pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False)
        values = lists.flatten().to_numpy(zero_copy_only=False)
        row = np.repeat(np.arange(len(count)), count)
        at = np.minimum(np.searchsorted(buckets, values), max(0, len(buckets) - 1))
        known = buckets[at] == values if len(buckets) else np.zeros(len(values), bool)
        row, at = row[known], at[known]
        size = np.bincount(row, minlength=len(count))
        out = np.full((len(count), int(size.max(initial=0))), -1, np.int64)
        out[np.arange(out.shape[1]) < size[:, None]] = at
        return out, size

    def opened(rows: pa.Table) -> Places:
        tokens, size = padded(rows.column("ids"))
        letters = padded(rows.column("letter_ids"))[0] if "letter_ids" in rows.column_names else None
        near = None
        if "N" in rows.column_names:
            lists = rows.column("N").combine_chunks()
            lists = pa.concat_arrays(lists.chunks) if isinstance(lists, pa.ChunkedArray) else lists
            near = np.zeros((len(lists), W))
            near[pc.fill_null(pc.list_value_length(lists), 0).to_numpy(zero_copy_only=False) > 0] = lists.flatten().to_numpy(zero_copy_only=False).reshape(-1, W)
        out = Places(vectors, tokens, size, letters, near)
        out.ids = rows.column("id").to_numpy()
        return out

    return opened


CARRIED = {"pair_geohash": ("ids", "letter_ids"), "concat_geo": ("ids", "N")}
BEST = "head bigint, tail bigint, relation int, prob double"
EVERY = "head bigint, tail bigint, prob array<double>"


def scorer(model: str, words: dict | None, whole: bool, every: bool, d_th: float = 1500.0):
    """For ``names.scored_candidates``: rows of ``BEST``, relations counted from 1, or of ``EVERY``."""

    def scored(heads: Places, tails: Places, i: np.ndarray, j: np.ndarray, metres: np.ndarray) -> Iterator[pa.RecordBatch]:
        said = (heads.size[i] > 0) & (tails.size[j] > 0)  # a place without a known word has no vector
        if not said.all():
            i, j, metres = i[said], j[said], metres[said]
        if not len(i):
            return
        out = probabilities(model, heads, tails, i, j, np.minimum(metres / d_th, 1.0), words, ROOM if whole else None)
        ends = [pa.array(heads.ids[i]), pa.array(tails.ids[j])]
        if every:
            offsets = pa.array(np.arange(0, out.size + 1, out.shape[1], dtype=np.int32))
            yield pa.RecordBatch.from_arrays([*ends, pa.ListArray.from_arrays(offsets, pa.array(out.ravel()))], names=["head", "tail", "prob"])
            return
        best = out.argmax(axis=1)
        yield pa.RecordBatch.from_arrays([*ends, pa.array((best + 1).astype(np.int32)), pa.array(out[np.arange(len(out)), best])], names=["head", "tail", "relation", "prob"])

    return scored
