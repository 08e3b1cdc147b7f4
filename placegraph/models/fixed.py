"""Forward passes with formula-given weights, written once for both SQL engines.

These are inference forms: everything stays in built-in expressions, and the same text
rendered for DuckDB gives the values to compare with. Width is 8, sequences hold up to 16
tokens. The trained nets of ``nets`` are the general form.
"""

from __future__ import annotations

from math import sqrt

from placegraph.functions.dialect import Dialect
from placegraph.models.nets import RELATION_WORDS, RELATIONS

WIDTH, D_GEO, HIDDEN, SIDE = 8, 4, 6, 7

# Mean and spread of the logit of each relation, less the mean of all four, over
# the candidate pairs at scale 0.01 under the weights below. Logits are read on that scale, as
# weights by rule favour one class.
CENTRES = {
    "translation": ([0.06112, 0.05683, -0.1189, 0.0009286], [0.06579, 0.07499, 0.07469, 0.05433]),
    "dual_role": ([0.0002628, -0.0001358, -0.0008859, 0.0007589], [0.0007405, 0.001075, 0.001779, 0.001417]),
    "complex_text": ([0.0009738, -0.001228, -0.001543, 0.001797], [0.004329, 0.00501, 0.004509, 0.004778]),
    "content_masking": ([-0.00252, -0.005471, 0.000142, 0.007849], [0.0131, 0.00833, 0.01021, 0.01332]),
    "triple_binary": ([-0.0005776, 0.00615, -0.008597, 0.003025], [0.0001131, 0.0004454, 0.0006101, 0.0002178]),
    "pair_multiclass": ([0.3493, 0.305, -1.34, 0.6852], [0.01321, 0.02172, 0.01169, 0.01437]),
    "prompted": ([0.006928, -0.009688, 0.002877, -0.0001164], [0.0004621, 0.0006462, 0.0001901, 5.547e-05]),
    "siamese": ([0.007584, -0.01469, 0.0004848, 0.006624], [0.02532, 0.01657, 0.01919, 0.02404]),
    "pair_geohash": ([-0.02088, -0.6998, -0.08294, 0.8037], [0.01044, 0.01791, 0.01382, 0.01008]),
    "concat_geo": ([0.3875, -0.1095, 0.05361, -0.3317], [0.01114, 0.04569, 0.03542, 0.01003]),
    "full": ([0.1118, -0.6826, -0.3244, 0.8952], [0.02986, 0.04756, 0.07991, 0.02086]),
    "dot": ([0.1058, -0.6488, -0.3493, 0.8924], [0.02866, 0.05611, 0.08602, 0.02111]),
    "no_interaction": ([-0.09096, -0.5558, 0.02682, 0.6199], [0.03841, 0.06273, 0.153, 0.05545]),
    "distance_only": ([0.3736, 0.7256, -0.4373, -0.6619], [0.001264, 0.08469, 0.1706, 0.2541]),
}


def weight(seed: int, rows: int, columns: int) -> list[list[float]]:
    """Entry (i, j) from a fixed rule, scaled by the width of the input."""
    return [[((31 * i + 17 * j + 7 * seed) % 101 - 50) / 100 / sqrt(columns) * 3 for j in range(columns)] for i in range(rows)]


def bias(seed: int, n: int) -> list[float]:
    return weight(seed, 1, n)[0]


class Scores:
    """Logits by model. ``H``, ``T`` are arrays of token vectors of the two places, ``P`` of
    the pair (class marker first), ``delta`` a number, ``GH``/``GT`` the geohash letters'
    vectors, ``N`` a neighbour vector. ``R`` maps a relation to its words' vectors."""

    def __init__(self, d: Dialect, columns: dict[str, str], words: dict[str, list[list[float]]] | None = None):
        self.d, self.c = d, columns
        self.rel = words or {}

    def logits(self, model: str) -> str:
        """Logits of ``model``, less what all relations have in common, on the scale of ``CENTRES``."""
        d, (mean, spread) = self.d, CENTRES[model]
        return d.mul(d.sub(self.apart(model), d.vector(mean)), d.vector([1 / x for x in spread]))

    def apart(self, model: str) -> str:
        d = self.d
        return d.let(getattr(self, model)(), lambda z: d.let(d.sum(z), lambda s: d.map(z, lambda x: f"({x} - {s} / {d.number(float(len(RELATIONS)))})")))

    # -- pieces -------------------------------------------------------------
    def attended(self, sequence: str, i: int | None = None) -> str:
        """One self-attention layer with residual: all tokens, or token ``i``."""
        d = self.d

        def one(seq: str, token: str) -> str:
            w = d.softmax(d.dots(seq, token, sqrt(WIDTH)))
            return d.let(w, lambda v: d.add(token, d.weighted(seq, v, WIDTH)))

        if i is None:
            return d.let(sequence, lambda s: d.map(s, lambda t: one(s, t)))
        return d.let(sequence, lambda s: d.let(d.get(s, i), lambda t: one(s, t)))

    def distance(self) -> str:
        d = self.d
        return d.add(d.scale(d.vector(bias(11, D_GEO)), self.c["delta"]), d.vector(bias(12, D_GEO)))

    def head(self, x: str, width: int, seed: int, out: int = len(RELATIONS)) -> str:
        d = self.d
        hidden = d.tanh(d.layer(weight(seed, HIDDEN, width), bias(seed + 1, HIDDEN), x))
        return d.let(hidden, lambda h: d.layer(weight(seed + 2, out, HIDDEN), bias(seed + 3, out), h))

    def joined(self, *parts: str) -> str:
        out = parts[0]
        for p in parts[1:]:
            out = self.d.concat(out, p)
        return out

    def per_relation(self, score) -> str:
        return self.d.array([score(k, r) for k, r in enumerate(RELATIONS)])

    # -- the full model and its ablations -------------------------------------
    def attention(self, kind: str = "additive") -> str:
        """Weights over the tokens of ``S`` (the attended sequence) by distance vector ``G``."""
        d, s, g = self.d, self.c["S"], self.c["G"]
        wt, wg = weight(21, WIDTH, WIDTH), weight(22, WIDTH, D_GEO)
        if kind == "dot":
            far = d.matvec(wg, g)
            e = d.let(far, lambda v: d.map(s, lambda t: f"({d.dot(d.matvec(wt, t), v)} / {d.number(sqrt(WIDTH))})"))
        else:
            a = bias(23, 2 * WIDTH)
            # the two matrices fold into one vector each
            p = [sum(a[i] * wt[i][j] for i in range(WIDTH)) for j in range(WIDTH)]
            q = [sum(a[WIDTH + i] * wg[i][j] for i in range(WIDTH)) for j in range(D_GEO)]
            e = d.let(d.dot(d.vector(q), g), lambda c: d.map(s, lambda t: d.tanh1(f"{d.dot(d.vector(p), t)} + {c}")))
        return d.softmax(e)

    def full(self, kind: str = "additive") -> str:
        d = self.d
        pooled = d.let(self.attention(kind), lambda w: d.weighted(self.c["S"], w, WIDTH))
        return self.head(self.joined(pooled, self.c["G"]), WIDTH + D_GEO, 31)

    def dot(self) -> str:
        return self.full("dot")

    def no_interaction(self) -> str:
        return self.head(self.joined(self.attended(self.c["P"], 0), self.distance()), WIDTH + D_GEO, 41)

    def pair_multiclass(self) -> str:
        return self.head(self.attended(self.c["P"], 0), WIDTH, 51)

    # -- baselines ------------------------------------------------------------
    def translation(self) -> str:
        d, r = self.d, weight(61, len(RELATIONS), WIDTH)
        return self.per_relation(lambda k, _: f"-{d.norm(d.sub(d.add(self.c['MH'], d.vector(r[k])), self.c['MT']))}")

    def dual_role(self) -> str:
        d, f, b = self.d, weight(62, len(RELATIONS), WIDTH), weight(63, len(RELATIONS), WIDTH)
        ah, at = weight(64, WIDTH, WIDTH), weight(65, WIDTH, WIDTH)
        role = lambda m, x: d.matvec(m, self.c[x])
        forth = lambda k: d.dot(d.mul(role(ah, "MH"), d.vector(f[k])), role(at, "MT"))
        back = lambda k: d.dot(d.mul(role(ah, "MT"), d.vector(b[k])), role(at, "MH"))
        return self.per_relation(lambda k, _: f"(CAST(0.5 AS DOUBLE) * ({forth(k)} + {back(k)}))")

    def complex_text(self) -> str:
        d, re, im = self.d, weight(66, WIDTH, WIDTH), weight(67, WIDTH, WIDTH)
        x, y = weight(68, len(RELATIONS), WIDTH), weight(69, len(RELATIONS), WIDTH)
        a, b, c, e = d.matvec(re, self.c["MH"]), d.matvec(im, self.c["MH"]), d.matvec(re, self.c["MT"]), d.matvec(im, self.c["MT"])

        def score(k: int, _: str) -> str:
            real, imag = d.vector(x[k]), d.vector(y[k])
            return f"({d.dot(d.mul(a, real), c)} + {d.dot(d.mul(b, real), e)} + {d.dot(d.mul(a, imag), e)} - {d.dot(d.mul(b, imag), c)})"

        return self.per_relation(score)

    def content_masking(self) -> str:
        d = self.d

        def masked(tokens: str, words: list[str]) -> str:
            like = d.map(tokens, lambda t: d.sigmoid1(f"greatest({', '.join(d.dot(t, w) for w in words)})"))
            return d.let(like, lambda w: d.weighted(tokens, d.scale(w, f"(CAST(1.0 AS DOUBLE) / {d.size(tokens)})"), WIDTH))

        def score(_: int, r: str) -> str:
            words = [d.vector(v) for v in self.rel[r]]
            mean = d.vector([sum(v[i] for v in self.rel[r]) / len(words) for i in range(WIDTH)])
            h, t = masked(self.c["H"], words), masked(self.c["T"], words)
            return d.let(h, lambda a: d.let(t, lambda b: f"({d.cosine(a, b)} + {d.dot(a, mean)} + {d.dot(b, mean)})"))

        return self.per_relation(score)

    def _triple(self, front: str, seed: int) -> str:
        d = self.d

        def score(_: int, r: str) -> str:
            said = d.array([d.vector(v) for v in self.rel[r]])
            sequence = self.joined(front, self.c["H"], said, self.c["T"])
            return d.get(self.head(self.attended(sequence, 0), WIDTH, seed, 1), 0)

        return self.per_relation(score)

    def triple_binary(self) -> str:
        return self._triple(self.d.array([self.d.vector(bias(71, WIDTH))]), 72)

    def prompted(self) -> str:
        soft = [self.d.vector(v) for v in weight(76, 3, WIDTH)]
        return self._triple(self.d.array(soft), 77)

    def siamese(self) -> str:
        d = self.d

        def score(_: int, r: str) -> str:
            said = d.array([d.vector(v) for v in self.rel[r]])
            u = d.mean(d.concat(self.c["H"], said), WIDTH)

            def compared(a: str) -> str:
                gap = d.sub(a, self.c["MT"])
                x = self.joined(a, self.c["MT"], gap, d.mul(a, self.c["MT"]))
                return f"({d.get(self.head(x, 4 * WIDTH, 81, 1), 0)} - {d.norm(gap)})"

            return d.let(u, compared)

        return self.per_relation(score)

    def pair_geohash(self) -> str:
        sequence = self.joined(self.c["P"], self.c["GH"], self.c["GT"])
        return self.head(self.attended(sequence, 0), WIDTH, 86)

    def concat_geo(self) -> str:
        return self.head(self.joined(self.attended(self.c["P"], 0), self.distance(), self.c["N"]), 2 * WIDTH + D_GEO, 91)

    def distance_only(self) -> str:
        d = self.d
        return d.add(d.scale(d.vector(bias(96, len(RELATIONS))), self.c["delta"]), d.vector(bias(97, len(RELATIONS))))


MODELS = ["translation", "dual_role", "complex_text", "content_masking", "triple_binary", "pair_multiclass", "prompted", "siamese", "pair_geohash", "concat_geo", "full", "dot", "no_interaction", "distance_only"]


def relation_words() -> dict[str, list[str]]:
    return {r: RELATION_WORDS[r] for r in RELATIONS}
