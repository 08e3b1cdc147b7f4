"""Relation predictors over pairs: the full model, its ablations, and the baselines.

A batch is a dict of numpy arrays: ``head``/``tail`` token buckets (rows padded with -1),
``geo_h``/``geo_t`` geohash letters, ``near`` token buckets of neighbours, ``delta``
(distance over the threshold, clipped to 0..1), ``head_at``/``tail_at`` (index of the
place among training places, or -1), ``head_named``/``tail_named`` (tokens of a side that
belong to its name), ``head_tile``/``tail_tile`` (bucket of the grid tile, or -1). Every net returns logits over the relations.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np

from placegraph.models.autodiff import Tensor, concat, cross_entropy, lift

RELATIONS = ["part_of", "same_as", "serves", "unknown"]
# Words that describe the relations to the models that read them as text.
RELATION_WORDS = {"part_of": ["inside", "part", "of"], "same_as": ["same", "as", "equal"], "serves": ["serves", "attached", "to"], "unknown": ["no", "relation", "known"]}


@dataclass
class NetConfig:
    kind: str = "full"
    width: int = 24
    d_geo: int = 8
    hidden: int = 24
    layers: int = 1
    attention: str = "additive"
    activation: str = "tanh"
    pool: str = "sequence"
    seed: int = 1
    max_len: int = 144  # a side of a pair, with its separator and geohash letters
    n_places: int = 0
    n_soft: int = 3
    n_tiles: int = 1024
    relations: list[str] = field(default_factory=lambda: list(RELATIONS))


#: Depth and width of the encoders of the backbone study.
PRESETS = {"base": {"layers": 1, "width": 24}, "small": {"layers": 1, "width": 12}, "alt": {"layers": 1, "width": 24, "seed": 101}, "large": {"layers": 2, "width": 40}}


class Net:
    """Common parts: frozen word vectors with a trained projection, attention blocks with
    position and side vectors, distance encoder, heads."""

    binary = False
    #: Parts of the longest sequence that the net reads.
    n_parts = 3

    def __init__(self, cfg: NetConfig, vectors: np.ndarray):
        self.cfg, self.vectors = cfg, vectors
        self.random = np.random.default_rng(cfg.seed)
        self.p: dict[str, np.ndarray] = {}
        d, n = cfg.width, len(cfg.relations)
        self.mat("project", vectors.shape[1], d)
        self.p["mark"] = self.random.normal(0, 0.3, (6, d))
        self.p["place"] = self.random.normal(0, 0.05, (cfg.max_len * self.n_parts + 2, d))
        for k in range(cfg.layers):
            for w in ("q", "k", "v"):
                self.mat(f"{w}{k}", d, d)
        self.build(d, cfg.d_geo, cfg.hidden, n)

    def mat(self, name: str, rows: int, columns: int) -> None:
        self.p[name] = self.random.normal(0, 1 / np.sqrt(rows), (rows, columns))

    def zero(self, name: str, *shape: int) -> None:
        self.p[name] = np.zeros(shape)

    def build(self, d: int, g: int, hidden: int, n: int) -> None:
        raise NotImplementedError

    # -- pieces -------------------------------------------------------------
    def words(self, t: dict[str, Tensor], ids: np.ndarray) -> tuple[Tensor, np.ndarray]:
        mask = ids >= 0
        mean = self.vectors.mean(0)
        raw = np.where(mask[..., None], self.vectors[np.maximum(ids, 0)], mean)
        return lift(raw) @ t["project"], mask

    def mark(self, t, k: int, rows: int) -> Tensor:
        return t["mark"][np.full((rows, 1), k)]

    def sequence(self, t, parts: list[tuple[int, np.ndarray]]) -> tuple[Tensor, np.ndarray]:
        """Class marker, then each part's tokens (plus the side's vector) and a separator.

        A part's positions, its separator's first, start at a fixed place, however wide the
        batch is padded."""
        rows, at = len(parts[0][1]), [np.zeros(1, int)]
        out, masks = [self.mark(t, 0, rows)], [np.ones((rows, 1), bool)]
        for k, (side, ids) in enumerate(parts):
            at += [2 + k * self.cfg.max_len + np.arange(ids.shape[1]), np.full(1, 1 + k * self.cfg.max_len)]
            w, mask = self.words(t, ids)
            out += [w + t["mark"][np.full((1, 1), side)], self.mark(t, 1, rows)]
            masks += [mask, np.ones((rows, 1), bool)]
        whole, mask = concat(out, 1), np.concatenate(masks, 1)
        return whole + t["place"][np.concatenate(at)], mask

    def attend(self, t, x: Tensor, mask: np.ndarray) -> Tensor:
        hide = np.where(mask, 0.0, -1e9)[:, None, :]
        for k in range(self.cfg.layers):
            q, key, v = x @ t[f"q{k}"], x @ t[f"k{k}"], x @ t[f"v{k}"]
            w = (q @ key.swap() * (1 / np.sqrt(self.cfg.width)) + hide).softmax()
            x = x + (w @ v).tanh()
        return x

    def pair(self, t, batch, extra: bool = False) -> tuple[Tensor, np.ndarray]:
        sides = [(2, batch["head"]), (3, batch["tail"])]
        if extra:
            sides = [(2, np.concatenate([batch["head"], batch["geo_h"]], 1)), (3, np.concatenate([batch["tail"], batch["geo_t"]], 1))]
        x, mask = self.sequence(t, sides)
        return self.attend(t, x, mask), mask

    def mean(self, t, ids: np.ndarray) -> Tensor:
        w, mask = self.words(t, ids)
        return (w * mask[..., None]).sum(1) * (1 / np.maximum(mask.sum(1), 1))[:, None]

    def distance(self, t, batch) -> Tensor:
        return lift(batch["delta"][:, None]) * t["geo_w"] + t["geo_b"]

    def mlp(self, t, x: Tensor) -> Tensor:
        return (x @ t["w1"] + t["b1"]).tanh() @ t["w2"] + t["b2"]

    def mlp_parameters(self, width: int, hidden: int, n: int) -> None:
        self.mat("w1", width, hidden)
        self.zero("b1", hidden)
        self.mat("w2", hidden, n)
        self.zero("b2", n)

    def geo_parameters(self, g: int) -> None:
        self.p["geo_w"] = self.random.normal(0, 1, (1, g))
        self.zero("geo_b", g)

    def relation_ids(self, r: str) -> np.ndarray:
        from placegraph.models.tokens import bucket

        return np.array([bucket(w, len(self.vectors)) for w in RELATION_WORDS.get(r, [r])])

    # -- use ----------------------------------------------------------------
    def logits(self, t: dict[str, Tensor], batch: dict) -> Tensor:
        raise NotImplementedError

    def tensors(self) -> dict[str, Tensor]:
        return {k: Tensor(v) for k, v in self.p.items()}

    def gradients(self, batch: dict, label: np.ndarray, weight=None) -> tuple[float, dict[str, np.ndarray]]:
        t = self.tensors()
        loss = cross_entropy(self.logits(t, batch), label, weight)
        loss.backward()
        return float(loss.value), {k: v.grad if v.grad is not None else np.zeros_like(v.value) for k, v in t.items()}

    def predict(self, batch: dict) -> np.ndarray:
        x = self.logits(self.tensors(), batch).value
        e = np.exp(x - x.max(1, keepdims=True))
        return e / e.sum(1, keepdims=True)

    def encoder_calls(self) -> int:
        """Sequences encoded for one pair."""
        return 1


class Full(Net):
    """Distance-conditioned attention over the token sequence, then a joint head."""

    def build(self, d, g, hidden, n):
        self.geo_parameters(g)
        self.mat("wt", d, d)
        self.mat("wg", g, d)
        self.p["a"] = self.random.normal(0, 1 / np.sqrt(2 * d), (2 * d, 1))
        self.mlp_parameters(d + g, hidden, n)

    def weights(self, t, x: Tensor, mask: np.ndarray, h: Tensor) -> Tensor:
        tokens = x @ t["wt"]
        far = (h @ t["wg"]).reshape(len(h.value), 1, -1)
        if self.cfg.attention == "dot":
            e = (tokens * far).sum(-1) * (1 / np.sqrt(self.cfg.width))
        else:
            d = self.cfg.width
            e = (tokens @ t["a"][:d] + far @ t["a"][d:]).reshape(*mask.shape)
            e = {"tanh": e.tanh, "relu": e.relu, "identity": lambda: e}[self.cfg.activation]()
        return (e + np.where(mask, 0.0, -1e9)).softmax()

    def logits(self, t, batch):
        x, mask = self.pair(t, batch)
        h = self.distance(t, batch)
        w = self.weights(t, x, mask, h)
        pooled = (x * w.reshape(*mask.shape, 1)).sum(1)
        return self.mlp(t, concat([pooled, h]))

    def attention(self, batch) -> tuple[np.ndarray, np.ndarray]:
        t = self.tensors()
        x, mask = self.pair(t, batch)
        return self.weights(t, x, mask, self.distance(t, batch)).value, mask


class NoInteraction(Net):
    """Class token beside the distance vector."""

    def build(self, d, g, hidden, n):
        self.geo_parameters(g)
        self.mlp_parameters(d + g, hidden, n)

    def logits(self, t, batch):
        x, _ = self.pair(t, batch)
        return self.mlp(t, concat([x[:, 0], self.distance(t, batch)]))


class PairMulticlass(Net):
    """Text of the pair alone."""

    extra = False

    def build(self, d, g, hidden, n):
        self.mlp_parameters(d, hidden, n)

    def logits(self, t, batch):
        x, _ = self.pair(t, batch, self.extra)
        return self.mlp(t, x[:, 0])


class PairGeohash(PairMulticlass):
    """Text of the pair with the letters of both geohashes."""

    extra = True


class ConcatGeo(Net):
    """Class token, distance vector and attention-pooled neighbours, side by side."""

    def build(self, d, g, hidden, n):
        self.geo_parameters(g)
        self.mat("ask", d, d)
        self.mlp_parameters(2 * d + g, hidden, n)

    def logits(self, t, batch):
        x, _ = self.pair(t, batch)
        near, mask = self.words(t, batch["near"])
        c = x[:, 0]
        e = ((c @ t["ask"]).reshape(len(mask), 1, -1) * near).sum(-1) + np.where(mask, 0.0, -1e9)
        around = (near * (e.softmax() * mask).reshape(*mask.shape, 1)).sum(1)
        return self.mlp(t, concat([c, self.distance(t, batch), around]))


class PerRelation(Net):
    """Scores each relation by itself; the scores together are the logits."""

    def score(self, t, batch, k: int, r: str) -> Tensor:
        raise NotImplementedError

    #: Wrong relations drawn for each pair in training, or none for a choice among all.
    negatives = 0

    def logits(self, t, batch):
        return concat([self.score(t, batch, k, r) for k, r in enumerate(self.cfg.relations)])

    def extra_loss(self, t, held: np.ndarray, right: np.ndarray) -> Tensor | None:
        return None

    def gradients(self, batch, label, weight=None):
        """Each right triple against so many corrupted ones, as yes or no."""
        if not self.negatives:
            return super().gradients(batch, label, weight)
        t = self.tensors()
        z = self.logits(t, batch)
        rows, n = z.shape
        right = np.arange(n)[None, :] == np.asarray(label)[:, None]
        drawn = np.random.default_rng([self.cfg.seed, rows]).random((rows, n))  # the same in every step
        order = np.where(right, -1.0, drawn).argsort(1).argsort(1)
        held = (order <= self.negatives) * (1.0 if weight is None else np.asarray(weight, float)[:, None])
        yes_no = concat([lift(np.zeros((rows * n, 1))), z.reshape(rows * n, 1)])
        loss = cross_entropy(yes_no, right.ravel().astype(int), held.ravel())
        more = self.extra_loss(t, held, right)
        loss = loss if more is None else loss + more
        loss.backward()
        return float(loss.value), {k: v.grad if v.grad is not None else np.zeros_like(v.value) for k, v in t.items()}

    def encoder_calls(self):
        return len(self.cfg.relations)


class TripleBinary(PerRelation):
    """Head, relation words and tail in one sequence, is it right or not."""

    negatives = 1

    def build(self, d, g, hidden, n):
        self.mlp_parameters(d, hidden, 1)

    def parts(self, batch, r):
        ids = np.tile(self.relation_ids(r), (len(batch["head"]), 1))
        return [(2, batch["head"]), (4, ids), (3, batch["tail"])]

    def score(self, t, batch, k, r):
        x, mask = self.sequence(t, self.parts(batch, r))
        return self.mlp(t, self.attend(t, x, mask)[:, 0])


class Prompted(TripleBinary):
    """The triple by its names, a support prompt that holds the other attributes of both
    places, and trained soft slots; chosen among all relations."""

    negatives, n_parts = 0, 5

    def parts(self, batch, r):
        ids = np.tile(self.relation_ids(r), (len(batch["head"]), 1))
        names, support = [], []
        for side in ("head", "tail"):
            said, n = batch[side], batch[f"{side}_named"]
            named = np.arange(said.shape[1])[None, :] < n[:, None]
            names.append(np.where(named, said, -1)[:, : max(1, n.max(initial=1))])
            support.append(np.where(named, -1, said)[:, n.min(initial=said.shape[1] - 1) :])
        return [(2, names[0]), (4, ids), (3, names[1]), (5, support[0]), (5, support[1])]

    def build(self, d, g, hidden, n):
        super().build(d, g, hidden, n)
        self.p["soft"] = self.random.normal(0, 0.3, (n * self.cfg.n_soft, d))

    def score(self, t, batch, k, r):
        x, mask = self.sequence(t, self.parts(batch, r))
        rows, s = len(mask), self.cfg.n_soft
        soft = t["soft"][np.tile(np.arange(k * s, (k + 1) * s), (rows, 1))]
        x, mask = concat([x, soft], 1), np.concatenate([mask, np.ones((rows, s), bool)], 1)
        return self.mlp(t, self.attend(t, x, mask)[:, 0])


class Siamese(PerRelation):
    """Head with relation in one tower, tail in the other; classifier and distance, which a
    contrastive loss keeps small for right triples and above ``margin`` for wrong ones."""

    negatives, margin, share = 3, 1.0, 0.1

    def build(self, d, g, hidden, n):
        self.mlp_parameters(4 * d, hidden, 1)
        self.zero("pull", 1, 1)

    def tower(self, t, parts) -> Tensor:
        x, mask = self.sequence(t, parts)
        return self.attend(t, x, mask)[:, 0]

    def logits(self, t, batch):
        self._tail = self.tower(t, [(3, batch["tail"])])  # once, whatever the relation
        self._far = []
        out = super().logits(t, batch)
        self._gaps, self._tail, self._far = concat(self._far), None, None
        return out

    def extra_loss(self, t, held, right):
        near = self._gaps * right
        short = ((self._gaps * -1.0 + self.margin) * ~right).relu()
        self._gaps = None
        return ((near * near + short * short) * (held * self.share)).sum(1).sum(0)

    def score(self, t, batch, k, r):
        ids = np.tile(self.relation_ids(r), (len(batch["head"]), 1))
        u, v = self.tower(t, [(2, batch["head"]), (4, ids)]), self._tail
        gap = u - v
        far = ((gap * gap).sum(-1, keepdims=True) + 1e-9).sqrt()
        self._far.append(far)
        return self.mlp(t, concat([u, v, gap, u * v])) - far * t["pull"]


class ContentMasking(PerRelation):
    """Tokens weighed by their likeness to the relation's words, then compared."""

    def build(self, d, g, hidden, n):
        self.mat("pool", d, d)
        self.p["bias"] = np.zeros((1, n))
        self.p["scale"] = np.ones((1, 1))

    def score(self, t, batch, k, r):
        rel, _ = self.words(t, self.relation_ids(r)[None, :])

        def pooled(ids):
            w, mask = self.words(t, ids)
            like = (w @ rel[0].swap()).max(-1).sigmoid() * mask
            return (w * like.reshape(*mask.shape, 1)).sum(1) * (1 / np.maximum(mask.sum(1), 1))[:, None] @ t["pool"]

        h, tl = pooled(batch["head"]), pooled(batch["tail"])
        r_mean = rel.sum(1)
        return ((h * tl).sum(-1, keepdims=True) + (h * r_mean).sum(-1, keepdims=True) + (tl * r_mean).sum(-1, keepdims=True)) * t["scale"] + t["bias"][:, k : k + 1]

    def encoder_calls(self):
        return 0


class Structural(PerRelation):
    """Vectors of training places; a place not seen there has their mean vector."""

    tables = ("x",)

    def build(self, d, g, hidden, n):
        for name in self.tables:
            self.p[name] = self.random.normal(0, 0.3, (max(1, self.cfg.n_places), d))
        self.p["rel"] = self.random.normal(0, 0.3, (n, d))
        self.p["rel_back"] = self.random.normal(0, 0.3, (n, d))

    def vector(self, t, name: str, at: np.ndarray) -> Tensor:
        n = len(self.p[name])
        rows = t[name][np.maximum(at, 0)]
        known = (at >= 0).astype(float)[:, None]
        return rows * known + t[name].sum(0, keepdims=True) * (1 / n) * (1 - known)

    def encoder_calls(self):
        return 0


class Translation(Structural):
    def score(self, t, batch, k, r):
        gap = self.vector(t, "x", batch["head_at"]) + t["rel"][k : k + 1] - self.vector(t, "x", batch["tail_at"])
        return -((gap * gap).sum(-1, keepdims=True) + 1e-9).sqrt()


class DualRole(Structural):
    tables = ("as_head", "as_tail")

    def score(self, t, batch, k, r):
        hh, ht = self.vector(t, "as_head", batch["head_at"]), self.vector(t, "as_tail", batch["head_at"])
        th, tt = self.vector(t, "as_head", batch["tail_at"]), self.vector(t, "as_tail", batch["tail_at"])
        return ((hh * t["rel"][k : k + 1] * tt).sum(-1, keepdims=True) + (th * t["rel_back"][k : k + 1] * ht).sum(-1, keepdims=True)) * 0.5


class ComplexText(PerRelation):
    """Mean word vectors mapped to complex numbers; trilinear product with the conjugate."""

    def build(self, d, g, hidden, n):
        for w in ("re", "im"):
            self.mat(w, d, d)
            self.p[f"rel_{w}"] = self.random.normal(0, 0.3, (n, d))

    def score(self, t, batch, k, r):
        h, tl = self.mean(t, batch["head"]), self.mean(t, batch["tail"])
        a, b, c, e = h @ t["re"], h @ t["im"], tl @ t["re"], tl @ t["im"]
        x, y = t["rel_re"][k : k + 1], t["rel_im"][k : k + 1]
        return (a * x * c + b * x * e + a * y * e - b * y * c).sum(-1, keepdims=True)

    def encoder_calls(self):
        return 0


class TilePosition(Net):
    """Class token beside the difference of the trained vectors of both grid tiles."""

    def build(self, d, g, hidden, n):
        self.p["tiles"] = self.random.normal(0, 0.3, (self.cfg.n_tiles, g))
        self.mlp_parameters(d + g, hidden, n)

    def logits(self, t, batch):
        x, _ = self.pair(t, batch)
        here, there = (t["tiles"][np.maximum(at, 0)] * (at >= 0)[:, None] for at in (batch["head_tile"], batch["tail_tile"]))
        return self.mlp(t, concat([x[:, 0], here - there]))


class DistanceOnly(Net):
    def build(self, d, g, hidden, n):
        self.zero("w", 1, n)
        self.zero("b", 1, n)

    def logits(self, t, batch):
        return lift(batch["delta"][:, None]) * t["w"] + t["b"]

    def encoder_calls(self):
        return 0


KINDS = {
    "translation": Translation,
    "dual_role": DualRole,
    "complex_text": ComplexText,
    "content_masking": ContentMasking,
    "triple_binary": TripleBinary,
    "pair_multiclass": PairMulticlass,
    "prompted": Prompted,
    "siamese": Siamese,
    "pair_geohash": PairGeohash,
    "concat_geo": ConcatGeo,
    "full": Full,
    "no_interaction": NoInteraction,
    "distance_only": DistanceOnly,
    "tile_position": TilePosition,
}


def make(kind: str, vectors: np.ndarray, **options) -> Net:
    if kind == "dot":
        return Full(NetConfig(kind="full", attention="dot", **options), vectors)
    if kind == "no_interaction_no_geo":
        return PairMulticlass(NetConfig(kind=kind, **options), vectors)
    return KINDS[kind](NetConfig(kind=kind, **options), vectors)
