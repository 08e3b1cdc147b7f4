"""Vector expressions in the SQL of Spark and of DuckDB.

One score is written once against a dialect and rendered for either engine, so that the
fixed-weight forward passes can be compared value by value. Arrays are columns or literals;
everything stays inside the engine's own expressions.
"""

from __future__ import annotations

from itertools import count


class Dialect:
    """Rendering of vector operations as SQL text."""

    def __init__(self) -> None:
        self._names = count()

    def name(self) -> str:
        return f"v{next(self._names)}"

    def fn(self, body) -> str:
        """A lambda of one argument."""
        v = self.name()
        return self.lambda_([v], body(v))

    def fn2(self, body) -> str:
        v, w = self.name(), self.name()
        return self.lambda_([v, w], body(v, w))

    def vector(self, values) -> str:
        return self.array([self.number(x) for x in values])

    def number(self, x: float) -> str:
        return f"CAST({float(x)!r} AS DOUBLE)"

    def matvec(self, rows, x: str) -> str:
        """Literal matrix, given by rows, times a vector."""
        return self.array([self.dot(self.vector(r), x) for r in rows])

    def exp_all(self, x: str) -> str:
        return self.map(x, lambda e: f"exp({e})")

    def scale(self, x: str, by: str) -> str:
        return self.map(x, lambda e: f"({e} * {by})")

    def softmax(self, x: str) -> str:
        top = self.let(self.max(x), lambda m: self.map(x, lambda e: f"exp({e} - {m})"))
        return self.let(top, lambda es: self.let(self.sum(es), lambda s: self.map(es, lambda e: f"({e} / {s})")))

    def let(self, value: str, body) -> str:
        """Bind a value so that it is computed once."""
        v = self.name()
        return self.first(f"{self.transform}({self.array([value])}, {self.lambda_([v], body(v))})")

    def map(self, x: str, body) -> str:
        return f"{self.transform}({x}, {self.fn(body)})"

    def norm(self, x: str) -> str:
        return self.let(x, lambda v: f"sqrt({self.dot(v, v)})")

    def cosine(self, a: str, b: str) -> str:
        return f"({self.dot(a, b)} / greatest({self.norm(a)} * {self.norm(b)}, CAST(1e-12 AS DOUBLE)))"

    def add(self, a: str, b: str) -> str:
        return self.zip(a, b, lambda x, y: f"({x} + {y})")

    def sub(self, a: str, b: str) -> str:
        return self.zip(a, b, lambda x, y: f"({x} - {y})")

    def mul(self, a: str, b: str) -> str:
        return self.zip(a, b, lambda x, y: f"({x} * {y})")

    def tanh(self, x: str) -> str:
        return self.map(x, self.tanh1)

    def tanh1(self, x: str) -> str:
        return f"(CAST(2.0 AS DOUBLE) / (CAST(1.0 AS DOUBLE) + exp(CAST(-2.0 AS DOUBLE) * ({x}))) - CAST(1.0 AS DOUBLE))"

    def sigmoid1(self, x: str) -> str:
        return f"(CAST(1.0 AS DOUBLE) / (CAST(1.0 AS DOUBLE) + exp(-({x}))))"

    def dots(self, sequence: str, token: str, by: float) -> str:
        """Products of a token with each token of a sequence, divided by a number."""
        return self.map(sequence, lambda t: f"({self.dot(token, t)} / {self.number(by)})")

    def mean(self, vectors: str, width: int) -> str:
        """Mean of an array of vectors."""
        return self.weighted(vectors, self.map(vectors, lambda t: f"(CAST(1.0 AS DOUBLE) / {self.size(vectors)})"), width)

    def weighted(self, vectors: str, weights: str, width: int) -> str:
        """Sum of vectors by weights, component by component."""
        return self.array([self.dot(weights, self.map(vectors, lambda t, i=i: self.get(t, i))) for i in range(width)])

    def layer(self, rows, bias, x: str) -> str:
        return self.add(self.matvec(rows, x), self.vector(bias))


class SparkSql(Dialect):
    transform = "transform"

    def lambda_(self, names, body):
        return f"{names[0] if len(names) == 1 else '(' + ', '.join(names) + ')'} -> {body}"

    def array(self, items):
        return f"array({', '.join(items)})"

    def first(self, x):
        return f"element_at({x}, 1)"

    def get(self, x, i):
        return f"element_at({x}, {i + 1})"

    def size(self, x):
        return f"size({x})"

    def dot(self, a, b):
        return f"aggregate(zip_with({a}, {b}, {self.fn2(lambda x, y: f'{x} * {y}')}), CAST(0.0 AS DOUBLE), {self.fn2(lambda s, v: f'{s} + {v}')})"

    def sum(self, x):
        return f"aggregate({x}, CAST(0.0 AS DOUBLE), {self.fn2(lambda s, v: f'{s} + {v}')})"

    def max(self, x):
        return f"array_max({x})"

    def zip(self, a, b, body):
        return f"zip_with({a}, {b}, {self.fn2(body)})"

    def concat(self, a, b):
        return f"concat({a}, {b})"

    def slice(self, x, n):
        return f"slice({x}, 1, {n})"


class DuckSql(Dialect):
    transform = "list_transform"

    def lambda_(self, names, body):
        return f"lambda {', '.join(names)}: {body}"

    def array(self, items):
        return f"[{', '.join(items)}]"

    def first(self, x):
        return f"({x})[1]"

    def get(self, x, i):
        return f"({x})[{i + 1}]"

    def size(self, x):
        return f"len({x})"

    def dot(self, a, b):
        return f"list_dot_product({a}, {b})"

    def sum(self, x):
        return f"list_sum({x})"

    def max(self, x):
        return f"list_max({x})"

    def zip(self, a, b, body):
        z = self.name()
        return f"list_transform(list_zip({a}, {b}), lambda {z}: {body(f'{z}[1]', f'{z}[2]')})"

    def concat(self, a, b):
        return f"list_concat({a}, {b})"

    def slice(self, x, n):
        return f"list_slice({x}, 1, {n})"
