import duckdb
import numpy as np
import pyarrow as pa
import pytest

from placegraph.functions.dialect import DuckSql
from placegraph.models import fixed, vectorized


@pytest.mark.parametrize("model", fixed.MODELS)
def test_batches_give_the_scores_of_the_sql_form(model):
    rng, w, n = np.random.default_rng(1), fixed.WIDTH, 40
    vectors = rng.uniform(-1, 1, (50, w))
    ids = lambda lo, hi: [rng.integers(0, 50, rng.integers(lo, hi)).tolist() for _ in range(n)]
    data = {"head": list(range(n)), "tail": list(range(n)), "delta": rng.random(n).tolist(), "H": ids(1, 8), "T": ids(1, 8), "GH": ids(8, 9), "GT": ids(8, 9)}
    data |= {c: rng.uniform(-1, 1, (n, w)).tolist() for c in ("MH", "MT", "N")}
    words = {r: rng.uniform(-1, 1, (2, w)).tolist() for r in fixed.RELATIONS}
    t = pa.table(data | {c: [vectors[x].tolist() for x in data[c]] for c in ("H", "T", "GH", "GT")})  # noqa: F841
    d = DuckSql()
    s = fixed.Scores(d, {x: x for x in ("H", "T", "MH", "MT", "GH", "GT", "P", "S", "G", "N", "delta")}, words)
    marks = [d.array([d.vector(fixed.bias(k, w))]) for k in (1, 2)]
    p = d.concat(d.concat(marks[0], "H"), d.concat(marks[1], "T"))
    sql = f"with a as (select *, {p} as P from t), b as (select *, {s.attended('P')} as S, {s.distance()} as G from a) select {d.softmax(s.logits(model))} from b"
    want = np.array([r[0] for r in duckdb.connect().sql(sql).fetchall()])
    columns = ["head", "tail", "delta", *vectorized.columns(model)]
    out = next(vectorized.scorer(model, np.arange(50), vectors, words)(iter(pa.table({k: data[k] for k in columns}).to_batches())))
    assert np.abs(np.array(out.column("prob").to_pylist()) - want).max() < 1e-11
