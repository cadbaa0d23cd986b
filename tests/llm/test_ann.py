import math

import numpy as np
import pytest

from nnvote.llm import ann
from nnvote.sources.tables import table

SCHEMA = "vec_id long, embedding array<float>, rank string"


def brute(rows, k=5, every=50):
    good = [(i, np.array(v, np.float64)) for i, v, *_ in rows if i is not None and v is not None and None not in v and all(math.isfinite(x) for x in v) and any(v)]
    out = {}
    for i, q in good:
        if i % every == 0:
            scores = sorted({(-float((q @ x) / (np.sqrt(q @ q) * np.sqrt(x @ x))), j) for j, x in good if j != i and len(x) == len(q)})
            out[i] = [(j, -s) for s, j in scores[:k]]
    return out


def found(df):
    out = {}
    for r in sorted(df.collect(), key=lambda r: (r.query_id, r["rank"])):
        out.setdefault(r.query_id, []).append((r.vec_id, r.score))
        assert len(out[r.query_id]) == r["rank"]
    return out


@pytest.mark.parametrize("sf", ["sf0.01", "sf0.1"])
def test_recall_on_the_given_table(spark, sf):
    t = table(spark, f"/root/testdata/{sf}", "embeddings")
    want = brute([(r.vec_id, r.embedding) for r in t.collect()])
    got = found(ann.nearest(t))
    assert got.keys() == want.keys()
    hits = sum(len({j for j, _ in got[q]} & {j for j, _ in want[q]}) for q in want)
    assert hits / (5 * len(want)) >= 0.97
    exact = {q: dict(w) for q, w in want.items()}
    assert all(s == pytest.approx(exact[q][j], abs=1e-12) for q in got for j, s in got[q] if j in exact[q])


def test_expression_form_is_brute_force(spark):
    t = table(spark, "/root/testdata/sf0.001", "embeddings")
    got, want = found(ann.nearest_exact(t)), brute([(r.vec_id, r.embedding) for r in t.collect()])
    assert {q: [j for j, _ in v] for q, v in got.items()} == {q: [j for j, _ in v] for q, v in want.items()}


def test_large_group_of_equal_vectors(spark):
    rng = np.random.default_rng(1)
    hot = rng.normal(size=8).astype(np.float32).tolist()
    rows = [(i, hot if i % 3 == 0 else rng.normal(size=8).astype(np.float32).tolist(), "c") for i in range(3000)]
    got = found(ann.nearest(spark.createDataFrame(rows, SCHEMA).repartition(7), rerank=20))
    want = brute(rows)
    assert [j for j, _ in got[0]] == [3, 6, 9, 12, 15] and [j for j, _ in got[150]] == [0, 3, 6, 9, 12]
    hits = sum(len({j for j, _ in got[q]} & {j for j, _ in want[q]}) for q in want)
    assert hits / (5 * len(want)) >= 0.95


def test_odd_rows(spark):
    rows = [(0, [1.0, 0.0], "c"), (1, [2.0, 0.0], "c"), (2, None, "c"), (3, [0.0, 0.0], "c"), (4, [1.0, None], "c"), (5, [float("nan"), 1.0], "c"), (6, [float("inf"), 1.0], "c"), (7, [1.0, 2.0, 3.0], "c"), (None, [1.0, 1.0], "c"), (8, [1e-30, 1e-30], "c"), (50, [-1.0, 0.5], "c"), (1, [2.0, 0.0], "c"), (0, [1.0, 0.0], "c")]
    df = spark.createDataFrame(rows, SCHEMA)
    got = found(ann.nearest(df))
    assert [j for j, _ in got[0]] == [1, 8, 50] and [j for j, _ in got[50]] == [8, 0, 1] and set(got) == {0, 50}
    assert found(ann.nearest(df, block=1))[0] == got[0]
    assert ann.nearest(df.limit(0)).count() == 0
    assert ann.nearest(df.filter("vec_id = 3")).count() == 0
    assert ann.nearest(df.filter("vec_id = 0")).count() == 0


def test_anisotropic_codes_lower_the_weighted_loss():
    rng = np.random.default_rng(2)
    x = ann.unit(rng.normal(size=(3000, 32))).astype(np.float32)

    def loss(book, codes, eta):
        y = np.concatenate([book.centres[j][codes[:, j]] for j in range(codes.shape[1])], 1)
        r = x - y
        along = (r * x).sum(1)
        return float((r * r).sum(1).mean() + (eta - 1) * (along**2).mean())

    eta = ann.anisotropy(32, 0.4)
    plain, aware = ann.fit_codebook(x, threshold=0.0), ann.fit_codebook(x, threshold=0.4)
    assert aware.eta == pytest.approx(eta)
    assert loss(aware, ann.encode(aware, x), eta) < loss(plain, ann.encode(plain, x), eta)
    codes = ann.encode(aware, x)
    y = np.concatenate([aware.centres[j][codes[:, j]] for j in range(16)], 1)
    assert np.abs(ann.scan(aware, ann.paired(codes), x[:9]) - x[:9] @ y.T).max() < 1e-4


@pytest.mark.parametrize(("n", "d"), [(50_000, 64), (1_200, 2_000)])
def test_recall_on_many_and_on_long_vectors(spark, n, d):
    """Full batches, of which a small part is reranked, and a dimension that a dense system over all codewords can't have."""
    import pandas as pd

    rng = np.random.default_rng(4)
    x = rng.normal(size=(n, d)).astype(np.float32)
    df = spark.createDataFrame(pd.DataFrame({"vec_id": np.arange(n), "embedding": list(x)})).repartition(2)
    every = 500 if n > 10_000 else 60
    index = ann.build(df)
    assert index.rows.count() == n and index.book.centres.shape == (d // 2, 16, 2)
    got = found(ann.search(index, ann.F.col("vec_id") % every == 0))
    wide = x.astype(np.float64)
    unit = wide / np.linalg.norm(wide, axis=1, keepdims=True)
    hits = 0
    for q in range(0, n, every):
        scores = unit @ unit[q]
        scores[q] = -2
        hits += len({j for j, _ in got[q]} & set(np.argsort(-scores)[:5].tolist()))
    assert hits / (5 * len(got)) >= 0.9


def test_coding_in_slices_changes_nothing(monkeypatch):
    rng = np.random.default_rng(6)
    x = ann.unit(rng.normal(size=(700, 30))).astype(np.float32)
    book = ann.fit_codebook(x)
    whole = ann.encode(book, x)
    monkeypatch.setattr(ann, "CODING", 1)
    assert (ann.encode(book, x) == whole).all()
