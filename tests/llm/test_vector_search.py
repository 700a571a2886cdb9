import numpy as np
import pytest

from netknn.llm import vector_search as vs


def plain(x, ids, k, every):
    out = {}
    for i, v in zip(ids, x, strict=True):
        if i % every == 0:
            score = np.einsum("ij,j->i", x, v)
            order = sorted((-s, j) for s, j in zip(score.tolist(), ids, strict=True) if j != i)[:k]
            out[i] = [j for _, j in order]
    return out


@pytest.mark.parametrize("shard", [4000, 300])
def test_recall_and_exact_scores(spark, monkeypatch, shard):
    monkeypatch.setattr(vs, "SHARD", shard)
    monkeypatch.setattr(vs, "QUERY_BLOCK", 30)
    rng = np.random.default_rng(3)
    x = rng.normal(size=(900, 24)) * rng.uniform(0.5, 2, size=(900, 1))
    x[100:150] = x[100]
    x = x.astype(np.float32).astype(float)
    ids = list(range(900))
    rows = [(i, v.tolist(), "x") for i, v in zip(ids, x, strict=True)]
    bad = [(1000, None, "x"), (1020, [0.0] * 24, "x"), (1040, [float("nan")] * 24, "x"), (1060, [None] * 24, "x"), (1080, [], "x"), (1100, [1.0, 2.0], "x"), (0, rows[0][1], "y")]
    df = spark.createDataFrame(rows + bad, "vec_id long, embedding array<float>, score string").repartition(3)
    got = vs.search(df).collect()
    want = plain(x, ids, 20, 20)
    by_query = {}
    for r in sorted(got, key=lambda r: (r["query_id"], r["rank"])):
        by_query.setdefault(r["query_id"], []).append(r)
    assert set(by_query) == set(want)
    hits = 0
    for q, rs in by_query.items():
        assert [r["rank"] for r in rs] == list(range(1, 21))
        hits += len({r["vec_id"] for r in rs} & set(want[q]))
        for r in rs:
            assert abs(r["score"] - x[q] @ x[r["vec_id"]]) < 1e-9 and r["vec_id"] != q
        assert [(-r["score"], r["vec_id"]) for r in rs] == sorted((-r["score"], r["vec_id"]) for r in rs)
    assert hits / (20 * len(want)) >= 0.9


def test_few_and_none(spark):
    rows = [(i, [float(i + 1), 1.0]) for i in range(7)]
    got = vs.search(spark.createDataFrame(rows, "vec_id long, embedding array<double>")).collect()
    assert [r["vec_id"] for r in sorted(got, key=lambda r: r["rank"])] == [6, 5, 4, 3, 2, 1]
    assert vs.search(spark.createDataFrame([], "vec_id long, embedding array<float>")).count() == 0
