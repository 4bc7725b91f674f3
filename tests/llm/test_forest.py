"""The forest against brute force: structured vectors, copies, odd rows, and the exact way."""

import numpy as np
from pyspark.sql import functions as F

from annlake.llm import forest


def table(spark, v, more=()):
    return spark.createDataFrame([(i, [float(x) for x in r]) for i, r in enumerate(v)] + list(more), "vec_id long, embedding array<double>")


def best(v, q, k=20):
    s = (v * v[q]).sum(1)
    return [i for i in sorted(range(len(v)), key=lambda i: (-s[i], i)) if i != q][:k]


def clustered(n, seed=1):
    rng = np.random.default_rng(seed)
    centres = rng.standard_normal((60, 24))
    return centres[rng.integers(0, 60, n)] + 0.2 * rng.standard_normal((n, 24))


def test_clustered_vectors_are_found_among_few(spark, monkeypatch):
    v = clustered(6000)
    fitted = []
    fit = forest.fit
    monkeypatch.setattr(forest, "fit", lambda *a: fitted.append(fit(*a)) or fitted[-1])
    df = table(spark, v)
    out = forest.search(df, df.where("vec_id % 20 = 0"), sample=4000, block=300, query_block=7).toPandas()
    f = fitted[0]
    asked = np.arange(0, 6000, 20)
    found = sum(len(set(best(v, q)) & set(out[out.query_id == q].vec_id)) for q in asked)
    cells = f.cells_of(v)
    examined = np.mean([np.isin(cells, r).any(axis=1).mean() for r in f.routes(v[asked])])
    assert found / (20 * len(asked)) >= 0.9 and examined < 0.3 and f.share < 0.1
    assert (out.groupby("query_id").size() == 20).all()


def test_exact_where_all_is_asked_for(spark):
    v = np.random.default_rng(2).standard_normal((700, 12))
    v[300:340] = v[5]
    df = table(spark, v)
    out = forest.search(df, df.where("vec_id % 50 = 5 or vec_id = 5"), k=30, share=1.0, block=100).toPandas()
    for q in {*range(5, 700, 50)}:
        mine = out[out.query_id == q].sort_values("rank")
        assert list(mine.vec_id) == best(v, q, 30) and np.allclose(mine.score, (v[mine.vec_id] * v[q]).sum(1), rtol=0, atol=0)
    repeated = df.unionByName(df).withColumn("v", F.lit("x")).withColumn("ids", F.lit(1))
    again = forest.search(repeated, repeated.where("vec_id % 50 = 5"), k=30, share=1.0).toPandas()
    want = out[out.query_id.isin(again.query_id)]
    assert sorted(map(tuple, again.values.tolist())) == sorted(map(tuple, want.values.tolist()))


def test_few_rows_and_odd_rows(spark):
    odd = [(None, [1.0, 0.0]), (7, None), (8, [0.0, 0.0]), (9, [float("inf"), 1.0]), (10, [1.0]), (0, [0.5, 0.5]), (40, [])]
    df = table(spark, np.array([[1.0, 0.0], [0.0, 1.0], [1.0, 1.0]]), odd)
    out = [tuple(r) for r in forest.search(df, df.where("vec_id is null or vec_id % 20 = 0")).orderBy("query_id", "rank").collect()]
    # Vector 0 has two vectors; the better score counts.
    assert out == [(0, 1, 2, 1.0), (0, 2, 1, 0.5)]
    assert forest.search(df, df.where("vec_id = 7")).count() == forest.search(df.limit(0), df).count() == 0


def test_ascent_stops_where_it_holds_enough():
    rng = np.random.default_rng(3)
    v = rng.standard_normal((2000, 16))
    f = forest.Forest(v, 8, 20, 1)
    keys = f.keys(v[:50])
    held = f.held(keys)
    for share in (0.001, 0.01, 0.1, 0.5):
        depth = f.depths(held, share)
        got = np.array([sum(held[depth[t, q], t, q] for t in range(8)) for q in range(50)])
        assert (got >= share * 8 * 2000).all()
        assert (depth.max(axis=0) - depth.min(axis=0) <= 1).all()
    f.cut(64)
    for t in range(8):
        inside = np.bincount(f.cells_of(v)[:, t] - t * forest._TREE, minlength=len(f.cells[t]))
        assert inside.sum() == 2000 and inside.max() <= 64
    f.share = 1.0
    assert all(len(r) == len(f.cells[0]) for r in f.routes(v[:3]))
