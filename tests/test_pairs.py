"""Pairs of queries and candidates stay inside tasks, and give what the paired form gives."""

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from annlake import scratch
from annlake.operators import baselines, families, measures, scan, search
from annlake.plans import catalogue
from annlake.plans.catalogue import CATALOGUE
from annlake.sources import vectors as src

#: Findings that failed as the plan made a row of every pair.
RUNS = ["b1_knn_fixed", "x18_filtered_knn", "c12_p2_violations", "c13_distance_ratio", "c3_recall", "c5_candidates", "c4_gain", "c6_probe_breakdown", "c5_overhead", "m11_knn_adaptive", "x12_prefix_any", "m11a_knn_prefix_any", "w5_recall_at_k", "x17_quality_vote"]
SWEEPS = ["x13_sweep_capacity", "x14_sweep_width", "x1_sweep_m_text", "x2_sweep_m_emb", "x7_noise_sweep_l", "x7_noise_sweep_m", "c10_probes_for_recall", "c9_tables_for_recall"]


def rows(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.mark.parametrize("name", RUNS + SWEEPS)
def test_no_pairs_are_made(spark, sf, monkeypatch, name):
    def never(*_, **__):
        raise AssertionError("a row for every pair of query and candidate")

    monkeypatch.setattr(search, "candidates", never)
    monkeypatch.setattr(search, "members", never)
    assert CATALOGUE[name][0](spark, sf).count()


def test_blocks_equal_pairs(spark, sf, monkeypatch):
    monkeypatch.setattr(scan, "READS", 150)
    monkeypatch.setattr(scan, "CELLS", 300)
    v = src.emb64(spark, sf).withColumn("even", F.col("vec_id") % 2 == 0)
    v = v.unionByName(v.where("vec_id < 40").withColumn("vec_id", F.col("vec_id") + 1000)).unionByName(v.where("vec_id = 50"))  # copies, and an id twice
    index = search.build_index(v, families.pstable(64, 2, 4, 0.8), search.Params(2, 4, 8))
    q = src.sample_queries(src.emb64(spark, sf))
    for mode, options in (("adaptive", {"keep": F.col("even")}), ("fixed", {"include_self": False}), ("prefix_any", {"page_budget": 9})):
        run = search.knn(index, q, 7, 20, mode, "enumerate", **options)
        want = search.rank(search.distances(run.candidates, v, q), 7)
        assert rows(run.results) == rows(want)
        assert rows(run.candidate_counts()) == rows(run.candidates.groupBy("query_id").agg(F.count("*").alias("n")))
        truth = search.exact(v, q, 7)
        assert rows(run.found(truth)) == rows(truth.select("query_id", "vec_id").join(want.select("query_id", "vec_id"), ["query_id", "vec_id"], "left_semi"))
    a, f = (search.knn(index, q, 7, 20, m, "enumerate") for m in ("adaptive", "fixed"))
    r = measures.p2_totals(f, a).first()
    assert r["violations"] == measures.p2_violations(f, a).count() > 0 and r["candidates"] == a.candidates.count()


def test_scan_of_large_numbers(spark):
    v = spark.createDataFrame([(i, [10**9 * (i % 3), i * 7]) for i in range(40)], "vec_id long, vq array<bigint>")
    q = v.where("vec_id < 4").select(F.col("vec_id").alias("query_id"), "vq")
    a = {r["vec_id"]: np.array(r["vq"], object) for r in v.collect()}
    want = [(i, n, j, d) for i in range(4) for n, (d, j) in enumerate(sorted((int(((a[i] - a[j]) ** 2).sum()), j) for j in a)[:6], 1)]
    assert rows(search.exact(v, q, 6)) == want


@pytest.mark.parametrize("block", [3, 2048])
def test_self_join_compares_inside_groups(spark, sf, block):  # x19_text_self_join
    v = src.emb64(spark, sf)
    v = v.unionByName(v.where("vec_id < 9").withColumn("vec_id", F.col("vec_id") + 1000))
    index = search.build_index(v, families.pstable(64, 2, 2, 2.0), search.Params(2, 2, 8))
    df = search.self_join(index, 1_500_000_000_000, block)
    assert "MapInArrow" in df._jdf.queryExecution().executedPlan().toString()
    held = search.members(index.sigs, index.directory).where("vec_id < 1000")
    a = {r["vec_id"]: np.array(r["vq"]) for r in v.collect()}
    pairs = held.alias("x").join(held.alias("y"), ["table_id", "bucket_key"]).where("x.vec_id < y.vec_id").select("x.vec_id", "y.vec_id").distinct().collect()
    d = [(i, j, int(((a[i] - a[j]) ** 2).sum())) for i, j in pairs]
    assert rows(df) == sorted([x for x in d if x[2] <= 1_500_000_000_000] + [(i, i + 1000, 0) for i in range(9)])


def test_spark_lsh_without_its_join(spark, sf, monkeypatch):  # b5_spark_brp
    from pyspark.ml.feature import BucketedRandomProjectionLSHModel

    v = src.text32(spark, sf)
    q = src.sample_queries(v)
    join = BucketedRandomProjectionLSHModel.approxSimilarityJoin
    kept = {}
    monkeypatch.setattr(BucketedRandomProjectionLSHModel, "approxSimilarityJoin", lambda *_, **__: pytest.fail("a row for every pair"))
    got = {(r["query_id"], r["vec_id"]): r["dist"] for r in baselines.mllib_brp(v, q, 10_000, 0.02, 2, 0.05).collect()}
    monkeypatch.setattr(BucketedRandomProjectionLSHModel, "approxSimilarityJoin", join)
    from pyspark.ml.feature import BucketedRandomProjectionLSH
    from pyspark.ml.functions import array_to_vector

    to = lambda df, i: df.select(i, array_to_vector(F.transform("vq", lambda x: x.cast("double") / 1e6)).alias("v"))
    model = BucketedRandomProjectionLSH(inputCol="v", outputCol="h", bucketLength=0.02, numHashTables=2, seed=42).fit(to(v, "vec_id"))
    for r in model.approxSimilarityJoin(to(q, "query_id"), to(v, "vec_id"), 0.05, distCol="dist").collect():
        kept[r["datasetA"]["query_id"], r["datasetB"]["vec_id"]] = r["dist"]
    assert got.keys() == kept.keys() and all(abs(got[k] - kept[k]) < 1e-9 for k in got) and len(got) > q.count()


@pytest.mark.parametrize("name", ["m1_family", "x10_example_fig3", "x10_example_fig5", "x10_example_search"])
def test_examples_read_a_table(spark, sf, name):
    assert CATALOGUE[name][0](spark, sf).inputFiles()


@pytest.mark.parametrize("setting", [catalogue.TEXT, catalogue.GROWN], ids=["text", "noise"])
def test_labs_read_texts_once(spark, sf, monkeypatch, setting):
    want = rows(src.vectors(spark, sf, setting.kind))
    made = []
    monkeypatch.setattr(src, "histogram", lambda *_: pytest.fail("a pass over the text for every character"))
    write = scratch.write
    monkeypatch.setattr(scratch, "write", lambda df, name: made.append(df._jdf.queryExecution().optimizedPlan().toString().count("MapInArrow")) or write(df, name))
    assert rows(catalogue.Base(spark, sf, setting).vectors) == want
    assert sum(made) == 1


def test_texts_are_counted_in_pieces(monkeypatch):
    texts = ["Hello, World.\n 01", "", None, "ÄÖ aA" * 5, "zZK", "x" * 50]
    batch = pa.record_batch([pa.array(range(6)), pa.array(texts)], ["vec_id", "t"])
    (whole,) = src._bins([batch])
    monkeypatch.setattr(src, "_PIECE", 7)
    monkeypatch.setattr(src, "_TEXTS", 4)
    parts = list(src._bins([batch.slice(1)]))
    assert [len(p) for p in parts] == [4, 1] and pa.Table.from_batches(parts).column(1).to_pylist() == whole.column(1).to_pylist()[1:]


def test_distances_fit_a_core_cache(monkeypatch):  # F3 b1_knn_fixed and all others that scan
    rng = np.random.default_rng(3)
    q, v = rng.integers(0, 10**6, (40, 8)), rng.integers(0, 10**6, (500, 8))
    v[250:] = v[:250]  # ties go to the smaller id
    batch = pa.record_batch([pa.array(np.arange(500)), pa.ListArray.from_arrays(pa.array(np.arange(0, 4001, 8, dtype=np.int32)), pa.array(v.ravel()))], ["vec_id", "vq"])
    d = ((v[None] - q[:, None]) ** 2).sum(axis=2)
    want = [(7 * i, int(j), int(d[i, j])) for i in range(40) for j in np.lexsort((np.arange(500), d[i]))[:5]]
    sizes, empty = [], np.empty
    monkeypatch.setattr(scan, "CACHED", 40 * 100)
    monkeypatch.setattr(np, "empty", lambda shape, *a, **k: sizes.append(shape) or empty(shape, *a, **k))
    got = pa.Table.from_batches(list(scan._nearest(np.arange(40) * 7, q, None, 5, True, None)([batch]))).to_pylist()
    assert sorted(want) == sorted(tuple(r.values()) for r in got) and (100, 40) in sizes


def test_candidates_are_counted_in_bits(monkeypatch):  # F9 x7_noise_sweep_l, F10 x7_noise_sweep_m and all others that count
    rng = np.random.default_rng(5)
    n, keys_ = 203, [f"{k:08X}" for k in range(40)]
    who, table, key = (x.ravel() for x in np.unique(np.stack([rng.integers(0, n, 4000), rng.integers(0, 2, 4000), rng.integers(0, 30, 4000) ** 2 // 30], 1), axis=0).T)
    held = rng.integers(0, 40, (700, 2))
    weight = np.where(rng.random(700) < 0.5, 1, rng.integers(1, 9000, 700))
    at = pa.array([[{"t": t, "k": keys_[k] + "0" * 8} for t, k in enumerate(x)] for x in held], pa.list_(pa.struct([("t", pa.int32()), ("k", pa.string())])))
    reads = {(t, k): set() for t in range(2) for k in range(40)}
    for q, t, k in zip(who, table, key, strict=True):
        reads[t, k].add(q)
    want = dict.fromkeys(range(n), 0)
    for x, w in zip(held, weight, strict=True):
        for q in reads[0, x[0]] | reads[1, x[1]]:
            want[q] += int(w)
    monkeypatch.setattr(scan.Batch, "mask", lambda *_: pytest.fail("a number of four bytes for each row and query"))
    for part in (1, 8, 10**6):  # rows of 0 and 1 for all, for some, for none
        monkeypatch.setattr(scan, "SPARSE", part)
        batches = [pa.record_batch([at.slice(lo, 350), pa.array(weight[lo : lo + 350])], ["at", "n"]) for lo in (0, 350)]
        (got,) = scan._counted(scan.Reads(who, table, pa.array([keys_[k] for k in key]), n))(batches)
        assert dict(zip(*got.to_pydict().values(), strict=True)) == {q: c for q, c in want.items() if c}


def test_candidates_are_counted_a_block_at_a_time(spark, sf, monkeypatch):  # F4 x14_sweep_width and all others that count
    monkeypatch.setattr(scan, "READS", 150)
    index = search.build_index(src.emb64(spark, sf), families.pstable(64, 2, 4, 0.8), search.Params(2, 4, 8))
    run = search.knn(index, src.sample_queries(src.emb64(spark, sf)), 7, 20, "adaptive", "enumerate")
    touched = run.reads.withColumn("mode", F.lit("a")).unionByName(run.reads.withColumn("mode", F.lit("b")))
    plan = lambda df: df._jdf.queryExecution().optimizedPlan().toString()
    cells, made, write = index.cells, [], scratch.write
    monkeypatch.setattr(scratch, "write", lambda df, name: made.append(plan(df).count("MapInArrow")) or write(df, name))
    got = scan.counts(cells, touched, ["mode", "query_id"])
    assert len(made) > 2 and set(made) == {1} and "MapInArrow" not in plan(got)
    want = run.candidates.groupBy("query_id").agg(F.count("*").alias("n")).collect()
    assert rows(got.select("mode", "query_id", "candidates")) == sorted((m, *r) for m in "ab" for r in want)


def test_widths_are_plans_of_their_own(spark, sf, monkeypatch):  # F4 x14_sweep_width
    made, write = [], scratch.write
    monkeypatch.setattr(scratch, "write", lambda df, name: made.append(name) or write(df, name))
    assert CATALOGUE["x14_sweep_width"][0](spark, sf).count() == 6
    assert made.count("points") == 4  # one a width, and all


def test_asks_are_told_apart_without_a_join():
    t = pa.table({"param": [1, 2, 1, 1, 2], "mode": ["a", "a", "b", "a", "a"], "query_id": [7, 7, 7, 7, 9]})
    asks, ask = scan._asks(t, ["param", "mode", "query_id"])
    assert [asks.slice(i, 1).to_pylist()[0] for i in ask] == t.to_pylist() and len(asks) == 4
    assert [len(x) for x in scan._asks(t.slice(0, 0), ["mode", "query_id"])] == [0, 0]
