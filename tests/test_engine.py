import random

import pytest
from pyspark.sql import functions as F

from annlake.functions import keys
from annlake.operators import build, families, insert, measures, probe, search, signature, tree
from annlake.sources import vectors as src


def frame(spark, rows, table=0):
    return signature.explicit(spark.createDataFrame([(table, i, list(s)) for i, s in rows], "table_id int, vec_id long, sig array<bigint>"))


def enc(s):
    return "".join(f"{int(c) + keys.SHIFT:08X}" for c in s)


def buckets(directory, l):
    return {(r["bucket_key"], r["n_vectors"], r["n_pages"]) for r in build.items(directory, l).collect()}


def digits(text):
    return [int(c) for c in text]


FIVE = [(1, digits("00")), (2, digits("11")), (3, digits("11")), (4, digits("01")), (5, digits("10"))]
SEVEN = [(i, digits(s)) for i, s in enumerate(("11", "10", "01", "00", "00", "21", "20"))]


def run(spark, rows, probes, mode, occupied=True, depth=2, l=2):
    sigs = frame(spark, rows)
    d = build.by_counts(sigs, depth, l)
    p = spark.createDataFrame([(0, 0, i + 1, enc(x), 0) for i, x in enumerate(probes)], "query_id long, table_id int, probe_rank int, probe_key string, score long")
    located = search.locate(d, p, mode)
    touched = search.touch(located, search.bucket_pages(d, l, mode))
    return touched, search.candidates(touched, search.members(sigs, d, mode)), located


def test_key_order(spark):
    pairs = [("001", "00101", 0), ("0101", "011", -1), ("10110", "100010", 1)]
    df = spark.createDataFrame([(enc(a), enc(b), c) for a, b, c in pairs], "a string, b string, c int")
    a, b = F.col("a"), F.col("b")
    for r in df.select("c", keys.eq(a, b).alias("eq"), keys.lt(a, b).alias("lt"), keys.gt(a, b).alias("gt")).collect():
        assert (r["eq"], r["lt"], r["gt"]) == (r["c"] == 0, r["c"] < 0, r["c"] > 0)
    d = [[-2, 3], [0, 1], [10, 0]]
    k = [r["k"] for r in spark.createDataFrame([(x,) for x in d], "d array<bigint>").select(keys.encode(F.col("d")).alias("k")).collect()]
    assert k == sorted(k)
    assert [r["d"] for r in spark.createDataFrame([(x,) for x in k], "k string").select(keys.decode(F.col("k")).alias("d")).collect()] == d


def test_five_objects(spark):
    before = build.by_counts(frame(spark, FIVE[:4]), 2, 2)
    assert {x[0] for x in buckets(before, 2)} == {enc("0"), enc("1")}
    after = build.by_counts(frame(spark, FIVE), 2, 2)
    assert buckets(after, 2) == {(enc("0"), 2, 1), (enc("10"), 1, 1), (enc("11"), 2, 1)}
    for seed in range(4):
        order = FIVE[:]
        random.Random(seed).shuffle(order)
        t = insert.ReferenceTree(2, 2)
        for i, s in order:
            t.insert(i, tuple(s))
        assert t.buckets() == {(0,): [1, 4], (1, 0): [5], (1, 1): [2, 3]}


def test_seven_objects_read_four_pages_instead_of_six(spark):
    probes = ("11", "01", "10", "00", "21", "20")
    for mode, pages in (("fixed", 6), ("adaptive", 4), ("prefix_any", 4)):
        touched, cands, _ = run(spark, SEVEN, probes, mode)
        assert touched.agg(F.sum("n_pages")).first()[0] == pages and cands.count() == 7


def test_three_probes_read_two_pages(spark):
    touched, cands, located = run(spark, FIVE, ("10", "00", "01"), "adaptive")
    assert {r["bucket_key"] for r in touched.collect()} == {enc("10"), enc("0")}
    assert {r["vec_id"] for r in cands.collect()} == {5, 1, 4} and located.count() == 3
    assert run(spark, FIVE, ("10", "00", "01"), "fixed")[0].agg(F.sum("n_pages")).first()[0] == 3


def test_occupancy(spark):
    rows = [x for x in FIVE if x[0] != 4]
    assert run(spark, rows, ("01",), "adaptive")[0].count() == 0
    assert run(spark, rows, ("01",), "prefix_any")[0].count() == 1


def test_overflow_cascade_and_siblings(spark):
    same = build.by_counts(frame(spark, [(i, [0, 0]) for i in range(7)]), 2, 2)
    assert buckets(same, 2) == {(enc("00"), 7, 4)}
    deep = frame(spark, [(i, digits(s)) for i, s in enumerate(("0001", "0002", "0003"))])
    assert {x[0] for x in buckets(build.by_counts(deep, 4, 2), 2)} == {enc("0001"), enc("0002"), enc("0003")}
    new = frame(spark, [(10, digits("0100")), (11, [5, 0, 0, 0])])
    got = {r["key"]: r["depth"] for r in insert.new_depth(build.items(build.by_counts(deep, 4, 2), 2), new).collect()}
    assert got == {enc("0100"): 2, enc("5000"): 1}


@pytest.mark.parametrize("seed", [1, 2])
def test_plans_equal_insertion_in_any_order(spark, seed):
    rng = random.Random(seed)
    rows = [(i, [rng.choice((-1, 0, 0, 1)) for _ in range(4)]) for i in range(120)]
    sigs = frame(spark, rows)
    t = insert.ReferenceTree(4, 3)
    for i, s in rng.sample(rows, len(rows)):
        t.insert(i, tuple(s))
    want = {("".join(f"{d + keys.SHIFT:08X}" for d in k), len(v), t.pages(k)) for k, v in t.buckets().items()}
    for f in (build.by_counts, build.by_rollup, build.by_levels, build.by_window, lambda *a: build.by_window(*a, 2)):
        assert buckets(f(sigs, 4, 3), 3) == want
    old, new = sigs.where("vec_id < 50"), sigs.where("vec_id >= 50")
    assert buckets(insert.append(old, build.by_counts(old, 4, 3), new, 4, 3)[1], 3) == want
    d = build.by_counts(sigs, 4, 3)
    assert keys.check_prefix_free(build.items(d, 3)).count() == 0
    p = sigs.select("table_id", F.col("sig_key").alias("key")).distinct()
    b = build.items(d, 3)
    found = {tuple(r) for r in tree.find(b, p).select("key", "bucket_key").collect()}
    assert found == {tuple(r) for r in tree.find_asof(b, p).select("key", "bucket_key").collect()} == {tuple(r) for r in tree.in_range(b, p).select("key", "bucket_key").collect()}
    assert len(found) == p.count()


def test_heap_equals_enumeration(spark, sf):
    fam = families.pstable(64, 2, 5, 0.8)
    v = src.emb64(spark, sf)
    sigs = signature.sign(v.limit(30), fam)
    a = {tuple(r) for r in probe.query_directed(sigs, 60, fam.w).collect()}
    assert a == {tuple(r) for r in probe.enumerate_all(sigs, 60, fam.w, 5).collect()}
    first = sigs.select(F.col("vec_id").alias("query_id"), "table_id", F.col("sig_key").alias("probe_key"))
    for kind in ("exact", "template", "stepwise"):
        p = probe.sequence(sigs, 40, fam.w, 5, kind)
        assert p.where("probe_rank = 1").select("query_id", "table_id", "probe_key").exceptAll(first).count() == 0
        assert p.groupBy("query_id", "table_id").agg(F.count_distinct("probe_key").alias("n")).where("n <> 40").count() == 0
    assert probe.enumerate_all(sigs, 10_000, fam.w, 2).where("query_id is null").count() == 0


def test_lanes_and_families(spark, sf):
    fam = families.pstable(64, 3, 9, 1.0)
    v = src.emb64(spark, sf)
    a, b = signature.sign(v, fam), signature.sign(v, fam, "arrow")
    assert a.exceptAll(b.select(a.columns)).count() == 0
    part = fam.part(2, 4)
    assert signature.sign(v, part).select("table_id", "vec_id", "sig_key").exceptAll(signature.truncate(a, 2, 4).select("table_id", "vec_id", "sig_key")).count() == 0
    h = src.text32(spark, sf)
    assert h.exceptAll(src.text32(spark, sf, lane="arrow")).count() == 0


def test_properties_and_edges(spark, sf):
    fam = families.pstable(64, 2, 4, 0.8)
    v = src.emb64(spark, sf)
    index = search.build_index(v, fam, search.Params(2, 4, 8))
    q = src.sample_queries(v, 20)
    truth = search.exact(v, q, 20)
    runs = {m: search.knn(index, q, 20, 20, m) for m in ("adaptive", "fixed")}
    cost = {m: measures.per_query(r, q, truth) for m, r in runs.items()}
    assert measures.p1_violations(cost["adaptive"], cost["fixed"]).count() == 0
    assert measures.p2_violations(runs["adaptive"], runs["fixed"]).count() == 0
    assert runs["adaptive"].results.where("rank = 1 and query_id <> vec_id").count() == 0
    one = q.first()
    got = [tuple(r) for r in search.knn_one(index, one["vq"], 5, 20).collect()]
    assert got == [(r["vec_id"], r["dist_sq"]) for r in runs["adaptive"].results.where(F.col("query_id") == one["query_id"]).orderBy("rank").limit(5).collect()]
    assert index.buckets.agg(F.sum("n_vectors")).first()[0] == 2 * v.count()
    with pytest.raises(ValueError):
        search.knn(index, q, 0)
    with pytest.raises(ValueError):
        search.knn(index, q, 5, mode="other")
    with pytest.raises(ValueError):
        families.pstable(3, 1, 1, 0)
    bad = spark.createDataFrame([(1, [1, None])], "vec_id long, vq array<bigint>")
    with pytest.raises(Exception, match="2 numbers"):
        search.validate(bad, 2).collect()
    assert search.knn(index, q.limit(0), 5, 10).results.count() == 0


def test_no_python_on_checked_plans(spark, sf):
    fam = families.pstable(64, 2, 4, 0.8)
    v = src.emb64(spark, sf)
    d = build.by_counts(signature.sign(v, fam), 4, 8)
    plan = d._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
