"""Plans that hold for large and skewed data: equal results by other ways, and what the plans must not contain."""

import random
import re

import numpy as np
from pyspark.sql import Window
from pyspark.sql import functions as F

from annlake.functions import keys
from annlake.operators import baselines, build, families, insert, measures, order, search, signature, sizing, storage, tree
from annlake.sources import vectors as src
from annlake.streaming import inserts


def frame(spark, rows, table=0):
    return signature.explicit(spark.createDataFrame([(table, i, list(s)) for i, s in rows], "table_id int, vec_id long, sig array<bigint>"))


def skewed(spark, n=3000):
    rng = random.Random(5)
    return frame(spark, [(i, [7 if rng.random() < 0.9 else rng.randrange(5), 1 if rng.random() < 0.8 else rng.randrange(9), *(rng.randrange(3) for _ in range(3))]) for i in range(n)])


def rows_of(directory):
    return {tuple(r) for r in directory.select("table_id", "sig_key", "depth", "bucket_key", "n_full").collect()}


def test_builds_of_skewed_signatures(spark, monkeypatch):
    sigs = skewed(spark)
    t = insert.ReferenceTree(5, 4)
    for r in sigs.collect():
        t.insert(r["vec_id"], tuple(r["sig"]))
    want = rows_of(build.by_counts(sigs, 5, 4))
    assert {b: n for b, n in build.items(build.by_counts(sigs, 5, 4), 4).select("bucket_key", "n_vectors").collect()} == {"".join(f"{d + keys.SHIFT:08X}" for d in k): len(v) for k, v in t.buckets().items()}
    for f in (build.by_rollup, build.by_levels, build.by_window, *(lambda s, d, c, n=n: build.by_window(s, d, c, n) for n in range(5))):
        assert rows_of(f(sigs, 5, 4)) == want
    for hot in (1, 10**9):  # all overflowing prefixes are joined, or all are sent
        monkeypatch.setattr(build, "HOT", hot)
        assert all(rows_of(f(sigs, 5, 4)) == want for f in (build.by_counts, build.by_rollup, build.by_levels))
    assert rows_of(build.by_counts(sigs.limit(0), 5, 4)) == rows_of(build.by_window(sigs.limit(0), 5, 4)) == set()
    assert all({d for _, _, d, _, _ in rows_of(f(sigs, 1, 4))} == {1} for f in (build.by_counts, build.by_rollup, build.by_levels, build.by_window))


def test_no_window_over_a_whole_table(spark):
    sigs = skewed(spark, 500)
    d = build.by_counts(sigs, 5, 4)
    b = build.items(d, 4)
    p = sigs.select("table_id", F.col("sig_key").alias("key")).distinct()
    for df in (*(f(sigs, 5, 4) for f in (build.by_counts, build.by_rollup, build.by_levels, build.by_window)), build.addressed(b), tree.find_asof(b, p), tree.neighbours(b, p), keys.check_prefix_free(b)):
        plan = df._jdf.queryExecution().optimizedPlan().toString()
        assert not re.search(r"windowspecdefinition\(table_id#\d+, \w+#\d+ ASC", plan) and "CartesianProduct" not in df._jdf.queryExecution().executedPlan().toString()


def test_running_values_over_partitions(spark):
    rng = random.Random(6)
    df = spark.createDataFrame([(t, f"{i:05d}", rng.randrange(9), i % 3) for t in range(3) for i in range(400) if rng.random() < 0.8], "table_id int, key string, n int, is_probe int").repartition(5)
    w = Window.partitionBy("table_id").orderBy("key")
    want = {tuple(r) for r in df.withColumn("s", F.coalesce(F.sum("n").over(w.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).select("table_id", "key", "s").collect()}
    assert {tuple(r) for r in order.sum_before(df, "key", "n", "s").select("table_id", "key", "s").collect()} == want
    s = order.Sorted(df, "key")
    mark = F.when(F.col("is_probe") == 0, F.col("key"))
    got = order.first_after(s, mark, "b", order.last_upto(s, mark, "a")).select("table_id", "key", "a", "b")
    want = df.withColumn("a", F.last(mark, True).over(w.rowsBetween(Window.unboundedPreceding, 0))).withColumn("b", F.first(mark, True).over(w.rowsBetween(1, Window.unboundedFollowing))).select("table_id", "key", "a", "b")
    assert {tuple(r) for r in got.collect()} == {tuple(r) for r in want.collect()}


def test_appending_changes_only_touched_buckets(spark):
    sigs = skewed(spark, 1200)
    old, new = sigs.where("vec_id < 1000"), sigs.where("vec_id >= 1000")
    d = build.by_counts(old, 5, 4)
    assert rows_of(insert.append(old, d, new, 5, 4)[1]) == rows_of(build.by_counts(sigs, 5, 4))
    assert rows_of(insert.append(old.limit(0), d.limit(0), new, 5, 4)[1]) == rows_of(build.by_counts(new, 5, 4))
    assert rows_of(insert.append(old, d, new.limit(0), 5, 4)[1]) == rows_of(d)


def test_scan_and_self_join_in_blocks(spark, sf):
    v = src.emb64(spark, sf).withColumn("vq", F.when(F.col("vec_id") % 7 == 0, F.array(*[F.lit(x).cast("bigint") for x in range(64)])).otherwise(F.col("vq")))
    q = src.sample_queries(v)
    all_ = {tuple(r) for r in search.exact(v, q, 9).collect()}
    assert all_ == {tuple(r) for r in search.exact(v, q, 9, block=3).collect()}
    a = np.array([r["vq"] for r in v.orderBy("vec_id").collect()])
    for i in (0, 50, 100):
        dist = ((a - a[i]) ** 2).sum(1)
        best = np.lexsort((np.arange(len(a)), dist))[:9]
        assert {(i, r + 1, int(j), int(dist[j])) for r, j in enumerate(best)} <= all_
    fam = families.pstable(64, 2, 3, 0.8)
    index = search.build_index(v, fam, search.Params(2, 3, 8))
    got = [tuple(r) for r in search.self_join(index, 1_500_000_000_000, block=5).collect()]
    assert sorted(got) == sorted(tuple(r) for r in search.self_join(index, 1_500_000_000_000).collect()) and len(set(got)) == len(got)
    held = search.members(index.sigs, index.directory).collect()
    by = {}
    for r in held:
        by.setdefault((r["table_id"], r["bucket_key"]), set()).add(r["vec_id"])
    heads = {i: min(j for j in range(0, len(a), 7)) if i % 7 == 0 else i for i in range(len(a))}
    want = {(0, i) for i in range(7, len(a), 7)}
    for ids in by.values():
        some = sorted({i for i in ids if heads[i] == i})
        want |= {(i, j) for n, i in enumerate(some) for j in some[n + 1 :] if ((a[i] - a[j]) ** 2).sum() <= 1_500_000_000_000}
    assert {x[:2] for x in got} == want


def test_search_of_a_stored_index(spark, sf, tmp_path):
    v = src.emb64(spark, sf)
    fam = families.pstable(64, 2, 4, 0.8)
    index = search.build_index(v, fam, search.Params(2, 4, 8))
    path = storage.save(index, f"{tmp_path}/index")
    q = src.sample_queries(v).limit(2)
    for options in ({}, {"most_keys": 0}, {"page_budget": 5}):
        run = storage.knn_stored(spark, path, q, 10, 8, **options)
        want = search.knn(index, q, 10, 8, page_budget=options.get("page_budget"))
        assert {tuple(r) for r in run.results.collect()} == {tuple(r) for r in want.results.collect()}
        reads = storage.physical_reads(spark, path, run).first()
        assert reads["pages_read"] == want.touched.agg(F.sum("n_pages").alias("n")).first()["n"] - (want.touched.agg(F.sum("n_pages")).first()[0] - want.touched.select("table_id", "bucket_key", "n_pages").distinct().agg(F.sum("n_pages")).first()[0])
        assert reads["files_read"] <= reads["files"] and reads["pages_read"] < reads["pages"]


def test_stored_scan_is_cut(spark, sf, tmp_path, monkeypatch):
    v = src.emb64(spark, sf)
    index = search.build_index(v, families.pstable(64, 2, 4, 0.8), search.Params(2, 4, 8))
    path = storage.save(index, f"{tmp_path}/index")
    plans = []
    write = storage.scratch.write
    monkeypatch.setattr(storage.scratch, "write", lambda df, name: plans.append(df._jdf.queryExecution().executedPlan().toString()) or write(df, name))
    storage.knn_stored(spark, path, src.sample_queries(v).limit(1), 5, 3)
    scan = next(x for p in plans for x in p.split("\n") if "/pages" in x)
    assert re.search(r"PartitionFilters: \[[^\]]*table_id", scan) and re.search(r"PushedFilters: \[[^\]]*In\(bucket_key", scan)


def test_sketches_and_spark_lsh(spark, sf):
    v = src.text32(spark, f"{sf}/../sf0.01")
    fam = families.pstable(32, 2, 6, 0.05)
    sigs = signature.sign(v, fam)
    got = {(r["table_id"], r["d"]): r for r in sizing.sketches(sigs, 6).collect()}
    for r in sigs.select("table_id", F.explode(keys.prefixes(F.col("sig_key"), 6)).alias("p")).groupBy("table_id", "p.d").agg(F.count_distinct("p.key").alias("n"), F.count("*").alias("m")).collect():
        assert abs(got[r["table_id"], r["d"]]["prefixes"] - r["n"]) <= 0.15 * r["n"] and got[r["table_id"], r["d"]]["vectors"] == r["m"]
    assert 1 <= sizing.suggest_depth(sizing.sketches(sigs, 6), 100).agg(F.min("depth")).first()[0] <= 6
    assert sizing.capacity(4096, 32) == 32 and sizing.capacity(1, 32) == 1
    q = src.sample_queries(v)
    brp = baselines.mllib_brp(v, q, 20, 0.05, 3, 0.05).collect()
    a = {r["vec_id"]: np.array(r["vq"]) / 1e6 for r in v.collect()}
    assert brp and all(abs(np.linalg.norm(a[r["query_id"]] - a[r["vec_id"]]) - r["dist"]) < 1e-9 and r["dist"] <= 0.05 and r["rank"] <= 20 for r in brp)


def test_streams_equal_batches(spark, sf, tmp_path):
    events = src.read(spark, sf, "events")
    events.orderBy("ts").repartitionByRange(4, "ts").write.parquet(f"{tmp_path}/events")
    for name, make in (("windows", inserts.features), ("slides", lambda e: inserts.features(e, "2 days", "1 day")), ("sessions", lambda e: inserts.sessions(e, "2 hours"))):
        stream = make(spark.readStream.schema(events.schema).parquet(f"{tmp_path}/events"))
        stream.writeStream.format("parquet").option("path", f"{tmp_path}/{name}").option("checkpointLocation", f"{tmp_path}/{name}-log").outputMode("append").trigger(availableNow=True).start().awaitTermination()
        got, want = ({tuple(round(x, 6) if isinstance(x, float) else x for x in r) for r in df.select(*stream.columns).collect()} for df in (spark.read.parquet(f"{tmp_path}/{name}"), make(events)))
        assert got <= want and len(got) >= 0.8 * len(want)  # the last windows stay open


def test_streamed_insertion_after_a_restart_and_with_vectors_sent_again(spark, sf, tmp_path):
    v = src.emb64(spark, sf)
    fam, params = families.pstable(64, 2, 4, 0.8), search.Params(2, 4, 8)
    run = lambda: inserts.insert_stream(spark.readStream.schema("vec_id bigint, vq array<bigint>").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in"), fam, params, f"{tmp_path}/log", f"{tmp_path}/out").awaitTermination()
    v.where("vec_id % 3 = 0").write.mode("append").parquet(f"{tmp_path}/in")
    run()
    v.where("vec_id % 3 = 1 or vec_id % 5 = 0").write.mode("append").parquet(f"{tmp_path}/in")  # some again
    run()
    v.where("vec_id % 3 = 2").write.mode("append").parquet(f"{tmp_path}/in")
    run()
    index = inserts.current(spark, fam, params, f"{tmp_path}/out")
    assert index.vectors.count() == v.count() and rows_of(index.directory) == rows_of(search.build_index(v, fam, params).directory)


def test_filtered_search(spark, sf):
    v = src.emb64(spark, sf).withColumn("even", F.col("vec_id") % 2 == 0)
    index = search.build_index(v, families.pstable(64, 2, 4, 0.8), search.Params(2, 4, 8))
    q = src.sample_queries(v)
    some, all_ = search.knn(index, q, 500, 40, keep=F.col("even")), search.knn(index, q, 500, 40)
    assert {(r["query_id"], r["vec_id"]) for r in some.results.collect()} == {(r["query_id"], r["vec_id"]) for r in all_.results.collect() if r["vec_id"] % 2 == 0}
    assert measures.per_query(some, q).count() == q.count()
