"""Sources, sinks, the index's own methods and streaming operators."""

import pytest
from pyspark.sql import functions as F

import annlake
from annlake.functions import keys
from annlake.operators import build, families, measures, search, signature, sizing, storage
from annlake.sources import files
from annlake.sources import vectors as src
from annlake.streaming import inserts


@pytest.fixture(scope="module")
def index(spark, sf):
    return search.build_index(src.emb64(spark, sf), families.pstable(64, 2, 4, 0.8), search.Params(2, 4, 8))


def rows(df):
    return sorted(map(str, df.collect()))


def test_formats_and_tables(spark, index, tmp_path):
    want = rows(index.vectors.select("vec_id", "vq"))
    for kind in files.FORMATS:
        assert rows(files.read_vectors(spark, files.write_vectors(index.vectors, f"{tmp_path}/{kind}", kind), kind)) == want
    with pytest.raises(ValueError):
        files.write_vectors(index.vectors, "x", "xml")
    name = "bucketed_directory"
    spark.sql(f"DROP TABLE IF EXISTS {name}")
    try:
        index.directory.limit(0).write.format("parquet").option("path", f"{tmp_path}/{name}").bucketBy(4, "sig_key").sortBy("sig_key").saveAsTable(name)
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", -1)
        t = spark.table(name)
        plan = t.alias("a").join(t.alias("b"), "sig_key")._jdf.queryExecution().executedPlan().toString()
        assert "Exchange hashpartitioning" not in plan
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
        spark.sql(f"DROP TABLE IF EXISTS {name}")


def test_stored_index_as_a_data_source(spark, index, tmp_path):
    path = index.save(f"{tmp_path}/index")
    files.register(spark)
    assert rows(spark.read.format("annindex").load(path)) == rows(search.Index.load(spark, path).directory) == rows(index.directory)
    assert storage.describe(index)["dim"] == 64


def test_appending_and_checking(spark, sf, index):
    v = src.emb64(spark, sf)
    part = search.build_index(v.where("vec_id < 300"), index.family, index.params).append(v.where("vec_id >= 300"))
    assert rows(part.directory) == rows(index.directory) and part.check().count() == index.check().count() == 0
    broken = search.Index(index.params, index.family, index.vectors, index.sigs, index.directory.withColumn("bucket_key", F.when(F.col("depth") > 1, keys.prefix(F.col("sig_key"), F.col("depth") - 1)).otherwise(F.col("bucket_key"))))
    assert broken.check().count() > 0


def test_comparing_runs(spark, index):
    q = src.sample_queries(index.vectors)
    truth = search.exact(index.vectors, q, 20)
    a, b = (search.knn(index, q, 20, 20, m) for m in ("adaptive", "fixed"))
    r = measures.compare_runs(b, a, q, truth, 20).first()
    assert r["p1_violations"] == r["p2_violations"] == 0 and r["pages_adaptive"] <= r["pages_fixed"] and r["hits_adaptive"] >= r["hits_fixed"]
    with pytest.raises(ValueError):
        measures.compare_runs(a, a, q, truth, 20)
    with pytest.raises(ValueError):
        search.knn_one(index, [0] * 64, mode="prefix_any")
    got = sizing.suggest(index.sigs, 4, 4096, 64).collect()
    assert len(got) == 2 and all(1 <= r["depth"] <= 4 and r["capacity"] == 16 for r in got)


def test_sql_functions(spark, index):
    annlake.register(spark)
    index.sigs.createOrReplaceTempView("surface_sigs")
    assert spark.sql("SELECT count(*) FROM surface_sigs WHERE ann_key(sig) <> sig_key OR ann_digit(sig_key, 1) <> sig[1]").first()[0] == 0
    assert spark.sql(f"SELECT count(*) FROM surface_sigs, LATERAL ann_probes(sig, resid, 3, {index.family.w}L) p WHERE vec_id < 10").first()[0] == 60


def test_live_buckets_of_a_stream(spark, index, tmp_path):
    sigs = index.sigs.select("table_id", "vec_id", "sig_key")
    sigs.where("vec_id % 2 = 0").write.mode("append").parquet(f"{tmp_path}/in")
    run = lambda: inserts.live_buckets(spark.readStream.schema(sigs.schema).parquet(f"{tmp_path}/in"), 2).writeStream.outputMode("update").option("checkpointLocation", f"{tmp_path}/log").foreachBatch(lambda df, n: df.withColumn("batch", F.lit(n)).write.mode("append").parquet(f"{tmp_path}/out")).trigger(availableNow=True).start().awaitTermination()
    run()
    sigs.where("vec_id % 2 = 1 or vec_id < 50").write.mode("append").parquet(f"{tmp_path}/in")  # some again, after a restart
    run()
    last = spark.read.parquet(f"{tmp_path}/out").groupBy("table_id", "prefix").agg(F.max_by("n", "batch").alias("n"))
    want = build.full_counts(sigs.withColumn("sig_key", keys.prefix(F.col("sig_key"), 2))).select("table_id", F.col("sig_key").alias("prefix"), F.col("n_full").alias("n"))
    assert rows(last) == rows(want)


def test_streams_of_vectors_queries_and_events(spark, sf, index, tmp_path):
    def collect(df, name):
        df.writeStream.format("parquet").option("path", f"{tmp_path}/{name}").option("checkpointLocation", f"{tmp_path}/{name}-log").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{tmp_path}/{name}")

    v = index.vectors.where("vec_id < 40").withColumn("ts", F.timestamp_seconds(F.lit(1_700_000_000) + F.col("vec_id")))
    v.unionByName(v).write.parquet(f"{tmp_path}/v")
    assert rows(collect(inserts.once(spark.readStream.schema(v.schema).parquet(f"{tmp_path}/v")), "once").select("vec_id")) == rows(v.select("vec_id"))
    q = src.sample_queries(index.vectors)
    q.write.parquet(f"{tmp_path}/q")
    got = collect(inserts.locate_stream(spark.readStream.schema(q.schema).parquet(f"{tmp_path}/q"), index, 9), "located")
    assert rows(got) == rows(search.locate(index.directory, search.probe.sequence(search.query_signatures(index, q), 9, index.family.w, 4, "template"))) != []
    e = src.read(spark, sf, "events").select("event_id", "user_id", "ts")
    e.write.parquet(f"{tmp_path}/e")
    stream = lambda: spark.readStream.schema(e.schema).parquet(f"{tmp_path}/e")
    a, b = e.alias("a"), e.alias("b")
    want = a.join(b, (F.col("a.user_id") == F.col("b.user_id")) & (F.col("b.ts") > F.col("a.ts")) & (F.col("b.ts") <= F.col("a.ts") + F.expr("INTERVAL 6 HOURS"))).select(F.col("a.event_id").alias("id_a"), F.col("b.event_id").alias("id_b"))
    assert rows(collect(inserts.joined_events(stream(), stream()), "pairs")) == rows(want) != []
    assert signature.sign(q.select(F.col("query_id").alias("vec_id"), "vq"), index.family).count() == 2 * q.count()
