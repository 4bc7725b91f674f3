"""Stored indexes. Layout under a path: signatures and pages partitioned by table and first digit and sorted by
bucket key (so that row-group statistics act as the tree's inner nodes), the directory sorted by signature, parameters
as a one-row table. A page's rows hold its vectors, so a search reads buckets and nothing else."""

from __future__ import annotations

from dataclasses import asdict, dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from annlake import scratch
from annlake.functions import distance, keys

from . import probe, search
from .families import Family
from .search import Index, Params


def save(index: Index, path: str, rows_per_file: int = 1_000_000) -> str:
    spark = index.sigs.sparkSession
    p, f = index.params, index.family
    meta = [(p.tables, p.depth, p.capacity, p.strategy, p.lane, f.kind, f.dim, f.w, [int(x) for x in f.a.ravel()], [int(x) for x in f.b.ravel()])]
    spark.createDataFrame(meta, "tables int, depth int, capacity int, strategy string, lane string, kind string, dim int, w bigint, a array<bigint>, b array<bigint>").write.mode("overwrite").parquet(f"{path}/params")

    def lay(df: DataFrame, name: str, by: str) -> None:
        df = df.withColumn("shard", keys.prefix(F.col(by), 1))
        df.repartition("table_id", "shard").sortWithinPartitions("table_id", "shard", by).write.mode("overwrite").option("maxRecordsPerFile", rows_per_file).partitionBy("table_id", "shard").parquet(f"{path}/{name}")

    lay(index.sigs, "signatures", "sig_key")
    lay(index.directory, "directory", "sig_key")
    lay(index.postings.join(index.vectors.select("vec_id", "vq"), "vec_id"), "pages", "bucket_key")
    index.vectors.repartitionByRange("vec_id").sortWithinPartitions("vec_id").write.mode("overwrite").parquet(f"{path}/vectors")
    return path


def load(spark: SparkSession, path: str) -> Index:
    m = spark.read.parquet(f"{path}/params").first()
    family = Family(m["kind"], m["dim"], m["tables"], m["depth"], m["w"], np.array(m["a"]).reshape(m["tables"], m["depth"], m["dim"]), np.array(m["b"]).reshape(m["tables"], m["depth"]))
    read = lambda name: spark.read.parquet(f"{path}/{name}").drop("shard").withColumn("table_id", F.col("table_id").cast("int"))
    params = Params(m["tables"], m["depth"], m["capacity"], m["strategy"], m["lane"])
    sigs = read("signatures").select("table_id", "vec_id", "sig", "resid", "sig_key")
    directory = read("directory").select("table_id", "sig_key", "depth", "bucket_key", "n_full")
    return Index(params, family, spark.read.parquet(f"{path}/vectors"), sigs, directory)


@dataclass
class StoredRun:
    """What a search of a stored index touched, the pages' rows that it read, and its results."""

    touched: DataFrame
    read: DataFrame
    results: DataFrame


def pages(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.parquet(f"{path}/pages").withColumn("table_id", F.col("table_id").cast("int"))


def knn_stored(spark: SparkSession, path: str, queries: DataFrame, k: int = 20, probes: int = 100, sequence: str = "exact", page_budget: int | None = None, most_keys: int = 10_000) -> StoredRun:
    """knn() of the index under ``path``, from its pages. The scan is cut to the tables and first digits that the probes met,
    and to the buckets themselves, if there are at most ``most_keys`` of them; the join with the touched buckets decides."""
    index = load(spark, path)
    p = index.params
    frame = probe.sequence(search.query_signatures(index, queries), probes, index.family.w, p.depth, sequence)
    touched = scratch.write(search.touch(search.locate(index.directory, frame), search.bucket_pages(index.directory, p.capacity), page_budget), "touched")
    shards = touched.select("table_id", keys.prefix(F.col("bucket_key"), 1).alias("shard")).distinct().collect()  # tables x first digits
    rows = spark.read.parquet(f"{path}/pages")
    where = F.lit(False)
    for t in sorted({r["table_id"] for r in shards}):
        where = where | ((F.col("table_id") == t) & F.col("shard").isin(sorted(r["shard"] for r in shards if r["table_id"] == t)))
    rows = rows.where(where)
    wanted = touched.select("bucket_key").distinct().limit(most_keys + 1).collect()
    if len(wanted) <= most_keys:
        rows = rows.where(F.col("bucket_key").isin([r["bucket_key"] for r in wanted]))
    read = rows.withColumn("file", F.input_file_name()).join(touched.select("query_id", "table_id", "bucket_key"), ["table_id", "bucket_key"])
    read = scratch.write(read.select("query_id", "table_id", "bucket_key", "page_no", "slot", "vec_id", "vq", "file"), "read")
    measured = read.join(queries.select("query_id", F.col("vq").alias("q")), "query_id").select("query_id", "vec_id", distance.l2_squared(F.col("vq"), F.col("q")).alias("dist_sq")).distinct()
    return StoredRun(touched, read, search.rank(measured, k))


def physical_reads(spark: SparkSession, path: str, run: StoredRun) -> DataFrame:
    """files (of the stored pages), files_read, pages, pages_read, bytes: what the run read of the index."""
    store = pages(spark, path)
    files = store.select(F.input_file_name().alias("file"), F.lit(1).alias("one")).distinct().agg(F.count("*").alias("files"))
    of_all = store.select("table_id", "bucket_key", "page_no").distinct().agg(F.count("*").alias("pages"))
    got = run.read.agg(F.count_distinct("file").alias("files_read"), F.count_distinct("table_id", "bucket_key", "page_no").alias("pages_read"))
    return files.crossJoin(of_all).crossJoin(got).select("files", "files_read", "pages", "pages_read")  # one row each


def describe(index: Index) -> dict:
    return asdict(index.params) | {"family": index.family.kind, "dim": index.family.dim, "w": index.family.w}
