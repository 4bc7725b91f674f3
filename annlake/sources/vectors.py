"""Vector frames (vec_id, vq) from the given tables. vq is in units of 10^-6: floor(10^6 x + 0.5)."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from annlake import scratch

#: The characters whose shares make a text's histogram.
CHARS = [*"abcdefghijklmnopqrstuvwxyz", " ", ".", ",", "\n", "0", "1"]
DIMS = {"emb64": 64, "emb192": 192, "text32": 32, "noise32": 32, "noise192": 192, "customer": 6}
NOISE_BASE, PRIME = 10**9, 2**31 - 1


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def fixed_point(v: Column) -> Column:
    return F.transform(v, lambda x: F.floor(x.cast("double") * 1000000 + 0.5).cast("bigint"))


def emb64(spark: SparkSession, sf_dir: str) -> DataFrame:
    return read(spark, sf_dir, "embeddings").select("vec_id", fixed_point(F.col("embedding")).alias("vq"))


def emb192(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Vectors i, i + 1 and i + 2 (modulo their number) end to end."""
    v = emb64(spark, sf_dir)
    n = v.count()
    shifted = lambda by: v.select(F.pmod(F.col("vec_id") - by, F.lit(n)).alias("vec_id"), F.col("vq").alias(f"v{by}"))
    return v.join(shifted(1), "vec_id").join(shifted(2), "vec_id").select("vec_id", F.concat("vq", "v1", "v2").alias("vq"))


def histogram(rows: DataFrame, key: str, text: str) -> DataFrame:
    """vec_id, vq: shares of CHARS (letters in both cases) among them, in 10^-6. Counts and their total are columns of
    their own, so that neither is computed anew for every share."""
    t = F.coalesce(F.col(text), F.lit(""))

    def count(c: str) -> Column:
        n = F.length("t") - F.length(F.replace("t", F.lit(c), F.lit("")))
        return n + F.length("t") - F.length(F.replace("t", F.lit(c.upper()), F.lit(""))) if c.isalpha() else n

    counted = rows.select(F.col(key).alias("vec_id"), t.alias("t")).select("vec_id", F.array(*[count(c).cast("bigint") for c in CHARS]).alias("counts"))
    counted = counted.withColumn("total", F.greatest(F.aggregate("counts", F.lit(0).cast("bigint"), lambda acc, x: acc + x), F.lit(1).cast("bigint")))
    return counted.select("vec_id", F.expr("transform(counts, c -> (c * 2000000 + total) div (total * 2))").alias("vq"))


#: Bytes that are counted at once, and texts whose counts of all bytes are held.
_PIECE, _TEXTS = 1 << 20, 1 << 10


def _bins(batches):
    low, up = (np.array([ord(f(c)) for c in CHARS]) for f in (str.lower, str.upper))
    for batch in batches:
        for lo in range(0, len(batch), _TEXTS):
            part = batch.slice(lo, _TEXTS)
            column = pa.compute.fill_null(part.column(1).cast(pa.large_string()), "")
            offsets = np.frombuffer(column.buffers()[1], np.int64)[column.offset : column.offset + len(column) + 1].tolist()
            data = column.buffers()[2]
            raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
            seen = np.zeros((len(part), 256), np.int64)
            for i, (begin, end) in enumerate(zip(offsets[:-1], offsets[1:], strict=True)):
                for at in range(begin, end, _PIECE):
                    seen[i] += np.bincount(raw[at : min(at + _PIECE, end)], minlength=256)
            counts = seen[:, low] + np.where(low != up, seen[:, up], 0)
            total = np.maximum(counts.sum(1, keepdims=True), 1)
            shares = (counts * 2000000 + total) // (total * 2)
            cut = pa.array(np.arange(0, shares.size + 1, len(CHARS), dtype=np.int32))
            yield pa.RecordBatch.from_arrays([part.column(0), pa.ListArray.from_arrays(cut, pa.array(shares.ravel()))], ["vec_id", "vq"])


def text32(spark: SparkSession, sf_dir: str, table: str = "documents", key: str = "doc_id", text: str = "text", lane: str = "expr") -> DataFrame:
    """Histograms of a table's texts. ``arrow`` counts bytes in one pass (UTF-8's other bytes never equal ASCII); both
    lanes give equal rows."""
    rows = read(spark, sf_dir, table)
    if lane == "arrow":
        return rows.select(F.col(key).cast("long").alias("vec_id"), F.col(text).cast("string").alias("t")).mapInArrow(_bins, "vec_id bigint, vq array<bigint>")
    return histogram(rows, key, text)


def with_noise(base: DataFrame, times: int, dim: int) -> DataFrame:
    """``base`` grown to ``times`` its size by noise, uniform in each dimension's range: hashed from the row's number
    by two multiply-add rounds modulo 2^31 - 1, so any engine makes the same."""
    bounds = base.agg(*[F.min(F.col("vq")[i]).alias(f"lo{i}") for i in range(dim)], *[F.max(F.col("vq")[i]).alias(f"hi{i}") for i in range(dim)])
    b = bounds.select(F.array(*[f"lo{i}" for i in range(dim)]).alias("lo"), F.array(*[f"hi{i}" for i in range(dim)]).alias("hi"))  # one row
    rows = base.sparkSession.range(base.count() * (times - 1)).select(F.col("id").alias("i")).crossJoin(F.broadcast(b))
    one = lambda i, d: ((i * 64 + d) * 1103515245 + 12345) % PRIME
    two = lambda i, d: (one(i, d) * 48271 + 7919) % PRIME
    v = F.transform(F.sequence(F.lit(0), F.lit(dim - 1)), lambda d: F.get("lo", d) + two(F.col("i"), d.cast("bigint")) % (F.get("hi", d) - F.get("lo", d) + 1))
    return base.select("vec_id", "vq").unionByName(rows.select((F.col("i") + NOISE_BASE).alias("vec_id"), v.alias("vq")))


def customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Six numbers of each customer, scaled to their range: orders, their total, lines, quantity, discounts, balance."""
    cents = lambda c: F.floor(F.col(c) * 100 + 0.5).cast("bigint")
    orders = read(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", cents("o_totalprice").alias("total"))
    lines = read(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("lines"), F.sum(cents("l_quantity")).alias("quantity"), F.sum(cents("l_discount")).alias("discount"))
    per = orders.join(lines, orders["o_orderkey"] == lines["l_orderkey"], "left").groupBy("o_custkey").agg(F.count("*").alias("f0"), F.sum("total").alias("f1"), F.sum("lines").alias("f2"), F.sum("quantity").alias("f3"), F.sum("discount").alias("f4"))
    rows = read(spark, sf_dir, "customer").select("c_custkey", "c_nationkey", cents("c_acctbal").alias("f5")).join(per, F.col("c_custkey") == F.col("o_custkey"), "left")
    rows = rows.select("c_custkey", "c_nationkey", *[F.coalesce(f"f{i}", F.lit(0)).cast("bigint").alias(f"f{i}") for i in range(6)])
    ends = rows.agg(*[F.min(f"f{i}").alias(f"lo{i}") for i in range(6)], *[F.max(f"f{i}").alias(f"hi{i}") for i in range(6)])  # one row
    scaled = [F.floor((F.col(f"f{i}") - F.col(f"lo{i}")) * 1000000 / F.greatest(F.col(f"hi{i}") - F.col(f"lo{i}"), F.lit(1))).cast("bigint") for i in range(6)]
    return rows.crossJoin(F.broadcast(ends)).select(F.col("c_custkey").alias("vec_id"), F.array(*scaled).alias("vq"), F.col("c_nationkey").alias("nation"))


def vectors(spark: SparkSession, sf_dir: str, kind: str, noise: int = 0, lane: str = "expr") -> DataFrame:
    """VectorFrame by name; ``noise`` = k grows it to k times its size."""
    makers = {"emb64": emb64, "emb192": emb192, "text32": lambda spark, sf_dir: text32(spark, sf_dir, lane=lane), "customer": customer}
    if kind == "noise32":
        base = scratch.write(text32(spark, sf_dir, lane=lane), "base")  # counted, bounded and kept: the texts are read once
        return with_noise(base, noise or 3, 32)
    if kind == "noise192":
        return with_noise(emb192(spark, sf_dir), noise or 3, 192)
    if kind not in makers:
        raise ValueError(f"unknown vectors {kind}")
    v = makers[kind](spark, sf_dir)
    return with_noise(v, noise, DIMS[kind]) if noise else v


def sample_queries(rows: DataFrame, n: int = 0) -> DataFrame:
    """query_id, vq: every vector whose id is divisible by 50, or the first n ids by (7919 id) modulo the number of vectors,
    ties by id."""
    if not n:
        return rows.where(F.col("vec_id") % 50 == 0).select(F.col("vec_id").alias("query_id"), "vq")
    total = rows.count()
    return rows.orderBy(F.pmod(F.col("vec_id") * 7919, F.lit(max(1, total))), "vec_id").limit(n).select(F.col("vec_id").alias("query_id"), "vq")
