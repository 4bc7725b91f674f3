"""Looking keys up in a prefix-free set of bucket keys."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from annlake.functions import keys

from . import order


def find(buckets: DataFrame, probes: DataFrame) -> DataFrame:
    """The bucket whose key is a prefix of each probe's ``key``: an equi-join over the probe's own prefixes. Probes
    (table_id, key, ...) without one are left out."""
    cut = probes.withColumn("bucket_key", F.explode(F.transform(keys.prefixes(F.col("key"), keys.depth(F.col("key"))), lambda p: p["key"])))
    return cut.join(buckets.select("table_id", "bucket_key"), ["table_id", "bucket_key"])


def _merged(buckets: DataFrame, probes: DataFrame) -> DataFrame:
    own = buckets.select("table_id", F.col("bucket_key").alias("key"), F.lit(0).alias("is_probe"))
    return own.unionByName(probes.select("table_id", "key").distinct().withColumn("is_probe", F.lit(1)))


def find_asof(buckets: DataFrame, probes: DataFrame) -> DataFrame:
    """find() by order: a prefix sorts right before the keys that it covers, so the last bucket at or before a probe is
    its only possible one."""
    is_bucket = F.when(F.col("is_probe") == 0, F.col("key"))
    rows = order.last_upto(order.Sorted(_merged(buckets, probes), "key", "is_probe"), is_bucket, "bucket_key").where("is_probe = 1")
    return rows.where(F.startswith("key", F.col("bucket_key"))).select("table_id", "key", "bucket_key")


def neighbours(buckets: DataFrame, probes: DataFrame) -> DataFrame:
    """table_id, key, pred, succ: the greatest bucket key below and the least above, in the tree's order, in which a
    bucket that covers the probe is neither."""
    s = order.Sorted(_merged(buckets, probes), "key", "is_probe")
    bucket = F.when(F.col("is_probe") == 0, F.col("key"))
    rows = order.first_after(s, bucket, "succ", order.last_upto(s, bucket, "at"))
    # A bucket that covers the probe is the one at it; before that lies the one before.
    own = order.Sorted(buckets.select("table_id", F.col("bucket_key").alias("key")), "key")
    before = own.rows.withColumn("before", F.lag("key").over(own.window))
    before = own.carried(before, own.ends(F.max("key"), max)).select("table_id", F.col("key").alias("at"), F.coalesce("before", "__carry").alias("before"))
    rows = rows.where("is_probe = 1").join(before, ["table_id", "at"], "left")
    pred = F.when(F.startswith("key", F.col("at")), F.col("before")).otherwise(F.col("at"))
    return rows.select("table_id", "key", pred.alias("pred"), "succ")


def in_range(buckets: DataFrame, probes: DataFrame) -> DataFrame:
    """find() as an interval join: bucket k covers the keys from k up to k followed by a character above all digits.
    The first digit parts the join."""
    b = buckets.select("table_id", "bucket_key", keys.prefix(F.col("bucket_key"), 1).alias("first"), F.concat("bucket_key", F.lit("G")).alias("upper"))
    p = probes.withColumn("first", keys.prefix(F.col("key"), 1))
    return p.join(b, (p["table_id"] == b["table_id"]) & (p["first"] == b["first"]) & (p["key"] >= b["bucket_key"]) & (p["key"] < b["upper"])).select(p["table_id"], "key", "bucket_key")
