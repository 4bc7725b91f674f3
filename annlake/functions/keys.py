"""Bucket keys: digit sequences as strings whose byte order is the digits' order.

A digit is written as 8 hexadecimal characters of digit + 2^31, so negative digits sort below others, a key's prefix
of k digits is its first 8 k characters, and "one is a prefix of the other" is a string test.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

WIDTH, SHIFT = 8, 1 << 31


def encode(digits: Column) -> Column:
    return F.concat_ws("", F.transform(digits, lambda d: F.lpad(F.hex(d + F.lit(SHIFT)), WIDTH, "0")))


def decode(key: Column) -> Column:
    n = (F.length(key) / WIDTH).cast("int")
    part = lambda i: F.substring(key, i * WIDTH + 1, F.lit(WIDTH))
    return F.when(n == 0, F.expr("cast(array() as array<bigint>)")).otherwise(F.transform(F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0))), lambda i: F.conv(part(i), 16, 10).cast("bigint") - SHIFT))


def prefix(key: Column, k: Column | int) -> Column:
    """The first k digits."""
    k = F.lit(k) if isinstance(k, int) else k
    return F.substring(key, F.lit(1), k * WIDTH)


def depth(key: Column) -> Column:
    return (F.length(key) / WIDTH).cast("int")


def eq(a: Column, b: Column) -> Column:
    """Equal in the tree's sense: one is a prefix of the other."""
    return F.startswith(a, b) | F.startswith(b, a)


def lt(a: Column, b: Column) -> Column:
    return ~eq(a, b) & (a < b)


def gt(a: Column, b: Column) -> Column:
    return ~eq(a, b) & (a > b)


def lcp(a: Column, b: Column) -> Column:
    """Digits that both begin with: the first place where the characters differ, in whole digits; null if one is."""
    n = F.least(depth(a), depth(b))
    same = F.transform(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), lambda k: prefix(a, k) == prefix(b, k))
    missed = F.array_position(same, False)
    return F.when(a.isNull() | b.isNull(), None).when(n == 0, F.lit(0)).when(missed == 0, n).otherwise((missed - 1).cast("int"))


def prefixes(key: Column, upto: Column | int) -> Column:
    """Array of (d, key) for d = 1 .. upto."""
    upto = F.lit(upto) if isinstance(upto, int) else upto
    return F.transform(F.sequence(F.lit(1), upto), lambda d: F.struct(d.alias("d"), prefix(key, d).alias("key")))


def check_prefix_free(buckets: DataFrame) -> DataFrame:
    """Rows (table_id, bucket_key, next_key) in which a key is a proper prefix of another one; none in a sound index. Each
    key meets the keys that its own prefixes name."""
    own = buckets.select("table_id", F.col("bucket_key").alias("next_key"))
    cut = own.select("table_id", "next_key", F.explode(F.slice(prefixes(F.col("next_key"), depth(F.col("next_key"))), 1, depth(F.col("next_key")) - 1)).alias("p"))
    return cut.select("table_id", "next_key", F.col("p.key").alias("bucket_key")).join(buckets.select("table_id", "bucket_key"), ["table_id", "bucket_key"]).select("table_id", "bucket_key", "next_key")


def register(spark: SparkSession) -> None:
    """SQL functions ann_key, ann_key_eq, ann_key_lt, ann_lcp, ann_prefix and ann_digit."""
    w = WIDTH
    for text in (
        f"ann_key(d ARRAY<BIGINT>) RETURNS STRING RETURN concat_ws('', transform(d, x -> lpad(hex(x + {SHIFT}L), {w}, '0')))",
        "ann_key_eq(a STRING, b STRING) RETURNS BOOLEAN RETURN startswith(a, b) OR startswith(b, a)",
        "ann_key_lt(a STRING, b STRING) RETURNS BOOLEAN RETURN NOT (startswith(a, b) OR startswith(b, a)) AND a < b",
        f"ann_prefix(k STRING, n INT) RETURNS STRING RETURN substring(k, 1, n * {w})",
        f"ann_digit(k STRING, i INT) RETURNS BIGINT RETURN cast(conv(substring(k, i * {w} + 1, {w}), 16, 10) AS BIGINT) - {SHIFT}L",
        f"ann_lcp(a STRING, b STRING) RETURNS INT RETURN cast(size(filter(sequence(1, greatest(cast(least(length(a), length(b)) / {w} AS INT), 1)), n -> length(a) >= n * {w} AND length(b) >= n * {w} AND substring(a, 1, n * {w}) = substring(b, 1, n * {w}))) AS INT)",
    ):
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {text}")
