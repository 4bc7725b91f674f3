"""Sizes before a build: page capacity, expected depth, sketches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from annlake.functions import keys


def capacity(page_bytes: int, dim: int, elem_bytes: int = 4) -> int:
    """Vectors that a page holds, one at least."""
    if page_bytes < 1 or dim < 1 or elem_bytes < 1:
        raise ValueError("sizes must be at least 1")
    return max(1, page_bytes // (dim * elem_bytes))


def sketches(sigs: DataFrame, depth: int) -> DataFrame:
    """Per table and prefix length: about how many prefixes there are, and the size of the largest ones' quantile. Mergeable
    sketches, one pass."""
    rows = sigs.select("table_id", F.explode(keys.prefixes(F.col("sig_key"), depth)).alias("p")).select("table_id", "p.d", "p.key")
    counts = rows.groupBy("table_id", "d").agg(F.approx_count_distinct("key").alias("prefixes"), F.count("*").alias("vectors"))
    return counts.withColumn("mean_size", F.col("vectors") / F.col("prefixes"))


def suggest_depth(sketch: DataFrame, capacity: int) -> DataFrame:
    """Per table the least prefix length whose mean bucket fits a page: a start for M (more digits do no harm)."""
    return sketch.where(F.col("mean_size") <= capacity).groupBy("table_id").agg(F.min("d").alias("depth"))


def suggest(sigs: DataFrame, depth: int, page_bytes: int, dim: int, elem_bytes: int = 4) -> DataFrame:
    """table_id, depth, capacity: page capacity from the page's size, and a start for M from sketches of the signatures."""
    fits = capacity(page_bytes, dim, elem_bytes)
    found = suggest_depth(sketches(sigs, depth), fits)
    return sigs.select("table_id").distinct().join(found, "table_id", "left").select("table_id", F.coalesce("depth", F.lit(depth)).alias("depth"), F.lit(fits).alias("capacity"))
