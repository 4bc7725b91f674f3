"""Insertion: one by one in a driver-side model, which the tests hold bulk construction against, and in batches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from annlake import scratch
from annlake.functions import keys

from . import build, tree


class ReferenceTree:
    """One table as a plain ordered map from bucket keys (tuples of digits) to their vectors: for tests and small data
    only, at most ``limit`` vectors."""

    def __init__(self, depth: int, capacity: int, limit: int = 100_000):
        self.depth, self.capacity, self.limit, self.n = depth, capacity, limit, 0
        self.leaves: dict[tuple, dict] = {}

    def find(self, key: tuple):
        """The key of the leaf that is a prefix of ``key``."""
        return next((key[:d] for d in range(1, self.depth + 1) if key[:d] in self.leaves), None)

    def new_depth(self, key: tuple) -> int:
        """One more than the longest common prefix with a leaf. Neighbours in order attain it."""

        def common(k):
            return next((i for i, (x, y) in enumerate(zip(k, key, strict=False)) if x != y), min(len(k), len(key)))

        below = max((k for k in self.leaves if k < key), default=None)
        above = min((k for k in self.leaves if k > key), default=None)
        return 1 + max((common(k) for k in (below, above) if k is not None), default=0)

    def insert(self, vec_id, key: tuple) -> None:
        if self.n >= self.limit:
            raise ValueError("the reference tree is for small data")
        self.n += 1
        at = self.find(key)
        self._add(vec_id, key, at if at is not None else key[: self.new_depth(key)])

    def _add(self, vec_id, key: tuple, at: tuple) -> None:
        held = self.leaves.setdefault(at, {})
        if len(held) < self.capacity or len(at) == self.depth:
            held[vec_id] = key
            return
        # Overflow: the leaf goes, and what it held moves down by a digit, the new vector last.
        moved = self.leaves.pop(at)
        for v, k in (*moved.items(), (vec_id, key)):
            down = k[: len(at) + 1]
            self._add(v, k, self.find(k) or down)

    def buckets(self) -> dict[tuple, list]:
        return {k: sorted(v) for k, v in sorted(self.leaves.items())}

    def pages(self, key: tuple) -> int:
        return -(-len(self.leaves[key]) // self.capacity)


def new_depth(buckets: DataFrame, sigs: DataFrame) -> DataFrame:
    """table_id, key, depth that each signature without a covering bucket would get: one digit more than it has in
    common with its neighbours."""
    probes = sigs.select("table_id", F.col("sig_key").alias("key")).distinct()
    missing = probes.join(tree.find(buckets, probes).select("table_id", "key"), ["table_id", "key"], "left_anti")
    near = tree.neighbours(buckets, missing)
    both = F.greatest(*[F.coalesce(keys.lcp(F.col("key"), F.col(c)), F.lit(0)) for c in ("pred", "succ")])
    return near.select("table_id", "key", (both + 1).cast("int").alias("depth"))


def append(old_sigs: DataFrame, old_directory: DataFrame, new_sigs: DataFrame, depth: int, capacity: int, strategy: str = "counts") -> tuple[DataFrame, DataFrame]:
    """(signatures, directory) after a batch. A new vector changes the bucket that covers it, or makes one where none does;
    only these are built anew, all others stay as they are."""
    probes = new_sigs.select("table_id", F.col("sig_key").alias("key")).distinct()
    buckets = old_directory.select("table_id", "bucket_key").distinct()
    found = tree.find(buckets, probes).select("table_id", F.col("key").alias("sig_key"), F.col("bucket_key").alias("region"))
    made = new_depth(buckets, new_sigs).select("table_id", F.col("key").alias("sig_key"), keys.prefix(F.col("key"), F.col("depth")).alias("region"))
    regions = scratch.write(found.unionByName(made), "regions")
    touched = regions.select("table_id", F.col("region").alias("bucket_key")).distinct()
    moved = old_directory.join(touched, ["table_id", "bucket_key"]).select("table_id", "sig_key", F.col("bucket_key").alias("region"))
    regions = scratch.write(regions.unionByName(moved).distinct(), "regions")
    both = old_sigs.unionByName(new_sigs)
    again = build.STRATEGIES[strategy](both.select("table_id", "sig_key").join(regions, ["table_id", "sig_key"]).drop("region"), depth, capacity)
    # What lies above a region overflows already, whatever the part that is built here shows of it.
    again = again.join(regions, ["table_id", "sig_key"]).withColumn("depth", F.greatest("depth", keys.depth(F.col("region"))))
    again = again.withColumn("bucket_key", keys.prefix(F.col("sig_key"), F.col("depth"))).select(*old_directory.columns)
    return both, old_directory.join(touched, ["table_id", "bucket_key"], "left_anti").select(*old_directory.columns).unionByName(again)


def remove(sigs: DataFrame, directory: DataFrame, gone: DataFrame, depth: int, capacity: int, strategy: str = "counts") -> tuple[DataFrame, DataFrame]:
    """(signatures, directory) without the vec_ids of ``gone``; buckets that fit a page again are merged."""
    ids = gone.select("vec_id").distinct()
    first = keys.prefix(F.col("sig_key"), 1)
    touched = scratch.write(sigs.join(ids, "vec_id", "left_semi").select("table_id", first.alias("first")).distinct(), "touched")
    left = sigs.join(ids, "vec_id", "left_anti")
    again = left.withColumn("first", first).join(touched, ["table_id", "first"], "left_semi").drop("first")
    kept = directory.withColumn("first", first).join(touched, ["table_id", "first"], "left_anti").drop("first")
    return left, kept.unionByName(build.STRATEGIES[strategy](again, depth, capacity))
