"""Bulk construction of the adaptive-depth index.

A bucket is split while it overflows a page, so a vector's final depth is the least d at which its d-digit prefix
covers at most ``capacity`` vectors, or the full depth: it depends on counts only and not on the order of insertion.
Four equal plans compute it: prefix counts, one rollup, level by level, or a sorted window.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from annlake import scratch
from annlake.functions import keys

from . import order


def _check(depth: int, capacity: int) -> None:
    if depth < 1 or capacity < 1:
        raise ValueError("depth and capacity must be at least 1")


def full_counts(sigs: DataFrame) -> DataFrame:
    """table_id, sig_key, n_full: one row an occupied full signature; later steps work on these."""
    return sigs.groupBy("table_id", "sig_key").agg(F.count("*").alias("n_full"))


def _directory(full: DataFrame, deepest: DataFrame) -> DataFrame:
    """Every signature's bucket; ``deepest`` has the signatures whose prefix of ``d`` digits overflows, with the greatest such d."""
    rows = full.join(deepest, ["table_id", "sig_key"], "left").withColumn("depth", F.coalesce(F.col("d") + 1, F.lit(1)).cast("int"))
    return rows.select("table_id", "sig_key", "depth", keys.prefix(F.col("sig_key"), F.col("depth")).alias("bucket_key"), "n_full")


#: A prefix with this part of all vectors (or more) is hot: there are at most so many of each length.
HOT = 1000


def overflowing(rows: DataFrame, counts: DataFrame, key: list[str], capacity: int) -> DataFrame:
    """``rows`` whose prefix (``key``) holds more than ``capacity`` vectors by ``counts`` (key, n). Hot prefixes, of which
    there can be only ``HOT`` of each length, are sent to the rows; the others, none with many rows, are joined."""
    total = counts.agg(F.sum("n").alias("__all"))  # one row; prefixes of several lengths count a vector once each
    over = counts.where(F.col("n") > capacity).crossJoin(F.broadcast(total)).withColumn("__hot", F.col("n") * HOT >= F.col("__all"))
    hot, cold = (over.where(x).select(*key) for x in (F.col("__hot"), ~F.col("__hot")))
    return rows.join(F.broadcast(hot), key, "left_semi").unionByName(rows.join(F.broadcast(hot), key, "left_anti").join(cold, key, "left_semi"))


def _deepest(rows: DataFrame, counts: DataFrame, key: list[str], capacity: int) -> DataFrame:
    return overflowing(rows, counts, key, capacity).groupBy("table_id", "sig_key").agg(F.max("d").alias("d"))


def by_counts(sigs: DataFrame, depth: int, capacity: int) -> DataFrame:
    """Counts of all prefixes by exploding the distinct signatures."""
    _check(depth, capacity)
    full = full_counts(sigs)
    if depth == 1:
        return _directory(full, full.select("table_id", "sig_key", F.lit(0).alias("d")).limit(0))
    rows = full.select("table_id", "sig_key", "n_full", F.explode(keys.prefixes(F.col("sig_key"), depth - 1)).alias("p")).select("table_id", "sig_key", "n_full", "p.d", "p.key")
    counts = rows.groupBy("table_id", "key").agg(F.sum("n_full").alias("n"))
    return _directory(full, _deepest(rows.drop("n_full"), counts, ["table_id", "key"], capacity))


def by_rollup(sigs: DataFrame, depth: int, capacity: int) -> DataFrame:
    """Counts of all prefixes in one aggregate with grouping sets."""
    _check(depth, capacity)
    full = full_counts(sigs)
    names = [f"k{d}" for d in range(1, depth + 1)]
    cut = full.select("table_id", "sig_key", "n_full", *[keys.prefix(F.col("sig_key"), d).alias(f"k{d}") for d in range(1, depth + 1)])
    # A key of d digits names those before it, so the grouping sets are single columns.
    sets = ", ".join(f"(table_id, {n})" for n in names)
    view = f"prefix_rows_{abs(id(cut))}"
    cut.createOrReplaceTempView(view)
    counts = cut.sparkSession.sql(f"SELECT table_id, coalesce({', '.join(names)}) AS key, sum(n_full) AS n FROM {view} GROUP BY GROUPING SETS ({sets})")
    rows = full.select("table_id", "sig_key", F.explode(keys.prefixes(F.col("sig_key"), depth)).alias("p")).select("table_id", "sig_key", "p.d", "p.key").where(F.col("d") < depth)
    return _directory(full, _deepest(rows, counts, ["table_id", "key"], capacity))


def by_levels(sigs: DataFrame, depth: int, capacity: int) -> DataFrame:
    """One digit after the other; only what overflows goes on."""
    _check(depth, capacity)
    full = scratch.write(full_counts(sigs), "full")
    open_, deepest = full, full.select("table_id", "sig_key", F.lit(0).alias("d")).limit(0)
    for d in range(1, depth):
        rows = open_.withColumn("key", keys.prefix(F.col("sig_key"), d))
        counts = rows.groupBy("table_id", "key").agg(F.sum("n_full").alias("n"))
        open_ = scratch.write(overflowing(rows, counts, ["table_id", "key"], capacity).drop("key"), f"level{d}")
        if open_.isEmpty():
            break
        deepest = deepest.unionByName(open_.select("table_id", "sig_key", F.lit(d).alias("d")))
    return _directory(full, deepest.groupBy("table_id", "sig_key").agg(F.max("d").alias("d")))


def coarse_digits(full: DataFrame, depth: int, most: int = 1_000_000, share: int = 64) -> int:
    """The least number of digits whose prefixes hold at most 1 / ``share`` of a table each, or ``most`` vectors; depth - 1 if none does.
    Tables of at most ``most`` vectors need none."""
    largest = full.groupBy("table_id").agg(F.sum("n_full").alias("n")).agg(F.max("n").alias("n")).first()["n"]
    if (largest or 0) <= most:
        return 0
    rows = full.select("table_id", "n_full", F.explode(keys.prefixes(F.col("sig_key"), max(1, depth - 1))).alias("p"))
    counts = rows.groupBy("table_id", F.col("p.d").alias("d"), F.col("p.key").alias("key")).agg(F.sum("n_full").alias("n"))
    per = counts.groupBy("table_id", "d").agg(F.max("n").alias("largest"), F.sum("n").alias("all")).groupBy("d").agg(F.max(F.col("largest") > F.greatest(F.col("all") / share, F.least(F.col("all"), F.lit(most)))).alias("large"))
    fits = sorted(r["d"] for r in per.collect() if not r["large"])  # a row a length
    return min([*fits[:1], depth - 1])


def by_window(sigs: DataFrame, depth: int, capacity: int, coarse: int | None = None) -> DataFrame:
    """In sorted order, capacity + 1 vectors share d digits if and only if a window of that many rows does. With l(i)
    the common digits of rows i and i + capacity, the depth of row i is 1 + max(l(i - capacity) .. l(i)).

    ``coarse`` digits part the sort (as many as keep the parts small, if not given): prefixes of up to that many digits which
    fit a page are settled by counting, the others share all of them, so windows need not reach over their borders. Where
    even depth - 1 digits leave a part, all of it has full depth, and nothing is sorted."""
    _check(depth, capacity)
    rows = sigs.select("table_id", "sig_key")
    full = full_counts(rows)
    coarse = coarse_digits(full, depth) if coarse is None else min(coarse, depth - 1)
    found = None
    if coarse:
        cut = full.select("table_id", "sig_key", "n_full", F.explode(keys.prefixes(F.col("sig_key"), coarse)).alias("p")).select("table_id", "sig_key", "n_full", "p.d", "p.key")
        counts = cut.groupBy("table_id", "key").agg(F.sum("n_full").alias("n"))
        found = _deepest(cut.drop("n_full"), counts, ["table_id", "key"], capacity)
        if coarse == depth - 1:
            return _directory(full, found)
        rows = rows.join(found.where(F.col("d") == coarse), ["table_id", "sig_key"], "left_semi")
    rows = rows.withColumn("part", keys.prefix(F.col("sig_key"), coarse) if coarse else F.lit(""))
    by_key = Window.partitionBy("table_id", "part").orderBy("sig_key")
    ahead = F.lead("sig_key", capacity).over(by_key)
    rows = rows.withColumn("common", F.coalesce(keys.lcp(F.col("sig_key"), ahead), F.lit(0)))
    deepest = rows.withColumn("d", F.least(F.lit(depth - 1), F.max("common").over(by_key.rowsBetween(-capacity, 0)))).select("table_id", "sig_key", "d")
    # Rows of one signature may lie on both sides of a window's border: the deepest holds.
    deepest = deepest if found is None else deepest.unionByName(found)
    return _directory(full, deepest.groupBy("table_id", "sig_key").agg(F.max("d").alias("d")))


def fixed(sigs: DataFrame, depth: int, capacity: int) -> DataFrame:
    """The baseline's directory: every bucket has all digits."""
    _check(depth, capacity)
    return full_counts(sigs).select("table_id", "sig_key", F.lit(depth).alias("depth"), F.col("sig_key").alias("bucket_key"), "n_full")


STRATEGIES = {"counts": by_counts, "rollup": by_rollup, "levels": by_levels, "window": by_window, "fixed": fixed}


def items(directory: DataFrame, capacity: int) -> DataFrame:
    """Leaf items: table_id, bucket_key, depth, n_vectors, n_pages, occupied. Pages are never shared."""
    rows = directory.groupBy("table_id", "bucket_key").agg(F.first("depth").alias("depth"), F.sum("n_full").alias("n_vectors"), F.array_sort(F.collect_list("sig_key")).alias("occupied"))
    rows = rows.withColumn("n_pages", F.ceil(F.col("n_vectors") / capacity).cast("bigint"))
    return rows


def addressed(buckets: DataFrame) -> DataFrame:
    """``buckets`` with first_page, where each bucket's pages begin in its table's file."""
    return order.sum_before(buckets, "bucket_key", "n_pages", "first_page")


def assign_pages(sigs: DataFrame, directory: DataFrame, capacity: int) -> DataFrame:
    """Postings: table_id, bucket_key, page_no (in its bucket), slot, vec_id. A full bucket's further pages are its
    overflow pages."""
    rows = sigs.select("table_id", "sig_key", "vec_id").join(directory.select("table_id", "sig_key", "bucket_key"), ["table_id", "sig_key"])
    place = F.row_number().over(Window.partitionBy("table_id", "bucket_key").orderBy("vec_id")) - 1
    rows = rows.withColumn("place", place)
    return rows.select("table_id", "bucket_key", F.floor(F.col("place") / capacity).cast("int").alias("page_no"), (F.col("place") % capacity).cast("int").alias("slot"), "vec_id")
