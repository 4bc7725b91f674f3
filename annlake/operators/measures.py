"""Cost and accuracy of search runs, and the invariants between two runs."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from annlake import scratch
from annlake.functions import keys

from . import order, scan
from .search import Index, IndexRun, SearchRun


def per_query(run: SearchRun, queries: DataFrame, truth: DataFrame | None = None) -> DataFrame:
    """query_id, mode, probes, probes_empty, probes_skipped, buckets, pages, candidates, hits. Every query has a row.
    Pages add up over tables, candidates count once."""
    key = "query_id"
    out = queries.select(key)
    parts = [
        run.probes.groupBy(key).agg(F.count("*").alias("probes")),
        run.located.groupBy(key).agg(F.count("*").alias("located")),
        run.touched.groupBy(key).agg(F.count("*").alias("buckets"), F.sum("n_pages").alias("pages")),
        run.candidate_counts(),
    ]
    if truth is not None:
        parts.append(run.found(truth).groupBy(key).agg(F.count("*").alias("hits")))
    for p in parts:
        out = out.join(p, key, "left")
    zero = lambda c: F.coalesce(F.col(c), F.lit(0)).cast("bigint")
    cols = [key, F.lit(run.mode).alias("mode"), zero("probes").alias("probes"), (zero("probes") - zero("located")).alias("probes_empty"), (zero("located") - zero("buckets")).alias("probes_skipped"), *[zero(c).alias(c) for c in ("buckets", "pages", "candidates")]]
    if truth is not None:
        cols.append(zero("hits").alias("hits"))
    return out.select(*cols)


def hits(results: DataFrame, truth: DataFrame) -> DataFrame:
    """query_id, hits: exact neighbours that were found."""
    return results.select("query_id", "vec_id").join(truth.select("query_id", "vec_id"), ["query_id", "vec_id"], "left_semi").groupBy("query_id").agg(F.count("*").alias("hits"))


def recall(run: SearchRun, truth: DataFrame) -> DataFrame:
    """query_id, mode, k (exact neighbours), hits, recall."""
    wanted = truth.groupBy("query_id").agg(F.count("*").alias("k"))
    rows = wanted.join(run.found(truth).groupBy("query_id").agg(F.count("*").alias("hits")), "query_id", "left").withColumn("hits", F.coalesce("hits", F.lit(0)))
    return rows.select("query_id", F.lit(run.mode).alias("mode"), "k", "hits", (F.col("hits").cast("double") / F.col("k")).alias("recall"))


def recall_by_rank(run: SearchRun, truth: DataFrame) -> DataFrame:
    """rank, hits: how many of all queries' exact neighbours up to each rank were found."""
    found = truth.join(run.found(truth).withColumn("found", F.lit(1)), ["query_id", "vec_id"], "left")
    by = found.groupBy("rank").agg(F.count("found").alias("n"))
    return by.select("rank", F.sum("n").over(Window.orderBy("rank")).alias("hits"))  # k rows


def compare(rows: DataFrame, k: int) -> DataFrame:
    """One row from per_query() rows of the modes fixed and adaptive: sums, averages, reduction and gains."""
    p = rows.groupBy().pivot("mode", ["fixed", "adaptive"]).agg(F.count(F.lit(1)).alias("n"), F.sum("pages").alias("pages"), F.sum("candidates").alias("candidates"), F.sum("hits").alias("hits"))
    n = F.col("fixed_n")
    return p.select(
        n.alias("queries"),
        F.col("fixed_pages").alias("pages_fixed"),
        F.col("adaptive_pages").alias("pages_adaptive"),
        F.try_divide(F.col("fixed_pages") - F.col("adaptive_pages"), F.col("fixed_pages")).alias("io_reduction"),
        F.col("fixed_hits").alias("hits_fixed"),
        F.col("adaptive_hits").alias("hits_adaptive"),
        ((F.col("adaptive_hits") - F.col("fixed_hits")).cast("double") / (n * k)).alias("recall_gain_pts"),
        F.try_divide((F.col("adaptive_hits") - F.col("fixed_hits")).cast("double"), F.col("fixed_hits")).alias("recall_gain_rel"),
        F.col("fixed_candidates").alias("candidates_fixed"),
        F.col("adaptive_candidates").alias("candidates_adaptive"),
        F.try_divide((F.col("adaptive_candidates") - F.col("fixed_candidates")).cast("double"), F.col("fixed_candidates")).alias("candidate_overhead"),
    )


def compare_runs(a: SearchRun, b: SearchRun, queries: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """compare() of two runs, one of them adaptive and one fixed, with the numbers of queries that break either property."""
    adaptive, fixed = (a, b) if a.mode == "adaptive" else (b, a)
    if (adaptive.mode, fixed.mode) != ("adaptive", "fixed"):
        raise ValueError("one run must be adaptive and one fixed")
    rows = per_query(adaptive, queries, truth), per_query(fixed, queries, truth)
    broken = p1_violations(*rows).agg(F.count("*").alias("p1_violations")).crossJoin(p2_violations(adaptive, fixed).agg(F.count("*").alias("p2_violations")))
    return compare(rows[0].unionByName(rows[1]), k).crossJoin(broken)  # one row each


def p1_violations(adaptive: DataFrame, fixed: DataFrame) -> DataFrame:
    """Queries that read more pages adaptively; none."""
    f = fixed.select("query_id", F.col("pages").alias("pages_fixed"))
    return adaptive.join(f, "query_id").where("pages > pages_fixed").select("query_id", "pages", "pages_fixed")


def p2_violations(adaptive: SearchRun, fixed: SearchRun) -> DataFrame:
    """Candidates of the fixed index that the adaptive one misses; none."""
    return fixed.candidates.exceptAll(adaptive.candidates)


def p2_totals(adaptive: IndexRun, fixed: IndexRun) -> DataFrame:
    """violations, candidates: how many rows p2_violations() has, and how many candidates the fixed index, of all queries.
    The misses are what both have together over what the adaptive index has."""
    tagged = [r.reads.withColumn("of", F.lit(of)) for r, ofs in ((adaptive, ("adaptive", "both")), (fixed, ("fixed", "both"))) for of in ofs]
    reads = scratch.write(reduce(DataFrame.unionByName, tagged).distinct(), "touched")
    n = scan.counts(fixed.index.cells, reads, ["of", "query_id"])
    total = lambda of: F.coalesce(F.sum(F.when(F.col("of") == of, F.col("candidates"))), F.lit(0)).cast("bigint")
    return n.agg((total("both") - total("adaptive")).alias("violations"), total("fixed").alias("candidates"))


def space(index: Index) -> DataFrame:
    """Per table: leaf items, occupied signatures, vectors, allocated pages."""
    b = index.buckets
    return b.groupBy("table_id").agg(F.count("*").alias("items"), F.sum(F.size("occupied")).cast("bigint").alias("occupied"), F.sum("n_vectors").alias("vectors"), F.sum("n_pages").alias("pages"))


def depths(index: Index) -> DataFrame:
    """Per depth: buckets, vectors, and buckets with overflow pages."""
    return index.buckets.groupBy("depth").agg(F.count("*").alias("buckets"), F.sum("n_vectors").alias("vectors"), F.count_if(F.col("n_pages") > 1).alias("overflowing"))


def distance_ratio(run: SearchRun, truth: DataFrame) -> DataFrame:
    """query_id, rank, found and true squared distances by rank: the ratio is the root of their quotient."""
    t = truth.select("query_id", "rank", F.col("dist_sq").alias("true_sq"))
    return run.results.select("query_id", "rank", F.col("dist_sq").alias("found_sq")).join(t, ["query_id", "rank"])


def within_eps(run: SearchRun, truth: DataFrame, eps: tuple[int, int]) -> DataFrame:
    """query_id, answers, inside: answers within eps (a ratio of integers) times the exact nearest distance."""
    nearest = truth.where("rank = 1").select("query_id", F.col("dist_sq").alias("nearest"))
    rows = run.results.join(nearest, "query_id")
    inside = F.col("dist_sq").cast("decimal(38,0)") * (eps[1] ** 2) <= F.col("nearest").cast("decimal(38,0)") * (eps[0] ** 2)
    return rows.groupBy("query_id").agg(F.count("*").alias("answers"), F.count_if(inside).alias("inside"))


def smallest_for(sweep: DataFrame, target: tuple[int, int], k: int) -> DataFrame:
    """mode, param: the least parameter whose hits reach the target share of all neighbours (null if none does)."""
    good = F.col("hits") * target[1] >= F.col("queries") * k * target[0]
    return sweep.groupBy("mode").agg(F.min(F.when(good, F.col("param"))).alias("param"))


def packed_pages(index: Index, located: DataFrame) -> DataFrame:
    """query_id, pages, of a fixed index whose buckets lie back to back in key order: distinct pages read. Asks how much
    of the adaptive gain is mere packing."""
    l = index.params.capacity
    d = order.sum_before(index.directory.select("table_id", "sig_key", "n_full"), "sig_key", "n_full", "before")
    d = d.select("table_id", F.col("sig_key").alias("bucket_key"), F.floor(F.col("before") / l).alias("first"), F.floor((F.col("before") + F.col("n_full") - 1) / l).alias("last"))
    rows = located.select("query_id", "table_id", "bucket_key").distinct().join(d, ["table_id", "bucket_key"])
    return rows.select("query_id", "table_id", F.explode(F.sequence("first", "last")).alias("page")).distinct().groupBy("query_id").agg(F.count("*").alias("pages"))


def cost_cube(located: DataFrame, touched: DataFrame) -> DataFrame:
    """(table_id, depth) cube of buckets and pages read."""
    rows = touched.withColumn("depth", keys.depth(F.col("bucket_key")))
    return rows.cube("table_id", "depth").agg(F.count("*").alias("buckets"), F.sum("n_pages").alias("pages"), F.grouping_id().alias("level"))
