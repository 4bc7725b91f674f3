"""The experiment workloads: sweeps of one parameter over both indexes.

A sweep is one plan: its points are rows of a ``param`` column, not separate jobs. Recall needs no distances, as exact
neighbours outrank everything else in any candidate set: an exact neighbour is found if it is a candidate.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from annlake import scratch
from annlake.operators import build, scan, search, signature

MODES = ("fixed", "adaptive")


def located_by_mode(directory: DataFrame, probes: DataFrame) -> DataFrame:
    """mode, query_id, table_id, probe_rank, bucket_key of both indexes."""
    parts = [search.locate(directory, probes, m).select(F.lit(m).alias("mode"), "query_id", "table_id", "probe_rank", "bucket_key") for m in MODES]
    return parts[0].unionByName(parts[1])


def pages_by_mode(directory: DataFrame, capacity: int) -> DataFrame:
    parts = [search.bucket_pages(directory, capacity, m).select(F.lit(m).alias("mode"), "table_id", "bucket_key", "n_pages") for m in MODES]
    return parts[0].unionByName(parts[1])


def totals(lab, located: DataFrame, pages: DataFrame, params: DataFrame, own: list[str]) -> DataFrame:
    """param, mode, query_id, pages, candidates, hits. ``own``: what pages are keyed by beside table and bucket, with or
    without the parameter. Candidates are counted by cells and never paired; a hit is an exact neighbour in a bucket
    that was touched, of any depth."""
    point = ["param", "mode", "query_id"]
    touched = scratch.write(located.select(*point, "table_id", "bucket_key").distinct(), "touched")
    cost = touched.join(pages, [*own, "table_id", "bucket_key"]).groupBy(*point).agg(F.sum("n_pages").alias("pages"))
    cands = scan.counts(lab.cells, touched, point)
    hits = search.meeting(lab.truth.select("query_id", "vec_id"), lab.sigs, touched, ["param", "mode"]).groupBy(*point).agg(F.count("*").alias("hits"))
    queries = lab.queries
    grid = params.crossJoin(queries.select("query_id"))  # points x modes x queries, all of them stated
    out = grid.join(cost, point, "left").join(cands, point, "left").join(hits, point, "left")
    return out.select("param", "mode", "query_id", *[F.coalesce(c, F.lit(0)).cast("bigint").alias(c) for c in ("pages", "candidates", "hits")])


def summary(rows: DataFrame, k: int) -> DataFrame:
    """The workload frame: a row per point and mode, with the gains of its point and the violations (0) of both
    properties: queries with more pages, queries with fewer hits or candidates, when adaptive."""
    rows = scratch.write(rows, "points")  # points x modes x queries; read three times below
    per = rows.groupBy("param", "query_id").agg(*[F.max(F.when(F.col("mode") == m, F.col(c))).alias(f"{c}_{m}") for m in MODES for c in ("pages", "candidates", "hits")])
    broken = per.groupBy("param").agg(F.count_if(F.col("pages_adaptive") > F.col("pages_fixed")).alias("p1_violations"), F.count_if((F.col("hits_adaptive") < F.col("hits_fixed")) | (F.col("candidates_adaptive") < F.col("candidates_fixed"))).alias("p2_violations"))
    s = rows.groupBy("param", "mode").agg(F.count("*").alias("queries"), F.sum("pages").alias("pages"), F.sum("candidates").alias("candidates"), F.sum("hits").alias("hits"))
    point = Window.partitionBy("param")
    fixed = lambda c: F.max(F.when(F.col("mode") == "fixed", F.col(c))).over(point)
    ratio = lambda a, b: F.try_divide(a.cast("double"), b.cast("double"))
    s = s.select(
        "param", "mode", "queries", "pages", "candidates", "hits",
        ratio(F.col("pages"), F.col("queries")).alias("avg_pages"),
        ratio(F.col("hits"), F.col("queries") * k).alias("avg_recall"),
        ratio(F.col("candidates"), F.col("queries")).alias("avg_candidates"),
        ratio(fixed("pages") - F.col("pages"), fixed("pages")).alias("io_reduction"),
        ratio(F.col("hits") - fixed("hits"), F.col("queries") * k).alias("recall_gain_pts"),
        ratio(F.col("hits") - fixed("hits"), fixed("hits")).alias("recall_gain_rel"),
    )
    return s.join(broken, "param")


def points(spark, values: Iterable[int]) -> DataFrame:
    return spark.createDataFrame([(int(v), m) for v in values for m in MODES], "param int, mode string")


def sweep_probes(lab, spark, values: list[int]) -> DataFrame:
    """T: probe lists are prefixes of one another."""
    located = located_by_mode(lab.directory, lab.probes).withColumn("param", F.explode(F.filter(F.array(*map(F.lit, values)), lambda t: F.col("probe_rank") <= t)))
    return totals(lab, located, pages_by_mode(lab.directory, lab.capacity), points(spark, values), ["mode"])


def sweep_sequence(lab, spark, probes: DataFrame) -> DataFrame:
    """One point, with probes of its own."""
    located = located_by_mode(lab.directory, probes).withColumn("param", F.lit(0))
    return totals(lab, located, pages_by_mode(lab.directory, lab.capacity), points(spark, [0]), ["mode"])


def sweep_tables(lab, spark, values: list[int]) -> DataFrame:
    """L: tables of fewer are the first of more."""
    located = located_by_mode(lab.directory, lab.probes).withColumn("param", F.explode(F.filter(F.array(*map(F.lit, values)), lambda l: F.col("table_id") < l)))
    return totals(lab, located, pages_by_mode(lab.directory, lab.capacity), points(spark, values), ["mode"])


def sweep_functions(lab, spark, values: list[int], probes_of) -> DataFrame:
    """M: signatures are cut, probe lists and directories are made anew. ``probes_of(sigs of the queries, M)``."""
    located = pages = None
    for m in values:
        sigs = signature.truncate(lab.sigs, depth=m)
        mine = signature.truncate(lab.query_sigs, depth=m)
        directory = scratch.write(build.STRATEGIES[lab.strategy](sigs, m, lab.capacity), "directory")  # read six times below
        tagged = [x.withColumn("param", F.lit(m)) for x in (located_by_mode(directory, scratch.write(probes_of(mine, m), "probes")), pages_by_mode(directory, lab.capacity))]
        located, pages = tagged if located is None else [a.unionByName(b) for a, b in zip((located, pages), tagged, strict=True)]
    return totals(lab, located, pages, points(spark, values), ["param", "mode"])


def sweep_capacity(lab, spark, values: list[int]) -> DataFrame:
    located = pages = None
    for l in values:
        directory = scratch.write(build.STRATEGIES[lab.strategy](lab.sigs, lab.depth, l), "directory")
        tagged = [x.withColumn("param", F.lit(l)) for x in (located_by_mode(directory, lab.probes), pages_by_mode(directory, l))]
        located, pages = tagged if located is None else [a.unionByName(b) for a, b in zip((located, pages), tagged, strict=True)]
    return totals(lab, located, pages, points(spark, values), ["param", "mode"])
