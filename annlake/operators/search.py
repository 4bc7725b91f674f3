"""Search: probes are located in the directory, each bucket is read once, candidates are ranked.

Modes: ``adaptive`` (variable depth), ``fixed`` (every probed signature is a bucket) and ``prefix_any`` (adaptive
without the occupancy test). The occupancy test is the equi-join itself: the directory has a row for every occupied
signature, which names the bucket that covers it. The directory and the postings may be large, probes are few: probes
are what moves.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import cached_property

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from annlake import scratch
from annlake.functions import distance, keys

from . import build, probe, scan, signature, tree
from .families import Family

MODES = ("adaptive", "fixed", "prefix_any")


@dataclass
class Params:
    tables: int = 3
    depth: int = 14
    capacity: int = 100
    strategy: str = "counts"
    lane: str = "expr"


@dataclass
class Index:
    """vectors (vec_id, vq, ...), signatures, directory, and what derives from them."""

    params: Params
    family: Family
    vectors: DataFrame
    sigs: DataFrame
    directory: DataFrame

    @cached_property
    def keyed(self) -> DataFrame:
        """The vectors with their full keys, written once: what scans read."""
        return scratch.write(self.vectors.join(scan.keyed(self.sigs), "vec_id"), "keyed")

    @cached_property
    def cells(self) -> DataFrame:
        return scratch.write(scan.cells(self.sigs), "cells")

    @property
    def buckets(self) -> DataFrame:
        return build.items(self.directory, self.params.capacity)

    @property
    def postings(self) -> DataFrame:
        return build.assign_pages(self.sigs, self.directory, self.params.capacity)

    def append(self, vectors: DataFrame) -> Index:
        """The index with further vectors (vec_id, vq); only the buckets that they touch are built anew."""
        from . import insert

        new = build_index(vectors, self.family, self.params).sigs
        sigs, directory = insert.append(self.sigs, self.directory, new, self.params.depth, self.params.capacity, self.params.strategy)
        return Index(self.params, self.family, self.vectors.unionByName(vectors), sigs, directory)

    def save(self, path: str) -> str:
        from . import storage

        return storage.save(self, path)

    @staticmethod
    def load(spark, path: str) -> Index:
        from . import storage

        return storage.load(spark, path)

    def check(self) -> DataFrame:
        """table_id, bucket_key, problem: keys that are prefixes of others, and signatures whose bucket doesn't cover them; none."""
        clash = keys.check_prefix_free(self.buckets).select("table_id", "bucket_key", F.concat(F.lit("is a prefix of "), "next_key").alias("problem"))
        astray = self.directory.where(~F.startswith("sig_key", F.col("bucket_key")) | (F.col("depth") != keys.depth(F.col("bucket_key"))))
        return clash.unionByName(astray.select("table_id", "bucket_key", F.concat(F.lit("doesn't cover "), "sig_key").alias("problem")))

    def as_fixed(self) -> Index:
        return Index(self.params, self.family, self.vectors, self.sigs, build.fixed(self.sigs, self.params.depth, self.params.capacity))


def validate(vectors: DataFrame, dim: int, column: str = "vq") -> DataFrame:
    """``vectors``, failing at run time on a null, ragged or NaN vector or a null id."""
    v = F.col(column)
    kind = vectors.schema[column].dataType.elementType.simpleString()
    number = (lambda x: x.isNotNull() & ~F.isnan(x)) if kind in ("float", "double") else (lambda x: x.isNotNull())
    good = F.coalesce(F.col("vec_id").isNotNull() & (F.size(v) == dim) & F.forall(v, number), F.lit(False))
    return vectors.withColumn(column, F.when(good, v).otherwise(F.raise_error(F.concat(F.lit(f"vector is not {dim} numbers: vec_id "), F.coalesce(F.col("vec_id").cast("string"), F.lit("null")))).cast(vectors.schema[column].dataType)))


def build_index(vectors: DataFrame, family: Family, params: Params) -> Index:
    if params.strategy not in build.STRATEGIES:
        raise ValueError(f"unknown strategy {params.strategy}")
    if (family.tables, family.depth) != (params.tables, params.depth):
        raise ValueError("the family isn't of the index's tables and depth")
    sigs = signature.sign(validate(vectors, family.dim), family, params.lane).select("table_id", "vec_id", "sig", "resid", "sig_key")
    return Index(params, family, vectors, sigs, build.STRATEGIES[params.strategy](sigs, params.depth, params.capacity))


def locate(directory: DataFrame, probes: DataFrame, mode: str = "adaptive") -> DataFrame:
    """Probes that meet a bucket: query_id, table_id, probe_rank, bucket_key."""
    if mode not in MODES:
        raise ValueError(f"unknown mode {mode}")
    if mode == "prefix_any":
        own = directory.select("table_id", "bucket_key").distinct()
        found = tree.find(own, probes.select("query_id", "table_id", "probe_rank", F.col("probe_key").alias("key")))
        return found.select("query_id", "table_id", "probe_rank", "bucket_key")
    to = F.col("bucket_key") if mode == "adaptive" else F.col("sig_key")
    d = directory.select("table_id", F.col("sig_key").alias("probe_key"), to.alias("bucket_key"))
    return probes.join(d, ["table_id", "probe_key"]).select("query_id", "table_id", "probe_rank", "bucket_key")


def bucket_pages(directory: DataFrame, capacity: int, mode: str = "adaptive") -> DataFrame:
    to = F.col("sig_key") if mode == "fixed" else F.col("bucket_key")
    rows = directory.groupBy("table_id", to.alias("bucket_key")).agg(F.sum("n_full").alias("n_vectors"))
    return rows.select("table_id", "bucket_key", "n_vectors", F.ceil(F.col("n_vectors") / capacity).cast("bigint").alias("n_pages"))


def touch(located: DataFrame, pages: DataFrame, page_budget: int | None = None) -> DataFrame:
    """query_id, table_id, bucket_key, first_rank, n_pages: a bucket read before costs nothing. With a budget, the
    buckets that fit it in probe order (over all tables, ties by table and key)."""
    once = located.groupBy("query_id", "table_id", "bucket_key").agg(F.min("probe_rank").alias("first_rank"))
    rows = once.join(pages.select("table_id", "bucket_key", "n_pages"), ["table_id", "bucket_key"])
    if page_budget is not None:
        order = Window.partitionBy("query_id").orderBy("first_rank", "table_id", "bucket_key").rowsBetween(Window.unboundedPreceding, 0)
        rows = rows.withColumn("spent", F.sum("n_pages").over(order)).where(F.col("spent") <= page_budget)
    return rows.select("query_id", "table_id", "bucket_key", "first_rank", "n_pages")


def members(sigs: DataFrame, directory: DataFrame, mode: str = "adaptive") -> DataFrame:
    """table_id, bucket_key, vec_id."""
    if mode == "fixed":
        return sigs.select("table_id", F.col("sig_key").alias("bucket_key"), "vec_id")
    return sigs.select("table_id", "sig_key", "vec_id").join(directory.select("table_id", "sig_key", "bucket_key"), ["table_id", "sig_key"]).select("table_id", "bucket_key", "vec_id")


def candidates(touched: DataFrame, held: DataFrame, include_self: bool = True) -> DataFrame:
    rows = touched.select("query_id", "table_id", "bucket_key").join(held, ["table_id", "bucket_key"]).select("query_id", "vec_id").distinct()
    return rows if include_self else rows.where("query_id <> vec_id")


def distances(pairs: DataFrame, vectors: DataFrame, queries: DataFrame) -> DataFrame:
    """pairs (query_id, vec_id) with dist_sq. Vectors are fetched for the pairs only."""
    v = vectors.select("vec_id", F.col("vq").alias("v"))
    q = queries.select("query_id", F.col("vq").alias("q"))
    return pairs.join(q, "query_id").join(v, "vec_id").select("query_id", "vec_id", distance.l2_squared(F.col("v"), F.col("q")).alias("dist_sq"))


def rank(measured: DataFrame, k: int) -> DataFrame:
    """query_id, rank, vec_id, dist_sq: the k nearest, ties to the smaller id."""
    if k < 1:
        raise ValueError("k must be at least 1")
    order = Window.partitionBy("query_id").orderBy("dist_sq", "vec_id")
    return measured.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "dist_sq")


@dataclass
class SearchRun:
    mode: str
    probes: DataFrame
    located: DataFrame
    touched: DataFrame
    candidates: DataFrame
    results: DataFrame

    def candidate_counts(self) -> DataFrame:
        """query_id, candidates."""
        return self.candidates.groupBy("query_id").agg(F.count("*").alias("candidates"))

    def found(self, truth: DataFrame) -> DataFrame:
        """The query_id, vec_id of ``truth`` that are among the results."""
        return truth.select("query_id", "vec_id").join(self.results.select("query_id", "vec_id"), ["query_id", "vec_id"], "left_semi")


class IndexRun(SearchRun):
    """A run over an index. Its results are searched when they are asked for, and neither they nor the numbers of
    candidates are made from ``candidates``, which has a row a pair."""

    def __init__(self, index: Index, queries: DataFrame, k: int, mode: str, probes: DataFrame, located: DataFrame, touched: DataFrame, include_self: bool, keep: Column | None):
        self.index, self.queries, self.k, self.include_self, self.keep = index, queries, k, include_self, keep
        self.mode, self.probes, self.located, self.touched = mode, probes, located, touched

    @cached_property
    def reads(self) -> DataFrame:
        return scratch.write(self.touched.select("query_id", "table_id", "bucket_key"), "touched")  # a scan reads it for each block of queries

    @property
    def candidates(self) -> DataFrame:
        rows = candidates(self.touched, members(self.index.sigs, self.index.directory, self.mode), self.include_self)
        return rows if self.keep is None else rows.join(self.index.vectors.where(self.keep).select("vec_id"), "vec_id", "left_semi")

    @cached_property
    def results(self) -> DataFrame:
        v = self.index.keyed if self.keep is None else self.index.keyed.where(self.keep)
        return rank(scan.nearest(v, self.queries, self.k, self.reads, self.include_self), self.k)

    @cached_property
    def _counts(self) -> DataFrame:
        if not self.include_self:
            return super().candidate_counts()
        own = self.index.cells if self.keep is None else scan.cells(self.index.sigs.join(self.index.vectors.where(self.keep).select("vec_id"), "vec_id", "left_semi"))
        return scan.counts(own, self.reads, ["query_id"])

    def candidate_counts(self) -> DataFrame:
        return self._counts

    def found(self, truth: DataFrame) -> DataFrame:
        """An exact neighbour is found if it is a candidate, as long as no more than k could outrank it: in a truth of
        at most k neighbours that has queries themselves, or of fewer."""
        t = truth.agg(F.max("rank").alias("last"), F.count_if(F.col("query_id") == F.col("vec_id")).alias("own")).first()
        if not self.include_self or self.keep is not None or t["last"] is None or t["last"] - (not t["own"]) >= self.k:
            return super().found(truth)
        return meeting(truth.select("query_id", "vec_id"), self.index.sigs, self.reads, [])


def meeting(pairs: DataFrame, sigs: DataFrame, touched: DataFrame, own: list[str]) -> DataFrame:
    """own, query_id, vec_id: the pairs (query_id, vec_id), few, of which the vector is in a bucket that the query
    touched (own, query_id, table_id, bucket_key)."""
    asked = pairs.join(sigs.select("vec_id", "table_id", "sig_key"), "vec_id")
    asked = asked.select("query_id", "vec_id", "table_id", F.explode(keys.prefixes(F.col("sig_key"), keys.depth(F.col("sig_key")))).alias("p"))
    asked = asked.select("query_id", "vec_id", "table_id", F.col("p.key").alias("bucket_key"))
    return touched.join(asked, ["query_id", "table_id", "bucket_key"]).select(*own, "query_id", "vec_id").distinct()


def query_signatures(index: Index, queries: DataFrame) -> DataFrame:
    return signature.sign(queries.select(F.col("query_id").alias("vec_id"), "vq"), index.family, index.params.lane)


def knn(index: Index, queries: DataFrame, k: int = 20, probes: int = 100, mode: str = "adaptive", sequence: str = "exact", include_self: bool = True, page_budget: int | None = None, keep: Column | None = None, probe_frame: DataFrame | None = None) -> SearchRun:
    """queries (query_id, vq). ``keep`` filters candidates by the columns of the index's vectors. A ``probe_frame`` made
    before is used as it is, cut to ``probes``."""
    p = index.params
    frame = probe_frame.where(F.col("probe_rank") <= probes) if probe_frame is not None else probe.sequence(query_signatures(index, queries), probes, index.family.w, p.depth, sequence)
    located = locate(index.directory, frame, mode)
    touched = touch(located, bucket_pages(index.directory, p.capacity, mode), page_budget)
    if k < 1:
        raise ValueError("k must be at least 1")
    return IndexRun(index, queries, k, mode, frame, located, touched, include_self, keep)


def knn_one(index: Index, vq: list[int], k: int = 20, probes: int = 100, mode: str = "adaptive") -> DataFrame:
    """One query, interactively: its probe keys become literals that the directory's scan can use."""
    if mode not in ("adaptive", "fixed"):
        raise ValueError(f"one query is answered in the modes adaptive and fixed, not {mode}")
    spark = index.sigs.sparkSession
    q = spark.createDataFrame([(0, vq)], "query_id bigint, vq array<bigint>")
    frame = probe.query_directed(query_signatures(index, q), probes, index.family.w)
    wanted = frame.select("table_id", "probe_key").collect()  # tables x probes rows
    directory = index.directory.where(F.col("sig_key").isin(sorted({r["probe_key"] for r in wanted})))
    hits = {(r["table_id"], r["probe_key"]) for r in wanted}
    rows = directory.select("table_id", "sig_key", "bucket_key" if mode == "adaptive" else F.col("sig_key").alias("bucket_key")).collect()
    keys_ = sorted({r["bucket_key"] for r in rows if (r["table_id"], r["sig_key"]) in hits})
    pairs = {(r["table_id"], r["bucket_key"]) for r in rows if (r["table_id"], r["sig_key"]) in hits}
    held = members(index.sigs, index.directory, mode).where(F.col("bucket_key").isin(keys_) & F.struct("table_id", "bucket_key").isin(*[F.struct(F.lit(t), F.lit(b)) for t, b in sorted(pairs)])) if pairs else members(index.sigs, index.directory, mode).limit(0)
    ids = held.select("vec_id").distinct()
    literal = F.array(*[F.lit(int(x)) for x in vq])
    d = index.vectors.join(ids, "vec_id", "left_semi").select("vec_id", distance.l2_squared(F.col("vq"), literal).alias("dist_sq"))
    return d.orderBy("dist_sq", "vec_id").limit(k)


def exact(vectors: DataFrame, queries: DataFrame, k: int, include_self: bool = True, block: int = scan.QUERIES) -> DataFrame:
    """The scan: every query against every vector. Queries go out in blocks of about ``block``, a scan each; what leaves
    a task are its k nearest."""
    if k < 1:
        raise ValueError("k must be at least 1")
    return rank(scan.nearest(vectors, queries, k, include_self=include_self, block=block), k)


def radius(index: Index, queries: DataFrame, dist_sq: int, probes: int = 100, mode: str = "adaptive", sequence: str = "exact") -> DataFrame:
    """query_id, vec_id, dist_sq of the candidates within a distance."""
    run = knn(index, queries, 1, probes, mode, sequence)
    return distances(run.candidates, index.vectors, queries).where(F.col("dist_sq") <= dist_sq)


def self_join(index: Index, dist_sq: int, block: int = 2048) -> DataFrame:
    """id_a < id_b that share a bucket (in any table) and lie within a distance. Equal vectors stand for each other: the
    smallest id of each is compared with the others, and paired with its copies. A bucket of more than ``block`` vectors is
    compared in pairs of blocks, each a group of its own; what leaves a group are the pairs within the distance."""
    v = index.vectors.select("vec_id", "vq")
    heads = scratch.write(v.groupBy("vq").agg(F.min("vec_id").alias("head"), F.count("*").alias("n")), "heads")
    copies = v.join(heads.where("n > 1"), "vq").where("vec_id > head").select(F.col("head").alias("id_a"), F.col("vec_id").alias("id_b"), F.lit(0).cast("bigint").alias("dist_sq"))
    held = members(index.sigs, index.directory).join(heads.select(F.col("head").alias("vec_id")), "vec_id", "left_semi")
    sizes = held.groupBy("table_id", "bucket_key").agg(F.count("*").alias("size")).where("size > 1").withColumn("blocks", F.ceil(F.col("size") / block).cast("int"))
    held = held.join(sizes, ["table_id", "bucket_key"]).withColumn("mine", F.pmod(F.xxhash64("vec_id"), F.col("blocks")).cast("int"))
    places = F.transform(F.sequence(F.lit(0), F.col("blocks") - 1), lambda o: F.struct(F.least("mine", o).alias("i"), F.greatest("mine", o).alias("j"), (F.col("mine") > o).cast("int").alias("side")))
    dealt = held.join(heads.select(F.col("head").alias("vec_id"), "vq"), "vec_id").select("table_id", "bucket_key", F.explode(places).alias("p"), "vec_id", "vq")
    dealt = dealt.select("table_id", "bucket_key", "p.i", "p.j", "p.side", "vec_id", "vq")
    pairs = dealt.repartition("table_id", "bucket_key", "i", "j").sortWithinPartitions("table_id", "bucket_key", "i", "j", "side").mapInArrow(scan.within(dist_sq), "id_a bigint, id_b bigint, dist_sq bigint")
    return pairs.distinct().unionByName(copies)
