"""Approximate nearest neighbours by a hash-prefix forest.

Every vector gets, in each of ``trees`` trees, one long hash string: on which side of ``bits`` random hyperplanes it
lies (each shifted to the median of a sample, so that strings spread), packed into an integer whose order is the
strings' order. A tree is the strings in order; all vectors below a prefix are one range of it, and the tree is cut at
prefixes into cells, which are the groups that vectors are dealt to. A query descends each tree to its longest matching
prefix (a binary search) and then ascends all trees together, one prefix bit at a time, until the ranges hold ``share``
of the trees' entries; it is dealt to the cells in these ranges, and scored in double precision against the vectors
that it meets there and against no others.

What is fitted on a sample of at most ``sample`` distinct vectors (all of them, if there are fewer): the medians, where
trees are cut, and how full a prefix is. ``share`` is fitted too: up to ``probes`` queries are compared with all vectors,
and the smallest share whose ranges hold ``recall`` of their true neighbours is taken. So on vectors with structure few
are examined; where there is none, as many as that recall needs, up to all (then one tree is used, and the search is exact).
All rows are indexed. Broadcast are the sample's strings, the cells (their number is bounded by the sample) and their
row counts; cells with many vectors or queries are cut into blocks of bounded size.

Equal vectors are one entry with its k + 1 smallest ids, so copies neither crowd a cell nor stop the ascent.

Defined results: vectors that are null, zero, with a null or non-finite component, or of another length than most take
no part, as query or candidate; a null id takes no part; ties go to the smaller id; a query never finds its own id; of an
id with several vectors the nearest one counts; repeated rows count once; fewer than k candidates give as many rows; an
empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import table

#: Parts of a tree that queries may ask for, smallest first.
SHARES = tuple(2.0 ** (-i / 4) for i in range(56, -1, -1))
FEWEST = 64
_TREE = 1 << 20


def usable(rows: DataFrame, vec: str = "embedding") -> DataFrame:
    """Rows whose vector takes part, as double arrays in column ``v``."""
    v = F.col(vec).cast("array<double>")
    good = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    return rows.where(F.coalesce(good, F.lit(False))).withColumn("v", v)


class Forest:
    """Trees over a sample of distinct vectors: strings in order, and the cells that the trees are cut into."""

    def __init__(self, sample: np.ndarray, trees: int, bits: int, seed: int):
        self.trees, self.bits, self.share = trees, bits, 1.0
        self.planes = np.random.default_rng([seed, sample.shape[1]]).standard_normal((sample.shape[1], trees * bits))
        self.shift = np.median(sample @ self.planes, axis=0)
        self.sorted = np.sort(self.keys(sample), axis=1)
        self.cut(1)

    def keys(self, vectors: np.ndarray) -> np.ndarray:
        """trees x vectors: the hash strings as unsigned integers."""
        signs = (vectors @ self.planes >= self.shift).reshape(len(vectors), self.trees, self.bits)
        return (signs @ (np.uint64(1) << np.arange(self.bits - 1, -1, -1, dtype=np.uint64))).T.astype(np.uint64)

    def cut(self, least: int) -> None:
        """Cuts each tree at prefixes until a cell holds at most ``least`` of the sample. A cell is named by the first string it may hold."""
        self.cells = []
        for strings in self.sorted:
            lows, todo = [], [(0, len(strings), 0, 0)]
            while todo:
                a, b, depth, low = todo.pop()
                if b - a <= least or depth == self.bits:
                    lows.append(low)
                    continue
                half = low + (1 << (self.bits - depth - 1))
                m = int(np.searchsorted(strings, np.uint64(half)))
                todo += [(a, m, depth + 1, low), (m, b, depth + 1, half)]
            self.cells.append(np.array(sorted(lows), np.uint64))

    def cells_of(self, vectors: np.ndarray) -> np.ndarray:
        """vectors x trees: the cell of each vector in each tree."""
        return np.stack([t * _TREE + np.searchsorted(self.cells[t], k, "right") - 1 for t, k in enumerate(self.keys(vectors))], axis=1).astype(np.int32)

    def _bounds(self, keys: np.ndarray, depth) -> tuple[np.ndarray, np.ndarray]:
        cut = (self.bits - np.asarray(depth)).astype(np.uint64)
        low = (keys >> cut) << cut
        return low, low | ((np.uint64(1) << cut) - np.uint64(1))

    def held(self, keys: np.ndarray) -> np.ndarray:
        """(bits + 1) x trees x queries: what the range of each prefix length holds of the sample."""
        out = np.zeros((self.bits + 1, *keys.shape), np.int64)
        for depth in range(self.bits + 1):
            low, high = self._bounds(keys, depth)
            for t in range(self.trees):
                out[depth, t] = np.searchsorted(self.sorted[t], high[t], "right") - np.searchsorted(self.sorted[t], low[t], "left")
        return out

    def depths(self, held: np.ndarray, share: float) -> np.ndarray:
        """trees x queries: the prefix lengths at which the trees together hold ``share`` of their entries. All trees
        ascend together; in the last step one after the other, until there are enough."""
        want = min(1.0, share) * self.trees * self.sorted.shape[1]
        whole = held.sum(axis=1)
        depth = self.bits - np.argmax((whole >= want)[::-1], axis=0)
        below = np.minimum(depth + 1, self.bits)
        q = np.arange(held.shape[2])
        gained = np.cumsum(held[depth, :, q] - held[below, :, q], axis=1) + whole[below, q][:, None]
        enough = np.argmax(gained >= want, axis=1)
        return np.where(np.arange(self.trees)[:, None] <= enough, depth, below)

    def routes(self, queries: np.ndarray) -> list[np.ndarray]:
        """The cells that each query meets."""
        if self.share >= 1:
            return [np.arange(len(self.cells[0]), dtype=np.int32)] * len(queries)
        keys = self.keys(queries)
        low, high = self._bounds(keys, self.depths(self.held(keys), self.share))
        first = [np.searchsorted(self.cells[t], low[t], "right") - 1 for t in range(self.trees)]
        last = [np.searchsorted(self.cells[t], high[t], "right") for t in range(self.trees)]
        return [np.concatenate([t * _TREE + np.arange(first[t][q], last[t][q], dtype=np.int32) for t in range(self.trees)]) for q in range(len(queries))]

    def fit_share(self, queries: np.ndarray, truth: list[np.ndarray], recall: float) -> None:
        """Takes the smallest share whose ranges hold ``recall`` of the queries' true neighbours, and cuts cells to match."""
        keys = self.keys(queries)
        held = self.held(keys)
        near = [self.keys(x) for x in truth]
        for self.share in SHARES:
            depth = self.depths(held, self.share)
            found = total = 0
            for q, other in enumerate(near):
                cut = (self.bits - depth[:, q, None]).astype(np.uint64)
                found += int(((other >> cut) == (keys[:, q, None] >> cut)).any(axis=0).sum())
                total += other.shape[1]
            if found >= recall * total:
                break
        self.cut(max(FEWEST, int(self.sorted.shape[1] * min(self.share, 0.0625))))


def _matrix(column: pa.ListArray) -> np.ndarray:
    n = len(column)
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(n, -1) if n else np.zeros((0, 0))


def _best(queries: np.ndarray, k: int):
    """Of each partition: query number, score and vector of the k best."""

    def run(batches):
        dim = queries.shape[1]
        score, vecs = np.zeros((len(queries), 0)), np.zeros((len(queries), 0, dim))
        for batch in batches:
            v = _matrix(batch.column(0))
            for a in range(0, len(v), 4096):
                part = v[a : a + 4096]
                s = queries @ part.T
                top = np.argpartition(-s, min(k, s.shape[1]) - 1, axis=1)[:, :k]
                score = np.concatenate([score, np.take_along_axis(s, top, 1)], axis=1)
                vecs = np.concatenate([vecs, part[top]], axis=1)
                keep = np.argsort(-score, axis=1, kind="stable")[:, :k]
                score, vecs = np.take_along_axis(score, keep, 1), np.take_along_axis(vecs, keep[:, :, None], 1)
        n = score.shape[1]
        lists = pa.ListArray.from_arrays(pa.array(np.arange(0, len(queries) * n * dim + 1, dim, dtype=np.int32)) if n else pa.array([0], pa.int32()), pa.array(vecs.ravel()))
        yield pa.RecordBatch.from_arrays([pa.array(np.repeat(np.arange(len(queries)), n)), pa.array(score.ravel()), lists], ["q", "score", "v"])

    return run


def fit(distinct: DataFrame, asked: DataFrame, n: int, k: int, trees: int, bits: int, sample: int, probes: int, recall: float, seed: int) -> Forest:
    """A forest over a sample of ``distinct`` (v), with its share fitted for the queries ``asked`` (v)."""
    part = F.pmod(F.xxhash64("v", F.lit(seed)), F.lit(1 << 20)) < F.lit(min(1 << 20, sample * (1 << 20) // max(1, n)))
    forest = Forest(_matrix(distinct.where(part).select("v").toArrow()["v"].combine_chunks()) if n > sample else _matrix(distinct.select("v").toArrow()["v"].combine_chunks()), trees, bits, seed)
    queries = _matrix(asked.orderBy(F.xxhash64("v", F.lit(seed + 1))).select("v").limit(probes).toArrow()["v"].combine_chunks())
    best = distinct.select("v").mapInArrow(_best(queries, k + 1), "q bigint, score double, v array<double>")
    best = best.groupBy("q", "v").agg(F.max("score").alias("score")).withColumn("r", F.row_number().over(Window.partitionBy("q").orderBy(F.desc("score"), "v"))).where(F.col("r") <= k + 1)
    near = best.select("q", "v").toArrow()  # probes x (k + 1) rows
    which, vecs = near["q"].to_numpy(), _matrix(near["v"].combine_chunks())
    own = [x[(x != queries[q]).any(axis=1)] for q, x in ((q, vecs[which == q]) for q in range(len(queries)))]
    forest.fit_share(queries, own, recall)
    return forest


def _index(forest):
    def run(batches):
        for batch in batches:
            v = _matrix(batch.column(1))
            cells = forest.value.cells_of(v) if len(v) else np.zeros((0, forest.value.trees), np.int32)
            lists = pa.ListArray.from_arrays(pa.array(np.arange(0, cells.size + 1, cells.shape[1], dtype=np.int32)), pa.array(cells.ravel()))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([x.tobytes() for x in v], pa.binary()), lists], ["ids", "vec", "cells"])

    return run


def _route(forest):
    def run(batches):
        for batch in batches:
            v = _matrix(batch.column(1))
            for a in range(0, len(v), 1024):
                part = v[a : a + 1024]
                cells = forest.value.routes(part)
                yield pa.RecordBatch.from_arrays([batch.column(0).slice(a, len(part)), pa.array([x.tobytes() for x in part], pa.binary()), pa.array(cells, pa.list_(pa.int32()))], ["query_id", "vec", "cells"])

    return run


def _score(k: int):
    """The k best of a block of a cell for each query of a block."""
    names = ["query_id", "vec_id", "score"]

    def run(vs: pa.Table, qs: pa.Table) -> pa.Table:
        out: list[list] = [[], [], []]
        if vs.num_rows and qs.num_rows:
            v = np.frombuffer(b"".join(vs["vec"].to_pylist()), np.float64).reshape(vs.num_rows, -1)
            q = np.frombuffer(b"".join(qs["vec"].to_pylist()), np.float64).reshape(qs.num_rows, -1)
            ids, asked = vs["ids"].to_pylist(), qs["query_id"].to_pylist()
            for a in range(0, len(q), 256):
                scores = q[a : a + 256] @ v.T
                if len(v) > k + 1:  # k + 1 distinct vectors hold k ids that are not the query's own
                    floor = np.partition(scores, -(k + 1), axis=1)[:, -(k + 1)]
                    good = scores >= (floor - 1e-9 * np.maximum(1, np.abs(floor)))[:, None]
                else:
                    good = np.ones(scores.shape, bool)
                for i, near in enumerate(good):
                    at = np.flatnonzero(near)
                    exact = (v[at] * q[a + i]).sum(axis=1)
                    rows = sorted((-s, x) for c, s in zip(at.tolist(), exact.tolist(), strict=True) for x in ids[c] if x != asked[a + i])[:k]
                    out[0] += [asked[a + i]] * len(rows)
                    out[1] += [x for _, x in rows]
                    out[2] += [-s for s, _ in rows]
        return pa.table([pa.array(out[0], pa.int64()), pa.array(out[1], pa.int64()), pa.array(out[2], pa.float64())], names)

    return run


def search(rows: DataFrame, queries: DataFrame, k: int = 20, trees: int = 16, bits: int = 32, sample: int = 32768, probes: int = 256, recall: float = 0.94, block: int = 8192, query_block: int = 2048, seed: int = 7, share: float | None = None) -> DataFrame:
    """query_id, rank, vec_id, score. ``rows`` and ``queries`` have vec_id and embedding; ``share`` fixes the part of the
    trees that a query examines (1: all vectors) instead of having it fitted."""
    spark = rows.sparkSession
    empty = spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score double")
    named = usable(rows).where("vec_id is not null").select(F.col("vec_id").cast("long").alias("vec_id"), "v")
    dim = named.groupBy(F.size("v").alias("dim")).count().orderBy(F.desc("count"), F.desc("dim")).limit(1).collect()
    if not dim:
        return empty
    of_dim = F.size("v") == dim[0]["dim"]
    # Of equal vectors the smallest ids: their number is cut to k + 1 before they meet in one task.
    by_id = Window.partitionBy("v").orderBy("vec_id")
    distinct = named.where(of_dim).distinct().withColumn("r", F.row_number().over(by_id)).where(F.col("r") <= k + 1)
    distinct = table(distinct.groupBy("v").agg(F.array_sort(F.collect_list("vec_id")).alias("ids")).select("ids", "v"), "distinct")
    asked = table(usable(queries).where("vec_id is not null").where(of_dim).select(F.col("vec_id").cast("long").alias("query_id"), "v").distinct(), "asked")
    if asked.isEmpty():
        return empty
    forest = fit(distinct, asked, distinct.count(), k, trees, bits, sample, probes, recall, seed)
    forest.share = forest.share if share is None else share
    sent = spark.sparkContext.broadcast(forest)
    index = table(distinct.mapInArrow(_index(sent), "ids array<bigint>, vec binary, cells array<int>"), "index")
    routes = table(asked.mapInArrow(_route(sent), "query_id bigint, vec binary, cells array<int>"), "routes")
    # Row counts of the cells (their number is bounded by the sample) tell into how many blocks each is cut.
    some = index.select("ids", "vec", F.explode(F.slice("cells", 1, 1 if forest.share >= 1 else trees)).alias("cell"))
    wanted = routes.select("query_id", "vec", F.explode("cells").alias("cell"))
    sizes = some.groupBy("cell").agg(F.ceil(F.count("*") / block).cast("int").alias("blocks"))
    asks = wanted.groupBy("cell").agg(F.ceil(F.count("*") / query_block).cast("int").alias("askers"))
    plan = F.broadcast(table(sizes.join(asks, "cell"), "cells"))
    deal = lambda c, parts: F.pmod(F.xxhash64(c, F.lit(seed)), parts).cast("int")
    every = lambda parts: F.explode(F.sequence(F.lit(0), F.col(parts) - 1))
    left = some.join(plan, "cell").select("cell", deal("vec", F.col("blocks")).alias("b"), every("askers").alias("c"), "ids", "vec")
    right = wanted.join(plan, "cell").select("cell", deal("query_id", F.col("askers")).alias("c"), every("blocks").alias("b"), "query_id", "vec")
    found = left.groupBy("cell", "b", "c").cogroup(right.groupBy("cell", "b", "c")).applyInArrow(_score(k), "query_id bigint, vec_id bigint, score double")
    found = found.groupBy("query_id", "vec_id").agg(F.max("score").alias("score"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def op10_forest(spark, sf_dir: str) -> DataFrame:
    rows = spark.read.parquet(f"{sf_dir}/embeddings.parquet").select("vec_id", "embedding")
    return search(rows, rows.where(F.col("vec_id") % 20 == 0))
