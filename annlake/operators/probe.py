"""Probing sequences: the T likeliest signatures around a query's own, likeliest first.

Changing digit i by -1 costs the squared distance of the query to its cell's lower border, by +1 to the upper one; a
set of changes costs their sum. Distances are in thousandths of the projection's unit, so that sums of 18 squares stay
in 64 bits. Equal costs are ordered by the changes' code, base 3 with the first digit lowest.
"""

from __future__ import annotations

import heapq
from itertools import count

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from annlake.functions import keys

UNIT = 1000
_SCHEMA = "query_id bigint, table_id int, probe_rank int, probe_key string, score bigint"


def _queries(sigs: DataFrame) -> DataFrame:
    return sigs.select(F.col("vec_id").alias("query_id"), "table_id", "sig", "resid")


def _check(probes: int) -> None:
    if probes < 1:
        raise ValueError("probes must be at least 1")


def _key_column(digits: np.ndarray) -> pa.Array:
    """Keys of rows of digits, as keys.encode() makes them."""
    if ((digits + keys.SHIFT) >> 32).any():
        raise ValueError("a digit leaves 32 bits")
    nibbles = ((digits + keys.SHIFT)[:, :, None] >> np.arange(28, -1, -4)) & 15
    text = np.frombuffer(b"0123456789ABCDEF", np.uint8)[nibbles].reshape(len(digits), -1)
    ends = np.arange(len(digits) + 1, dtype=np.int32) * text.shape[1]
    return pa.StringArray.from_buffers(len(digits), pa.py_buffer(ends), pa.py_buffer(np.ascontiguousarray(text)))


def _enumerate(probes: int, w: int, depth: int, stepwise: bool):
    codes = np.arange(3**depth)
    places = codes[:, None] // 3 ** np.arange(depth) % 3  # 0, 1, 2 for a change of -1, 0, 1
    changed = (places != 1).sum(axis=1)

    def run(batches):
        for batch in batches:
            for lo in range(0, len(batch), 1000):
                part = batch.slice(lo, 1000)
                n = len(part)
                sig, resid = (part.column(i).flatten().to_numpy(zero_copy_only=False).reshape(n, depth) for i in (2, 3))
                score = np.zeros((n, len(codes)), np.int64)
                for j in range(depth):
                    r = resid[:, j]
                    score += np.stack([(r // UNIT) ** 2, np.zeros(n, np.int64), ((w - r) // UNIT) ** 2], axis=1)[:, places[:, j]]
                by = (score, np.broadcast_to(changed, score.shape)) if stepwise else (score,)
                order = np.lexsort(by, axis=1)[:, :probes]  # stable: ties by the code
                t = order.shape[1]
                digits = (sig[:, None, :] + places[order] - 1).reshape(n * t, depth)
                ids, table = (np.repeat(part.column(i).to_numpy(zero_copy_only=False), t) for i in (0, 1))
                rank = np.tile(np.arange(1, t + 1, dtype=np.int32), n)
                yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(table, pa.int32()), pa.array(rank), _key_column(digits), pa.array(np.take_along_axis(score, order, axis=1).ravel())], ["query_id", "table_id", "probe_rank", "probe_key", "score"])

    return run


def enumerate_all(sigs: DataFrame, probes: int, w: int, depth: int, stepwise: bool = False) -> DataFrame:
    """All 3^depth changes of a query, ranked where it is: exact for small depths. ``stepwise``: fewer changed digits come
    first."""
    _check(probes)
    if depth > 7:
        raise ValueError("enumeration is for depths up to 7")
    return _queries(sigs).mapInArrow(_enumerate(probes, w, depth, stepwise), _SCHEMA)


def heap_sequence(resid: list[int], w: int, probes: int) -> list[tuple[int, int, tuple[int, ...]]]:
    """(score, code, changes) of the ``probes`` cheapest sets of changes, by a heap over the sorted single changes."""
    depth = len(resid)
    single = sorted([((r // UNIT) ** 2, i, -1) for i, r in enumerate(resid)] + [(((w - r) // UNIT) ** 2, i, 1) for i, r in enumerate(resid)])
    cost = [x[0] for x in single]
    out: list[tuple[int, int, tuple[int, ...]]] = []

    def settle(score, places):
        changes = [0] * depth
        for p in places:
            if changes[single[p][1]]:
                return
            changes[single[p][1]] = single[p][2]
        out.append((score, sum((c + 1) * 3**i for i, c in enumerate(changes)), tuple(changes)))

    settle(0, ())
    tick = count()
    heap = [(cost[0], next(tick), (0,))]
    # Sets come by cost, so ``out`` is in that order; those as dear as the last wanted one are all needed, as the code decides between them.
    while heap and (len(out) < probes or heap[0][0] <= out[probes - 1][0]):
        score, _, places = heapq.heappop(heap)
        settle(score, places)
        last = places[-1]
        if last + 1 < 2 * depth:
            heapq.heappush(heap, (score + cost[last + 1], next(tick), (*places, last + 1)))
            heapq.heappush(heap, (score - cost[last] + cost[last + 1], next(tick), (*places[:-1], last + 1)))
    return sorted(out)[:probes]


def _heap(probes: int, w: int):
    def run(batches):
        for batch in batches:
            cols: list[list] = [[], [], [], [], []]
            for q, t, sig, resid in zip(*(batch.column(i).to_pylist() for i in range(4)), strict=True):
                for rank, (score, _, changes) in enumerate(heap_sequence(resid, w, probes), 1):
                    key = "".join(f"{d + c + keys.SHIFT:08X}" for d, c in zip(sig, changes, strict=True))
                    for col, x in zip(cols, (q, t, rank, key, score), strict=True):
                        col.append(x)
            types = (pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, types, strict=True)], ["query_id", "table_id", "probe_rank", "probe_key", "score"])

    return run


def query_directed(sigs: DataFrame, probes: int, w: int) -> DataFrame:
    """The exact sequence for any depth."""
    _check(probes)
    return _queries(sigs).mapInArrow(_heap(probes, w), _SCHEMA)


def template(depth: int, probes: int) -> list[list[int]]:
    """Sets of ranks (1 .. 2 depth) by expected cost, the empty set first: the same for all queries. Rank j and
    2 depth + 1 - j are the two directions of one digit."""
    m = depth
    cost = [0.0] * (2 * m + 1)
    for j in range(1, 2 * m + 1):
        r = 2 * m + 1 - j
        cost[j] = j * (j + 1) / (4 * (m + 1) * (m + 2)) if j <= m else 1 - r / (m + 1) + r * (r + 1) / (4 * (m + 1) * (m + 2))
    out, heap = [[]], [(cost[1], [1])]
    while heap and len(out) < probes:
        score, places = heapq.heappop(heap)
        if not any(2 * m + 1 - p in places for p in places):
            out.append(places)
        last = places[-1]
        if last < 2 * m:
            heapq.heappush(heap, (score + cost[last + 1], [*places, last + 1]))
            heapq.heappush(heap, (score - cost[last] + cost[last + 1], [*places[:-1], last + 1]))
    return out


def by_template(sigs: DataFrame, probes: int, w: int, depth: int) -> DataFrame:
    """The template applied: each query sorts its 2 depth single changes once; all else is array expressions."""
    _check(probes)
    sets = template(depth, probes)
    ranks = sigs.sparkSession.createDataFrame([(i + 1, s) for i, s in enumerate(sets)], "probe_rank int, places array<int>")
    low = F.transform("resid", lambda r, i: F.struct(F.floor(r / UNIT).cast("bigint").alias("x"), i.alias("i"), F.lit(-1).alias("d")))
    high = F.transform("resid", lambda r, i: F.struct(F.floor((F.lit(w) - r) / UNIT).cast("bigint").alias("x"), i.alias("i"), F.lit(1).alias("d")))
    # The j-th nearest border and the j-th farthest belong to one digit: sort the near halves, mirror the far ones.
    near = F.array_sort(F.zip_with(low, high, lambda a, b: F.when((a["x"] < b["x"]) | ((a["x"] == b["x"]) & (a["d"] < b["d"])), a).otherwise(b)))
    rows = _queries(sigs).withColumn("near", near).crossJoin(F.broadcast(ranks))  # ``probes`` rows
    place = lambda p: F.when(p <= depth, F.element_at("near", p)).otherwise(F.element_at("near", F.lit(2 * depth + 1) - p))
    direction = lambda p: F.when(p <= depth, place(p)["d"]).otherwise(-place(p)["d"])
    chosen = F.transform("places", lambda p: F.struct(place(p)["i"].alias("i"), direction(p).alias("d"), F.when(p <= depth, place(p)["x"]).otherwise(F.floor(F.lit(w) / UNIT).cast("bigint") - place(p)["x"]).alias("x")))
    rows = rows.withColumn("chosen", chosen)
    digits = F.transform("sig", lambda s, i: s + F.aggregate(F.filter("chosen", lambda c: c["i"] == i), F.lit(0).cast("bigint"), lambda acc, c: acc + c["d"]))
    score = F.aggregate("chosen", F.lit(0).cast("bigint"), lambda acc, c: acc + c["x"] * c["x"])
    return rows.select("query_id", "table_id", "probe_rank", keys.encode(digits).alias("probe_key"), score.alias("score"))


def sequence(sigs: DataFrame, probes: int, w: int, depth: int, kind: str = "exact") -> DataFrame:
    """ProbeFrame by the named kind: exact, enumerate, template or stepwise. Probe 1 is the query's own signature."""
    if kind == "exact":
        return query_directed(sigs, probes, w)
    if kind == "template":
        return by_template(sigs, probes, w, depth)
    if kind in ("enumerate", "stepwise"):
        return enumerate_all(sigs, probes, w, depth, kind == "stepwise")
    raise ValueError(f"unknown sequence {kind}")


def register(spark) -> None:
    """The UDTF ann_probes(sig, resid, t, w): probe_rank, probe_key, score."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="probe_rank: int, probe_key: string, score: bigint")
    class Probes:
        def eval(self, sig: list, resid: list, t: int, w: int):
            for rank, (score, _, changes) in enumerate(heap_sequence(list(resid), w, t), 1):
                yield rank, "".join(f"{d + c + keys.SHIFT:08X}" for d, c in zip(sig, changes, strict=True)), score

    spark.udtf.register("ann_probes", Probes)

