"""The experiments at full size: large depths, 100 probes, 100 queries, pages of 100 vectors; one row a point and mode.

With BENCH_GROWTH in the environment sweeps also run on vectors grown by noise to so many times their number (100 makes
a million of the histograms of sf0.1)."""

from __future__ import annotations

import os
import time
from dataclasses import replace

from pyspark.sql import functions as F

from annlake.operators import probe

from . import workloads
from .catalogue import Setting, lab

TEXT = Setting("text32", 6, 20, 0.06, 100, 170, queries=100, sequence="exact", lane="arrow", strategy="window")
WIDE = Setting("emb192", 6, 18, 5.0, 20, 170, queries=100, sequence="exact", lane="arrow", strategy="window")
GROWTH = int(os.environ.get("BENCH_GROWTH", "10"))
GROWN = replace(TEXT, kind="noise32", tables=4, depth=16, noise=GROWTH)
GROWN_WIDE = replace(WIDE, kind="noise192", tables=3, capacity=100, noise=GROWTH)
SINGLE = replace(TEXT, tables=100, depth=14, probes=1)


class Slice:
    """A lab cut to fewer tables, functions and probes: families are nested, so all points share one signature table."""

    def __init__(self, x, tables: int, depth: int, probes: int):
        from annlake import scratch
        from annlake.operators import build, scan, signature

        self.s, self.capacity, self.strategy, self.depth, self.truth, self.queries = x.s, x.capacity, x.strategy, depth, x.truth, x.queries
        self.sigs = signature.truncate(x.sigs, tables, depth)
        self.query_sigs = signature.truncate(x.query_sigs, tables, depth)
        self.cells = scratch.write(scan.cells(self.sigs), "cells")
        self.directory = scratch.write(build.STRATEGIES[x.strategy](self.sigs, depth, x.capacity), "directory")
        self.probes = scratch.write(probe.query_directed(self.query_sigs, probes, x.family.w), "probes")


def _shown(rows, k: int):
    return workloads.summary(rows, k).select("param", "mode", *[F.round(c, 4).alias(c) for c in ("avg_pages", "avg_recall", "avg_candidates", "io_reduction", "recall_gain_pts", "recall_gain_rel")], "p1_violations", "p2_violations").orderBy("param", "mode")


def _lab(spark, sf, s):
    return lab(spark, sf, replace(s, probes=1))  # the slices make their own probes


def sweep_m(s: Setting, values: list[int], probes: int = 100):
    def run(spark, sf):
        x = _lab(spark, sf, s)
        part = Slice(x, 3, max(values), probes)
        rows = workloads.sweep_functions(part, spark, values, lambda sigs, m: probe.query_directed(sigs, probes, x.family.w))
        return _shown(rows, s.k)

    return run


def sweep_l(s: Setting, depth: int, values: list[int]):
    return lambda spark, sf: _shown(workloads.sweep_tables(Slice(_lab(spark, sf, s), max(values), depth, 100), spark, values), s.k)


def sweep_t(s: Setting, depth: int, values: list[int]):
    return lambda spark, sf: _shown(workloads.sweep_probes(Slice(_lab(spark, sf, s), 3, depth, max(values)), spark, values), s.k)


def single_probe(s: Setting, values: list[int]):
    """Many tables, one probe each."""
    return lambda spark, sf: _shown(workloads.sweep_tables(Slice(_lab(spark, sf, s), max(values), s.depth, 1), spark, values), s.k)


def cpu(s: Setting, depth: int, probes: int = 100):
    """Seconds to read and rank the candidates of 100 queries, and how many there are, in both modes: the price of the
    adaptive index's further candidates. Each mode runs twice; the second run counts."""

    def run(spark, sf):
        from annlake.operators import search

        x = _lab(spark, sf, s)
        part = Slice(x, 3, depth, probes)
        index = search.Index(replace(x.index.params, tables=3, depth=depth), x.family.part(3, depth), x.vectors, part.sigs, part.directory)
        rows = []
        for mode in workloads.MODES:
            for _ in range(2):
                began = time.time()
                run_ = search.knn(index, x.queries, s.k, probes, mode, probe_frame=part.probes)
                run_.results.collect()
                took = time.time() - began
            rows.append((mode, round(took, 3), run_.candidates.count()))
        return spark.createDataFrame(rows, "mode string, seconds double, candidates bigint")

    return run


QUERIES = {
    "x1_sweep_m_text": sweep_m(TEXT, [8, 14, 20]),
    "x2_sweep_m_emb": sweep_m(WIDE, [10, 18]),
    "x3_sweep_l_text": sweep_l(TEXT, 14, [1, 2, 4, 6]),
    "x4_sweep_l_emb": sweep_l(WIDE, 18, [1, 2, 4, 6]),
    "x5_sweep_t_text": sweep_t(TEXT, 14, [10, 50, 90, 130, 170]),
    "x6_sweep_t_emb": sweep_t(WIDE, 18, [10, 50, 90, 130, 170]),
}
if os.environ.get("BENCH_GROWTH"):  # minutes more
    QUERIES |= {
        "x7_noise_m_text": sweep_m(GROWN, [8, 12, 16]),
        "x7_noise_l_text": sweep_l(GROWN, 14, [1, 2, 4]),
        "x7_noise_t_text": sweep_t(GROWN, 14, [10, 90, 170]),
        "x7_noise_t_emb": sweep_t(GROWN_WIDE, 18, [10, 90, 170]),
        "x9_cpu_text": cpu(TEXT, 14),
        "x11_single_probe_tables": single_probe(SINGLE, [10, 30, 100]),
    }
