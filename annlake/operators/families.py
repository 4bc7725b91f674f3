"""Hash families. Coefficients are integers: rint(1000 N(0, 1)) and offsets in [0, w), with w = width * 10^9 as
vectors are in 10^-6 units; so digits are the same in every engine and on every lane."""

from __future__ import annotations

from dataclasses import dataclass, field, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession


@dataclass(frozen=True)
class Family:
    """tables x depth functions over ``dim`` dimensions. Function (i, j) depends on the seed, i and j only, so families
    of fewer tables or functions are parts of larger ones."""

    kind: str
    dim: int
    tables: int
    depth: int
    w: int
    a: np.ndarray = field(repr=False)
    b: np.ndarray = field(repr=False)

    def part(self, tables: int | None = None, depth: int | None = None) -> Family:
        l, m = tables or self.tables, depth or self.depth
        if l > self.tables or m > self.depth:
            raise ValueError("a part can't be larger than its family")
        return replace(self, tables=l, depth=m, a=self.a[:l, :m], b=self.b[:l, :m])

    def frame(self, spark: SparkSession) -> DataFrame:
        """table_id, fn_id, a, b."""
        rows = [(i, j, [int(x) for x in self.a[i, j]], int(self.b[i, j])) for i in range(self.tables) for j in range(self.depth)]
        return spark.createDataFrame(rows, "table_id int, fn_id int, a array<bigint>, b bigint")

    def by_table(self, spark: SparkSession) -> DataFrame:
        """table_id, fns: L rows, which is what gets broadcast."""
        rows = [(i, [(j, [int(x) for x in self.a[i, j]], int(self.b[i, j])) for j in range(self.depth)]) for i in range(self.tables)]
        return spark.createDataFrame(rows, "table_id int, fns array<struct<fn_id: int, a: array<bigint>, b: bigint>>")

    def sql_values(self) -> str:
        """The functions as rows of a VALUES list: table_id, fn_id, a, b."""
        return ", ".join(f"({i}, {j}, {[int(x) for x in self.a[i, j]]}, {int(self.b[i, j])})" for i in range(self.tables) for j in range(self.depth))


def _check(dim: int, tables: int, depth: int, width: float) -> None:
    for name, x in (("dim", dim), ("tables", tables), ("depth", depth)):
        if x < 1:
            raise ValueError(f"{name} must be at least 1")
    if not width > 0:
        raise ValueError("width must be positive")


def _draw(seed: int, i: int, j: int, dim: int, w: int) -> tuple[np.ndarray, int]:
    rng = np.random.default_rng(np.random.SeedSequence([seed, i, j]))
    return np.rint(rng.standard_normal(dim) * 1000).astype(np.int64), int(rng.integers(0, w))


def pstable(dim: int, tables: int, depth: int, width: float, seed: int = 42) -> Family:
    """floor((a v + b) / w) with Gaussian a: collisions fall with the L2 distance."""
    _check(dim, tables, depth, width)
    w = round(width * 10**9)
    drawn = [[_draw(seed, i, j, dim, w) for j in range(depth)] for i in range(tables)]
    return Family("pstable", dim, tables, depth, w, np.array([[x[0] for x in row] for row in drawn]), np.array([[x[1] for x in row] for row in drawn]))


def sign(dim: int, tables: int, depth: int, seed: int = 42) -> Family:
    """1 where a v >= 0, else 0: binary digits, collisions fall with the angle."""
    _check(dim, tables, depth, 1)
    drawn = np.array([[_draw(seed, i, j, dim, 10**9)[0] for j in range(depth)] for i in range(tables)])
    return Family("sign", dim, tables, depth, 1, drawn, np.zeros((tables, depth), np.int64))
