"""Signatures: all digits of every vector in every table, with the residuals that probing needs."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from annlake.functions import keys

from .families import Family

_SCHEMA = "vec_id bigint, table_id int, sig array<bigint>, resid array<bigint>, sig_key string"


def explicit(digits: DataFrame) -> DataFrame:
    """Signatures from given digits (table_id, vec_id, sig): for worked examples and families of the user's own."""
    return digits.select("table_id", "vec_id", F.col("sig").cast("array<bigint>").alias("sig"), F.transform("sig", lambda x: F.lit(0).cast("bigint")).alias("resid"), keys.encode(F.col("sig").cast("array<bigint>")).alias("sig_key"))


def _arrow(a: np.ndarray, b: np.ndarray, w: int, kind: str):
    tables, depth, dim = a.shape
    coef, base = a.reshape(-1, dim).T.astype(np.float64), b.reshape(-1).astype(np.float64)

    def run(batches):
        for batch in batches:
            column = batch.column(1)
            x = np.asarray(column.flatten().to_numpy(zero_copy_only=False), np.float64).reshape(len(column), dim)
            p = x @ coef + base  # sums of integers below 2^53: exact in any order
            digit = np.floor(p / w) if kind == "pstable" else (p >= 0).astype(np.float64)
            resid = (p - digit * w) if kind == "pstable" else np.zeros_like(p)
            digit = digit.astype(np.int64).reshape(-1, depth)
            resid = resid.astype(np.int64).reshape(-1, depth)
            big = (digit + keys.SHIFT).astype(">u4")
            n = len(digit)
            cut = pa.array(np.arange(0, n * depth + 1, depth, dtype=np.int32))
            lists = [pa.ListArray.from_arrays(cut, pa.array(x.ravel())) for x in (digit, resid)]
            text = big.tobytes().hex().upper()
            step = 8 * depth
            names = pa.array([text[i : i + step] for i in range(0, len(text), step)], pa.string())
            ids = pa.array(np.repeat(np.asarray(batch.column(0)), tables))
            yield pa.RecordBatch.from_arrays([ids, pa.array(np.tile(np.arange(tables, dtype=np.int32), len(column))), *lists, names], ["vec_id", "table_id", "sig", "resid", "sig_key"])

    return run


def sign(vectors: DataFrame, family: Family, lane: str = "expr") -> DataFrame:
    """table_id, vec_id, sig, resid, sig_key of ``vectors`` (vec_id, vq).

    ``expr`` stays in the JVM; ``arrow`` multiplies matrices in batches, for large families. Both give equal rows."""
    if lane not in ("expr", "arrow"):
        raise ValueError(f"unknown lane {lane}")
    if lane == "arrow":
        rows = vectors.select("vec_id", "vq").mapInArrow(_arrow(family.a, family.b, family.w, family.kind), _SCHEMA)
        return rows.select("table_id", "vec_id", "sig", "resid", "sig_key")
    # The family has L rows.
    rows = vectors.select("vec_id", "vq").crossJoin(F.broadcast(family.by_table(vectors.sparkSession)))
    p = F.transform("fns", lambda f: F.aggregate(F.zip_with("vq", f["a"], lambda x, y: x * y), f["b"], lambda acc, x: acc + x))
    rows = rows.select("table_id", "vec_id", p.alias("p"))
    if family.kind == "sign":
        digits = F.transform("p", lambda x: F.when(x >= 0, F.lit(1)).otherwise(F.lit(0)).cast("bigint"))
        resid = F.transform("p", lambda x: F.lit(0).cast("bigint"))
    else:
        digits = F.expr(f"transform(p, x -> (x - pmod(x, {family.w}L)) div {family.w}L)")
        resid = F.expr(f"transform(p, x -> pmod(x, {family.w}L))")
    rows = rows.select("table_id", "vec_id", digits.alias("sig"), resid.alias("resid"))
    return rows.withColumn("sig_key", keys.encode(F.col("sig")))


def truncate(signatures: DataFrame, tables: int | None = None, depth: int | None = None) -> DataFrame:
    """The signatures of a part of the family."""
    out = signatures if tables is None else signatures.where(F.col("table_id") < tables)
    if depth is None:
        return out
    return out.select("table_id", "vec_id", F.slice("sig", 1, depth).alias("sig"), F.slice("resid", 1, depth).alias("resid"), keys.prefix(F.col("sig_key"), depth).alias("sig_key"))
