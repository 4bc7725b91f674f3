"""Running values over a whole sorted table without one task per table.

Rows are range-partitioned and sorted by (table_id, key); windows run inside a partition, and what the partitions
before (or after) hold is a value per table and partition, which is all that the driver sees.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from annlake import scratch


class Sorted:
    """``df`` in the order of table_id and the given columns, with its range partition as ``part``."""

    def __init__(self, df: DataFrame, *by: str):
        self.spark, self.by = df.sparkSession, by
        rows = df.repartitionByRange("table_id", *by).sortWithinPartitions("table_id", *by).withColumn("__at", F.monotonically_increasing_id())
        self.rows = scratch.write(rows, "sorted").withColumn("__part", F.shiftright("__at", 33))
        self.window = Window.partitionBy("table_id", "__part").orderBy("__at")

    def ends(self, value: Column, fold, backwards: bool = False) -> DataFrame:
        """table_id, __part, __carry: ``fold`` over the value of all partitions of the table before this one (or after it)."""
        per = self.rows.groupBy("table_id", "__part").agg(value.alias("v")).collect()  # a row a table and partition
        held, out = {}, []
        for r in sorted(per, key=lambda r: r["__part"], reverse=backwards):
            out.append((r["table_id"], r["__part"], held.get(r["table_id"])))
            if r["v"] is not None:
                held[r["table_id"]] = fold(held[r["table_id"]], r["v"]) if r["table_id"] in held else r["v"]
        kind = self.rows.agg(value.alias("v")).schema["v"].dataType.simpleString()
        return self.spark.createDataFrame(out, f"table_id {self.rows.schema['table_id'].dataType.simpleString()}, __part bigint, __carry {kind}")

    def carried(self, rows: DataFrame, ends: DataFrame) -> DataFrame:
        return rows.join(F.broadcast(ends), ["table_id", "__part"])


def sum_before(df: DataFrame, key: str, value: str, name: str) -> DataFrame:
    """``df`` with the sum of ``value`` over all rows of its table before it, as ``name``."""
    s = Sorted(df, key)
    rows = s.rows.withColumn(name, F.coalesce(F.sum(value).over(s.window.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    rows = s.carried(rows, s.ends(F.sum(value), lambda a, b: a + b))
    return rows.withColumn(name, (F.col(name) + F.coalesce("__carry", F.lit(0))).cast("bigint")).select(*df.columns, name)


def last_upto(s: Sorted, value: Column, name: str) -> DataFrame:
    """The rows of ``s`` with the last non-null ``value`` at or before them. Values ascend in the order."""
    rows = s.rows.withColumn(name, F.last(value, ignorenulls=True).over(s.window.rowsBetween(Window.unboundedPreceding, 0)))
    return s.carried(rows, s.ends(F.max(value), max)).withColumn(name, F.coalesce(name, "__carry")).drop("__carry")


def first_after(s: Sorted, value: Column, name: str, rows: DataFrame | None = None) -> DataFrame:
    """The rows of ``s`` with the first non-null ``value`` after them. Values ascend in the order."""
    rows = (s.rows if rows is None else rows).withColumn(name, F.first(value, ignorenulls=True).over(s.window.rowsBetween(1, Window.unboundedFollowing)))
    return s.carried(rows, s.ends(F.min(value), min, True)).withColumn(name, F.coalesce(name, "__carry")).drop("__carry")
