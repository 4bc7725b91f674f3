"""Vectors from and to files, bucketed tables, and stored indexes as a data source of their own."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

FORMATS = ("parquet", "orc", "json", "csv")
_SCHEMA = "vec_id bigint, vq array<bigint>"


def write_vectors(vectors: DataFrame, path: str, kind: str = "parquet") -> str:
    """(vec_id, vq) in a format; CSV has no arrays, so there a vector is its numbers with blanks between them."""
    if kind not in FORMATS:
        raise ValueError(f"unknown format {kind}")
    rows = vectors.select("vec_id", "vq")
    if kind == "csv":
        rows = rows.select("vec_id", F.concat_ws(" ", F.transform("vq", lambda x: x.cast("string"))).alias("vq"))
    rows.write.mode("overwrite").format(kind).save(path)
    return path


def read_vectors(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """What write_vectors() wrote, by a stated schema; a line that doesn't fit it fails the read."""
    if kind not in FORMATS:
        raise ValueError(f"unknown format {kind}")
    if kind == "csv":
        rows = spark.read.option("mode", "FAILFAST").schema("vec_id bigint, vq string").csv(path)
        return rows.select("vec_id", F.transform(F.split("vq", " "), lambda x: x.cast("bigint")).alias("vq"))
    reader = spark.read.schema(_SCHEMA)
    return (reader.option("mode", "FAILFAST") if kind == "json" else reader).format(kind).load(path)


def save_bucketed(df: DataFrame, name: str, key: str = "sig_key", parts: int = 64) -> DataFrame:
    """``df`` as a table bucketed and sorted by ``key``: joins of two such tables on it need no shuffle."""
    df.write.mode("overwrite").bucketBy(parts, key).sortBy(key).saveAsTable(name)
    return df.sparkSession.table(name)


class _Table(InputPartition):
    def __init__(self, files: list[str]):
        super().__init__(files)


class _Reader(DataSourceReader):
    """Rows of the directory below a path that Python can open, a partition a file."""

    def __init__(self, path: str):
        self.path = path

    def partitions(self) -> list[InputPartition]:
        from pathlib import Path

        files = sorted(str(p) for p in Path(self.path.removeprefix("file:")).glob("directory/table_id=*/shard=*/*.parquet"))
        return [_Table([f]) for f in files] or [_Table([])]

    def read(self, partition: InputPartition) -> Iterator:
        import re

        import pyarrow as pa
        import pyarrow.parquet as pq

        for f in partition.value:
            rows = pq.ParquetFile(f).read(["sig_key", "depth", "bucket_key", "n_full"])
            table = pa.array([int(re.search(r"table_id=(\d+)", f)[1])] * rows.num_rows, pa.int32())
            yield from rows.add_column(0, "table_id", table).to_batches()


class IndexSource(DataSource):
    """``spark.read.format("annindex").load(path)``: the directory of a stored index, where workers can open its files. On
    a cluster whose store only Spark reads, storage.load() is the way."""

    @classmethod
    def name(cls) -> str:
        return "annindex"

    def schema(self) -> str:
        return "table_id int, sig_key string, depth int, bucket_key string, n_full bigint"

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options["path"])


def register(spark: SparkSession) -> None:
    spark.dataSource.register(IndexSource)
