"""The worked examples as queries: signatures of two digits, pages of two vectors, few probes, over the embeddings."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from annlake.functions import keys
from annlake.operators import build, search

#: Fixed values of the examples: digits, vectors a page, probes of the first and of the second.
DEPTH, CAPACITY, SIX, THREE = 2, 2, 6, 3
_DIGIT = "(('0x' || substr({0}, {1}, 8))::BIGINT - 2147483648)"
_DIGITS = lambda c: f"{_DIGIT.format(c, 1)} || CASE WHEN length({c}) > 8 THEN ',' || {_DIGIT.format(c, 9)} ELSE '' END"


def _digits() -> F.Column:
    return F.array_join(F.transform(keys.decode(F.col("bucket_key")), lambda d: d.cast("string")), ",").alias("bucket")


def reads(lab, probes: int) -> DataFrame:
    """query_id, mode, bucket (its digits), first_rank, n_pages, n_vectors, least, id_sum of the buckets that the probes read."""
    x, out = lab, None
    for mode in ("fixed", "adaptive"):
        touched = search.touch(search.locate(x.directory, x.probes.where(F.col("probe_rank") <= probes), mode), search.bucket_pages(x.directory, x.capacity, mode))
        held = search.members(x.sigs, x.directory, mode).groupBy("table_id", "bucket_key").agg(F.count("*").alias("n_vectors"), F.min("vec_id").alias("least"), F.sum("vec_id").alias("id_sum"))
        rows = touched.join(held, ["table_id", "bucket_key"]).select("query_id", F.lit(mode).alias("mode"), _digits(), "first_rank", "n_pages", "n_vectors", "least", "id_sum")
        out = rows if out is None else out.unionByName(rows)
    return out


def reads_sql(oracle) -> str:
    return oracle.sql(f"""SELECT query_id, t.mode, {_DIGITS("t.bucket_key")} AS bucket, first_rank, n_pages, n_vectors, least, id_sum FROM touch@ t
JOIN (SELECT mode, table_id, bucket_key, count(*) AS n_vectors, min(vec_id) AS least, sum(vec_id)::BIGINT AS id_sum FROM held@ GROUP BY mode, table_id, bucket_key) h
  ON h.mode = t.mode AND h.table_id = t.table_id AND h.bucket_key = t.bucket_key WHERE t.mode <> 'prefix_any'""")


def buckets(lab) -> DataFrame:
    return build.items(lab.directory, lab.capacity).select(_digits(), "n_vectors", "n_pages")


def buckets_sql(oracle) -> str:
    return oracle.sql(f"SELECT {_DIGITS('bucket_key')} AS bucket, n_vectors, n_pages FROM bkt@")
