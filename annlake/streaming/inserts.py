"""Streaming insertion and streaming features.

Vectors may come late and in any order: the index depends on counts only. Each micro-batch is hashed and appended as
a Parquet file per table and first digit, keyed by batch, so a batch that runs again after a failure replaces its own
files; the directory is what the bulk plans make of the stored signatures. Re-sent vectors are dropped by id.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from annlake.functions import keys
from annlake.operators import build, probe, search, signature
from annlake.operators.families import Family
from annlake.operators.search import Index, Params


def insert_stream(vectors: DataFrame, family: Family, params: Params, checkpoint: str, target: str) -> StreamingQuery:
    """Hashes a stream of (vec_id, vq) into ``target`` with trigger availableNow."""

    def batch(df: DataFrame, number: int) -> None:
        once = df.dropDuplicates(["vec_id"])
        signature.sign(once, family, params.lane).write.mode("overwrite").parquet(f"{target}/signatures/batch={number}")
        once.write.mode("overwrite").parquet(f"{target}/vectors/batch={number}")

    return vectors.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def current(spark: SparkSession, family: Family, params: Params, target: str) -> Index:
    """The index over all that has come; a vector sent in several batches counts once (the first batch)."""

    def first(df: DataFrame, key: list[str]) -> DataFrame:
        cols = [c for c in df.columns if c not in ("batch", *key)]
        return df.groupBy(*key).agg(*[F.min_by(c, "batch").alias(c) for c in cols])

    sigs = first(spark.read.parquet(f"{target}/signatures"), ["table_id", "vec_id"]).select("table_id", "vec_id", "sig", "resid", "sig_key")
    vectors = first(spark.read.parquet(f"{target}/vectors"), ["vec_id"])
    return Index(params, family, vectors, sigs, build.STRATEGIES[params.strategy](sigs, params.depth, params.capacity))


TYPES = ("click", "view", "purchase")


def features(events: DataFrame, window: str = "1 day", slide: str | None = None, late: str = "1 hour") -> DataFrame:
    """Per user and window: events, distinct types, mean value. Windows later than the watermark are dropped; ``ts`` is
    cast, as a watermark needs a time zone."""
    rows = events.select("user_id", F.col("ts").cast("timestamp").alias("ts"), "event_type", "value")
    rows = rows.withWatermark("ts", late) if events.isStreaming else rows
    span = F.window("ts", window, slide) if slide else F.window("ts", window)
    return rows.groupBy("user_id", span.alias("w")).agg(F.count("*").alias("n"), F.approx_count_distinct("event_type").alias("types"), F.avg("value").alias("mean_value")).select("user_id", F.col("w.start").alias("start"), "n", "types", "mean_value")


def sessions(events: DataFrame, gap: str = "30 minutes", late: str = "1 hour") -> DataFrame:
    rows = events.select("user_id", F.col("ts").cast("timestamp").alias("ts"), "value")
    rows = rows.withWatermark("ts", late) if events.isStreaming else rows
    return rows.groupBy("user_id", F.session_window("ts", gap).alias("w")).agg(F.count("*").alias("n")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "n")


def once(vectors: DataFrame, late: str = "1 hour") -> DataFrame:
    """A stream of (vec_id, vq, ts) without vectors that are sent again within the watermark."""
    return vectors.withWatermark("ts", late).dropDuplicatesWithinWatermark(["vec_id"])


def locate_stream(queries: DataFrame, index: Index, probes: int, sequence: str = "template") -> DataFrame:
    """A stream of queries (query_id, vq) against a standing index: query_id, table_id, probe_rank, bucket_key of the
    buckets that the probes meet, by a join of the stream with the directory."""
    sigs = search.query_signatures(index, queries)
    frame = probe.sequence(sigs, probes, index.family.w, index.params.depth, sequence)
    return search.locate(index.directory, frame)


def joined_events(left: DataFrame, right: DataFrame, within: str = "6 hours", late: str = "1 day") -> DataFrame:
    """Pairs of events of one user, the second at most ``within`` after the first: a join of two streams, whose state is cut by the
    watermarks."""
    a = left.select(F.col("event_id").alias("id_a"), F.col("user_id").alias("user_a"), F.col("ts").cast("timestamp").alias("ts_a")).withWatermark("ts_a", late)
    b = right.select(F.col("event_id").alias("id_b"), F.col("user_id").alias("user_b"), F.col("ts").cast("timestamp").alias("ts_b")).withWatermark("ts_b", late)
    near = (F.col("user_a") == F.col("user_b")) & (F.col("ts_b") > F.col("ts_a")) & (F.col("ts_b") <= F.col("ts_a") + F.expr(f"INTERVAL {within}"))
    return a.join(b, near).select("id_a", "id_b")


_BUCKET = "table_id int, prefix string, vec_ids array<bigint>, n bigint"


def _grow(key, batches, state):
    """Vectors of one table and prefix so far; a vector that comes again changes nothing."""
    import pandas as pd

    held = set(state.get[0]) if state.exists else set()
    for batch in batches:
        held |= set(batch["vec_id"].tolist())
    state.update((sorted(held),))
    yield pd.DataFrame({"table_id": [key[0]], "prefix": [key[1]], "vec_ids": [sorted(held)], "n": [len(held)]})


def live_buckets(sigs: DataFrame, digits: int) -> DataFrame:
    """Live contents of the prefixes of ``digits`` digits of a stream of signatures, kept as state by table and prefix: a row
    for each prefix that a batch changes, in update mode. Vectors may come late, in any order and again."""
    rows = sigs.select("table_id", keys.prefix(F.col("sig_key"), digits).alias("prefix"), "vec_id")
    return rows.groupBy("table_id", "prefix").applyInPandasWithState(_grow, _BUCKET, "vec_ids array<bigint>", "update", "NoTimeout")
