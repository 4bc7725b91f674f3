"""Line dedup (native): only DataFrame functions.

Every line of at least ``min_chars`` characters becomes a narrow row (128-bit key hash, document, position). Rows are
range-partitioned by hash and sorted by hash, document and position, so that one streaming window per partition names
the first document of each key. Keys that hold very many rows never meet in a partition: they are found beforehand by
a pre-aggregation that combines on the map side, at most ``max_hot`` of them (so that the broadcast is bounded), and
their rows are decided where they are. What comes back is, per document, its keep bitmap in run-length form: arrays
of (start, length) of kept lines; texts are not moved until they are asked for.

Defined results: a null or empty text is one empty line and stays; a key's lines within one document stay or go
together; a null doc_id counts as the largest id and null ids as one document; rows that repeat a doc_id belong to
one document; empty tables give no rows; further columns are ignored, or kept by :func:`apply`.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import BLANKS, ascii_lower, fresh, order_id, row_id, table, text_of


def _lines() -> Column:
    return F.split(text_of(), "\n", -1)


def line_rows(docs: DataFrame, min_chars: int = 10) -> DataFrame:
    rows = docs.select(order_id().alias("did"), row_id().alias("rid"), F.posexplode(_lines()).alias("pos", "line"))
    rows = rows.select("did", "rid", "pos", F.btrim("line", F.lit(BLANKS)).alias("core")).where(F.length("core") >= min_chars)
    rows = rows.select("did", "rid", "pos", ascii_lower(F.col("core")).alias("key"))
    return rows.select(F.xxhash64("key").alias("h1"), F.xxhash64(F.lit("second"), "key").alias("h2"), "did", "rid", "pos")


def hot_keys(rows: DataFrame, hot_rows: int, max_hot: int) -> DataFrame:
    """The keys with most rows and their first documents; every other key has under ``hot_rows`` rows or under
    1/max_hot of all."""
    counts = rows.groupBy("h1", "h2").agg(F.count("*").alias("n"), F.min("did").alias("first_hot"))
    return counts.where(F.col("n") >= hot_rows).orderBy(F.desc("n"), "h1", "h2").limit(max_hot).select("h1", "h2", "first_hot")


def keep_runs(docs: DataFrame, min_chars: int = 10, hot_rows: int = 1000, max_hot: int = 1 << 16) -> DataFrame:
    """did, rid, n_dropped, kept: array<struct<start, length>> for the documents that lose lines."""
    rows = table(line_rows(docs, min_chars), "lines")
    hot = F.broadcast(hot_keys(rows, hot_rows, max_hot))
    tagged = rows.join(hot, ["h1", "h2"], "left")
    order = Window.partitionBy("h1", "h2").orderBy("did", "rid", "pos").rowsBetween(Window.unboundedPreceding, 0)
    cold = tagged.where("first_hot is null").select("h1", "h2", "did", "rid", "pos").repartitionByRange("h1", "h2").sortWithinPartitions("h1", "h2", "did", "rid", "pos")
    cold = cold.withColumn("head", F.first("did").over(order)).where("did <> head")
    dropped = cold.select("did", "rid", "pos").unionByName(tagged.where("did <> first_hot").select("did", "rid", "pos"))
    dropped = dropped.groupBy("did", "rid").agg(F.array_sort(F.collect_set("pos")).alias("gone"))
    # Between two dropped lines, and after the last, lies a run of kept ones (possibly empty).
    before = F.concat(F.array(F.lit(-1)), F.col("gone"))
    after = F.concat(F.col("gone"), F.array(F.lit(2**31 - 1)))
    runs = F.zip_with(before, after, lambda a, b: F.struct((a + 1).alias("start"), (b - a - 1).alias("length")))
    return dropped.select("did", "rid", F.size("gone").cast("long").alias("n_dropped"), F.filter(runs, lambda r: r["length"] > 0).alias("kept"))


def apply(docs: DataFrame, min_chars: int = 10, text_col: str = "kept_text") -> DataFrame:
    """``docs`` with n_lines, n_dropped and the kept text. A document whose lines all go keeps an empty text."""
    did, rid, gone, runs_ = fresh(docs, "__did", "__rid", "__n_dropped", "__runs")
    runs = keep_runs(docs, min_chars).withColumnsRenamed({"did": did, "rid": rid, "n_dropped": gone, "kept": runs_})
    joined = docs.select("*", order_id().alias(did), row_id().alias(rid)).join(runs, [did, rid], "left")
    pieces = F.flatten(F.transform(runs_, lambda r: F.slice(_lines(), r["start"] + 1, r["length"])))
    kept = F.when(F.col(runs_).isNull(), text_of()).otherwise(F.array_join(pieces, "\n"))
    return joined.select(*[c for c in docs.columns if c not in ("n_lines", "n_dropped", text_col)], F.size(_lines()).cast("long").alias("n_lines"), F.coalesce(gone, F.lit(0)).cast("long").alias("n_dropped"), kept.alias(text_col))


def op1_line_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = apply(docs)
    return out.select("doc_id", "n_lines", "n_dropped", F.sha2("kept_text", 256).alias("kept_sha256"))


ORACLE = r"""
WITH d AS (SELECT doc_id, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
l AS (SELECT doc_id, unnest(ls) AS line, unnest(range(len(ls))) AS pos FROM d),
k AS (SELECT *, translate(trim(line, ' ' || chr(9) || chr(10) || chr(11) || chr(12) || chr(13)),
                          'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS key FROM l),
f AS (SELECT key, min(doc_id) AS head FROM k WHERE length(key) >= 10 GROUP BY key),
m AS (SELECT k.*, f.head IS NOT NULL AND f.head <> k.doc_id AS gone FROM k LEFT JOIN f ON k.key = f.key)
SELECT doc_id, count(*)::BIGINT AS n_lines, (count(*) FILTER (WHERE gone))::BIGINT AS n_dropped,
       sha256(coalesce(string_agg(line, chr(10) ORDER BY pos) FILTER (WHERE NOT gone), '')) AS kept_sha256
FROM m GROUP BY doc_id
"""
