"""Benchmark decontamination: a prefix-filtered set join of item windows against documents.

An item's windows (``window`` consecutive words, or all words of a shorter item) consist of shingles of up to five
words. A document holds a window only if it holds the window's rarest shingle, so that one is the only token of the
window which joins (the necessary prefix at containment 1). Rarity is counted over all documents. Positional and
length bounds then fix the only place where the window can lie, and its words are compared one by one.

Documents are scanned twice by vectorised hashing; what leaves the scan are only positions whose shingle passes a
bitmap of fixed size (2^``bits`` bits, the only thing that is broadcast), so the join's input follows the matches and
not the corpus.

Defined results: null texts have no words, so no windows and no hits; items without words give no windows; a null
item_id is ignored; equal rows get equal results; empty tables give no rows; further columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh, order_id, row_id, slices, table
from .words import Words

SHINGLE = 5
_WINDOWS = "item_id string, seq int, words array<string>, offs array<int>, hashes array<bigint>, size int"
_PAGE = 32768


def _item_windows(window: int):
    def run(batches):
        for batch in batches:
            rows = {k: [] for k in ("item_id", "seq", "words", "offs", "hashes", "size")}
            words = Words(batch.column(1))
            hashes = {k: words.shingles(k)[0].view(np.int64) for k in range(1, SHINGLE + 1)}
            for i, item in enumerate(batch.column(0).to_pylist()):
                a, b = int(words.first[i]), int(words.first[i + 1])
                length = min(window, b - a)
                for seq, s in enumerate(range(a, b - length + 1) if length else ()):
                    k = min(SHINGLE, length)
                    offs = list(range(length - k + 1))
                    for name, v in zip(rows, (item, seq, words.text(s, s + length), offs, [int(hashes[k][s + o]) for o in offs], k), strict=True):
                        rows[name].append(v)
            yield pa.RecordBatch.from_arrays(
                [pa.array(rows["item_id"], pa.string()), pa.array(rows["seq"], pa.int32()), pa.array(rows["words"], pa.list_(pa.string())), pa.array(rows["offs"], pa.list_(pa.int32())), pa.array(rows["hashes"], pa.list_(pa.int64())), pa.array(rows["size"], pa.int32())], list(rows)
            )

    return run


def item_windows(benchmark: DataFrame, window: int = 10) -> DataFrame:
    items = benchmark.select(F.col("item_id").cast("string").alias("item_id"), F.col("text").cast("string").alias("text")).where("item_id is not null")
    return items.mapInArrow(_item_windows(window), _WINDOWS)


def _bitmap(hashes: DataFrame, bits: int) -> np.ndarray:
    """A filter of 2^bits bits over column ``h``, made in bounded pieces on the executors."""
    bucket = F.shiftrightunsigned("h", 64 - bits)
    pieces = hashes.groupBy((bucket / F.lit(_PAGE)).cast("long").alias("page")).agg(F.bitmap_construct_agg(bucket % F.lit(_PAGE)).alias("bitmap"))
    out = np.zeros((1 << bits) // 8, np.uint8)
    for row in pieces.collect():  # at most 2^bits / 32768 rows
        piece = np.frombuffer(bytes(row["bitmap"]), np.uint8)
        out[row["page"] * (_PAGE // 8) : row["page"] * (_PAGE // 8) + len(piece)] = piece[: _PAGE // 8]
    return out


def _passing(hashes: np.ndarray, bitmap: np.ndarray, bits: int) -> np.ndarray:
    bucket = (hashes >> np.uint64(64 - bits)).astype(np.int64)
    return (bitmap[bucket >> 3] >> (bucket & 7).astype(np.uint8)) & 1 == 1


def _count(bitmap, bits, sizes):
    def run(batches):
        for batch in batches:
            for part in slices(batch, "text"):
                words, found = Words(part.column(0)), []
                for k in sizes:
                    h, ok = words.shingles(k)
                    found.append(h[ok][_passing(h[ok], bitmap.value, bits)])
                keys, n = np.unique(np.concatenate(found), return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(keys.view(np.int64)), pa.array(n.astype(np.int64))], ["h", "n"])

    return run


def _scan(bitmap, bits, sizes, reach):
    hit = pa.struct([("h", pa.int64()), ("pos", pa.int32()), ("lead", pa.int32()), ("near", pa.list_(pa.string()))])

    def run(batches):
        for batch in batches:
            for part in slices(batch, "text"):
                words = Words(part.column(2))
                doc = np.repeat(np.arange(part.num_rows), np.diff(words.first))
                hits: dict[int, list] = {}
                for k in sizes:
                    h, ok = words.shingles(k)
                    for p in np.flatnonzero(ok & _passing(h, bitmap.value, bits)):
                        d = int(doc[p])
                        a, b = int(words.first[d]), int(words.first[d + 1])
                        left = max(a, int(p) - reach)
                        hits.setdefault(d, []).append({"h": int(h[p].view(np.int64)), "pos": int(p) - a, "lead": int(p) - left, "near": words.text(left, min(b, int(p) + reach))})
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(np.diff(words.first).astype(np.int64)), pa.array([hits.get(i, []) for i in range(part.num_rows)], pa.list_(hit))], ["did", "rid", "n_words", "hits"])

    return run


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = 10, bits: int = 27) -> DataFrame:
    """Per row of ``docs``: did, rid, n_words, n_hit, items (sorted strings)."""
    if not 3 <= window or not 15 <= bits <= 30:
        raise ValueError("window must be at least 3, bits 15 to 30")
    sc = docs.sparkSession.sparkContext
    windows = table(item_windows(benchmark, window), "windows")
    grams = windows.select("item_id", "seq", "size", F.explode(F.arrays_zip("offs", "hashes")).alias("g"))
    grams = grams.select("item_id", "seq", F.col("g.offs").alias("off"), F.col("g.hashes").alias("h"))
    sizes = sorted(r[0] for r in windows.select("size").distinct().collect())  # 1 to 5 at most
    texts = docs.select(order_id().alias("did"), row_id().alias("rid"), F.col("text").cast("string").alias("text"))
    # Pass 1: how often every shingle of a window occurs in the documents.
    every = sc.broadcast(_bitmap(grams.select("h"), bits))
    counts = texts.select("text").mapInArrow(_count(every, bits, sizes), "h bigint, n bigint").groupBy("h").agg(F.sum("n").alias("n"))
    ranked = grams.join(counts, "h", "left").groupBy("item_id", "seq").agg(F.min(F.struct(F.coalesce("n", F.lit(0)).alias("n"), "off", "h")).alias("p"))
    prefix = windows.select("item_id", "seq", "words").join(ranked, ["item_id", "seq"])
    prefix = table(prefix.select("item_id", "words", F.col("p.off").alias("off"), F.col("p.h").alias("h")), "prefix")
    # Pass 2: positions of the rarest shingles only.
    rare = sc.broadcast(_bitmap(prefix.select("h"), bits))
    scanned = table(texts.mapInArrow(_scan(rare, bits, sizes, window), "did bigint, rid bigint, n_words bigint, hits array<struct<h bigint, pos int, lead int, near array<string>>>"), "scanned")
    seen = scanned.where(F.size("hits") > 0).select("did", "rid", "n_words", F.explode("hits").alias("c")).distinct()
    seen = seen.select("did", "rid", "n_words", "c.*").join(prefix, "h")
    start, length = F.col("pos") - F.col("off"), F.size("words")
    fits = (start >= 0) & (start + length <= F.col("n_words")) & (F.col("lead") >= F.col("off"))
    same = F.slice("near", F.col("lead") - F.col("off") + 1, length) == F.col("words")
    found = seen.where(fits).where(same).select("did", "rid", start.alias("start"), length.alias("length"), "item_id")
    spans = F.transform(F.collect_set(F.struct("start", "length")), lambda s: F.sequence(s["start"], s["start"] + s["length"] - 1))
    per_doc = found.groupBy("did", "rid").agg(F.size(F.array_distinct(F.flatten(spans))).cast("long").alias("n_hit"), F.array_sort(F.collect_set("item_id")).alias("items"))
    return scanned.select("did", "rid", "n_words").distinct().join(per_doc, ["did", "rid"], "left").select("did", "rid", "n_words", F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"), F.coalesce("items", F.array().cast("array<string>")).alias("items"))


def clean(docs: DataFrame, benchmark: DataFrame, window: int = 10) -> DataFrame:
    """The documents that hold no window."""
    did, rid = fresh(docs, "__did", "__rid")
    bad = contamination(docs, benchmark, window).where("n_hit > 0").select(F.col("did").alias(did), F.col("rid").alias(rid))
    keyed = docs.select("*", order_id().alias(did), row_id().alias(rid))
    return keyed.join(bad, [did, rid], "left_anti").select(*docs.columns)


def op5_decontaminate(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    bench = spark.read.parquet(f"{sf_dir}/benchmark.parquet").select("item_id", "text")
    out = contamination(docs, bench)
    ids = docs.select("doc_id", order_id().alias("did"), row_id().alias("rid"))
    items = F.size("items").cast("long")
    return ids.join(out, ["did", "rid"]).select("doc_id", "n_words", "n_hit", items.alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"))


ORACLE = r"""
WITH low AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                    '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id::VARCHAR AS item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'),
                    '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark WHERE item_id IS NOT NULL),
bw AS (SELECT item_id, least(10, len(w)) AS m, unnest(range(1, len(w) - least(10, len(w)) + 2)) AS s, w FROM b WHERE len(w) > 0),
win AS (SELECT DISTINCT item_id, m, array_to_string(list_slice(w, s, s + m - 1), ' ') AS k FROM bw),
sizes AS (SELECT DISTINCT m FROM win),
dw AS (SELECT doc_id, m, unnest(range(1, len(w) - m + 2)) AS s, w FROM low, sizes WHERE len(w) >= m),
dk AS (SELECT doc_id, m, s, array_to_string(list_slice(w, s, s + m - 1), ' ') AS k FROM dw),
hit AS (SELECT doc_id, item_id, s, win.m FROM dk JOIN win ON dk.m = win.m AND dk.k = win.k),
covered AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + m)) AS p FROM hit) GROUP BY doc_id),
items AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id, ',' ORDER BY item_id) AS ids FROM hit GROUP BY doc_id)
SELECT low.doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM low LEFT JOIN covered USING (doc_id) LEFT JOIN items USING (doc_id)
"""
