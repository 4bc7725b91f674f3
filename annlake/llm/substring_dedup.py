"""Substring dedup by content-defined chunking.

A gear hash rolls over the last 16 bytes; where it falls under a threshold a chunk ends, if the chunk has at least
``LOW`` bytes (``HIGH`` at most, and never inside a character). Cuts depend on the bytes around them only, so an
insertion moves the cuts near it and no others. Chunks are deduplicated by digest: an aggregation (combined on the map
side, so that a chunk in every document is a row a task) finds the digests that several documents hold and their first
document. Repeated chunks that follow each other in a document make an island. The passage that two texts share begins
somewhere in the chunk before the island and ends in the one after, so its length is known between two bounds: islands
of fewer than ``least_chars`` characters, or of fewer than ``min_chars`` with the chunks around them, are chance and left alone.
So a passage of ``min_chars`` is missed only if its two ends lose all but ``least_chars`` of it.

Digests are 64 bits: a passage needs several equal digests in a row, so a chance collision changes nothing.

Defined results: null and empty texts have no chunks; repeats within one document only are left alone; rows that
repeat a doc_id are one document, whose texts have islands of their own; a null doc_id counts as the largest id, and null
ids as one document; equal rows get equal results; the first document (smallest id) keeps its passages; empty tables give
no rows; further columns are kept by :func:`apply`.
Offsets are code points, ends exclusive.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh, order_id, row_id, slices, table, text_of
from .words import text_bytes

LOW, HIGH, MEAN_STEP = 16, 256, 24
#: A passage of 51 words has 240 characters at least, unless they are very short; islands under LEAST_CHARS are chance.
MIN_CHARS, LEAST_CHARS = 240, 88


def _gear() -> np.ndarray:
    return np.random.default_rng(1604).integers(0, 1 << 16, 256, dtype=np.uint16)


def cuts(raw: np.ndarray, offsets: np.ndarray) -> tuple[list[int], list[int]]:
    """(chunk ends of all texts, number of chunks by text)."""
    h = _gear()[raw]
    for width in (1, 2, 4, 8):  # doubles the window: 2, 4, 8, 16 bytes
        wider = h.copy()
        wider[width:] += h[:-width] << np.uint16(width)
        h = wider
    inner = (raw & 0xC0) == 0x80
    good = h < (1 << 16) // MEAN_STEP
    good[:-1] &= ~inner[1:]
    places = np.flatnonzero(good) + 1
    at = np.searchsorted(places, offsets)
    ends: list[int] = []
    counts: list[int] = []
    listed = places.tolist()
    for i, (begin, end) in enumerate(zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)):
        last, before = begin, len(ends)
        for c in (*listed[at[i] : at[i + 1]], end):
            while c - last > HIGH:
                last += HIGH
                while inner[last]:
                    last -= 1
                ends.append(last)
            if c - last >= LOW or (c == end and c > last):
                if c <= end:
                    ends.append(c)
                    last = c
        counts.append(len(ends) - before)
    return ends, counts


def _chunk(batches):
    for batch in batches:
        for part in slices(batch, "text"):
            raw, offsets = text_bytes(part.column(1))
            ends, counts = cuts(raw, offsets) if len(raw) else ([], [0] * part.num_rows)
            data = raw.tobytes()
            counts = np.array(counts, np.int64)
            first = np.r_[0, np.cumsum(counts)]
            doc = np.repeat(np.arange(part.num_rows), counts)
            ends_ = np.array(ends, np.int64)
            begins = np.r_[0, ends_[:-1]] if len(ends_) else ends_
            begins[first[:-1][counts > 0]] = offsets[:-1][counts > 0]
            digests = np.fromiter((xxhash.xxh3_64_intdigest(data[a:b]) for a, b in zip(begins.tolist(), ends, strict=True)), np.uint64, len(ends))
            chars = np.r_[0, np.cumsum((raw & 0xC0) != 0x80)]
            start, length = chars[begins] - chars[offsets[:-1]][doc], chars[ends_] - chars[begins]
            same = doc[1:] == doc[:-1]
            before, after = np.zeros_like(length), np.zeros_like(length)
            before[1:][same], after[:-1][same] = length[:-1][same], length[1:][same]
            at = (((start << 9 | length) << 9 | before) << 9) | after
            yield pa.RecordBatch.from_arrays(
                [pa.array(digests.view(np.int64)), *(part.column(i).take(pa.array(doc)) for i in (0, 2)), pa.array((np.arange(len(ends)) - first[:-1][doc]).astype(np.int32)), pa.array(at.astype(np.int64))],
                ["g", "did", "rid", "seq", "at"],
            )


def chunks(docs: DataFrame) -> DataFrame:
    """g (digest), did, rid, seq, at of every chunk. ``at`` packs its start and three lengths of at most ``HIGH``: its
    own, that of the chunk before it and that of the one after it."""
    texts = docs.select(order_id().alias("did"), F.col("text").cast("string").alias("text"), row_id().alias("rid"))
    return texts.mapInArrow(_chunk, "g bigint, did bigint, rid bigint, seq int, at bigint")


def _field(shift: int) -> Column:
    return F.shiftright("at", shift).bitwiseAND(F.lit(511)).cast("int")


def _islands(rows: DataFrame) -> DataFrame:
    """``rows`` with ``island``: chunks of a text that follow each other without a gap share one."""
    in_doc = Window.partitionBy("did", "rid").orderBy("start")
    begins = F.coalesce(F.lag("end").over(in_doc) != F.col("start"), F.lit(True)).cast("int")
    return rows.withColumn("begins", begins).withColumn("island", F.sum("begins").over(in_doc.rowsBetween(Window.unboundedPreceding, 0))).drop("begins")


def passages(rows: DataFrame, min_chars: int = MIN_CHARS, least_chars: int = LEAST_CHARS) -> DataFrame:
    """did, rid, start, end, first_did, passage (its first chunk) of the chunks that lie in repeated passages."""
    repeated = rows.groupBy("g").agg(F.min("did").alias("first_did"), F.max("did").alias("last_did")).where("first_did < last_did")
    found = rows.join(repeated.select("g", "first_did"), "g").select("did", "rid", "at", "first_did").distinct()
    start = F.shiftright("at", 27).cast("int")
    found = found.select("did", "rid", start.alias("start"), (start + _field(18)).alias("end"), (start - _field(9)).alias("from"), (start + _field(18) + _field(0)).alias("to"), "first_did")
    found = _islands(found)
    whole = Window.partitionBy("did", "rid", "island")
    found = found.withColumns({"chars": F.max("end").over(whole) - F.min("start").over(whole), "most": F.max("to").over(whole) - F.min("from").over(whole), "passage": F.min("start").over(whole)})
    return found.where((F.col("chars") >= least_chars) & (F.col("most") >= min_chars)).select("did", "rid", "start", "end", "first_did", "passage")


def repeats(docs: DataFrame, min_chars: int = MIN_CHARS, least_chars: int = LEAST_CHARS) -> DataFrame:
    """Per document and text: did, rid, n_chunks, n_passages, passage_chars (also held by other documents), dropped (spans that an
    earlier document holds), dropped_chars."""
    rows = table(chunks(docs), "chunks")
    found = table(passages(rows, min_chars, least_chars), "passages")
    key = ["did", "rid"]
    all_ = found.groupBy(*key).agg(F.count_distinct("passage").alias("n_passages"), F.sum(F.col("end") - F.col("start")).alias("passage_chars"))
    spans = _islands(found.where("first_did < did")).groupBy(*key, "island").agg(F.min("start").alias("start"), F.max("end").alias("end"))
    spans = spans.groupBy(*key).agg(F.array_sort(F.collect_list(F.struct("start", "end"))).alias("dropped"), F.sum(F.col("end") - F.col("start")).alias("dropped_chars"))
    n = rows.groupBy(*key).agg(F.max("seq").alias("seq"))
    out = n.join(all_, key, "left").join(spans, key, "left")
    return out.select(*key, (F.col("seq") + 1).cast("long").alias("n_chunks"), F.coalesce("n_passages", F.lit(0)).cast("long").alias("n_passages"), F.coalesce("passage_chars", F.lit(0)).cast("long").alias("passage_chars"), F.coalesce("dropped", F.expr("cast(array() as array<struct<start: int, end: int>>)")).alias("dropped"), F.coalesce("dropped_chars", F.lit(0)).cast("long").alias("dropped_chars"))


def apply(docs: DataFrame, min_chars: int = MIN_CHARS, least_chars: int = LEAST_CHARS, text_col: str = "kept_text") -> DataFrame:
    """``docs`` with the text that is left when passages which an earlier document holds are taken out."""
    did, rid, dropped = fresh(docs, "__did", "__rid", "__dropped")
    found = repeats(docs, min_chars, least_chars).where(F.size("dropped") > 0).select(F.col("did").alias(did), F.col("rid").alias(rid), F.col("dropped").alias(dropped))
    joined = docs.select("*", order_id().alias(did), row_id().alias(rid)).join(found, [did, rid], "left")
    text = text_of()
    before = F.concat(F.array(F.lit(0)), F.transform(dropped, lambda s: s["end"]))
    after = F.concat(F.transform(dropped, lambda s: s["start"]), F.array(F.length(text)))
    kept = F.array_join(F.zip_with(before, after, lambda a, b: F.substring(text, a + 1, b - a)), "")
    return joined.select(*[c for c in docs.columns if c != text_col], F.when(F.col(dropped).isNull(), text).otherwise(kept).alias(text_col))


def op4_substring_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = repeats(docs)
    spans = F.array_join(F.transform("dropped", lambda s: F.concat_ws(":", s["start"].cast("string"), s["end"].cast("string"))), ",")
    joined = docs.select("doc_id", order_id().alias("did"), row_id().alias("rid")).join(out, ["did", "rid"], "left")
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    return joined.select("doc_id", zero("n_chunks"), zero("n_passages"), zero("passage_chars"), zero("dropped_chars"), F.coalesce(spans, F.lit("")).alias("dropped_spans"), (F.coalesce("n_passages", F.lit(0)) > 0).alias("repeated"))
