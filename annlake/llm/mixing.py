"""Mixing sources to target weights by Sainte-Laguë apportionment.

Targets: sources share ``total`` words by weight; a target stops at ``epochs`` times its source's size and the excess
is shared again by weight, round by round, until no source is above. Quotas: the total is cut into equal blocks of
``block`` words; block after block goes to the highest quotient target / (2 taken + 1). Blocks are of one word unless asked
otherwise, as a source with a target under half a block gets none. A source's blocks are apportioned between its shards
likewise. Most seats of a party are certain, as its count lies near its share; only the quotients that may go either way are listed
and ranked, so small blocks cost no more than large ones.
Selection: a shard's documents stand in a seeded order; its quota takes blocks from this stream, which repeats up to
``epochs`` times; a document's ``taken`` is what the blocks cover of it.

Nothing is ranked in one task: ranks are places in a range-partitioned order, of which the driver sees a count for each
partition; levels and sums are aggregates. So the number of sources and the share of one source are free.

Defined results: a null text has size 0; the null source comes last; sources of size 0 get target 0; repeated rows
are separate documents; an empty table gives no rows; further columns are kept out of the result. Two rows alike in
every used column are interchangeable. Reruns agree, as the order is a digest of the seed and the doc_id (for a null one, of the
text).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import fresh, table

WEIGHTS = (3, 1, 2)


def word_count() -> Column:
    return F.regexp_count(F.coalesce("text", F.lit("")), F.lit(r"[^\x20\x09-\x0D]+")).cast("long")


def seeded(seed: int) -> Column:
    """The documents' order: a digest of the seed and the doc_id."""
    name = F.coalesce(F.col("doc_id").cast("string"), F.concat(F.lit("null:"), F.md5(F.coalesce("text", F.lit("")))))
    return F.md5(F.concat(F.lit(f"{seed}:"), name))


def sizes(docs: DataFrame, seed: int) -> DataFrame:
    return docs.select("doc_id", F.col("source").alias("src"), word_count().alias("size"), seeded(seed).alias("ord"))


def ranked(rows: DataFrame, *order: Column) -> DataFrame:
    """``rows`` with ``rank``, their place from 0 on in the given order. Range partitions are sorted one by one; a
    row's place is that in its partition, after all rows of those before."""
    spark = rows.sparkSession
    placed = rows.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__id", F.monotonically_increasing_id())
    placed = table(placed, "ranked")
    part, at = F.shiftright("__id", 33), F.col("__id").bitwiseAND(F.lit((1 << 33) - 1))
    counts = sorted((r["part"], r["n"]) for r in placed.groupBy(part.alias("part")).agg(F.count("*").alias("n")).collect())  # a row a partition
    before, total = [], 0
    for p, n in counts:
        before.append((p, total))
        total += n
    offsets = spark.createDataFrame(before, "__part bigint, __before bigint")
    return placed.join(F.broadcast(offsets), part == F.col("__part")).withColumn("rank", at + F.col("__before")).drop("__id", "__part", "__before")


def targets(sized: DataFrame, share: tuple[int, int] = (3, 2), epochs: int = 2, weights: tuple[int, ...] = WEIGHTS) -> DataFrame:
    """Per source: src, no, source_size, target, n_docs."""
    totals = sized.groupBy("src").agg(F.sum("size").alias("source_size"), F.count("*").alias("n_docs"))
    t = ranked(totals, F.col("src").isNull(), F.col("src")).withColumnRenamed("rank", "no")
    weight = F.element_at(F.array(*map(F.lit, weights)), (F.col("no") % len(weights) + 1).cast("int")).cast("long")
    t = table(t.withColumns({"weight": weight, "cap": F.col("source_size") * epochs}), "sources")
    whole = t.agg(F.sum("source_size").alias("size")).first()["size"] or 0
    left, open_weight, before = whole * share[0], None, -1
    is_full = F.lit(False)
    big = lambda c: c.cast("decimal(38,0)")
    while True:  # in each round the sources that an even share would overfill stop at their caps
        full = t.agg(F.coalesce(F.sum(F.when(is_full, F.col("cap"))), F.lit(0)).alias("cap"), F.count_if(is_full).alias("n"), F.coalesce(F.sum(F.when(~is_full, F.col("weight"))), F.lit(0)).alias("weight")).first()
        left, open_weight = whole * share[0] - full["cap"] * share[1], full["weight"]
        if full["n"] == before or not open_weight:
            break
        before = full["n"]
        is_full = big(F.col("cap")) * F.lit(open_weight * share[1]).cast("decimal(20,0)") <= big(F.col("weight")) * F.lit(str(left)).cast("decimal(20,0)")
    even = (F.col("weight") * F.lit(left).cast("long")).cast("double") / F.lit(float(max(1, open_weight * share[1])))
    target = F.when(is_full | F.lit(not open_weight), F.col("cap").cast("double")).otherwise(even)
    return t.select("src", "no", "source_size", "n_docs", target.alias("target"))


def quotas(parties: DataFrame, group: list[str], key: str, claim: str, blocks: str, cap: str, block: str) -> DataFrame:
    """Sainte-Laguë: in each group, ``blocks`` blocks go to the highest quotients claim / (2k + 1), k below what the
    party holds (cap / block, rounded up). Adds ``seats``.

    With n parties, rounding moves the sum of their counts by n / 2 at most, so without caps each count is its share of
    ``blocks`` -+ n / 2, rounded; where a cap stops a party the others' counts grow, by n / 2 at most. So a list of a few
    quotients a party decides, and the outcome is that of ranking all."""
    by = group or ["__all"]
    parties_ = parties if group else parties.withColumn("__all", F.lit(0))
    most = F.least(F.ceil(F.col(cap) / F.col(block)), F.col(blocks)).cast("long")
    some = parties_.where(most > 0).select(*by, key, claim, blocks, most.alias("__most"))
    sums = some.groupBy(*by).agg((F.count("*") / 2).alias("__half"), F.sum(F.col(claim).cast("double")).alias("__claims"))
    some = some.join(sums, by).withColumn("__part", F.coalesce(F.try_divide(F.col(claim).cast("double"), "__claims"), F.lit(0.0)))
    least = F.floor(F.col("__part") * (F.col(blocks) - F.col("__half")) + 0.5) - 2
    free = F.floor(F.col("__part") * (F.col(blocks) + F.col("__half")) + 0.5) + 2
    some = table(some.withColumns({"__low": F.least(F.greatest(F.lit(0), least), F.col("__most")).cast("long"), "__free": free}), "parties")
    state = some.groupBy(*by).agg(F.max(F.col("__free") > F.col("__most")).alias("__stopped"), F.sum("__low").alias("__lows"))
    some = some.join(state, by)
    high = F.when(F.col("__stopped"), F.floor(F.col("__part") * F.col(blocks) + F.col("__half")) + 3).otherwise(F.col("__free"))
    some = some.withColumns({"__high": F.least(F.greatest(high, F.col("__low")), F.col("__most")).cast("long"), "__open": F.col(blocks) - F.col("__lows")})
    rows = some.where(F.col("__high") > F.col("__low")).select(*by, key, claim, "__open", F.explode(F.sequence(F.col("__low"), F.col("__high") - 1)).alias("k"))
    rows = ranked(rows, *map(F.col, by), F.desc(F.col(claim).cast("double") / (F.col("k") * 2 + 1)), F.col(key), F.col("k"))
    first = rows.groupBy(*by).agg(F.min("rank").alias("__first"))
    won = rows.join(first, by).where(F.col("rank") - F.col("__first") < F.col("__open")).groupBy(*by, key).agg(F.count("*").alias("__won"))
    seats = some.select(*by, key, "__low").join(won, [*by, key], "left").select(*by, key, (F.col("__low") + F.coalesce("__won", F.lit(0))).alias("seats"))
    return parties_.join(seats, [*by, key], "left").withColumn("seats", F.coalesce("seats", F.lit(0))).select(*parties.columns, "seats")


def mix(docs: DataFrame, share=(3, 2), epochs: int = 2, weights=WEIGHTS, block: int = 1, shard_docs: int = 2048, seed: int = 42) -> DataFrame:
    """Per document: doc_id, ord, src, size, source_size, target, taken. A source has a shard for each ``shard_docs``
    documents, but one for each 512 words of its quota at most, so that quotas are shared out smoothly."""
    sized = table(sizes(docs, seed), "sizes")
    t = table(targets(sized, share, epochs, weights), "targets")
    whole = t.agg(F.coalesce(F.sum("source_size"), F.lit(0)).alias("words")).first()["words"]
    blocks = F.round(F.lit(float(min(whole * share[0] / share[1], whole * epochs) / block))).cast("long")
    t = t.withColumns({"cap": F.col("source_size") * epochs, "block": F.lit(block).cast("long"), "blocks": blocks})
    t = quotas(t, [], "no", "target", "blocks", "cap", "block")
    by_docs, by_words = F.floor(F.col("n_docs") / shard_docs) + 1, F.greatest(F.lit(1), F.floor(F.col("seats") * block / 512))
    t = table(t.select("src", "no", "source_size", "target", "block", F.col("seats").alias("source_seats"), F.least(by_docs, by_words).cast("long").alias("n_shards")), "quotas")
    shard = F.conv(F.substring("ord", 1, 8), 16, 10).cast("long") % F.col("n_shards")
    placed = sized.join(t.withColumnRenamed("src", "__s"), F.col("src").eqNullSafe(F.col("__s"))).drop("__s").withColumn("shard", shard)
    per_shard = placed.groupBy("no", "shard").agg(F.sum("size").alias("shard_size"), F.max("source_seats").alias("source_seats"), F.max("block").alias("block"))
    per_shard = table(per_shard.withColumn("shard_cap", F.col("shard_size") * epochs), "shards")
    per_shard = quotas(per_shard, ["no"], "shard", "shard_size", "source_seats", "shard_cap", "block")
    per_shard = per_shard.select("no", "shard", "shard_size", F.least(F.col("seats") * F.col("block"), F.col("shard_cap")).alias("shard_take"))
    stream = Window.partitionBy("no", "shard").orderBy("ord", "doc_id", "size")
    d = placed.join(per_shard, ["no", "shard"]).withColumn("end", F.sum("size").over(stream.rowsBetween(Window.unboundedPreceding, 0)))
    passes = F.floor(F.col("shard_take") / F.greatest(F.col("shard_size"), F.lit(1))).cast("long")
    rest = F.col("shard_take") - passes * F.col("shard_size")
    part = F.greatest(F.lit(0), F.least(F.col("size"), rest - (F.col("end") - F.col("size"))))
    return d.select("doc_id", "ord", "src", "size", "source_size", "target", (passes * F.col("size") + part).cast("long").alias("taken"))


def apply(docs: DataFrame, seed: int = 42, **options) -> DataFrame:
    """``docs`` with size, source_size, target and taken. Rows that share doc_id, source and size are told apart by
    nothing that the mix uses, so each takes an even part of their sum, rounded to the nearest word."""
    mixed = mix(docs, seed=seed, **options).groupBy("ord", "src", "size").agg(F.first("source_size").alias("source_size"), F.first("target").alias("target"), (F.sum("taken") / F.count("*")).alias("taken"))
    names = fresh(docs, *(f"__{c}" for c in mixed.columns), "__words", "__key")
    ord_, src, size, source_size, target, taken, words, key = names
    keyed = docs.withColumns({words: word_count(), key: seeded(seed)})
    same = (F.col(key) == F.col(ord_)) & F.col("source").eqNullSafe(F.col(src)) & (F.col(words) == F.col(size))
    out = keyed.join(mixed.toDF(*names[:6]), same)
    added = {"size": F.col(size), "source_size": F.col(source_size), "target": F.col(target), "taken": F.round(taken).cast("long")}
    return out.select(*[c for c in docs.columns if c not in added], *[v.alias(k) for k, v in added.items()])


def op8_mixing(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "source", "text")
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken")


#: By plain rankings of all quotients and a recursive sharing of the excess.
ORACLE = r"""
WITH RECURSIVE sized AS (SELECT doc_id, source AS src, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
                      md5('42:' || coalesce(doc_id::VARCHAR, 'null:' || md5(coalesce(text, '')))) AS ord FROM documents),
totals AS (SELECT src, sum(size)::BIGINT AS source_size, count(*) AS n_docs FROM sized GROUP BY src),
numbered AS (SELECT *, row_number() OVER (ORDER BY src IS NULL, src) - 1 AS no FROM totals),
weighed AS (SELECT *, [3, 1, 2][(no % 3 + 1)::INT]::BIGINT AS weight, source_size * 2 AS cap,
                   (sum(source_size) OVER ())::BIGINT * 3 AS total FROM numbered),
levels AS (SELECT 0 AS turn, -1::BIGINT AS n_full, max(total)::BIGINT AS rest, sum(weight)::BIGINT AS open FROM weighed
           UNION ALL
           SELECT turn + 1, count(*) FILTER (WHERE cap * open * 2 <= rest * weight),
                  (max(total) - 2 * coalesce(sum(cap) FILTER (WHERE cap * open * 2 <= rest * weight), 0))::BIGINT,
                  coalesce(sum(weight) FILTER (WHERE cap * open * 2 > rest * weight), 0)::BIGINT
           FROM levels, weighed WHERE turn < 100 AND open > 0 GROUP BY turn, n_full
           HAVING count(*) FILTER (WHERE cap * open * 2 <= rest * weight) > n_full),
level AS (SELECT rest, open FROM levels ORDER BY turn DESC LIMIT 1),
t AS (SELECT src, no, source_size, n_docs, cap,
             CASE WHEN open = 0 OR cap * open * 2 <= rest * weight THEN cap::DOUBLE ELSE (weight * rest)::DOUBLE / (open * 2)::DOUBLE END AS target
      FROM weighed, level),
c AS (SELECT *, round(sum(source_size) OVER () * 1.5::DOUBLE)::BIGINT AS blocks FROM t),
cand AS (SELECT no, blocks, target, unnest(range(least(cap, blocks)::BIGINT)) AS k FROM c),
won AS (SELECT no, row_number() OVER (ORDER BY target / (k * 2 + 1) DESC, no, k) AS r, blocks FROM cand),
seats AS (SELECT no, count(*) AS words FROM won WHERE r <= blocks GROUP BY no),
s AS (SELECT c.*, coalesce(words, 0) AS words, least(n_docs // 2048 + 1, greatest(1, coalesce(words, 0) // 512)) AS n_shards FROM c LEFT JOIN seats USING (no)),
placed AS (SELECT d.doc_id, d.size, d.ord, s.no, s.source_size, s.target, s.words,
                  ('0x' || substr(ord, 1, 8))::BIGINT % s.n_shards AS shard
           FROM sized d JOIN s ON d.src IS NOT DISTINCT FROM s.src),
sh AS (SELECT no, shard, sum(size)::BIGINT AS shard_size, max(words) AS words FROM placed GROUP BY no, shard),
shc AS (SELECT no, shard, shard_size, words, unnest(range(least(shard_size * 2, words)::BIGINT)) AS k FROM sh),
shw AS (SELECT no, shard, words, row_number() OVER (PARTITION BY no ORDER BY shard_size / (k * 2 + 1) DESC, shard, k) AS r FROM shc),
shs AS (SELECT no, shard, count(*) AS take FROM shw WHERE r <= words GROUP BY no, shard),
takes AS (SELECT no, shard, shard_size, coalesce(take, 0)::BIGINT AS take FROM sh LEFT JOIN shs USING (no, shard)),
run AS (SELECT p.*, shard_size, take, take // greatest(shard_size, 1) AS passes,
               (sum(size) OVER (PARTITION BY no, shard ORDER BY ord, doc_id, size ROWS UNBOUNDED PRECEDING))::BIGINT - size AS begins
        FROM placed p JOIN takes USING (no, shard))
SELECT doc_id, size, source_size, target,
       (passes * size + greatest(0, least(size, take - passes * shard_size - begins)))::BIGINT AS taken
FROM run
"""
