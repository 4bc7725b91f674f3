"""Near duplicates: improved consistent weighted sampling over TF-IDF shingles, banded, verified by weighted Jaccard.

A text's elements are its distinct five-word shingles (all words of a shorter text), its weights tf * ln(1 + N / df).
Document frequencies are counted over all documents in 2^18 hashed cells, a table of fixed size. A cell adds up what
falls into it, so a document frequency is never too small, and on average too large by N times the shingles of a mean
document / 2^18: that is a smoothing of the idf by a share of the documents which is the same at every size (0.15 %
with 400 shingles a document).

A link means a weighted Jaccard similarity of ``least`` or more, or, with ``plain``, a plain one. The plain one is there
as a group of thousands of near copies makes its own shingles common, which takes their weight away and leaves the
edits'. Each measure has samples of its own (consistent weighted ones, and the least hashes of the set), K = 64 in 16
bands of 4, so a pair of similarity 0.8 shares no bucket of its measure with probability 2e-4.

Texts with equal words are one node with many members. Buckets that hold the same texts (a pair that shares ten bands)
are one bucket. A bucket's texts are dealt to blocks of ``BLOCK``, with some random pivots of the bucket in every
block, and all pairs of a block are verified at once on their full sets, as a product of matrices; what leaves a block
is a star for each set of linked texts in it, not pairs. Links join components, by star contraction, without a cap on
partners. Small buckets are done then. Where a bucket of several blocks still has several components, the
blocks of its largest one meet those of the others, and these each other: no two texts of a bucket stay apart without
having been compared. So a bucket of n near copies costs n rows a pass, and only what doesn't link is compared n / BLOCK times.

Defined results: null, empty and wordless texts have no elements and are classes of their own; a null doc_id takes no
part and gets a null class; rows that repeat a doc_id are one document, which links all its texts; the class id is the
smallest doc_id of the class; empty tables give no rows; further columns are kept by :func:`keep_one`.
"""

from __future__ import annotations

from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh, slices, table
from .components import components
from .decontaminate import _bitmap, _passing
from .words import U64, Words, mix

SHINGLE, CELLS = 5, 18
K, BANDS = 64, 16
BLOCK, PIVOTS = 256, 16
_POOL = 4096


def elements(part: pa.RecordBatch, text: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, Words]:
    """(text number, 32-bit shingle id, tf) by text and id, each pair once."""
    words = Words(part.column(text))
    counts = np.diff(words.first)
    doc = np.repeat(np.arange(part.num_rows, dtype=np.int64), counts)
    hashes, ok = words.shingles(SHINGLE)
    ids, docs = [hashes[ok] >> U64(32)], [doc[: len(hashes)][ok]]
    for n in range(1, SHINGLE):  # short texts: all their words
        at = np.flatnonzero(counts == n)
        if len(at):
            ids.append(words.shingles(n)[0][words.first[at]] >> U64(32))
            docs.append(at)
    packed = (np.concatenate(docs).astype(U64) << U64(32)) | np.concatenate(ids)
    packed, tf = np.unique(packed, return_counts=True)
    return (packed >> U64(32)).astype(np.int64), (packed & U64(0xFFFFFFFF)).astype(np.uint32), tf, words


def _cells(batches):
    total = np.zeros(1 << CELLS, np.int64)
    for batch in batches:
        for part in slices(batch, "text"):
            _, ids, _, _ = elements(part, 0)
            total += np.bincount(ids >> np.uint32(32 - CELLS), minlength=1 << CELLS)
    at = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total[at])], ["cell", "n"])


def idf_table(docs: DataFrame) -> np.ndarray:
    """ln(1 + N / df) of the 2^18 cells, over all documents."""
    rows = docs.select(F.col("text").cast("string").alias("text")).mapInArrow(_cells, "cell int, n bigint").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()  # 2^18 rows at most
    df = np.ones(1 << CELLS)
    df[rows["cell"].to_numpy()] = np.maximum(1, rows["n"].to_numpy())
    return np.log1p(max(1, docs.count()) / df).astype(np.float32)


@lru_cache(1)
def _randomness():
    rng = np.random.default_rng(6021)
    r = rng.gamma(2.0, 1.0, (_POOL, K)).astype(np.float32).clip(1e-4)
    return r, 1 / r, np.log(rng.gamma(2.0, 1.0, (_POOL, K))).astype(np.float32), rng.random((_POOL, K)).astype(np.float32)


def samples(doc: np.ndarray, ids: np.ndarray, weights: np.ndarray, n_docs: int) -> np.ndarray:
    """n_docs x K: for each text and k a 32-bit name of its consistent sample (element and quantised weight).

    Each element's r, c and beta come from pools of random numbers by three independent parts of its hash."""
    r_pool, inverse, log_c, beta_pool = _randomness()
    best = np.full((n_docs, K), np.iinfo(np.int64).max)
    log_w = np.log(weights).astype(np.float32)
    h = mix(ids.astype(U64) + U64(0x51ED270B))
    for a in range(0, len(ids), 8192):
        part = h[a : a + 8192]
        one, two, three = ((part >> U64(s)) & U64(_POOL - 1) for s in (0, 12, 24))
        r, beta = r_pool[one], beta_pool[three]
        t = np.floor(log_w[a : a + 8192, None] * inverse[one] + beta)
        log_a = log_c[two] - r * (t - beta + 1)
        bits = log_a.view(np.int32)
        ordered = bits ^ ((bits >> 31) & np.int32(0x7FFFFFFF))
        name = (part >> U64(32)).astype(np.uint32)[:, None] * np.uint32(2654435761) + t.astype(np.int32).view(np.uint32) * np.uint32(40503)
        packed = (ordered.astype(np.int64) << 32) | name.astype(np.int64)
        d = doc[a : a + 8192]
        begin = np.flatnonzero(np.r_[True, d[1:] != d[:-1]])
        low = np.minimum.reduceat(packed, begin, axis=0)
        best[d[begin]] = np.minimum(best[d[begin]], low)
    return (best & 0xFFFFFFFF).astype(np.uint32).view(np.int32)


@lru_cache(1)
def _multipliers() -> np.ndarray:
    return np.random.default_rng(6022).integers(0, 1 << 63, K, dtype=np.uint64) * U64(2) + U64(1)


def least_hashes(doc: np.ndarray, ids: np.ndarray, n_docs: int) -> np.ndarray:
    """n_docs x K: for each text and k the least of its elements' hashes."""
    best = np.full((n_docs, K), np.iinfo(np.uint32).max, np.uint32)
    h = mix(ids.astype(U64) + U64(0x2545F491))
    for a in range(0, len(ids), 8192):
        hashed = ((h[a : a + 8192, None] * _multipliers()) >> U64(32)).astype(np.uint32)
        d = doc[a : a + 8192]
        begin = np.flatnonzero(np.r_[True, d[1:] != d[:-1]])
        best[d[begin]] = np.minimum(best[d[begin]], np.minimum.reduceat(hashed, begin, axis=0))
    return best.view(np.int32)


def _buckets(sig: np.ndarray, kind: int) -> np.ndarray:
    """n x BANDS: each band's four samples and its number as one 64-bit key."""
    parts = sig.view(np.uint32).astype(U64).reshape(-1, BANDS, K // BANDS)
    key = np.broadcast_to((np.arange(BANDS) + kind * BANDS).astype(U64), parts.shape[:2])
    for i in range(parts.shape[2]):
        key = mix(key * U64(0x9E3779B97F4A7C15) + parts[:, :, i])
    return key


def _names(words: Words) -> list[np.ndarray]:
    """Two 64-bit names of each text: its words in order, twice hashed."""
    counts = np.diff(words.first)
    place = np.arange(len(words.hash)) - np.repeat(words.first[:-1], counts)
    out = []
    for salt in (U64(0xA0761D6478BD642F), U64(0xE7037ED1A0B428DB)):
        sums = np.r_[U64(0), np.cumsum(mix(words.hash + mix(place.astype(U64) * salt)))]
        out.append(mix(sums[words.first[1:]] - sums[words.first[:-1]] + counts.astype(U64)).view(np.int64))
    return out


def _sign(idf, plain: bool):
    def run(batches):
        for batch in batches:
            for part in slices(batch, "text"):
                doc, ids, tf, words = elements(part, 1)
                keys = [_buckets(samples(doc, ids, tf * idf.value[ids >> np.uint32(32 - CELLS)], part.num_rows), 0)]
                if plain:
                    keys.append(_buckets(least_hashes(doc, ids, part.num_rows), 1))
                keys = np.concatenate(keys, axis=1)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, keys.size + 1, keys.shape[1], dtype=np.int32)), pa.array(keys.ravel().view(np.int64)))
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(np.diff(words.first).astype(np.int32)), *map(pa.array, _names(words)), lists], ["did", "n_words", "t1", "t2", "keys"])

    return run


def _sets(wanted, bits):
    def run(batches):
        for batch in batches:
            ids = np.asarray(batch.column(0).to_numpy(zero_copy_only=False), np.int64)
            batch = batch.filter(pa.array(_passing(mix(ids.view(U64)), wanted.value, bits)))
            for part in slices(batch, "text"):
                doc, elem, tf, words = elements(part, 1)
                cut = np.searchsorted(doc, np.arange(part.num_rows + 1))
                tf = tf.clip(max=65535).astype(np.uint16)
                data = [elem[a:b].tobytes() + tf[a:b].tobytes() for a, b in zip(cut[:-1], cut[1:], strict=True)]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(_names(words)[0]), pa.array(data, pa.binary())], ["node", "t1", "vec"])

    return run


def sets_of(wanted: DataFrame, texts: DataFrame, bits: int = 25) -> DataFrame:
    """node, t1, vec (shingle ids and counts) of the given texts. A bitmap of fixed size passes over most others."""
    bitmap = wanted.sparkSession.sparkContext.broadcast(_bitmap(wanted.select("node").mapInArrow(_node_hash, "h bigint"), bits))
    vecs = texts.mapInArrow(_sets(bitmap, bits), "node bigint, t1 bigint, vec binary").join(wanted, ["node", "t1"], "left_semi")
    return table(vecs.dropDuplicates(["node", "t1"]), "sets")


def _node_hash(batches):
    for batch in batches:
        ids = np.asarray(batch.column(0).to_numpy(zero_copy_only=False), np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(mix(ids.view(U64)).view(np.int64))], ["h"])


def similarities(vecs: list[bytes], idf: np.ndarray, n_left: int | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Weighted and plain Jaccard of packed sets, as matrices: the first ``n_left`` against the others, or all against all."""
    n = len(vecs)
    left, right = (slice(0, n), slice(0, n)) if n_left is None else (slice(0, n_left), slice(n_left, n))
    sizes = np.array([len(x) // 6 for x in vecs])
    ids = np.concatenate([np.frombuffer(x, np.uint32, k) for x, k in zip(vecs, sizes, strict=True)])
    tf = np.concatenate([np.frombuffer(x, np.uint16, k, 4 * k) for x, k in zip(vecs, sizes, strict=True)]).astype(np.float64)
    row = np.repeat(np.arange(n), sizes)
    elem, column, seen = np.unique(ids, return_inverse=True, return_counts=True)
    weight = idf[elem >> np.uint32(32 - CELLS)].astype(np.float64)
    whole = np.bincount(row, tf * weight[column], n)
    # Only what two texts hold counts for intersections; it is laid out in slices of bounded size.
    place = np.cumsum(seen > 1) - 1
    both = seen[column] > 1
    row, tf, column, weight = row[both], tf[both], place[column[both]], weight[seen > 1]
    order = np.argsort(column, kind="stable")
    row, tf, column = row[order], tf[order], column[order]
    common, low = (np.zeros((len(whole[left]), len(whole[right]))) for _ in range(2))
    width = max(1, (1 << 21) // n)
    for a in range(0, len(weight), width):
        b = min(a + width, len(weight))
        i, j = np.searchsorted(column, (a, b))
        held = np.zeros((n, b - a))
        held[row[i:j], column[i:j] - a] = 1
        common += held[left] @ held[right].T
        low += (held[left] * weight[a:b]) @ held[right].T
        repeated = np.unique(column[i:j][tf[i:j] > 1])
        if len(repeated):
            held[row[i:j], column[i:j] - a] = tf[i:j]
            for c in repeated:
                x, y = held[left, c - a], held[right, c - a]
                low += weight[c] * np.minimum.outer((x - 1).clip(0), (y - 1).clip(0))
    sizes = sizes.astype(np.float64)
    with np.errstate(invalid="ignore", divide="ignore"):
        return np.nan_to_num(low / (whole[left, None] + whole[None, right] - low)), np.nan_to_num(common / (sizes[left, None] + sizes[None, right] - common))


def _stars(names: np.ndarray, x: np.ndarray, y: np.ndarray) -> list[tuple[int, int]]:
    """(smallest, other) of each set of ``names`` that the links names[x] - names[y] join."""
    root: dict[int, int] = {}

    def find(v):
        while root.get(v, v) != v:
            root[v] = v = root.get(root[v], root[v])
        return v

    for u, v in zip(names[x].tolist(), names[y].tolist(), strict=True):
        u, v = find(u), find(v)
        if u != v:
            root[max(u, v)] = min(u, v)
    return [(find(v), v) for v in list(root) if find(v) != v]


def _link_blocks(idf, least: float, plain: bool):
    """Stars (a, b) of the linked nodes of each group: rows (list<side, node, label, vec>). Where a group has two sides,
    the first is compared with the second, else all are with each other; nodes of one label aren't."""

    def run(batches):
        for batch in batches:
            groups = batch.column(0)
            cut = groups.offsets.to_numpy()
            items = groups.values
            side, node, label = (items.field(i).to_numpy(zero_copy_only=False) for i in range(3))
            vec = items.field(3)
            out: list[tuple[int, int]] = []
            for lo, hi in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
                at = lo + np.argsort(side[lo:hi], kind="stable")
                names, labels = node[at], label[at]
                n_left = int((side[lo:hi] == 0).sum())
                if hi - lo < 2 or n_left == 0 or (labels == labels[0]).all():
                    continue
                n_left = n_left if n_left < hi - lo else None
                weighted, same = similarities([vec[int(i)].as_py() for i in at], idf.value, n_left)
                good = (weighted >= least) | (same >= least) if plain else weighted >= least
                if n_left is None:
                    good = np.triu(good, 1)
                x, y = np.nonzero(good)
                y = y + (n_left or 0)
                across = labels[x] != labels[y]
                out += _stars(labels, x[across], y[across])
            yield pa.RecordBatch.from_arrays([pa.array([x for x, _ in out], pa.int64()), pa.array([y for _, y in out], pa.int64())], ["a", "b"])

    return run


def _dealt(n, salt: int = 11):
    return F.pmod(F.xxhash64("node", "t1", F.lit(salt)), n)


def block_links(buckets: DataFrame, vecs: DataFrame, link) -> DataFrame:
    """Links inside the blocks of each bucket (h, n, node, t1). Pivots are in all blocks of their bucket."""
    blocks = F.ceil(F.col("n") / BLOCK)
    pivot = (blocks > 1) & (_dealt(F.col("n"), 12) < PIVOTS)
    where = F.when(pivot, F.sequence(F.lit(0).cast("long"), blocks - 1)).otherwise(F.array(_dealt(blocks)))
    dealt = buckets.select("h", "node", "t1", F.explode(where).alias("i")).join(vecs, ["node", "t1"])
    rows = F.collect_list(F.struct(F.lit(0).alias("side"), "node", F.col("node").alias("label"), "vec"))
    return dealt.groupBy("h", "i").agg(rows.alias("rows")).select("rows").mapInArrow(link, "a bigint, b bigint")


def remaining_links(buckets: DataFrame, labels: DataFrame, vecs: DataFrame, link) -> DataFrame:
    """Links (a, b) between components that share a bucket of several blocks. Blocks of the bucket's largest component
    (side 1) meet blocks of the others, which also meet each other."""
    rows = buckets.join(labels, "node", "left").withColumn("label", F.coalesce("label", "node"))
    by_label = rows.groupBy("h", "label").agg(F.count("*").alias("n"))
    mixed = by_label.groupBy("h").agg(F.count("*").alias("parts"), F.max_by("label", F.struct("n", "label")).alias("main"), F.sum("n").alias("all"), F.max("n").alias("n_main")).where("parts > 1")
    mixed = mixed.select("h", "main", F.ceil((F.col("all") - F.col("n_main")) / BLOCK).cast("int").alias("rest_blocks"), F.ceil(F.col("n_main") / BLOCK).cast("int").alias("main_blocks"))
    rows = table(rows.join(mixed, "h"), "mixed")
    upto = lambda n: F.sequence(F.lit(0), n - 1)
    key = lambda i, kind, j, side: F.struct(i.alias("i"), F.lit(kind).alias("kind"), j.alias("j"), F.lit(side).alias("side"))
    m, r = (_dealt(F.col(c)).cast("int") for c in ("main_blocks", "rest_blocks"))
    of_main = F.transform(upto(F.col("rest_blocks")), lambda i: key(i, 0, m, 1))
    # Among the rest, block i meets block j >= i: as side 0 there, as side 1 with those before.
    of_rest = F.concat(
        F.transform(upto(F.col("main_blocks")), lambda j: key(r, 0, j, 0)),
        F.transform(F.sequence(r, F.col("rest_blocks") - 1), lambda j: key(r, 1, j, 0)),
        F.filter(F.transform(upto(F.col("rest_blocks")), lambda i: key(i, 1, r, 1)), lambda k: k["i"] < k["j"]),
    )
    dealt = rows.select("h", "node", "t1", "label", F.explode(F.when(F.col("label") == F.col("main"), of_main).otherwise(of_rest)).alias("k")).select("h", "k.*", "node", "t1", "label")
    groups = dealt.join(vecs, ["node", "t1"]).groupBy("h", "i", "kind", "j").agg(F.collect_list(F.struct("side", "node", "label", "vec")).alias("rows"))
    return groups.select("rows").mapInArrow(link, "a bigint, b bigint")


def classes(docs: DataFrame, least: float = 0.8, plain: bool = True) -> DataFrame:
    """did, class_id for every non-null doc_id. Without ``plain`` only weighted similarities make links."""
    sc = docs.sparkSession.sparkContext
    texts = docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("did"), F.col("text").cast("string").alias("text"))
    idf = sc.broadcast(idf_table(texts))
    signs = table(texts.mapInArrow(_sign(idf, plain), "did bigint, n_words int, t1 bigint, t2 bigint, keys array<bigint>"), "signs")
    worded = signs.where("n_words > 0")
    # Equal texts: one row under the smallest id; the others are its members.
    heads = table(worded.groupBy("t1", "t2").agg(F.min("did").alias("node"), F.count("*").alias("n"), F.first("keys").alias("keys")), "heads")
    repeated = heads.where("n > 1").select("t1", "t2", "node")
    members = worded.select("did", "t1", "t2").join(repeated, ["t1", "t2"]).select(F.col("did").alias("a"), F.col("node").alias("b")).where("a <> b")
    # Buckets of two texts or more; of those with the same texts one.
    rows = heads.select("node", "t1", F.explode("keys").alias("h"))
    shared = rows.groupBy("h").agg(F.count("*").alias("n"), F.min("node").alias("first"), F.bit_xor(F.xxhash64("node", "t1")).alias("texts")).where("n > 1")
    shared = shared.groupBy("n", "first", "texts").agg(F.min("h").alias("h")).select("h", "n")
    buckets = table(rows.join(shared, "h"), "buckets")
    vecs = sets_of(buckets.select("node", "t1").distinct(), texts)
    link = _link_blocks(idf, least, plain)
    links = table(block_links(buckets, vecs, link).distinct(), "links")
    large = buckets.where(F.col("n") > BLOCK).select("h", "node", "t1")
    if not large.isEmpty():
        labels = table(components(links), "labels")
        links = labels.select(F.col("node").alias("a"), F.col("label").alias("b")).unionByName(remaining_links(large, labels, vecs, link))
    labels = components(links.unionByName(members))
    return texts.select("did").distinct().join(labels.withColumnRenamed("node", "did"), "did", "left").select("did", F.coalesce("label", "did").alias("class_id"))


def keep_one(docs: DataFrame, least: float = 0.8) -> DataFrame:
    """``docs`` without the documents that aren't the smallest id of their class. Null ids stay."""
    (key,) = fresh(docs, "__did")
    gone = table(classes(docs, least).where("did <> class_id").select(F.col("did").alias(key)), "gone")
    return docs.join(gone, docs["doc_id"].cast("long") == F.col(key), "left_anti")


def op6_near_dedup(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = classes(docs)
    return docs.select("doc_id").join(out, docs["doc_id"].cast("long") == out["did"], "left").select("doc_id", "class_id", (F.col("did") != F.col("class_id")).alias("duplicate"))
