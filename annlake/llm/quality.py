"""Quality classifier: an interpolated modified Kneser-Ney character n-gram model of trusted text, one per language.

Counting: trusted documents (labelled quality 1 and not toxic, all of them) are hashed to n-grams by whole-array
operations; each task sends one row per distinct n-gram with its count, and Spark adds them up. Estimation: the count
tables, sharded by n-gram hash, are joined with their context totals (sharded by context) and with the probabilities of
the next lower order (sharded by suffix), order by order, which gives log p and the back-off weight of every n-gram.
Scoring: a document's log probability is a sum over its n-grams of the longest known one and the back-off weights of
the contexts that don't know it. A model of at most ``small_model`` n-grams (a checked size) is sent to the workers as
one hash table; a larger one is joined in shards with per-document n-gram counts (:func:`score_by_join`), with equal
results.

A quarter of the trusted texts of a language with ``HELD_FROM`` or more is held out of the model, and its fences are
fitted on that quarter. There are two. The whole text's log perplexity may not pass a quantile fence of its language. And its
words' may not: a word is strange if its mean log perplexity lies over the language's ``STRANGE`` quantile of held-out
words, and a text of n words is rejected if it has more strange ones than chance gives, by ``MARGIN`` deviations. The
second finds a few foreign words (insults) in ordinary prose. A language with fewer trusted texts has its first fence
from the texts in the model and no second one.

Defined results: a null text is empty; a text of fewer than ``ORDER`` characters isn't scored and is kept, as is one
in a language without trusted text (a null language is one of its own); repeated rows are scored each; a null doc_id
is scored and never trusted; no labels: all are kept; empty tables give no rows; further columns are kept or ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import slices, table
from .words import U64, mix

ORDER = 4
SPREAD, LEAST, NOISE = 6.0, 0.15, 2.0
HELD_FROM, STRANGE, MARGIN = 64, 0.999, 1.5
LEAST_PLACES, BIN = 3, 0.01
_STEP = U64(0xBF58476D1CE4E5B9)
_GRAMS = ", ".join([*(f"g{n} bigint" for n in range(1, ORDER + 1)), *(f"s{n} bigint" for n in range(1, ORDER)), "lang string", "n bigint"])


def _language_seed(lang: str) -> np.uint64:
    import hashlib

    return U64(int.from_bytes(hashlib.blake2b(lang.encode(), digest_size=8).digest(), "little"))


def grams(part: pa.RecordBatch, text: int, lang: int) -> tuple[list[np.ndarray], np.ndarray, np.ndarray, np.ndarray]:
    """([hashes of the n characters from each place on] for n = 1..ORDER, places at which ORDER characters lie in one
    text, code point offsets of the texts, number of each place's word: that of the place's last character, a blank
    belonging to the word before it). Digits count as one digit, white space as a blank."""
    column = pa.compute.fill_null(part.column(text), "")
    offsets = np.zeros(part.num_rows + 1, np.int64)
    np.cumsum(np.asarray(pa.compute.utf8_length(column).to_numpy(zero_copy_only=False), np.int64), out=offsets[1:])
    points = np.frombuffer("".join(column.to_pylist()).encode("utf-32-le", "surrogatepass"), np.uint32)
    points = np.where((points >= 48) & (points < 58), 48, np.where((points < 33) | (points == 127), 32, points))
    seeds = np.array([_language_seed(x or "") for x in part.column(lang).to_pylist()], U64)
    sizes = np.diff(offsets)
    one = mix(points.astype(U64) * _STEP + np.repeat(seeds, sizes))
    out = [one]
    for n in range(2, ORDER + 1):
        longer = out[-1][:-1] * _STEP + one[n - 1 :] if len(out[-1]) > 0 else out[-1]
        out.append(mix(longer))
    last = np.repeat(offsets[1:], sizes)
    n = max(0, len(one) - ORDER + 1)
    places = np.flatnonzero(np.arange(n) + ORDER <= last[:n])
    begins = np.zeros(len(points) + 1, bool)
    begins[1:] = points == 32
    begins[offsets] = True
    return out, places, offsets, np.cumsum(begins)[places + (ORDER - 1)]


def _words(total: np.ndarray, word: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first place, bin of the mean log perplexity) of each word of ``LEAST_PLACES`` places."""
    begin = np.flatnonzero(np.r_[True, word[1:] != word[:-1]][: len(word)])
    if not len(begin):
        return begin, begin
    n = np.diff(np.r_[begin, len(word)])
    bins = np.floor(-np.add.reduceat(total, begin) / n / BIN).astype(np.int64)
    return begin[n >= LEAST_PLACES], bins[n >= LEAST_PLACES]


def _count(batches, limit: int = 1_000_000):
    """Rows of distinct n-grams and their counts; at most about ``limit`` of them are held, over all languages."""
    held: dict[str, list] = {}

    def rows(lang):
        parts = held.pop(lang)
        data = [np.concatenate(x) for x in zip(*parts, strict=True)]
        _, first, which = np.unique(data[ORDER - 1], return_index=True, return_inverse=True)
        n = np.bincount(which.ravel(), weights=data[-1]).astype(np.int64)
        return [x[first] for x in data[:-1]] + [n]

    def send(lang):
        data = rows(lang)
        arrays = [pa.array(x.view(np.int64)) for x in data[:-1]] + [pa.array([lang] * len(data[-1]), pa.string()), pa.array(data[-1])]
        return pa.RecordBatch.from_arrays(arrays, [x.split()[0] for x in _GRAMS.split(", ")])

    pending = 0
    for batch in batches:
        order = pa.compute.sort_indices(batch.column(0))
        for part in slices(batch.take(order), "text"):
            hashes, places, offsets, _ = grams(part, 1, 0)
            doc = np.searchsorted(offsets, places, "right") - 1
            langs = [x or "" for x in part.column(0).to_pylist()]
            names = sorted(set(langs))
            number = np.array([names.index(x) for x in langs])
            for i, lang in enumerate(names):
                at = places[number[doc] == i]
                if not len(at):
                    continue
                _, first, n = np.unique(hashes[-1][at], return_index=True, return_counts=True)
                at = at[first]
                held.setdefault(lang, []).append([*(h[at] for h in hashes), *(h[at + 1] for h in hashes[:-1]), n])
                pending += len(n)
            if pending > limit:
                for lang in list(held):
                    held[lang] = [rows(lang)]
                pending = sum(len(x[0][-1]) for x in held.values())
                if pending > limit // 2:
                    for lang in list(held):
                        yield send(lang)
                    pending = 0
    for lang in list(held):
        yield send(lang)


def trusted_documents(docs: DataFrame, labels: DataFrame, small: int = 1_000_000) -> DataFrame:
    """docs with ``trusted``. Ids are broadcast only if there are at most ``small`` of them."""
    ids = labels.where("quality = 1 and coalesce(toxic, 0) = 0 and doc_id is not null").select(F.col("doc_id").alias("__id")).distinct()
    ids = F.broadcast(ids) if ids.count() <= small else ids
    return docs.join(ids, docs["doc_id"] == F.col("__id"), "left_semi")


def _discounts(rows: DataFrame) -> DataFrame:
    """d1, d2, d3 by language and order, from how many n-grams have counts 1 to 4."""
    n = [F.count_if(F.col("a") == i).cast("double") for i in range(1, 5)]
    t = rows.groupBy("lang", "ord").agg(*[x.alias(f"n{i + 1}") for i, x in enumerate(n)])
    y = F.try_divide("n1", F.col("n1") + 2 * F.col("n2"))
    raw = [i - (i + 1) * y * F.try_divide(f"n{i + 1}", f"n{i}") for i in (1, 2, 3)]
    return t.select("lang", "ord", *[F.least(F.lit(float(i)), F.greatest(F.lit(0.1), F.coalesce(x, F.lit(0.5 * i)))).alias(f"d{i}") for i, x in enumerate(raw, 1)])


def fit(trusted: DataFrame) -> DataFrame:
    """The model: gram, ord, lang, logp, back (log back-off weight as a context, 0 if it is none)."""
    texts = trusted.select(F.coalesce("lang", F.lit("")).alias("lang"), F.col("text").cast("string").alias("text"))
    raw = texts.mapInArrow(_count, _GRAMS)
    firsts = [F.first(c).alias(c) for c in (*(f"g{n}" for n in range(1, ORDER)), *(f"s{n}" for n in range(1, ORDER)))]
    types = table(raw.groupBy("lang", f"g{ORDER}").agg(F.sum("n").alias("n"), *firsts), "types")
    # Lower orders count in how many ways an n-gram is preceded. All orders go through each shuffle together.
    none = F.lit(0).cast("bigint")
    longer = F.explode(F.array(*[F.struct(F.lit(n).alias("ord"), F.col(f"s{n}").alias("gram"), F.col(f"g{n + 1}").alias("longer")) for n in range(1, ORDER)]))
    counted = types.select("lang", longer.alias("x")).select("lang", "x.*").distinct().groupBy("lang", "ord", "gram").agg(F.count("*").alias("a"))
    parts = [F.struct(F.lit(1).alias("ord"), F.col("s1").alias("gram"), none.alias("ctx"), none.alias("suf"))]
    parts += [F.struct(F.lit(n).alias("ord"), F.col(f"g{n}").alias("gram"), F.col(f"g{n - 1}").alias("ctx"), F.col(f"s{n - 1}").alias("suf")) for n in range(2, ORDER)]
    links = types.select("lang", F.explode(F.array(*parts)).alias("x")).select("lang", "x.*").groupBy("lang", "ord", "gram").agg(F.first("ctx").alias("ctx"), F.first("suf").alias("suf"))
    whole = counted.join(links, ["lang", "ord", "gram"]).select("lang", "ord", "gram", "ctx", "suf", "a")
    top = types.select("lang", F.lit(ORDER).alias("ord"), F.col(f"g{ORDER}").alias("gram"), F.col(f"g{ORDER - 1}").alias("ctx"), F.col(f"s{ORDER - 1}").alias("suf"), F.col("n").alias("a"))
    whole = table(top.unionByName(whole), "levels")
    whole = whole.join(F.broadcast(_discounts(whole)), ["lang", "ord"])  # a row per language and order
    cut = F.when(F.col("a") == 1, F.col("d1")).when(F.col("a") == 2, F.col("d2")).otherwise(F.col("d3"))
    whole = whole.select("lang", "ord", "gram", "ctx", "suf", "a", cut.alias("cut"))
    context = table(whole.groupBy("lang", "ord", "ctx").agg(F.sum("a").alias("total"), F.sum("cut").alias("freed")), "contexts")
    gamma = F.col("freed") / F.col("total")
    rows = whole.join(context, ["lang", "ord", "ctx"]).select("lang", "ord", "gram", "suf", ((F.col("a") - F.col("cut")) / F.col("total")).alias("own"), gamma.alias("gamma"))
    rows = table(rows, "shares")
    # The characters of each language meet an even share of what their discounts free.
    chars = rows.where("ord = 1").groupBy("lang").agg((F.first("gamma") / (F.count("*") + 1)).alias("even"))  # a row per language
    chars = table(chars, "even")
    lower = table(rows.where("ord = 1").join(F.broadcast(chars), "lang").select("lang", "gram", (F.col("own") + F.col("even")).alias("p")), "p1")
    unknown = chars.select("lang", F.col("even").alias("p"))
    out = lower.select("lang", "gram", F.lit(1).alias("ord"), F.log("p").alias("logp"))
    for n in range(2, ORDER + 1):
        low = lower.withColumnsRenamed({"gram": "suf", "p": "low"})
        p = rows.where(F.col("ord") == n).join(low, ["lang", "suf"], "left").select("lang", "gram", (F.col("own") + F.col("gamma") * F.coalesce("low", F.lit(0.0))).alias("p"))
        lower = table(p, f"p{n}")
        out = out.unionByName(lower.select("lang", "gram", F.lit(n).alias("ord"), F.log("p").alias("logp")))
    back = context.where("ord > 1").select("lang", F.col("ctx").alias("gram"), F.log(gamma).alias("back"))
    model = out.join(back, ["lang", "gram"], "left").select("lang", "gram", "ord", "logp", F.coalesce("back", F.lit(0.0)).alias("back"))
    return table(model.unionByName(unknown.select("lang", F.lit(0).cast("bigint").alias("gram"), F.lit(0).alias("ord"), F.log("p").alias("logp"), F.lit(0.0).alias("back"))), "model")


class Lookup:
    """Open addressing over whole arrays."""

    def __init__(self, keys: np.ndarray, logp: np.ndarray, back: np.ndarray):
        self.bits = max(4, int(len(keys) * 1.6).bit_length())
        size = 1 << self.bits
        self.keys, self.used = np.zeros(size, U64), np.zeros(size, bool)
        self.logp, self.back = np.zeros(size), np.zeros(size)
        todo = np.arange(len(keys))
        slot = self._slot(keys)
        while len(todo):
            s = slot[todo]
            free = np.flatnonzero(~self.used[s])
            _, first = np.unique(s[free], return_index=True)
            won = todo[free[first]]
            at = slot[won]
            self.keys[at], self.used[at], self.logp[at], self.back[at] = keys[won], True, logp[won], back[won]
            left = np.ones(len(todo), bool)
            left[free[first]] = False
            todo = todo[left]
            slot[todo] = (slot[todo] + 1) & (size - 1)

    def _slot(self, keys):
        return ((keys * U64(0x9E3779B97F4A7C15)) >> U64(64 - self.bits)).astype(np.int64)

    def find(self, keys: np.ndarray) -> np.ndarray:
        """Slot of each key, or -1."""
        out = np.full(len(keys), -1, np.int64)
        slot, todo = self._slot(keys), np.arange(len(keys))
        while len(todo):
            s = slot[todo]
            same, used = self.keys[s] == keys[todo], self.used[s]
            hit = same & used
            out[todo[hit]] = s[hit]
            go = used & ~same
            todo = todo[go]
            slot[todo] = (slot[todo] + 1) & (len(self.keys) - 1)
        return out


def _scorer(model, unknown, n_kept: int, text: int, strange: dict[str, int] | None = None, histogram: bool = False):
    """Rows with their sums, or with ``histogram`` the number of words by language and bin."""

    def run(batches):
        bins_seen: dict[tuple[str, int], int] = {}
        lookup, missing = model.value, unknown.value
        for batch in batches:
            for part in slices(batch, text):
                hashes, places, offsets, word = grams(part, text, n_kept)
                total = np.zeros(len(places))
                left = np.arange(len(places))
                for n in range(ORDER, 0, -1):  # longest known n-gram of each place; those that fail pay the back-off
                    at = places[left] + (ORDER - n)
                    slot = lookup.find(hashes[n - 1][at])
                    hit = slot >= 0
                    total[left[hit]] += lookup.logp[slot[hit]]
                    left, at = left[~hit], at[~hit]
                    if n > 1 and len(left):
                        context = lookup.find(hashes[n - 2][at])
                        total[left] += np.where(context >= 0, lookup.back[context], 0)
                doc = np.searchsorted(offsets, places, "right") - 1
                langs = [x or "" for x in part.column(n_kept).to_pylist()]
                if len(left):
                    floor = np.array([missing.get(x, 0.0) for x in langs])
                    total[left] += floor[doc[left]]
                first, bins = _words(total, word)
                if histogram:
                    for lang in set(langs) & set(missing):
                        mine = np.array([x == lang for x in langs])[doc[first]]
                        for b, k in zip(*(x.tolist() for x in np.unique(bins[mine], return_counts=True)), strict=True):
                            bins_seen[lang, b] = bins_seen.get((lang, b), 0) + k
                    continue
                n = np.bincount(doc, minlength=part.num_rows)
                limits = np.array([(strange or {}).get(x, 1 << 40) for x in langs], np.int64)
                n_words = np.bincount(doc[first], minlength=part.num_rows)
                n_strange = np.bincount(doc[first], weights=bins >= limits[doc[first]], minlength=part.num_rows)
                logp = np.bincount(doc, weights=total, minlength=part.num_rows)
                known = pa.array([x if x in missing else None for x in langs], pa.string())
                names = [*part.schema.names[:n_kept], "__lang", "__n", "__logp", "__words", "__strange"]
                sums = [pa.array(n.astype(np.int64)), pa.array(logp.astype(np.float64)), pa.array(n_words.astype(np.int64)), pa.array(n_strange.astype(np.int64))]
                yield pa.RecordBatch.from_arrays([*part.columns[:n_kept], known, *sums], names)
        if histogram:
            keys = list(bins_seen)
            yield pa.RecordBatch.from_arrays([pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.int64()), pa.array([bins_seen[k] for k in keys], pa.int64())], ["lang", "bin", "n"])

    return run


class Model:
    """A fitted model, ready to score: small ones are sent to the workers, once."""

    def __init__(self, rows: DataFrame, small_model: int = 4_000_000):
        self.rows, self.sent = rows, None
        if rows.count() > small_model:
            return
        known = rows.where("ord > 0").select("gram", "logp", "back").toArrow()
        unknown = {r["lang"]: float(r["logp"]) for r in rows.where("ord = 0").select("lang", "logp").collect()}  # a row per language
        lookup = Lookup(known["gram"].to_numpy().view(U64), known["logp"].to_numpy(), known["back"].to_numpy())
        sc = rows.sparkSession.sparkContext
        self.sent = sc.broadcast(lookup), sc.broadcast(unknown)


def score(docs: DataFrame, model: Model, kept: list[str], strange: dict[str, int] | None = None) -> DataFrame:
    """The ``kept`` columns, __lang (null without a model), __n (n-grams scored), __logp, __words and __strange (words
    in or above the language's bin in ``strange``), row by row."""
    if model.sent is None:
        return score_by_join(docs, model.rows, kept, strange)
    columns = [*kept, F.col("lang").cast("string").alias("__lang")]
    at = kept.index("text") if "text" in kept and docs.schema["text"].dataType.simpleString() == "string" else len(columns)
    if at == len(columns):  # texts that are kept go to Python once
        columns.append(F.col("text").cast("string").alias("__text"))
    texts = docs.select(*columns)
    kinds = "".join(f"`{f.name}` {f.dataType.simpleString()}, " for f in texts.schema.fields[: len(kept)])
    return texts.mapInArrow(_scorer(*model.sent, len(kept), at, strange), f"{kinds}__lang string, __n bigint, __logp double, __words bigint, __strange bigint")


def _chains(batches):
    names = [*(f"g{n}" for n in range(1, ORDER + 1)), *(f"e{n}" for n in range(1, ORDER))]
    for batch in batches:
        for part in slices(batch, "text"):
            hashes, places, offsets, word = grams(part, 2, 1)
            doc = np.searchsorted(offsets, places, "right") - 1
            # Of each place, the n-grams that end with it (g) for every n, and their contexts (e).
            ends = [hashes[n - 1][places + (ORDER - n)] for n in range(1, ORDER + 1)]
            contexts = [hashes[n - 2][places + (ORDER - n)] for n in range(2, ORDER + 1)]
            docs = pa.array(doc)
            cols = [part.column(0).take(docs), part.column(1).take(docs), *(pa.array(x.view(np.int64)) for x in (*ends, *contexts)), pa.array(word.astype(np.int64) if len(word) else doc)]
            yield pa.RecordBatch.from_arrays(cols, ["row", "lang", *names, "word"])


def _chain_words(texts: DataFrame, model: DataFrame) -> DataFrame:
    """lang, row, word, n (places), logp of texts (row, lang, text), by joins with shards of the model."""
    names = [*(f"g{n}" for n in range(1, ORDER + 1)), *(f"e{n}" for n in range(1, ORDER))]
    chains = texts.mapInArrow(_chains, f"row bigint, lang string, {', '.join(f'{x} bigint' for x in names)}, word bigint")
    known = model.where("ord > 0").select("gram", "logp", "back")
    total, hit = F.lit(0.0), F.lit(False)
    for n in range(ORDER, 0, -1):
        chains = chains.join(known.select(F.col("gram").alias(f"g{n}"), F.col("logp").alias(f"p{n}")), f"g{n}", "left")
        total = total + F.when(~hit & F.col(f"p{n}").isNotNull(), F.col(f"p{n}")).otherwise(0.0)
        hit = hit | F.col(f"p{n}").isNotNull()
        if n > 1:
            chains = chains.join(known.select(F.col("gram").alias(f"e{n - 1}"), F.col("back").alias(f"b{n}")), f"e{n - 1}", "left")
            total = total + F.when(~hit, F.coalesce(f"b{n}", F.lit(0.0))).otherwise(0.0)
    base = model.where("ord = 0").select("lang", F.col("logp").alias("floor"))
    total = total + F.when(~hit, F.coalesce("floor", F.lit(0.0))).otherwise(0.0)
    return chains.join(base, "lang", "left").groupBy("lang", "row", "word").agg(F.count("*").alias("n"), F.sum(total).alias("logp"))


def _bin() -> Column:
    return F.floor(-F.col("logp") / F.col("n") / BIN)


def score_by_join(docs: DataFrame, model: DataFrame, kept: list[str], strange: dict[str, int] | None = None) -> DataFrame:
    """score() for models of any size: shards of the model meet the documents' n-grams in joins."""
    rows = docs.select(*kept, F.monotonically_increasing_id().alias("__row"), F.coalesce(F.col("lang").cast("string"), F.lit("")).alias("__lang"), F.col("text").cast("string").alias("__text"))
    rows = table(rows, "rows")
    words = _chain_words(rows.select(F.col("__row").alias("row"), F.col("__lang").alias("lang"), F.col("__text").alias("text")), model)
    limit = F.create_map(*[F.lit(x) for kv in (strange or {"": 1 << 40}).items() for x in kv])[F.col("lang")]
    counted = F.col("n") >= LEAST_PLACES
    sums = words.groupBy("row").agg(F.sum("n").alias("__n"), F.sum("logp").alias("__logp"), F.count_if(counted).alias("__words"), F.count_if(counted & (_bin() >= limit)).alias("__strange"))
    base = model.where("ord = 0")
    known_langs = base.select(F.col("lang").alias("__lang"), F.lit(True).alias("__known"))
    out = rows.join(known_langs, "__lang", "left").join(sums.withColumnRenamed("row", "__row"), "__row", "left")
    lang = F.when(F.col("__known"), F.col("__lang"))
    return out.select(*kept, lang.alias("__lang"), F.coalesce("__n", F.lit(0)).cast("long").alias("__n"), F.coalesce("__logp", F.lit(0.0)).alias("__logp"), *[F.coalesce(c, F.lit(0)).cast("long").alias(c) for c in ("__words", "__strange")])


def fences(trusted: DataFrame, model: Model, spread: float, least: float) -> DataFrame:
    """Per language the log perplexity from which on documents are rejected."""
    loss = score(trusted, model, []).where("__n > 0").select("__lang", F.try_divide(-F.col("__logp"), F.col("__n")).alias("loss"))
    q = loss.groupBy("__lang").agg(F.percentile_approx("loss", [0.5, 0.75], 10000).alias("q"))
    return q.select("__lang", (F.col("q")[0] + F.greatest(F.lit(least), spread * (F.col("q")[1] - F.col("q")[0]))).alias("__fence"))


def strange_from(held: DataFrame, model: Model, quantile: float = STRANGE) -> dict[str, int]:
    """Per language the bin of log perplexity from which on a word is strange: over the ``quantile`` of held-out words.
    A language whose held-out words are too few for that has none."""
    if model.sent is None:
        texts = held.select(F.monotonically_increasing_id().alias("row"), F.coalesce(F.col("lang").cast("string"), F.lit("")).alias("lang"), F.col("text").cast("string").alias("text"))
        seen = _chain_words(table(texts, "held"), model.rows).where(F.col("n") >= LEAST_PLACES).select("lang", _bin().alias("bin"), F.lit(1).alias("n"))
    else:
        texts = held.select(F.col("lang").cast("string").alias("lang"), F.col("text").cast("string").alias("text"))
        seen = texts.mapInArrow(_scorer(*model.sent, 0, 1, histogram=True), "lang string, bin bigint, n bigint")
    out: dict[str, int] = {}
    by_lang: dict[str, list[tuple[int, int]]] = {}
    for r in seen.groupBy("lang", "bin").agg(F.sum("n").alias("n")).collect():  # some thousands of bins a language
        by_lang.setdefault(r["lang"], []).append((r["bin"], r["n"]))
    for lang, bins in by_lang.items():
        left = sum(n for _, n in bins) * (1 - quantile)
        if left >= 1:
            for b, n in sorted(bins, reverse=True):
                if n > left:
                    out[lang] = b + 1
                    break
                left -= n
    return out


def split(trusted: DataFrame) -> DataFrame:
    """``trusted`` with ``held`` (a quarter of the texts of languages with ``HELD_FROM`` or more) and ``judges`` (fits fences)."""
    lang = F.coalesce("lang", F.lit(""))
    large = [r[0] for r in trusted.groupBy(lang).count().where(F.col("count") >= HELD_FROM).collect()]  # a row per language
    held = lang.isin(large) & (F.pmod(F.xxhash64("text"), F.lit(4)) == 0)
    return trusted.withColumns({"held": held, "judges": held | ~lang.isin(large)})


def judge(docs: DataFrame, labels: DataFrame, kept: list[str], spread: float = SPREAD, least: float = LEAST) -> DataFrame:
    """The ``kept`` columns with n_scored, perplexity, threshold and keep. The fence of a language is its trusted
    documents' median log perplexity plus ``spread`` times the distance to their upper quartile, ``least`` at least; a text of n n-grams is given NOISE / sqrt(n) more, as the mean
    of few n-grams scatters. A text with more strange words than chance gives isn't kept either."""
    trusted = split(trusted_documents(docs.select("doc_id", "lang", "text"), labels))
    model = Model(fit(trusted.where("not held")))
    fence = table(fences(trusted.where("judges"), model, spread, least), "fences")
    strange = strange_from(trusted.where("held"), model)
    judged = score(docs, model, kept, strange).join(F.broadcast(fence), "__lang", "left")  # a row per language of the model
    loss = F.try_divide(-F.col("__logp"), F.col("__n"))
    chance = F.col("__words") * (1 - STRANGE)
    ordinary = F.col("__strange") - chance <= MARGIN * F.sqrt(chance + 1)
    limit = F.col("__fence") + F.try_divide(F.lit(NOISE), F.sqrt("__n"))
    return judged.select(*kept, F.col("__n").alias("n_scored"), F.exp(loss).alias("perplexity"), F.exp(limit).alias("threshold"), (F.coalesce(loss <= limit, F.lit(True)) & ordinary).alias("keep"))


def kept(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that :func:`judge` keeps, with their columns, whatever these are called."""
    safe = [c if c in ("doc_id", "lang", "text") else f"column_{i}" for i, c in enumerate(docs.columns)]
    return judge(docs.toDF(*safe), labels, safe).where("keep").select(*safe).toDF(*docs.columns)


def op3_quality(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "lang", "text")
    return judge(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), ["doc_id"])
