import hashlib
import random
import re
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from annlake.llm import components, decontaminate, line_dedup, mixing, near_dedup, quality, substring_dedup

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def low(s):
    return re.sub("[A-Z]", lambda m: m[0].lower(), s or "")


def docs(spark, rows, schema="doc_id long, text string"):
    return spark.createDataFrame(rows, schema)


def prose(rng, n):
    return " ".join("".join(rng.choice(["ba", "ke", "lo", "mi", "nu", "é"]) for _ in range(rng.randint(2, 5))) for _ in range(n))


def test_lines_against_brute_force(spark):
    rng = random.Random(1)
    pool = ["short", "A Shared Line of text ", "another line, longer", "\tÉtude in é major!", "  a shared line of TEXT", "unique %d"]
    rows = [(i, "\n".join(rng.choice(pool).replace("%d", str(rng.random())) for _ in range(rng.randint(0, 8)))) for i in range(40)] + [(40, None), (41, ""), (7, "a shared line of text")]
    first = {}
    for i, t in rows:
        for line in (t or "").split("\n"):
            k = low(line.strip(" \t\n\x0b\x0c\r"))
            if len(k) >= 10:
                first[k] = min(first.get(k, i), i)
    want = sorted((i, len((t or "").split("\n")), hashlib.sha256("\n".join(x for x in (t or "").split("\n") if first.get(low(x.strip(" \t\n\x0b\x0c\r")), i) == i).encode()).hexdigest()) for i, t in rows)
    df = docs(spark, rows).withColumn("did", F.lit("clash"))
    got = line_dedup.apply(df).select("doc_id", "n_lines", F.sha2("kept_text", 256)).collect()
    assert sorted(map(tuple, got)) == want
    hot = line_dedup.keep_runs(docs(spark, [(i, "the very same line\nown %d line here" % i) for i in range(50)]), hot_rows=10)
    assert hot.count() == 49 and hot.where("n_dropped <> 1").count() == 0
    assert line_dedup.apply(docs(spark, []), 10).count() == 0


def test_windows_against_brute_force(spark):
    rng = random.Random(2)
    words = ["alpha", "beta", "gamma", "the", "of"]
    items = [(i, " ".join(rng.choice(words) for _ in range(n))) for i, n in enumerate((3, 8, 10, 14, 30, 1))] + [(9, None), (None, "the of the"), (10, "?!")]
    rows = [(i, ". ".join(rng.choice(words).title() for _ in range(rng.randint(0, 40)))) for i in range(30)] + [(30, None), (31, items[4][1].upper() + " the end"), (None, items[3][1])]
    windows = defaultdict(set)
    for i, t in items:
        w = WORD.findall(low(t))
        n = min(10, len(w))
        if i is not None and n:
            for s in range(len(w) - n + 1):
                windows[tuple(w[s : s + n])].add(str(i))
    want = []
    for i, t in rows:
        w, hit, ids = WORD.findall(low(t)), set(), set()
        for k, v in windows.items():
            for s in range(len(w) - len(k) + 1):
                if tuple(w[s : s + len(k)]) == k:
                    hit |= set(range(s, s + len(k)))
                    ids |= v
        want.append((len(w), len(hit), ",".join(sorted(ids))))
    got = decontaminate.contamination(docs(spark, rows), docs(spark, items, "item_id long, text string"), bits=15).select("n_words", "n_hit", F.array_join("items", ",")).collect()
    assert sorted(map(tuple, got)) == sorted(want)


def test_mix_hits_targets(spark):
    rng = random.Random(3)
    rows = [(i, rng.choice(["a", "b", "c", "d", None]), prose(rng, rng.randint(0, 300))) for i in range(400)] + [(1000, "tiny", "one two"), (1001, "none", None)]
    df = docs(spark, rows, "doc_id long, source string, text string")
    out = mixing.mix(df).toPandas()
    assert len(out) == len(rows) and (out.taken <= 2 * out["size"]).all()
    by = out.groupby(out.src.fillna("~")).agg(taken=("taken", "sum"), target=("target", "first"), size=("source_size", "first"))
    assert abs(by.target.sum() - 1.5 * out["size"].sum()) < 1e-6 and (by.target <= 2 * by["size"]).all()
    assert (abs(by.taken - by.target) <= 2).all()
    again = mixing.apply(df).toPandas()
    assert again.taken.sum() == out.taken.sum() and sorted(again.columns) == sorted(["doc_id", "source", "text", "size", "source_size", "target", "taken"])


def test_small_sources_stay_in_a_large_mix(spark):
    rows = spark.range(6000).selectExpr("id as doc_id", "case when id < 5950 then 'hot' else concat('small', id) end as source", "repeat('w ', if(id < 5950, 1000, 1 + id % 30)) as text")
    by = mixing.mix(rows).groupBy("src").agg(F.sum("taken").alias("taken"), F.first("target").alias("target")).toPandas()
    assert len(by) == 51 and (abs(by.taken - by.target) <= 1).all() and (by.taken > 0).all()
    # Sources of 400 words beside one of 80 million: words are counted from sizes, not from texts.
    sized = spark.range(8021).selectExpr("id as doc_id", "if(id < 8000, 'hot', if(id < 8020, concat('small', id), null)) as src", "if(id < 8000, 10000L, if(id < 8020, 400L, 0L)) as size", "md5(cast(id as string)) as ord")
    t = mixing.targets(sized).toPandas().set_index("no")
    assert (t.target[1:21] == 800).all() and t.target[21] == 0 and t.src[21] is None and abs(t.target.sum() - 1.5 * t.source_size.sum()) < 1e-3


def test_ranks_are_places_in_the_whole_order(spark):
    rng = random.Random(11)
    rows = [(rng.randrange(5), rng.random()) for _ in range(3000)]
    got = mixing.ranked(spark.createDataFrame(rows, "a long, b double").repartition(7), F.col("a"), F.desc("b")).orderBy("rank").collect()
    assert [r["rank"] for r in got] == list(range(3000)) and [(r["a"], r["b"]) for r in got] == sorted(rows, key=lambda r: (r[0], -r[1]))


def test_mix_of_nothing_and_of_repeated_rows(spark):
    schema = "doc_id long, source string, text string, __size int, __key string"
    assert mixing.mix(spark.createDataFrame([], schema)).count() == 0 and mixing.apply(spark.createDataFrame([], schema)).count() == 0
    rows = [(1, "a", "one two three", 7, "k")] * 5 + [(None, "a", f"null {i}", 7, "k") for i in range(5)] + [(2, None, "", 7, "k"), (3, None, None, 7, "k")]
    df = spark.createDataFrame(rows, schema)
    out = mixing.mix(df).toPandas()
    assert len(out) == 12 and out.taken.sum() == round(1.5 * 25) and out[out.src.isna()].taken.sum() == 0
    more = mixing.apply(df)
    assert more.count() == 12 and more.columns == [*df.columns, "size", "source_size", "target", "taken"]


def test_quotas_are_those_of_a_full_ranking(spark):
    rng = random.Random(8)
    rows, want = [], {}
    for g in range(60):
        n, block = rng.randint(1, 40), rng.choice([1, 8, 64])
        claims = [rng.choice([0, 1, 5, rng.randint(1, 300), rng.randint(1, 9000)]) for _ in range(n)]
        caps = [2 * c if g % 2 else c + rng.choice([0, rng.randint(0, 3 * c + 1)]) for c in claims]
        blocks = round(rng.choice([0.5, 1, 2 if g % 2 else 1]) * sum(claims) / block)
        listed = sorted((-c / (2 * k + 1), i, k) for i, (c, m) in enumerate(zip(claims, caps)) for k in range(min(-(-m // block), blocks)))
        for i, (c, m) in enumerate(zip(claims, caps)):
            rows.append((g, i, c, blocks, m, block))
            want[g, i] = sum(x[1] == i for x in listed[:blocks])
    df = spark.createDataFrame(rows, "g long, i long, claim long, blocks long, cap long, block long")
    got = {(r["g"], r["i"]): r["seats"] for r in mixing.quotas(df, ["g"], "i", "claim", "blocks", "cap", "block").collect()}
    assert got == want


def test_passages_across_documents(spark):
    rng = random.Random(4)
    passage = prose(rng, 70)
    rows = [(i, prose(rng, 120)) for i in range(60)]
    for i in (5, 17, 40):
        t = rows[i][1].split(" ")
        cut = rng.randint(0, 100)
        rows[i] = (i, " ".join([*t[:cut], passage, *t[cut:]]))
    rows += [(60, None), (61, ""), (62, prose(rng, 20) + (" again and again" * 40))]
    out = {r["did"]: r for r in substring_dedup.repeats(docs(spark, rows)).collect()}
    assert {i for i, r in out.items() if r["n_passages"]} == {5, 17, 40}
    assert out[5]["dropped_chars"] == 0 and all(out[i]["dropped_chars"] > 0.7 * len(passage) for i in (17, 40))
    kept = {r["doc_id"]: r["kept_text"] for r in substring_dedup.apply(docs(spark, rows)).collect()}
    assert kept[5] == rows[5][1] and len(kept[17]) == len(rows[17][1]) - out[17]["dropped_chars"] and kept[60] == ""
    raw = np.frombuffer((rows[3][1] * 3).encode(), np.uint8)
    ends, _ = substring_dedup.cuts(raw, np.array([0, len(raw)]))
    assert ends[-1] == len(raw) and all(b - a <= substring_dedup.HIGH for a, b in zip([0, *ends], ends, strict=False))


@pytest.mark.parametrize("longest,share", [(8, 0.98), (6, 0.88)])
def test_short_passages_in_many_contexts(spark, longest, share):
    """Passages of 51 words are found in nearly all contexts, of short words in most; prose without a shared passage is left alone."""
    rng = random.Random(13)
    word = lambda: "".join(rng.choice("abcdefghijklmnoprstuvw") for _ in range(rng.randint(2, longest)))
    rows, n = [], 300
    for i in range(n):
        passage = " ".join(word() for _ in range(51))
        for j in (0, 1):
            rows.append((2 * i + j, " ".join([*(word() for _ in range(rng.randint(20, 60))), passage, *(word() for _ in range(rng.randint(20, 60)))])))
    found = {r["did"]: r["n_passages"] for r in substring_dedup.repeats(docs(spark, rows)).collect()}
    assert sum(found[2 * i] > 0 for i in range(n)) >= share * n
    clean = [(i, " ".join(word() for _ in range(150))) for i in range(300)]
    assert substring_dedup.repeats(docs(spark, clean)).where("n_passages > 0").count() == 0


def test_passages_of_repeated_ids(spark):
    rng = random.Random(14)
    p, x, y, a = prose(rng, 90), prose(rng, 60), prose(rng, 60), prose(rng, 150)
    rows = [(1, f"{p} {x}"), (2, f"{p} {y}"), (2, a), (None, f"{x} {p}"), (None, a[::-1]), (2, a)]
    df = spark.createDataFrame([(*r, "u", 1, 2) for r in rows], "doc_id long, text string, __did string, __rid int, kept_text int")
    out = substring_dedup.apply(df)
    kept = sorted((str(r["doc_id"]), r["text"], r["kept_text"]) for r in out.collect())
    assert [k for _, t, k in kept if t in (a, a[::-1])] == [t for _, t, _ in kept if t in (a, a[::-1])]
    assert all(len(k) < len(t) for d, t, k in kept if p in t and d != "1") and all(k == t for d, t, k in kept if d == "1")
    assert substring_dedup.apply(df.limit(0)).count() == 0


def test_stages_with_clashing_columns(spark, sf):
    import corpus_pipeline as p

    d = spark.read.parquet(f"{sf}/documents.parquet")
    odd = d.withColumns({c: F.lit(i) for i, c in enumerate("__did __rid __kept __kept_text n_lines n_dropped __id keep __lang ord src size target taken label node".split())})
    for name, stage in p.STAGES:
        out = stage(spark, odd, sf)
        assert set(odd.columns) <= set(out.columns) and (name == "mixing" or out.columns == odd.columns), name
        assert 0 < out.count() <= d.count()
    nulls = spark.createDataFrame([(None, None, None, None, None)] * 3 + [(1, "", None, "s", 0)], d.schema)
    assert [stage(spark, nulls, sf).count() for _, stage in p.STAGES] == [4] * 5
    nothing = d.limit(0)
    assert all(stage(spark, nothing, sf).count() == 0 for name, stage in p.STAGES if name in ("line_dedup", "decontaminate"))  # the others' tests have theirs


def test_near_duplicates(spark):
    rng = random.Random(5)
    base = [prose(rng, 150).split(" ") for _ in range(30)]
    rows = [(i, " ".join(w)) for i, w in enumerate(base)]
    for n in range(40):  # near copies of text 0, exact copies of text 1
        w = base[0][:]
        for _ in range(2):
            w[rng.randrange(150)] = "edit%d" % rng.randrange(10**6)
        rows.append((100 + n, " ".join(w)))
        rows.append((200 + n, " ".join(base[1]).upper().replace("É", "é")))
    rows += [(300, None), (301, ""), (302, "few words"), (303, "Few words!"), (None, "few words"), (304, "?!")]
    got = {r["did"]: r["class_id"] for r in near_dedup.classes(docs(spark, rows)).collect()}
    want = {i: 0 if 100 <= (i or 0) < 200 else 1 if 200 <= (i or 0) < 300 else 302 if i == 303 else i for i, _ in rows if i is not None}
    assert got == want
    kept = near_dedup.keep_one(docs(spark, rows))
    assert kept.count() == len({want[i] for i in want}) + 1


def test_components(spark):
    rng = random.Random(6)
    edges = [(rng.randrange(200), rng.randrange(200)) for _ in range(130)] + [(i, i + 1) for i in range(300, 360)]
    parent = {x: x for e in edges for x in e}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        parent[max(a, b)] = min(a, b)
    got = {r["node"]: r["label"] for r in components.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: find(x) for e in edges if e[0] != e[1] for x in e}


def test_quality_model_and_lanes(spark, sf):
    d, l = spark.read.parquet(f"{sf}/../sf0.01/documents.parquet"), spark.read.parquet(f"{sf}/../sf0.01/labels.parquet")
    rows = quality.fit(quality.trusted_documents(d, l))
    small, big = quality.Model(rows), quality.Model(rows, small_model=0)
    a = quality.score(d.limit(60), small, ["doc_id"]).toPandas().sort_values("doc_id")
    b = quality.score(d.limit(60), big, ["doc_id"]).toPandas().sort_values("doc_id")
    assert (a["__n"].values == b["__n"].values).all() and np.allclose(a["__logp"], b["__logp"], rtol=1e-12)
    assert rows.where("ord > 0 and logp > 0").count() == 0
    judged = quality.judge(d, l, ["doc_id"]).join(l, "doc_id").toPandas()
    assert judged[(judged.quality == 1) & (judged.toxic == 0)].keep.mean() > 0.97 and judged[judged.quality == 0].keep.mean() < 0.25
    odd = d.limit(3).select("doc_id", F.lit(None).cast("string").alias("lang"), F.lit(None).cast("string").alias("text"))
    assert quality.judge(odd, l.limit(0), ["doc_id"]).where("keep").count() == 3


def test_model_is_modified_kneser_ney(spark):
    """Against a second estimation with dictionaries of strings."""
    rng = random.Random(12)
    corpus = [("x", " ".join(rng.choice(["abc", "abd", "bcd", "dab", "cab", "aa", "d7d"]) for _ in range(rng.randint(0, 30)))) for _ in range(40)] + [("y", prose(rng, 60)), ("y", "abc"), ("x", None)]
    model = {(r["lang"], r["ord"], r["gram"]): (r["logp"], r["back"]) for r in quality.fit(spark.createDataFrame(corpus, "lang string, text string")).collect()}

    def name(gram, lang):
        hashes, *_ = quality.grams(pa.record_batch([pa.array([lang]), pa.array([gram])], ["lang", "text"]), 1, 0)
        return int(hashes[len(gram) - 1][:1].view(np.int64)[0])

    seen = 0
    for lang in "xy":
        top, at_place = Counter(), {n: set() for n in range(1, 5)}
        for l, t in corpus:
            t = re.sub("[0-9]", "0", t or "") if l == lang else ""
            for i in range(len(t) - 3):
                top[t[i : i + 4]] += 1
                for n in range(1, 5):
                    at_place[n].add(t[i : i + n])
        counts = {4: dict(top)}
        for n in (3, 2, 1):  # in how many ways an n-gram is preceded
            counts[n] = Counter(g[1:] for g in at_place[n + 1])
            counts[n] = {g: c for g, c in counts[n].items() if g in at_place[n]}
        lower = {}
        for n in (1, 2, 3, 4):
            n1, n2, n3, n4 = (sum(c == i for c in counts[n].values()) for i in (1, 2, 3, 4))
            y = n1 / (n1 + 2 * n2) if n1 + 2 * n2 else None
            cut = []
            for i, (a, b) in enumerate(((n1, n2), (n2, n3), (n3, n4)), 1):
                d = i - (i + 1) * y * b / a if y is not None and a else 0.5 * i
                cut.append(min(float(i), max(0.1, d)))
            total, freed = Counter(), Counter()
            for g, c in counts[n].items():
                total[g[:-1]] += c
                freed[g[:-1]] += cut[min(c, 3) - 1]
            here = {}
            for g, c in counts[n].items():
                gamma = freed[g[:-1]] / total[g[:-1]]
                below = 1 / (len(counts[1]) + 1) if n == 1 else lower.get(g[1:], 0.0)
                here[g] = (c - cut[min(c, 3) - 1]) / total[g[:-1]] + gamma * below
                assert np.isclose(model[lang, n, name(g, lang)][0], np.log(here[g])), (lang, g)
                seen += 1
            for ctx in total:
                if n > 1 and ctx in lower:
                    assert np.isclose(model[lang, n - 1, name(ctx, lang)][1], np.log(freed[ctx] / total[ctx]))
            lower = here
    assert seen == sum(n > 0 for _, n, _ in model)


def test_quality_of_nothing_and_of_repeated_rows(spark):
    schema = "doc_id long, lang string, text string, keep int, __lang string, n_scored int"
    labels = spark.createDataFrame([(1, 1, 0)], "doc_id long, quality int, toxic int")
    assert quality.kept(spark.createDataFrame([], schema), labels).count() == 0
    rows = [(1, "en", "some plain words of text", 1, "a", 2)] * 3 + [(None, None, None, 1, "a", 2), (2, "en", "", 1, "a", 2), (3, "en", "#&%#&%#&%#&%#&% \x00" * 30, 1, "a", 2)]
    out = quality.kept(spark.createDataFrame(rows, schema), labels)
    assert out.columns == schema.replace("string", "").replace("long", "").replace("int", "").replace(" ", "").split(",")
    assert sorted(str(r["doc_id"]) for r in out.collect()) == ["1", "1", "1", "2", "None"]


def test_quality_finds_strange_words(spark, sf):
    d, l = spark.read.parquet(f"{sf}/../sf0.01/documents.parquet"), spark.read.parquet(f"{sf}/../sf0.01/labels.parquet")
    large = [spark.read.parquet(f"{sf}/../sf0.1/{x}.parquet") for x in ("documents", "labels")]
    judged = quality.judge(*large, ["doc_id", "lang"]).join(large[1], "doc_id").toPandas()
    good = judged[judged.quality == 1]
    assert good[(good.lang == "en") & (good.toxic == 1)].keep.mean() < 0.2 and good[good.toxic == 0].keep.mean() > 0.97
    parts = quality.split(quality.trusted_documents(d, l)).cache()
    rows = quality.fit(parts.where("not held"))
    small, big = quality.Model(rows), quality.Model(rows, small_model=0)
    held = parts.where("held")
    limits = quality.strange_from(held, small)
    assert limits and limits == quality.strange_from(held, big)
    some = d.where("doc_id % 20 = 0")
    a, b = (quality.score(some, m, ["doc_id"], limits).toPandas().sort_values("doc_id") for m in (small, big))
    assert (a["__words"].values == b["__words"].values).all() and (a["__strange"].values == b["__strange"].values).all() and a["__strange"].sum() > 0


def test_pipeline(spark, sf):
    import corpus_pipeline as p

    d = spark.read.parquet(f"{sf}/documents.parquet")
    at = d
    for _, stage in p.STAGES[:-1]:
        at = stage(spark, at, sf)
        assert at.columns == d.columns
        at = p.table(at, "test")
        assert at.select("doc_id").exceptAll(d.select("doc_id")).count() == 0
    out = p.STAGES[-1][1](spark, at, sf)
    assert out.count() == at.count() > 0.7 * d.count()
    with pytest.raises(ValueError):
        decontaminate.contamination(d, d, bits=50)


def test_pipeline_hands_small_batches(spark, sf, monkeypatch):
    """The memory of an executor: batches are bounded where Python holds texts, and freed memory goes back."""
    import corpus_pipeline as p

    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before, seen = spark.conf.get(key), []
    for module, name in ((p.quality, "kept"), (p.near_dedup, "keep_one")):
        monkeypatch.setattr(module, name, lambda docs, *_: seen.append(int(spark.conf.get(key))) or docs)
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    p.quality_stage(spark, docs, sf)
    p.near_stage(spark, docs, sf)
    assert max(seen) <= 1000 and len(seen) == 2 and spark.conf.get(key) == before


def test_workers_give_back_memory(monkeypatch):
    import pyarrow as pa

    from annlake.llm import common

    calls = []
    monkeypatch.setattr(common, "give_back", lambda: calls.append(1))
    parts = list(common.slices(pa.record_batch([pa.array(["ab", None, "c" * 9])], ["text"]), "text", 4))
    assert [len(x) for x in parts] == [2, 1] and calls == [1]
