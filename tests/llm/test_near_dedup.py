"""Near duplicates against brute force over all pairs."""

import math
import random
import re
from collections import Counter, defaultdict

import numpy as np
import pyarrow as pa
import pytest

from annlake.llm import near_dedup
from annlake.llm.words import Words

WORD = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")


def shingles(text):
    w = WORD.findall(re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    return Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else Counter([tuple(w)] if w else [])


def pairs_by_brute_force(texts, least=0.8):
    """{(i, j): (weighted, plain)} of all pairs that share a shingle, with exact document frequencies."""
    sets = [shingles(t) for t in texts]
    holders = defaultdict(list)
    for i, s in enumerate(sets):
        for g in s:
            holders[g].append(i)
    idf = {g: math.log(1 + len(texts) / len(v)) for g, v in holders.items()}
    together = {(i, j) for v in holders.values() for a, i in enumerate(v) for j in v[a + 1 :]}
    out = {}
    for i, j in together:
        a, b = sets[i], sets[j]
        common = a.keys() & b.keys()
        plain = len(common) / (len(a) + len(b) - len(common))
        if plain >= 0.4:
            low = sum(min(a[g], b[g]) * idf[g] for g in common)
            weighted = low / (sum(n * idf[g] for g, n in a.items()) + sum(n * idf[g] for g, n in b.items()) - low)
            out[i, j] = weighted, plain
    return out


@pytest.mark.parametrize("size", ["0.001", "0.01"])
def test_links_against_all_pairs(spark, sf, size):
    d = spark.read.parquet(f"{sf}/../sf{size}/documents.parquet").select("doc_id", "text")
    rows = d.collect()
    pairs = pairs_by_brute_force([r["text"] for r in rows])
    ids = [r["doc_id"] for r in rows]
    both = {r["did"]: r["class_id"] for r in near_dedup.classes(d).collect()}
    weighted = {r["did"]: r["class_id"] for r in near_dedup.classes(d, plain=False).collect()}
    # Document frequencies from hashed cells shift a weighted similarity by a little, so the border is left out.
    for got, hits in ((both, [p for p, (_, s) in pairs.items() if s >= 0.8]), (both, [p for p, (w, _) in pairs.items() if w >= 0.81]), (weighted, [p for p, (w, _) in pairs.items() if w >= 0.81])):
        found = sum(got[ids[i]] == got[ids[j]] for i, j in hits)
        assert hits and found / len(hits) >= 0.97
    linked = defaultdict(set)
    for (i, j), (w, s) in pairs.items():
        if max(w, s) >= 0.79:
            linked[ids[i]].add(ids[j])
            linked[ids[j]].add(ids[i])
    assert all(linked[i] for i, c in both.items() if i != c)  # no class without a link
    assert all(both[i] == both[c] for i, c in weighted.items())


def test_samples_collide_as_often_as_texts_are_alike():
    rng = np.random.default_rng(3)
    n_docs, doc, ids, weights = 0, [], [], []
    for target in (0.3, 0.5, 0.8, 0.9) * 20:  # pairs with shared and own elements, weights of two sizes
        n = 400
        shared = round(n * 2 * target / (1 + target))
        pool = rng.integers(0, 1 << 32, 2 * n, dtype=np.uint64).astype(np.uint32)
        for own in (pool[shared:n], pool[n : 2 * n - shared]):
            elem = np.sort(np.unique(np.r_[pool[:shared], own]))
            doc.append(np.full(len(elem), n_docs))
            ids.append(elem)
            weights.append(np.where(elem % 3 == 0, 1.5, 6.0))
            n_docs += 1
    sig = near_dedup.samples(np.concatenate(doc), np.concatenate(ids), np.concatenate(weights), n_docs)
    least = near_dedup.least_hashes(np.concatenate(doc), np.concatenate(ids), n_docs)
    errors = []
    for i in range(0, n_docs, 2):
        common, a, b = np.intersect1d(ids[i], ids[i + 1], return_indices=True)
        low = weights[i][a].sum()
        errors.append(((sig[i] == sig[i + 1]).mean() - low / (weights[i].sum() + weights[i + 1].sum() - low), (least[i] == least[i + 1]).mean() - len(common) / (len(ids[i]) + len(ids[i + 1]) - len(common))))
    assert (np.abs(np.mean(errors, axis=0)) < 0.02).all() and (np.std(errors, axis=0) < 0.08).all()


def test_similarities_are_exact():
    rng = random.Random(4)
    words = [f"w{i}" for i in range(12)]
    texts = [" ".join(rng.choice(words) for _ in range(rng.randint(1, 60))) for _ in range(30)] + ["same words again " * 20, "same words again " * 30]
    batch = pa.record_batch([pa.array(range(len(texts))), pa.array(texts)], ["did", "text"])
    doc, ids, tf, _ = near_dedup.elements(batch, 1)
    idf = np.random.default_rng(1).random(1 << near_dedup.CELLS).astype(np.float32) + 0.1
    cut = np.searchsorted(doc, np.arange(len(texts) + 1))
    vecs = [ids[a:b].tobytes() + tf[a:b].astype(np.uint16).tobytes() for a, b in zip(cut[:-1], cut[1:])]
    weighted, plain = near_dedup.similarities(vecs, idf)
    sets = [dict(zip(ids[a:b].tolist(), tf[a:b].tolist())) for a, b in zip(cut[:-1], cut[1:])]
    w = lambda g: float(idf[g >> (32 - near_dedup.CELLS)])
    for i, x in enumerate(sets):
        for j, y in enumerate(sets[:i]):
            low = sum(min(x[g], y[g]) * w(g) for g in x.keys() & y.keys())
            assert np.isclose(weighted[i, j], low / (sum(n * w(g) for g, n in x.items()) + sum(n * w(g) for g, n in y.items()) - low))
            assert np.isclose(plain[i, j], len(x.keys() & y.keys()) / len(x.keys() | y.keys()))
    some = near_dedup.similarities(vecs, idf, 7)
    assert np.allclose(some[0], weighted[:7, 7:]) and np.allclose(some[1], plain[:7, 7:])
    assert Words(batch.column(1)).first[-1] == sum(len(t.split()) for t in texts)


def test_large_buckets_by_pairs_of_blocks(spark, monkeypatch):
    """With tiny blocks and no pivots, groups far larger than a block are still found whole, and strangers stay out."""
    monkeypatch.setattr(near_dedup, "BLOCK", 4)
    monkeypatch.setattr(near_dedup, "PIVOTS", 0)
    rng = random.Random(9)
    rows, want = [], {}
    for g in range(3):
        base = [f"g{g}x{rng.randrange(10**6)}" for _ in range(120)]
        for n in range(25):
            w = base[:]
            w[rng.randrange(120)] = f"edit{rng.randrange(10**9)}"
            rows.append((g * 100 + n, " ".join(w)))
            want[g * 100 + n] = g * 100
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r["did"]: r["class_id"] for r in near_dedup.classes(df).collect()} == want


def test_repeated_ids_link_all_their_texts(spark):
    rng = random.Random(10)
    one, two = ([f"{c}{rng.randrange(10**6)}" for _ in range(90)] for c in "ab")
    near = lambda w: " ".join([*w[:40], "edit%d" % rng.randrange(10**6), *w[41:]])
    rows = [(2, " ".join(one)), (2, " ".join(two)), (5, near(one)), (6, near(two)), (7, " ".join(two)), (9, "alone " + near(one[::-1]))] * 2
    df = spark.createDataFrame([(*r, "x", 1) for r in rows], "doc_id long, text string, __did string, _did int")
    assert {r["did"]: r["class_id"] for r in near_dedup.classes(df).collect()} == {2: 2, 5: 2, 6: 2, 7: 2, 9: 9}
    kept = near_dedup.keep_one(df)
    assert kept.columns == df.columns and sorted({r["doc_id"] for r in kept.collect()}) == [2, 9]
    empty = spark.createDataFrame([], "doc_id long, text string")
    assert near_dedup.classes(empty).count() == 0 and near_dedup.keep_one(empty).count() == 0
