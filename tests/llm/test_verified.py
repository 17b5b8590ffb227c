"""Near copies of the pipeline: exact links inside chains of fingerprints, and which row of a group stays."""

import random
from collections import Counter

import corpus_pipeline
import numpy as np
import pytest
from test_duplicates import reach

from textrel.llm import simhash


def shingles(text):
    words = (text or "").lower().split()
    return Counter(tuple(words[i : i + 5]) for i in range(max(1, len(words) - 4))) if words else Counter()


def cosine(a, b):
    if not a or not b:
        return float(not a and not b)
    dot = sum(n * b[s] for s, n in a.items())
    return dot / (sum(n * n for n in a.values()) * sum(n * n for n in b.values())) ** 0.5 + 1e-12


def similar(bags):
    return [(i, j) for i in range(len(bags)) for j in range(i) if cosine(bags[i], bags[j]) >= 0.8]


def chains():
    """Texts whose neighbours in a chain are near 0.8, so that many fingerprints link and not all texts do."""
    rng, texts = random.Random(5), []
    for g in range(30):
        words = [f"w{rng.randrange(5000)}" for _ in range(300)]
        for k in range(8):
            texts.append(" ".join(words))
            for at in range(7 * (k % 4), 300, 20)[: 6 + g % 8]:
                words[at] = f"new{g}-{k}-{at}"
    return texts


@pytest.mark.parametrize("block", [512, 3])
def test_links_are_verified(spark, block):
    texts = [*chains(), "a b", "A  b", "", None]
    bags = [shingles(t) for t in texts]
    prints = [np.frombuffer(simhash.wide_fingerprint(simhash.shingle_hashes((t or "").encode(), 5)), np.uint8) for t in texts]
    budget = simhash.wide_shape(len(texts), 0.8, 1e-3)[0]
    near = [(i, j) for i in range(len(texts)) for j in range(i) if np.bitwise_count(prints[i] ^ prints[j]).sum() <= budget]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {r.doc_id: (r.component, r.kept) for r in simhash.wide_near_duplicates(docs, block=block).collect()}
    label = reach(len(texts), similar(bags))
    assert [got[i] for i in range(len(texts))] == [(label[i], label[i] == i) for i in range(len(texts))]
    assert reach(len(texts), near) != label


def test_the_stage_keeps_what_no_similar_text_leads_to(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    rows = sorted((r.doc_id, shingles(r.text)) for r in docs.select("doc_id", "text").collect())
    label = reach(len(rows), similar([b for _, b in rows]))
    kept = {r.doc_id for r in corpus_pipeline.drop_near_copies(spark, docs, sf).collect()}
    assert kept == {rows[i][0] for i in set(label)}


def test_production_setting_finds_links_at_the_threshold():
    """Pairs at the very threshold are within the budget and meet in a table, but for a few in a thousand."""
    rng, within, met, n = random.Random(3), 0, 0, 400
    budget, lead, share, tables = simhash.wide_shape(1 << 20, 0.8, 1e-3)
    chosen = [np.random.default_rng([simhash.SEED, t]).permutation(512)[:lead] for t in range(tables)]
    for _ in range(n):
        base = np.array([rng.getrandbits(64) for _ in range(300)], np.uint64)
        other = base.copy()
        other[:60] = [rng.getrandbits(64) for _ in range(60)]  # 240 of 300 in common: cosine 0.8
        bits = np.unpackbits(np.frombuffer(simhash.wide_fingerprint(base), np.uint8) ^ np.frombuffer(simhash.wide_fingerprint(other), np.uint8), bitorder="little")
        within += bits.sum() <= budget
        met += any(bits[at].sum() <= share for at in chosen)
    assert within >= 0.995 * n and met >= 0.99 * n


def test_no_row_goes_for_another_text_of_its_key(spark):
    long = " ".join(f"w{i}" for i in range(40))
    rows = [(1, long, "x"), (1, "quite another text of this key", "x"), (1, long, "b"), (2, long, "x"), (None, "keyless and alone here now", "x"), (None, long, "x"), (None, "keyless and alone here now", "a"), (3, None, "x"), (3, "", "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, h1 string")
    found = simhash.wide_near_duplicates(docs)
    kept = [tuple(r) for r in simhash.one_of_each(docs, found).collect()]
    assert sorted(kept, key=str) == sorted([(1, long, "b"), (1, "quite another text of this key", "x"), (None, "keyless and alone here now", "a"), kept[[k[0] for k in kept].index(3)]], key=str)
    assert sum(k[0] == 3 for k in kept) == 1
    assert simhash.one_of_each(docs.where("false"), simhash.wide_near_duplicates(docs.where("false"))).count() == 0


def test_cuts_and_tables_find_links_at_the_threshold(monkeypatch):
    """Pairs that differ as pairs at the threshold do meet in a part of a cut and then in a table, whatever the number of nodes."""
    rng, n = np.random.default_rng(4), 300
    monkeypatch.setattr(simhash, "WIDE_FEW", 1)
    for count in (1000, 2_400_000):
        budget, depth, cuts, tables = simhash.wide_cuts(count, 0.8, 1e-3)
        base = rng.integers(0, 2**64, (n, 8), dtype=np.uint64)
        flips = np.packbits(rng.random((n, 512)) < np.arccos(0.8) / np.pi, axis=1).view(np.uint64)
        within, met = np.bitwise_count(flips).sum(axis=1) <= budget, np.zeros(n, bool)
        for t in range(cuts):
            at = np.random.default_rng([simhash.SEED, t]).permutation(512)[:depth]
            same = ~np.unpackbits(flips.view(np.uint8), axis=1, bitorder="little")[:, at].any(axis=1) & ~met
            if same.any():
                union = simhash.LocalUnion(2 * same.sum())
                simhash.wide_pairs(np.concatenate((base[same], base[same] ^ flips[same])), t, tables, budget, union)
                met[same] = union.label[: same.sum()] == union.label[same.sum() :]
        assert within.sum() >= 0.99 * n and met.sum() >= 0.99 * within.sum()


def test_work_of_many_texts():
    """At 6 GB of documents a fingerprint goes to a few tens of tasks, and meets a few hundred others by chance."""
    count = 2_400_000
    _, depth, cuts, tables = simhash.wide_cuts(count, 0.8, 1e-3)
    assert cuts <= 50 and count / 2**depth <= simhash.WIDE_NODE
    assert cuts * tables * count / 2**depth / 2**simhash.WIDE_LEAD <= 10_000  # the tries before: 84 thousand in 208 copies


def test_tables_link_what_brute_force_links(monkeypatch):
    rng = np.random.default_rng(6)
    wide = rng.integers(0, 2**64, (60, 8), dtype=np.uint64)
    wide = np.concatenate((wide, *(wide[k::3] ^ np.packbits(rng.random((20, 512)) < 0.1 + 0.1 * k, axis=1).view(np.uint64) for k in range(3))))
    keys = rng.integers(0, 3, len(wide)).astype(np.uint16)
    near = [(i, j) for i in range(len(wide)) for j in range(i) if keys[i] == keys[j] and np.bitwise_count(wide[i] ^ wide[j]).sum() <= 136]
    for chunk in (1, 7, 1 << 15):
        monkeypatch.setattr(simhash, "WIDE_CHUNK", chunk)
        union = simhash.LocalUnion(len(wide))
        simhash.table_pairs(keys, wide, 136, union)
        assert near and union.label.tolist() == reach(len(wide), near)
