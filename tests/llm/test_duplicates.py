"""Near-duplicates and repeated passages against brute force."""

import hashlib
import random
import re

import edge
import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from textrel.llm import repeats, simhash, vectors
from textrel.llm.components import LocalUnion, connected_components
from textrel.scratch import Scratch

SPACES = re.compile("[^\x20\x09-\x0d]+")
LOWER = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})


def reach(n, linked):
    label = list(range(n))
    changed = True
    while changed:
        changed = False
        for i, j in linked:
            m = min(label[i], label[j])
            changed |= label[i] != m or label[j] != m
            label[i] = label[j] = m
    return label


def plain_print(text, size):
    words = SPACES.findall((text or "").translate(LOWER))
    shingles = [" ".join(words[i : i + size]) for i in range(max(1, len(words) - size + 1))] if words else []
    h = [xxhash.xxh64_intdigest(s.encode(), 42) for s in shingles]
    return sum(1 << k for k in range(64) if 2 * sum(x >> k & 1 for x in h) > len(h))


@pytest.mark.parametrize("budget, lead, node", [(4, 1, 4096), (4, 1, 2), (8, 2, 4), (3, 0, 2)])
def test_simhash(spark, budget, lead, node):
    rows = edge.rows()
    got = simhash.near_duplicates(edge.frame(spark), 4, budget, lead_errors=lead, node_size=node).collect()
    prints = {r.doc_id: None for r in got}
    keyed = [r for r in rows if r[0] is not None]
    p = [plain_print(r[1], 4) for r in keyed]
    label = reach(len(p), [(i, j) for i in range(len(p)) for j in range(i) if bin(p[i] ^ p[j]).count("1") <= budget])
    least = {}
    for l, r in zip(label, keyed):
        least[l] = min(least.get(l, r[0]), r[0])
    assert sorted((r.doc_id, r.fp & (1 << 64) - 1, r.component) for r in got if r.doc_id is not None) == sorted((r[0], x, least[l]) for r, x, l in zip(keyed, p, label))
    assert len(got) == len(rows) and None in prints


@settings(max_examples=40, deadline=None)
@given(st.integers(0, 10**6), st.sampled_from([(4, 1), (8, 2), (2, 0)]))
def test_trie_links_all(seed, shape):
    """Clusters around random centres, far more linked pairs than chance gives."""
    budget, lead = shape
    rng = np.random.default_rng(seed)
    centres = rng.integers(0, 1 << 64, 12, np.uint64)
    rows = np.unique(np.concatenate([c ^ (np.uint64(1) << rng.integers(0, 64, 25).astype(np.uint64)) for c in centres] + [centres]))
    parts = budget // (lead + 1) + 1
    union = LocalUnion(len(rows))
    for p in range(parts):
        width = [64 // parts + (k < 64 % parts) for k in range(parts)]
        by = np.uint64(sum(width[:p]))
        turned = rows << by | rows >> (np.uint64(64) - by) if by else rows.copy()
        order = np.argsort(turned)
        own = LocalUnion(len(rows))
        simhash.trie_pairs(turned[order], 0, 0, width[p], lead, budget, own)
        a, b = own.edges()
        union.link(order[a], order[b])
    near = np.argwhere(np.bitwise_count(rows[:, None] ^ rows[None, :]) <= budget)
    assert union.label.tolist() == reach(len(rows), near.tolist())


def test_simhash_empty(spark):
    assert simhash.near_duplicates(edge.empty(spark), 4, 4).count() == 0
    assert simhash.one_of_each(edge.empty(spark), simhash.wide_near_duplicates(edge.empty(spark))).count() == 0


def test_one_of_each(spark):
    kept = simhash.one_of_each(edge.frame(spark), simhash.near_duplicates(edge.frame(spark), 4, 0))
    ids = [r.doc_id for r in kept.collect()]
    assert kept.columns == edge.frame(spark).columns
    assert 3 in ids and 40 not in ids and 41 not in ids and ids.count(5) == 1 and ids.count(None) == 2


def test_components(spark):
    rng = random.Random(2)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(220)] + [(k, k + 1) for k in range(400, 460)]
    got = {r.node: r.root for r in connected_components(spark.createDataFrame(edges, "a long, b long"), Scratch(spark, "t")).collect()}
    label = reach(500, edges)
    assert got == {n: label[n] for e in edges if e[0] != e[1] for n in e if label[n] != n}
    assert connected_components(spark.createDataFrame([], "a long, b long"), Scratch(spark, "t")).count() == 0


@pytest.mark.parametrize("block_bytes", [1 << 23, 500])
def test_repeats(spark, block_bytes):
    rows = edge.rows()
    got = repeats.repeated_windows(edge.frame(spark), 13, block_bytes=block_bytes, with_text=True).collect()
    first, words = {}, [SPACES.findall(r[1] or "") for r in rows]
    order = [r[0] if r[0] is not None else 1 << 63 for r in rows]
    for o, w in zip(order, words):
        for j in range(len(w) - 12):
            k = tuple(w[j : j + 13])
            first[k] = min(first.get(k, o), o)
    expected = []
    for r, o, w in zip(rows, order, words):
        gone = {i for j in range(len(w) - 12) if first[tuple(w[j : j + 13])] < o for i in range(j, j + 13)}
        kept = " ".join(x for i, x in enumerate(w) if i not in gone)
        expected.append((r[0], len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest(), kept))
    assert sorted(map(str, (tuple(r) for r in got))) == sorted(map(str, expected))
    assert any(e[2] for e in expected)
    assert repeats.repeated_windows(edge.empty(spark)).count() == 0


def test_sketches_add_up():
    """Estimates are never below the counts, whichever way the sketches are added, and seldom above."""
    rng = np.random.default_rng(1)
    cells = [np.unique(rng.integers(0, 1 << 16, 5000), return_counts=True) for _ in range(6)]
    sums, back = repeats.Sketch(1 << 16), repeats.Sketch(1 << 16)
    for some, counts in cells:
        again = repeats.Sketch.unpack(repeats.Sketch.pack(some.astype(np.uint64), counts), len(some))
        assert (again[0] == some).all() and (again[1] == np.minimum(counts, repeats.FULL)).all()
        sums.add(*again)
    for some, counts in reversed(cells):
        back.add(some, np.minimum(counts, repeats.FULL).astype(np.uint8))
    exact = np.bincount(np.concatenate([np.repeat(*c) for c in cells]), minlength=1 << 16)
    assert (sums.counts == np.minimum(exact, repeats.FULL)).all() and (sums.counts == back.counts).all()


def test_few_single_windows_pass_the_sketch():
    texts = [" ".join(f"w{n}-{i}" for i in range(4000)).encode() for n in range(4)]
    block, bits = repeats.Block(texts, 13), (4 * 4000 * repeats.CELLS_PER_WINDOW).bit_length()
    passed = np.ones(len(block.hashes), bool)
    for row in range(repeats.DEPTH):
        _, cell, counts = np.unique(block.cells(row, bits), return_inverse=True, return_counts=True)
        passed &= counts[cell] >= 2
    assert passed.mean() < 0.02


def test_vectors(spark):
    rng = np.random.default_rng(4)
    base = rng.standard_normal((30, 16))
    rows = [(i, v.tolist()) for i, v in enumerate(base)]
    rows += [(100 + i, (base[i % 10] + 0.05 * rng.standard_normal(16)).tolist()) for i in range(60)]
    rows += [(200, base[3].tolist()), (201, base[3].tolist()), (202, (2 * base[3]).tolist()), (5, base[5].tolist())]
    rows += [(300, None), (301, [0.0] * 16), (302, [float("nan")] * 16), (303, [None] * 16), (304, []), (305, [1.0, 2.0]), (306, [2.0, 4.0]), (None, base[3].tolist())]
    for block, kind in ((1024, "double"), (4, "double"), (4, "float")):
        if kind == "float":
            rows = [(k, v and [None if x is None else float(np.float32(x)) for x in v]) for k, v in rows]
        frame = spark.createDataFrame([(*r, "x", 0) for r in rows], f"vec_id long, embedding array<{kind}>, kept string, n_links int")
        got = sorted((r.vec_id, r.n_links, r.component_id, r.kept) for r in vectors.near_vectors(frame, 0.95, 1e-6, block=block).collect() if r.vec_id is not None)
        good = [i for i, (k, v) in enumerate(rows) if k is not None and v and None not in v and np.isfinite(v).all() and any(v)]
        cos = lambda a, b: len(a) == len(b) and np.dot(a, b) / np.sqrt(np.dot(a, a) * np.dot(b, b)) >= 0.95
        links = [(i, j) for i in good for j in good if i != j and cos(rows[i][1], rows[j][1])]
        label = reach(len(rows), links)
        least = {}
        for i in good:
            least[label[i]] = min(least.get(label[i], rows[i][0]), rows[i][0])
        expected = sorted((k, sum(a == i for a, _ in links), least.get(label[i], k), least.get(label[i], k) == k) for i, (k, _) in enumerate(rows) if k is not None)
        assert got == expected
    assert vectors.near_vectors(frame.where("false")).count() == 0


@pytest.mark.parametrize("sf", ["/root/testdata/sf0.001", "/root/testdata/sf0.1"])
def test_recall_on_the_given_vectors(spark, sf):
    e = spark.read.parquet(f"{sf}/embeddings.parquet")
    found = vectors.near_vectors(e).agg(F.sum("n_links")).first()[0]
    x = np.array([r.embedding for r in e.select("embedding").collect()], np.float64)
    x /= np.linalg.norm(x, axis=1)[:, None]
    exact = int((x @ x.T >= 0.95).sum()) - len(x)
    assert exact * 0.995 <= found <= exact


def test_wide_simhash(spark):
    """Copies with a few words changed link, unrelated texts do not."""
    rng = random.Random(8)
    fresh = lambda n: " ".join(f"w{rng.randrange(5000)}" for _ in range(n))
    rows, group = [], {}
    for g in range(40):
        text = fresh(120)
        for k in range(1 + g % 4):
            words = text.split()
            for at in rng.sample(range(120), k and 2):  # at most ten of about 116 shingles: similarity above 0.8
                words[at] = "new"
            group[len(rows)] = g
            rows.append((len(rows), " ".join(words)))
    rows += [(1000 + n, t) for n, t in enumerate(["a b", "a", "b c d", "", None])]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for node in (1 << 18, 8):
        got = {r.doc_id: r.component for r in simhash.wide_near_duplicates(docs, node_size=node).collect()}
        for d, g in group.items():
            assert got[d] == min(x for x, y in group.items() if y == g)
        assert [got[1000 + n] for n in range(5)] == [1000, 1001, 1002, 1003, 1003]
