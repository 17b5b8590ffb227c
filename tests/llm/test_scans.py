"""Decontamination, secret scans, chat snapshots and toxicity."""

import hashlib
import random
import re
import zlib

import edge
import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from oracle import compare

from textrel.llm import chat, decontaminate, registry, secret_scan, toxicity

WORD = re.compile("[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")
LOWER = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})


def items():
    docs = [r[1] for r in edge.rows()]
    return [(1, docs[0][:80]), (2, "One"), (10, " ".join(docs[2].split()[:14]).upper()), (11, None), (12, ""), (13, docs[0][:80]), (None, docs[4])]


def plain_hits(rows, bench, size=10):
    windows = {}
    for i, t in bench:
        w = WORD.findall((t or "").translate(LOWER))
        for j in range(max(len(w) - size + 1, min(1, len(w)))):
            windows.setdefault(tuple(w[j : j + size]), set()).add(i)
    for r in rows:
        w = WORD.findall((r[1] or "").translate(LOWER))
        hit, found = set(), set()
        for p, named in windows.items():
            for j in range(len(w) - len(p) + 1):
                if tuple(w[j : j + len(p)]) == p:
                    hit |= set(range(j, j + len(p)))
                    found |= named - {None}
        yield r[0], len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(map(str, found))).encode()).hexdigest(), bool(hit)


def test_decontamination(spark):
    bench = spark.createDataFrame(items(), "item_id long, text string")
    docs = edge.frame(spark)
    expected = sorted(map(str, plain_hits(edge.rows(), items())))
    assert sorted(str(tuple(r)) for r in decontaminate.contamination(docs, bench).collect()) == expected
    hits = lambda df: sorted(str((r.doc_id, r.n_words, [tuple(s) for s in r.spans or []], r["items"])) for r in df.collect())
    one = hits(decontaminate.find_benchmark(docs, bench))
    assert one == hits(decontaminate.find_benchmark(docs, bench, block_bytes=60)) == hits(decontaminate.find_benchmark(docs, bench, shard_words=40))
    assert decontaminate.contamination(edge.empty(spark), bench).count() == 0
    assert not any(r.contaminated for r in decontaminate.contamination(docs, bench.where("false")).collect())


def test_spans_are_cut(spark):
    bench = spark.createDataFrame(items(), "item_id long, text string")
    first = items()[2][1].split()
    joint = (900, " ".join(["lead", *first[:7], *first, *first[7:], "rest"]))  # the cut brings another copy together
    docs = edge.frame(spark, [*edge.rows(), (*joint, None, 1, "s", "s", "s", "f")])
    for block_bytes in (1 << 20, 60):
        cut = decontaminate.find_benchmark(docs, bench, cut=True, block_bytes=block_bytes).select("doc_id", "text").collect()
        assert not any(n for _, _, n, *_ in plain_hits([(r.doc_id, r.text) for r in cut], items()))
        assert next(r.text for r in cut if r.doc_id == 900).split() == ["lead", "rest"]
    assert any(n for _, _, n, *_ in plain_hits(edge.rows(), items()))
    clean = {r[0]: r[1] for r, h in zip(edge.rows(), plain_hits(edge.rows(), items())) if not h[5]}
    assert all(r.text == clean[r.doc_id] for r in cut if r.doc_id in clean and r.doc_id not in (5, None))


def plain_secrets(text):
    out = []
    for n, r in enumerate(secret_scan.BASE_RULES):
        for m in re.finditer(r.pattern, text or ""):
            if len(m.group(r.group)) >= r.least:
                out.append((m.start(), n, m.end(), r.kind))
    return sorted(out)


PIECES = st.sampled_from(["password", "Api_Key", "apikey", "token", "secret", "=", ": ", " ", '"', "AKIA", "Q7" * 9, "0af3" * 6, "deadbeef", "é😀", "x_-/", "\n", "abc123"])


@settings(max_examples=15, deadline=None)
@given(texts=st.lists(st.lists(PIECES, max_size=14).map("".join), min_size=1, max_size=12))
def test_secrets(spark, texts):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    found = {r.doc_id: [tuple(s) for s in r.secrets] for r in secret_scan.find_secrets(docs).collect()}
    assert found == {i: plain_secrets(t) for i, t in enumerate(texts)}


def test_secret_edges(spark):
    docs = edge.frame(spark)
    found = secret_scan.find_secrets(docs).collect()
    assert sorted(str((r.doc_id, [tuple(s) for s in r.secrets])) for r in found) == sorted(str((r[0], plain_secrets(r[1]))) for r in edge.rows())
    text = {r.doc_id: r.text for r in secret_scan.redact(docs).collect()}
    marked = next(r[0] for r in edge.rows() if edge.SECRET in (r[1] or ""))
    assert text[marked] == "see [SECRET] [SECRET], [SECRET]"
    assert secret_scan.redact(docs).columns == docs.columns
    assert secret_scan.report(edge.empty(spark)).count() == 0


def test_trigram_queries():
    assert secret_scan.trigram_query(r"AKIA[A-Z0-9]+") == [[frozenset({"aki", "kia"})]]
    assert secret_scan.trigram_query(r"[0-9a-f]+") == []
    assert secret_scan.trigram_query(r"ab") == []
    assert [set(x) for x in secret_scan.trigram_query(r"(abc|wxyz)\d+end")] == [{frozenset({"abc"}), frozenset({"wxy", "xyz"})}, {frozenset({"end"})}]
    assert secret_scan.trigram_query(r"(abc)?\d") == []


@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_oracles(spark, sf, name):
    compare(spark, sf, registry.QUERIES[name], registry.ORACLES[name])


def test_snapshots(spark):
    turns = [(1, 0, "user", "hi"), (2, 0, "user", "hi"), (2, 1, "assistant", "yo"), (3, 0, "user", "hi"), (3, 1, "assistant", "yo"), (4, 0, "user", None), (5, 0, "user", ""), (6, 0, "user", "hi"), (6, 0, "user", "hi"), (None, 0, "user", "lost")]
    got = {r.conv_id: r.rendered for r in chat.format_conversations(spark.createDataFrame(turns, "conv_id long, turn long, role string, text string")).collect()}
    assert set(got) == {2, 4, 6, None}
    assert got[2] == "<|im_start|>user\nhi<|im_end|>\n<|im_start|>assistant\nyo<|im_end|>\n"
    assert chat.format_conversations(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0


def test_snapshots_equal_brute_force(spark):
    """Conversations that often share prefixes, are cut short, or are copies."""
    rng = random.Random(6)
    base = [[(rng.choice(["user", "assistant"]), rng.choice("abc")) for _ in range(rng.randint(1, 9))] for _ in range(25)]
    talks = {}
    for n in range(250):
        said = list(rng.choice(base))[: rng.randint(1, 9)]
        if rng.random() < 0.3:
            said.append(("user", rng.choice(["a", "", "long " * 5000])))
        talks[n] = said
    turns = [(n, k, role, text, "x", 1) for n, said in talks.items() for k, (role, text) in enumerate(said)]
    rng.shuffle(turns)
    frame = spark.createDataFrame(turns, "conv_id long, turn long, role string, text string, rendered string, n long")
    got = {r.conv_id: (r.n_turns, r.rendered) for r in chat.format_conversations(frame).collect()}
    maximal = {n: s for n, s in talks.items() if not any(o[: len(s)] == s and (len(o) > len(s) or m < n) for m, o in talks.items() if m != n)}
    assert len(maximal) < len(talks) / 2
    assert got == {n: (len(s), "".join(f"<|im_start|>{r}\n{t}<|im_end|>\n" for r, t in s)) for n, s in maximal.items()}


def test_gradient_is_the_slope_of_the_noisy_or():
    """A plain restatement: a document is clean if each of its sentences is, with one logistic score each."""
    texts = ["red hat. blue sky", "red red. awful day. sky", "", "awful hat"]
    y = np.array([False, True, False, True])
    ids = {f: i for i, f in enumerate(["red", "hat", "awful", "sky"])}
    rng = np.random.default_rng(2)
    w, bias, balance, ridge = rng.normal(size=4), -0.3, np.array([1.0, 2.0, 1.0, 2.0]), 0.01

    def loss(w, bias):
        total = 0.0
        for text, toxic, weight in zip(texts, y, balance):
            clean = 1.0
            for sentence in text.split("."):
                if words := sentence.split():
                    z = bias + sum(w[ids[x]] for x in set(words) if x in ids)
                    clean *= 1 - 1 / (1 + np.exp(-z))
            total -= weight * np.log(1 - clean if toxic else clean)
        return total / len(texts) + ridge * (w**2).sum() / 2

    got = toxicity.SentenceModel.gradient(*toxicity.SentenceModel.sentences(texts, ids), w, bias, y, balance, ridge)
    step = 1e-6
    slopes = [(loss(w + step * np.eye(4)[i], bias) - loss(w - step * np.eye(4)[i], bias)) / (2 * step) for i in range(4)]
    assert got == pytest.approx([*slopes, (loss(w, bias + step) - loss(w, bias - step)) / (2 * step)], abs=1e-6)


def test_a_long_first_text_does_not_empty_the_sample(spark):
    rows = [(k, f"awful zzz thing here {k}. " * (5000 if k == 1 else 1) if k % 2 else f"good words here {k}.") for k in range(60)] + [(7, "again awful zzz thing.")]
    labels = spark.createDataFrame([(k, k % 2) for k in range(60)], "doc_id long, toxic int")
    model = toxicity.fit(spark.createDataFrame(rows, "doc_id long, text string"), labels, sample_bytes=2000)
    assert len(model.ids) and model.score("awful zzz thing", toxicity.Known(model.ids))[0] > 0.5


def test_toxicity(spark, sf):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    out = toxicity.toxicity(docs, labels).join(labels, "doc_id").where("held_out").collect()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in out)
    assert sum(r.predicted == r.toxic for r in out) / len(out) > 0.95
    assert sum(r.predicted for r in out if r.toxic) / sum(r.toxic for r in out) > 0.75
    assert sum(r.predicted for r in out if not r.toxic) / len(out) < 0.01
    assert all(bool(r.offending) == (r.n_offending > 0) for r in out) and any(s.score >= 0.5 for r in out for s in r.offending)


def test_noisy_or_finds_the_sentence():
    texts = [f"good words here {k}. nothing wrong {k}." for k in range(60)] + [f"good words {k}. you awful zzz thing {k}. bye {k}." for k in range(20)]
    model = toxicity.SentenceModel.fit(texts, [0] * 60 + [1] * 20)
    score, guilty = model.score("all fine. an awful zzz day. the end.", toxicity.Known(model.ids))
    assert score > 0.5 and [g[:2] for g in guilty] == [(9, 26)]
    assert model.score("", toxicity.Known(model.ids)) == (0.0, [])


def test_toxicity_edges(spark):
    labels = spark.createDataFrame([(0, 1), (0, 0), (1, 0), (2, None), (3, 0), (99, 1), (None, 1)], "doc_id long, toxic int")
    out = toxicity.toxicity(edge.frame(spark), labels).collect()
    assert len(out) == len(edge.rows()) and all(0 <= r.score <= 1 for r in out)
    assert toxicity.toxicity(edge.empty(spark), labels).count() == 0
