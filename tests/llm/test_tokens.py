"""Token files, separator scans and packing: exact round trips."""

import zlib
from collections import defaultdict
from functools import lru_cache

import edge
import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from textrel.llm import encoding, packing, separators, token_files
from textrel.llm.registry import BYTE_BPE, WORD_BPE
from textrel.scratch import Scratch


@lru_cache
def untouched(path, plain=False):
    found = Tokenizer.from_file(path)
    if plain:
        found.encode_special_tokens = True
    return found


def library(path, texts, end, plain=False):
    return [np.array(untouched(path, plain).encode(t or "", add_special_tokens=False).ids + [end], "<u4") for t in texts]


MARKED = st.lists(st.sampled_from(["<|endoftext|>", "<|startoftext|>", "<|endof", "text|>", "a", " ", "É", "|"]), max_size=6).map("".join)


@pytest.mark.parametrize("plain", [False, True])
@pytest.mark.parametrize("path", [BYTE_BPE, WORD_BPE])
@settings(max_examples=100, deadline=None)
@given(texts=st.lists(st.one_of(st.text(max_size=40), st.text(alphabet="ab É'.,\n\t |0ﬁſ́ ", max_size=30), MARKED), max_size=6))
def test_encoder_equals_library(path, plain, texts):
    enc = encoding.encoder(path, plain)
    got = [np.frombuffer(x, enc.dtype).tolist() for x in enc.encode(texts)]
    assert got == [untouched(path, plain).encode(t, add_special_tokens=False).ids for t in texts]


def test_special_strings():
    """What the library makes of its special tokens' strings in a text, and what files need that use them as marks."""
    for path, plain, ids in ((BYTE_BPE, False, 3), (BYTE_BPE, True, 9), (WORD_BPE, False, 3)):
        enc = encoding.encoder(path, plain)
        got = np.frombuffer(enc.encode(["a<|endoftext|>b"])[0], enc.dtype).tolist()
        assert got == untouched(path, plain).encode("a<|endoftext|>b", add_special_tokens=False).ids and len(got) == ids
    assert 50256 not in np.frombuffer(encoding.encoder(BYTE_BPE, True).encode(["a <|endoftext|> b"])[0], "<u2")


@settings(max_examples=80, deadline=None)
@given(st.lists(st.integers(0, 1 << 40), max_size=400))
def test_elias_fano(values):
    values = sorted(values)
    ef = token_files.EliasFano.from_bytes(token_files.EliasFano.of(np.array(values, np.uint64)).to_bytes())
    assert ef.all().tolist() == values
    for i in range(0, len(values), 7):
        assert ef.select(i) == values[i]
        assert ef.select_run(i, min(len(values), i + 150)).tolist() == values[i : i + 150]
        assert ef.last_at_most(values[i]) == max(k for k, v in enumerate(values) if v <= values[i])


def test_elias_fano_space():
    starts = np.cumsum(np.full(100_000, 700))
    assert len(token_files.EliasFano.of(starts).to_bytes()) < 100_000 * 13 / 8  # 2 + log2(700) bits and the samples


def test_token_files(spark):
    docs = edge.frame(spark).repartition(3)
    got = token_files.token_offsets(spark, docs, BYTE_BPE, 0).orderBy("doc_no").collect()
    ids = library(BYTE_BPE, [r[1] for r in edge.rows()], 0)
    seen = sorted(((r.doc_id, r.n_tokens, r.ids_crc32) for r in got), key=str)
    assert seen == sorted(((o[0], len(x), zlib.crc32(x.tobytes())) for o, x in zip(edge.rows(), ids)), key=str)
    assert [r.doc_id for r in got] == sorted((r.doc_id for r in got), key=lambda k: (k is not None, k or 0))
    assert [r.start for r in got] == [0, *np.cumsum([r.n_tokens for r in got])[:-1].tolist()]
    assert token_files.token_offsets(spark, edge.empty(spark), BYTE_BPE, 0).count() == 0


def test_hot_keys_are_dealt_on(spark):
    """A key with most of the rows, and nulls, go to several files, in one order."""
    rows = [(7, f"text {i}") for i in range(300)] + [(None, f"other {i}") for i in range(200)] + [(i, "one") for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    path = Scratch(spark, "hot").path("f")
    token_files.write_token_files(docs, path, BYTE_BPE, 0)
    got = token_files.read_token_files(spark, path).orderBy("file_no", "nth").collect()
    assert [r.doc_id for r in got] == [None] * 200 + sorted(k for k, _ in rows if k is not None)
    assert len({r.file_no for r in got if r.doc_id is None}) > 1 and len({r.file_no for r in got if r.doc_id == 7}) > 1


def test_many_blocks(spark, monkeypatch):
    monkeypatch.setattr(token_files, "FILE_BLOCKS", 3)
    path = Scratch(spark, "blocks").path("f")
    token_files.write_token_files(edge.frame(spark), path, BYTE_BPE, 0, block_ids=50)
    got = token_files.read_token_files(spark, path).orderBy("file_no", "nth").collect()
    assert len(got) == len(edge.rows())
    for file in {r.file_no for r in got}:
        own = [r for r in got if r.file_no == file]
        assert [r.file_start for r in own] == [0, *np.cumsum([r.n_tokens for r in own])[:-1].tolist()]


@pytest.mark.parametrize("block", [7, 1000, 1 << 20])
def test_separator_scan(spark, block):
    scratch = Scratch(spark, "flat")
    rows = edge.rows()
    docs = spark.createDataFrame(rows, edge.DOC).coalesce(1)
    width = separators.write_flat_files(docs, scratch.path("f"), BYTE_BPE, 50256, block_ids=block)
    got = separators.count_tokens(spark, scratch.path("f"), 50256, width, block).orderBy("doc_no").collect()
    sizes = [len(x) for x in library(BYTE_BPE, [r[1] for r in rows], 50256, plain=True)]
    starts = [0, *np.cumsum(sizes)[:-1].tolist()]
    assert [(r.doc_id, r.doc_no, r.start, r.n_tokens, r.complete) for r in got] == [(rows[i][0], i, s, n, True) for i, (s, n) in enumerate(zip(starts, sizes))]
    # without a last separator the rest is an open document
    open_ended = separators.count_tokens(spark, scratch.path("f"), 10**4, width, block).collect()
    assert len(open_ended) == 1 and not open_ended[0].complete and open_ended[0].n_tokens == sum(sizes)


def test_separator_scan_of_nothing(spark):
    assert separators.document_token_counts(edge.empty(spark), BYTE_BPE, 50256).count() == 0


def check_packing(pieces, ids, window):
    by_seq, by_doc = defaultdict(list), defaultdict(list)
    for p in pieces:
        by_seq[p.sequence_id].append(p)
        by_doc[p.doc_id].append(p)
    padding = 0
    for parts in by_seq.values():
        parts.sort(key=lambda p: p.offset)
        assert [p.offset for p in parts] == [0, *np.cumsum([p.length for p in parts])[:-1].tolist()]
        fill = sum(p.length for p in parts)
        assert 0 < fill <= window
        padding += 0 if fill & (fill - 1) == 0 else window - fill
    for doc, x in ids.items():
        at = 0
        for p in sorted(by_doc[doc], key=lambda p: p.start):
            assert p.start == at and p.doc_tokens == len(x) and p.ids_crc32 == zlib.crc32(x[at : at + p.length].tobytes())
            at += p.length
        assert at == len(x)
    return padding


def test_packing(spark):
    rows = [r for n, r in enumerate(edge.rows()) if r[0] is not None and r[0] not in [q[0] for q in edge.rows()[:n]]]
    pieces = packing.pack_documents(spark.createDataFrame(rows, edge.DOC).repartition(3), WORD_BPE, 1, 64).collect()
    ids = dict(zip([r[0] for r in rows], library(WORD_BPE, [r[1] for r in rows], 1)))
    assert check_packing(pieces, ids, 64) == 0
    whole = packing.pack_documents(edge.frame(spark), WORD_BPE, 1, 64).agg({"length": "sum"}).first()[0]
    assert whole == sum(len(x) for x in library(WORD_BPE, [r[1] for r in edge.rows()], 1))  # repeated and null keys lose nothing
    assert packing.pack_documents(edge.empty(spark), WORD_BPE, 1, 64).count() == 0


@settings(max_examples=60, deadline=None)
@given(st.lists(st.integers(1, 70), max_size=60))
def test_level_rule(sizes):
    """Each choice leaves the least sum of squared level counts."""
    packer = packing.Packer(32)
    for n, size in enumerate(sizes):
        rest = size % 32
        if rest:
            counts = packer.counts.copy()

            def after(level):
                c = counts.copy()
                c[level] -= level > 0
                c[level + rest] += level + rest < 32
                return int((c[1:32] ** 2).sum())

            options = [0] + [h for h in range(1, 33 - rest) if counts[h]]
            assert after(packer.level_for(rest)) == min(map(after, options))
        packer.add(n, np.arange(size, dtype="<u2"))
    packer.finish()
    assert sum(p[2] for p in packer.out) == sum(sizes)
    fills = defaultdict(int)
    for p in packer.out:
        fills[p[5]] += p[2]
    assert all(f == 32 or f & (f - 1) == 0 for f in fills.values())
