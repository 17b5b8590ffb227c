"""Substring dedup: repeated word windows found behind a count-min prefilter (operator 5).

The sketch has ``DEPTH`` rows of saturating counters, each row with a hash of
its own and ``CELLS_PER_WINDOW`` counters a window. Documents are dealt to
blocks by a hash of key and text, and two exchanges of packed arrays follow.

1. Each block counts its windows in its own sketch, which is nearly empty, and
   sends it as the ascending cells with their counts, cut into ranges of cells.
   The sketches of all blocks are added up range by range, in an array of the
   range's fixed size. Each block gets one bit back per cell it sent: whether
   the sum is two or more. A window's estimate is the least of its rows, so it
   is never below the window's count and no repeated window is lost; a single
   one passes with probability ``(1 - exp(-1 / CELLS_PER_WINDOW)) ** DEPTH`` at
   most or so (under 2 %), at any size of the input.
2. Only windows that pass get an exact key: the 128-bit hash of their words. Two
   of 10^13 different windows share one with a chance of about 10^-13. Keys are
   grouped by range with the least document of each block, and each block gets
   one bit per key: whether a smaller document elsewhere has it.

What is exchanged grows with the windows. A range covers ``RANGE_CELLS`` cells,
so ranges are several times fewer than blocks, and blocks grow with the square
root of the input up to ``MOST_BLOCK_BYTES``, which keeps the number of packets
(blocks times ranges) in proportion to the input up to about 2 TB; beyond that
packets shrink, and their number grows faster.

Words are runs without ASCII white space. Windows of a document with the same
key as a window that starts in a smaller key's document lose their words; rows
with equal keys never remove from each other, and go to blocks of their own by
their texts. A null key counts as larger than all others. Null, empty and short
texts have no window and stay whole; very long texts are one row of a block. An
empty table gives no row; other columns are ignored.
"""

from __future__ import annotations

import hashlib
import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Least and most text bytes of a block; a worker holds one block at a time.
BLOCK_BYTES, MOST_BLOCK_BYTES = 8 << 20, 64 << 20
#: Rows of the sketch, cells of a row for each window, what a counter holds at most, and cells of a range.
DEPTH, CELLS_PER_WINDOW, FULL, RANGE_CELLS = 2, 8, 3, 1 << 26
#: Text bytes hashed at a time.
CHUNK_BYTES = 1 << 18
MULTIPLIER = 0x9E3779B97F4A7C15
LAST = (1 << 63) - 1


class Powers:
    """Powers of the multiplier and of its inverse modulo 2**64, as far as needed."""

    def __init__(self):
        self.up = self.down = np.ones(1, np.uint64)

    def to(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            steps = np.ones((2, n), np.uint64)
            steps[0, 1:], steps[1, 1:] = MULTIPLIER, pow(MULTIPLIER, -1, 1 << 64)
            self.up, self.down = np.multiply.accumulate(steps, axis=1)
        return self.up[:n], self.down[:n]


_POWERS = Powers()


class Block:
    """The words and windows of a block's documents, in row order."""

    def __init__(self, texts: list[bytes | None], size: int):
        self.size, self.chunks = size, []
        words = np.zeros(len(texts), np.int64)
        held, first, weight = [], 0, 0
        for at, text in enumerate(texts):
            found = text.split() if text else []
            words[at] = len(found)
            held.append(found)
            weight += len(text or b"")
            if weight >= CHUNK_BYTES or at + 1 == len(texts):
                self._hash(held, words[first : at + 1], first)
                held, first, weight = [], at + 1, 0
        self.words = words
        self.windows = np.maximum(words - size + 1, 0)
        self.first_word = np.concatenate(([0], np.cumsum(words)))
        self.first_window = np.concatenate(([0], np.cumsum(self.windows)))
        self.hashes = np.concatenate([c[0] for c in self.chunks]) if self.chunks else np.zeros(0, np.uint64)

    def _hash(self, held: list[list[bytes]], words: np.ndarray, first: int) -> None:
        joined = b" ".join(w for found in held for w in found)
        data = np.frombuffer(joined, np.uint8)
        blanks = np.flatnonzero(data == 32)
        starts, ends = np.concatenate(([0], blanks + 1)), np.concatenate((blanks, [len(data)]))
        count = np.maximum(words - self.size + 1, 0)
        at = np.arange(int(count.sum())) + np.repeat(np.concatenate(([0], np.cumsum(words)[:-1])) - (np.cumsum(count) - count), count)
        up, down = _POWERS.to(len(data) + 1)
        sums = np.concatenate((np.zeros(1, np.uint64), np.cumsum((data.astype(np.uint64) + np.uint64(1)) * up[: len(data)], dtype=np.uint64)))
        begin, end = starts[at], ends[at + self.size - 1] if len(at) else at
        h = (sums[end] - sums[begin]) * down[begin]
        h = (h ^ h >> np.uint64(32)) * np.uint64(MULTIPLIER)
        self.chunks.append((h ^ h >> np.uint64(29), joined, begin, end, starts, ends, first))

    def cells(self, row: int, bits: int) -> np.ndarray:
        """Return each window's cell in a row of the sketch."""
        h = self.hashes if not row else (self.hashes ^ self.hashes >> np.uint64(31)) * np.uint64(2 * row * MULTIPLIER + 1 & (1 << 64) - 1)
        return h >> np.uint64(64 - bits)

    def keys(self, chosen: np.ndarray) -> np.ndarray:
        """Return the 128-bit keys of chosen windows (ascending) as rows of two numbers."""
        digest, out, base = xxhash.xxh3_128_digest, [], 0
        for hashes, joined, begin, end, *_ in self.chunks:
            lo, hi = np.searchsorted(chosen, (base, base + len(hashes)))
            at = chosen[lo:hi] - base
            out.extend(digest(joined[a:b]) for a, b in zip(begin[at].tolist(), end[at].tolist()))
            base += len(hashes)
        return np.frombuffer(b"".join(out), ">u8").reshape(-1, 2).astype(np.uint64)

    def doc_of(self, windows: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.first_window, windows, "right") - 1

    def kept(self, covered: np.ndarray):
        """Yield each document's removed words and the words kept, joined by blanks."""
        doc = self.doc_of(covered)
        word = covered - self.first_window[doc] + self.first_word[doc]
        cover = np.zeros(int(self.first_word[-1]) + 1, np.int32)
        np.add.at(cover, word, 1)
        np.add.at(cover, word + self.size, -1)
        gone = np.cumsum(cover[:-1]) > 0
        removed = np.concatenate(([0], np.cumsum(gone)))
        removed = removed[self.first_word[1:]] - removed[self.first_word[:-1]]
        for k, (_, joined, _, _, starts, ends, first) in enumerate(self.chunks):
            last = self.chunks[k + 1][6] if k + 1 < len(self.chunks) else len(self.words)
            base = int(self.first_word[first])
            for d in range(first, last):
                a, b = int(self.first_word[d]) - base, int(self.first_word[d + 1]) - base
                if a == b:
                    yield 0, b"", gone[:0]
                elif not removed[d]:
                    yield 0, joined[starts[a] : ends[b - 1]], gone[a + base : b + base]
                else:
                    stay = a + np.flatnonzero(~gone[a + base : b + base])
                    yield int(removed[d]), b" ".join([joined[s:e] for s, e in zip(starts[stay].tolist(), ends[stay].tolist())]), gone[a + base : b + base]


class Sketch:
    """Counters of one range of a row of the sketch: sketches add up, and a counter stays at ``FULL``."""

    def __init__(self, size: int):
        self.counts = np.zeros(size, np.uint8)

    def add(self, cells: np.ndarray, counts: np.ndarray) -> None:
        """Add another sketch, given by its distinct cells that are not 0."""
        self.counts[cells] = np.minimum(self.counts[cells] + counts, FULL)

    @staticmethod
    def pack(cells: np.ndarray, counts: np.ndarray) -> bytes:
        """Write ascending cells as gaps of the least width that holds them, and their counters in two bits each."""
        gaps = np.diff(cells, prepend=np.uint64(0))
        width = 1 if gaps.max(initial=0) < 1 << 8 else 2 if gaps.max() < 1 << 16 else 4 if gaps.max() < 1 << 32 else 8
        held = np.minimum(counts, FULL).astype(np.uint8)
        return bytes([width]) + np.packbits(np.stack((held >> 1, held & 1), axis=1).ravel()).tobytes() + gaps.astype(f"<u{width}").tobytes()

    @staticmethod
    def unpack(data: bytes, n: int) -> tuple[np.ndarray, np.ndarray]:
        stop = 1 + (2 * n + 7) // 8
        pairs = np.unpackbits(np.frombuffer(data, np.uint8, stop - 1, 1), count=2 * n).reshape(n, 2)
        return np.cumsum(np.frombuffer(data, f"<u{data[0]}", n, stop), dtype=np.uint64).astype(np.int64), pairs[:, 0] * 2 + pairs[:, 1]


def _ranges(values: np.ndarray, bits: int, ranges: int) -> tuple[np.ndarray, np.ndarray]:
    """Cut ascending values below 2**bits into equal ranges; return each range's ends in ``values`` and its least value."""
    edges = np.array([(k << bits) // ranges for k in range(ranges)], np.uint64)
    return np.append(np.searchsorted(values, edges), len(values)), edges


def _replies(table: pa.Table, of: str, bits: int) -> np.ndarray:
    """Join one exchange's answer bits, ranges in order."""
    rows = sorted((r, n, b) for k, r, n, b in zip(table.column("kind").to_pylist(), table.column("range").to_pylist(), table.column("n").to_pylist(), table.column("bits").to_pylist()) if k == of)
    return np.concatenate([np.unpackbits(np.frombuffer(b, np.uint8), count=n) for _, n, b in rows] or [np.zeros(0, np.uint8)]).astype(bool)


def repeated_windows(docs: DataFrame, size: int = 13, key: str = "doc_id", text: str = "text", block_bytes: int | None = None, range_cells: int = RANGE_CELLS, with_text: bool = False) -> DataFrame:
    """Return key, n_words, n_removed, kept_sha256 and, if asked for, kept_text, one row per document."""
    total = docs.agg(F.sum(F.octet_length(text))).first()[0] or 0
    blocks = max(1, math.ceil(total / (block_bytes or min(MOST_BLOCK_BYTES, max(BLOCK_BYTES, math.isqrt(total << 11))))))
    bits = min(56, max(16, (total * CELLS_PER_WINDOW // 6).bit_length()))
    ranges = max(1, math.ceil((1 << bits) / range_cells))
    body = F.col(text).cast("binary")
    dealt = docs.select(F.col(key).cast("long").alias("key"), body.alias("body"), F.pmod(F.xxhash64(F.col(key).cast("long"), body), F.lit(blocks)).alias("block"))
    by_block = dealt.groupBy("block")

    def block_of(table):
        return Block(table.column("body").to_pylist(), size)

    def sketch(group, table):
        block, rows = block_of(table), []
        for row in range(DEPTH):
            some, counts = np.unique(block.cells(row, bits), return_counts=True)
            ends, edges = _ranges(some, bits, ranges)
            rows += [(row * ranges + k, b - a, Sketch.pack(some[a:b] - edges[k], counts[a:b])) for k, (a, b) in enumerate(zip(ends[:-1], ends[1:])) if a < b]
        return pa.table({"block": pa.array([group[0].as_py()] * len(rows), pa.int64()), "range": pa.array([r[0] for r in rows], pa.int64()), "n": pa.array([r[1] for r in rows], pa.int64()), "cells": pa.array([r[2] for r in rows], pa.binary())})

    def add_up(group, table):
        sums, packets = Sketch(-(-(1 << bits) // ranges) + 1), list(zip(table.column("cells").to_pylist(), table.column("n").to_pylist()))
        for data, n in packets:
            sums.add(*Sketch.unpack(data, n))
        answers = [np.packbits(sums.counts[Sketch.unpack(data, n)[0]] >= 2).tobytes() for data, n in packets]
        return _answer("cell", group, table, [n for _, n in packets], answers)

    def _answer(kind, group, table, sizes, answers):
        n = len(sizes)
        return pa.table({"block": table.column("block"), "kind": pa.array([kind] * n), "range": pa.array([group[0].as_py()] * n, pa.int64()), "n": pa.array(sizes, pa.int64()), "bits": pa.array(answers, pa.binary())})

    def candidates(block, replies):
        """Windows estimated repeated, and their keys."""
        told, at, passed = _replies(replies, "cell", bits), 0, np.ones(len(block.hashes), bool)
        for row in range(DEPTH):  # the estimate is the least of the rows
            some, cell = np.unique(block.cells(row, bits), return_inverse=True)
            passed &= told[at : at + len(some)][cell]
            at += len(some)
        chosen = np.flatnonzero(passed)
        return chosen, block.keys(chosen)

    def grouped(block, docs_key, chosen, keys):
        """Order candidates by key then document; mark where each key begins."""
        owner = docs_key[block.doc_of(chosen)]
        order = np.lexsort((owner, keys[:, 1], keys[:, 0]))
        keys, owner, chosen = keys[order], owner[order], chosen[order]
        fresh = np.ones(len(keys), bool)
        fresh[1:] = (keys[1:] != keys[:-1]).any(axis=1)
        return chosen, keys, owner, fresh

    def docs_keys(table):
        return table.column("key").fill_null(LAST).to_numpy()

    def exact(group, table, replies):
        block = block_of(table)
        chosen, keys, owner, fresh = grouped(block, docs_keys(table), *candidates(block, replies))
        keys, owner = keys[fresh], owner[fresh]
        ends, _ = _ranges(keys[:, 0], 64, ranges)
        rows = [(k, keys[a:b].astype("<u8").tobytes(), owner[a:b].astype("<i8").tobytes()) for k, (a, b) in enumerate(zip(ends[:-1], ends[1:])) if a < b]
        return pa.table({"block": pa.array([group[0].as_py()] * len(rows), pa.int64()), "range": pa.array([r[0] for r in rows], pa.int64()), "keys": pa.array([r[1] for r in rows], pa.binary()), "owners": pa.array([r[2] for r in rows], pa.binary())})

    def smallest(group, table):
        sent = [np.frombuffer(x, "<u8").reshape(-1, 2) for x in table.column("keys").to_pylist()]
        owners = np.concatenate([np.frombuffer(x, "<i8") for x in table.column("owners").to_pylist()])
        keys = np.concatenate(sent)
        order = np.lexsort((owners, keys[:, 1], keys[:, 0]))
        fresh = np.ones(len(keys), bool)
        fresh[1:] = (keys[order][1:] != keys[order][:-1]).any(axis=1)
        least = np.empty(len(keys), np.int64)
        least[order] = owners[order][fresh][np.cumsum(fresh) - 1]
        smaller, ends = least < owners, np.cumsum([0, *map(len, sent)])
        return _answer("key", group, table, list(map(len, sent)), [np.packbits(smaller[a:b]).tobytes() for a, b in zip(ends[:-1], ends[1:])])

    def remove(group, table, replies):
        block = block_of(table)
        chosen, keys, owner, fresh = grouped(block, docs_keys(table), *candidates(block, replies))
        nth = np.cumsum(fresh) - 1
        covered = chosen[_replies(replies, "key", bits)[nth] | (owner[fresh][nth] < owner)] if len(chosen) else chosen
        found = list(block.kept(np.sort(covered)))
        out = {
            "key": table.column("key"),
            "n_words": pa.array(block.words),
            "n_removed": pa.array([n for n, _, _ in found], pa.int64()),
            "kept_sha256": pa.array([hashlib.sha256(t).hexdigest() for _, t, _ in found], pa.string()),
        }
        if with_text:
            out["kept_text"] = pa.array([t for _, t, _ in found], pa.binary()).cast(pa.string())
        return pa.table(out)

    answer = "block long, kind string, range long, n long, bits binary"
    cell_bits = by_block.applyInArrow(sketch, "block long, range long, n long, cells binary").groupBy("range").applyInArrow(add_up, answer)
    key_bits = by_block.cogroup(cell_bits.groupBy("block")).applyInArrow(exact, "block long, range long, keys binary, owners binary").groupBy("range").applyInArrow(smallest, answer)
    schema = "key long, n_words long, n_removed long, kept_sha256 string" + ", kept_text string" * with_text
    return by_block.cogroup(cell_bits.unionByName(key_bits).groupBy("block")).applyInArrow(remove, schema).withColumnRenamed("key", key)
