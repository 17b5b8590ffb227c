"""Token-ID output: flat id arrays with Elias-Fano document boundaries (operator 1).

A file is a run of blocks in ascending document order. A block holds a fixed
header, the document keys and the document boundaries as Elias-Fano sequences
with sampled select positions, and then the ids, packed flat. Spark's text
sink commits the files (a lost task leaves nothing), and adds one line feed
after each block; the header's lengths make it harmless. Boundaries take about
``2 + log2(mean length)`` bits a document. Readers select them through the
samples, a run of ``SAMPLE`` documents at a time; no table of 64-bit offsets is
made. A file has ``FILE_BLOCKS`` blocks at most, so its size is bounded however
many rows a task gets, but for a single longer document.

Nulls and ties: a null text counts as empty; documents with a null key come
first; repeated keys all stay, ordered by a hash of the text, and are dealt to
several tasks by it. Very long texts are encoded whole and may make a longer
block. An empty table gives no block. Other columns are ignored.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from textrel.llm.encoding import encoder, in_batches, release
from textrel.scratch import Scratch

#: Fixed values of the file format: mark, header layout, ones per select sample.
MARK = b"TRELEF01"
HEADER = struct.Struct("<8sBxxxxxxxQQQqQQ")  # mark, id width, documents, null keys, ids, least key, bytes of both sequences
SAMPLE = 128
#: Ids in a block at most, unless one document is longer, and blocks in a file.
BLOCK_IDS, FILE_BLOCKS = 2 << 20, 16


class EliasFano:
    """A non-decreasing sequence of whole numbers from 0 in near-minimal space."""

    _HEAD = struct.Struct("<QQBxxxxxxx")

    def __init__(self, n: int, top: int, low_bits: int, low: np.ndarray, high: np.ndarray, samples: np.ndarray):
        self.n, self.top, self.low_bits, self.low, self.high, self.samples = n, top, low_bits, low, high, samples

    @classmethod
    def of(cls, values: np.ndarray) -> "EliasFano":
        v = np.asarray(values, np.uint64)
        n, top = len(v), int(v[-1]) if len(v) else 0
        bits = max(0, (max(top, 1) // max(n, 1)).bit_length() - 1)
        low = ((v[:, None] >> np.arange(bits, dtype=np.uint64)) & np.uint64(1)).astype(np.uint8)
        ones = (v >> np.uint64(bits)).astype(np.int64) + np.arange(n)
        unary = np.zeros((top >> bits) + n + 1, np.uint8)
        unary[ones] = 1
        return cls(n, top, bits, np.packbits(low.ravel(), bitorder="little"), np.packbits(unary, bitorder="little"), ones[::SAMPLE].astype("<u4"))

    def to_bytes(self) -> bytes:
        return self._HEAD.pack(self.n, self.top, self.low_bits) + self.low.tobytes() + self.high.tobytes() + self.samples.tobytes()

    @classmethod
    def from_bytes(cls, data: bytes) -> "EliasFano":
        n, top, bits = cls._HEAD.unpack_from(data)
        a = cls._HEAD.size
        b = a + (n * bits + 7) // 8
        c = b + ((top >> bits) + n + 8) // 8
        return cls(n, top, bits, np.frombuffer(data[a:b], np.uint8), np.frombuffer(data[b:c], np.uint8), np.frombuffer(data[c:], "<u4"))

    def all(self) -> np.ndarray:
        """Decode the whole sequence."""
        ones = np.flatnonzero(np.unpackbits(self.high, bitorder="little"))[: self.n]
        out = (ones - np.arange(self.n)).astype(np.uint64) << np.uint64(self.low_bits)
        if self.low_bits:
            low = np.unpackbits(self.low, bitorder="little")[: self.n * self.low_bits].reshape(self.n, self.low_bits)
            out |= (low.astype(np.uint64) << np.arange(self.low_bits, dtype=np.uint64)).sum(axis=1, dtype=np.uint64)
        return out.astype(np.int64)

    def select_run(self, first: int, stop: int) -> np.ndarray:
        """Return values ``first`` to ``stop`` (exclusive) from the nearest sample before on."""
        nearest = first // SAMPLE
        at, later = int(self.samples[nearest]), (stop - 1) // SAMPLE + 1
        end = int(self.samples[later]) if later < len(self.samples) else 8 * len(self.high)
        bits = np.unpackbits(self.high[at // 8 : (end + 7) // 8], bitorder="little")
        bits[: at % 8] = 0
        ones = np.flatnonzero(bits)[first - nearest * SAMPLE : stop - nearest * SAMPLE] + at // 8 * 8
        out = (ones - np.arange(first, stop)).astype(np.uint64) << np.uint64(self.low_bits)
        if self.low_bits:
            a, b = first * self.low_bits, stop * self.low_bits
            low = np.unpackbits(self.low[a // 8 : (b + 7) // 8], bitorder="little")[a % 8 : a % 8 + b - a].reshape(-1, self.low_bits)
            out |= (low.astype(np.uint64) << np.arange(self.low_bits, dtype=np.uint64)).sum(axis=1, dtype=np.uint64)
        return out.astype(np.int64)

    def select(self, i: int) -> int:
        """Return value ``i`` from the nearest sample on, without decoding the rest."""
        at = int(self.samples[i // SAMPLE])
        left, byte = i % SAMPLE, at // 8
        bits = np.unpackbits(self.high[byte : byte + 1], bitorder="little")
        bits[: at % 8] = 0
        while (ones := int(bits.sum())) <= left:
            left, byte = left - ones, byte + 1
            bits = np.unpackbits(self.high[byte : byte + 1], bitorder="little")
        high = byte * 8 + int(np.flatnonzero(bits)[left]) - i
        first = i * self.low_bits
        window = int.from_bytes(self.low[first // 8 : (first + self.low_bits + 7) // 8].tobytes(), "little") >> first % 8
        return high << self.low_bits | window & ((1 << self.low_bits) - 1)

    def last_at_most(self, x: int) -> int:
        """Return the last index whose value is at most ``x``, or -1."""
        lo, hi = 0, self.n
        while lo < hi:
            mid = (lo + hi) // 2
            lo, hi = (mid + 1, hi) if self.select(mid) <= x else (lo, mid)
        return lo - 1


def pack_block(keys: list[int | None], ids: list[bytes], width: int) -> bytes:
    """Lay out one block; keys ascend, nulls first."""
    known = np.array([k for k in keys if k is not None], np.int64)
    least = int(known[0]) if len(known) else 0
    ends = np.cumsum([0, *(len(x) // width for x in ids)])
    names = EliasFano.of((known - np.int64(least)).astype(np.uint64)).to_bytes()
    bounds = EliasFano.of(ends).to_bytes()
    return HEADER.pack(MARK, width, len(keys), len(keys) - len(known), int(ends[-1]), least, len(names), len(bounds)) + names + bounds + b"".join(ids)


def unpack_blocks(data: bytes | memoryview):
    """Yield ``(nulls, least, keys, boundaries, ids)`` for each block of a file; keys hold the distance from the least."""
    at = 0
    while at < len(data):
        mark, width, docs, nulls, n_ids, least, a, b = HEADER.unpack_from(data, at)
        if mark != MARK:
            raise ValueError("not a token file")
        at += HEADER.size
        keys = EliasFano.from_bytes(data[at : at + a])
        bounds = EliasFano.from_bytes(data[at + a : at + a + b])
        at += a + b
        ids = np.frombuffer(data, f"<u{width}", n_ids, at)
        at += n_ids * width + 1  # the sink's line feed
        yield nulls, least, keys, bounds, ids


def documents_of(data: bytes | memoryview):
    """Yield ``(keys, starts in the block, ends, ids)`` of a file's documents, a run of documents at a time."""
    for nulls, least, keys, bounds, ids in unpack_blocks(data):
        for first in range(0, bounds.n - 1, SAMPLE):
            stop = min(first + SAMPLE, bounds.n - 1)
            edges = bounds.select_run(first, stop + 1)
            known = keys.select_run(max(first - nulls, 0), stop - nulls) + least if stop > nulls else np.zeros(0, np.int64)
            yield [*[None] * (stop - first - len(known)), *known.tolist()], edges[:-1], edges[1:], ids


def _at(side: str, edges: Column, count: int) -> Column:
    """Count the edges below k (side "left") or up to k ("right"), by bisection."""
    k = F.col("k")

    def halve(s, _):
        middle = F.floor((s["lo"] + s["hi"]) / 2).cast("int")
        edge = F.get(edges, middle)
        below = (s["lo"] < s["hi"]) & ((edge < k) if side == "left" else (edge <= k))
        return F.struct(F.when(below, middle + 1).otherwise(s["lo"]).alias("lo"), F.when(below | (s["lo"] >= s["hi"]), s["hi"]).otherwise(middle).alias("hi"))

    start = F.struct(F.lit(0).alias("lo"), F.lit(count).alias("hi"))
    return F.aggregate(F.sequence(F.lit(1), F.lit(max(1, count.bit_length()))), start, halve, lambda s: s["lo"])


def _by_range(docs: DataFrame) -> DataFrame:
    """Deal rows (k, h, t) to partitions by ranges of k, nulls first, from quantiles of k alone: no text is read for them.

    A key that several quantiles meet is dealt on by its hash h, and so are nulls.
    """
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    shares = [i / parts for i in range(1, parts)]
    quantiles = F.percentile_approx("k", shares, 20 * parts) if shares else F.lit(None).cast("array<bigint>")
    edges, nulls, rows = docs.agg(quantiles, F.count_if(F.col("k").isNull()), F.count("*")).first()
    edges = sorted(edges or [])
    spare = -(-parts * nulls // rows) if rows else 0  # partitions of nulls alone
    share = F.pmod(F.col("h"), F.lit(1 << 20)) / (1 << 20)  # h's low bits, as rows sort by them
    held = F.lit(edges).cast("array<bigint>")
    low, high = _at("left", held, len(edges)), _at("right", held, len(edges))
    known = low + F.floor(share * (high - low + 1)).cast("int") + spare
    return docs.repartitionById(len(edges) + 1 + spare, F.when(F.col("k").isNull(), F.floor(share * max(spare, 1)).cast("int")).otherwise(known))


def write_token_files(docs: DataFrame, path: str, tokenizer: str, end_id: int, key: str = "doc_id", text: str = "text", block_ids: int = BLOCK_IDS) -> None:
    """Encode every text, append ``end_id`` to each, and write files in key order."""

    def blocks(batches):
        enc = encoder(tokenizer)
        end = np.array([end_id], enc.dtype).tobytes()
        keys, ids, held = [], [], 0
        for batch in batches:
            names, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for first, some in in_batches(texts):
                for name, packed in zip(names[first:], enc.encode(some)):
                    keys.append(name)
                    ids.append(packed + end)
                    held += len(packed) // enc.width + 1
                    if held >= block_ids:
                        yield pa.RecordBatch.from_pydict({"value": pa.array([pack_block(keys, ids, enc.width)], pa.binary())})
                        keys, ids, held = [], [], 0
            del batch, names, texts
        if keys:
            yield pa.RecordBatch.from_pydict({"value": pa.array([pack_block(keys, ids, enc.width)], pa.binary())})
            del keys, ids
        release()

    body = F.coalesce(F.col(text), F.lit(""))
    named = docs.select(F.col(key).cast("long").alias("k"), F.pmod(F.xxhash64(body), F.lit(1 << 20)).alias("h"), body.alias("t"))
    ordered = _by_range(named).sortWithinPartitions("k", "h", "t").select("k", "t")
    ordered.mapInArrow(blocks, "value binary").select(F.col("value").cast("string").alias("value")).write.mode("overwrite").option("maxRecordsPerFile", FILE_BLOCKS).text(path)


def read_token_files(spark: SparkSession, path: str) -> DataFrame:
    """Read token files back: one row per document with its place inside its file."""

    def rows(batches):
        for batch in batches:
            for file, content in zip(batch.column(0), batch.column(1)):
                nth, base, seen = 0, 0, None
                for keys, starts, ends, ids in documents_of(memoryview(content.as_buffer())):
                    if seen is not None and ids is not seen:
                        base += len(seen)
                    seen = ids
                    crc = [zlib.crc32(ids[a:b].astype("<u4")) for a, b in zip(starts.tolist(), ends.tolist())]
                    n = len(keys)
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([file.as_py()] * n, pa.int64()), pa.array(range(nth, nth + n), pa.int64()), pa.array(keys, pa.int64()), pa.array(starts + base), pa.array(ends - starts), pa.array(crc, pa.int64())],
                        ["file_no", "nth", "doc_id", "file_start", "n_tokens", "ids_crc32"],
                    )
                    nth += n

    return token_parts(spark, path).mapInArrow(rows, "file_no long, nth long, doc_id long, file_start long, n_tokens long, ids_crc32 long")


def token_parts(spark: SparkSession, path: str) -> DataFrame:
    """Return (file_no, content) of the files that a text sink has written, numbered in the order of tasks and of a task's files."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "part-*").load(path)
    part, of_task = (F.regexp_extract(F.col("path"), r"part-(\d+)-.*-c(\d+)[^/]*$", k).cast("long") for k in (1, 2))
    return files.select((part * (1 << 24) + of_task).alias("file_no"), "content")


def token_offsets(spark: SparkSession, docs: DataFrame, tokenizer: str, end_id: int = 0) -> DataFrame:
    """Write ``docs`` as token files, read them back, and place each document globally.

    Returns doc_id, start, n_tokens, ids_crc32 and doc_no (rank in file order).
    The prefix sum over files runs on one row per file.
    """
    scratch = Scratch(spark, "token-files")
    write_token_files(docs, scratch.path("files"), tokenizer, end_id)
    placed = scratch.table(read_token_files(spark, scratch.path("files")), "places")
    totals = placed.groupBy("file_no").agg(F.sum("n_tokens").alias("ids"), F.count("*").alias("docs"))
    earlier = Window.orderBy("file_no").rowsBetween(Window.unboundedPreceding, -1)
    bases = totals.select("file_no", F.coalesce(F.sum("ids").over(earlier), F.lit(0)).alias("ids_before"), F.coalesce(F.sum("docs").over(earlier), F.lit(0)).alias("docs_before"))
    return placed.join(F.broadcast(bases), "file_no").select("doc_id", (F.col("file_start") + F.col("ids_before")).alias("start"), "n_tokens", "ids_crc32", (F.col("nth") + F.col("docs_before")).alias("doc_no"))
