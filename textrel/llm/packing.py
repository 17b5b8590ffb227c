"""Packing by the sum-of-squares rule over fill levels (operator 8).

Each task packs the documents it scans, in scan order, with no shuffle. A
document longer than the window fills whole windows; its rest goes to the open
fill level that leaves the smallest sum of squared level counts, tracked in an
array of as many counts as a window has places. When a task's input ends, its
open windows are topped up from the emptiest by cutting, and the last rest is
cut into powers of two, which need no padding.

Nulls and ties: a null text is empty and still gives its end id; a null or
repeated key gives pieces like any other row. Very long texts fill windows one
after another. Of fill levels that do equally well the fullest is taken. Other
columns are ignored. An empty table gives no piece.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from textrel.llm.encoding import encoder, in_batches, release

#: Sequences a task may number before it would reach the next task's numbers.
PER_TASK = 1 << 36
SCHEMA = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long"


class Packer:
    """Places documents of one task; ``out`` gathers the pieces of closed sequences."""

    def __init__(self, window: int, first_sequence: int = 0):
        self.window, self.next_id = window, first_sequence
        self.counts = np.zeros(window + 1, np.int64)  # open windows by fill level
        self.open: dict[int, list[list]] = {}
        self.out: list[tuple] = []

    def level_for(self, size: int) -> int:
        """Return the fill level to join, 0 for a new window.

        Moving a window from level h to h + size changes the sum of squares by
        2(count[h+size] - count[h]) + 2; a filled window leaves the array, a new
        one only enters it. The fullest level wins a tie.
        """
        counts, window = self.counts, self.window
        held = counts[1 : window - size + 1]
        if not held.any():
            return 0
        change = 2 * (counts[size + 1 : window + 1] - held) + 2
        change[-1] = 1 - 2 * held[-1]
        change = np.where(held > 0, change, np.iinfo(np.int64).max)
        best = len(change) - 1 - int(np.argmin(change[::-1]))
        return best + 1 if change[best] <= 2 * counts[size] + 1 else 0

    def add(self, doc: int | None, ids: np.ndarray) -> None:
        whole = len(ids) - len(ids) % self.window
        for at in range(0, whole, self.window):
            self.close([(doc, at, ids[at : at + self.window], len(ids))])
        if whole < len(ids):
            size = len(ids) - whole
            level = self.level_for(size)
            pieces = self.open[level].pop() if level else []
            self.counts[level] -= level > 0
            pieces.append((doc, whole, ids[whole:], len(ids)))
            if level + size == self.window:
                self.close(pieces)
            else:
                self.counts[level + size] += 1
                self.open.setdefault(level + size, []).append(pieces)

    def close(self, pieces: list[tuple]) -> None:
        offset = 0
        for doc, start, ids, total in pieces:
            self.out.append((doc, start, len(ids), zlib.crc32(ids.astype("<u4")), total, self.next_id, offset))
            offset += len(ids)
        self.next_id += 1

    def finish(self) -> None:
        """Top up the fullest open windows from the emptiest, then close the rest unpadded."""
        left = [pieces for level in sorted(self.open) for pieces in self.open[level]]
        low, high = 0, len(left) - 1
        while low < high:
            pieces, high = left[high], high - 1
            need = self.window - sum(len(p[2]) for p in pieces)
            while need and low <= high:
                need -= self.move(left[low], pieces, need)
                low += not left[low]
            if need:
                left, low, high = [pieces], 0, 0
            else:
                self.close(pieces)
        if low == high:
            rest = sum(len(p[2]) for p in left[low])
            for bit in range(rest.bit_length()):
                need, pieces = rest & 1 << bit, []
                while need:
                    need -= self.move(left[low], pieces, need)
                if pieces:
                    self.close(pieces)
        self.open = {}
        self.counts[:] = 0

    @staticmethod
    def move(giver: list[tuple], taker: list[tuple], most: int) -> int:
        """Cut at most ``most`` ids from the end of one window's pieces to another's."""
        doc, start, ids, total = giver.pop()
        if len(ids) > most:
            giver.append((doc, start, ids[:-most], total))
            start, ids = start + len(ids) - most, ids[-most:]
        taker.append((doc, start, ids, total))
        return len(ids)


def pack_documents(docs: DataFrame, tokenizer: str, end_id: int, window: int = 2048, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Return one row per piece; a sequence's pieces follow one another from offset 0."""

    def rows(batches):
        enc = encoder(tokenizer)
        end = np.array([end_id], enc.dtype).tobytes()
        packer = Packer(window, TaskContext.get().partitionId() * PER_TASK)
        for batch in batches:
            keys, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for first, some in in_batches(texts):
                for name, packed in zip(keys[first:], enc.encode(some)):
                    packer.add(name, np.frombuffer(packed + end, enc.dtype))
                yield from flush(packer)
        packer.finish()
        yield from flush(packer)
        release()

    def flush(packer):
        if packer.out:
            columns, packer.out = list(zip(*packer.out)), []
            yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in columns], SCHEMA.replace(" long", "").split(", "))

    return docs.select(F.col(key).cast("long"), F.coalesce(F.col(text), F.lit(""))).mapInArrow(rows, SCHEMA)
