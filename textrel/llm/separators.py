"""Token counts by a separator scan of flat, unindexed token files (operator 7).

A flat file is nothing but packed ids, in blocks of a fixed number of ids that
cut documents anywhere; Spark's text sink commits it and adds a line feed after
each block. A scan finds the end-of-document id in each block by one vector
comparison. A prefix scan over block summaries, within files and then over
files, tells each block where its first document began, however many blocks
that document spans. A file ends with the names of the documents that end in
it, in order and without their places, so that a count can be tied to its
document; files written elsewhere may lack it.

Null and empty texts are documents of their end id alone; a very long one spans
blocks and files. Texts are encoded as plain text, so none can forge the end id.
A null key stays null, repeated keys and rows are documents of their own. Ids
after the last separator form a last document with ``complete`` false. No file,
no row. Other columns are ignored.
"""

from __future__ import annotations

from bisect import bisect_right

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from textrel.llm.encoding import encoder, in_batches, release
from textrel.llm.token_files import token_parts
from textrel.scratch import Scratch

#: Ids of a block, and blocks of a file.
BLOCK_IDS, FILE_BLOCKS = 1 << 20, 16
#: What ends a file with names, after their number, and what stands for a null name.
NAMED, NO_NAME = b"DOCNAMES", -(1 << 63)


def write_flat_files(docs: DataFrame, path: str, tokenizer: str, end_id: int, key: str = "doc_id", text: str = "text", block_ids: int = BLOCK_IDS, file_blocks: int = FILE_BLOCKS) -> int:
    """Write every text's ids and ``end_id`` in scan order, without an index or a shuffle; return the bytes of an id."""
    width = encoder(tokenizer, plain=True).width
    step = block_ids * width

    def one(value):
        return pa.RecordBatch.from_pydict({"value": pa.array([bytes(value)], pa.binary())})

    def blocks(batches):
        enc = encoder(tokenizer, plain=True)
        end, held, written = np.array([end_id], enc.dtype).tobytes(), bytearray(), 0
        names, stops = [], []  # documents whose end is still to be written, and where in ``held`` it is

        def trailer(upto):
            gone = bisect_right(stops, upto)
            named = np.array(names[:gone], "<i8").tobytes() + gone.to_bytes(8, "little") + NAMED
            del names[:gone], stops[:gone]
            return one(named)

        for batch in batches:
            keys = batch.column(0).to_pylist()
            for first, some in in_batches(batch.column(1).to_pylist()):
                for name, packed in zip(keys[first:], enc.encode(some)):
                    held += packed
                    held += end
                    names.append(NO_NAME if name is None else name)
                    stops.append(len(held))
                at = 0
                while len(held) - at >= step:
                    yield one(held[at : at + step])
                    at, written = at + step, written + 1
                    if written % file_blocks == 0:
                        yield trailer(at)
                del held[:at]
                stops[:] = [s - at for s in stops]
        if held:
            yield one(held)
        if held or names or written % file_blocks:
            yield trailer(len(held))
        release()

    # each file has its blocks and their trailer
    flat = docs.select(F.col(key).cast("long"), F.coalesce(F.col(text), F.lit(""))).mapInArrow(blocks, "value binary")
    flat.select(F.col("value").cast("string").alias("value")).write.mode("overwrite").option("maxRecordsPerFile", file_blocks + 1).text(path)
    return width


def scan_blocks(spark: SparkSession, path: str, end_id: int, width: int, block_ids: int = BLOCK_IDS) -> DataFrame:
    """Return one row per separator (its place and the one before it in its block, its document's name) and one per block (place null)."""

    def rows(batches):
        step = block_ids * width + 1
        for batch in batches:
            for file, content in zip(batch.column(0).to_pylist(), batch.column(1)):
                data = content.as_buffer()
                size, names = len(data), None
                if size >= 17 and (tail := bytes(memoryview(data)[-17:-1])).endswith(NAMED):
                    count = int.from_bytes(tail[:8], "little")
                    size -= 8 * count + 17
                    names = np.frombuffer(data, "<i8", count, size)
                for block, at in enumerate(range(0, size, step)):
                    ids = np.frombuffer(data, f"<u{width}", (min(step, size - at) - 1) // width, at)
                    found = np.flatnonzero(ids == end_id)
                    n = len(found) + 1
                    before = np.concatenate(([-1], found[:-1], [-1]))[:n] if len(found) else np.array([-1])
                    last = np.zeros(n, bool)
                    last[-1] = True
                    own = np.full(n, NO_NAME)
                    if names is not None:
                        own[:-1], names = names[: n - 1], names[n - 1 :]
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.full(n, file)), pa.array(np.full(n, block)), pa.array(np.full(n, len(ids))), pa.array(np.arange(n)), pa.array(np.append(found, -1), mask=last), pa.array(before, mask=before < 0), pa.array(own, mask=own == NO_NAME)],
                        ["file", "block", "ids", "nth", "place", "before", "doc_id"],
                    )

    return token_parts(spark, path).mapInArrow(rows, "file long, block long, ids long, nth long, place long, before long, doc_id long")


def count_tokens(spark: SparkSession, path: str, end_id: int, width: int, block_ids: int = BLOCK_IDS) -> DataFrame:
    """Return doc_id (null if not named), doc_no (in file order), start, n_tokens (with the end id) and complete for every document."""
    found = Scratch(spark, "separators").table(scan_blocks(spark, path, end_id, width, block_ids), "found")
    blocks = found.groupBy("file", "block").agg(F.first("ids").alias("ids"), (F.count("*") - 1).alias("docs"), (F.max("place") + 1).alias("open"))
    inside = Window.partitionBy("file").orderBy("block").rowsBetween(Window.unboundedPreceding, -1)
    blocks = blocks.withColumns({"ids_in": F.coalesce(F.sum("ids").over(inside), F.lit(0)), "docs_in": F.coalesce(F.sum("docs").over(inside), F.lit(0))})
    blocks = blocks.withColumn("open_in", F.max(F.col("ids_in") + F.col("open")).over(inside))
    files = blocks.groupBy("file").agg(F.sum("ids").alias("file_ids"), F.sum("docs").alias("file_docs"), F.max(F.col("ids_in") + F.col("open")).alias("file_open"))
    earlier = Window.orderBy("file").rowsBetween(Window.unboundedPreceding, -1)
    files = files.withColumns({"ids_before": F.coalesce(F.sum("file_ids").over(earlier), F.lit(0)), "docs_before": F.coalesce(F.sum("file_docs").over(earlier), F.lit(0))})
    files = files.withColumn("open_before", F.coalesce(F.max(F.col("ids_before") + F.col("file_open")).over(earlier), F.lit(0)))
    base = F.col("ids_before") + F.col("ids_in")
    placed = blocks.join(files, "file").select("file", "block", base.alias("base"), (F.col("docs_before") + F.col("docs_in")).alias("docs"), F.coalesce(F.col("ids_before") + F.col("open_in"), "open_before").alias("carry"))
    ended = found.where("place is not null").join(placed, ["file", "block"])
    start = F.coalesce(F.col("base") + F.col("before") + 1, "carry")
    whole = ended.select("doc_id", (F.col("docs") + F.col("nth")).alias("doc_no"), start.alias("start"), (F.col("base") + F.col("place") + 1 - start).alias("n_tokens"), F.lit(True).alias("complete"))
    ends = files.agg(F.sum("file_ids").alias("all"), F.sum("file_docs").alias("doc_no"), F.coalesce(F.max(F.col("ids_before") + F.col("file_open")), F.lit(0)).alias("start"))
    rest = ends.where(F.col("all") > F.col("start")).select(F.lit(None).cast("long").alias("doc_id"), "doc_no", "start", (F.col("all") - F.col("start")).alias("n_tokens"), F.lit(False).alias("complete"))
    return whole.unionByName(rest)


def document_token_counts(docs: DataFrame, tokenizer: str, end_id: int) -> DataFrame:
    """Write ``docs`` flat, then count each document's tokens from the files alone."""
    spark = docs.sparkSession
    path = Scratch(spark, "flat").path("files")
    width = write_flat_files(docs, path, tokenizer, end_id)
    return count_tokens(spark, path, end_id, width)
