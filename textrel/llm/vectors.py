"""Embedding near-duplicates by random-hyperplane signs, verified by cosine (operator 2).

Exact copies become one node first. Each of several tables hashes a node to the
signs of its products with fixed random hyperplanes. Only (table, bucket, id)
and 64 more signs are shuffled for every table; a node of a bucket goes on if
another one there differs from it in few of these. Its vector is fetched for
such buckets alone, and compared by cosine in double precision. A pair counts
in the first table that has both together, so counts add up without listing
pairs, and a bucket returns one edge per linked node. Buckets above ``block``
nodes are compared as pairs of blocks, each a task of its own, so none is capped.

The number of signs follows the number of nodes, and the number of tables is
what keeps a pair at the threshold from being missed with probability
``1 - miss``; the 64 signs miss one in some ten thousand more. The rows of the first
shuffle take 30 bytes a table, those of the second a vector for each bucket that
a node shares with a likely partner.

Vectors that are null, zero, or hold null or non-finite values link with
nothing, nor do rows with a null id or vectors of unequal length. Repeated rows
count as vectors of their own. An empty table gives no row; other columns are
not read.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from textrel.llm.components import LocalUnion, connected_components
from textrel.scratch import Scratch

SEED = 20
#: More signs of a node, and deviations above the mean by which a pair at the threshold may differ in them.
FILTER_BITS, FILTER_DEVIATIONS = 64, 4.5
#: Nodes of a task on average, and of a block of a large bucket.
GROUP, BLOCK = 4096, 1024


def shape(count: int, threshold: float, miss: float) -> tuple[int, int]:
    """Return signs per table and tables for so many nodes."""
    signs = min(30, max(4, round(math.log2(max(count, 2))) - 4))
    same = (1 - math.acos(threshold) / math.pi) ** signs
    return signs, math.ceil(math.log(miss) / math.log(1 - same))


def signatures(vectors: np.ndarray, signs: int, tables: int) -> np.ndarray:
    """Return each vector's bucket in every table."""
    planes = np.random.default_rng(SEED).standard_normal((vectors.shape[1], tables * signs))
    bits = (vectors @ planes > 0).reshape(len(vectors), tables, signs)
    return (bits << np.arange(signs, dtype=np.uint32)).sum(axis=2, dtype=np.uint32)


def filter_reach(threshold: float) -> int:
    """Return how many filter signs a likely pair may differ in."""
    p = math.acos(threshold) / math.pi
    return math.ceil(FILTER_BITS * p + FILTER_DEVIATIONS * math.sqrt(FILTER_BITS * p * (1 - p)))


def filter_signs(vectors: np.ndarray) -> np.ndarray:
    """Return 64 signs of each vector by hyperplanes of their own."""
    planes = np.random.default_rng(SEED + 1).standard_normal((vectors.shape[1], FILTER_BITS))
    return np.packbits(vectors @ planes > 0, axis=1).view("<u8").ravel()


def _likely(sig: np.ndarray, a: np.ndarray, b: np.ndarray, reach: int, found: np.ndarray) -> None:
    """Mark rows of ``a`` and ``b`` (the same array, or disjoint ones) that have a likely partner in the other."""
    for i in range(0, len(a), 512):
        for j in range(i if a is b else 0, len(b), 512):
            ra, rb = a[i : i + 512], b[j : j + 512]
            near = np.bitwise_count(sig[ra][:, None] ^ sig[rb][None, :]) <= reach
            if a is b and i == j:
                np.fill_diagonal(near, False)
            found[ra] |= near.any(axis=1)
            found[rb] |= near.any(axis=0)


def _compare(ids, weight, unit, sigs, table, a, b, threshold, links, union) -> None:
    """Link rows ``a`` with rows ``b`` (the same array, or disjoint ones)."""
    step = 512
    for i in range(0, len(a), step):
        for j in range(i if a is b else 0, len(b), step):
            ra, rb = a[i : i + step], b[j : j + step]
            x, y = np.nonzero(unit[ra] @ unit[rb].T >= threshold)
            x, y = ra[x], rb[y]
            if a is b and i == j:
                x, y = x[x < y], y[x < y]
            if table and len(x):
                new = ~(sigs[x, :table] == sigs[y, :table]).any(axis=1)
                x, y = x[new], y[new]
            if len(x):
                links += np.bincount(x, weight[y], len(links)) + np.bincount(y, weight[x], len(links))
                union.link(x, y)


def near_vectors(vectors: DataFrame, threshold: float = 0.95, miss: float = 1e-3, key: str = "vec_id", value: str = "embedding", block: int = BLOCK) -> DataFrame:
    """Return key, n_links, component_id and kept, one row per vector."""
    scratch = Scratch(vectors.sparkSession, "vectors")

    narrow = vectors.schema[value].dataType.elementType.simpleString() == "float"
    kind = "<f4" if narrow else "<f8"

    def packed(batches):
        for batch in batches:
            out = []
            for v in batch.column(1):
                x = np.array(v.as_py() if v.is_valid else [], np.float64)
                good = len(x) and np.isfinite(x).all() and x.any()
                out.append((x + 0.0).astype(kind).tobytes() if good else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.binary())], ["id", "v"])

    wanted = F.col(value) if narrow else F.col(value).cast("array<double>")
    rows = scratch.table(vectors.select(F.col(key).cast("long").alias("id"), wanted).mapInArrow(packed, "id long, v binary"), "rows")
    nodes = scratch.table(rows.where("id is not null and v is not null").groupBy("v").agg(F.min("id").alias("id"), F.count("*").alias("n")), "nodes")
    count = nodes.count()
    signs, tables = shape(count, threshold, miss)
    reach, coarse = filter_reach(threshold), max(1, count // GROUP)

    def unpacked(column) -> np.ndarray:
        return np.frombuffer(b"".join(column.to_pylist()), kind).reshape(len(column), -1).astype(np.float64)

    def hashed(batches):
        for batch in batches:
            for dim in sorted({len(v.as_buffer()) for v in batch.column(0)}):
                part = batch.filter(pa.array([len(v.as_buffer()) == dim for v in batch.column(0)]))
                x = unpacked(part.column(0))
                sigs, n = signatures(x, signs, tables), len(part)
                buckets = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * tables), pa.array(sigs.ravel().astype(np.int32)))
                yield pa.RecordBatch.from_arrays([*part.columns, pa.array(np.full(n, dim, np.int32)), pa.array(filter_signs(x).view(np.int64)), buckets], ["v", "id", "n", "dim", "sig", "buckets"])

    coded = scratch.table(nodes.select("v", "id", "n").mapInArrow(hashed, "v binary, id long, n long, dim int, sig long, buckets array<int>"), "coded")

    def dealt(placed):
        """Add own, i, j and g to rows of (t, dim, bucket, id): which block of a large bucket, and which task."""
        large = placed.groupBy("t", "dim", "bucket").count().where(F.col("count") > block).select("t", "dim", "bucket", F.ceil(F.col("count") / block).alias("blocks"))
        whole = placed.join(large, ["t", "dim", "bucket"], "left").withColumn("own", F.pmod(F.xxhash64("id"), F.coalesce("blocks", F.lit(1))))
        light = F.array(F.struct(F.lit(-1).cast("long").alias("i"), F.lit(-1).cast("long").alias("j")))
        pairs = F.transform(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1), lambda o: F.struct(F.least("own", o).alias("i"), F.greatest("own", o).alias("j")))
        whole = whole.withColumn("p", F.explode(F.when(F.col("blocks").isNull(), light).otherwise(pairs)))
        return whole.select(*placed.columns, "own", F.col("p.i").alias("i"), F.col("p.j").alias("j"), F.when(F.col("blocks").isNull(), F.pmod("bucket", F.lit(coarse))).otherwise(F.col("bucket")).alias("g"))

    def groups(i, j, own, bucket):
        """Yield pairs of row arrays to compare: each bucket with itself, or a large one's blocks."""
        if i < 0:
            by = np.argsort(bucket, kind="stable")
            yield from ((rows, rows) for rows in np.split(by, np.flatnonzero(np.diff(bucket[by])) + 1) if len(rows) > 1)
        else:
            a = np.flatnonzero(own == i)
            yield a, a if i == j else np.flatnonzero(own == j)

    def likely(group, table):
        sig = table.column("sig").to_numpy().view(np.uint64)
        own, bucket = table.column("own").to_numpy(), table.column("bucket").to_numpy()
        found = np.zeros(len(sig), bool)
        for a, b in groups(group[3].as_py(), group[4].as_py(), own, bucket):
            _likely(sig, a, b, reach, found)
        return table.filter(pa.array(found)).select(["t", "dim", "bucket", "id"])

    by_task = ["t", "dim", "g", "i", "j"]
    placed = coded.select("id", "sig", "dim", F.posexplode("buckets").alias("t", "bucket"))
    live = dealt(placed).groupBy(*by_task).applyInArrow(likely, "t int, dim int, bucket int, id long")
    live = scratch.table(live.distinct(), "live")
    fetched = dealt(live).join(coded.select("id", "v", "n", "buckets"), "id")

    def linked(group, table):
        ids, weight, own, bucket = (table.column(c).to_numpy() for c in ("id", "n", "own", "bucket"))
        unit = unpacked(table.column("v"))
        unit = unit / np.sqrt((unit * unit).sum(axis=1))[:, None]
        sigs = np.stack(table.column("buckets").to_numpy())
        links, union = np.zeros(len(ids)), LocalUnion(len(ids))
        order = np.argsort(ids, kind="stable")
        ids, weight, own, bucket, unit, sigs = ids[order], weight[order], own[order], bucket[order], unit[order], sigs[order]
        for a, b in groups(group[3].as_py(), group[4].as_py(), own, bucket):
            _compare(ids, weight, unit, sigs, group[0].as_py(), a, b, threshold, links, union)
        some = np.flatnonzero(links)
        return pa.table({"id": ids[some], "links": links[some].astype(np.int64), "root": ids[union.label[some]]})

    found = scratch.table(fetched.groupBy(*by_task).applyInArrow(linked, "id long, links long, root long"), "found")
    for done in ("live", "coded"):
        scratch.drop(done)
    roots = connected_components(found.select(F.col("id").alias("a"), F.col("root").alias("b")), scratch)
    counts = found.groupBy("id").agg(F.sum("links").alias("links"))
    whole = nodes.join(counts, "id", "left").join(roots, F.col("id") == F.col("node"), "left").select("v", (F.coalesce("links", F.lit(0)) + F.col("n") - 1).alias("n_links"), F.coalesce("root", "id").alias("component_id"))
    out = rows.join(whole, (rows["v"] == whole["v"]) & rows["id"].isNotNull(), "left").select("id", F.coalesce("n_links", F.lit(0)).alias("n_links"), F.coalesce("component_id", "id").alias("component_id"))
    return out.select(F.col("id").alias(key), "n_links", "component_id", F.coalesce(F.col("id") == F.col("component_id"), F.lit(True)).alias("kept"))
