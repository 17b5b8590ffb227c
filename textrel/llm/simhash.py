"""SimHash near-duplicates by a binary-trie self-join (operator 6).

Equal fingerprints are one trie leaf. The 64 bits are turned so that each of
``budget // lead_errors + 1`` parts leads once: two fingerprints within the
budget differ in few bits of at least one part, so while a pair of trie nodes
is inside its leading part it may spend only that part's share. The trie's top
levels are cut into nodes of a bounded mean size and every pair of nodes within
the share is a task; inside, node pairs are traversed together, differing bits
add up, and a pair beyond its budget, or already wholly in one component, is
dropped. A task returns one edge per linked row, not its pairs.

Null and empty texts have fingerprint 0 and link like any other. Rows with a
repeated or null key keep their own row; a group's id is its least key. Very
long texts are hashed whole; an empty table gives no row; columns other than key
and text are not read.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from textrel.llm.components import LocalUnion, connected_components
from textrel.llm.encoding import release
from textrel.scratch import Scratch, bounded

SEED = 42
BITS = 64
#: Fingerprints a node of the cut trie holds on average.
NODE_SIZE = 4096
#: 64-bit words of a wide fingerprint, and wide fingerprints that a part of a cut holds at most, on average.
WIDE_WORDS, WIDE_NODE = 8, 1 << 18
#: Nodes and shingles of a task that verifies small chains, on average, and of a block of a large chain, at most or so.
GROUP, GROUP_SHINGLES, BLOCK, BLOCK_SHINGLES = 256, 1 << 20, 512, 1 << 22
#: Node pairs expanded at once, and rows up to which a pair is compared directly.
CHUNK, DIRECT = 1 << 18, 32
#: Wide fingerprints compared, and shingles turned to wide bits, at once.
WIDE_CHUNK, WIDE_SHINGLES = 1 << 15, 1 << 12
#: Bits of a key of a table of wide fingerprints, nodes that are compared without tables, and tasks that cuts make at least.
WIDE_LEAD, WIDE_FEW, WIDE_TASKS = 16, 512, 12
LOWER = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
_BYTE_BITS = np.unpackbits(np.arange(256, dtype=np.uint8)[:, None], axis=1, bitorder="little").astype(np.int64)
_BYTE_AT = np.arange(8, dtype=np.int64) * 256


def shingle_spans(words: list[bytes], size: int) -> tuple[bytes, np.ndarray, np.ndarray]:
    """Return the joined words and where each run of ``size`` words starts and ends."""
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    size = min(size, len(words))
    starts = np.concatenate(([0], ends[:-1] + 1))[: len(words) - size + 1]
    return b" ".join(words), starts, ends[size - 1 :]


def fingerprint(text: bytes | None, size: int) -> int:
    """Return the majority bits of the text's hashed shingles."""
    words = (text or b"").translate(LOWER).split()
    if not words:
        return 0
    joined, starts, ends = shingle_spans(words, size)
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(joined[a:b], SEED) for a, b in zip(starts.tolist(), ends.tolist())], "<u8")
    seen = np.bincount((hashes.view(np.uint8).reshape(-1, 8) + _BYTE_AT).ravel(), minlength=2048).reshape(8, 256)
    return int(np.packbits((seen @ _BYTE_BITS).ravel() * 2 > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, size: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Return (key, fp) with the fingerprint as a signed 64-bit number."""

    def rows(batches):
        for batch in batches:
            prints = np.array([fingerprint(t, size) for t in batch.column(1).to_pylist()], np.uint64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(prints.view(np.int64))], ["key", "fp"])
        release()

    return docs.select(F.col(key).cast("long").alias("key"), F.col(text).cast("binary")).mapInArrow(rows, "key long, fp long")


def trie_pairs(rows: np.ndarray, split: int, depth: int, part: int, share: int, budget: int, union: LocalUnion) -> None:
    """Link all rows within ``budget`` bits in ``union``.

    ``rows`` is sorted inside [0, split) and inside [split, n), which are two
    nodes at ``depth``, or one node if split is 0 or n.
    """
    n, one = len(rows), np.uint64(1)
    ones = {}

    def halves(d, low, high):
        if d not in ones:
            ones[d] = np.concatenate(([0], np.cumsum((rows >> np.uint64(BITS - 1 - d) & one).astype(np.int64))))
        return high - (ones[d][high] - ones[d][low])

    def compare(al, ah, bl, bh):
        size = (ah - al) * (bh - bl)
        for k in np.flatnonzero(size > CHUNK).tolist():  # one pair of large nodes, by rows of the first
            step = max(1, CHUNK // int(bh[k] - bl[k]))
            for at in range(int(al[k]), int(ah[k]), step):
                cross(*np.array([[at], [min(at + step, int(ah[k]))], [bl[k]], [bh[k]]]))
        some = np.flatnonzero(size <= CHUNK)
        cuts = np.searchsorted(np.cumsum(size[some]), np.arange(CHUNK, int(size[some].sum()) + CHUNK, CHUNK))
        for k in np.split(some, np.unique(cuts)):
            if len(k):
                cross(al[k], ah[k], bl[k], bh[k])

    def cross(al, ah, bl, bh):
        wide_a, tall = ah - al, bh - bl
        size = wide_a * tall
        at = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size)
        t = np.repeat(tall, size)
        i, j = np.repeat(al, size) + at // t, np.repeat(bl, size) + at % t
        near = (np.bitwise_count(rows[i] ^ rows[j]) <= budget) & (i != j)
        union.link(i[near], j[near])

    first = np.array([0]), np.array([split or n]), np.array([split if 0 < split < n else 0]), np.array([n]), np.array([0])
    if 0 < split < n and depth:
        first[4][0] = int(np.bitwise_count((rows[0] ^ rows[split]) >> np.uint64(BITS - depth)))
    stack = [(depth, first)]
    while stack:
        d, (al, ah, bl, bh, used) = stack.pop()
        live = ~union.joined(al, ah, bl, bh)
        small = live & ((ah - al) * (bh - bl) <= DIRECT) if d < BITS else live
        if small.any():
            compare(al[small], ah[small], bl[small], bh[small])
        live &= ~small
        if not live.any():
            continue
        al, ah, bl, bh, used = al[live], ah[live], bl[live], bh[live], used[live]
        am, bm = halves(d, al, ah), halves(d, bl, bh)
        mixed = al != bl  # of one node, only one of both mixed pairs
        al, ah, bl, bh, used = (
            np.concatenate((al, am, al, am[mixed])),
            np.concatenate((am, ah, am, ah[mixed])),
            np.concatenate((bl, bm, bm, bl[mixed])),
            np.concatenate((bm, bh, bh, bm[mixed])),
            np.concatenate((used, used, used + 1, used[mixed] + 1)),
        )
        kept = (al < ah) & (bl < bh) & (used <= (share if d < part else budget)) & ~((al == bl) & (ah - al == 1))
        al, ah, bl, bh, used = al[kept], ah[kept], bl[kept], bh[kept], used[kept]
        for at in range(0, len(al), CHUNK):
            stack.append((d + 1, tuple(x[at : at + CHUNK] for x in (al, ah, bl, bh, used))))


def near_edges(nodes: DataFrame, budget: int, count: int, lead_errors: int = 1, node_size: int = NODE_SIZE) -> DataFrame:
    """Return edges (a, b) between ids of ``nodes`` (id, fp distinct) that span all links."""
    parts = budget // (lead_errors + 1) + 1
    width = [BITS // parts + (p < BITS % parts) for p in range(parts)]
    turns = [sum(width[:p]) for p in range(parts)]

    def turned(by):
        fp = F.col("fp")
        return fp if not by else F.shiftleft(fp, by).bitwiseOR(F.shiftrightunsigned(fp, BITS - by))

    led = nodes.select("id", F.explode(F.array(*[F.struct(F.lit(p).alias("part"), turned(t).alias("fp")) for p, t in enumerate(turns)])).alias("e")).select("id", "e.*")
    return _trie_tasks(led, width, lead_errors, budget, count, node_size)


def _trie_tasks(led: DataFrame, width: list[int], share: int, budget: int, count: int, node_size: int) -> DataFrame:
    """Join each part's trie with itself: ``led`` is (id, part, fp) with the part's bits leading fp."""
    depth = min(min(width) - 1, max(0, (max(count, 1) // node_size).bit_length()))
    masks = [m for m in range(1 << depth) if m.bit_count() <= share]
    node = F.shiftrightunsigned("fp", BITS - depth) if depth else F.lit(0).cast("long")
    tasks = led.withColumn("own", node).select("id", "fp", "part", "own", F.explode(F.transform(F.array(*[F.lit(m).cast("long") for m in masks]), lambda m: F.col("own").bitwiseXOR(m))).alias("other"))
    tasks = tasks.select("id", "fp", "part", F.least("own", "other").alias("low"), F.greatest("own", "other").alias("high"))

    def edges(key, table):
        part, ids = key[0].as_py(), table.column("id").to_numpy()
        rows = table.column("fp").to_numpy().view(np.uint64)
        order = np.argsort(rows, kind="stable")
        ids, rows = ids[order], rows[order]
        low, high = key[1].as_py(), key[2].as_py()
        split = int(np.searchsorted(rows, np.uint64(high << BITS - depth))) if low != high else 0
        union = LocalUnion(len(rows))
        if low == high or 0 < split < len(rows):
            trie_pairs(rows, split, depth, width[part], share, budget, union)
        least = np.full(len(ids), np.iinfo(np.int64).max)
        np.minimum.at(least, union.label, ids)  # tasks that find the same group then agree on its centre
        ends = least[union.label]
        found = pa.table({"a": ids[ids != ends], "b": ends[ids != ends]})
        if len(ids) > NODE_SIZE:
            del rows, order, union, least, table
            release()
        return found

    return tasks.groupBy("part", "low", "high").applyInArrow(edges, "a long, b long")


def shingle_hashes(text: bytes | None, size: int) -> np.ndarray:
    """Return the hashes of the text's runs of ``size`` words, in order and with repeats; a shorter text is one run."""
    found = (text or b"").translate(LOWER).split()
    if not found:
        return np.zeros(0, np.uint64)
    joined, starts, ends = shingle_spans(found, size)
    digest = xxhash.xxh64_intdigest
    return np.fromiter((digest(joined[a:b], SEED) for a, b in zip(starts.tolist(), ends.tolist())), np.uint64, len(starts))


def wide_fingerprint(hashes: np.ndarray, words: int = WIDE_WORDS) -> bytes:
    """Return majority bits of ``words`` times 64 derived hashes of each shingle."""
    if not len(hashes):
        return bytes(8 * words)
    seen = np.zeros(2048 * words, np.int64)
    places, salts = np.arange(8 * words) * 256, np.arange(1, words + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    for at in range(0, len(hashes), WIDE_SHINGLES):
        one = hashes[at : at + WIDE_SHINGLES]
        z = one[:, None] + salts
        for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
            z = (z ^ z >> np.uint64(shift)) * np.uint64(factor)
        z = z ^ z >> np.uint64(31)
        seen += np.bincount((z.view(np.uint8).reshape(len(one), -1) + places).ravel(), minlength=2048 * words)
    return np.packbits((seen.reshape(-1, 256) @ _BYTE_BITS).ravel() * 2 > len(hashes), bitorder="little").tobytes()


def bag_name(hashes: np.ndarray) -> bytes:
    """Return a 128-bit name of a bag of shingle hashes."""
    return xxhash.xxh3_128_digest(np.sort(hashes).tobytes())


def link_bags(bags: list[np.ndarray], split: int, similarity: float) -> np.ndarray:
    """Return least-row labels of bags of hashes linked at a cosine of ``similarity`` between their counts.

    Rows before ``split`` are compared with the rest, or all with all if it is 0;
    rows that already share a component are not compared again.
    """
    union = LocalUnion(len(bags))
    found, times = zip(*(np.unique(b, return_counts=True) for b in bags))
    ends = np.concatenate(([0], np.cumsum([len(f) for f in found])))
    flat, times = np.unique(np.concatenate(found), return_inverse=True)[1], np.concatenate(times).astype(np.float64)
    length = np.array([np.sqrt((times[a:b] ** 2).sum()) for a, b in zip(ends[:-1], ends[1:])])
    mine = np.zeros(len(flat))
    for i in range(split or len(bags) - 1):
        j = np.arange(split or i + 1, len(bags))
        j = j[union.label[j] != union.label[i]]
        if not len(j):
            continue
        own = slice(ends[i], ends[i + 1])
        mine[flat[own]] = times[own]
        dot = np.array([mine[flat[ends[k] : ends[k + 1]]] @ times[ends[k] : ends[k + 1]] for k in j.tolist()])
        mine[flat[own]] = 0
        near = j[(dot >= (similarity - 1e-12) * length[i] * length[j]) & ((length[i] > 0) == (length[j] > 0))]
        if len(near):
            union.link(np.full(len(near), i), near)
    return union.label


def wide_cuts(count: int, similarity: float, miss: float, node_size: int = WIDE_NODE, words: int = WIDE_WORDS) -> tuple[int, int, int, int]:
    """Return the bits of a pair's budget, the bits of a cut, the number of cuts, and the tables of each for so many nodes.

    A bit differs with the angle's share of a half turn; the budget lies 3.3
    deviations above that. A cut deals the nodes by some of their bits, so that
    a part has ``node_size`` at most or so; in a part, a table brings those
    together that agree in ``WIDE_LEAD`` bits. Over the bits in which pairs at
    ``similarity`` differ, up to the budget, all cuts miss one with probability
    ``miss`` at most, and one above it more rarely. Of such choices the one with
    the least work is taken, a row sent being worth some 32 tables.
    """
    bits, p = 64 * words, math.acos(similarity) / math.pi
    budget = math.ceil(bits * p + 3.3 * math.sqrt(bits * p * (1 - p)))
    differ = np.arange(min(budget, bits) + 1)
    chance = np.array([math.exp(math.lgamma(bits + 1) - math.lgamma(d + 1) - math.lgamma(bits - d + 1) + d * math.log(p) + (bits - d) * math.log1p(-p)) for d in differ.tolist()])
    agree = lambda n: np.prod([np.maximum(bits - differ - k, 0) / (bits - k) for k in range(n)], axis=0)
    depth, found = (max(1, count) // max(1, node_size)).bit_length(), []
    for tables in (bits // WIDE_LEAD * k for k in (1, 2, 4, 8)):
        lost, cuts = 1 - agree(depth) * (1 - (1 - agree(WIDE_LEAD)) ** tables), 1
        while (chance * lost**cuts).sum() > miss * chance.sum() or cuts << depth < WIDE_TASKS:
            cuts += 1
        found.append((cuts * (tables + 32), cuts, tables))
    return budget, depth, *min(found)[1:]


def wide_shape(count: int, similarity: float, miss: float, words: int = WIDE_WORDS) -> tuple[int, int, int, int]:
    """Return the bits of a pair's budget, and the bits in which a pair must agree, their errors (none) and the number of tables over all cuts."""
    budget, depth, cuts, tables = wide_cuts(count, similarity, miss, words=words)
    return budget, depth + WIDE_LEAD, 0, cuts * tables


def table_pairs(keys: np.ndarray, wide: np.ndarray, budget: int, union: LocalUnion) -> None:
    """Link the rows of one key within ``budget`` bits of ``wide`` in ``union``; those of one component are not compared again."""
    order = np.argsort(union.label, kind="stable")
    order = order[np.argsort(keys[order], kind="stable")]
    key, label = keys[order], union.label[order]
    new = np.diff(key) != 0

    def ends(at):
        at = np.concatenate((np.flatnonzero(at) + 1, [len(key)]))
        return np.repeat(at, np.diff(at, prepend=0))

    first, end = ends(new | (np.diff(label) != 0)), ends(new)  # partners: the rows of the key after those of the row's component
    rows = np.flatnonzero(first < end)
    read = np.cumsum(end[rows] - first[rows])
    at = 0
    while at < len(rows):
        stop = max(at + 1, int(np.searchsorted(read, (read[at - 1] if at else 0) + WIDE_CHUNK, "right")))
        some, at = rows[at:stop], stop
        size = end[some] - first[some]
        other = np.arange(int(size.sum())) + np.repeat(first[some] - (np.cumsum(size) - size), size)
        i, j = order[np.repeat(some, size)], order[other]
        apart = union.label[i] != union.label[j]
        i, j = i[apart], j[apart]
        for k in range(0, len(i), WIDE_CHUNK):
            a, b = i[k : k + WIDE_CHUNK], j[k : k + WIDE_CHUNK]
            near = np.bitwise_count(np.take(wide, a, axis=0) ^ np.take(wide, b, axis=0)).sum(axis=1, dtype=np.int64) <= budget
            union.link(a[near], b[near])


def wide_pairs(wide: np.ndarray, part: int, tables: int, budget: int, union: LocalUnion) -> None:
    """Link the rows of a part of a cut in ``union``: all of a few, else those that meet in one of ``tables``."""
    if len(wide) <= WIDE_FEW:
        return table_pairs(np.zeros(len(wide), np.uint16), wide, budget, union)
    bits = 64 * wide.shape[1]
    for turn in range(tables * WIDE_LEAD // bits):  # an order of the bits gives tables of different bits
        order, keys = np.random.default_rng([SEED, part, turn]).permutation(bits), np.zeros((bits // WIDE_LEAD, len(wide)), np.uint16)
        for k in range(0, len(wide), WIDE_SHINGLES):
            mixed = np.take(np.unpackbits(wide[k : k + WIDE_SHINGLES].view(np.uint8), axis=1), order, axis=1)
            keys[:, k : k + WIDE_SHINGLES] = np.packbits(mixed, axis=1).view(np.uint16).T
        for one in keys:
            if not union.label.any():  # all are in one component
                return None
            table_pairs(one, wide, budget, union)
    return None


def _wide_edges(nodes: DataFrame, depth: int, cuts: int, tables: int, budget: int) -> DataFrame:
    """Return edges (a, b) between ids of ``nodes`` (id, fp) that meet within ``budget``; a task takes a part of a cut."""
    bits = 64 * WIDE_WORDS
    chosen = [np.random.default_rng([SEED, t]).permutation(bits)[:depth] for t in range(cuts)]
    weights = 1 << np.arange(depth, dtype=np.int64)

    def dealt(batches):
        for batch in batches:
            found = np.unpackbits(np.frombuffer(b"".join(batch.column(0).to_pylist()), np.uint8).reshape(len(batch), -1), axis=1, bitorder="little")
            for t, at in enumerate(chosen):
                part = pa.array(found[:, at].astype(np.int64) @ weights)
                yield pa.RecordBatch.from_arrays([batch.column(1), pa.array(np.full(len(batch), t, np.int32)), part, batch.column(0)], ["id", "cut", "part", "wide"])
        release()

    def edges(key, table):
        ids = table.column("id").to_numpy()
        wide = np.frombuffer(b"".join(table.column("wide").to_pylist()), np.uint64).reshape(len(ids), -1)
        union = LocalUnion(len(ids))
        wide_pairs(wide, key[0].as_py(), tables, budget, union)
        least = np.full(len(ids), np.iinfo(np.int64).max)
        np.minimum.at(least, union.label, ids)  # tasks that find the same group then agree on its centre
        to = least[union.label]
        found = pa.table({"a": ids[ids != to], "b": to[ids != to]})
        del wide, union, least, table
        release()
        return found

    led = nodes.select("fp", "id").mapInArrow(dealt, "id long, cut int, part long, wide binary")
    return led.groupBy("cut", "part").applyInArrow(edges, "a long, b long")


def wide_near_duplicates(docs: DataFrame, size: int = 5, similarity: float = 0.8, miss: float = 1e-3, key: str = "doc_id", text: str = "text", node_size: int = WIDE_NODE, block: int = BLOCK) -> DataFrame:
    """Return key, h1, h2, component and kept, one row per document, linked at an exact ``similarity``.

    The similarity is the cosine between counts of word shingles, which is what
    the bits of a SimHash estimate; a cosine of 0.8 is a Jaccard similarity of
    two thirds between sets of equal size. Cuts by a few bits of a 512-bit
    fingerprint, and tables by 16 bits within their parts, find candidates (see
    ``wide_cuts``); chains of these are only groups of candidates, within which the counts themselves are
    compared, so that no chain passes through a pair below ``similarity``.

    A document is told by its key and two hashes of its text, so a key may be
    null or repeated with other texts. Equal bags of shingles are one node. One
    document of a group has ``kept``: that of the least key, nulls last. Rows
    equal in key and text share ``kept``. An empty table gives no row.
    """
    scratch = Scratch(docs.sparkSession, "simhash-wide")

    def rows(batches):
        for batch in batches:
            prints, names, counts = [], [], []
            for t in batch.column(3).to_pylist():
                hashes = shingle_hashes(t, size)
                prints.append(wide_fingerprint(hashes))
                names.append(bag_name(hashes))
                counts.append(len(hashes))
            yield pa.RecordBatch.from_arrays([*batch.columns[:3], pa.array(prints, pa.binary()), pa.array(names, pa.binary()), pa.array(counts, pa.int64())], ["key", "h1", "h2", "fp", "same", "n"])
        release()

    texts = docs.select(F.col(key).cast("long").alias("key"), *text_marks(F.col(text).cast("binary")), F.col(text).cast("binary").alias("text"))
    prints = scratch.table(texts.mapInArrow(rows, "key long, h1 long, h2 long, fp binary, same binary, n long"), "prints")
    first = F.min(F.struct(F.col("key").isNull().alias("none"), "key", "h1", "h2")).alias("first")
    nodes = prints.groupBy("fp", "same").agg(first, F.max("n").alias("n")).withColumn("id", F.monotonically_increasing_id())
    nodes = scratch.table(nodes, "nodes")
    count = nodes.count()
    budget, depth, cuts, tables = wide_cuts(count, similarity, miss, node_size)
    chains = connected_components(_wide_edges(nodes, depth, cuts, tables, budget), scratch)
    roots = connected_components(_verified(texts, nodes, chains, size, similarity, block, scratch), scratch, "verified")
    grouped = nodes.join(roots, nodes["id"] == roots["node"], "left").select("fp", "same", "first", F.coalesce("root", "id").alias("root"))
    least = grouped.groupBy("root").agg(F.min("first").alias("least"))
    grouped = grouped.join(least, "root").select("fp", "same", "least")
    own = F.struct(F.col("key").isNull().alias("none"), "key", "h1", "h2")
    return prints.join(grouped, ["fp", "same"]).select(F.col("key").alias(key), "h1", "h2", F.col("least.key").alias("component"), (own.eqNullSafe(F.col("least"))).alias("kept"))


def text_marks(text) -> list:
    """Return two hashes that tell a text from others of its key."""
    return [F.xxhash64(text).alias("h1"), F.xxhash64(F.lit("second"), text).alias("h2")]


def _verified(texts: DataFrame, nodes: DataFrame, chains: DataFrame, size: int, similarity: float, block: int, scratch: Scratch) -> DataFrame:
    """Return edges (a, b) that span all pairs of one chain (node, root) whose bags of shingles are similar.

    Small chains share tasks; one above ``block`` nodes or ``BLOCK_SHINGLES`` is
    compared as pairs of blocks, each a task of its own.
    """
    whole = chains.unionByName(chains.select(F.col("root").alias("node"), "root").distinct())
    members = scratch.table(nodes.join(whole, nodes["id"] == whole["node"]).select("id", "n", "root", F.col("first.key").alias("rk"), F.col("first.h1").alias("r1"), F.col("first.h2").alias("r2")), "members")
    blocks = F.greatest(F.ceil(F.count("*") / block), F.ceil(F.sum("n") / BLOCK_SHINGLES))
    large = members.groupBy("root").agg(blocks.alias("blocks")).where("blocks > 1")
    dealt = scratch.table(members.join(large, "root", "left").select("id", "rk", "r1", "r2", "root", F.coalesce("blocks", F.lit(1)).cast("long").alias("blocks")), "dealt")
    total = members.agg(F.count("*").alias("rows"), F.coalesce(F.sum("n"), F.lit(0)).alias("n")).first()
    tasks = 1 + max(total.rows // GROUP, total.n // GROUP_SHINGLES)

    def bags(batches):
        sent = set()  # rows that repeat key and text give one bag a task
        for batch in batches:
            fresh = pa.array([not (i in sent or sent.add(i)) for i in batch.column(0).to_pylist()], pa.bool_())
            some = batch.filter(fresh)
            held = [shingle_hashes(t, size).tobytes() for t in some.column(3).to_pylist()]
            yield pa.RecordBatch.from_arrays([*some.columns[:3], pa.array(held, pa.binary())], ["id", "root", "blocks", "hashes"])
        release()

    is_row = texts["key"].eqNullSafe(dealt["rk"]) & (texts["h1"] == dealt["r1"]) & (texts["h2"] == dealt["r2"])
    found = texts.join(bounded(dealt), is_row).select("id", "root", "blocks", "text").mapInArrow(bags, "id long, root long, blocks long, hashes binary")
    own = F.pmod(F.xxhash64("id"), F.col("blocks"))
    pairs = F.transform(F.sequence(F.lit(0).cast("long"), F.col("blocks") - 1), lambda o: F.struct(F.least("own", o).alias("i"), F.greatest("own", o).alias("j")))
    found = found.withColumn("own", own).withColumn("p", F.explode(pairs))
    found = found.select("id", "root", "hashes", "own", F.col("p.i").alias("i"), F.col("p.j").alias("j"), F.when(F.col("blocks") == 1, F.pmod(F.xxhash64("root"), F.lit(tasks))).otherwise(-1 - F.col("root")).alias("g"))

    def linked(group, table):
        i, j = group[1].as_py(), group[2].as_py()
        ids, roots, own = (table.column(c).to_numpy() for c in ("id", "root", "own"))
        hashes, ends = table.column("hashes").to_pylist(), ids.copy()
        order = np.lexsort((ids, own, roots))
        order = order[np.concatenate(([True], np.diff(ids[order]) != 0))] if len(order) else order
        for rows in np.split(order, np.flatnonzero(np.diff(roots[order])) + 1):
            split = int((own[rows] == i).sum()) if i != j else 0
            if len(rows) > 1 and (i == j or 0 < split < len(rows)):
                ends[rows] = ids[rows][link_bags([np.frombuffer(hashes[r], np.uint64) for r in rows.tolist()], split, similarity)]
        release()
        return pa.table({"a": ids[ids != ends], "b": ends[ids != ends]})

    return found.groupBy("g", "i", "j").applyInArrow(linked, "a long, b long")


def near_duplicates(docs: DataFrame, size: int = 4, budget: int = 4, key: str = "doc_id", text: str = "text", lead_errors: int = 1, node_size: int = NODE_SIZE) -> DataFrame:
    """Return key, fp and component (least key reachable over links) of every document."""
    scratch = Scratch(docs.sparkSession, "simhash")
    prints = scratch.table(fingerprints(docs, size, key, text), "prints")
    nodes = scratch.table(prints.where("key is not null").groupBy("fp").agg(F.min("key").alias("id")), "nodes")
    roots = connected_components(near_edges(nodes, budget, nodes.count(), lead_errors, node_size), scratch)
    of_print = nodes.join(roots, nodes["id"] == roots["node"], "left").select("fp", F.coalesce("root", "id").alias("component"))
    return prints.join(of_print, "fp", "left").select(F.col("key").alias(key), "fp", "component")


def one_of_each(docs: DataFrame, found: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Keep the documents that ``found`` (key, h1, h2, kept) keeps, of rows equal in key and text one.

    Of equal rows the least by all columns stays. A document is never dropped
    for another text that has its key. Groups of keys alone, (key, component),
    keep their least key; a key is then one document, and null keys all stay.
    """
    if "kept" not in found.columns:
        found = Scratch(docs.sparkSession, "simhash-kept").table(found.select(F.col(key).alias("k"), "component"), "found")
        kept = docs.join(bounded(found.where("k <> component").select("k").distinct()), docs[key] == F.col("k"), "left_anti")
        least = kept.where(F.col(key).isNotNull()).groupBy(F.col(key).alias("k")).agg(F.min(F.struct(*docs.columns)).alias("row"))
        return least.select("row.*").unionByName(kept.where(F.col(key).isNull()))
    found = Scratch(docs.sparkSession, "simhash-kept").table(found.select(F.col(key).alias("k"), "h1", "h2", "kept"), "found")
    marked = docs.select("*", *[h.alias(f"__{n}") for n, h in zip(("h1", "h2"), text_marks(F.col(text).cast("binary")))])

    def same(some):
        return marked[key].cast("long").eqNullSafe(some["k"]) & (marked["__h1"] == some["h1"]) & (marked["__h2"] == some["h2"])

    gone = found.where(~F.col("kept")).select("k", "h1", "h2").distinct()
    again = found.where("kept").groupBy("k", "h1", "h2").count().where("count > 1").select("k", "h1", "h2")
    if again.isEmpty():
        some = bounded(gone)
        return marked.join(some, same(some), "left_anti").select(*docs.columns)
    some, twice = bounded(gone.unionByName(again)), bounded(again)
    kept = marked.join(some, same(some), "left_anti").select(*docs.columns)
    least = marked.join(twice, same(twice), "left_semi").groupBy(F.col(key).alias("k"), "__h1", "__h2").agg(F.min(F.struct(*docs.columns)).alias("row"))
    return kept.unionByName(least.select("row.*"))


def components_report(docs: DataFrame, size: int = 4, budget: int = 4) -> DataFrame:
    """Report doc_id, fingerprint (hex) and component_id of every document."""
    found = near_duplicates(docs.select("doc_id", "text"), size, budget)
    return found.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), F.col("component").alias("component_id"))
