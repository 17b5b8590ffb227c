"""Toxicity by multiple-instance learning over sentences (operator 10).

A document is a bag of sentences. Each sentence has a logistic score from its
words and word beginnings, and only document labels train it, through the bag's
noisy-or: its loss flows back to the sentences. The sentences that carry a toxic
document's score are located by their own scores.

A document's score is the noisy-or of its sentences of one half or more, or the
score of its worst sentence if none is. The many sentences below one half add
nothing, so clean texts put together stay clean, however long they get.

The fit uses a bounded sample: at most ``per_class`` labelled rows of each
class and ``sample_bytes`` of text, in the order of a hash of their ids, so it
does not grow with the corpus. Scoring covers every whole text.

Null and empty texts have no sentence and get the model's score for a bag of
none, 0; very long texts are scored whole. Labels with a null or unknown class
are unused; several labels of one document count as toxic if any is, and of
several documents of one key the shortest is in the sample. Tied scores stay
tied, repeated rows get a row each. Without a usable label every sentence gets
the same low score and a warning tells so; an empty table gives no row.
"""

from __future__ import annotations

import re
import warnings
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from textrel.llm.encoding import release

PER_CLASS, SAMPLE_BYTES = 4000, 48 << 20
#: Lengths of word beginnings that serve as features beside whole words.
STEMS = (4, 5, 6, 7)
#: A feature is kept if this many sampled documents have it and its log-odds are this many deviations from 0.
LEAST_DOCS, LEAST_Z = 4, 3.0
#: Words whose features a worker remembers.
CACHE_WORDS = 300_000
SENTENCE = re.compile(r"[^.!?\n]+")
WORD = re.compile(r"\w+")


def features_of(word: str) -> set[str]:
    """Return the word and its longer beginnings, marked apart."""
    return {word, *(f"{word[:n]}*" for n in STEMS if len(word) >= n)}


class Known(dict):
    """Feature ids by word, found at the first meeting and kept up to a bound."""

    def __init__(self, ids: dict[str, int]):
        super().__init__()
        self.ids = ids

    def __missing__(self, word: str) -> tuple[int, ...]:
        found = tuple(self.ids[f] for f in features_of(word) if f in self.ids)
        if len(self) < CACHE_WORDS:
            self[word] = found
        return found


class SentenceModel:
    """Logistic sentence scores joined by noisy-or."""

    def __init__(self, ids: dict[str, int], weights: np.ndarray, bias: float):
        self.ids, self.weights, self.bias = ids, weights, bias

    @classmethod
    def fit(cls, texts: list[str], toxic: list[int], rounds: int = 300, rate: float = 0.1, ridge: float = 5e-5) -> "SentenceModel":
        """Maximise the bags' likelihood by full-batch adaptive gradient steps."""
        y = np.array(toxic, bool)
        ids = cls._choose(texts, y)
        rows, cols, bags = cls.sentences(texts, ids)
        w, bias = np.zeros(len(ids)), -5.0
        slow, fast = np.zeros(len(ids) + 1), np.zeros(len(ids) + 1)
        balance = np.where(y, max(1.0, (~y).sum() / max(y.sum(), 1)) ** 0.5, 1.0)
        for step in range(1, rounds + 1):
            grad = cls.gradient(rows, cols, bags, w, bias, y, balance, ridge)
            slow, fast = 0.9 * slow + 0.1 * grad, 0.99 * fast + 0.01 * grad**2
            move = rate * (slow / (1 - 0.9**step)) / (np.sqrt(fast / (1 - 0.99**step)) + 1e-8)
            w, bias = w - move[:-1], bias - move[-1]
        return cls(ids, w, float(bias))

    @staticmethod
    def sentences(texts: list[str], ids: dict[str, int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Return (sentence, feature) of each feature in a sentence, and each sentence's text."""
        known, rows, cols, bags = Known(ids), [], [], []
        for d, text in enumerate(texts):
            for sentence in words_by_sentence(text):
                found = {i for w in sentence for i in known[w]}
                rows.extend([len(bags)] * len(found))
                cols.extend(found)
                bags.append(d)
        return np.array(rows, np.int64), np.array(cols, np.int64), np.array(bags, np.int64)

    @staticmethod
    def gradient(rows, cols, bags, w, bias, y, balance, ridge) -> np.ndarray:
        """Return the slope of the mean weighted loss of the bags' noisy-or by each weight and the bias.

        A bag is clean with probability exp(-q), where q adds up its sentences' softplus(z).
        """
        n = max(len(y), 1)
        z = bias + np.bincount(rows, w[cols], len(bags)) if len(bags) else np.zeros(0)
        q = np.bincount(bags, np.logaddexp(0, z), n)[: len(y)]
        back = balance * np.where(y, -1 / np.expm1(np.maximum(q, 1e-9)), 1.0)
        g = back[bags] / (1 + np.exp(-z))
        return np.append(np.bincount(cols, g[rows], len(w)) / n + ridge * w, g.sum() / n)

    @staticmethod
    def _choose(texts: list[str], y: np.ndarray) -> dict[str, int]:
        count: dict[str, list[int]] = {}
        for text, t in zip(texts, y.tolist()):
            words = {w for s in words_by_sentence(text) for w in s}
            for f in {f for w in words for f in features_of(w)}:
                count.setdefault(f, [0, 0])[t] += 1
        clean, bad = max(int((~y).sum()), 1), max(int(y.sum()), 1)
        chosen = []
        for f, (a, b) in count.items():
            if a + b >= LEAST_DOCS:
                odds = np.log((b + 0.5) / (bad - b + 0.5)) - np.log((a + 0.5) / (clean - a + 0.5))
                if abs(odds) >= LEAST_Z * np.sqrt(1 / (b + 0.5) + 1 / (a + 0.5)):
                    chosen.append(f)
        return {f: i for i, f in enumerate(sorted(chosen))}

    def score(self, text: str, known: Known) -> tuple[float, list[tuple[int, int, float]]]:
        """Return the document's score and its offending sentences as (start, stop, score) in code points."""
        weights, worst, stay, guilty = self.weights, 0.0, 0.0, []
        for m in SENTENCE.finditer(text):
            words = WORD.findall(m[0].lower())
            if words:
                found = set()
                for w in words:
                    if ids := known[w]:
                        found.update(ids)
                z = self.bias + float(sum(weights[i] for i in found))
                own = float(np.logaddexp(0, z)) if found else self.empty
                worst = max(worst, own)
                if z >= 0:
                    stay += own
                    guilty.append((m.start(), m.end(), float(1 / (1 + np.exp(-z)))))
        return float(-np.expm1(-max(worst, stay))), guilty

    @property
    def empty(self) -> float:
        return float(np.logaddexp(0, self.bias))


def words_by_sentence(text: str):
    for m in SENTENCE.finditer(text):
        if words := WORD.findall(m[0].lower()):
            yield words


def held_out(key: str) -> F.Column:
    """Tell whether a document is kept from the fit."""
    return F.coalesce(F.crc32(F.col(key).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def fit(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", label: str = "toxic", per_class: int = PER_CLASS, sample_bytes: int = SAMPLE_BYTES) -> SentenceModel:
    """Fit on a bounded sample of labelled documents whose key is not held out."""
    marks = labels.select(F.col(key).alias("k"), F.col(label).alias("y")).where(F.col("y").isin(0, 1) & ~held_out("k")).groupBy("k").agg(F.max("y").alias("y"))
    chosen = [marks.where(F.col("y") == c).orderBy(F.xxhash64("k"), "k").limit(per_class) for c in (0, 1)]
    sample = docs.select(F.col(key).alias("k"), F.col(text).alias("t")).join(F.broadcast(chosen[0].unionByName(chosen[1])), "k")
    # smallest hash first within the byte bound, whatever order the tasks end in
    size = F.octet_length(F.coalesce("t", F.lit("")))
    room = sample.groupBy("k", "y").agg(F.min(size).alias("n")).collect()  # a row for each chosen key
    room.sort(key=lambda r: (zlib.crc32(str(r["k"]).encode()), r["k"]))
    used, kept = 0, []
    for r in room:
        if used + r["n"] <= sample_bytes:  # a text too long for the room that is left is passed over
            used += r["n"]
            kept.append((r["k"], r["n"]))
    least = docs.sparkSession.createDataFrame(kept, "k2 long, n long")
    chosen = sample.join(F.broadcast(least), (F.col("k") == F.col("k2")) & (size == F.col("n"))).groupBy("k", "y").agg(F.min("t").alias("t"))
    texts = sorted({(r["t"], r["y"]) for r in chosen.collect() if r["t"]})
    if not texts:
        warnings.warn("no labelled text fits the sample: every sentence gets the same low score", stacklevel=2)
    return SentenceModel.fit([t for t, _ in texts], [y for _, y in texts])


def score_documents(docs: DataFrame, model: SentenceModel, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Add score and offending (sentences by start and stop in code points, with their scores) to ``docs``.

    Columns of ``docs`` with those two names are dropped first.
    """
    docs = docs.drop("score", "offending")
    shared = docs.sparkSession.sparkContext.broadcast(model)
    out = docs.withColumns({"score": F.lit(0.0), "offending": F.lit(None).cast("array<struct<start:int,stop:int,score:double>>")})
    at = docs.columns.index(text)

    def rows(batches):
        model = shared.value
        known = Known(model.ids)
        for batch in batches:
            found = [model.score(t or "", known) for t in batch.column(at).to_pylist()]
            guilty = pa.array([[{"start": a, "stop": b, "score": s} for a, b, s in g] for _, g in found], batch.schema.types[-1])
            yield pa.RecordBatch.from_arrays([*batch.columns[:-2], pa.array([s for s, _ in found], pa.float64()), guilty], schema=batch.schema)
        release()

    return out.mapInArrow(rows, out.schema)


def toxicity(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Report doc_id, held_out, score, predicted, and the sentences that offend with their places and scores."""
    docs = docs.select("doc_id", "text")
    scored = score_documents(docs, fit(docs, labels))
    return scored.select("doc_id", held_out("doc_id").alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), F.size("offending").cast("long").alias("n_offending"), "offending")
