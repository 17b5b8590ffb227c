"""The search between two large columns of texts, against the search over stored vectors."""

import random

import pytest

from textrel.functions.weights import unit_vectors
from textrel.operators import search_batch, search_large
from textrel.operators.search_batch import sim_join, text_join


def columns(spark):
    rng = random.Random(3)
    fresh = [" ".join(f"w{int(rng.paretovariate(0.6)) % 60}" for _ in range(rng.randrange(9))) for _ in range(50)]
    rows = [(k, rng.choice([*fresh, None])) for k in range(160)]
    return [spark.createDataFrame(some, "id long, text string").repartition(3) for some in (rows[:90], [(k + 1000 * (k % 7), t) for k, t in rows[70:]])]


@pytest.mark.parametrize("held, pairs, passes, distinct, swapped", [(1_000_000, 1 << 19, 8, 0, False), (7, 5, 1 << 20, 0, True), (7, 50, 0, 0, False), (1_000_000, 1 << 19, 8, 64, True)])
def test_large_columns(spark, monkeypatch, held, pairs, passes, distinct, swapped):
    """Copies, ties, several indices, several chunks of pairs, and both ways to complete them."""
    monkeypatch.setattr(search_large, "HELD_ROWS", held)
    monkeypatch.setattr(search_large, "HELD_PAIRS", pairs)
    monkeypatch.setattr(search_large, "PASSES", passes)
    monkeypatch.setattr(search_large, "EXPAND", held)
    monkeypatch.setattr(search_batch, "MOST_DISTINCT", distinct)
    monkeypatch.setattr(search_batch, "_by_bands", None)
    a, b = columns(spark)[:: -1 if swapped else 1]
    told = lambda found: [(x.l, x.r, round(x.score, 9), x["rank"]) for x in found[0].orderBy("rank").collect()]
    want = {}
    for r in (5, 300) if held > 7 else (5,):
        with monkeypatch.context() as plain:
            plain.undo()
            want[r] = told(sim_join(unit_vectors(a), unit_vectors(b), r))
        assert told(text_join(a, b, r, index_rows=100)) == want[r] != []


def test_nothing_is_stored_of_large_columns(spark, sf, monkeypatch):
    """Neither vectors nor probes of whole columns are written, nor are probes kept."""
    from textrel.scratch import Scratch

    rows, whole = {}, Scratch.table
    monkeypatch.setattr(Scratch, "table", lambda self, df, name: rows.setdefault(name, whole(self, df, name)))
    monkeypatch.setattr("pyspark.sql.DataFrame.persist", None)
    docs = spark.read.parquet(f"{sf}/documents.parquet").selectExpr("doc_id AS id", "text")
    found = text_join(docs.where("id % 2 = 0"), docs.where("id % 2 = 1"), 20, index_rows=100)[0]
    assert found.count() == 20
    postings = unit_vectors(docs.where("id % 2 = 0")).count()
    assert {"opened", "met-0"} <= set(rows) and rows["opened"].count() + rows["met-0"].count() < postings / 2
