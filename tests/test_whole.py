"""Queries that once left out part of their work."""

import duckdb
import pytest
from oracle import compare

from textrel import registry
from textrel.operators import pair_tasks
from textrel.operators.text_tasks import TextVectors
from textrel.plans import planner
from textrel.queries import soft


def test_growth_is_counted_before_and_after_frequent_terms_go(spark, sf):
    compare(spark, sf, registry.QUERIES["answer_growth"], registry.ORACLES["answer_growth"])
    before, after = registry.QUERIES["answer_growth"](spark, sf).orderBy("dropped").collect()
    assert (before.dropped, after.dropped) == (0, 50) and 0 < after.pairs < before.pairs and before.correct == after.correct


def test_projection_scores_every_name_with_a_partner(spark, sf):
    compare(spark, sf, registry.QUERIES["view_project"], registry.ORACLES["view_project"])
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{sf}/documents.parquet'")
    whole = con.execute(registry.ORACLES["all_pairs"].replace("SELECT l, r, round(score, 6) AS score FROM pairs", "SELECT n.text, round(1 - product(1 - score), 6) FROM pairs JOIN names n ON n.id = l GROUP BY n.text")).fetchall()
    got = {x.name: x.score for x in registry.QUERIES["view_project"](spark, sf).collect()}
    assert got.keys() == dict(whole).keys() and all(abs(got[k] - s) <= 1e-6 for k, s in whole)


@pytest.mark.parametrize("name", ["all_pairs", "full_answer"])
def test_no_vectors_of_the_longer_column_are_dealt(spark, sf, monkeypatch, name):
    """All pairs come from texts that are weighed where they are read."""
    lefts, whole = [], pair_tasks.over_pairs
    monkeypatch.setattr(planner, "unit_vectors", None)
    monkeypatch.setattr(soft, "vectors", None)
    monkeypatch.setattr(pair_tasks, "over_pairs", lambda a, b, fold, schema, rows: lefts.append(a) or whole(a, b, fold, schema, 300))
    compare(spark, sf, registry.QUERIES[name], registry.ORACLES[name])
    assert [type(x) for x in lefts] == [TextVectors]
