"""What larger tables need: tables in several files, pairs without a shuffle of pairs, and whole answers."""

import math

import pytest

from oracle import compare
from textrel import registry
from textrel.functions import similarity
from textrel.functions.weights import unit_vectors
from textrel.operators import baselines, copies, pair_tasks, search_tasks, text_tasks
from textrel.operators.copies import best_of_copies
from textrel.operators.search_batch import sim_join, text_join
from textrel.operators.text_tasks import vectors_in_tasks
from textrel.plans import local
from textrel.plans.planner import Planner, answer
from textrel.plans.query import SoftQuery, TextRelation
from textrel.queries import soft


@pytest.fixture(scope="session")
def folders(spark, sf, tmp_path_factory):
    """The given tables with documents and pages as folders of several files."""
    import os

    d = tmp_path_factory.mktemp("folders")
    for name in os.listdir(sf):
        if name in ("documents.parquet", "pages.parquet"):
            spark.read.parquet(f"{sf}/{name}").repartition(3).write.parquet(f"{d}/{name}")
        else:
            os.symlink(f"{sf}/{name}", d / name)
    return str(d)


@pytest.mark.parametrize("name", ["stream_doc_freq", "stream_soft_select"])
def test_streams_over_folders(spark, sf, folders, name):
    run = registry.QUERIES[name]
    compare(spark, sf, lambda s, _: run(s, folders), registry.ORACLES[name])


FOLDED = ["all_pairs", "noisy_or", "answer_size", "answer_growth", "jaccard_join", "naive_join", "static_plan", "stored_similarity", "view_support", "view_exact"]


@pytest.mark.parametrize("name", FOLDED)
def test_no_pair_is_shuffled(spark, sf, monkeypatch, name):
    """Pairs are found against several small indices; no join on terms makes them."""
    found = []
    whole = pair_tasks.over_pairs
    monkeypatch.setattr(pair_tasks, "over_pairs", lambda a, b, fold, schema, rows: found.append(1) or whole(a, b, fold, schema, 200))
    compare(spark, sf, registry.QUERIES[name], registry.ORACLES[name])
    assert found


@pytest.mark.parametrize("name", ["view_top_r", "view_convergence", "view_reuse", "view_project", "disconnected", "full_answer", "threshold_join", "star_join"])
def test_views_of_large_relations(spark, sf, monkeypatch, name):
    """Relations too large for arrays are searched where pairs are found, not by joins of all partial answers."""
    monkeypatch.setattr(local, "MOST_ROWS", 0)
    plain = name in ("view_top_r", "view_convergence", "view_project", "disconnected", "full_answer")
    if plain:
        monkeypatch.setattr(Planner, "run", None)
    compare(spark, sf, registry.QUERIES[name], registry.ORACLES[name])


@pytest.mark.parametrize("name", ["view_reuse", "view_project", "view_top_r"])
def test_best_of_many_texts_by_search(spark, sf, monkeypatch, name):
    """Above some rows the best pairs of two columns are searched in tasks, without arrays or vectors of them on the driver."""
    from textrel.operators import search_batch
    from textrel.plans import planner

    searched = []
    whole = search_tasks.search_texts
    monkeypatch.setattr(planner, "ALONE_ROWS", 0)
    monkeypatch.setattr(search_batch, "unit_vectors", None)
    monkeypatch.setattr(search_tasks, "search_texts", lambda *x: searched.append(1) or whole(*x))
    compare(spark, sf, registry.QUERIES[name], registry.ORACLES[name])
    assert len(searched) == (1 if name == "view_project" else 2)


def test_stored_views_are_numbered_by_name(spark, tmp_path):
    from textrel.operators import views

    a = TextRelation(spark.createDataFrame([(k, f"{c} fish") for k, c in enumerate("hgfedcba")], "id long, text string").repartition(4))
    b = TextRelation(spark.createDataFrame([(1, "fish of a b c d"), (2, "e f g h fish"), (3, "bird")], "id long, text string"))
    made = views.SoftView(["name"], [views.Clause(["a.text"], SoftQuery({"a": a, "b": b}, sims=[("a.text", "b.text")]))])
    rows = views.store(made, str(tmp_path / "view")).frame.orderBy("id").collect()
    assert len(rows) == 8 and [x.name for x in rows] == sorted(x.name for x in rows)


def test_plain_literals_keep_keys_and_scores(spark, monkeypatch):
    """Repeated keys and tuple scores are no case for a search of two columns."""
    monkeypatch.setattr(local, "MOST_ROWS", 0)
    rows = [(1, "red fish"), (1, "blue fish"), (2, "green bird"), (3, None), (4, "")]
    twice = TextRelation(spark.createDataFrame(rows, "id long, text string"))
    once = TextRelation(spark.createDataFrame(rows[1:], "id long, text string"))
    scored = TextRelation(spark.createDataFrame([(*x, 0.5) for x in rows[1:]], "id long, text string, s double"), score="s")
    q = lambda a, b: SoftQuery({"a": a, "b": b}, sims=[("a.text", "b.text")])
    told = lambda df: sorted((x.a, x.b, round(x.score, 9)) for x in df.collect())
    for r in (None, 3):
        assert told(answer(q(once, once), r)) == [(1, 1, 1.0), (2, 2, 1.0)]
        assert told(answer(q(once, scored), r)) == [(1, 1, 0.5), (2, 2, 0.5)]
        assert len(told(answer(q(twice, once), r))) == 3
    ties = TextRelation(spark.createDataFrame([(k, "red fish") for k in (3, 1, 2)] + [(9, "blue bird")], "id long, text string"))
    for b, a in ((True, False), (False, True)):
        q2 = SoftQuery({"b": ties, "a": once} if b else {"a": once, "b": ties}, sims=[("a.text", "b.text")])
        assert [(x.a, x.b) for x in answer(q2, 2).orderBy("rank").collect()][0] in ((1, 1), (1, 9))


@pytest.mark.parametrize("by", ["text", "row"])
def test_supports_of_copies(spark, monkeypatch, by):
    """Different texts are weighed in tasks and compared once; all copies count."""
    from textrel.operators import views
    from textrel.plans import planner

    pages = [(k, [*("red fish", "red fish", "blue bird", "", None), f"fish {k % 3}"][k % 6], ["a red b", None, "fish", "bird 7"][k % 4]) for k in range(30)]
    sents = [(100 + k, ["red fish", "red", "a blue fish", None, "7 green", "bird"][k % 6]) for k in range(25)]
    page, sent = spark.createDataFrame(pages, "id long, title string, body string"), spark.createDataFrame(sents, "id long, text string")
    relations = {"page": TextRelation(page), "sent": TextRelation(sent)}
    made = views.SoftView(["title"], [views.Clause(["page.title"], SoftQuery(relations, sims=[(f"page.{c}", "sent.text")])) for c in ("title", "body")])
    listed = {}
    for n, c in enumerate(("title", "body")):
        for x in similarity.all_pairs(*(unit_vectors(f.selectExpr("id", f"{t} AS text")) for f, t in ((page, c), (sent, "text")))).collect():
            listed.setdefault((n, pages[x.l][1] if by == "text" else x.l), []).append(x.score)
    want = {k: (len(s), round(max(s), 9), round(math.prod(1 - x for x in s), 9)) for k, s in listed.items()}
    lefts = []
    whole = pair_tasks.over_pairs
    monkeypatch.setattr(planner, "unit_vectors", None)
    monkeypatch.setattr(pair_tasks, "over_pairs", lambda a, b, fold, schema, rows: lefts.append(a.told.count()) or whole(a, b, fold, schema, 5))
    assert {(x.clause, x.title): (x.answers, round(x.best, 9), round(x.miss, 9)) for x in views.totals(made, by).collect()} == want
    assert lefts == [len({x[1] for x in pages} - {None}) + 1, 4]


def test_names_are_the_first_five_words(spark, tmp_path):
    """As all words of the text give them; no word is cut to make up five."""
    from textrel.functions.tokens import words
    from textrel.sources import relations

    texts = ["abcde", "a b c d", "a b c d e", "--A b, C\n d;e! f", "\u0130x y z w v", "a b c \u00c9t\u00e9 \u0391\u03a3'\u0391 x", "", None, "7 8 9 10 11 12 " * 50, "A B c d e", " . "]
    documents = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    documents.write.parquet(str(tmp_path / "documents.parquet"))
    want = {}
    for k, w in documents.select("doc_id", words("text")).orderBy("doc_id").collect():
        if w and len(w) >= 5:
            want.setdefault(" ".join(w[:5]), k)
    assert {x.text: x.id for x in relations.names(spark, str(tmp_path)).collect()} == want
    assert len(want) == 4


@pytest.mark.parametrize("name", ["noisy_or", "view_project"])
def test_documents_are_read_for_names_once(spark, sf, monkeypatch, name):
    from textrel.sources import relations

    read = []
    whole = relations.names
    monkeypatch.setattr(relations, "names", lambda *x: read.append(1) or whole(*x))
    monkeypatch.setattr(soft, "vectors", None)
    compare(spark, sf, registry.QUERIES[name], registry.ORACLES[name])
    assert len(read) == 1


def test_pairs_in_tasks_of_odd_columns(spark):
    made = lambda rows: spark.createDataFrame(rows, "id long, term string, w double")
    none, one = made([]), made([(7, "a", 1.0)])
    for a, b in ((none, none), (none, one), (one, none)):
        assert pair_tasks.all_pairs(a, b).count() == pair_tasks.totals(a, b).count() == 0
        assert pair_tasks.count(a, b).first()[0] == 0
    many = made([(k, t, 0.5) for k in range(50) for t in "abcd"[k % 3 :]])
    want = {(l, r) for l in range(50) for r in range(50) if set("abcd"[l % 3 :]) & set("abcd"[r % 3 :])}
    assert {(x.l, x.r) for x in pair_tasks.all_pairs(many, many, index_rows=40).collect()} == want
    assert pair_tasks.count(many, many, index_rows=40).first()[0] == len(want)


def test_copies_stand_for_each_other(spark):
    """The best pairs of columns full of copies, as the plain search ranks them."""
    left = spark.createDataFrame([(k, ["red fish", "blue bird", "red bird", None][k % 4]) for k in range(40)], "id long, text string")
    right = spark.createDataFrame([(100 - k, ["red fish", "bird of blue", "", "fish", "green"][k % 5]) for k in range(60)], "id long, text string")
    for r in (1, 7, 30, 400):
        plain = sim_join(unit_vectors(left), unit_vectors(right), r)[0]
        told = lambda df: [(x.l, x.r, round(x.score, 9), x["rank"]) for x in df.orderBy("rank").collect()]
        assert told(best_of_copies(left, right, r)) == told(plain)


def test_concat_join_searches_different_texts_only(spark, sf, monkeypatch):
    seen = []
    monkeypatch.setattr(copies, "sim_join", lambda a, b, r: seen.append(a.select("id").distinct().count()) or sim_join(a, b, r))
    compare(spark, sf, registry.QUERIES["concat_join"], registry.ORACLES["concat_join"])
    assert seen[0] <= spark.read.parquet(f"{sf}/part.parquet").select("p_name").distinct().count()


@pytest.mark.parametrize("rows", [0, 20_000])
def test_cross_product_of_any_size(spark, monkeypatch, rows):
    monkeypatch.setattr(baselines, "CROSS_ROWS", rows)
    v = unit_vectors(spark.createDataFrame([(k, f"a{k % 3} b{k % 5} c{k}") for k in range(30)], "id long, text string"))
    w = v.where("id < 4")
    for a, b in ((v, w), (w, v)):
        assert baselines.cross(a, b, 9).collect() == baselines.naive(a, b, 9).collect() != []


ODD = [(1, "Red red FISH fish fish"), (2, None), (3, ""), (4, "blue bird, \u00c9t\u00e9 7"), (5, "red bird"), (6, "once"), (7, "red " * 40 + "fish"), (None, "blue fish")]


@pytest.mark.parametrize("rows", [ODD, [], [(1, None)], [*ODD, (4, "red bird")], [*ODD, (None, "red")]])
@pytest.mark.parametrize("words, terms", [(1 << 20, None), (3, None), (3, 1)])
def test_vectors_in_tasks(spark, monkeypatch, rows, words, terms):
    """Weights as the joins give them, for repeated ids and for too many terms too."""
    monkeypatch.setattr(text_tasks, "SLICE_WORDS", words)
    column = spark.createDataFrame(rows, "id long, text string")
    told = lambda df: sorted(((x.id, x.term, round(x.w, 12)) for x in df.collect()), key=str)
    assert told(vectors_in_tasks(column, terms)) == told(unit_vectors(column))


def test_vectors_in_tasks_shuffle_no_term(spark, sf):
    made = vectors_in_tasks(spark.read.parquet(f"{sf}/documents.parquet").selectExpr("doc_id AS id", "text"))
    assert "Exchange" not in made._jdf.queryExecution().executedPlan().toString()


@pytest.mark.parametrize("name", ["w2_mentions", "w2_mentions_test"])
def test_the_large_column_is_never_stored(spark, sf, monkeypatch, name):
    from textrel.operators import search_batch

    monkeypatch.setattr(search_batch, "sim_join", None)
    monkeypatch.setattr(search_tasks, "search", None)
    compare(spark, sf, registry.QUERIES[name], registry.ORACLES[name])


@pytest.mark.parametrize("name", ["audit_pairs", "w3_noisy_key"])
@pytest.mark.parametrize("large", [False, True])
def test_no_vectors_by_joins(spark, sf, monkeypatch, name, large):
    """Two columns of texts are weighed where they are read, also if both are too large for an index."""
    from textrel.functions import weights
    from textrel.operators import search_batch

    whole = search_batch.text_join
    for module in (weights, search_batch):
        monkeypatch.setattr(module, "unit_vectors", None)
    if large:
        monkeypatch.setattr(soft, "text_join", lambda a, b, r: whole(a, b, r, index_rows=0))
    compare(spark, sf, registry.QUERIES[name], registry.ORACLES[name])


def test_text_join_of_odd_columns(spark, monkeypatch):
    monkeypatch.setattr(search_tasks, "BLOCK_PAIRS", 3)
    monkeypatch.setattr(text_tasks, "SLICE_WORDS", 12)
    made = lambda rows: spark.createDataFrame(rows, "id long, text string")
    told = lambda found: [(x.l, x.r, round(x.score, 9), x["rank"]) for x in found[0].orderBy("rank").collect()]
    some, few = made([x for x in ODD if x[0]]), made([(9, "fish bird"), (8, "red"), (3, None)])
    for a, b, r in ((some, few, 3), (few, some, 50), (some, made([]), 3), (some, made([*ODD[:3], (1, "red bird")]), 50)):
        assert told(text_join(a, b, r)) == told(sim_join(unit_vectors(a), unit_vectors(b), r))


def test_probes_in_tasks(spark):
    """Probes ordered where texts are read are those that joins and windows make."""
    from textrel.operators.index import column_stats
    from textrel.operators.search_batch import staged_probes

    made = lambda rows: spark.createDataFrame(rows, "id long, text string")
    left, right = made([x for x in ODD if x[0]]), made([(9, "fish bird fish"), (8, "red blue"), (3, None), (4, "bird 7")])
    stats = column_stats(unit_vectors(right))
    told = lambda df: sorted((x.id, x.j, x.df, round(x.impact, 9), round(x.bound, 5)) for x in df.collect())
    assert told(text_tasks.counted(left).probes(stats)) == told(staged_probes(unit_vectors(left), stats)) != []
    assert text_tasks.counted(left).probes(stats, 1) is None
    for a, b in ((left, right), (right, left), (left, made([]))):
        ranked = [[(x.l, x.r, round(x.score, 9)) for x in f.orderBy("rank").collect()] for f in (text_join(a, b, 9, index_rows=0)[0], sim_join(unit_vectors(a), unit_vectors(b), 9)[0])]
        assert ranked[0] == ranked[1]
