"""Worked examples, bounds, and the batch search, the baselines and the kernel against one another."""

import math
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from textrel.functions import porter, scores, similarity, tokens, weights
from textrel.functions.udf import noisy_or_grouped, register, register_index
from textrel.operators import baselines, distances, index, metrics, views
from textrel.operators.search_batch import sim_join
from textrel.operators.search_local import LocalQuery
from textrel.plans.planner import Planner, answer
from textrel.plans.query import SoftQuery, TextRelation


def column(spark, *texts):
    return spark.createDataFrame(list(enumerate(texts)), "id long, text string")


def local(texts):
    """Unit vectors of texts, computed in plain Python."""
    bags = [t.split() for t in texts]
    df = {w: sum(w in b for b in bags) for b in bags for w in b}
    out = []
    for b in bags:
        v = {w: (1 + math.log(b.count(w))) * math.log(len(bags) / df[w]) for w in b}
        v = {w: x for w, x in v.items() if x > 0}
        norm = math.sqrt(sum(x * x for x in v.values()))
        out.append({w: x / norm for w, x in v.items()})
    return out


def random_texts(rng, n, words="abcdefg"):
    return [" ".join(rng.choices(words, k=rng.randint(1, 4))) for _ in range(n)]


def test_hand_weights(spark):
    v = {(r.id, r.term): r.w for r in weights.unit_vectors(column(spark, "acme corp", "acme acme", "zeta corp")).collect()}
    a, c = math.log(3 / 2), math.log(3 / 2)
    assert v[0, "acme"] == pytest.approx(a / math.hypot(a, c))
    assert v[1, "acme"] == pytest.approx(1.0)
    assert v[2, "zeta"] > v[2, "corp"]


def test_degenerate_columns(spark):
    assert weights.unit_vectors(column(spark, "same", "same")).count() == 0
    v = weights.unit_vectors(column(spark, "", None, "?!", "word", "other word"))
    assert {r.id for r in v.collect()} == {3, 4}  # empty texts count in N, so "word" keeps weight
    one = column(spark, "acme")
    assert weights.unit_vectors(one).count() == 0
    target = column(spark, "acme corp", "zeta")
    assert weights.borrowed(one, target).first().w == pytest.approx(1.0)
    unseen = column(spark, "nowhere")
    assert weights.borrowed(unseen, target).count() == 0
    assert weights.borrowed(unseen, target, "member").count() == 1


@pytest.mark.parametrize(
    "word, root",
    [("caresses", "caress"), ("ponies", "poni"), ("cats", "cat"), ("agreed", "agre"), ("plastered", "plaster"), ("motoring", "motor"), ("sing", "sing"), ("conflated", "conflat"), ("hopping", "hop"), ("falling", "fall"), ("filing", "file"), ("happy", "happi"), ("sky", "sky"), ("relational", "relat"), ("conditional", "condit"), ("vietnamization", "vietnam"), ("triplicate", "triplic"), ("hopeful", "hope"), ("goodness", "good"), ("allowance", "allow"), ("adjustment", "adjust"), ("adoption", "adopt"), ("effective", "effect"), ("probate", "probat"), ("rate", "rate"), ("controll", "control"), ("roll", "roll"), ("is", "is"), ("été", "été")],
)
def test_stems(word, root):
    assert porter.stem(word) == root


def test_phrases_and_stems(spark):
    df = column(spark, "one two three", "one", None)
    got = {r.id: r.p for r in df.select("id", tokens.phrases(tokens.words("text"), 2).alias("p")).collect()}
    assert got[0] == ["one two", "two three"] and got[1] == []
    assert {r.term for r in weights.term_freq(column(spark, "relational relations"), "stems").collect()} == {"relat"}


@pytest.mark.parametrize("seed", range(2))
def test_batch_baselines_and_kernel_agree(spark, seed):
    rng = random.Random(seed)
    a, b = random_texts(rng, 14), random_texts(rng, 17)
    va, vb = weights.unit_vectors(column(spark, *a)), weights.unit_vectors(column(spark, *b))
    key = lambda df: [(r.l, r.r, round(r.score, 9)) for r in df.orderBy("rank").collect()]
    for r in (1, 400):
        ours, log = sim_join(va, vb, r)
        expected = key(baselines.naive(va, vb, r))
        for plan in ({"index_rows": 0}, {"index_rows": 0, "band": 25}, {"cap": False})[: 3 if seed == r % 2 else 0]:  # one band, bands of few postings
            again, by_bands = sim_join(va, vb, r, **plan)
            assert key(again) == expected
            lows = [low for low, _, _ in by_bands.rounds]
            assert lows == sorted(set(lows), reverse=True)
        assert key(ours) == expected == key(baselines.maxscore(va, vb, r)) == key(baselines.cross(va, vb, r))
        q = LocalQuery({"p": {i: (1.0, {"t": v}) for i, v in enumerate(local(a))}, "q": {i: (1.0, {"t": v}) for i, v in enumerate(local(b))}}, [(("p", "t"), ("q", "t"))])
        found, _ = q.search(r)
        assert [round(s, 9) for _, s in found] == [s for _, _, s in expected]
    probes = index.impact_order(va, index.column_stats(vb))
    work = lambda df: metrics.probe_work(df).first().postings
    _, log = sim_join(va, vb, 1)
    best = probes.where(F.col("bound") >= log.threshold - 1e-8)
    assert work(best) <= work(baselines.maxscore_probes(va, vb, 1)) <= work(probes)


def test_bound_covers_later_similarity(spark):
    rng = random.Random(7)
    va, vb = (weights.unit_vectors(column(spark, *random_texts(rng, 20))) for _ in range(2))
    probes = index.impact_order(va, index.column_stats(vb), cap=False).collect()
    pairs = {(r.l, r.r): r.score for r in similarity.all_pairs(va, vb).collect()}
    right = {}
    for r in vb.collect():
        right.setdefault(r.id, set()).add(r.term)
    for (x, y), s in pairs.items():
        own = sorted((p for p in probes if p.id == x), key=lambda p: p.j)
        first = next(p for p in own if p.term in right[y])
        assert s <= first.bound + 1e-9


def shapes():
    return {
        "chain": [(("a", "t"), ("b", "t")), (("b", "t"), ("c", "t"))],
        "star": [(("a", "t"), ("c", "t")), (("b", "t"), ("c", "t"))],
        "cycle": [(("a", "t"), ("b", "t")), (("b", "t"), ("c", "t")), (("a", "t"), ("c", "t"))],
        "apart": [(("a", "t"), ("b", "t"))],
    }


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 10**6), st.sampled_from(sorted(shapes())), st.sampled_from([1, 3, None]), st.booleans())
def test_kernel_equals_brute_force(seed, shape, r, cap):
    rng = random.Random(seed)
    rels = {k: {i: (rng.choice([1.0, 0.5]), {"t": v}) for i, v in enumerate(local(random_texts(rng, rng.randint(2, 5))))} for k in "abc"}
    q = LocalQuery(rels, shapes()[shape], cap)
    found, counters = q.search(r)
    brute = q.brute_force()
    assert [round(s, 9) for _, s in found] == [round(s, 9) for _, s in brute[: r or len(brute)]]
    assert len({tuple(sorted(b.items())) for b, _ in found}) == len(found)
    assert not cap or counters.rises == 0


@pytest.mark.parametrize("shape", sorted(shapes()))
def test_planner_equals_brute_force(spark, shape):
    rng = random.Random(11)
    texts = {k: random_texts(rng, 6) for k in "abc"}
    rels = {k: TextRelation(column(spark, *v)) for k, v in texts.items()}
    sims = [(f"{x[0]}.text", f"{y[0]}.text") for x, y in shapes()[shape]]
    q = LocalQuery({k: {i: (1.0, {"t": v}) for i, v in enumerate(local(t))} for k, t in texts.items()}, shapes()[shape])
    for small in (True, False):
        found = Planner(SoftQuery(rels, sims), small=small).answer(5)
        assert [round(r.score, 9) for r in found.orderBy("rank").collect()] == [round(s, 9) for _, s in q.brute_force()[:5]]


@pytest.mark.parametrize("k", [2, 3, 5])
def test_key_join_cost(k):
    n = 50
    keys = local([f"k{i}" for i in range(n)])
    rels = {f"p{j}": {i: (1.0, {"t": v}) for i, v in enumerate(keys)} for j in range(k)}
    found, c = LocalQuery(rels, [((f"p{j}", "t"), (f"p{j + 1}", "t")) for j in range(k - 1)]).search(None)
    assert len(found) == n and all(s == pytest.approx(1) for _, s in found)
    assert c.pops <= n * k + 1 and c.peak_open <= n


def test_selection_probes_like_maxscore(spark):
    rng = random.Random(5)
    texts = random_texts(rng, 30)
    v = local(texts)
    rels = {"c": {0: (1.0, {"t": v[0]})}, "p": {i: (1.0, {"t": x}) for i, x in enumerate(v)}}
    _, c = LocalQuery(rels, [(("c", "t"), ("p", "t"))]).search(3)
    vectors = weights.unit_vectors(column(spark, *texts))
    probes = index.impact_order(vectors.where("id = 0"), index.column_stats(vectors))
    third = sim_join(vectors.where("id = 0"), vectors, 3)[1].threshold
    bounds = {r.term: r.bound for r in probes.collect()}
    probed = {t for _, t, _ in c.probed}
    # the same terms, but for those whose bound ties with the third score
    assert {t for t, b in bounds.items() if b > third + 1e-9} <= probed <= {t for t, b in bounds.items() if b >= third - 1e-9}
    assert probed <= {r.term for r in baselines.maxscore_probes(vectors.where("id = 0"), vectors, 3).collect()}


def test_query_validation(spark):
    rel = TextRelation(column(spark, "a b", "c"))
    for bad in (SoftQuery({}), SoftQuery({"p": rel}, [("p.text", "q.text")]), SoftQuery({"p": rel}, [("p.text", "p.none")]), SoftQuery({"p": rel}, [("$c", "p.text")]), SoftQuery({"p": rel}, constants={"c": "x"}), SoftQuery({"p": rel}, [("p.text", "p.text")])):
        with pytest.raises(ValueError):
            bad.validate()
    with pytest.raises(ValueError):
        answer(SoftQuery({"p": rel}), 0)
    with pytest.raises(ValueError):
        views.SoftView(["x"], [views.Clause(["p.nothing"], SoftQuery({"p": rel}))]).validate()


def test_irredundant(spark):
    frame = column(spark, "red hat", "red hat", "blue sky")
    q = SoftQuery({"p": TextRelation(frame), "q": TextRelation(frame)}, [("p.text", "q.text")])
    assert not q.is_irredundant(answer(q))
    other = column(spark, "red hat", "green")
    q2 = SoftQuery({"p": TextRelation(frame), "q": TextRelation(other)}, [("p.text", "q.text")])
    assert q2.is_irredundant(answer(q2))


def test_plan_log(spark):
    q = SoftQuery({"p": TextRelation(column(spark, "red hat", "blue sky", "x"))}, [("$c", "p.text")], constants={"c": "red hat"})
    planner = Planner(q)
    assert planner.answer(1).first().p == 0
    assert planner.log.starts == ["$c"] and planner.log.borrowed == {"$c": "p.text"}


def test_noisy_or(spark):
    df = spark.createDataFrame([("a", 0.5), ("a", 0.5), ("b", 1.0), ("b", 0.3)], "h string, s double")
    got = {r.h: r.x for r in df.groupBy("h").agg(scores.noisy_or("s").alias("x")).collect()}
    assert got == {"a": 0.75, "b": 1.0}
    assert {r.h: r.x for r in df.groupBy("h").agg(noisy_or_grouped("s").alias("x")).collect()} == pytest.approx(got)
    assert scores.possible_worlds([[0.5], [0.5]]) == pytest.approx(0.75)
    assert scores.possible_worlds([[0.5, 0.4]]) == pytest.approx(0.2)


@pytest.mark.parametrize("flags, ap", [((1, 0, 1), 5 / 6), ((1, 1, 0), 1.0), ((0, 0), 0.0)])
def test_average_precision(spark, flags, ap):
    judged = spark.createDataFrame([(i, f) for i, f in enumerate(flags, 1)], "rank long, correct int")
    assert metrics.average_precision(judged).first().average_precision == pytest.approx(ap)


def test_slack_keeps_its_factor(spark):
    rng = random.Random(3)
    va, vb = (weights.unit_vectors(column(spark, *random_texts(rng, 25))) for _ in range(2))
    exact = [r.score for r in sim_join(va, vb, 8)[0].orderBy("rank").collect()]
    for plan in ({}, {"index_rows": 0}):
        near = [r.score for r in sim_join(va, vb, 8, slack=0.2, **plan)[0].orderBy("rank").collect()]
        assert len(near) == len(exact) and all(n >= e / 1.2 - 1e-9 for n, e in zip(near, exact))


def test_query_slack_and_explanation(spark):
    rng = random.Random(4)
    rels = {k: TextRelation(column(spark, *random_texts(rng, 8))) for k in "abc"}
    q = SoftQuery(rels, [("a.text", "b.text"), ("b.text", "c.text")])
    exact = [r.score for r in answer(q, 6).orderBy("rank").collect()]
    near = [r.score for r in answer(q, 6, slack=0.3).orderBy("rank").collect()]
    assert len(near) == len(exact) and all(n >= e / 1.3 - 1e-9 for n, e in zip(near, exact))
    logs = []
    for small in (True, False):
        planner = Planner(q, explain=True, small=small)
        got, log = planner.answer(6), planner.log
        assert [round(r.score, 9) for r in got.orderBy("rank").collect()] == [round(s, 9) for s in exact]
        assert len(log.passes) == 4 and len(log.opened) == 4 and all(n <= p for *_, n, p in log.opened)
        logs.append((log.starts, log.steps, log.thresholds, [x[:4] for x in log.opened]))
    assert logs[0][:2] == logs[1][:2] and logs[0][2] == pytest.approx(logs[1][2])


def test_plans_over_arrays_equal_frames(spark, monkeypatch):
    """Scored tuples, equalities by text and by vector, constants and ties give the same rows either way."""
    rng = random.Random(21)
    frame = lambda n: spark.createDataFrame([(i, t, rng.choice([1.0, 0.5, 0.0]), rng.choice(["x y", "y x", "z", None])) for i, t in enumerate(random_texts(rng, n))], "id long, text string, s double, key string")
    rels = {"a": TextRelation(frame(7), score="s"), "b": TextRelation(frame(9)), "c": TextRelation(frame(8), score="s")}
    for by in ("text", "vector"):
        q = SoftQuery(rels, [("$k", "a.text"), ("a.text", "b.text")], [("b.key", "c.key")], {"k": "a b c"}, by)
        rows = [[(*r[:-2], round(r.score, 9)) for r in Planner(q, small=small).answer(30).orderBy("rank").collect()] for small in (True, False)]
        assert rows[0] == rows[1] and rows[0]
    monkeypatch.setattr("textrel.plans.local.MOST", 3)  # handed back when a step grows
    assert [(*r[:-2], round(r.score, 9)) for r in Planner(q).answer(30).orderBy("rank").collect()] == rows[0]


def test_search_in_tasks_by_blocks(monkeypatch):
    from textrel.operators import search_tasks

    rng = random.Random(8)
    a, b = (local(random_texts(rng, n, "abcdefghijkl")) for n in (60, 40))
    terms = {t: i for i, t in enumerate(sorted({t for v in b for t in v}))}
    flat = lambda vs: [np.array(x) for x in zip(*[(i, terms[t], w) for i, v in enumerate(vs) for t, w in v.items() if t in terms])]
    monkeypatch.setattr(search_tasks, "EXPAND", 50)
    ids, codes, weights = flat(a)
    brute = sorted((-round(min(1.0, sum(w * v.get(t, 0) for t, w in u.items())), 9), i, j) for i, u in enumerate(a) for j, v in enumerate(b))
    for r in (1, 7, 300):
        best = search_tasks.Best(r, False)
        run = search_tasks.Search(search_tasks.ArrayIndex(*flat(b), len(terms)), best)
        for lo, hi in ((0, 20), (20, 21), (21, 60)):
            some = (ids >= lo) & (ids < hi)
            run.block(ids[some], codes[some], weights[some])
        want = [x for x in brute if x[0] < 0][:r]
        assert [(-round(s, 9), i, j) for s, i, j in zip(best.score.tolist(), best.bound.tolist(), best.found.tolist())] == want
    assert best.postings <= sum(len(v) for v in a) * len(b)

def test_sql_functions(spark):
    register(spark)
    assert spark.sql("SELECT words('Red hat 7!') w, noisy_or_of(array(0.5D, 0.5D)) n, cosine(map('a', 0.6D), map('a', 0.5D)) c").first()[:] == (["red", "hat", "7"], 0.75, 0.3)
    assert [r.term for r in spark.sql("SELECT term FROM tokenize('b A')").collect()] == ["b", "a"]


def test_index_views(spark):
    vb = weights.unit_vectors(column(spark, "red hat", "red sky", "x"))
    register_index(vb, "b")
    got = {r.id: r.s for r in spark.sql("SELECT p.id, sum(p.w * s.maxw) AS s FROM b_postings p JOIN b_stats s USING (term) GROUP BY p.id").collect()}
    assert got[2] == pytest.approx(1.0) and len(got) == 3


def test_stored_columns_serve_queries(spark, tmp_path):
    rng = random.Random(12)
    frames = {k: column(spark, *random_texts(rng, 9)) for k in "ab"}
    kept = {k: index.StoredColumn.write(f, str(tmp_path / k)) for k, f in frames.items()}
    again = index.StoredColumn.read(spark, str(tmp_path / "b"))
    plain = SoftQuery({k: TextRelation(f) for k, f in frames.items()}, [("a.text", "b.text")])
    stored = SoftQuery({k: TextRelation(f, stored={"text": kept[k]}) for k, f in frames.items()}, [("a.text", "b.text")])
    key = lambda df: [(r.a, r.b, round(r.score, 9)) for r in df.orderBy("rank").collect()]
    assert key(answer(plain, 5)) == key(answer(stored, 5))
    found, _ = sim_join(kept["a"].vectors, again.vectors, 5, stats=again.stats)
    assert [(r.l, r.r, round(r.score, 9)) for r in found.orderBy("rank").collect()] == key(answer(plain, 5))


def test_heads_by_text_or_row(spark):
    frame = column(spark, "red hat", "red hat", "blue sky")
    view = views.SoftView(["name"], [views.Clause(["p.text"], SoftQuery({"p": TextRelation(frame)}, [("$c", "p.text")], constants={"c": "red"}))])
    by_text = {r.name: r.score for r in views.materialise(view).collect()}
    by_row = {r.name: r.score for r in views.materialise(view, by="row").collect()}
    assert set(by_text) == {"red hat"} and set(by_row) == {0, 1}
    assert by_text["red hat"] == pytest.approx(1 - (1 - by_row[0]) * (1 - by_row[1]))


def test_all_ways_to_drop_terms_add_up(spark):
    v = weights.unit_vectors(column(spark, "a b", "a c", "d e", "a d", "f g"))
    listed = spark.createDataFrame([("g",)], "term string")
    left = {r.term for r in tokens.drop_terms(v, listed=listed, max_df_frac=0.5, top_m=2, n=5).collect()}
    assert left == {"b", "c", "e", "f"}


def test_equal_by_vector(spark):
    rels = {"a": TextRelation(column(spark, "red hat", "blue")), "b": TextRelation(column(spark, "hat red", "Blue", "hat"))}
    pairs = lambda by: {(r.a, r.b) for r in answer(SoftQuery(rels, eqs=[("a.text", "b.text")], eq_by=by)).collect()}
    assert pairs("text") == set() and pairs("vector") == {(0, 0), (1, 1)}


def test_edit_join_meets_every_near_pair(spark):
    rng = random.Random(13)
    texts = sorted({"".join(rng.choices("abc", k=rng.randint(0, 9))) for _ in range(120)})

    def edits(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            row, last = [i], row
            for j, y in enumerate(b, 1):
                row.append(min(last[j] + 1, row[-1] + 1, last[j - 1] + (x != y)))
        return row[-1]

    got = {(r.a, r.b, r.distance) for r in distances.edit_join(spark.createDataFrame([(t,) for t in texts], "text string"), 2).collect()}
    assert got == {(a, b, d) for a in texts for b in texts if a < b and (d := edits(a, b)) <= 2}
