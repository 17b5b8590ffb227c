"""Toxicity scores do not rise with length alone."""

from textrel.llm import toxicity


def test_clean_texts_put_together_stay_clean():
    texts = [f"good words here {k}. nothing wrong {k % 7}." for k in range(60)] + [f"good words {k}. you awful zzz thing {k}. bye {k}." for k in range(20)]
    model = toxicity.SentenceModel.fit(texts, [0] * 60 + [1] * 20)
    known = toxicity.Known(model.ids)
    parts = [*texts[:60], "some other plain sentence.", "one more of them!"]
    assert max(model.score(t, known)[0] for t in parts) < 0.5
    for times in (1, 100, 3000):
        joined = "\n".join(parts * times)
        score, guilty = model.score(joined, known)
        assert score == max(model.score(t, known)[0] for t in parts) < 0.5 and not guilty
        assert model.score(joined + " an awful zzz day.", known)[0] > 0.5
