"""Small tables of hard cases, and plain restatements of what the operators return."""

import random

DOC = "doc_id long, text string, lang string, n_words long, spans string, score string, secrets string, fp string"
SECRET = "token = abcdef123456"


def rows(seed=1, n=40):
    """Documents with nulls, empty and long texts, copies, ties and repeated rows, and clashing column names."""
    rng = random.Random(seed)
    words = ["red", "hat", "blue", "sky", "Été", "naïve", "x1", "of", "the", "a"]
    base = [" ".join(rng.choices(words, k=rng.randint(1, 60))) for _ in range(n)]
    shared = " ".join(rng.choices(words, k=30))
    texts = base + [base[3], base[3], shared + " " + base[0], base[1] + "\n" + shared, None, "", "  \n\t ", " ".join(rng.choices(words, k=9000)), f"see {SECRET} AKIA{'Q' * 20}, {'0a' * 20}", "Ünï  double  blanks\n\nand lines <|endoftext|> 😀.", "one"]
    out = [(i, t) for i, t in enumerate(texts)]
    out += [(5, texts[5]), (5, "other text of a repeated key"), (None, "no key at all red hat"), (None, None)]
    return [(i, t, None, 1, "s", "s", "s", "f") for i, t in out]


def frame(spark, some=None):
    return spark.createDataFrame(rows() if some is None else some, DOC)


def empty(spark):
    return spark.createDataFrame([], DOC)
