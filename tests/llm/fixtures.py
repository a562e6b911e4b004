"""Small corpora with the awkward cases: nulls, empty and long texts, ties, repeats, extra columns."""

import random

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, start long, score double"


def corpus(seed: int = 7, n: int = 60) -> list[tuple]:
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(40)] + ["the", "the", "of", "Élan", "naïve", "再见"]
    texts = [" ".join(rng.choices(words, k=rng.randint(0, 120))) for _ in range(n - 12)]
    shared = " ".join(rng.choices(words, k=60))
    texts += [shared, shared + " tail", "head " + shared, texts[0], texts[0], "the " * 300, "ab" * 400, "ab" * 401, None, "", "one", "a b  c\t\nd"]
    rng.shuffle(texts)
    return [(i, t, "en", "s", len(t or ""), 1, 0.5) for i, t in enumerate(texts)]


def frame(spark, rows=None):
    return spark.createDataFrame(corpus() if rows is None else rows, SCHEMA)


def edge_frame(spark):
    """A null id, a null text, a repeated row."""
    long = "x y " * 20_000
    return spark.createDataFrame([(None, "alpha beta", None, None, None, None, None), (1, None, "en", "s", 0, 1, 0.0), (2, "same text here", "en", "s", 3, 1, 0.0), (2, "same text here", "en", "s", 3, 1, 0.0), (3, long, "en", "s", 3, 1, 0.0), (4, "", "en", "s", 3, 1, 0.0)], SCHEMA)
