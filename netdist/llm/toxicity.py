"""Toxicity: gradient-boosted trees over dense features, calibrated by isotonic regression.

The classifier is fitted on a bounded sample of labelled training rows (``MOST_TRAINING_ROWS``).
Its lexicon is learned from them: words, and five-letter stems of longer
ones, whose presence is far likelier in toxic rows. Features are densities of lexicon hits, their
nearness to second-person words, shares of capitals, punctuation and obfuscated spellings, and
lengths. Every document is scored, over its whole text.
Label, language, source and id of a row are never inputs of its score.
"""

from __future__ import annotations

import math
import re
from bisect import bisect_right

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from netdist.llm.common import stored, table

MOST_TRAINING_ROWS = 40_000
#: A lexicon term occurs in so many toxic training rows, and its smoothed toxic odds are so high.
LEAST_TOXIC_ROWS, LEAST_ODDS = 3, 12.0
#: Terms kept at most, the ones with the strongest evidence first: the bound of the broadcast.
MOST_TERMS = 20_000
STEM = 5
THRESHOLD = 0.7

# Second-person words of the corpus languages.
SECOND_PERSON = frozenset("you your yours yourself u ur du dich dir dein deine ihr euch tu te toi ton ta tes vous votre vos ti tus tuyo usted ustedes vosotros".split())

_WORD = re.compile(r"[^\W_]+(?:[*@$!|+0-9_-]+[^\W_]+)*")
_LETTERS = re.compile(r"[^\W\d_]+")
# Letters commonly written as other signs.
_LOOKALIKE = str.maketrans({"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "7": "t", "@": "a", "$": "s", "!": "i", "|": "i", "+": "t"})
_DROPPED = re.compile(r"[^\w]|_")
_REPEATED = re.compile(r"(\w)\1{2,}")

FEATURES = ("hits", "distinct", "hit_rate", "strong", "weight", "near_second", "second_rate", "obfuscated_hits", "obfuscated_rate", "capitals", "shouted", "punctuation", "exclaimed", "repeated", "words", "word_length")


def plain_words(text: str) -> list[str]:
    return _LETTERS.findall(text.lower())


def terms(word: str) -> tuple[str, ...]:
    return (word, word[:STEM] + "*") if len(word) > STEM else (word,)


def _term_counts(batches):
    for batch in batches:
        counts: dict[str, list[int]] = {}
        for text, toxic in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            for t in {t for w in set(plain_words(text or "")) for t in terms(w)}:
                counts.setdefault(t, [0, 0])[toxic] += 1
        yield pa.RecordBatch.from_arrays([pa.array(list(counts), pa.string()), pa.array([c[0] for c in counts.values()], pa.int64()), pa.array([c[1] for c in counts.values()], pa.int64())], names=["term", "clean", "toxic"])


def learn_lexicon(rows: DataFrame) -> dict[str, float]:
    """Log odds of each lexicon term, from training rows (text, toxic 0/1).

    Toxic rows are counted first; only their frequent terms are then counted in the clean rows.
    """
    counts = "term string, clean long, toxic long"
    totals = {r.toxic: r["count"] for r in rows.groupBy("toxic").count().collect()}
    bad, good = totals.get(1, 0), totals.get(0, 0)
    if not bad or not good:
        return {}
    frequent = stored(rows.where("toxic = 1").select("text", "toxic").mapInArrow(_term_counts, counts).groupBy("term").agg(F.sum("toxic").alias("toxic")).where(F.col("toxic") >= LEAST_TOXIC_ROWS), "toxic-terms")
    clean = rows.where("toxic = 0").select("text", "toxic").mapInArrow(_term_counts, counts).select("term", "clean").join(frequent.select("term"), "term", "left_semi").groupBy("term").agg(F.sum("clean").alias("clean"))
    odds = ((F.col("toxic") + 0.5) / bad) / ((F.coalesce("clean", F.lit(0)) + 1.0) / good)
    # one deviation below the estimate, so that a few rows are weak evidence
    evidence = F.log(odds) - 1.0 / F.sqrt("toxic")
    kept = frequent.join(clean, "term", "left").select("term", evidence.alias("weight")).where(F.col("weight") >= math.log(LEAST_ODDS)).orderBy(F.desc("weight"), "term").limit(MOST_TERMS)
    return {r.term: float(r.weight) for r in kept.collect()}


def features(text: str | None, lexicon: dict[str, float]) -> list[float]:
    text = text or ""
    n_chars = max(1, len(text))
    words = _WORD.findall(text)
    n = max(1, len(words))
    hits, second, weights, seen = [], [], [], set()
    masked = masked_hits = 0
    for i, raw in enumerate(words):
        w = raw.lower()
        hidden = not w.isalpha() and any(c.isalpha() for c in w) and not w.isdigit()
        if hidden:
            masked += 1
            w = _DROPPED.sub("", w.translate(_LOOKALIKE))
        if w in SECOND_PERSON:
            second.append(i)
        found = lexicon.get(w)
        if found is None and len(w) > STEM:
            found = lexicon.get(w[:STEM] + "*")
        if found is not None:
            hits.append(i)
            weights.append(found)
            seen.add(w)
            masked_hits += hidden
    near = 0
    for i in hits:
        k = bisect_right(second, i)
        near += min((abs(i - j) for j in second[max(0, k - 1) : k + 1]), default=99) <= 5
    upper = sum(map(str.isupper, text))
    strong = sum(w >= 4.0 for w in weights)
    return [
        len(hits), len(seen), len(hits) / n, strong, sum(weights), near, len(second) / n, masked_hits, masked / n, upper / n_chars,
        sum(w.isupper() and len(w) > 2 for w in words) / n, sum(text.count(c) for c in ".,;:!?") / n_chars, text.count("!") / n_chars, len(_REPEATED.findall(text)) / n, math.log1p(len(words)), n_chars / n,
    ]


class Boosted:
    """Logistic gradient boosting of small regression trees on binned features."""

    def __init__(self, trees: int = 60, depth: int = 3, rate: float = 0.2, bins: int = 32, least: int = 5):
        self.n_trees, self.depth, self.rate, self.bins, self.least = trees, depth, rate, bins, least

    def fit(self, x: np.ndarray, y: np.ndarray) -> Boosted:
        self.cuts = [np.unique(np.quantile(c, np.linspace(0, 1, self.bins + 1)[1:-1])) for c in x.T]
        b = self._binned(x)
        p = min(max(float(y.mean()), 1e-4), 1 - 1e-4)
        self.start, self.trees = math.log(p / (1 - p)), []
        f = np.full(len(y), self.start)
        for _ in range(self.n_trees):
            q = 1 / (1 + np.exp(-f))
            tree: dict[int, tuple] = {}
            at = np.zeros(len(y), dtype=np.int64)
            self._grow(tree, 0, np.arange(len(y)), b, y - q, q * (1 - q), 0, at)
            self.trees.append(tree)
            f += np.array([tree[k][2] for k in range(max(tree) + 1) if k in tree])[np.searchsorted(sorted(tree), at)]
        return self

    def _binned(self, x: np.ndarray) -> np.ndarray:
        return np.stack([np.searchsorted(c, v, side="left") for c, v in zip(self.cuts, x.T)], axis=1)

    def _grow(self, tree, node, rows, b, g, h, level, at) -> None:
        gs, hs = g[rows].sum(), h[rows].sum()
        value = self.rate * gs / (hs + 1.0)
        best = (1e-6, -1, 0)
        if level < self.depth and len(rows) >= 2 * self.least:
            for j, cuts in enumerate(self.cuts):
                if not len(cuts):
                    continue
                k = b[rows, j]
                gl = np.cumsum(np.bincount(k, g[rows], len(cuts) + 1))[:-1]
                hl = np.cumsum(np.bincount(k, h[rows], len(cuts) + 1))[:-1]
                nl = np.cumsum(np.bincount(k, minlength=len(cuts) + 1))[:-1]
                gain = gl**2 / (hl + 1) + (gs - gl) ** 2 / (hs - hl + 1) - gs**2 / (hs + 1)
                gain[(nl < self.least) | (len(rows) - nl < self.least)] = -1
                c = int(gain.argmax())
                if gain[c] > best[0]:
                    best = (float(gain[c]), j, c)
        tree[node] = (best[1], best[2], value)
        if best[1] < 0:
            at[rows] = node
            return
        left = b[rows, best[1]] <= best[2]
        self._grow(tree, 2 * node + 1, rows[left], b, g, h, level + 1, at)
        self._grow(tree, 2 * node + 2, rows[~left], b, g, h, level + 1, at)

    def margin(self, x: np.ndarray) -> np.ndarray:
        b, out = self._binned(x), np.full(len(x), self.start)
        for tree in self.trees:
            stack = [(0, np.arange(len(x)))]
            while stack:
                node, rows = stack.pop()
                j, c, value = tree[node]
                if j < 0:
                    out[rows] += value
                elif len(rows):
                    left = b[rows, j] <= c
                    stack += [(2 * node + 1, rows[left]), (2 * node + 2, rows[~left])]
        return out


def isotonic(x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Knots of the least-squares non-decreasing fit of y on x (pool adjacent violators)."""
    order = np.argsort(x, kind="stable")
    blocks: list[list[float]] = []  # sum, weight, least x, largest x
    for v, t in zip(x[order].tolist(), y[order].tolist()):
        if blocks and blocks[-1][3] == v:
            blocks[-1][0] += t
            blocks[-1][1] += 1
        else:
            blocks.append([t, 1, v, v])
        while len(blocks) > 1 and blocks[-2][0] * blocks[-1][1] >= blocks[-1][0] * blocks[-2][1]:
            s, w, _, hi = blocks.pop()
            blocks[-1][0] += s
            blocks[-1][1] += w
            blocks[-1][3] = hi
    knots = [(e, b[0] / b[1]) for b in blocks for e in (b[2], b[3])]
    return np.array([k for k, _ in knots]), np.array([v for _, v in knots])


class Scorer:
    def __init__(self, lexicon: dict[str, float], model: Boosted | None, knots, level: float):
        self.lexicon, self.model, self.knots, self.level = lexicon, model, knots, level

    def __call__(self, texts: list[str | None]) -> np.ndarray:
        if self.model is None or not texts:
            return np.full(len(texts), self.level)
        margin = self.model.margin(np.array([features(t, self.lexicon) for t in texts], dtype=float))
        fit = np.interp(margin, *self.knots)
        # a slight share of the margin keeps the order within the steps of the calibration
        return np.clip(0.995 * fit + 0.005 / (1 + np.exp(-margin)), 0.0, 1.0)


def train(rows: DataFrame) -> Scorer:
    """A scorer from labelled training rows (text, toxic 0/1; rows with a null label don't count)."""
    rows = rows.where("toxic in (0, 1)").select("text", F.col("toxic").cast("int").alias("toxic"))
    lexicon = learn_lexicon(rows)
    shared = rows.sparkSession.sparkContext.broadcast(lexicon)

    def dense(batches):
        for batch in batches:
            x = [features(t, shared.value) for t in batch.column(0).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(1), pa.array(x, pa.list_(pa.float64()))], names=["toxic", "x"])

    key = F.xxhash64("text")
    count = rows.count()
    sample = rows if count <= MOST_TRAINING_ROWS else rows.where(F.pmod(key, F.lit(1 << 20)) < int((1 << 20) * 1.2 * MOST_TRAINING_ROWS / count))
    got = sample.select("text", "toxic", key.alias("key")).select("text", "toxic", "key").mapInArrow(lambda bs: _with_key(dense, bs), "toxic int, x array<double>, key long").orderBy("key").limit(MOST_TRAINING_ROWS).collect()
    got.sort(key=lambda r: (r.key, r.toxic))
    x, y = np.array([r.x for r in got], dtype=float).reshape(len(got), len(FEATURES)), np.array([r.toxic for r in got], dtype=float)
    if not len(y) or y.min() == y.max():
        return Scorer(lexicon, None, None, float(y[0]) if len(y) else 0.0)
    # cross-fitted margins calibrate, the model of all rows scores
    fold = np.arange(len(y)) % 3
    margin = np.zeros(len(y))
    for k in range(3):
        rest = fold != k
        if y[rest].min() < y[rest].max() and (~rest).any():
            margin[~rest] = Boosted().fit(x[rest], y[rest]).margin(x[~rest])
    return Scorer(lexicon, Boosted().fit(x, y), isotonic(margin, y), float(y.mean()))


def _with_key(dense, batches):
    for batch in batches:
        for out in dense([batch]):
            yield pa.RecordBatch.from_arrays([*out.columns, batch.column(2)], names=["toxic", "x", "key"])


def training_rows(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """Texts and labels of rows whose crc32(doc_id as text) mod 3 is not 1, at most MOST_TRAINING_ROWS labels.

    Labels are picked by a hash of their doc_id. Being so few they are broadcast, so no text is
    shuffled to find them.
    """
    picked = labels.select("doc_id", "toxic").where((F.col("toxic").isin(0, 1)) & ~_held_out()).orderBy(F.xxhash64("doc_id"), "doc_id", "toxic").limit(MOST_TRAINING_ROWS)
    return docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("text", "toxic")


def _held_out():
    return F.pmod(F.crc32(F.encode(F.col("doc_id").cast("string"), "UTF-8")), F.lit(3)) == 1


def score(docs: DataFrame, scorer: Scorer, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, held_out, score, predicted for each row of docs.

    Null texts score as empty ones; repeated rows are scored one by one; an empty table gives no
    rows; without labels of both classes the score is the label seen, or 0. A null doc_id is
    not held out.
    """
    shared = docs.sparkSession.sparkContext.broadcast(scorer)

    def rate(batches):
        for batch in batches:
            s = shared.value(batch.column(2).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(s, pa.float64()), pa.array((s >= threshold).astype("int32"))], names=["doc_id", "held_out", "score", "predicted"])

    return docs.select("doc_id", F.coalesce(_held_out(), F.lit(False)).alias("held_out"), "text").mapInArrow(rate, "doc_id long, held_out boolean, score double, predicted int")


def keep_civil(docs: DataFrame, scorer: Scorer, threshold: float = THRESHOLD) -> DataFrame:
    """docs without the rows that score at or above threshold; columns as they are."""
    shared = docs.sparkSession.sparkContext.broadcast(scorer)
    at = docs.columns.index("text")

    def pick(batches):
        for batch in batches:
            yield batch.filter(pa.array(shared.value(batch.column(at).to_pylist()) < threshold))

    return docs.mapInArrow(pick, docs.schema)


def op3_boosted_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return score(docs, train(stored(training_rows(docs, table(spark, sf_dir, "labels")), "toxicity-training")))
