"""Benchmark decontamination with a generalised suffix automaton of normalised items.

Normalising lower-cases A-Z and keeps runs of ASCII digits, letters and non-ASCII characters.
The automaton holds every substring of every item in linear space. A document's words stream
through it; at each word the state gives the longest suffix found in any item, and a suffix of
``window`` words or more is a hit. An item with fewer words is one window: its own end state is
marked, and marks are looked up along suffix links.

The automaton of at most ``BLOCK_BYTES`` of items is broadcast. More items make more blocks: each
is built, broadcast and applied in turn, so neither the driver nor a worker holds two at a time.
"""

from __future__ import annotations

import hashlib
import re
from collections import defaultdict
from itertools import repeat

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, functions as F

from netdist.llm.common import table

WINDOW = 10
BLOCK_BYTES = 1_000_000
#: A document is dropped by the filter when its hit words exceed this share.
MOST_COVERAGE = 0.5

WORD = re.compile(rb"[0-9A-Za-z\x80-\xff]+")
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def words_of(text: bytes | None) -> list[bytes]:
    return (text or b"").translate(_FOLD).split()


class Automaton:
    """Generalised suffix automaton over word ids, with the items of each window at its state."""

    def __init__(self, items: list[tuple[str, bytes | None]], window: int = WINDOW):
        self.window, self.ids = window, {}
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        ends: list[tuple[int, int, str]] = []
        sequences = []
        for item, text in items:
            seq = [self.ids.setdefault(w, len(self.ids)) for w in words_of(text)]
            if seq:
                sequences.append((item, seq))
                last = 0
                for c in seq:
                    last = self._extend(last, c)
        for item, seq in sequences:
            state = 0
            for k, c in enumerate(seq, 1):
                state = self.next[state][c]
                if k >= window or k == len(seq):
                    ends.append((state, min(k, window), item))
        self.shortest = min((n for _, n, _ in ends), default=0)
        owner: dict[int, set[str]] = defaultdict(set)
        short: dict[int, set[tuple[int, str]]] = defaultdict(set)
        for state, n, item in ends:
            if n == window:
                owner[self._holding(state, n)].add(item)
            else:
                short[self._holding(state, n)].add((n, item))
        self.owner = {k: frozenset(v) for k, v in owner.items()}
        self.at_window = [self._holding(s, window) if self.length[s] >= window else -1 for s in range(len(self.link))]
        self.short = {k: tuple(sorted(v)) for k, v in short.items()}
        self.marked = [-1] * len(self.link)
        for s in sorted(range(len(self.link)), key=self.length.__getitem__):
            self.marked[s] = s if s in self.short else self.marked[self.link[s]] if self.link[s] >= 0 else -1

    def _extend(self, last: int, c: int) -> int:
        if c in self.next[last]:
            q = self.next[last][c]
            return q if self.length[q] == self.length[last] + 1 else self._split(last, c, q)
        cur = self._state(self.length[last] + 1, {})
        p = last
        while p >= 0 and c not in self.next[p]:
            self.next[p][c] = cur
            p = self.link[p]
        if p < 0:
            self.link[cur] = 0
        else:
            q = self.next[p][c]
            self.link[cur] = q if self.length[q] == self.length[p] + 1 else self._split(p, c, q)
        return cur

    def _state(self, length: int, following: dict[int, int]) -> int:
        self.next.append(following)
        self.length.append(length)
        self.link.append(0)
        return len(self.link) - 1

    def _split(self, p: int, c: int, q: int) -> int:
        twin = self._state(self.length[p] + 1, dict(self.next[q]))
        self.link[twin], self.link[q] = self.link[q], twin
        while p >= 0 and self.next[p].get(c) == q:
            self.next[p][c] = twin
            p = self.link[p]
        return twin

    def _holding(self, state: int, n: int) -> int:
        """The state on the suffix chain whose strings include the suffix of length n."""
        while self.length[self.link[state]] >= n:
            state = self.link[state]
        return state

    def scan(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[str]]:
        """Hit word intervals (end exclusive, may overlap) and the items whose windows occur."""
        hits: list[tuple[int, int]] = []
        items: set[str] = set()
        if not self.shortest or len(words) < self.shortest:
            return hits, items
        ids = np.fromiter(map(self.ids.get, words, repeat(-1)), np.int64, len(words))
        edge = np.flatnonzero(np.diff(np.concatenate(([0], ids >= 0, [0])).astype(np.int8)))
        for a, b in edge.reshape(-1, 2):
            if b - a >= self.shortest:
                self._run(ids[a:b].tolist(), int(a), hits, items)
        return hits, items

    def _run(self, ids: list[int], base: int, hits: list, items: set) -> None:
        state, n = 0, 0
        following, link, length, window = self.next, self.link, self.length, self.window
        for i, c in enumerate(ids, base + 1):
            while state and c not in following[state]:
                state = link[state]
                n = length[state]
            if c in following[state]:
                state = following[state][c]
                n += 1
            if n >= window:
                items |= self.owner.get(self.at_window[state], frozenset())
                hits.append((i - window, i))
            mark = self.marked[state]
            while mark >= 0:
                for m, item in self.short[mark]:
                    if m <= n:
                        items.add(item)
                        hits.append((i - m, i))
                mark = self.marked[link[mark]] if link[mark] >= 0 else -1


def automata(benchmark: DataFrame, window: int) -> list:
    """One broadcast automaton for each block of at most about BLOCK_BYTES of item text."""
    context = benchmark.sparkSession.sparkContext
    items = benchmark.select(F.col("item_id").cast("string").alias("item"), F.encode("text", "UTF-8").alias("text"))
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(1, -(-total // BLOCK_BYTES))
    out = []
    for k in range(blocks):
        rows = items.where(F.pmod(F.xxhash64("item"), F.lit(blocks)) == k).collect()
        out.append(context.broadcast(Automaton(sorted((r.item or "", bytes(r.text) if r.text is not None else None) for r in rows), window)))
    return out


def _merged(hits: list[tuple[int, int]]) -> list[tuple[int, int]]:
    out: list[tuple[int, int]] = []
    for a, b in sorted(hits):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def _scanned(blocks: list, texts: list[bytes | None]):
    """(number of words, merged hit intervals, items) of each text, one block in memory at a time."""
    found: list[tuple[list, set]] = [([], set()) for _ in texts]
    sizes = [0] * len(texts)
    for b in blocks:
        machine = b.value
        for i, (text, (hits, items)) in enumerate(zip(texts, found)):
            words = words_of(text)
            more, whose = machine.scan(words)
            hits += more
            items |= whose
            sizes[i] = len(words)
        if len(blocks) > 1:
            del machine
            b.__dict__.pop("_value", None)
    return [(n, _merged(h), i) for n, (h, i) in zip(sizes, found)]


def measure(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items_sha256, contaminated for each row of docs.

    Null and empty texts have no words and no hits. Items without words have no windows. Repeated
    rows are judged one by one; items with one id count once. No documents give no rows.
    """
    blocks = automata(benchmark, window)

    def judge(batches):
        for batch in batches:
            found = _scanned(blocks, batch.column(1).to_pylist())
            hit = [sum(b - a for a, b in h) for _, h, _ in found]
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([n for n, _, _ in found], pa.int64()), pa.array(hit, pa.int64()), pa.array([len(i) for _, _, i in found], pa.int64()), pa.array([hashlib.sha256(",".join(sorted(i)).encode()).hexdigest() for _, _, i in found], pa.string()), pa.array([h > 0 for h in hit], pa.bool_())],
                names=["doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated"],
            )

    rows = docs.select("doc_id", F.encode("text", "UTF-8").alias("text"))
    return rows.mapInArrow(judge, "doc_id long, n_words long, n_hit long, n_items long, items_sha256 string, contaminated boolean")


def without_spans(text: bytes, hits: list[tuple[int, int]]) -> bytes:
    """text without the bytes from the first to the last word of each hit interval."""
    at = [m.span() for m in WORD.finditer(text)]
    out, end = [], 0
    for a, b in hits:
        out.append(text[end : at[a][0]])
        end = at[b - 1][1]
    return b"".join([*out, text[end:]])


def remove(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, most_coverage: float = MOST_COVERAGE) -> DataFrame:
    """docs with hit spans cut out of ``text`` and documents dropped whose hit share is larger than most_coverage.

    The columns and clean rows stay as they are (null texts too); n_chars, where there is one,
    follows a changed text.
    """
    blocks = automata(benchmark, window)
    names, at = docs.columns, docs.columns.index("text")

    def cut(batches):
        for batch in batches:
            texts = [None if t is None else t.encode() for t in batch.column(at).to_pylist()]
            keep, out = [], []
            for text, (n, hits, _) in zip(texts, _scanned(blocks, texts)):
                keep.append(not hits or sum(b - a for a, b in hits) <= most_coverage * n)
                out.append(None if text is None else without_spans(text, hits).decode() if hits else text.decode())
            columns = list(batch.columns)
            columns[at] = pa.array(out, pa.string())
            yield pa.RecordBatch.from_arrays(columns, names=names).filter(pa.array(keep, pa.bool_()))

    out = docs.mapInArrow(cut, docs.schema)
    return out.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in names else out


def op6_suffix_automaton_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return measure(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
