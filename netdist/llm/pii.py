"""Personal data: base patterns plus bootstrapped contextual extraction.

Base spans (email, ip, card, phone) are the seeds. The words around each seed make lexical
patterns; identifier-like strings that no base pattern takes are candidate instances. Spark grows
the set of known instances over the pattern-instance graph: a pattern's confidence for a kind is
the share of known instances of that kind, instances that cannot be of the kind count against it
whole and undecided ones a little. Unseen instances in high-confidence patterns become known, which
can only raise confidences, until none is added: the least fixpoint, whatever the order or the
number of rounds. They are the further spans. Base spans always stay.

Every text is scanned whole and in linear time. Only spans, hashes and short contexts leave the
scan; scores are group-bys over distinct edges, so a pattern that meets a third of the corpus is
pre-aggregated before it is shuffled.
"""

from __future__ import annotations

import hashlib
import re

import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from netdist.llm.common import stored, table

# Kinds in their listed order.
KINDS = ("email", "ip", "card", "phone")
#: A pattern needs this many distinct known instances of a kind, and this confidence.
LEAST_SEEDS, LEAST_CONFIDENCE = 3, 0.8
#: How much an instance that may be of a kind, but isn't known to be, counts against a pattern.
UNDECIDED = 0.1
#: Characters on each side from which context words are taken.
REACH = 64

_LOCAL = re.compile(r"[A-Za-z0-9._%+-]+\Z")
_DOMAIN = re.compile(r"[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)+")
_LOCAL_CHARS = frozenset("ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789._%+-")
_IP = re.compile(r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}")
_CARD = re.compile(r"[0-9](?:[ -]?[0-9])+")
_PHONE = re.compile(r"\+[0-9][ ().0-9-]+[0-9]")
_TOKEN = re.compile(r"\S+")
_MARK = re.compile(r"[0-9@]")
_AT = re.compile(r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++\s{0,3}[(\[]\s?at\s?[)\]]\s{0,3}[A-Za-z0-9-]++(?:(?:\.|\s{0,3}[(\[]\s?dot\s?[)\]]\s{0,3})[A-Za-z0-9-]++)*", re.IGNORECASE | re.ASCII)
_AT_MARK = re.compile(r"[(\[]\s?at\s?[)\]]", re.IGNORECASE)
#: Digit groups, and runs of them parted by blanks, dots, brackets, slashes and hyphens.
_GROUP = re.compile(r"[0-9]++")
_GROUPS = re.compile(r"(?<!\w)[+(]{0,2}[0-9]++(?:[ \t\xa0\u2009\u202f.()\[\]/-]{1,4}[0-9]++)+(?!\w)")
#: Digits of the longest kind of number.
MOST_DIGITS = 19
_EDGE = ".,;:!?\"'()[]{}<>|"


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        n = int(d) * (1 + i % 2)
        total += n - 9 * (n > 9)
    return total % 10 == 0


def _emails(text: str):
    end, at = 0, text.find("@")
    while at >= 0:
        if at >= end and (m := _DOMAIN.match(text, at + 1)):
            start = at
            while start > end and text[start - 1] in _LOCAL_CHARS:
                start -= 1
            if start < at:
                yield start, m.end()
                end = m.end()
        at = text.find("@", at + 1)


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """(start, kind index, end) of the base patterns, sorted."""
    out = [(a, 0, b) for a, b in _emails(text)]
    if _MARK.search(text):
        for m in _IP.finditer(text):
            if all(int(x) <= 255 for x in m.group().split(".") if len(x) < 4000) and all(len(x.lstrip("0")) <= 3 for x in m.group().split(".")):
                out.append((m.start(), 1, m.end()))
        for m in _CARD.finditer(text):
            if m.end() - m.start() >= 14 and 14 <= len(d := m.group().replace(" ", "").replace("-", "")) <= 19 and luhn(d):
                out.append((m.start(), 2, m.end()))
        for m in _PHONE.finditer(text):
            if 10 <= sum(c in "0123456789" for c in m.group()) <= 15:
                out.append((m.start(), 3, m.end()))
    return sorted(out)


def fits(kind: int, token: str) -> bool:
    """Whether a string has the build of a kind, so that a context alone never makes a span."""
    digits = sum(c in "0123456789" for c in token)
    if kind == 0:
        return "@" in token or bool(_AT_MARK.search(token))
    if kind == 1:
        return digits >= 4 and sum(c in ".:" for c in token) >= 3
    return digits >= (12 if kind == 2 else 6)


def _grouped(text: str, gaps: list[tuple[int, int]]):
    """(start, end) of numbers written in groups with blanks: from each group on, as many as one number can have."""
    for low, high in gaps:
        for m in _GROUPS.finditer(text, low, high):
            groups = [g.span() for g in _GROUP.finditer(text, m.start(), m.end())]
            digits, k = 0, 0
            for i, (a, b) in enumerate(groups):
                while k < len(groups) and digits + groups[k][1] - groups[k][0] <= MOST_DIGITS:
                    digits += groups[k][1] - groups[k][0]
                    k += 1
                if k > i + 1 and any(c.isspace() for c in text[a : groups[k - 1][1]]):
                    yield m.start() if i == 0 else a, groups[k - 1][1]
                if k > i:
                    digits -= b - a
                else:
                    k = i + 1


def candidates(text: str, taken: list[tuple[int, int, int]]):
    """(start, end) of identifier-like strings outside the taken spans, sorted.

    They are tokens, numbers in groups and addresses with (at) or [at]; one may lie in another.
    """
    marked, at = _MARK.search(text), _AT_MARK.search(text)
    if not (marked or at):
        return
    spans, k = sorted((a, b) for a, _, b in taken), 0
    gaps, low = [], 0
    for a, b in spans:
        if low < a:
            gaps.append((low, a))
        low = max(low, b)
    gaps.append((low, len(text)))
    some = set(_grouped(text, gaps)) if marked else set()
    if at:
        some |= {m.span() for low, high in gaps for m in _AT.finditer(text, low, high)}
    for m in _TOKEN.finditer(text):
        token = m.group()
        if not (_MARK.search(token) or at and _AT_MARK.search(token)):
            continue
        start = m.start() + len(token) - len(token.lstrip(_EDGE))
        end = m.end() - (len(token) - len(token.rstrip(_EDGE)))
        some.add((start, end))
    for start, end in sorted(some):
        while k < len(spans) and spans[k][1] <= start:
            k += 1
        if end - start >= 4 and not (k < len(spans) and spans[k][0] < end) and any(fits(i, text[start:end]) for i in range(len(KINDS))):
            yield start, end


def contexts(text: str, start: int, end: int) -> list[int]:
    """Hashes of the lexical patterns around a span: two words before, and one on each side."""
    left = text[max(0, start - REACH) : start].lower().split()[-2:]
    right = text[end : end + REACH].lower().split()[:1]
    out = []
    if len(left) == 2:
        out.append("L2 " + " ".join(left))
    if left and right:
        out.append(f"LR {left[-1]} _ {right[0]}")
    return [_hash(x) for x in out]


def _hash(x: str) -> int:
    return xxhash.xxh3_64_intdigest(x.encode("utf-8", "surrogatepass")) - (1 << 63)


_SPAN = pa.struct([("start", pa.int32()), ("kind", pa.int32()), ("end", pa.int32())])
_EDGES = pa.struct([("pattern", pa.int64()), ("instance", pa.int64()), ("kind", pa.int32()), ("start", pa.int32()), ("end", pa.int32()), ("fit", pa.int32())])


def _scan(batches):
    rid = TaskContext.get().partitionId() << 40
    for batch in batches:
        rows: dict[str, list] = {k: [] for k in ("rid", "base", "sha", "edges")}
        for text in batch.column(1).to_pylist():
            text = text or ""
            base = base_spans(text)
            edges = []
            for a, kind, b in base:
                i = _hash(text[a:b].lower())
                edges += [{"pattern": p, "instance": i, "kind": kind, "start": a, "end": b, "fit": 0} for p in contexts(text, a, b)]
            for a, b in candidates(text, base):
                i, fit = _hash(text[a:b].lower()), sum(fits(k, text[a:b]) << k for k in range(len(KINDS)))
                edges += [{"pattern": p, "instance": i, "kind": -1, "start": a, "end": b, "fit": fit} for p in contexts(text, a, b)]
            rows["rid"].append(rid)
            rid += 1
            rows["base"].append([{"start": a, "kind": k, "end": b} for a, k, b in base])
            rows["sha"].append(hashlib.sha256(",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in base).encode()).hexdigest())
            rows["edges"].append(edges)
        yield pa.RecordBatch.from_arrays([pa.array(rows["rid"], pa.int64()), batch.column(0), pa.array(rows["base"], pa.list_(_SPAN)), pa.array(rows["sha"], pa.string()), pa.array(rows["edges"], pa.list_(_EDGES))], names=["rid", "doc_id", "base", "base_sha256", "edges"])


def discover(edges: DataFrame) -> DataFrame:
    """(pattern, instance, kind) of accepted unseen instances, from distinct edges with seed kinds.

    edges: pattern, instance, kind (-1: not a seed), fit (bit k: has the build of kind k).
    """
    seeds = edges.where("kind >= 0").select("pattern", "instance", "kind").distinct()
    unseen = edges.where("kind < 0").select("pattern", "instance", "fit").distinct()
    met = edges.groupBy("pattern").agg(F.count_distinct("instance").alias("met"))
    kinds = F.explode(F.array(*map(F.lit, range(len(KINDS))))).alias("kind")
    may_be = unseen.select("pattern", "instance", "fit", kinds).where(F.expr("(shiftright(fit, kind) & 1) = 1")).select("pattern", "instance", "kind")
    seeded = seeds.groupBy("pattern", "kind").agg(F.count("*").alias("seeded"))
    strong = may_be.groupBy("pattern", "kind").agg(F.count("*").alias("open")).join(seeded, ["pattern", "kind"], "left").join(met, "pattern").select("pattern", "kind", "open", F.coalesce("seeded", F.lit(0)).alias("seeded"), "met")
    # a pattern that would not be confident with all its open instances known never is: its edges end here
    most = F.col("seeded") + F.col("open")
    strong = stored(strong.where((most >= LEAST_SEEDS) & (most >= LEAST_CONFIDENCE * F.col("met"))), "pii-patterns")
    graph = stored(may_be.join(strong.select("pattern", "kind"), ["pattern", "kind"]), "pii-graph")
    if graph.isEmpty():
        return graph.select("pattern", "instance", "kind")
    gained, before = strong.select("pattern", "kind", F.lit(0).alias("gained")), 0
    while True:
        known, still = F.col("seeded") + F.coalesce("gained", F.lit(0)), F.col("open") - F.coalesce("gained", F.lit(0))
        against = F.greatest(F.lit(0), F.col("met") - F.col("seeded") - F.col("open")) + UNDECIDED * still
        sure = strong.join(gained, ["pattern", "kind"], "left").where((known >= LEAST_SEEDS) & (known >= LEAST_CONFIDENCE * (known + against))).select("pattern", "kind")
        accepted = stored(graph.join(sure, ["pattern", "kind"]).select("pattern", "instance", "kind"), "pii-accepted")
        found = stored(accepted.select("instance", "kind").distinct(), "pii-known")
        now = found.count()
        if now == before:
            return accepted
        before = now
        gained = graph.join(found, ["instance", "kind"]).groupBy("pattern", "kind").agg(F.count("*").alias("gained"))


def extract(docs: DataFrame) -> DataFrame:
    """doc_id, counts of base spans, base_sha256, spans (base and discovered) for each row.

    Null and empty texts have no spans; repeated rows are scanned one by one; an empty table gives
    no rows; extra columns are not looked at. A discovered span that meets a base span, or lies in
    another discovered one, is left out.
    """
    scanned = stored(docs.select("doc_id", "text").mapInArrow(_scan, "rid long, doc_id long, base array<struct<start:int,kind:int,end:int>>, base_sha256 string, edges array<struct<pattern:long,instance:long,kind:int,start:int,end:int,fit:int>>"), "pii-scan")
    edges = scanned.select("rid", F.explode("edges").alias("e")).select("rid", "e.*")
    accepted = discover(edges)
    found = edges.where("kind < 0").drop("kind").join(accepted, ["pattern", "instance"]).select("rid", F.struct("start", "kind", "end").alias("s")).distinct()
    # one kind per string: the first listed
    found = found.groupBy("rid", F.col("s.start").alias("a"), F.col("s.end").alias("b")).agg(F.min("s").alias("s"))
    reached = F.max("b").over(Window.partitionBy("rid").orderBy("a", F.desc("b")).rowsBetween(Window.unboundedPreceding, -1))
    found = found.withColumn("reached", reached).where("reached is null or reached < b").groupBy("rid").agg(F.collect_list("s").alias("more"))
    n = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long")
    every = F.array_sort(F.concat("base", F.coalesce("more", F.array().cast("array<struct<start:int,kind:int,end:int>>"))))
    name = lambda s: F.element_at(F.array(*map(F.lit, KINDS)), s["kind"] + 1)
    return scanned.join(found, "rid", "left").select(
        "doc_id",
        *(n(i).alias(f"n_{k}") for i, k in enumerate(KINDS)),
        "base_sha256",
        F.concat_ws(",", F.transform(every, lambda s: F.concat_ws(":", name(s), s["start"].cast("string"), s["end"].cast("string")))).alias("spans"),
    )


def op1_bootstrapped_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "documents"))
