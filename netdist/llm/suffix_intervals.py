"""Repeated byte strings removed by threshold-bounded interval expansion on a BWT.

Candidates first: every ``LENGTH``-byte string holds an anchor, the 32-byte grams of least hash in
it, so equal strings hold equal anchors at equal offsets, and there is about one anchor for 85
bytes. A group-by over all anchors of all documents finds those met more than once. Where the
whole surroundings of an anchor (all strings that hold it) are equal too, they are repeated as
they stand. The other surroundings of a shared anchor, one text for each different one, go to
blocks of bounded size.

In a block the suffixes that start at an anchor are sorted, and the Burrows-Wheeler transform of
the texts is followed from there column by column: each backward step lengthens all intervals by a
byte, breadth-first, and common prefixes grow from the ones before. Suffixes alone in their
interval are dropped, and expansion stops at ``LENGTH``: what then shares an interval is a repeated
string.

In runs and other periodic text an anchor comes again every period with the same surroundings; a
document hands on one row for all of them. An anchor with very many different surroundings is not
brought into one task (``MOST_WAYS``): a group-by finds the ``CORES`` that two surroundings share,
long middles that any equal strings have in common, and only strings over those are compared, by
their hashes, in a second group-by.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, functions as F

from netdist.llm.common import stored, table
from netdist.llm.hashes import Intervals, chunks, window_min

LENGTH, GRAM = 200, 32
REACH = LENGTH - GRAM
#: Different surroundings of one anchor that go to one task, and the middles compared where there are more.
MOST_WAYS, CORES = 200_000, 8
#: A surrounding's row: ``run`` is the distance to its last repeat in the document, close ones only.
_ANCHOR = "doc_id long, key int, g long, c long, at int, run int"
BYTES_AT_ONCE, TEXTS_AT_ONCE = 1_000_000, 50_000


def anchor_positions(x: np.ndarray, doc: np.ndarray, grams: np.ndarray) -> np.ndarray:
    """Positions whose gram has the least hash of some whole string in one document."""
    n = len(x) - LENGTH + 1
    if n <= 0:
        return np.zeros(0, np.int64)
    whole = doc[:n] == doc[LENGTH - 1 :]
    least = np.where(whole, window_min(grams, LENGTH - GRAM + 1)[:n], 0)
    pad = np.zeros(REACH, np.uint64)
    return np.flatnonzero((window_min(np.concatenate((pad, least, pad)), REACH + 1, np.maximum) == grams) & (grams > 0))


def _anchor_rows(batches):
    for batch in batches:
        ids, keys = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1).to_numpy(zero_copy_only=False)
        texts = batch.column(2).to_pylist()
        for part in chunks([len(t) for t in texts], BYTES_AT_ONCE):
            data = b"".join(texts[part])
            x = np.frombuffer(data, np.uint8)
            if len(x) < LENGTH:
                continue
            sizes = [len(t) for t in texts[part]]
            doc = np.repeat(np.arange(part.start, part.stop, dtype=np.int32), sizes)
            start = np.concatenate(([0], np.cumsum(sizes)))
            at = np.arange(len(x) - GRAM + 1)
            grams = Intervals(x.astype(np.uint64) + np.uint64(1)).of(at, at + GRAM)
            p = anchor_positions(x, doc, grams)
            d = doc[p]
            begin, end = start[d - part.start], start[d - part.start + 1]
            low, high = np.maximum(p - REACH, begin), np.minimum(p + LENGTH, end)
            h = xxhash.xxh3_64_intdigest
            around = np.fromiter((h(data[a:b], int(s)) for a, b, s in zip(low.tolist(), high.tolist(), (p - low).tolist())), np.uint64, len(p))
            order = np.lexsort((p, around, grams[p], d))
            p, d, around, begin = p[order], d[order], around[order], begin[order]
            g = grams[p]
            new = np.concatenate(([True], (d[1:] != d[:-1]) | (g[1:] != g[:-1]) | (around[1:] != around[:-1]) | (p[1:] - p[:-1] > REACH + LENGTH)))[: len(p)]
            one = np.flatnonzero(new)
            run = p[np.append(one[1:], len(p)) - 1] - p[one]
            yield pa.RecordBatch.from_arrays([pa.array(ids[d[one]]), pa.array(keys[d[one]]), pa.array(g[one].view(np.int64)), pa.array(around[one].view(np.int64)), pa.array((p - begin)[one].astype(np.int32)), pa.array(run.astype(np.int32))], names=[x.split()[0] for x in _ANCHOR.split(", ")])


def _cut_rows(batches):
    """The surroundings of each listed anchor."""
    for batch in batches:
        out: dict[str, list] = {k: [] for k in ("doc_id", "key", "g", "many", "at", "shift", "bytes")}
        for doc_id, key, text, found in zip(*(c.to_pylist() for c in batch.columns)):
            for f in found:
                low = max(0, f["at"] - REACH)
                for k, v in (("doc_id", doc_id), ("key", key), ("g", f["g"]), ("many", f["many"]), ("at", f["at"]), ("shift", f["at"] - low), ("bytes", text[low : f["at"] + LENGTH])):
                    out[k].append(v)
        yield pa.RecordBatch.from_arrays([pa.array(out[k], t) for k, t in zip(out, (pa.int64(), pa.int32(), pa.int64(), pa.bool_(), pa.int32(), pa.int32(), pa.binary()))], names=list(out))


def _matrix(parts: list[bytes], width: int) -> tuple[np.ndarray, np.ndarray]:
    """Byte strings as rows of a zero-padded matrix, and their lengths."""
    rows = np.frombuffer(b"".join(p.ljust(width, b"\0") for p in parts), np.uint8).reshape(len(parts), width)
    return rows, np.fromiter(map(len, parts), np.int64, len(parts))


def expand_intervals(left: list[bytes], right: list[bytes], group: np.ndarray, length: int = REACH):
    """For texts of one group that meet at an anchor: how far repeated strings start before it.

    left holds each text's bytes before the anchor, nearest first; right those after it. Returns
    (least, most): over the l in 0..length for which another text of the group has the same l
    bytes before and the same length - l bytes after, or least > most where there is none.

    Suffixes that start at the anchor are sorted. Then the transform of each column, the byte
    before every suffix in sorted order, takes all intervals one byte to the left at once: a
    stable sort by that byte is the order of the longer suffixes, and the prefix two neighbours
    share is one longer than the least along the way between them. Suffixes alone in their
    interval leave the frontier; expansion ends when intervals of the full length are known.
    """
    n = len(right)
    least, most = np.full(n, length + 1), np.full(n, -1)
    after, after_n = _matrix(right, length)
    before, before_n = _matrix(left, length)
    # among texts that differ in trailing zero bytes alone, padding hides the order: shorter ones come first
    order = np.argsort(after_n, kind="stable")
    order = order[np.argsort(np.ascontiguousarray(after).view(f"S{length}").reshape(-1)[order], kind="stable")]
    order = order[np.argsort(group[order], kind="stable")]
    same = after[order[1:]] == after[order[:-1]]
    shared = np.where(same.all(axis=1), length, same.argmin(axis=1))
    shared = np.minimum(shared, np.minimum(after_n[order[1:]], after_n[order[:-1]]))
    shared = np.where(group[order[1:]] == group[order[:-1]], shared, -1)
    # shared[i]: prefix common to places i - 1 and i beyond the anchor; -1 between intervals
    shared = np.concatenate(([-1], shared))
    for step in range(length + 1):
        if step:
            held = before_n[order] >= step
            byte = before[order, step - 1].astype(np.int64)
            interval = np.cumsum(shared < 0)
            key = np.where(held, interval * 256 + byte, -1)
            turn = np.argsort(key, kind="stable")
            turn = turn[np.searchsorted(key[turn], 0) :]
            if not len(turn):
                break
            a, b = turn[:-1], turn[1:]
            alike = key[a] == key[b]
            # least shared prefix on the way from a to b, for neighbours of one longer interval
            new = np.full(len(turn), -1)
            if alike.any():
                near = np.flatnonzero(alike)
                ends = np.stack([a[near] + 1, b[near] + 1], axis=1).reshape(-1)
                new[near + 1] = np.minimum.reduceat(np.append(shared, 0), ends)[::2]
            order, shared = order[turn], new
        full = shared + step >= length
        full &= shared >= 0
        hit = order[full | np.append(full[1:], False)]
        least[hit] = np.minimum(least[hit], step)
        most[hit] = step
        if not step % 8:
            # the frontier: suffixes that share their interval with another one
            alone = (shared < 0) & np.append(shared[1:] < 0, True)
            order, shared = order[~alone], shared[~alone]
            if not len(order):
                break
    return least, most


def _judge(group: pa.Table) -> pa.Table:
    group = group.sort_by("g")
    texts, shifts = group.column("bytes").to_pylist(), group.column("shift").to_pylist()
    at, names = group.column("at").to_numpy().astype(np.int64), group.column("g").to_numpy()
    low, high = np.zeros(len(texts), np.int64), np.full(len(texts), -1)
    starts = np.flatnonzero(np.concatenate(([True], names[1:] != names[:-1])))
    for part in chunks(np.diff(np.append(starts, len(names))).tolist(), TEXTS_AT_ONCE):
        a, b = starts[part.start], starts[part.stop] if part.stop < len(starts) else len(names)
        some = list(zip(texts[a:b], shifts[a:b]))
        low[a:b], high[a:b] = expand_intervals([t[:s][::-1] for t, s in some], [t[s + GRAM :] for t, s in some], names[a:b])
    hit = np.flatnonzero(low <= high)
    take = pa.array(hit)
    return pa.table({"doc_id": group.column("doc_id").take(take), "key": group.column("key").take(take), "a": pa.array((at - high)[hit].astype(np.int32)), "b": pa.array((at - low + LENGTH)[hit].astype(np.int32))})


def _strings_over(core: int, before: int, after: int) -> tuple[int, int]:
    """Least and most bytes before the anchor of the strings that hold a core, within so many before and after it."""
    low, high = REACH * core // CORES, REACH * (core + 1) // CORES - (core + 1 < CORES)
    return max(low, REACH - after), min(high, before)


def _core_rows(batches):
    """The cores of surroundings: middles that all strings reaching about as far to the left share."""
    h = xxhash.xxh3_64_intdigest
    for batch in batches:
        out: dict[str, list] = {k: [] for k in ("doc_id", "key", "g", "at", "core", "h")}
        for doc_id, key, g, at, shift, data in zip(*(c.to_pylist() for c in batch.columns)):
            for core in range(CORES):
                low, high = _strings_over(core, shift, len(data) - shift - GRAM)
                if low <= high:
                    first, last = _strings_over(core, REACH, REACH)
                    for k, v in (("doc_id", doc_id), ("key", key), ("g", g), ("at", at), ("core", core), ("h", h(data[shift - first : shift + LENGTH - last]))):
                        out[k].append(v)
        yield pa.RecordBatch.from_arrays([pa.array(out["doc_id"], pa.int64()), pa.array(out["key"], pa.int32()), pa.array(out["g"], pa.int64()), pa.array(out["at"], pa.int32()), pa.array(out["core"], pa.int32()), pa.array(np.array(out["h"], np.uint64).view(np.int64))], names=list(out))


def _string_rows(batches):
    """The hash of every string over the listed cores of a surrounding."""
    for batch in batches:
        for doc_id, key, g, at, shift, data, cores in zip(*(c.to_pylist() for c in batch.columns)):
            spans = (_strings_over(c, shift, len(data) - shift - GRAM) for c in cores)
            before = np.unique(np.concatenate([np.arange(low, high + 1) for low, high in spans]))
            s = shift - before
            h = Intervals(np.frombuffer(data, np.uint8).astype(np.uint64) + np.uint64(1)).of(s, s + LENGTH)
            n = len(s)
            yield pa.RecordBatch.from_arrays([pa.array([doc_id] * n, pa.int64()), pa.array([key] * n, pa.int32()), pa.array([g] * n, pa.int64()), pa.array(before.astype(np.int32)), pa.array(h.view(np.int64)), pa.array((at - before).astype(np.int32))], names=["doc_id", "key", "g", "o", "h", "a"])


def _kept_rows(batches):
    for batch in batches:
        rows = []
        for doc_id, text, covers in zip(*(c.to_pylist() for c in batch.columns)):
            text, kept, end, n = text or b"", [], 0, 0
            last = -1
            for a, b in sorted((max(0, c["a"]), min(len(text or b""), c["b"])) for c in covers or ()):
                if a > end or last < 0:
                    n += 1
                    kept.append(text[end:a])
                    last = a
                end = max(end, b)
            kept.append(text[end:])
            left = b"".join(kept)
            rows.append((doc_id, len(text), len(text) - len(left), n, hashlib.sha256(left).hexdigest()))
        cols = list(zip(*rows)) or [()] * 5
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string()))], names=["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def _keyed(docs: DataFrame) -> DataFrame:
    """Rows named by id (else a hash of the text) and text hash; one of equal id and text stands for all of them (copies)."""
    return docs.select(F.coalesce("doc_id", F.xxhash64("text")).alias("id"), F.hash("text").alias("key"), "doc_id", F.col("text").cast("binary").alias("text"))


def covered(keyed: DataFrame) -> DataFrame:
    """Byte ranges to remove: (id, key, covers array of (a, b)), which may pass the text's ends."""
    spark = keyed.sparkSession
    texts = keyed.where(F.length("text") >= LENGTH).select(F.col("id").alias("doc_id"), "key", "text")
    rows = stored(texts.mapInArrow(_anchor_rows, _ANCHOR), "byte-anchors")
    times = F.sum(F.when(F.col("run") > 0, 2).otherwise(1))
    ways = rows.groupBy("g", "c").agg(times.alias("n"))
    of_anchor = ways.groupBy("g").agg(F.count("*").alias("ways"), F.sum("n").alias("met"), F.min("n").alias("rarest")).where("met > 1")
    shared = stored(of_anchor, "byte-shared")
    found = stored(rows.join(shared, "g"), "byte-found")
    copies = found.groupBy("g", "c").agg(times.alias("n"), F.min(F.struct("doc_id", "key", "at")).alias("one"))
    whole = found.join(copies.where("n > 1").select("g", "c"), ["g", "c"], "left_semi").select("doc_id", "key", (F.col("at") - REACH).alias("a"), (F.col("at") + F.col("run") + LENGTH).alias("b"))
    # an anchor all of whose surroundings are repeated has nothing left to settle
    open_ = copies.join(shared.where("ways > 1 and rarest = 1"), "g").select("g", (F.col("ways") > MOST_WAYS).alias("many"), "one.*")
    listed = open_.groupBy("doc_id", "key").agg(F.collect_list(F.struct("g", "many", "at")).alias("found"))
    cut = stored(listed.join(texts, ["doc_id", "key"]).select("doc_id", "key", "text", "found").mapInArrow(_cut_rows, "doc_id long, key int, g long, many boolean, at int, shift int, bytes binary"), "byte-surroundings")
    few, many = cut.where("not many"), cut.where("many")
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), few.count() // 20_000)
    single = few.withColumn("task", F.pmod(F.xxhash64("g"), F.lit(tasks)).cast("int")).groupBy("task").applyInArrow(_judge, "doc_id long, key int, a int, b int")
    if not many.isEmpty():
        many = many.select("doc_id", "key", "g", "at", "shift", "bytes")
        cores = stored(many.mapInArrow(_core_rows, "doc_id long, key int, g long, at int, core int, h long"), "byte-cores")
        met = cores.groupBy("g", "core", "h").agg(F.count("*").alias("n")).where("n > 1").drop("n")
        listed = cores.join(met, ["g", "core", "h"], "left_semi").groupBy("doc_id", "key", "at").agg(F.collect_list("core").alias("cores"))
        strings = many.join(listed, ["doc_id", "key", "at"]).select("doc_id", "key", "g", "at", "shift", "bytes", "cores").mapInArrow(_string_rows, "doc_id long, key int, g long, o int, h long, a int")
        twice = strings.groupBy("g", "o", "h").agg(F.count("*").alias("n")).where("n > 1").drop("n")
        single = single.unionByName(strings.join(twice, ["g", "o", "h"], "left_semi").select("doc_id", "key", "a", (F.col("a") + LENGTH).alias("b")))
    return whole.unionByName(single).groupBy(F.col("doc_id").alias("id"), "key").agg(F.collect_set(F.struct("a", "b")).alias("covers"))


def deduplicated(docs: DataFrame) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 for each row of docs.

    A byte goes if a 200-byte string over it also starts anywhere else, in this document or
    another. Null texts count as empty; repeated rows are occurrences of their own; an empty table
    gives no rows; extra columns are not looked at.
    """
    keyed = _keyed(docs)
    return keyed.join(covered(keyed), ["id", "key"], "left").select("doc_id", "text", "covers").mapInArrow(_kept_rows, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")


def op10_interval_expansion_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return deduplicated(table(spark, sf_dir, "documents"))
