"""Repeated word windows removed across documents, found by recompression.

Each round names, first, maximal runs of one symbol and then pairs of neighbours of which the
left one falls in the left class and the right one in the right class of that round's split of
the alphabet. Names are 64-bit hashes of what they stand for, so every task gives equal substrings
equal interior symbols without exchanging a dictionary. With each symbol goes its determining
interval: the words that force it to be a symbol, whatever stands around them. A window of
``WINDOW`` words therefore holds the same determined symbols wherever it occurs, and the one of
least rank among those of the highest usable level is its anchor.

Spark then works on anchors, about one for five words: those that two documents share are found by
one exchange on the anchor's name. Equal surroundings of an anchor (all windows around it) settle
most of them; the windows of the rest are compared one by one, hash against hash of 13 words. An
anchor of a passage that very many documents share is dealt by document as well, and is judged by
pre-aggregated group-bys and joins whose large side Spark may split, so it has no task of its own.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
import zstandard
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from netdist.llm.common import stored, table
from netdist.llm.hashes import Intervals, chunks, mix

WINDOW, ROUNDS = 13, 1
#: Bytes of text handled together: bounds a worker's lists and arrays.
BYTES_AT_ONCE = 1_000_000
#: An anchor met HOT times in one document of SAMPLE is dealt over many tasks, about HOT x SAMPLE rows to each slice.
SAMPLE, HOT, MOST_HOT = 64, 64, 100_000
#: Words added to each side of a determining interval, so that common phrases don't make anchors.
MARGIN = 1
#: Different surroundings of one anchor that go to one task; an anchor with more is exploded.
MOST_WAYS = 200_000
#: About so many surroundings are compared in one task; their windows are what a worker's memory holds.
ROWS_PER_TASK = 25_000
_FAR = np.int64(1) << 40
_ANCHOR = "doc_id long, key int, g long, c long, at int"


def _runs(sym: dict, n_round: int) -> dict:
    """Every maximal run of one symbol named; a lone symbol keeps its name but must see both neighbours."""
    name, doc = sym["name"], sym["doc"]
    first = np.flatnonzero(np.concatenate(([True], (name[1:] != name[:-1]) | (doc[1:] != doc[:-1]))))
    last = np.append(first[1:], len(name)) - 1
    k = last - first + 1
    new = np.where(k > 1, mix(mix(name[first] + np.uint64(2 * n_round)) + k.astype(np.uint64)), name[first])
    d = doc[first]
    left = np.concatenate(([-_FAR], np.where(d[1:] == d[:-1], sym["low"][last[:-1]], -_FAR)))
    right = np.concatenate((np.where(d[1:] == d[:-1], sym["high"][first[1:]], _FAR), [_FAR]))
    return {"name": new, "doc": d, "low": np.minimum(left, np.minimum.reduceat(sym["low"], first)), "high": np.maximum(right, np.maximum.reduceat(sym["high"], first))}


def _pairs(sym: dict, n_round: int) -> dict:
    """Every neighbouring pair of a left-class and a right-class symbol named."""
    name, doc, low, high = sym["name"], sym["doc"], sym["low"], sym["high"]
    is_left = (mix(name ^ mix(np.uint64(1000 + n_round) * np.ones(1, np.uint64))) >> np.uint64(63)).astype(bool)
    near = doc[1:] == doc[:-1]
    joins = np.append(near & is_left[:-1] & ~is_left[1:], False)
    taken = np.concatenate(([False], joins[:-1]))
    # a lone left-class symbol must see its right neighbour, a lone right-class one its left neighbour
    next_low, next_high = np.append(np.where(near, low[1:], -_FAR), -_FAR), np.append(np.where(near, high[1:], _FAR), _FAR)
    prev_low, prev_high = np.concatenate(([-_FAR], np.where(near, low[:-1], -_FAR))), np.concatenate(([_FAR], np.where(near, high[:-1], _FAR)))
    seen_low, seen_high = np.where(is_left, next_low, prev_low), np.where(is_left, next_high, prev_high)
    new = name.copy()
    j = np.flatnonzero(joins)
    new[j] = mix(mix(name[j] + np.uint64(2 * n_round + 1)) + name[j + 1])
    keep = ~taken
    return {"name": new[keep], "doc": doc[keep], "low": np.minimum(low, seen_low)[keep], "high": np.maximum(high, seen_high)[keep]}


def word_hashes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxhash.xxh3_64_intdigest, words), np.uint64, len(words))


def anchors(x: np.ndarray, doc: np.ndarray, window: int = WINDOW, rounds: int = ROUNDS):
    """Anchors of the windows of word hashes x, whose documents are numbered by doc.

    Returns arrays (document, position, span, name, surroundings): the determining interval is
    [position, position + span]; equal names have equal intervals; equal surroundings have equal
    windows all around.
    """
    n = len(x)
    empty = np.zeros(0, np.int64)
    if n < window:
        return empty, empty, empty, empty.astype(np.uint64), empty.astype(np.uint64)
    position = np.arange(n, dtype=np.int64)
    sym = {"name": x, "doc": doc, "low": position, "high": position}
    levels = [sym]
    for r in range(rounds):
        sym = _pairs(_runs(sym, r), r)
        levels.append(sym)
    low, high = np.concatenate([s["low"] for s in levels[::-1]]), np.concatenate([s["high"] for s in levels[::-1]])
    name = np.concatenate([s["name"] for s in levels[::-1]])
    rank = np.concatenate([np.uint64(min(k, 3)) * np.uint64(1 << 62) + (mix(s["name"]) >> np.uint64(2)) for k, s in enumerate(levels[::-1])])
    begin = np.searchsorted(doc, doc)  # first word of each word's document
    stop = np.searchsorted(doc, doc, side="right")
    usable = (low >= MARGIN) & (high < n - MARGIN) & (high - low + 2 * MARGIN < window)
    low, high, name, rank = low[usable] - MARGIN, high[usable] + MARGIN, name[usable], rank[usable]
    # starts of the windows that hold the interval
    a, b = np.maximum(high - window + 1, begin[low]), np.minimum(low, stop[low] - window)
    usable = a <= b
    low, high, name, rank, a, b = low[usable], high[usable], name[usable], rank[usable], a[usable], b[usable]
    # least rank of each window: ranges are written as two powers of two, then handed down
    power = np.floor(np.log2(b - a + 1)).astype(np.int64)
    least = [np.full(n, ~np.uint64(0)) for _ in range(int(window).bit_length())]
    for k in range(len(least)):
        own = power == k
        np.minimum.at(least[k], a[own], rank[own])
        np.minimum.at(least[k], b[own] - (1 << k) + 1, rank[own])
    for k in range(len(least) - 1, 0, -1):
        half = 1 << (k - 1)
        np.minimum(least[k - 1], least[k], out=least[k - 1])
        np.minimum(least[k - 1][half:], least[k][:-half], out=least[k - 1][half:])
    chosen = least[0]
    best = np.where(chosen == ~np.uint64(0), np.uint64(0), chosen)
    tops = [best]
    for k in range(1, len(least)):
        half, prior = 1 << (k - 1), tops[-1]
        tops.append(np.append(np.maximum(prior[:-half], prior[half:]), prior[-half:]))
    table_, span = np.stack(tops), 1 << power
    is_anchor = np.maximum(table_[power, a], table_[power, b - span + 1]) == rank
    low, high, name = low[is_anchor], high[is_anchor], name[is_anchor]
    words = Intervals(mix(x))
    g = mix(words.of(low, high + 1) + mix(name + (high - low).astype(np.uint64)))
    left, right = np.maximum(high - window + 1, begin[low]), np.minimum(low + window, stop[low])
    c = mix(words.of(left, right) + mix(((low - left) * 64 + right - low).astype(np.uint64)))
    return doc[low], low - begin[low], high - low, g, c


def _anchor_rows(batches):
    for batch in batches:
        ids, keys = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1).to_numpy(zero_copy_only=False)
        texts = batch.column(2)
        for part in chunks(pc.coalesce(pc.binary_length(texts), 0).to_pylist(), BYTES_AT_ONCE):
            some = [(t or b"").split() for t in texts[part.start : part.stop].to_pylist()]
            doc = np.repeat(np.arange(part.start, part.stop), [len(w) for w in some])
            d, at, span, g, c = anchors(word_hashes([w for ws in some for w in ws]), doc)
            yield pa.RecordBatch.from_arrays([pa.array(ids[d], pa.int64()), pa.array(keys[d], pa.int32()), pa.array(g.view(np.int64)), pa.array(c.view(np.int64)), pa.array((at * 16 + span).astype(np.int32))], names=["doc_id", "key", "g", "c", "at"])


def _window_rows(batches):
    for batch in batches:
        out: dict[str, list] = {k: [] for k in ("doc_id", "key", "g", "first", "shift", "many", "hashes")}
        for doc_id, key, text, found in zip(*(c.to_pylist() for c in batch.columns)):
            x = word_hashes(zstandard.decompress(text).split())
            words = Intervals(mix(x))
            for f in found:
                low, high = f["at"] // 16, f["at"] // 16 + f["at"] % 16
                starts = np.arange(max(0, high - WINDOW + 1), min(low, len(x) - WINDOW) + 1)
                for k, v in (("doc_id", doc_id), ("key", key), ("g", f["g"]), ("first", int(starts[0])), ("shift", int(starts[0]) - low), ("many", f["many"]), ("hashes", words.of(starts, starts + WINDOW).view(np.int64))):
                    out[k].append(v)
        yield pa.RecordBatch.from_arrays([pa.array(out[k], t) for k, t in zip(out, (pa.int64(), pa.int32(), pa.int64(), pa.int32(), pa.int32(), pa.bool_(), pa.list_(pa.int64())))], names=list(out))


def _judge(group: pa.Table) -> pa.Table:
    """For each surrounding, the words under its windows that an earlier document has too."""
    group = group.combine_chunks()
    lists = group.column("hashes").chunk(0) if group.num_rows else pa.array([], pa.list_(pa.int64()))
    size = np.diff(lists.offsets.to_numpy())
    row = np.repeat(np.arange(len(size)), size)
    h = lists.flatten().to_numpy()
    k = np.arange(len(h)) - np.repeat(np.cumsum(size) - size, size)
    doc = group.column("doc_id").to_numpy()[row]
    g = group.column("g").to_numpy()[row]
    o = k + group.column("shift").to_numpy()[row]
    order = np.lexsort((doc, h, o, g))
    g, o, h, doc, row, k = g[order], o[order], h[order], doc[order], row[order], k[order]
    new = np.concatenate(([True], (g[1:] != g[:-1]) | (o[1:] != o[:-1]) | (h[1:] != h[:-1])))[: len(h)]
    least = doc[new][np.cumsum(new) - 1]
    hit = doc > least
    low, high = np.full(len(size), 1 << 30), np.full(len(size), -1)
    np.minimum.at(low, row[hit], k[hit])
    np.maximum.at(high, row[hit], k[hit])
    # all windows of a surrounding hold its anchor, so those that go leave no gap
    some = np.flatnonzero(high >= 0)
    first = group.column("first").to_numpy()[some]
    return pa.table({"doc_id": group.column("doc_id").take(pa.array(some)), "key": group.column("key").take(pa.array(some)), "a": pa.array((first + low[some]).astype(np.int32)), "b": pa.array((first + high[some] + WINDOW).astype(np.int32))})


def _pack_rows(batches):
    pack = zstandard.ZstdCompressor(level=3).compress
    for batch in batches:
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([None if t is None else pack(t) for t in batch.column(2).to_pylist()], pa.binary())], names=batch.schema.names)


def packed(keyed: DataFrame) -> DataFrame:
    """keyed with compressed texts, for exchanges that carry whole texts."""
    return keyed.mapInArrow(_pack_rows, "doc_id long, key int, text binary")


def _kept_rows(batches):
    for batch in batches:
        rows = []
        for doc_id, text, covers in zip(*(c.to_pylist() for c in batch.columns)):
            words = zstandard.decompress(text).split() if text else []
            if covers:
                gone = np.zeros(len(words) + 1, np.int64)
                a = np.maximum([c["a"] for c in covers], 0)
                b = np.minimum([c["b"] for c in covers], len(words))
                np.add.at(gone, a, 1)
                np.add.at(gone, b, -1)
                kept = [w for w, g in zip(words, np.cumsum(gone).tolist()) if not g]
            else:
                kept = words
            rows.append((doc_id, len(words), len(words) - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest()))
        cols = list(zip(*rows)) or [(), (), (), ()]
        yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int64(), pa.string()))], names=["doc_id", "n_words", "n_removed", "kept_sha256"])


def _keyed(docs: DataFrame) -> DataFrame:
    """doc_id, key, text (bytes): key tells rows of one id apart, and is 0 where ids are unique."""
    unique = docs.groupBy("doc_id").count().where("count > 1").isEmpty()
    return docs.select("doc_id", (F.lit(0) if unique else F.hash("text")).alias("key"), F.col("text").cast("binary").alias("text"))


def frequent_anchors(keyed: DataFrame) -> list[tuple[int, int]]:
    """Anchors met in about ``HOT`` x ``SAMPLE`` documents or more, and the slices each is dealt into.

    Counts come from one document in SAMPLE. At most ``MOST_HOT`` are named, the most frequent
    ones; the list only steers where rows go.
    """
    some = keyed.where(F.pmod(F.xxhash64("doc_id"), F.lit(SAMPLE)) == 0).mapInArrow(_anchor_rows, _ANCHOR)
    return [(r.g, -(-r["count"] // HOT)) for r in some.groupBy("g").count().where(F.col("count") >= HOT).orderBy(F.desc("count"), "g").limit(MOST_HOT).collect()]


def covered(keyed: DataFrame) -> DataFrame:
    """Word ranges to remove: (doc_id, key, covers array of (a, b)), b exclusive, b may pass the end."""
    keyed = keyed.where("doc_id is not null and text is not null")
    rows = keyed.mapInArrow(_anchor_rows, _ANCHOR)
    hot = keyed.sparkSession.createDataFrame(frequent_anchors(keyed), "g long, slices int")
    # a frequent anchor is dealt by document too: each slice settles what it can, and the few rows left meet below
    salted = rows.join(F.broadcast(hot), "g", "left").withColumn("hot", F.col("slices").isNotNull()).withColumn("salt", F.when(F.col("hot"), F.pmod(F.xxhash64("doc_id"), F.col("slices"))).otherwise(0))
    same, alike = Window.partitionBy("g", "salt"), Window.partitionBy("g", "salt", "c")
    tested = salted.withColumn("least", F.min("doc_id").over(same)).withColumn("most", F.max("doc_id").over(same)).where("hot or least < most").withColumn("first", F.min("doc_id").over(alike))
    # settled: the surroundings are those of an earlier document; open: an earlier one has others
    found = stored(tested.select("doc_id", "key", "g", "c", "at", "hot", (F.col("first") < F.col("doc_id")).alias("settled")), "repeat-found")
    warm = found.where("hot and not settled")
    low, high = F.floor(F.col("at") / 16).cast("int"), (F.floor(F.col("at") / 16) + F.pmod("at", F.lit(16))).cast("int")
    span = ("doc_id", "key", (high - WINDOW + 1).alias("a"), (low + WINDOW).alias("b"))
    whole = found.where("settled").select(*span)
    open_ = found.where("not hot and not settled").select("doc_id", "key", "g", "at", F.lit(False).alias("many"))
    if not warm.isEmpty():
        # of each different surrounding of a frequent anchor its first document is left to judge
        each = warm.groupBy("g", "c", "doc_id").agg(F.collect_list(F.struct("key", "at")).alias("places"))
        first = stored(each.groupBy("g", "c").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("most"), F.min_by("places", "doc_id").alias("places")), "repeat-first")
        whole = whole.unionByName(warm.join(first.where("least < most").select("g", "c", "least"), ["g", "c"]).where("doc_id > least").select(*span))
        differs = first.groupBy("g").agg(F.count("*").alias("ways")).where("ways > 1")  # of at most MOST_HOT anchors
        left = first.join(F.broadcast(differs), "g").select(F.col("least").alias("doc_id"), "g", F.explode("places").alias("p"), (F.col("ways") > MOST_WAYS).alias("many"))
        open_ = open_.unionByName(left.select("doc_id", "p.key", "g", "p.at", "many"))
    listed = open_.groupBy("doc_id", "key").agg(F.collect_list(F.struct("g", "at", "many")).alias("found"))
    schema = "doc_id long, key int, g long, first int, shift int, many boolean, hashes array<long>"
    windows = listed.join(packed(keyed), ["doc_id", "key"]).select("doc_id", "key", "text", "found").mapInArrow(_window_rows, schema)
    many = None
    if not warm.isEmpty() and not open_.where("many").isEmpty():
        windows = stored(windows, "repeat-windows")
        many, windows = windows.where("many"), windows.where("not many")
    tasks = int(keyed.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    tasks = max(tasks, open_.count() // ROWS_PER_TASK)
    single = windows.withColumn("task", F.pmod(F.xxhash64("g"), F.lit(tasks)).cast("int")).groupBy("task").applyInArrow(_judge, "doc_id long, key int, a int, b int")
    if many is not None:
        each = many.select("doc_id", "key", "g", "first", "shift", F.posexplode("hashes").alias("k", "h")).select("doc_id", "key", "g", (F.col("shift") + F.col("k")).alias("o"), "h", (F.col("first") + F.col("k")).alias("a"))
        least = each.groupBy("g", "o", "h").agg(F.min("doc_id").alias("least"), F.max("doc_id").alias("most")).where("least < most").drop("most")
        single = single.unionByName(each.join(least, ["g", "o", "h"]).where("doc_id > least").select("doc_id", "key", "a", (F.col("a") + WINDOW).alias("b")))
    return whole.unionByName(single).groupBy("doc_id", "key").agg(F.collect_set(F.struct("a", "b")).alias("covers"))


def deduplicated(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 for each row of docs.

    A word goes if a window of 13 words over it also starts in a document of smaller id. Null and
    empty texts have no words. Rows of one id don't remove each other's words; rows without an id
    neither remove nor lose words. An empty table gives no rows; extra columns are not looked at.
    """
    texts = _keyed(docs)
    return packed(texts).join(covered(texts), ["doc_id", "key"], "left").select("doc_id", "text", "covers").mapInArrow(_kept_rows, "doc_id long, n_words long, n_removed long, kept_sha256 string")


def op7_recompression_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return deduplicated(table(spark, sf_dir, "documents"))
