"""SimHash near-duplicates with a Gray-order hierarchical index.

Fingerprints that differ in at most ``BITS`` = 2 of 64 bits agree on one of three bit blocks, so
each distinct fingerprint goes to three buckets, one for each block's value. A bucket's
fingerprints are sorted by Gray rank, which puts near ones together, and a tree is laid over them:
an upper node holds the bits that all below it share, a lower node the bits it adds. Pairs of
nodes are followed from the top; their differences on shared bits add up on the way down, and a
pair of groups whose sum is over the limit is dropped with all its members. All buckets of a task
go through one vectorised traversal.

Copies are folded before anything is linked; a bucket hands on a spanning forest, not its pairs;
a bucket beyond ``MOST_IN_BUCKET`` is split by blocks of its remaining bits, which loses nothing.
"""

from __future__ import annotations

from itertools import repeat

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, functions as F

from netdist.llm.common import components, stored, table

BITS, SHINGLE, SEED = 2, 3, 42
FANOUT = 8
MOST_IN_BUCKET = 50_000
ROWS_PER_TASK = 60_000
#: Node pairs looked at together: bounds the memory of a traversal.
CHUNK = 200_000
#: (shift, width) of the three blocks.
BLOCKS = ((0, 22), (22, 21), (43, 21))


def fingerprint(text: bytes | None) -> int:
    words = (text or b"").lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    h = xxhash.xxh64_intdigest
    if len(words) < SHINGLE:
        return h(joined, SEED)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    starts = np.concatenate(([0], ends[: 1 - SHINGLE] + 1))[: len(words) - SHINGLE + 1].tolist()
    pieces = [joined[a:b] for a, b in zip(starts, ends[SHINGLE - 1 :].tolist())]
    hashes = np.fromiter(map(h, pieces, repeat(SEED)), np.uint64, len(pieces))
    ones = np.zeros(64, np.int64)
    for k in range(0, len(hashes), 8192):
        ones += np.unpackbits(hashes[k : k + 8192].astype("<u8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def _fingerprints(batches):
    for batch in batches:
        fp = np.array([fingerprint(t) for t in batch.column(1).to_pylist()], dtype=np.uint64).view(np.int64)
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fp)], names=["doc_id", "fp"])


def gray_rank(fp: np.ndarray) -> np.ndarray:
    """Position of each word in the reflected Gray sequence."""
    rank = fp.copy()
    for s in (1, 2, 4, 8, 16, 32):
        rank ^= rank >> np.uint64(s)
    return rank


class GrayIndex:
    """Trees over the groups of a sorted array of fingerprints; group: non-decreasing group numbers."""

    def __init__(self, fp: np.ndarray, group: np.ndarray, fanout: int = FANOUT):
        self.levels = []
        pattern, mask = fp, np.full(len(fp), ~np.uint64(0))
        first = np.arange(len(fp))
        count = np.ones(len(fp), np.int64)
        while True:
            self.levels.append((pattern, mask, first, count))
            starts = np.flatnonzero(np.concatenate(([True], group[1:] != group[:-1])))
            if len(starts) == len(group):
                break
            inner = np.arange(len(group)) - np.repeat(starts, np.diff(np.append(starts, len(group))))
            first = np.flatnonzero(inner % fanout == 0)
            count = np.diff(np.append(first, len(group)))
            agree = ~(np.bitwise_or.reduceat(pattern, first) ^ np.bitwise_and.reduceat(pattern, first))
            mask = np.bitwise_and.reduceat(mask, first) & agree
            pattern, group = pattern[first] & mask, group[first]

    def near_pairs(self, most: int):
        """Yields arrays (i, j), i < j, of positions whose fingerprints differ in at most ``most`` bits."""
        top = len(self.levels) - 1
        nodes = np.arange(len(self.levels[top][0]))
        work = [(top, nodes, nodes, np.zeros(len(nodes), np.uint8))]
        while work:
            level, a, b, apart = work.pop()
            if len(a) > CHUNK:
                work += [(level, a[k : k + CHUNK], b[k : k + CHUNK], apart[k : k + CHUNK]) for k in range(0, len(a), CHUNK)]
                continue
            if level == 0:
                if (keep := a != b).any():
                    yield a[keep], b[keep]
                continue
            _, mask, first, count = self.levels[level]
            pattern, lower, _, _ = self.levels[level - 1]
            na, nb = count[a], count[b]
            n = na * nb
            at = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
            wide = np.repeat(nb, n)
            x = np.repeat(first[a], n) + at // wide
            y = np.repeat(first[b], n) + at % wide
            known = np.repeat(mask[a] & mask[b], n)
            # bits that these nodes fix and their parents did not
            fresh = lower[x] & lower[y] & ~known
            now = np.repeat(apart, n) + np.bitwise_count((pattern[x] ^ pattern[y]) & fresh)
            keep = (now <= most) & (x <= y)
            if keep.any():
                work.append((level - 1, x[keep], y[keep], now[keep]))


def forest(n: int, pairs) -> np.ndarray:
    """Least position reachable from each position, given pairs in chunks."""
    root = np.arange(n)
    for a, b in pairs:
        while True:
            ra, rb = root[a], root[b]
            open_ = ra != rb
            if not open_.any():
                break
            a, b, ra, rb = a[open_], b[open_], ra[open_], rb[open_]
            np.minimum.at(root, np.maximum(ra, rb), np.minimum(ra, rb))
            while (root != root[root]).any():
                root = root[root]
    return root


def _link(group: pa.Table) -> pa.Table:
    key = group.column("key").to_numpy()
    rep = group.column("rep").to_numpy()
    fp = group.column("fp").to_numpy().view(np.uint64)
    _, key = np.unique(np.stack([key, group.column("block").to_numpy().astype(np.int64)], axis=1), axis=0, return_inverse=True)
    key = key.reshape(-1)
    many = np.bincount(key)[key] > 1
    key, rep, fp = key[many], rep[many], fp[many]
    if not len(key):
        return pa.table({"a": pa.array([], pa.int64()), "b": pa.array([], pa.int64())})
    order = np.lexsort((gray_rank(fp), key))
    key, rep, fp = key[order], rep[order], fp[order]
    root = forest(len(fp), GrayIndex(fp, key).near_pairs(BITS))
    child = np.flatnonzero(root != np.arange(len(root)))
    return pa.table({"a": rep[child], "b": rep[root[child]]})


def links(classes: DataFrame) -> DataFrame:
    """Edges (a, b) between representatives that span all classes (fp, rep) linked within BITS bits."""
    spark = classes.sparkSession
    bits = lambda shift, width: F.shiftrightunsigned("fp", shift).bitwiseAND(F.lit((1 << width) - 1))
    rows = classes.select("fp", "rep", F.explode(F.array(*(F.struct(F.lit(i).alias("block"), bits(s, w).alias("key")) for i, (s, w) in enumerate(BLOCKS)))).alias("k")).select("fp", "rep", "k.*")
    sizes = rows.groupBy("block", "key").agg(F.count("*").alias("n")).where("n > 1")
    hot = stored(sizes.where(F.col("n") > MOST_IN_BUCKET), "simhash-hot")
    shared = rows.join(sizes.where(F.col("n") <= MOST_IN_BUCKET).select("block", "key"), ["block", "key"], "left_semi")
    if not hot.isEmpty():
        # members agree on one block already: the other bits fall into three parts, one of which agrees too
        def parts(i: int, shift: int, width: int):
            rest = [p for p in range(64) if not shift <= p < shift + width]
            for k in range(3):
                chosen = rest[k * len(rest) // 3 : (k + 1) * len(rest) // 3]
                m = sum(1 << p for p in chosen)
                m -= (1 << 64) * (m >> 63)
                yield F.struct(F.lit(3 + 3 * i + k).alias("block"), F.xxhash64("key", F.col("fp").bitwiseAND(F.lit(m))).alias("key"))

        split = F.when(F.col("block") == 0, F.array(*parts(0, *BLOCKS[0]))).when(F.col("block") == 1, F.array(*parts(1, *BLOCKS[1]))).otherwise(F.array(*parts(2, *BLOCKS[2])))
        finer = rows.join(hot.select("block", "key"), ["block", "key"], "left_semi").select("fp", "rep", F.explode(split).alias("k")).select("k.*", "fp", "rep")
        shared = shared.unionByName(finer)
    shared = stored(shared, "simhash-buckets")
    tasks = max(int(spark.conf.get("spark.sql.shuffle.partitions")), shared.count() // ROWS_PER_TASK)
    dealt = shared.withColumn("task", F.pmod(F.xxhash64("block", "key"), F.lit(tasks)).cast("int"))
    return dealt.groupBy("task").applyInArrow(_link, "a long, b long")


def near_duplicates(docs: DataFrame) -> DataFrame:
    """doc_id, fingerprint (16 hex digits), component_id for each row of docs.

    Null and wordless texts have fingerprint zero, which links like any other; repeated rows fall
    in one class; an empty table gives no rows; extra columns are not looked at.
    """
    prints = stored(docs.select("doc_id", F.col("text").cast("binary").alias("text")).mapInArrow(_fingerprints, "doc_id long, fp long"), "simhash-prints")
    classes = stored(prints.groupBy("fp").agg(F.min("doc_id").alias("rep")), "simhash-classes")
    labels = components(links(classes))
    final = classes.join(labels, F.col("rep") == F.col("node"), "left").select("fp", F.coalesce("component", "rep").alias("component_id"))
    return prints.join(final, "fp").select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")


def keep_first(docs: DataFrame) -> DataFrame:
    """docs with exactly one row of each near-duplicate group: the one of least doc_id, columns as they are.

    Rows without an id come after those with one; among rows of one id the least row hash is kept,
    and of wholly equal rows one. Groups are linked by fingerprint, so ids need not be unique.
    """
    whole = F.xxhash64(*docs.columns).alias("_row")
    prints = stored(docs.select(F.struct("doc_id", whole).alias("id"), F.col("text").cast("binary").alias("text")).mapInArrow(_fingerprints, "doc_id struct<doc_id:long,_row:long>, fp long").select("doc_id.*", "fp"), "simhash-prints")
    classes = stored(prints.select("fp", F.col("fp").alias("rep")).distinct(), "simhash-classes")
    labels = components(links(classes))
    rows = prints.groupBy("fp", "doc_id", "_row").agg(F.count("*").alias("n")).join(labels, F.col("fp") == F.col("node"), "left")
    first = rows.groupBy(F.coalesce("component", "fp").alias("group")).agg(F.min(F.struct(F.isnull("doc_id").alias("no_id"), "doc_id", "_row", "n")).alias("first"))
    first = stored(first.select(F.col("first.doc_id").alias("_first"), F.col("first._row").alias("_first_row"), "first.n"), "simhash-first")
    mark = max(docs.columns, key=len) + "_row"  # longer than any name of docs, so it clashes with none
    marked = docs.withColumn(mark, whole)
    chosen = lambda some: marked.join(some, marked["doc_id"].eqNullSafe(some["_first"]) & (marked[mark] == some["_first_row"]), "left_semi")
    out, repeated = chosen(first.where("n = 1")), first.where("n > 1")
    if not repeated.isEmpty():
        out = out.unionByName(chosen(repeated).dropDuplicates(["doc_id", mark]))
    return out.drop(mark)


def op2_simhash_gray_index(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"))
