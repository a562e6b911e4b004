"""Uniform sharding by a hypergeometric communication matrix (law ``rows``).

Rows sit in logical source parts (a hash of the row, so a recomputed task sees the same part).
One count per part fixes the row sums; the shard sizes, at most one apart, fix the column sums;
a matrix with those margins is drawn exactly from the multivariate hypergeometric law. Each part
permutes its rows by a seeded hash and deals them by its matrix row, and each shard permutes what
it gets by a second hash. Together that is a uniform shuffle with exact sizes.

Only the part counts (at most ``MOST_PARTS``) reach the driver and only the matrix, of at most
``MOST_PARTS`` x shards counts, is sent back. Ranks in a shard come from ranges of the second
hash, so no task sorts a whole shard.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from netdist.llm.common import table

MOST_PARTS = 4096
ROWS_PER_PART = 20_000


def communication_matrix(rows: list[int], sizes: list[int], seed: int) -> np.ndarray:
    """One draw of part-to-shard counts with row sums ``rows`` and column sums ``sizes``."""
    rng, left = np.random.default_rng(seed), np.array(sizes, dtype=np.int64)
    out = np.zeros((len(rows), len(sizes)), dtype=np.int64)
    for i, n in enumerate(rows):
        # a chain of univariate draws: exact for totals beyond the multivariate sampler's limit
        rest, total = int(n), int(left.sum())
        for j, size in enumerate(left):
            if not rest:
                break
            others = total - int(size)
            take = rest if not others else _draw(rng, int(size), others, rest)
            out[i, j], rest, total = take, rest - take, others
        left -= out[i]
    return out


def _draw(rng: np.random.Generator, good: int, bad: int, n: int) -> int:
    """Hypergeometric draw; the library's routine takes populations below 10**9."""
    return int(rng.hypergeometric(good, bad, n)) if good + bad < 10**9 else _binary(rng, good, bad, n)


def _binary(rng: np.random.Generator, good: int, bad: int, n: int) -> int:
    """Draw for large populations by inversion around the mode."""
    from math import exp, lgamma

    low, high = max(0, n - bad), min(n, good)
    if low == high:
        return low

    def weight(k: int) -> float:
        ln = lambda a, b: lgamma(a + 1) - lgamma(b + 1) - lgamma(a - b + 1)
        return ln(good, k) + ln(bad, n - k) - ln(good + bad, n)

    mode = min(high, max(low, (n + 1) * (good + 1) // (good + bad + 2)))
    u, p = rng.random(), exp(weight(mode))
    u -= p
    up, down, pu, pd = mode, mode, p, p
    while u > 0 and (up < high or down > low):
        if up < high:
            pu *= (good - up) * (n - up) / ((up + 1) * (bad - n + up + 1))
            up += 1
            u -= pu
            if u <= 0:
                return up
        if down > low:
            pd *= down * (bad - n + down) / ((good - down + 1) * (n - down + 1))
            down -= 1
            u -= pd
            if u <= 0:
                return down
    return mode


def shuffle_to_shards(docs: DataFrame, shards: int = 24, seed: int = 42) -> DataFrame:
    """Deals all rows into ``shards`` shards whose counts are at most one apart.

    Returns doc_id, size, text_crc32, law, shard, slot, grown_shard. Null text counts as empty
    (size 8, CRC 0). Repeated rows are dealt one by one; a null doc_id is a value like any other.
    Empty input gives no rows. Extra columns of the input are not looked at.
    """
    octets = F.encode(F.coalesce("text", F.lit("")), "UTF-8")
    rows = docs.select("doc_id", (F.octet_length(octets) + 8).cast("long").alias("size"), F.crc32(octets).alias("text_crc32"))
    total = docs.count()
    parts = max(1, min(MOST_PARTS, -(-total // ROWS_PER_PART)))
    id_hash = lambda salt: F.xxhash64(F.lit(f"{seed}:{salt}"), F.coalesce("doc_id", F.lit(-1)))
    rows = rows.withColumn("part", F.pmod(id_hash("part"), F.lit(parts)).cast("int"))
    held = dict(docs.select(F.pmod(id_hash("part"), F.lit(parts)).cast("int").alias("part")).groupBy("part").count().collect())
    counts = [held.get(i, 0) for i in range(parts)]
    sizes = [total // shards + (j < total % shards) for j in range(shards)]
    ends = np.cumsum(communication_matrix(counts, sizes, seed), axis=1)
    # ranges of the second hash: a shard of n rows is ranked in pieces of about ROWS_PER_PART
    pieces = max(1, min(MOST_PARTS, -(-max(sizes) // ROWS_PER_PART)))
    deal = docs.sparkSession.createDataFrame([(i, [int(x) for x in r]) for i, r in enumerate(ends)], "part int, ends array<long>")

    within = Window.partitionBy("part").orderBy(id_hash("source"), "doc_id", "text_crc32")
    dealt = (
        rows.withColumn("rank", F.row_number().over(within))
        .join(F.broadcast(deal), "part")
        .withColumn("shard", F.size(F.filter("ends", lambda e: e < F.col("rank"))).cast("int"))
        .withColumn("order", F.xxhash64(F.lit(f"{seed}:target"), F.coalesce("doc_id", F.lit(-1)), "rank", "part"))
        .withColumn("piece", F.pmod(F.shiftright("order", 20), F.lit(pieces)).cast("int"))
        .drop("ends")
    )
    if pieces == 1:
        slots = dealt.withColumn("slot", (F.row_number().over(Window.partitionBy("shard").orderBy("order", "doc_id", "rank")) - 1).cast("long"))
    else:
        local = Window.partitionBy("shard", "piece").orderBy("order", "doc_id", "rank")
        before = Window.partitionBy("shard").orderBy("piece").rowsBetween(Window.unboundedPreceding, -1)
        starts = dealt.groupBy("shard", "piece").count().withColumn("start", F.coalesce(F.sum("count").over(before), F.lit(0))).drop("count")
        slots = dealt.join(F.broadcast(starts), ["shard", "piece"]).withColumn("slot", (F.row_number().over(local) - 1 + F.col("start")).cast("long"))
    return slots.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))


def op8_hypergeometric_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return shuffle_to_shards(table(spark, sf_dir, "documents"), shards=24)
