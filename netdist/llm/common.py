"""Shared plumbing of the training-data operators: table access, stored intermediates, components.

Intermediates are Parquet folders below ``spark.checkpoint.dir`` (a folder that every executor
shares), so a lost executor costs a re-read, never a recomputation of a random draw.
"""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession, functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder named by spark.checkpoint.dir; a temporary one where none is set and Spark runs in one process (tests)."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not named:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        named = "file://" + os.path.join(tempfile.gettempdir(), "checkpoints")
        spark.sparkContext.setCheckpointDir(named)
    elif not spark.sparkContext.getCheckpointDir():
        spark.sparkContext.setCheckpointDir(named)
    return named


def stored(df: DataFrame, tag: str) -> DataFrame:
    """df written once as Parquet in the shared folder and read back: lineage ends here."""
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/netdist/{spark.sparkContext.applicationId}/{tag}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def spread(df: DataFrame, *columns: str) -> DataFrame:
    """df itself where its scan already has a task per core, else dealt evenly.

    A table of one row group is read by one task however large it is; dealing its rows costs one
    shuffle of the named columns and keeps every core busy.
    """
    spark = df.sparkSession
    picked = df.select(*columns) if columns else df
    want = int(spark.conf.get("spark.sql.shuffle.partitions"))
    return picked.repartition(max(want, spark.sparkContext.defaultParallelism))


#: A node of more edges than this, and than a share of 1 / MOST_HUBS of all, is a hub.
HUB_EDGES, MOST_HUBS = 256, 20_000


def _with_least(pairs: DataFrame, n_pairs: int) -> DataFrame:
    """Rows (u, v) of pairs with m, the least v of their u.

    The few minima of hubs are broadcast, so a node that holds a third of all edges never comes
    together in one task: as each edge counts once at its u, fewer than MOST_HUBS nodes are hubs.
    """
    sizes = pairs.groupBy("u").agg(F.min("v").alias("m"), F.count("*").alias("n"))
    hub = F.col("n") > max(HUB_EDGES, n_pairs // MOST_HUBS)
    dealt = pairs.join(F.broadcast(sizes.where(hub).select("u", "m")), "u", "left")
    few = dealt.where("m is null").drop("m").join(sizes.where(~hub).select("u", "m"), "u")
    return dealt.where("m is not null").unionByName(few)


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """Connected components of undirected edges (a LONG, b LONG) as rows (node, component).

    component is the smallest node id reachable. Alternating star contraction: every round links
    each node's larger neighbours, then its smaller ones, to the least id seen. The number of
    rounds is logarithmic in practice; minima are pre-aggregated, those of hubs broadcast, and the
    state is stored each round. Isolated nodes don't appear. An empty input gives no rows.
    """
    pairs = stored(edges.where("a <> b").select(F.greatest("a", "b").alias("hi"), F.least("a", "b").alias("lo")).distinct(), "edges")
    if pairs.isEmpty():
        return pairs.select(F.col("hi").alias("node"), F.col("lo").alias("component"))
    for _ in range(most_rounds):
        n_pairs = pairs.count()
        both = pairs.select(F.col("hi").alias("u"), F.col("lo").alias("v")).unionByName(pairs.select(F.col("lo").alias("u"), F.col("hi").alias("v")))
        large = _with_least(both, 2 * n_pairs).where("v > u").select(F.col("v").alias("u"), F.least("u", "m").alias("v")).distinct()
        small = _with_least(large, n_pairs)
        after = stored(small.select(F.when(F.col("v") == F.col("m"), F.col("u")).otherwise(F.col("v")).alias("hi"), F.col("m").alias("lo")).distinct(), "edges")
        moved = after.join(pairs, ["hi", "lo"], "left_anti").isEmpty() and pairs.join(after, ["hi", "lo"], "left_anti").isEmpty()
        pairs = after
        if moved:
            return pairs.select(F.col("hi").alias("node"), F.col("lo").alias("component"))
    raise RuntimeError(f"components did not settle in {most_rounds} rounds")
