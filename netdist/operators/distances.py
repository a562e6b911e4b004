"""Exact distances: by a broadcast graph, by rounds of joins, and all pairs."""

from __future__ import annotations

import os
import tempfile
import uuid

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, functions as F

from netdist.plans.executor import Csr, csr, dealt, fanned, local_rows, reach
from netdist.sources.networks import RoadGraph

#: Rounds after which the lineage of the wave executor is cut.
CUT_EVERY = 8


def distances(g: RoadGraph, sources: DataFrame, attr: str, direction: str = "from", graph: Csr | None = None) -> DataFrame:
    """(s, node_id, d): cost from s to each node it reaches, or with direction ``to`` to s from each.

    sources: column s. One Dijkstra for each source, spread over tasks; the graph is broadcast
    after its size is checked. Unreachable nodes have no row.
    """

    shared = (graph or csr(g, attr)).sent(g.nodes.sparkSession)

    def run(frames):
        c = shared.value
        for f in frames:
            for s in f["s"].tolist():  # a frame for each source: one reaches as many rows as the graph has nodes
                d = c.costs(c.at(s), direction)
                at = np.flatnonzero(np.isfinite(d))
                for part in np.array_split(at, -(-len(at) // 100_000)):
                    yield pd.DataFrame({"s": np.full(len(part), s, np.int64), "node_id": c.ids[part], "d": d[part].astype(np.int64)})

    return fanned(dealt(sources.select("s"), "s").mapInPandas(run, "s long, node_id long, d long"))


def waves(g: RoadGraph, sources: DataFrame, attr: str, direction: str = "from", limit: float | None = None) -> DataFrame:
    """The same by rounds of joins, for graphs that no worker holds.

    Where nodes have positions a round carries labels through whole cells of the graph, so rounds
    follow cells. Without positions each round relaxes the arcs of the labels that just improved;
    arcs are repartitioned once by their tail and stay so. limit bounds the cost. Rounds end when
    nothing improves.
    """
    if "x" in g.nodes.columns:
        from netdist.operators import blocks

        return blocks.distances(g, sources, attr, direction, limit)
    arcs = (g if direction == "from" else g.reverse()).attr(attr).repartition("src").cache()
    settled = cut(sources.select("s", F.col("s").alias("node_id"), F.lit(0).cast("long").alias("d")))
    open_, rounds = settled, 0
    while not open_.isEmpty():
        step = open_.join(arcs, F.col("node_id") == F.col("src")).groupBy("s", F.col("dst").alias("node_id")).agg(F.min(F.col("d") + F.col("w")).cast("long").alias("e"))
        if limit is not None:
            step = step.where(F.col("e") <= limit)
        better = cut(step.join(settled, ["s", "node_id"], "left").where(F.col("d").isNull() | (F.col("e") < F.col("d"))).select("s", "node_id", F.col("e").alias("d")))
        settled = settled.join(better.select("s", "node_id"), ["s", "node_id"], "left_anti").unionByName(better)
        rounds += 1
        if rounds % CUT_EVERY == 0:
            settled = cut(settled)
        open_ = better
    arcs.unpersist()
    return cut(settled)


def shared_dir(spark) -> str:
    """The folder named by spark.checkpoint.dir; a temporary one where none is set and Spark runs in one process (tests)."""
    if not spark.sparkContext.getCheckpointDir():
        named = spark.conf.get("spark.checkpoint.dir", None)
        if not named and not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        spark.sparkContext.setCheckpointDir(named or "file://" + os.path.join(tempfile.gettempdir(), "checkpoints"))
    return spark.sparkContext.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """df written below the checkpoint folder and read again.

    Unlike a checkpoint it drops the constraints that Catalyst derives from a plan. Loops over
    checkpoints became slower with each round (a join of nine rows took 16 s); these did not.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/rounds/{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def floyd(g: RoadGraph, attr: str, most: int = 2_000) -> DataFrame:
    """All-pairs distances: up to ``most`` nodes by the cubic recurrence in one task, beyond by a search from every node."""
    if g.nodes.count() > most:
        return distances(g, g.nodes.select(F.col("node_id").alias("s")), attr)
    arcs = g.attr(attr).select(F.lit(0).alias("one"), "src", "dst", "w").unionByName(g.nodes.select(F.lit(0).alias("one"), F.col("node_id").alias("src"), F.col("node_id").alias("dst"), F.lit(0).cast("long").alias("w")))

    def close(frame: pd.DataFrame) -> pd.DataFrame:
        ids = np.unique(frame[["src", "dst"]].to_numpy())
        d = np.full((len(ids), len(ids)), np.inf)
        np.minimum.at(d, (np.searchsorted(ids, frame["src"]), np.searchsorted(ids, frame["dst"])), frame["w"].to_numpy(float))
        for k in range(len(ids)):
            np.minimum(d, d[:, k : k + 1] + d[k : k + 1, :], out=d)
        i, j = np.nonzero(np.isfinite(d))
        return pd.DataFrame({"s": ids[i], "node_id": ids[j], "d": d[i, j].astype(np.int64)})

    return arcs.groupBy("one").applyInPandas(close, "s long, node_id long, d long")


def component_labels(g: RoadGraph) -> DataFrame:
    """node_id and the least id it is connected with, whatever the arcs' direction (min-label rounds)."""
    e = g.edges.select("src", "dst")
    both = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).distinct().cache()
    labels = cut(g.nodes.select("node_id", F.col("node_id").alias("label")))
    while True:
        near = both.join(labels, F.col("src") == F.col("node_id")).groupBy("dst").agg(F.min("label").alias("m"))
        step = labels.join(near, F.col("node_id") == F.col("dst"), "left").select("node_id", F.least("label", F.coalesce("m", "label")).alias("next"), "label")
        # jump: a label's own label is at least as good
        after = cut(step.join(step.select(F.col("node_id").alias("j"), F.col("next").alias("jump")), F.col("next") == F.col("j")).select("node_id", F.least("next", "jump").alias("label"), F.col("label").alias("old")))
        labels = after.select("node_id", "label")
        if after.where("label <> old").isEmpty():
            both.unpersist()
            return labels


def tree_stats(g: RoadGraph, sources: DataFrame, attr: str) -> DataFrame:
    """Of each source's shortest-path tree: leaves, and the mean number of hops from root to leaf."""

    def run(c: Csr, rows):
        out = []
        for r in rows:
            d = reach(c.out, c.at(r["s"]))
            hops, inner = {}, set()
            for v in sorted(d, key=lambda v: (d[v], v)):
                up = min(((d[u], int(c.ids[u]), u) for u, w in c.back[v] if u in d and d[u] + w == d[v]), default=None)
                hops[v] = hops[up[2]] + 1 if up else 0
                if up:
                    inner.add(up[2])
            leaves = [hops[v] for v in d if v not in inner]
            out.append((r["s"], len(leaves), float(sum(leaves)) / len(leaves)))
        return out

    return local_rows(sources.select("s"), csr(g, attr), run, "s long, leaves long, mean_hops double")
