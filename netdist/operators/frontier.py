"""Set-oriented search for graphs that no worker holds: all queries advance together by joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from netdist.functions import bound
from netdist.operators.distances import cut
from netdist.sources.networks import RoadGraph

_INF = float("inf")


def search(g: RoadGraph, queries: DataFrame, attr: str, emb: DataFrame | None = None, mode: str = "symmetric") -> tuple[DataFrame, DataFrame]:
    """Costs of all queries, and the labels they settled.

    Returns (qid, s, t, cost, labels) and (qid, node_id, g, parent). A round joins open labels with
    arcs, keeps the least label of each query and node, drops those whose cost plus lower bound
    exceeds the query's best known cost, and keeps what improves. With vectors of a symmetric
    graph the best known cost starts at the least detour over a reference. Rounds end when no
    label is open, so the result doesn't depend on the order of expansion; missing vectors (a
    sparse embedding) give bound zero.
    """
    arcs = g.attr(attr).repartition("src").cache()
    q = queries.select("qid", "s", "t")
    if emb is not None:
        v = cut(emb.select("node_id", "fwd"))
        q = q.join(v.select(F.col("node_id").alias("s"), F.col("fwd").alias("fs")), "s", "left").join(v.select(F.col("node_id").alias("t"), F.col("fwd").alias("ft")), "t", "left")
        detour = F.array_min(F.zip_with("fs", "ft", lambda a, b: a + b)) if mode == "symmetric" else F.lit(None).cast("double")
        q = q.withColumn("upper", F.coalesce(detour, F.lit(_INF)))
    else:
        q = q.withColumn("upper", F.lit(_INF)).withColumn("ft", F.lit(None).cast("array<double>"))
    q = cut(q.select("qid", "s", "t", "ft", "upper"))
    settled = cut(q.select("qid", F.col("s").alias("node_id"), F.lit(0).cast("long").alias("g"), F.lit(None).cast("long").alias("parent"), F.lit(True).alias("open")))
    while not settled.where("open").isEmpty():
        reached = settled.select("qid", F.col("node_id").alias("t"), F.col("g").cast("double").alias("at"))
        best = q.join(reached, ["qid", "t"], "left").select("qid", "ft", F.least("upper", F.coalesce("at", "upper")).alias("most"))
        step = settled.where("open").join(arcs, F.col("node_id") == F.col("src")).groupBy("qid", "dst").agg(F.min(F.struct((F.col("g") + F.col("w")).cast("long").alias("g"), F.col("node_id").alias("parent"))).alias("m"))
        step = step.select("qid", F.col("dst").alias("node_id"), "m").join(best, "qid")
        if emb is not None:
            step = step.join(v, "node_id", "left").withColumn("h", bound.sparse(F.col("fwd"), F.col("ft"), mode))
        else:
            step = step.withColumn("h", F.lit(0.0))
        # old and new labels meet in one aggregation, so a round is one job and one written table
        fresh = step.where(F.col("m.g") + F.col("h") <= F.col("most")).select("qid", "node_id", "m", F.lit(None).cast("long").alias("had"))
        both = settled.select("qid", "node_id", F.struct("g", "parent").alias("m"), F.col("g").alias("had")).unionByName(fresh)
        merged = both.groupBy("qid", "node_id").agg(F.min("m").alias("m"), F.max("had").alias("had"))
        settled = cut(merged.select("qid", "node_id", "m.g", "m.parent", (F.col("had").isNull() | (F.col("m.g") < F.col("had"))).alias("open")))
    arcs.unpersist()
    settled = settled.drop("open")
    goal = settled.select("qid", F.col("node_id").alias("t"), F.col("g").alias("cost"))
    labels = settled.groupBy("qid").agg(F.count("*").alias("labels"))
    return queries.select("qid", "s", "t").join(goal, ["qid", "t"], "left").join(labels, "qid").select("qid", "s", "t", "cost", "labels"), settled


def unwind(settled: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, path) from parent labels, one join for each step back from the targets."""
    tip = queries.select("qid", F.col("t").alias("at"), F.array("t").alias("path"))
    parents = settled.select("qid", F.col("node_id").alias("at"), "parent")
    done = None
    while True:
        back = cut(tip.join(parents, ["qid", "at"]))
        ready = back.where("parent is null").select("qid", "path")
        done = ready if done is None else done.unionByName(ready)
        tip = back.where("parent is not null").select("qid", F.col("parent").alias("at"), F.concat(F.array("parent"), "path").alias("path"))
        if tip.isEmpty():
            return done
