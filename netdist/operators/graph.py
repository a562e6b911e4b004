"""Checks and simple measures of a network."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from netdist.sources.networks import RoadGraph


def validate(g: RoadGraph, attr: str) -> DataFrame:
    """One row for each rule and the number of arcs that break it; all zero in a sound network."""
    arcs = g.attr(attr)
    ids = g.nodes.select("node_id")
    bad = {
        "not_positive": arcs.where(~(F.col("w") > 0)),
        "null_weight": arcs.where("w is null"),
        "repeated": arcs.groupBy("src", "dst").count().where("count > 1"),
        "dangling": arcs.join(ids, F.col("src") == F.col("node_id"), "left_anti").unionByName(arcs.join(ids, F.col("dst") == F.col("node_id"), "left_anti")),
        "one_way": arcs.join(arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"), ["src", "dst", "w"], "left_anti"),
    }
    out = None
    for rule, rows in bad.items():
        one = rows.agg(F.count("*").alias("arcs")).select(F.lit(rule).alias("rule"), "arcs")
        out = one if out is None else out.unionByName(one)
    return out


def is_symmetric(g: RoadGraph, attr: str) -> bool:
    arcs = g.attr(attr)
    return arcs.join(arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"), ["src", "dst", "w"], "left_anti").isEmpty()


def degrees(g: RoadGraph) -> DataFrame:
    """Distinct neighbours of each node, whatever the arcs' direction; 0 for lone nodes."""
    e = g.edges.select("src", "dst")
    near = e.unionByName(e.select(F.col("dst").alias("src"), F.col("src").alias("dst"))).where("src <> dst").distinct().groupBy("src").agg(F.count("*").alias("degree"))
    return g.nodes.join(near, F.col("node_id") == F.col("src"), "left").select("node_id", F.coalesce("degree", F.lit(0)).cast("long").alias("degree"))


def inadmissible_arcs(g: RoadGraph, attr: str) -> DataFrame:
    """Arcs that cost less than the straight line between their ends: Euclid is no bound there."""
    p = g.nodes.select("node_id", "x", "y")
    ends = g.attr(attr).join(p.select(F.col("node_id").alias("src"), F.col("x").alias("x1"), F.col("y").alias("y1")), "src").join(p.select(F.col("node_id").alias("dst"), F.col("x").alias("x2"), F.col("y").alias("y2")), "dst")
    return ends.where(F.col("w") < F.hypot(F.col("x1") - F.col("x2"), F.col("y1") - F.col("y2"))).select("src", "dst", "w")


def bare(g: RoadGraph, embedded: DataFrame, attr: str) -> DataFrame:
    """Arcs with neither end embedded."""
    s = embedded.select(F.col("node_id").alias("_n"))
    return g.attr(attr).join(s, F.col("src") == F.col("_n"), "left_anti").join(s, F.col("dst") == F.col("_n"), "left_anti")
