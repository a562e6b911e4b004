"""Building, restricting and narrowing embeddings."""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from netdist.operators import blocks
from netdist.operators.distances import distances, waves
from netdist.plans.executor import Csr, fanned
from netdist.sources.networks import RoadGraph


def long_form(g: RoadGraph, refs: DataFrame, attr: str, direction: str = "to", executor: str = "local", batch: int | None = None, graph: Csr | None = None) -> DataFrame:
    """(node_id, ref_ix, d): cost from each node to each reference (``to``) or back (``from``).

    graph: the arcs in memory where the caller has them (executor ``local``). batch: references handled at a time, which bounds the state when only few nodes keep vectors.
    """
    build = {"local": distances, "waves": waves, "frontier": waves, "blocks": blocks.distances}[executor]
    more = {} if graph is None else {"graph": graph}
    parts = [refs] if not batch else [refs.where(F.floor(F.col("ref_ix") / batch) == i) for i in range(-(-refs.count() // batch))]
    out = None
    for part in parts:
        d = build(g, part.select(F.col("node_id").alias("s")), attr, direction, **more).join(F.broadcast(part.select("ref_ix", F.col("node_id").alias("s"))), "s").select("node_id", "ref_ix", "d")
        out = d if out is None else out.unionByName(d)
    return fanned(out)


def vectors(long: DataFrame, k: int, name: str = "fwd") -> DataFrame:
    """One array of k distances for each node; null where a reference is out of reach."""
    by = long.groupBy("node_id").agg(F.map_from_entries(F.collect_list(F.struct("ref_ix", "d"))).alias("m"))
    return by.select("node_id", F.transform(F.sequence(F.lit(0), F.lit(k - 1)), lambda i: F.col("m")[i].cast("double")).alias(name))


def build(g: RoadGraph, refs: DataFrame, attr: str, mode: str = "symmetric", executor: str = "local", unsafe: bool = False) -> DataFrame:
    """(node_id, attr, fwd[, bwd]). ``symmetric`` is refused for directed graphs unless unsafe."""
    if mode == "symmetric" and not g.symmetric and not unsafe:
        raise ValueError("absolute differences are no bound on a directed graph: use to_ref or two_sided")
    k = refs.count()
    if not k:
        raise ValueError("an embedding needs a reference node")
    fwd = vectors(long_form(g, refs, attr, "to", executor), k)
    if mode == "two_sided":
        fwd = fwd.join(vectors(long_form(g, refs, attr, "from", executor), k, "bwd"), "node_id", "full")
    return fwd.withColumn("attr", F.lit(attr))


def build_all(g: RoadGraph, refs: DataFrame, attrs: list[str], mode: str = "symmetric") -> DataFrame:
    out = build(g, refs, attrs[0], mode)
    for a in attrs[1:]:
        out = out.unionByName(build(g, refs, a, mode))
    return out


def restrict(emb: DataFrame, kept: DataFrame) -> DataFrame:
    """Vectors of the kept nodes only."""
    return emb.join(kept.select("node_id"), "node_id", "left_semi")


def quantise(emb: DataFrame, kind: str = "float32") -> DataFrame:
    """Four-byte vectors and ``slack``, what a bound may be too large by: int32 loses nothing on integer costs."""
    if kind == "int32":
        return emb.withColumn("fwd", F.col("fwd").cast("array<int>")).withColumn("slack", F.lit(0.0))
    narrow = F.col("fwd").cast("array<float>")
    error = F.array_max(F.zip_with("fwd", narrow.cast("array<double>"), lambda a, b: F.abs(a - b)))
    return emb.withColumn("slack", 2 * F.coalesce(error, F.lit(0.0))).withColumn("fwd", narrow)


def redundancy_violations(g: RoadGraph, long: DataFrame, attr: str) -> DataFrame:
    """Arcs whose ends' distances to a reference differ by more than the arc costs; none in a sound embedding."""
    u = long.select(F.col("node_id").alias("src"), "ref_ix", F.col("d").alias("du"))
    v = long.select(F.col("node_id").alias("dst"), "ref_ix", F.col("d").alias("dv"))
    return g.attr(attr).join(u, "src").join(v, ["dst", "ref_ix"]).where(F.col("du") - F.col("dv") > F.col("w")).select("src", "dst", "ref_ix")
