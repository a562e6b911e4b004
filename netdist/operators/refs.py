"""Choosing reference nodes: Random, Margin, Grid, and maximum coverage on tiny graphs."""

from __future__ import annotations

from itertools import combinations

import numpy as np
from pyspark.sql import DataFrame, Window, functions as F

from netdist.functions.hashing import md5_order
from netdist.operators import ancestors
from netdist.plans.executor import Csr, csr, dealt, local_rows
from netdist.sources.networks import RoadGraph

#: Nodes up to which coverage is solved exactly.
MOST_EXACT = 60


def random(g: RoadGraph, k: int, seed: str = "ref") -> DataFrame:
    """k nodes drawn by hash: ref_ix, node_id."""
    top = g.nodes.select("node_id", md5_order(seed, F.col("node_id")).alias("key")).orderBy("key", "node_id").limit(k)
    return top.select((F.row_number().over(Window.orderBy("key", "node_id")) - 1).cast("int").alias("ref_ix"), "node_id")


def rectangle(g: RoadGraph) -> DataFrame:
    return g.nodes.agg(F.min("x").alias("x0"), F.max("x").alias("x1"), F.min("y").alias("y0"), F.max("y").alias("y1"))


def margin_points(g: RoadGraph, k: int) -> DataFrame:
    """k points at equal steps along the rectangle's edge, from (x0, y0) along +x: aux_ix, ax, ay."""
    box = rectangle(g).select("*", (F.col("x1") - F.col("x0")).alias("a"), (F.col("y1") - F.col("y0")).alias("b"))
    at = box.select("*", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("aux_ix")).withColumn("s", F.col("aux_ix") * 2.0 * (F.col("a") + F.col("b")) / k)
    a, b, s = F.col("a"), F.col("b"), F.col("s")
    ax = F.when(s <= a, F.col("x0") + s).when(s <= a + b, F.col("x1")).when(s <= 2 * a + b, F.col("x1") - (s - a - b)).otherwise(F.col("x0"))
    ay = F.when(s <= a, F.col("y0")).when(s <= a + b, F.col("y0") + s - a).when(s <= 2 * a + b, F.col("y1")).otherwise(F.col("y1") - (s - 2 * a - b))
    return at.select("aux_ix", ax.alias("ax"), ay.alias("ay"))


def grid_points(g: RoadGraph, rows: int, cols: int) -> DataFrame:
    """The rows x cols crossings of a uniform grid on the rectangle, edges included: aux_ix, ax, ay."""
    i, step = F.col("aux_ix"), lambda n: max(1, n - 1)
    at = rectangle(g).select("*", F.explode(F.sequence(F.lit(0), F.lit(rows * cols - 1))).alias("aux_ix"))
    return at.select("aux_ix", (F.col("x0") + (i % cols) * ((F.col("x1") - F.col("x0")) / step(cols))).alias("ax"), (F.col("y0") + F.floor(i / cols) * ((F.col("y1") - F.col("y0")) / step(rows))).alias("ay"))


def nearest(points: DataFrame, nodes: DataFrame) -> DataFrame:
    """The nearest node of each auxiliary point, the smaller id on ties. Points are few (k) and broadcast."""
    d2 = F.pow(F.col("x") - F.col("ax"), 2) + F.pow(F.col("y") - F.col("ay"), 2)
    return nodes.crossJoin(F.broadcast(points)).groupBy("aux_ix").agg(F.min(F.struct(d2.alias("d2"), "node_id")).alias("m")).select("aux_ix", F.col("m.node_id").alias("node_id"))


def shared(points: DataFrame, g: RoadGraph) -> DataFrame:
    """Nearest nodes without repeats, in point order: ref_ix, node_id."""
    first = nearest(points, g.nodes).groupBy("node_id").agg(F.min("aux_ix").alias("aux_ix"))
    return first.select((F.row_number().over(Window.orderBy("aux_ix")) - 1).cast("int").alias("ref_ix"), "node_id")


def margin(g: RoadGraph, k: int) -> DataFrame:
    return shared(margin_points(g, k), g)


def grid(g: RoadGraph, rows: int, cols: int) -> DataFrame:
    return shared(grid_points(g, rows, cols), g)


def covered_pairs(dist: DataFrame) -> DataFrame:
    """(r, s, t) with d(s, t) = |d(s, r) - d(t, r)|, s < t, from all-pairs distances (s, node_id, d) of a small symmetric graph."""
    a = dist.select(F.col("s").alias("r"), F.col("node_id").alias("s"), F.col("d").alias("ds"))
    b = dist.select(F.col("s").alias("r"), F.col("node_id").alias("t"), F.col("d").alias("dt"))
    c = dist.select("s", F.col("node_id").alias("t"), "d")
    return a.join(b, "r").where("s < t").join(c, ["s", "t"]).where(F.col("d") == F.abs(F.col("ds") - F.col("dt"))).select("r", "s", "t")


def covered_counts(g: RoadGraph, attr: str, graph: Csr | None = None) -> DataFrame:
    """(r, pairs): how many of covered_pairs each node has, without the triples.

    With costs above zero that are the same both ways, r predicts the pair s, t where one end lies
    on a shortest path from r to the other, so the pairs of r are the ancestors of all nodes in the
    graph of its shortest paths.
    """
    c = graph or csr(g, attr)
    if ancestors.fits(c):
        return ancestors.counted(g.nodes.sparkSession, c)
    return local_rows(dealt(g.nodes.select(F.col("node_id").alias("s")), "s"), c, _counts_by_search, "r long, pairs long")


def _counts_by_search(c: Csr, rows: list[dict]) -> list[tuple[int, int]]:
    """One search a source; ancestors are sets of bits by rank, right where paths tie."""
    out = []
    for row in rows:
        d = c.costs(c.at(row["s"]))
        order = np.argsort(d, kind="stable")[: int(np.isfinite(d).sum())].tolist()
        rank, above, pairs, cost = {v: i for i, v in enumerate(order)}, [], 0, d.tolist()
        for v in order:
            up = 0
            for u, w in c.back[v]:
                if cost[u] + w == cost[v]:
                    up |= above[rank[u]] | 1 << rank[u]
            above.append(up)
            pairs += up.bit_count()
        if pairs:
            out.append((row["s"], pairs))
    return out


def covered_by_sets(g: RoadGraph, graph: Csr, vectors: dict[str, np.ndarray]) -> DataFrame:
    """(name, pairs): pairs of nodes that at least one reference of each set predicts, on a symmetric graph.

    vectors: by name the costs from every node (rows, in the order of graph.ids) to the set's references.
    """

    def run(x, rows):
        c, of = x
        out = []
        for row in rows:
            s = c.at(row["s"])
            d = c.costs(s)
            for name, v in of.items():
                with np.errstate(invalid="ignore"):
                    hit = (np.abs(v[s + 1 :] - v[s]) == d[s + 1 :, None]).any(axis=1)
                out.append((name, int((hit & np.isfinite(d[s + 1 :])).sum())))
        return out

    found = local_rows(dealt(g.nodes.select(F.col("node_id").alias("s")), "s"), (graph, vectors), run, "name string, pairs long")
    return found.groupBy("name").agg(F.sum("pairs").alias("pairs"))


def coverage_sets(dist: DataFrame) -> dict[int, set]:
    """Pairs that each node predicts, on the driver: for graphs of at most MOST_EXACT nodes."""
    if dist.select("s").distinct().count() > MOST_EXACT:
        raise ValueError(f"coverage is solved for at most {MOST_EXACT} nodes")
    out: dict[int, set] = {}
    for r in covered_pairs(dist).collect():
        out.setdefault(r.r, set()).add((r.s, r.t))
    return out


def coverage_optimal(sets: dict[int, set], k: int) -> tuple[tuple[int, ...], int]:
    best = max(combinations(sorted(sets), k), key=lambda c: (len(set().union(*(sets[i] for i in c))), [-i for i in c]))
    return best, len(set().union(*(sets[i] for i in best)))


def coverage_greedy(sets: dict[int, set], k: int) -> tuple[tuple[int, ...], int]:
    chosen, got = [], set()
    for _ in range(k):
        r = max(sorted(set(sets) - set(chosen)), key=lambda i: len(sets[i] - got))
        chosen.append(r)
        got |= sets[r]
    return tuple(chosen), len(got)
