"""Block-centric search: cells of the graph are searched whole in memory, and only labels that cross cells are exchanged.

A round costs one exchange and carries each label as far as its cell reaches, so the number of
rounds follows the number of cells on a path, not its number of arcs. Between rounds only labels
of entry nodes (ends of arcs from other cells) are kept: of a cell the perimeter, not the area.
"""

from __future__ import annotations

import heapq

import pandas as pd
from pyspark.sql import DataFrame, functions as F

from netdist.functions import bound
from netdist.operators.distances import shared_dir
from netdist.sources.networks import RoadGraph

#: Nodes of a cell; the arcs of one cell are held by one task.
NODES_A_CELL = 20_000
_INF = float("inf")
_LABEL = "q long, node_id long, d double"


def cells(g: RoadGraph, nodes_a_cell: int = NODES_A_CELL, most_halvings: int = 24) -> DataFrame:
    """(node_id, cell): square cells of at most ``nodes_a_cell`` nodes, halved where nodes are dense.

    Nodes without a position, and those of a place too dense to halve further, are dealt by hash:
    right results, more rounds.
    """
    n = g.nodes.count()
    dealt = F.pmod(F.xxhash64("node_id"), F.lit(max(1, -(-2 * n // nodes_a_cell))))
    hashed = F.concat(F.lit("h"), dealt.cast("string"))
    if "x" not in g.nodes.columns:
        return g.nodes.select("node_id", hashed.alias("cell"))
    box = g.nodes.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    if any(v is None for v in box):
        return g.nodes.select("node_id", hashed.alias("cell"))
    side = max(box[1] - box[0], box[3] - box[2]) * (1 + 1e-9) + 1e-9

    def at(level: int):
        size = side / (1 << level)
        return F.concat_ws("_", F.lit(level), F.floor((F.col("x") - box[0]) / size), F.floor((F.col("y") - box[2]) / size))

    placed = g.nodes.where("x is not null and y is not null").select("node_id", "x", "y")
    out, level = g.nodes.where("x is null or y is null").select("node_id", hashed.alias("cell")), 0
    while (1 << 2 * level) * nodes_a_cell < n:
        level += 1
    while True:
        here = placed.withColumn("cell", at(level))
        sizes = here.groupBy("cell").count()
        full = sizes.where(F.col("count") > nodes_a_cell).select("cell")
        if full.isEmpty():
            return out.unionByName(here.select("node_id", "cell"))
        if level >= most_halvings:
            return out.unionByName(here.join(full, "cell", "left_anti").select("node_id", "cell")).unionByName(here.join(full, "cell").select("node_id", hashed.alias("cell")))
        out = out.unionByName(here.join(full, "cell", "left_anti").select("node_id", "cell"))
        placed = here.join(full, "cell").select("node_id", "x", "y")
        level += 1


def _cell_search(whole: bool):
    """Search of one cell from its entry labels: all its labels, or those that leave it and those of targets."""

    def run(labels: pd.DataFrame, arcs: pd.DataFrame) -> pd.DataFrame:
        inner: dict[int, list] = {}
        outer: dict[int, list] = {}
        for u, v, w, stays in zip(arcs["src"].tolist(), arcs["dst"].tolist(), arcs["w"].tolist(), arcs["stays"].tolist()):
            (inner if stays else outer).setdefault(u, []).append((v, w))
        rows = []
        for q, own in labels.groupby("q", sort=False):
            upper, goal = own["upper"].iloc[0], own["goal"].iloc[0]
            best: dict[int, float] = {}
            for v, d in zip(own["node_id"].tolist(), own["d"].tolist()):
                best[v] = min(d, best.get(v, _INF))
            heap = [(d, v) for v, d in best.items()]
            heapq.heapify(heap)
            crossed: dict[int, float] = {}
            while heap:
                d, v = heapq.heappop(heap)
                if d > best[v]:
                    continue
                for u, w in inner.get(v, ()):
                    if d + w < best.get(u, _INF) and d + w <= upper:
                        best[u] = d + w
                        heapq.heappush(heap, (d + w, u))
                for u, w in outer.get(v, ()):
                    if d + w < crossed.get(u, _INF) and d + w <= upper:
                        crossed[u] = d + w
            if whole:
                rows += [(q, v, d) for v, d in best.items()]
            else:
                rows += [(q, v, d) for v, d in crossed.items()]
                if goal in best:
                    rows.append((q, goal, best[goal]))
        return pd.DataFrame(rows, columns=["q", "node_id", "d"]).astype({"q": "int64", "node_id": "int64", "d": "float64"})

    return run


def _rounds(g: RoadGraph, tasks: DataFrame, attr: str, parts: DataFrame, emb: DataFrame | None = None, mode: str = "symmetric"):
    """Runs rounds until no entry label improves; returns (entry labels, the search as a function of them).

    tasks: q, start, goal (null: none), upper, ft (the goal's vector, or null).
    """
    shared_dir(g.nodes.sparkSession)
    parts = parts.checkpoint()
    to = parts.select(F.col("node_id").alias("dst"), F.col("cell").alias("cell_to"))
    arcs = g.attr(attr).join(parts.select(F.col("node_id").alias("src"), "cell"), "src").join(to, "dst")
    arcs = arcs.select(F.col("cell").alias("home"), "src", "dst", F.col("w").cast("double").alias("w"), (F.col("cell") == F.col("cell_to")).alias("stays")).repartition("home").checkpoint()
    tasks = tasks.checkpoint()
    v = None if emb is None else emb.select("node_id", "fwd")

    def step(labels: DataFrame, whole: bool) -> DataFrame:
        ready = labels.join(tasks.select("q", "goal", "upper"), "q").where("d <= upper").join(parts, "node_id")
        needed = arcs.join(ready.select(F.col("cell").alias("home")).distinct(), "home", "left_semi")
        return ready.groupBy("cell").cogroup(needed.groupBy("home")).applyInPandas(_cell_search(whole), _LABEL)

    state = tasks.select("q", F.col("start").alias("node_id"), F.lit(0.0).alias("d"), F.lit(True).alias("new")).checkpoint()
    while not state.where("new").isEmpty():
        # cells and queries with an improved label start again from all their labels
        placed = state.join(parts, "node_id")
        active = placed.where("new").select("q", "cell").distinct()
        found = step(placed.join(active, ["q", "cell"], "left_semi").select("q", "node_id", "d"), False)
        if v is not None:
            near = found.join(tasks.select("q", "ft", "upper"), "q").join(v, "node_id", "left")
            found = near.where(F.col("d") + bound.sparse(F.col("fwd"), F.col("ft"), mode) <= F.col("upper")).select("q", "node_id", "d")
        merged = state.select("q", "node_id", F.col("d").alias("had"), F.lit(None).cast("double").alias("d")).unionByName(found.select("q", "node_id", F.lit(None).cast("double").alias("had"), "d"))
        state = merged.groupBy("q", "node_id").agg(F.min("had").alias("had"), F.min("d").alias("d")).select("q", "node_id", F.least("had", "d").alias("d"), (F.coalesce("d", F.lit(_INF)) < F.coalesce("had", F.lit(_INF))).alias("new")).checkpoint()
        if not tasks.where("goal is not null").isEmpty():
            goal = state.select("q", F.col("node_id").alias("goal"), F.col("d").alias("at"))
            tasks = tasks.join(goal, ["q", "goal"], "left").withColumn("upper", F.least("upper", F.coalesce("at", "upper"))).drop("at").checkpoint()
    return state.select("q", "node_id", "d"), step


def distances(g: RoadGraph, sources: DataFrame, attr: str, direction: str = "from", limit: float | None = None, parts: DataFrame | None = None) -> DataFrame:
    """(s, node_id, d), as ``operators.distances.distances``, for graphs that no worker holds."""
    way = g if direction == "from" else g.reverse()
    tasks = sources.select(F.col("s").alias("q"), F.col("s").alias("start"), F.lit(None).cast("long").alias("goal"), F.lit(_INF if limit is None else float(limit)).alias("upper")).distinct()
    entries, step = _rounds(way, tasks, attr, cells(g) if parts is None else parts)
    return step(entries, True).select(F.col("q").alias("s"), "node_id", F.col("d").cast("long").alias("d"))


def search(g: RoadGraph, queries: DataFrame, attr: str, emb: DataFrame | None = None, mode: str = "symmetric", parts: DataFrame | None = None) -> DataFrame:
    """(qid, s, t, cost): costs of all queries; null where the target can't be reached.

    Labels that cross cells are dropped where cost plus lower bound exceeds the query's best known
    cost, which starts at the least detour over a reference (vectors of a symmetric graph).
    """
    tasks = queries.select(F.col("qid").alias("q"), F.col("s").alias("start"), F.col("t").alias("goal"), F.lit(_INF).alias("upper"))
    if emb is not None:
        v = emb.select("node_id", "fwd")
        tasks = tasks.join(v.select(F.col("node_id").alias("start"), F.col("fwd").alias("fs")), "start", "left").join(v.select(F.col("node_id").alias("goal"), F.col("fwd").alias("ft")), "goal", "left")
        if mode == "symmetric":
            tasks = tasks.withColumn("upper", F.coalesce(F.array_min(F.zip_with("fs", "ft", lambda a, b: a + b)).cast("double"), "upper"))
        tasks = tasks.drop("fs")
    entries, _ = _rounds(g, tasks, attr, cells(g) if parts is None else parts, emb, mode)
    goal = entries.select(F.col("q").alias("qid"), F.col("node_id").alias("t"), F.col("d").cast("long").alias("cost"))
    return queries.select("qid", "s", "t").join(goal, ["qid", "t"], "left").select("qid", "s", "t", "cost")
