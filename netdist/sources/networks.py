"""Networks built from the given tables (see FIXTURES.md for their formulas)."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from netdist.functions.hashing import h32
from netdist.sources.tables import table

KEYS = {"customer": "c_custkey", "orders": "o_orderkey", "part": "p_partkey", "supplier": "s_suppkey"}


@dataclass
class RoadGraph:
    """nodes (node_id, x, y) and arcs (src, dst, one column per attribute)."""

    nodes: DataFrame
    edges: DataFrame
    symmetric: bool

    def attr(self, name: str) -> DataFrame:
        return self.edges.select("src", "dst", (F.lit(1).cast("long") if name == "hops" else F.col(name)).alias("w"))

    def reverse(self) -> RoadGraph:
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        return RoadGraph(self.nodes, self.edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *rest), self.symmetric)

    def symmetrise(self) -> RoadGraph:
        rest = [c for c in self.edges.columns if c not in ("src", "dst")]
        both = self.edges.unionByName(self.reverse().edges)
        return RoadGraph(self.nodes, both.groupBy("src", "dst").agg(*(F.min(c).alias(c) for c in rest)), True)


def _sides(spark: SparkSession, sf_dir: str, name: str) -> tuple[DataFrame, DataFrame]:
    ids = table(spark, sf_dir, name).select(F.col(KEYS[name]).cast("long").alias("node_id"))
    size = ids.agg(F.count("*").alias("n")).withColumn("w", F.ceil(F.sqrt("n")).cast("long"))
    placed = ids.crossJoin(F.broadcast(size))
    nodes = placed.select("node_id", (100.0 * (F.col("node_id") % F.col("w"))).alias("x"), (100.0 * F.floor(F.col("node_id") / F.col("w"))).alias("y"))
    i = F.col("node_id")
    right = placed.where((i % F.col("w") + 1 < F.col("w")) & (i + 1 < F.col("n"))).select(i.alias("a"), (i + 1).alias("b"), F.lit("right").alias("side"))
    down = placed.where((i + F.col("w") < F.col("n")) & ((i % F.col("w") == 0) | (h32("keep", i) % 4 == 0))).select(i.alias("a"), (i + F.col("w")).alias("b"), F.lit("down").alias("side"))
    return nodes, right.unionByName(down)


def _weights(side, node) -> list:
    return [(100 + h32(side, node) % 60).alias("length"), (1 + h32(F.concat(side, F.lit("_t")), node) % 97).alias("time"), (1 + h32(F.concat(side, F.lit("_l")), node) % 5).alias("toll")]


def net(spark: SparkSession, sf_dir: str, name: str) -> RoadGraph:
    """Symmetric lattice over the rows of a table."""
    nodes, sides = _sides(spark, sf_dir, name)
    links = sides.select("a", "b", *_weights(F.col("side"), F.col("a")))
    rest = ("length", "time", "toll")
    return RoadGraph(nodes, links.select(F.col("a").alias("src"), F.col("b").alias("dst"), *rest).unionByName(links.select(F.col("b").alias("src"), F.col("a").alias("dst"), *rest)), True)


def net_dir(spark: SparkSession, sf_dir: str, name: str) -> RoadGraph:
    """Directed lattice: the way back has weights of its own, and some streets are one-way."""
    nodes, sides = _sides(spark, sf_dir, name)
    ahead = sides.select(F.col("a").alias("src"), F.col("b").alias("dst"), *_weights(F.col("side"), F.col("a")))
    back = sides.where((F.col("side") != "right") | (h32("oneway", F.col("a")) % 10 != 0)).select(F.col("b").alias("src"), F.col("a").alias("dst"), *_weights(F.concat("side", F.lit("_b")), F.col("a")))
    return RoadGraph(nodes, ahead.unionByName(back), False)


def road_net(spark: SparkSession, sf_dir: str, name: str, most: int) -> RoadGraph:
    """The lattice of a table with up to ``most`` nodes on each link: junctions joined by chains, like a road network.

    Node j of link l (twice the lower junction, plus 1 for a link down) has the id n + l * (most + 1) + j.
    """
    nodes, sides = _sides(spark, sf_dir, name)
    n = F.broadcast(nodes.agg(F.count("*").alias("n")))
    link = (2 * F.col("a") + (F.col("side") == "down").cast("long")).alias("l")
    ends = nodes.select(F.col("node_id").alias("a"), "x", "y"), nodes.select(F.col("node_id").alias("b"), F.col("x").alias("x2"), F.col("y").alias("y2"))
    links = sides.select("a", "b", link).withColumn("parts", h32("parts", F.col("l")) % (most + 1)).crossJoin(n)
    inner = links.join(ends[0], "a").join(ends[1], "b").withColumn("j", F.explode(F.expr("CASE WHEN parts > 0 THEN sequence(1L, parts) ELSE array() END")))
    share = F.col("j") / (F.col("parts") + 1)
    at = lambda j: F.col("n") + F.col("l") * (most + 1) + j
    placed = inner.select(at(F.col("j")).alias("node_id"), (F.col("x") + share * (F.col("x2") - F.col("x"))).alias("x"), (F.col("y") + share * (F.col("y2") - F.col("y"))).alias("y"))
    steps = links.withColumn("j", F.explode(F.expr("sequence(0L, parts)")))
    j, seg = F.col("j"), F.col("l") * (most + 1) + F.col("j")
    arcs = steps.select(
        F.when(j == 0, F.col("a")).otherwise(at(j)).alias("src"), F.when(j == F.col("parts"), F.col("b")).otherwise(at(j + 1)).alias("dst"),
        (F.ceil(F.lit(100) / (F.col("parts") + 1)) + h32("seg", seg) % 30).alias("length"), (1 + h32("seg_t", seg) % 97).alias("time"),
    )
    both = arcs.unionByName(arcs.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "length", "time"))
    return RoadGraph(nodes.unionByName(placed), both, True)


def trade_graph(spark: SparkSession, sf_dir: str) -> RoadGraph:
    """Customers and suppliers (id + 10**9), an arc both ways for each pair that trades."""
    lines, orders = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "orders")
    days = F.abs(F.datediff(F.col("l_shipdate").cast("date"), F.col("o_orderdate").cast("date"))) + 1
    pairs = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).groupBy(F.col("o_custkey").cast("long").alias("a"), (F.col("l_suppkey").cast("long") + 10**9).alias("b")).agg(
        F.min("l_quantity").cast("long").alias("quantity"), F.min(F.round(F.col("l_extendedprice") * 100)).cast("long").alias("price"), F.min(days).cast("long").alias("days")
    )
    rest = ("quantity", "price", "days")
    edges = pairs.select(F.col("a").alias("src"), F.col("b").alias("dst"), *rest).unionByName(pairs.select(F.col("b").alias("src"), F.col("a").alias("dst"), *rest))
    return RoadGraph(edges.select(F.col("src").alias("node_id")).distinct(), edges, True)


#: Vectors in a block of knn_graph; blocks meet pairwise.
BLOCK = 1024


def knn_graph(spark: SparkSession, sf_dir: str, k: int = 5) -> DataFrame:
    """Directed arcs to the k nearest vectors. All pairs are compared, block by block as matrices.

    Vectors that are null or hold null or non-finite components have no cost to others and rank last.
    """
    from netdist.operators.distances import cut

    v = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("e"))
    n = max(1, -(-v.count() // BLOCK))
    width = v.agg(F.coalesce(F.max(F.size("e")), F.lit(0))).first()[0]

    def pack(frame: pd.DataFrame) -> pd.DataFrame:
        sound = [x is not None and len(x) == width and bool(np.isfinite(np.asarray(x, float)).all()) for x in frame["e"]]
        e = np.stack([np.asarray(x, float) if ok else np.full(width, np.nan) for x, ok in zip(frame["e"], sound)])
        return pd.DataFrame({"b": [int(frame["b"].iloc[0])], "ids": [frame["id"].to_numpy(np.int64).tobytes()], "e": [e.tobytes()]})

    def meet(frames):
        for f in frames:
            for ids, e, jds, other in zip(f["ids"], f["e"], f["jds"], f["f"]):
                src, dst = np.frombuffer(ids, np.int64), np.frombuffer(jds, np.int64)
                a, b = np.frombuffer(e).reshape(len(src), width), np.frombuffer(other).reshape(len(dst), width)
                order = np.argsort(dst, kind="stable")
                rows, cols, w = _nearest(src, dst[order], a, b[order], k)
                yield pd.DataFrame({"src": src[rows], "dst": dst[order][cols], "w": pd.array(np.where(w < 0, 0, w), "Int64")}).assign(w=lambda x: x["w"].mask(w < 0))

    blocks = v.withColumn("b", F.pmod(F.xxhash64("id"), F.lit(n)).cast("int")).groupBy("b").applyInPandas(pack, "b int, ids binary, e binary")
    blocks = cut(blocks)
    pairs = blocks.repartition(n, "b").select("ids", "e").crossJoin(blocks.select(F.col("ids").alias("jds"), F.col("e").alias("f")))
    near = pairs.mapInPandas(meet, "src long, dst long, w long")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.col("w").asc_nulls_last(), "dst"))
    return near.withColumn("r", rank).where(F.col("r") <= k).select("src", "dst", "w")


def _nearest(src, dst, a, b, k: int):
    """(rows, columns, costs) of each row's k least (cost, dst), dst ascending; -1 is the cost where there is none.

    Costs are 10,000 times the distance, rounded. Squared distances come from a product of matrices;
    where its rounding could change a cost the differences are summed one by one.
    """
    sa, sb = (a * a).sum(axis=1), (b * b).sum(axis=1)
    d2, slack = sa[:, None] + sb[None, :] - 2 * (a @ b.T), 1e-12 * (sa[:, None] + sb[None, :])
    with np.errstate(invalid="ignore"):
        low, high = (np.floor(np.sqrt(np.maximum(x, 0)) * 10_000 + 0.5) for x in (d2 - slack, d2 + slack))
    unclear = np.flatnonzero((low != high) & np.isfinite(low))
    for at in np.array_split(unclear, -(-len(unclear) // 200_000) or 1):
        i, j = np.divmod(at, len(dst))
        total = np.zeros(len(at))
        for x in range(a.shape[1]):
            total += (a[i, x] - b[j, x]) ** 2
        high.flat[at] = np.floor(np.sqrt(total) * 10_000 + 0.5)
    high[np.isnan(high)] = np.inf
    same = src[:, None] == dst[None, :]
    # stable by cost: columns come by dst; those of the node itself are dropped, after all others
    key = np.where(same, np.inf, high)
    kept = min(k + 1, len(dst))
    if kept < len(dst):
        most = np.partition(key, kept - 1, axis=1)[:, kept - 1 : kept]
        rows, cols = np.nonzero(key <= most)
    else:
        rows, cols = np.nonzero(key == key)
    by = np.lexsort((cols, key[rows, cols], rows))
    rows, cols = rows[by], cols[by]
    other = ~same[rows, cols]
    rows, cols = rows[other], cols[other]
    place = np.arange(len(rows)) - np.searchsorted(rows, rows)
    rows, cols = rows[place < k], cols[place < k]
    w = high[rows, cols]
    return rows, cols, np.where(np.isinf(w), -1, w).astype(np.int64)


def page_graph(spark: SparkSession, sf_dir: str) -> RoadGraph:
    """Pages and the distinct hrefs they hold; a target's id is 10**9 plus its rank among hrefs."""
    pages = table(spark, sf_dir, "pages")
    found = pages.select(F.col("page_id").cast("long").alias("src"), F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href")).distinct()
    # ranks by ranges would be needed only for more targets than one sort task holds
    targets = found.select("href").distinct().withColumn("dst", (F.dense_rank().over(Window.orderBy("href")) + 10**9).cast("long"))
    edges = found.join(targets, "href").select("src", "dst", F.lit(1).cast("long").alias("w"))
    return RoadGraph(edges.select(F.col("src").alias("node_id")).union(edges.select("dst")).distinct(), edges, False)


def chain_graph(spark: SparkSession, sf_dir: str) -> RoadGraph:
    """Conversations as chains: consecutive turns, weighted by their difference in length."""
    turns = table(spark, sf_dir, "conversations").select(F.col("conv_id").cast("long"), F.col("turn").cast("long"), F.char_length(F.coalesce("text", F.lit(""))).cast("long").alias("n"))
    step = Window.partitionBy("conv_id").orderBy("turn")
    links = turns.withColumn("next", F.lead("turn").over(step)).withColumn("m", F.lead("n").over(step)).where("next is not null")
    a, b = F.col("conv_id") * 1000 + F.col("turn"), F.col("conv_id") * 1000 + F.col("next")
    w = (1 + F.abs(F.col("n") - F.col("m"))).alias("w")
    return RoadGraph(turns.select((F.col("conv_id") * 1000 + F.col("turn")).alias("node_id")), links.select(a.alias("src"), b.alias("dst"), w).unionByName(links.select(b.alias("src"), a.alias("dst"), w)), True)


def region_tree(spark: SparkSession, sf_dir: str) -> RoadGraph:
    """Nations under regions (1000 + key) under one root (2000)."""
    n = table(spark, sf_dir, "nation").select(F.col("n_nationkey").cast("long").alias("a"), (F.col("n_regionkey").cast("long") + 1000).alias("b"), (F.col("n_nationkey").cast("long") + 1).alias("w"))
    r = table(spark, sf_dir, "region").select((F.col("r_regionkey").cast("long") + 1000).alias("a"), F.lit(2000).cast("long").alias("b"), (F.col("r_regionkey").cast("long") + 1).alias("w"))
    links = n.unionByName(r)
    edges = links.select(F.col("a").alias("src"), F.col("b").alias("dst"), "w").unionByName(links.select(F.col("b").alias("src"), F.col("a").alias("dst"), "w"))
    return RoadGraph(edges.select(F.col("src").alias("node_id")).distinct(), edges, True)


def query_set(nodes: DataFrame, starts: int = 20, targets: int = 20) -> DataFrame:
    """starts x targets node pairs, drawn by hash: qid, s, t."""

    def pick(seed: str, n: int, name: str) -> DataFrame:
        key = F.md5(F.concat(F.lit(seed + ":"), F.col("node_id").cast("string")))
        top = nodes.select("node_id", key.alias("k")).orderBy("k", "node_id").limit(n)
        return top.select(F.col("node_id").alias(name), (F.row_number().over(Window.orderBy("k", "node_id")) - 1).cast("long").alias(name + "_rank"))

    return pick("src", starts, "s").crossJoin(F.broadcast(pick("dst", targets, "t"))).select((F.col("s_rank") * targets + F.col("t_rank")).alias("qid"), "s", "t")
