"""Queries of the driver contract: every method on the given tables, and its DuckDB twin."""

from __future__ import annotations

from functools import partial

import numpy as np
from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from netdist.functions import bound
from netdist.operators import blocks, choose, distances, embed, graph, measures, refs, search
from netdist.plans.executor import csr, local_rows
from netdist.sources import networks
from netdist.sources.networks import KEYS, net, net_dir, query_set
from netdist.sources.tables import table

SIDES = (2, 3, 4, 5, 6, 8)
EPSILONS = (160, 400, 900)

# ---------------------------------------------------------------- SQL of the networks

_H = "('0x' || substr(md5({seed} || ':' || {node}), 1, 8))::BIGINT"


def _h(seed: str, node: str) -> str:
    return _H.format(seed=seed, node=node)


def sql_net(name: str, directed: bool = False) -> str:
    """CTEs nodes(node_id, x, y) and edges(src, dst, length, time, toll)."""
    k = KEYS[name]
    w = lambda side, a: f"100 + {_h(side, a)} % 60 AS length, 1 + {_h(side + chr(124) * 2 + chr(39) + '_t' + chr(39), a)} % 97 AS time, 1 + {_h(side + chr(124) * 2 + chr(39) + '_l' + chr(39), a)} % 5 AS toll"
    back = f"SELECT b, a, {w('(side || ' + chr(39) + '_b' + chr(39) + ')', 'a')} FROM sides WHERE side <> 'right' OR {_h(chr(39) + 'oneway' + chr(39), 'a')} % 10 <> 0" if directed else f"SELECT b, a, {w('side', 'a')} FROM sides"
    return f"""size AS (SELECT count(*)::BIGINT AS n, ceil(sqrt(count(*)))::BIGINT AS w FROM {name}),
nodes AS (SELECT {k}::BIGINT AS node_id, 100.0::DOUBLE * ({k} % w) AS x, 100.0::DOUBLE * ({k} // w) AS y FROM {name}, size),
sides AS (
  SELECT {k}::BIGINT AS a, {k}::BIGINT + 1 AS b, 'right' AS side FROM {name}, size WHERE {k} % w + 1 < w AND {k} + 1 < n
  UNION ALL SELECT {k}, {k} + w, 'down' FROM {name}, size WHERE {k} + w < n AND ({k} % w = 0 OR {_h("'keep'", k)} % 4 = 0)),
edges AS (SELECT a AS src, b AS dst, {w('side', 'a')} FROM sides UNION ALL {back})"""


_QUERIES_SQL = """starts AS (SELECT node_id AS s, row_number() OVER (ORDER BY md5('src:' || node_id), node_id) - 1 AS i FROM nodes QUALIFY i < 20),
goals AS (SELECT node_id AS t, row_number() OVER (ORDER BY md5('dst:' || node_id), node_id) - 1 AS j FROM nodes QUALIFY j < 20),
routes AS (SELECT i * 20 + j AS qid, s, t FROM starts, goals)"""


def sql_dist(name: str, sources: str, attr: str, reverse: bool = False) -> str:
    """Recursive CTE name(s, node_id, d): least costs from each source (reverse: to it)."""
    tail, head = ("dst", "src") if reverse else ("src", "dst")
    w = "1::BIGINT" if attr == "hops" else f"e.{attr}"
    return f"""{name}(s, node_id, d) USING KEY (s, node_id) AS (
  SELECT s, s, 0::BIGINT FROM {sources}
  UNION
  SELECT f.s, e.{head}, min(f.d + {w}) FROM {name} f JOIN edges e ON e.{tail} = f.node_id LEFT JOIN recurring.{name} r ON r.s = f.s AND r.node_id = e.{head}
  WHERE r.d IS NULL OR f.d + {w} < r.d GROUP BY f.s, e.{head})"""


def _aux_sql(kind: str, k: int, cols: int = 0) -> str:
    box = "box AS (SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1, max(x) - min(x) AS a, max(y) - min(y) AS b FROM nodes)"
    if kind == "margin":
        pts = f"""SELECT i::INT AS aux_ix,
  CASE WHEN s <= a THEN x0 + s WHEN s <= a + b THEN x1 WHEN s <= 2 * a + b THEN x1 - (s - a - b) ELSE x0 END AS ax,
  CASE WHEN s <= a THEN y0 WHEN s <= a + b THEN y0 + s - a WHEN s <= 2 * a + b THEN y1 ELSE y1 - (s - 2 * a - b) END AS ay
  FROM (SELECT *, i * 2.0::DOUBLE * (a + b) / {k} AS s FROM box, range({k}) AS r(i))"""
    else:
        pts = f"SELECT i::INT AS aux_ix, x0 + (i % {cols}) * (a / {max(1, cols - 1)}) AS ax, y0 + (i // {cols}) * (b / {max(1, k - 1)}) AS ay FROM box, range({k * cols}) AS r(i)"
    return f"""{box}, aux AS ({pts}),
near AS (SELECT aux_ix, arg_min(node_id, (power(x - ax, 2) + power(y - ay, 2), node_id)) AS node_id FROM nodes, aux GROUP BY aux_ix),
refs AS (SELECT (row_number() OVER (ORDER BY min(aux_ix)) - 1)::INT AS ref_ix, node_id FROM near GROUP BY node_id)"""


_RANDOM_SQL = "refs AS (SELECT (row_number() OVER (ORDER BY md5('ref:' || node_id), node_id) - 1)::INT AS ref_ix, node_id FROM nodes QUALIFY ref_ix < {k})"


def _refs_sql(kind: str, k: int, cols: int = 0) -> str:
    return _RANDOM_SQL.format(k=k) if kind == "random" else _aux_sql(kind, k, cols)


def _refs(g, kind: str, k: int, cols: int = 0) -> DataFrame:
    return {"random": lambda: refs.random(g, k), "margin": lambda: refs.margin(g, k), "grid": lambda: refs.grid(g, k, cols)}[kind]()


# ---------------------------------------------------------------- shared steps


def _exact(g, q: DataFrame, attr: str, c) -> DataFrame:
    """(s, t, exact) of the queries: the labels that all searches leave are met by the broadcast queries."""
    d = distances.distances(g, q.select("s").distinct(), attr, graph=c)
    return d.select("s", F.col("node_id").alias("t"), F.col("d").alias("exact")).join(F.broadcast(q.select("s", "t").distinct()), ["s", "t"], "left_semi")


def _pairs_with_bound(spark, sf_dir, kind, k, cols, attr="length", directed=False, mode="symmetric") -> DataFrame:
    """qid, bound, exact over the query set of the customer network."""
    g = (net_dir if directed else net)(spark, sf_dir, "customer")
    q, c = query_set(g.nodes), csr(g, attr)
    chosen = _refs(g, kind, k, cols)
    exact = _exact(g, q, attr, c)
    fwd = embed.long_form(g, chosen, attr, "to", graph=c)
    # of all labels only those of the queries' ends are wanted: the few ends are broadcast, never the labels
    at = lambda long, end, d: long.select(F.col("node_id").alias(end), "ref_ix", F.col("d").alias(d)).join(F.broadcast(q.select(end).distinct()), end, "left_semi")
    u, v = at(fwd, "s", "du"), at(fwd, "t", "dv")
    grid = q.crossJoin(F.broadcast(chosen.select("ref_ix"))).join(u, ["s", "ref_ix"], "left").join(v, ["t", "ref_ix"], "left")
    one = bound.single(F.col("du"), F.col("dv"), "symmetric" if mode == "symmetric" else "to_ref")
    if mode == "two_sided":
        bwd = embed.long_form(g, chosen, attr, "from", graph=c)
        grid = grid.join(at(bwd, "s", "bu"), ["s", "ref_ix"], "left").join(at(bwd, "t", "bv"), ["t", "ref_ix"], "left")
        one = F.greatest(one, bound.single(F.col("bv"), F.col("bu"), "to_ref"))
    return grid.groupBy("qid", "s", "t").agg(F.max(one).alias("bound")).join(exact, ["s", "t"]).select("qid", F.when(F.col("bound") == float("inf"), None).otherwise(F.col("bound")).cast("long").alias("bound"), "exact")


def _bound_sql(kind, k, cols, attr="length", directed=False, mode="symmetric") -> str:
    to_ref = "CASE WHEN v.d IS NULL THEN 0 WHEN u.d IS NULL THEN NULL ELSE greatest(0, u.d - v.d) END"
    one = "abs(u.d - v.d)" if mode == "symmetric" else to_ref
    if mode == "two_sided":
        one = f"greatest({to_ref}, CASE WHEN bu.d IS NULL THEN 0 WHEN bv.d IS NULL THEN NULL ELSE greatest(0, bv.d - bu.d) END)"
    more = "LEFT JOIN bwd bu ON bu.s = r.node_id AND bu.node_id = q.s LEFT JOIN bwd bv ON bv.s = r.node_id AND bv.node_id = q.t" if mode == "two_sided" else ""
    rec = f", {sql_dist('bwd', 'rs', attr)}" if mode == "two_sided" else ""
    return f"""WITH RECURSIVE {sql_net('customer', directed)}, {_QUERIES_SQL}, {_refs_sql(kind, k, cols)}, rs AS (SELECT node_id AS s FROM refs), qs AS (SELECT s FROM starts),
{sql_dist('fwd', 'rs', attr, True)}{rec}, {sql_dist('exact', 'qs', attr)}
SELECT q.qid, max({one})::BIGINT AS bound, any_value(x.d) AS exact FROM routes q CROSS JOIN refs r
LEFT JOIN fwd u ON u.s = r.node_id AND u.node_id = q.s LEFT JOIN fwd v ON v.s = r.node_id AND v.node_id = q.t {more}
JOIN exact x ON x.s = q.s AND x.node_id = q.t GROUP BY q.qid"""


def _emb_long(spark, sf_dir, attr, keep=None) -> DataFrame:
    g = net(spark, sf_dir, "customer")
    long = embed.long_form(g, refs.grid(g, 3, 3), attr)
    return (long if keep is None else embed.restrict(long, choose.hashed_sample(g, keep))).select("node_id", "ref_ix", "d")


def _emb_sql(attr, keep=None) -> str:
    tail = f" WHERE node_id IN (SELECT node_id FROM nodes ORDER BY md5('emb:' || node_id), node_id LIMIT {keep})" if keep else ""
    return f"""WITH RECURSIVE {sql_net('customer')}, {_refs_sql('grid', 3, 3)}, rs AS (SELECT node_id AS s FROM refs), {sql_dist('fwd', 'rs', attr, True)}
SELECT * FROM (SELECT fwd.node_id, refs.ref_ix, fwd.d FROM fwd JOIN refs ON fwd.s = refs.node_id){tail}"""


def _bounds_to(g, chosen: DataFrame, attr: str, goals: DataFrame, c) -> DataFrame:
    """(t, node_id, h): the bound from every node to each of the few goals, by the references chosen."""
    v = embed.vectors(embed.long_form(g, chosen, attr, graph=c), chosen.count())
    t = v.select(F.col("node_id").alias("t"), F.col("fwd").alias("ft")).join(F.broadcast(goals), "t")
    # a null difference (out of reach of a reference) tells nothing and is passed over
    return v.crossJoin(F.broadcast(t)).select("t", "node_id", F.array_max(F.zip_with("fwd", "ft", lambda a, b: F.abs(a - b))).alias("h")).where("h is not null")


def _closed(spark, sf_dir, kind, k=0, cols=0) -> DataFrame:
    g = net(spark, sf_dir, "customer")
    q, c = query_set(g.nodes), csr(g, "length")
    start = distances.distances(g, q.select("s").distinct(), "length", graph=c)
    goals = q.select("t").distinct()
    if kind == "zero":
        h = goals.select("t", F.lit(-1).cast("long").alias("node_id"), F.lit(0.0).alias("h"))
    elif kind == "euclid":
        p = g.nodes.select(F.col("node_id").alias("t"), F.col("x").alias("tx"), F.col("y").alias("ty")).join(F.broadcast(goals), "t")
        h = g.nodes.crossJoin(F.broadcast(p)).select("t", "node_id", bound.euclid("x", "y", "tx", "ty").alias("h"))
    else:
        h = _bounds_to(g, _refs(g, kind, k, cols), "length", goals, c)
    return measures.accessed_closed(start, q, h)


def _closed_sql(kind, k=0, cols=0) -> str:
    if kind == "refs":
        extra = f", {_refs_sql('grid', k, cols)}, rs AS (SELECT node_id AS s FROM refs), {sql_dist('fwd', 'rs', 'length', True)}, hh AS (SELECT b.node_id AS t, a.node_id, max(abs(a.d - b.d)) AS h FROM fwd a JOIN fwd b USING (s) WHERE b.node_id IN (SELECT t FROM goals) GROUP BY ALL)"
    elif kind == "euclid":
        extra = ", hh AS (SELECT g.t, n.node_id, sqrt(power(n.x - p.x, 2) + power(n.y - p.y, 2)) AS h FROM nodes n, goals g JOIN nodes p ON p.node_id = g.t)"
    else:
        extra = ", hh AS (SELECT g.t, n.node_id, 0 AS h FROM nodes n, goals g)"
    return f"""WITH RECURSIVE {sql_net('customer')}, {_QUERIES_SQL}, qs AS (SELECT s FROM starts), {sql_dist('exact', 'qs', 'length')}{extra}
SELECT q.qid, count(*) FILTER (x.d + hh.h <= g.d + 1e-9) AS accessed FROM routes q JOIN exact g ON g.s = q.s AND g.node_id = q.t JOIN exact x ON x.s = q.s JOIN hh ON hh.t = q.t AND hh.node_id = x.node_id GROUP BY q.qid"""


def _refs_sweep(spark, sf_dir, kind) -> DataFrame:
    """Accessed nodes over the query set for growing numbers of references, artificial weights.

    Counted as what a search with the bound touches, free of ties (measures.accessed_closed), so the
    vectors of all nodes stay in Spark: 64 references of a large network are more than the driver holds.
    """
    g = net(spark, sf_dir, "customer")
    q, c = query_set(g.nodes).cache(), csr(g, "time")
    out = None
    n = g.nodes.count()
    start = distances.cut(distances.distances(g, q.select("s").distinct(), "time", graph=c))
    goals = q.select("t").distinct()
    for side in SIDES:
        k = side * side
        r = _refs(g, kind, *((side, side) if kind == "grid" else (k,)))
        got = measures.accessed_closed(start, q, _bounds_to(g, r, "time", goals, c)).agg(F.sum("accessed").alias("accessed_total"))
        m = r.count()
        row = got.select(F.lit(k).alias("k"), F.lit(m).cast("long").alias("n_distinct"), F.lit(measures.space(n, m)).cast("long").alias("bytes"), "accessed_total")
        out = row if out is None else out.unionByName(row)
    return out


def _refs_sweep_sql(kind) -> str:
    def one(side: int) -> str:
        k = side * side
        return f"""SELECT * FROM (WITH RECURSIVE {sql_net('customer')}, {_QUERIES_SQL}, qs AS (SELECT s FROM starts), {sql_dist('exact', 'qs', 'time')},
{_refs_sql(kind, *((side, side) if kind == 'grid' else (k,)))}, rs AS (SELECT node_id AS s FROM refs), {sql_dist('fwd', 'rs', 'time', True)},
hh AS (SELECT b.node_id AS t, a.node_id, max(abs(a.d - b.d)) AS h FROM fwd a JOIN fwd b USING (s) WHERE b.node_id IN (SELECT t FROM goals) GROUP BY ALL)
SELECT {k} AS k, (SELECT count(*) FROM refs) AS n_distinct, (SELECT count(*) FROM refs) * (SELECT count(*) FROM nodes) * 8 AS bytes, count(*) FILTER (x.d + hh.h <= g.d) AS accessed_total
FROM routes q JOIN exact g ON g.s = q.s AND g.node_id = q.t JOIN exact x ON x.s = q.s JOIN hh ON hh.t = q.t AND hh.node_id = x.node_id)"""

    return " UNION ALL ".join(one(s) for s in SIDES)


def _sparse_setting(spark, sf_dir, rows=3, cols=3, attr="length"):
    g = net(spark, sf_dir, "customer")
    c = csr(g, attr)
    emb = embed.build(g, refs.grid(g, rows, cols), attr).cache()
    return g, query_set(g.nodes).cache(), c, emb


def _sparse_row(g, q, c, emb, kept, attr, label: dict) -> DataFrame:
    """One setting: sizes, accessed nodes with and without the restriction, wrong costs."""
    full = search.run_astar(q, search.space(g, attr, emb, graph=c), "refs")
    got = search.run_hybrid(q, search.space(g, attr, embed.restrict(emb, kept), graph=c))
    exact = full.agg(F.sum("accessed_total").alias("full_accessed"))
    wrong = measures.mismatches(got, full)
    base = measures.accessed(got).select("accessed_surround", "accessed_forward", "accessed_total")
    n = kept.agg(F.count("*").alias("n_embedded"))
    return base.crossJoin(exact).crossJoin(wrong).crossJoin(n).select(*(F.lit(v).alias(name) for name, v in label.items()), "n_embedded", "accessed_surround", "accessed_forward", "full_accessed", "mismatches")


def _w_sparse(spark, sf_dir, kind) -> DataFrame:
    g, q, c, emb = _sparse_setting(spark, sf_dir)
    out = None
    for eps in EPSILONS:
        rule = choose.by_rule(g, "length", "gap", eps, c).cache()
        size = rule.count()
        kept = {"rule": lambda: rule, "list": lambda: choose.by_rule(g, "length", "chain", eps, c).cache(), "random": lambda: choose.hashed_sample(g, size), "every_jth": lambda: choose.evenly(g, size)}[kind]()
        row = _sparse_row(g, q, c, emb, kept, "length", {"eps": eps})
        out = row if out is None else out.unionByName(row)
    return out


def _by_choice(found: DataFrame, choices: dict, k: int) -> DataFrame:
    """Sizes and means of each choice, with the mean and costs of the full embedding beside them."""
    mine = Window.partitionBy("qid")
    full = lambda col: F.max(F.when(F.col("choice") == "full", F.col(col))).over(mine)
    sizes = F.create_map(*(F.lit(x) for name, kept in choices.items() for x in (name, len(kept))))
    by = found.withColumn("full_cost", full("cost")).withColumn("full_total", full("accessed_total")).where("choice <> 'full'").groupBy("choice").agg(
        F.avg("accessed_surround").alias("accessed_surround"), F.avg("accessed_forward").alias("accessed_forward"), F.avg("accessed_total").alias("accessed_total"),
        F.avg("full_total").alias("full_accessed"), F.count_if(~F.col("cost").eqNullSafe(F.col("full_cost"))).alias("mismatches"))
    return by.select("choice", F.lit(k).alias("k"), sizes[F.col("choice")].cast("long").alias("n_embedded"), (sizes[F.col("choice")] * F.lit(8 * k)).cast("long").alias("bytes"), "accessed_surround", "accessed_forward", "accessed_total", "full_accessed", F.round(100 * (F.col("accessed_total") / F.col("full_accessed") - 1), 3).alias("overhead_pct"), "mismatches")


_KEPT_SQL = "SELECT node_id FROM nodes ORDER BY md5('emb:' || node_id), node_id LIMIT 294"
SEEDS = ("ref", "ref1", "ref2", "ref3", "ref4")


def _bound_euclid(spark, sf_dir) -> DataFrame:
    g = net(spark, sf_dir, "customer")
    q, p = query_set(g.nodes), g.nodes
    starts = p.select(F.col("node_id").alias("s"), F.col("x").alias("x1"), F.col("y").alias("y1")).join(F.broadcast(q), "s")
    ends = p.select(F.col("node_id").alias("t"), F.col("x").alias("x2"), F.col("y").alias("y2")).join(F.broadcast(starts), "t")
    return ends.join(_exact(g, q, "length", csr(g, "length")), ["s", "t"]).select("qid", F.floor(bound.euclid("x1", "y1", "x2", "y2") + 1e-6).alias("bound"), "exact")


def _bound_sparse(spark, sf_dir) -> DataFrame:
    """The bound of a sparse embedding: zero unless both ends keep a vector."""
    g = net(spark, sf_dir, "customer")
    kept = choose.hashed_sample(g, 294)
    both = query_set(g.nodes).join(kept.select(F.col("node_id").alias("s")), "s", "left_semi").join(kept.select(F.col("node_id").alias("t")), "t", "left_semi").select("qid", F.lit(True).alias("both"))
    return _pairs_with_bound(spark, sf_dir, "grid", 3, 3).join(both, "qid", "left").select("qid", F.when(F.col("both"), F.col("bound")).otherwise(0).alias("bound"), "exact")


def _bound_sparse_sql() -> str:
    ends = f"SELECT * FROM (WITH {sql_net('customer')}, {_QUERIES_SQL}, kept AS ({_KEPT_SQL}) SELECT qid, s IN (SELECT node_id FROM kept) AND t IN (SELECT node_id FROM kept) AS both_kept FROM routes)"
    return f"SELECT b.qid, CASE WHEN e.both_kept THEN b.bound ELSE 0 END AS bound, b.exact FROM ({_bound_sql('grid', 3, 3)}) b JOIN ({ends}) e ON e.qid = b.qid"


def _euclid_vs_refs(spark, sf_dir) -> DataFrame:
    """Straight lines against references on length, and the arcs that forbid straight lines on each attribute."""
    g, out = net(spark, sf_dir, "customer"), None
    for name, kind in (("euclid", "euclid"), ("refs", "grid"), ("zero", "zero")):
        row = _closed(spark, sf_dir, kind, 3, 3).agg(F.sum("accessed").alias("n")).select(F.lit("accessed_" + name).alias("measure"), "n")
        out = row if out is None else out.unionByName(row)
    for attr in ("length", "toll"):
        out = out.unionByName(graph.inadmissible_arcs(g, attr).agg(F.count("*").alias("n")).select(F.lit("inadmissible_" + attr).alias("measure"), "n"))
    return out


def _euclid_vs_refs_sql() -> str:
    rows = [f"SELECT 'accessed_{name}' AS measure, sum(accessed)::BIGINT AS n FROM ({_closed_sql(name, 3, 3)})" for name in ("euclid", "refs", "zero")]
    for attr in ("length", "toll"):
        rows.append(f"SELECT 'inadmissible_{attr}', count(*) FROM (WITH {sql_net('customer')} SELECT 1 FROM edges JOIN nodes a ON a.node_id = src JOIN nodes b ON b.node_id = dst WHERE {attr} < sqrt(power(a.x - b.x, 2) + power(a.y - b.y, 2)))")
    return " UNION ALL ".join(rows)


def _seed_spread(spark, sf_dir) -> DataFrame:
    """Accessed nodes for random references of several seeds: the variation over repeated runs."""
    g = net(spark, sf_dir, "customer")
    q, c, out = query_set(g.nodes).cache(), csr(g, "time"), None
    for seed in SEEDS:
        emb = embed.build(g, refs.random(g, 9, seed), "time")
        row = search.run_astar(q, search.space(g, "time", emb, graph=c), "refs", "shallow").agg(F.sum("accessed_total").alias("accessed_total")).select(F.lit(seed).alias("seed"), "accessed_total")
        out = row if out is None else out.unionByName(row)
    return out


def _seed_spread_sql() -> str:
    def one(seed: str) -> str:
        return f"""SELECT * FROM (WITH RECURSIVE {sql_net('customer')}, {_QUERIES_SQL}, qs AS (SELECT s FROM starts), {sql_dist('exact', 'qs', 'time')},
{_refs_sql('random', 9).replace("'ref:'", f"'{seed}:'")}, rs AS (SELECT node_id AS s FROM refs), {sql_dist('fwd', 'rs', 'time', True)},
hh AS (SELECT b.node_id AS t, a.node_id, max(abs(a.d - b.d)) AS h FROM fwd a JOIN fwd b USING (s) WHERE b.node_id IN (SELECT t FROM goals) GROUP BY ALL)
SELECT '{seed}' AS seed, count(*) FILTER (x.d + hh.h <= g.d) AS accessed_total
FROM routes q JOIN exact g ON g.s = q.s AND g.node_id = q.t JOIN exact x ON x.s = q.s JOIN hh ON hh.t = q.t AND hh.node_id = x.node_id)"""

    return " UNION ALL ".join(map(one, SEEDS))


def _blocks_routes(spark, sf_dir) -> DataFrame:
    g = net(spark, sf_dir, "customer")
    emb = embed.build(g, refs.grid(g, 3, 3), "length").cache()
    return blocks.search(g, query_set(g.nodes), "length", emb, parts=blocks.cells(g, 500)).select("qid", "cost")


def _hybrid_costs(spark, sf_dir, **options) -> DataFrame:
    g, q, c, emb = _sparse_setting(spark, sf_dir)
    sp = search.space(g, "length", embed.restrict(emb, choose.hashed_sample(g, 294)), graph=c)
    return search.run_hybrid(q, sp, **options)


def _route_sql(attr="length") -> str:
    return f"""WITH RECURSIVE {sql_net('customer')}, {_QUERIES_SQL}, qs AS (SELECT s FROM starts), {sql_dist('exact', 'qs', attr)}
SELECT q.qid, x.d AS cost FROM routes q JOIN exact x ON x.s = q.s AND x.node_id = q.t"""


def _literal_mismatch(spark, sf_dir) -> DataFrame:
    g, q, c, emb = _sparse_setting(spark, sf_dir)
    exact = search.run_astar(q, search.space(g, "length", None, graph=c))
    sp = search.space(g, "length", embed.restrict(emb, choose.hashed_sample(g, 294)), graph=c)
    out = None
    for name, o in {"literal": {"stop": "literal"}, "exact_key": {}, "goal_entry": {"stop": "goal_entry"}, "interior": {"border": "interior"}}.items():
        row = measures.mismatches(search.run_hybrid(q, sp, **o), exact).select(F.lit(name).alias("stop"), "mismatches")
        out = row if out is None else out.unionByName(row)
    return out


def _tightness(spark, sf_dir) -> DataFrame:
    out = None
    for kind, a in {"random": (9, 0), "margin": (9, 0), "grid": (3, 3)}.items():
        row = measures.tightness(_pairs_with_bound(spark, sf_dir, kind, *a)).select(F.lit(kind).alias("heuristic"), F.lit(9).alias("k"), "pairs", "exact_pairs", "sum_bound", "sum_exact")
        out = row if out is None else out.unionByName(row)
    return out


def _tightness_sql() -> str:
    return " UNION ALL ".join(f"SELECT '{kind}' AS heuristic, 9 AS k, count(*) AS pairs, count(*) FILTER (bound = exact) AS exact_pairs, sum(bound)::BIGINT AS sum_bound, sum(exact)::BIGINT AS sum_exact FROM ({_bound_sql(kind, *a)})" for kind, a in {"random": (9, 0), "margin": (9, 0), "grid": (3, 3)}.items())


def _margin_saturation(spark, sf_dir) -> DataFrame:
    g = net(spark, sf_dir, "customer")
    out = None
    for k in (4, 16, 64, 256):
        row = refs.margin(g, k).agg(F.count("*").alias("n_distinct")).select(F.lit(k).alias("n_requested"), "n_distinct")
        out = row if out is None else out.unionByName(row)
    return out


def _requests(spark, sf_dir) -> DataFrame:
    n = table(spark, sf_dir, "customer").count()
    k = F.get_json_object("props", "$.k").cast("long")
    return table(spark, sf_dir, "events").select("ts", "user_id", (F.col("user_id") % n).alias("s"), ((7 * k + F.col("user_id")) % n).alias("t"))


def _rollup(spark, sf_dir, cube=False) -> DataFrame:
    o = table(spark, sf_dir, "orders").select("o_orderstatus", "o_orderpriority")
    group = o.cube if cube else o.rollup
    return group("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"), F.grouping_id().cast("long").alias("level")).select("o_orderstatus", "o_orderpriority", "n", "level")


def _coverage(spark, sf_dir) -> DataFrame:
    g = net(spark, sf_dir, "supplier")
    return refs.covered_counts(g, "length")


def _max_gap(spark, sf_dir) -> DataFrame:
    g = net(spark, sf_dir, "customer")
    settings = spark.createDataFrame([(rule, eps) for rule in ("gap", "chain") for eps in EPSILONS], "rule string, eps long")

    def run(c, rows):
        out = []
        for r in rows:
            kept = set({"gap": choose.pick_gap, "chain": choose.pick_chain}[r["rule"]](c, r["eps"]))
            out.append((r["rule"], r["eps"], int(choose.max_gap(c, kept)), choose.max_surround(c, kept), len(kept)))
        return out

    return local_rows(settings.repartition(2 * len(EPSILONS)), csr(g, "length"), run, "rule string, eps long, max_gap long, max_surround long, n_embedded long")


def _multi_attr(spark, sf_dir) -> DataFrame:
    g = net(spark, sf_dir, "customer")
    q, out = query_set(g.nodes).cache(), None
    for a in ("length", "time", "toll", "hops"):
        c = csr(g, a)
        emb = embed.build(g, refs.grid(g, 3, 3), a)
        row = search.run_astar(q, search.space(g, a, emb, graph=c), "refs", "shallow").agg(F.sum("cost").alias("cost"), F.sum("accessed_total").alias("accessed_total")).select(F.lit(a).alias("attr"), "cost", "accessed_total")
        out = row if out is None else out.unionByName(row)
    return out


def _multi_attr_sql() -> str:
    def one(a: str) -> str:
        return f"""SELECT * FROM (WITH RECURSIVE {sql_net('customer')}, {_QUERIES_SQL}, qs AS (SELECT s FROM starts), {sql_dist('exact', 'qs', a)}, {_refs_sql('grid', 3, 3)}, rs AS (SELECT node_id AS s FROM refs), {sql_dist('fwd', 'rs', a, True)},
hh AS (SELECT b.node_id AS t, a.node_id, max(abs(a.d - b.d)) AS h FROM fwd a JOIN fwd b USING (s) WHERE b.node_id IN (SELECT t FROM goals) GROUP BY ALL)
SELECT '{a}' AS attr, sum(g.d) FILTER (x.node_id = q.t)::BIGINT AS cost, count(*) FILTER (x.d + hh.h <= g.d) AS accessed_total
FROM routes q JOIN exact g ON g.s = q.s AND g.node_id = q.t JOIN exact x ON x.s = q.s JOIN hh ON hh.t = q.t AND hh.node_id = x.node_id)"""

    return " UNION ALL ".join(map(one, ("length", "time", "toll", "hops")))


def _space_example(spark: SparkSession, sf_dir: str) -> DataFrame:
    nodes = net(spark, sf_dir, "customer").nodes.where("x is not null and y is not null")
    sizes = nodes.select(F.lit(50 * 8).cast("long").alias("b")).agg(F.coalesce(F.sum("b"), F.lit(0)).alias("bytes"))
    return sizes.select(F.lit("one attribute").alias("config"), "bytes").unionByName(sizes.select(F.lit("four attributes").alias("config"), (4 * F.col("bytes")).alias("bytes")))


def _edges(spark, sf_dir, name, directed=False) -> DataFrame:
    return (net_dir if directed else net)(spark, sf_dir, name).edges.select("src", "dst", "length", "time", "toll")


def _with_net(f, name="customer"):
    return lambda spark, sf_dir: f(net(spark, sf_dir, name))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = net(spark, sf_dir, "supplier")
    emb = embed.build(g, refs.grid(g, 3, 3), "length")
    return search.run_astar(query_set(g.nodes, 10, 10), search.space(g, "length", emb), "refs")


def _surround(spark, sf_dir, phase) -> DataFrame:
    g, q, c, emb = _sparse_setting(spark, sf_dir)
    return search.run_border(q, search.space(g, "length", embed.restrict(emb, choose.hashed_sample(g, 294)), graph=c), phase)


def _surround_sql(phase: str) -> str:
    region = """reg(s, node_id, d) USING KEY (s, node_id) AS (
  SELECT t, t, 0::BIGINT FROM goals
  UNION
  SELECT f.s, e.src, min(f.d + e.length) FROM reg f JOIN edges e ON e.dst = f.node_id LEFT JOIN recurring.reg r ON r.s = f.s AND r.node_id = e.src
  WHERE f.node_id NOT IN (SELECT node_id FROM kept) AND (r.d IS NULL OR f.d + e.length < r.d) GROUP BY f.s, e.src)"""
    kept = "kept AS (SELECT node_id FROM nodes ORDER BY md5('emb:' || node_id), node_id LIMIT 294)"
    if phase == "interior":
        return f"WITH RECURSIVE {sql_net('customer')}, {_QUERIES_SQL}, {kept}, {region} SELECT q.qid, reg.node_id, reg.d FROM routes q JOIN reg ON reg.s = q.t"
    return f"""WITH RECURSIVE {sql_net('customer')}, {_QUERIES_SQL}, {kept}, {region}, gs AS (SELECT t AS s FROM goals), {sql_dist('exact', 'gs', 'length', True)}
SELECT q.qid, reg.node_id, exact.d FROM routes q JOIN reg ON reg.s = q.t JOIN exact ON exact.s = reg.s AND exact.node_id = reg.node_id WHERE reg.node_id IN (SELECT node_id FROM kept)"""


def _estimate(spark, sf_dir) -> DataFrame:
    """Any-pair lower bounds from a sparse embedding, with the exact cost beside them."""
    g, q, c, emb = _sparse_setting(spark, sf_dir)
    got = search.run_estimate(q, search.space(g, "length", embed.restrict(emb, choose.hashed_sample(g, 294)), graph=c))
    exact = _exact(g, q, "length", c)
    return got.join(q, "qid").join(exact, ["s", "t"]).select("qid", F.col("bound").cast("long").alias("bound"), "exact")


_SQL_DEGREE = "SELECT n.node_id, count(DISTINCT e.dst)::BIGINT AS degree FROM nodes n LEFT JOIN (SELECT src, dst FROM edges UNION SELECT dst, src FROM edges) e ON e.src = n.node_id GROUP BY n.node_id"


def _catalog() -> dict[str, tuple]:
    """name -> (query, SQL or None)."""
    n = sql_net("customer")
    out: dict[str, tuple] = {
        "graph_nodes_customer": (lambda s, d: net(s, d, "customer").nodes, f"WITH {n} SELECT node_id, x, y FROM nodes"),
        "graph_edges_customer": (partial(_edges, name="customer"), f"WITH {n} SELECT * FROM edges"),
        "graph_edges_part": (partial(_edges, name="part"), f"WITH {sql_net('part')} SELECT * FROM edges"),
        "graph_edges_orders": (partial(_edges, name="orders"), f"WITH {sql_net('orders')} SELECT * FROM edges"),
        "graph_edges_directed": (partial(_edges, name="customer", directed=True), f"WITH {sql_net('customer', True)} SELECT * FROM edges"),
        "graph_degree_hist": (_with_net(lambda g: graph.degrees(g).groupBy("degree").agg(F.count("*").alias("n_nodes"))), f"WITH {n} SELECT degree, count(*) AS n_nodes FROM ({_SQL_DEGREE}) GROUP BY degree"),
        "degree_order_rank": (_with_net(lambda g: graph.degrees(g).select("node_id", "degree", F.rank().over(Window.orderBy(F.desc("degree"))).cast("long").alias("degree_rank"))), f"WITH {n} SELECT node_id, degree, rank() OVER (ORDER BY degree DESC) AS degree_rank FROM ({_SQL_DEGREE})"),
        "graph_validate": (lambda s, d: graph.validate(net_dir(s, d, "customer"), "length"), f"""WITH {sql_net('customer', True)} SELECT 'not_positive' AS rule, count(*) FILTER (NOT length > 0) AS arcs FROM edges
UNION ALL SELECT 'null_weight', count(*) FILTER (length IS NULL) FROM edges UNION ALL SELECT 'repeated', count(*) FROM (SELECT src, dst FROM edges GROUP BY ALL HAVING count(*) > 1)
UNION ALL SELECT 'dangling', count(*) FILTER (src NOT IN (SELECT node_id FROM nodes)) + count(*) FILTER (dst NOT IN (SELECT node_id FROM nodes)) FROM edges
UNION ALL SELECT 'one_way', count(*) FROM edges e WHERE NOT EXISTS (SELECT 1 FROM edges f WHERE f.src = e.dst AND f.dst = e.src AND f.length = e.length)"""),
        "trade_graph_edges": (lambda s, d: networks.trade_graph(s, d).edges.select("src", "dst", "quantity", "price", "days"), """WITH p AS (SELECT o_custkey::BIGINT AS a, l_suppkey::BIGINT + 1000000000 AS b, min(l_quantity)::BIGINT AS quantity, min(round(l_extendedprice * 100))::BIGINT AS price, min(abs(date_diff('day', o_orderdate::DATE, l_shipdate::DATE)) + 1)::BIGINT AS days
FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2) SELECT a AS src, b AS dst, quantity, price, days FROM p UNION ALL SELECT b, a, quantity, price, days FROM p"""),
        "knn_graph_edges": (networks.knn_graph, """WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings), d AS (SELECT a.vec_id AS src, b.vec_id AS dst, round(list_distance(a.e, b.e) * 10000)::BIGINT AS w FROM v a JOIN v b ON a.vec_id <> b.vec_id)
SELECT src, dst, w FROM d QUALIFY row_number() OVER (PARTITION BY src ORDER BY w, dst) <= 5"""),
        "page_link_edges": (lambda s, d: networks.page_graph(s, d).edges, """WITH f AS (SELECT DISTINCT page_id::BIGINT AS src, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages)
SELECT src, (dense_rank() OVER (ORDER BY href) + 1000000000)::BIGINT AS dst, 1::BIGINT AS w FROM f"""),
        "conv_chain_edges": (lambda s, d: networks.chain_graph(s, d).edges, """WITH l AS (SELECT conv_id * 1000 + turn AS a, conv_id * 1000 + lead(turn) OVER w AS b, 1 + abs(length(coalesce(text, '')) - lead(length(coalesce(text, ''))) OVER w) AS w FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn))
SELECT a AS src, b AS dst, w FROM l WHERE b IS NOT NULL UNION ALL SELECT b, a, w FROM l WHERE b IS NOT NULL"""),
        "mbr": (_with_net(refs.rectangle), f"WITH {n} SELECT min(x) AS x0, max(x) AS x1, min(y) AS y0, max(y) AS y1 FROM nodes"),
        "aux_margin_9": (_with_net(lambda g: refs.margin_points(g, 9)), f"WITH {n}, {_aux_sql('margin', 9)} SELECT aux_ix, ax, ay FROM aux"),
        "aux_grid_3x3": (_with_net(lambda g: refs.grid_points(g, 3, 3)), f"WITH {n}, {_aux_sql('grid', 3, 3)} SELECT aux_ix, ax, ay FROM aux"),
        "refs_random_9": (_with_net(lambda g: refs.random(g, 9)), f"WITH {n}, {_refs_sql('random', 9)} SELECT ref_ix, node_id FROM refs"),
        "refs_margin_9": (_with_net(lambda g: refs.margin(g, 9)), f"WITH {n}, {_refs_sql('margin', 9)} SELECT ref_ix, node_id FROM refs"),
        "refs_grid_3x3": (_with_net(lambda g: refs.grid(g, 3, 3)), f"WITH {n}, {_refs_sql('grid', 3, 3)} SELECT ref_ix, node_id FROM refs"),
        "refs_grid_5x9": (_with_net(lambda g: refs.grid(g, 5, 9)), f"WITH {n}, {_refs_sql('grid', 5, 9)} SELECT ref_ix, node_id FROM refs"),
        "refs_shared_nodes": (_with_net(lambda g: refs.nearest(refs.margin_points(g, 256), g.nodes).groupBy("node_id").agg(F.count("*").alias("points")).where("points > 1")), f"WITH {n}, {_aux_sql('margin', 256)} SELECT node_id, count(*) AS points FROM near GROUP BY node_id HAVING count(*) > 1"),
        "refs_margin_saturation": (_margin_saturation, " UNION ALL ".join(f"SELECT * FROM (WITH {n}, {_aux_sql('margin', k)} SELECT {k} AS n_requested, count(*) AS n_distinct FROM refs)" for k in (4, 16, 64, 256))),
        "refs_common_intersect": (_with_net(lambda g: refs.margin(g, 16).select("node_id").intersect(refs.grid(g, 4, 4).select("node_id"))), f"SELECT node_id FROM (WITH {n}, {_aux_sql('margin', 16)} SELECT node_id FROM refs) INTERSECT SELECT node_id FROM (WITH {n}, {_aux_sql('grid', 4, 4)} SELECT node_id FROM refs)"),
        "refs_only_grid_except": (_with_net(lambda g: refs.grid(g, 4, 4).select("node_id").subtract(refs.margin(g, 16).select("node_id"))), f"SELECT node_id FROM (WITH {n}, {_aux_sql('grid', 4, 4)} SELECT node_id FROM refs) EXCEPT SELECT node_id FROM (WITH {n}, {_aux_sql('margin', 16)} SELECT node_id FROM refs)"),
        "w_query_set": (_with_net(lambda g: query_set(g.nodes)), f"WITH {n}, {_QUERIES_SQL} SELECT * FROM routes"),
        "euclid_admissible_length": (_with_net(lambda g: graph.inadmissible_arcs(g, "length")), f"WITH {n} SELECT src, dst, length AS w FROM edges JOIN nodes a ON a.node_id = src JOIN nodes b ON b.node_id = dst WHERE length < sqrt(power(a.x - b.x, 2) + power(a.y - b.y, 2))"),
        "euclid_inadmissible_toll": (_with_net(lambda g: graph.inadmissible_arcs(g, "toll")), f"WITH {n} SELECT src, dst, toll AS w FROM edges JOIN nodes a ON a.node_id = src JOIN nodes b ON b.node_id = dst WHERE toll < sqrt(power(a.x - b.x, 2) + power(a.y - b.y, 2))"),
        "bare_edges_anti": (_with_net(lambda g: graph.bare(g, choose.hashed_sample(g, 294), "length")), f"WITH {n}, kept AS (SELECT node_id FROM nodes ORDER BY md5('emb:' || node_id), node_id LIMIT 294) SELECT src, dst, length AS w FROM edges WHERE src NOT IN (SELECT node_id FROM kept) AND dst NOT IN (SELECT node_id FROM kept)"),
        "choose_hashed_sample": (_with_net(lambda g: choose.hashed_sample(g, 294)), f"WITH {n} SELECT node_id FROM nodes ORDER BY md5('emb:' || node_id), node_id LIMIT 294"),
        "choose_every_jth": (_with_net(lambda g: choose.every_jth(g, 3)), f"WITH {n} SELECT node_id FROM nodes QUALIFY (row_number() OVER (ORDER BY node_id) - 1) % 3 = 0"),
        "choose_every_jth_hash": (_with_net(lambda g: choose.every_jth(g, 3, order="hash")), f"WITH {n} SELECT node_id FROM nodes QUALIFY (row_number() OVER (ORDER BY md5('jth:' || node_id), node_id) - 1) % 3 = 0"),
        "w_space_example": (_space_example, f"WITH {n} SELECT 'one attribute' AS config, count(*) * 50 * 8 AS bytes FROM nodes UNION ALL SELECT 'four attributes', count(*) * 50 * 8 * 4 FROM nodes"),
        "requests_window_tumbling": (lambda s, d: _requests(s, d).groupBy(F.window("ts", "1 day").alias("w")).agg(F.count("*").alias("requests"), F.count_distinct("s").alias("starts")).select(F.date_format("w.start", "yyyy-MM-dd").alias("day"), "requests", "starts"), "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) AS requests, count(DISTINCT user_id % (SELECT count(*) FROM customer)) AS starts FROM events GROUP BY 1"),
        "requests_window_sliding": (lambda s, d: _requests(s, d).groupBy(F.window("ts", "1 day", "6 hours").alias("w")).agg(F.count("*").alias("requests")).select(F.date_format("w.start", "yyyy-MM-dd HH:mm").alias("start"), "requests"), "SELECT strftime(time_bucket(INTERVAL '6 hours', ts, TIMESTAMP '1970-01-01') - k * INTERVAL '6 hours', '%Y-%m-%d %H:%M') AS start, count(*) AS requests FROM events, range(4) AS r(k) GROUP BY 1"),
        "measure_rollup": (_rollup, "SELECT o_orderstatus, o_orderpriority, count(*) AS n, grouping(o_orderstatus, o_orderpriority)::BIGINT AS level FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)"),
        "measure_cube": (partial(_rollup, cube=True), "SELECT o_orderstatus, o_orderpriority, count(*) AS n, grouping(o_orderstatus, o_orderpriority)::BIGINT AS level FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)"),
        "dist_from_sources_20": (_with_net(lambda g: distances.distances(g, query_set(g.nodes).select("s").distinct(), "length")), f"WITH RECURSIVE {n}, {_QUERIES_SQL}, qs AS (SELECT s FROM starts), {sql_dist('exact', 'qs', 'length')} SELECT * FROM exact"),
        "dist_waves_supplier": (_with_net(lambda g: distances.waves(g, g.nodes.orderBy("node_id").limit(3).select(F.col("node_id").alias("s")), "length"), "supplier"), f"WITH RECURSIVE {sql_net('supplier')}, qs AS (SELECT node_id AS s FROM nodes ORDER BY 1 LIMIT 3), {sql_dist('exact', 'qs', 'length')} SELECT * FROM exact"),
        "allpairs_supplier": (_with_net(lambda g: distances.floyd(g, "length"), "supplier"), f"WITH RECURSIVE {sql_net('supplier')}, qs AS (SELECT node_id AS s FROM nodes), {sql_dist('exact', 'qs', 'length')} SELECT * FROM exact"),
        "hops_from_node": (_with_net(lambda g: distances.distances(g, g.nodes.where("node_id = 0").select(F.col("node_id").alias("s")), "hops")), f"WITH RECURSIVE {n}, qs AS (SELECT 0::BIGINT AS s), {sql_dist('exact', 'qs', 'hops')} SELECT * FROM exact"),
        "component_label": (lambda s, d: distances.component_labels(networks.chain_graph(s, d)), "SELECT conv_id * 1000 + turn AS node_id, min(conv_id * 1000 + turn) OVER (PARTITION BY conv_id) AS label FROM conversations"),
        "emb_full_length": (partial(_emb_long, attr="length"), _emb_sql("length")),
        "emb_full_time": (partial(_emb_long, attr="time"), _emb_sql("time")),
        "emb_sparse_restrict": (partial(_emb_long, attr="length", keep=294), _emb_sql("length", 294)),
        "bound_embedded": (lambda s, d: _pairs_with_bound(s, d, "grid", 3, 3), _bound_sql("grid", 3, 3)),
        "bound_single_ref": (lambda s, d: _pairs_with_bound(s, d, "random", 1, 0), _bound_sql("random", 1, 0)),
        "bound_one_sided_directed": (lambda s, d: _pairs_with_bound(s, d, "grid", 3, 3, directed=True, mode="to_ref"), _bound_sql("grid", 3, 3, directed=True, mode="to_ref")),
        "bound_two_sided_directed": (lambda s, d: _pairs_with_bound(s, d, "grid", 3, 3, directed=True, mode="two_sided"), _bound_sql("grid", 3, 3, directed=True, mode="two_sided")),
        "admissibility_violations": (lambda s, d: measures.violations(_pairs_with_bound(s, d, "grid", 3, 3)), f"SELECT count(*) FILTER (bound > exact) AS violations FROM ({_bound_sql('grid', 3, 3)})"),
        "edge_redundancy_violations": (_with_net(lambda g: embed.redundancy_violations(g, embed.long_form(g, refs.grid(g, 3, 3), "length"), "length")), f"""WITH RECURSIVE {n}, {_refs_sql('grid', 3, 3)}, rs AS (SELECT node_id AS s FROM refs), {sql_dist('fwd', 'rs', 'length', True)}
SELECT e.src, e.dst, r.ref_ix FROM edges e JOIN fwd a ON a.node_id = e.src JOIN fwd b ON b.node_id = e.dst AND a.s = b.s JOIN refs r ON r.node_id = a.s WHERE a.d - b.d > e.length"""),
        "tightness_by_heuristic": (_tightness, _tightness_sql()),
        "coverage_pairs": (_coverage, f"""WITH RECURSIVE {sql_net('supplier')}, qs AS (SELECT node_id AS s FROM nodes), {sql_dist('exact', 'qs', 'length')}
SELECT a.s AS r, count(*) AS pairs FROM exact a JOIN exact b ON a.s = b.s AND a.node_id < b.node_id JOIN exact c ON c.s = a.node_id AND c.node_id = b.node_id WHERE c.d = abs(a.d - b.d) GROUP BY a.s"""),
        "accessed_closed_zero": (partial(_closed, kind="zero"), _closed_sql("zero")),
        "accessed_closed_euclid": (partial(_closed, kind="euclid"), _closed_sql("euclid")),
        "accessed_closed_refs": (partial(_closed, kind="grid", k=3, cols=3), _closed_sql("refs", 3, 3)),
        "w_refs_random": (partial(_refs_sweep, kind="random"), _refs_sweep_sql("random")),
        "w_refs_margin": (partial(_refs_sweep, kind="margin"), _refs_sweep_sql("margin")),
        "w_refs_grid": (partial(_refs_sweep, kind="grid"), _refs_sweep_sql("grid")),
        "w_multi_attr": (_multi_attr, _multi_attr_sql()),
        "surround_phase1": (partial(_surround, phase="interior"), _surround_sql("interior")),
        "border_exact": (partial(_surround, phase="exact"), _surround_sql("exact")),
        "route_cost_full": (_with_net(lambda g: search.run_astar(query_set(g.nodes), search.space(g, "length", embed.build(g, refs.grid(g, 3, 3), "length")), "refs").select("qid", "cost")), _route_sql()),
        "route_cost_hybrid": (lambda s, d: _hybrid_costs(s, d).select("qid", "cost"), _route_sql()),
        "route_cost_interior": (lambda s, d: _hybrid_costs(s, d, border="interior").select("qid", "cost"), _route_sql()),
        "route_cost_goal_entry": (lambda s, d: _hybrid_costs(s, d, stop="goal_entry").select("qid", "cost"), _route_sql()),
        "accessed_hybrid": (lambda s, d: measures.accessed(_hybrid_costs(s, d)), None),
        "surround_stats": (lambda s, d: measures.surround_stats(_hybrid_costs(s, d)), None),
        "literal_stop_mismatch": (_literal_mismatch, None),
        "choose_gap_rule": (_with_net(lambda g: choose.by_rule(g, "length", "gap", 400)), None),
        "choose_chain_rule": (_with_net(lambda g: choose.by_rule(g, "length", "chain", 400)), None),
        "max_gap_audit": (_max_gap, None),
        "w_sparse_rule": (partial(_w_sparse, kind="rule"), None),
        "w_sparse_list": (partial(_w_sparse, kind="list"), None),
        "w_sparse_random": (partial(_w_sparse, kind="random"), None),
        "w_sparse_every_jth": (partial(_w_sparse, kind="every_jth"), None),
        "w_euclid_vs_refs": (_euclid_vs_refs, _euclid_vs_refs_sql()),
        "w_seed_spread": (_seed_spread, _seed_spread_sql()),
        "bound_euclid": (_bound_euclid, f"""WITH RECURSIVE {n}, {_QUERIES_SQL}, qs AS (SELECT s FROM starts), {sql_dist('exact', 'qs', 'length')}
SELECT q.qid, floor(sqrt(power(a.x - b.x, 2) + power(a.y - b.y, 2)) + 1e-6)::BIGINT AS bound, e.d AS exact FROM routes q JOIN nodes a ON a.node_id = q.s JOIN nodes b ON b.node_id = q.t JOIN exact e ON e.s = q.s AND e.node_id = q.t"""),
        "bound_sparse_zero": (_bound_sparse, _bound_sparse_sql()),
        "route_cost_blocks": (_blocks_routes, _route_sql()),
    }
    return out


def _all() -> dict[str, tuple]:
    from netdist import experiments, methods

    return _catalog() | methods.catalog() | experiments.catalog()


def queries() -> dict:
    return {name: q for name, (q, _) in _all().items()}


def oracle_sql() -> dict[str, str]:
    return {name: sql for name, (_, sql) in _all().items() if sql}
