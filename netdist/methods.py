"""One query for each method, measure and variant that no experiment shows by itself, with its DuckDB twin."""

from __future__ import annotations

import uuid
from functools import partial

from pyspark.sql import DataFrame, Window, functions as F

from netdist.functions import bound
from netdist.operators import choose, distances, embed, frontier, graph, measures, refs, search
from netdist.operators.distances import shared_dir
from netdist.plans.executor import csr, local_rows
from netdist.sources import networks, tables
from netdist.sources.networks import net, net_dir, query_set
from netdist.workloads import _QUERIES_SQL, _bound_sql, _closed_sql, _emb_sql, _hybrid_costs, _refs_sql, _requests, _route_sql, _seed_spread, _seed_spread_sql, _sparse_setting, _tightness, _tightness_sql, sql_dist, sql_net

_KEPT = "kept AS (SELECT node_id FROM nodes ORDER BY md5('emb:' || node_id), node_id LIMIT {n})"
_GRID = f"{_refs_sql('grid', 3, 3)}, rs AS (SELECT node_id AS s FROM refs), {sql_dist('fwd', 'rs', 'length', True)}"


def _city(spark, sf_dir):
    g = net(spark, sf_dir, "customer")
    return g, refs.grid(g, 3, 3)


# ---------------------------------------------------------------- bounds


def _ends(spark, sf_dir, emb: DataFrame) -> DataFrame:
    """The query set with both ends' vectors (fs, ft), null where there is none."""
    q = query_set(net(spark, sf_dir, "customer").nodes)
    u = emb.select(F.col("node_id").alias("s"), F.col("fwd").alias("fs"))
    v = emb.select(F.col("node_id").alias("t"), F.col("fwd").alias("ft"))
    return q.join(u, "s", "left").join(v, "t", "left")


def _bound_sparse(spark, sf_dir) -> DataFrame:
    g, r = _city(spark, sf_dir)
    emb = embed.restrict(embed.build(g, r, "length"), choose.hashed_sample(g, 294))
    return _ends(spark, sf_dir, emb).select("qid", bound.sparse(F.col("fs"), F.col("ft"), "symmetric").cast("long").alias("bound"))


def _bound_sparse_sql() -> str:
    return f"""WITH RECURSIVE {sql_net('customer')}, {_QUERIES_SQL}, {_KEPT.format(n=294)}, {_GRID}
SELECT q.qid, CASE WHEN q.s IN (SELECT node_id FROM kept) AND q.t IN (SELECT node_id FROM kept) THEN max(abs(u.d - v.d)) ELSE 0 END::BIGINT AS bound
FROM routes q JOIN fwd u ON u.node_id = q.s JOIN fwd v ON v.node_id = q.t AND v.s = u.s GROUP BY q.qid, q.s, q.t"""


def _bound_narrow(spark, sf_dir, kind) -> DataFrame:
    """The bound from four-byte vectors, less what rounding may have added."""
    g, r = _city(spark, sf_dir)
    narrow = embed.quantise(embed.build(g, r, "length"), kind)
    slack = narrow.agg(F.max("slack").alias("slack"))
    ends = _ends(spark, sf_dir, narrow.withColumn("fwd", F.col("fwd").cast("array<double>"))).crossJoin(F.broadcast(slack))
    return ends.select("qid", (bound.sparse(F.col("fs"), F.col("ft"), "symmetric") - F.col("slack")).cast("long").alias("bound"))


def _bound_wide(spark, sf_dir) -> DataFrame:
    """The bound over columns f0..f8 instead of arrays: the layout that stays in generated code."""
    g, r = _city(spark, sf_dir)
    ends = _ends(spark, sf_dir, embed.build(g, r, "length"))
    return ends.select("qid", *(F.col(a)[i].alias(f"{b}{i}") for a, b in (("fs", "u"), ("ft", "v")) for i in range(9))).select("qid", bound.wide("u", "v", 9, "symmetric").cast("long").alias("bound"))


def _inherited(spark, sf_dir) -> DataFrame:
    """Path bounds after the first arc of each query: the greatest of the start's bound, the cost so far and cost plus bound."""
    g, r = _city(spark, sf_dir)
    emb = embed.build(g, r, "length")
    starts = _ends(spark, sf_dir, emb).withColumn("f", bound.embedded(F.col("fs"), F.col("ft"), "symmetric"))
    near = starts.join(g.attr("length"), F.col("s") == F.col("src")).join(emb.select(F.col("node_id").alias("dst"), F.col("fwd").alias("fv")), "dst")
    h = bound.embedded(F.col("fv"), F.col("ft"), "symmetric")
    return near.select("qid", "dst", bound.inherit(F.col("f"), F.col("w").cast("double"), h).cast("long").alias("f"))


_INHERITED_SQL = f"""WITH RECURSIVE {sql_net('customer')}, {_QUERIES_SQL}, {_GRID},
hh AS (SELECT b.node_id AS t, a.node_id, max(abs(a.d - b.d)) AS h FROM fwd a JOIN fwd b USING (s) WHERE b.node_id IN (SELECT t FROM goals) GROUP BY ALL)
SELECT q.qid, e.dst, greatest(f.h, e.length, e.length + c.h)::BIGINT AS f FROM routes q JOIN edges e ON e.src = q.s JOIN hh f ON f.t = q.t AND f.node_id = q.s JOIN hh c ON c.t = q.t AND c.node_id = e.dst"""


def _neighbour_interval(spark, sf_dir) -> DataFrame:
    """For arcs into nodes without a vector: the interval that a neighbour's vector leaves for each reference, and whether it is right."""
    g, r = _city(spark, sf_dir)
    emb = embed.build(g, r, "length").cache()
    bare = emb.join(choose.hashed_sample(g, 750).select("node_id"), "node_id", "left_anti").select(F.col("node_id").alias("dst"), F.col("fwd").alias("true"))
    near = g.attr("length").join(bare, "dst").join(emb.select(F.col("node_id").alias("src"), "fwd"), "src")
    at = near.select("src", "dst", "true", F.posexplode(bound.neighbour_interval(F.col("fwd"), F.col("w").cast("double"))).alias("ref_ix", "i"))
    value = F.col("true")[F.col("ref_ix")]
    return at.select("src", "dst", "ref_ix", F.col("i.low").cast("long").alias("low"), F.col("i.high").cast("long").alias("high"), ((F.col("i.low") <= value) & (value <= F.col("i.high"))).alias("holds"))


_INTERVAL_SQL = f"""WITH RECURSIVE {sql_net('customer')}, {_KEPT.format(n=750)}, {_GRID}
SELECT e.src, e.dst, r.ref_ix, greatest(0, u.d - e.length)::BIGINT AS low, (u.d + e.length)::BIGINT AS high, v.d BETWEEN greatest(0, u.d - e.length) AND u.d + e.length AS holds
FROM edges e JOIN fwd u ON u.node_id = e.src JOIN fwd v ON v.node_id = e.dst AND v.s = u.s JOIN refs r ON r.node_id = u.s WHERE e.dst NOT IN (SELECT node_id FROM kept)"""


def _estimate_sql() -> str:
    def region(name: str, ends: str, tail: str, head: str) -> str:
        return f"""{name}(s, node_id, d) USING KEY (s, node_id) AS (
  SELECT s, s, 0::BIGINT FROM {ends}
  UNION
  SELECT f.s, e.{head}, min(f.d + e.length) FROM {name} f JOIN edges e ON e.{tail} = f.node_id LEFT JOIN recurring.{name} r ON r.s = f.s AND r.node_id = e.{head}
  WHERE f.node_id NOT IN (SELECT node_id FROM kept) AND (r.d IS NULL OR f.d + e.length < r.d) GROUP BY f.s, e.{head})"""

    return f"""WITH RECURSIVE {sql_net('customer')}, {_QUERIES_SQL}, {_KEPT.format(n=294)}, {_GRID}, qs AS (SELECT s FROM starts), gs AS (SELECT t AS s FROM goals),
{region('off', 'qs', 'src', 'dst')}, {region('inward', 'gs', 'dst', 'src')}, {sql_dist('exact', 'qs', 'length')},
far AS (SELECT a.node_id AS u, b.node_id AS v, max(abs(a.d - b.d)) AS h FROM fwd a JOIN fwd b USING (s) WHERE a.node_id IN (SELECT node_id FROM kept) AND b.node_id IN (SELECT node_id FROM kept) GROUP BY ALL),
through AS (SELECT q.qid, min(a.d + far.h + b.d) AS d FROM routes q JOIN off a ON a.s = q.s JOIN inward b ON b.s = q.t JOIN far ON far.u = a.node_id AND far.v = b.node_id GROUP BY q.qid)
SELECT q.qid, (CASE WHEN q.s = q.t THEN 0 ELSE least(coalesce(g.d, 1e15), CASE WHEN q.s IN (SELECT node_id FROM kept) OR q.t IN (SELECT node_id FROM kept) THEN 1e15 ELSE coalesce(i.d, 1e15) END) END)::BIGINT AS bound, x.d AS exact
FROM routes q LEFT JOIN through g USING (qid) LEFT JOIN inward i ON i.s = q.t AND i.node_id = q.s JOIN exact x ON x.s = q.s AND x.node_id = q.t"""


# ---------------------------------------------------------------- embeddings


def _all_attributes(spark, sf_dir) -> DataFrame:
    g, r = _city(spark, sf_dir)
    every = embed.build_all(g, r, ["length", "time", "toll", "hops"])
    return every.select("attr", "node_id", F.posexplode("fwd").alias("ref_ix", "v")).select("attr", "node_id", "ref_ix", F.col("v").cast("long").alias("d"))


def _all_attributes_sql() -> str:
    return " UNION ALL ".join(f"SELECT '{a}' AS attr, node_id, ref_ix, d FROM ({_emb_sql(a)})" for a in ("length", "time", "toll", "hops"))


def _reloaded(spark, sf_dir) -> DataFrame:
    """An embedding written by attribute and read again."""
    g, r = _city(spark, sf_dir)
    path = f"{shared_dir(spark)}/embeddings/{uuid.uuid4().hex}"
    tables.save_embedding(embed.build(g, r, "length"), path)
    return tables.load_embedding(spark, path).where("attr = 'length'").select("node_id", F.posexplode("fwd").alias("ref_ix", "v")).select("node_id", "ref_ix", F.col("v").cast("long").alias("d"))


def _batched(spark, sf_dir) -> DataFrame:
    g, r = _city(spark, sf_dir)
    return embed.long_form(g, r, "length", batch=4).select("node_id", "ref_ix", "d")


def _space(spark, sf_dir, which) -> DataFrame:
    """Bytes counted from the components of real embeddings."""
    g, r = _city(spark, sf_dir)
    emb = embed.build(g, r, "length")
    made = {
        "space_full": lambda: {"all nodes, 9 references": (emb, 8), "four-byte components": (embed.quantise(emb), 4)},
        "space_sparse": lambda: {f"{k} nodes, 9 references": (embed.restrict(emb, choose.hashed_sample(g, k)), 8) for k in (294, 750)},
        "space_multi_attr": lambda: {"two attributes": (embed.build_all(g, r, ["length", "time"]), 8), "two-sided": (embed.build(net_dir(spark, sf_dir, "customer"), r, "length", "two_sided"), 8)},
    }[which]()
    out = None
    for name, (e, width) in made.items():
        parts = sum((F.coalesce(F.size(c), F.lit(0)) for c in ("fwd", "bwd") if c in e.columns), F.lit(0))
        row = e.agg(F.sum(parts * width).cast("long").alias("bytes")).select(F.lit(name).alias("config"), "bytes")
        out = row if out is None else out.unionByName(row)
    return out


def _space_sql(which) -> str:
    base = f"SELECT * FROM (WITH {sql_net('customer')}, {_refs_sql('grid', 3, 3)} SELECT '{{}}' AS config, ({{}} * (SELECT count(*) FROM refs) * {{}})::BIGINT AS bytes)"
    n = "(SELECT count(*) FROM nodes)"
    rows = {
        "space_full": [("all nodes, 9 references", n, 8), ("four-byte components", n, 4)],
        "space_sparse": [(f"{k} nodes, 9 references", f"least({k}, {n})", 8) for k in (294, 750)],
        "space_multi_attr": [("two attributes", n, 16)],
    }[which]
    two_sided = f"""SELECT * FROM (WITH RECURSIVE {sql_net('customer', True)}, {_refs_sql('grid', 3, 3)}, rs AS (SELECT node_id AS s FROM refs), {sql_dist('fwd', 'rs', 'length', True)}, {sql_dist('bwd', 'rs', 'length')}
SELECT 'two-sided' AS config, ((SELECT count(DISTINCT node_id) FROM fwd) + (SELECT count(DISTINCT node_id) FROM bwd)) * (SELECT count(*) FROM refs) * 8 AS bytes)"""
    return " UNION ALL ".join([base.format(*r) for r in rows] + [two_sided] * (which == "space_multi_attr"))


# ---------------------------------------------------------------- searches


def _baseline(spark, sf_dir, kind) -> DataFrame:
    """Searches without vectors: forward (zero, euclid) and from the target (reverse)."""
    g, _ = _city(spark, sf_dir)
    return search.run_astar(query_set(g.nodes), search.space(g, "length"), kind, "shallow").select("qid", "cost")


def _frontier(spark, sf_dir) -> DataFrame:
    """Set-oriented rounds on the smallest network, with vectors at half of its nodes."""
    g = net(spark, sf_dir, "supplier")
    emb = embed.restrict(embed.build(g, refs.grid(g, 3, 3), "length"), choose.hashed_sample(g, 50))
    return frontier.search(g, query_set(g.nodes, 4, 4), "length", emb)[0].select("qid", "cost")


def _frontier_sql() -> str:
    return f"""WITH RECURSIVE {sql_net('supplier')}, {_QUERIES_SQL.replace('20', '4')}, qs AS (SELECT s FROM starts), {sql_dist('exact', 'qs', 'length')}
SELECT q.qid, x.d AS cost FROM routes q JOIN exact x ON x.s = q.s AND x.node_id = q.t"""


def _paths(spark, sf_dir) -> DataFrame:
    """Costs of the returned paths, summed over their arcs, and whether they lead from s to t without a gap."""
    g, _ = _city(spark, sf_dir)
    found = _hybrid_costs(spark, sf_dir).select("qid", "cost", "path")
    step = found.select("qid", F.explode(F.sequence(F.lit(1), F.size("path"))).alias("i"), "path").where("i < size(path)").select("qid", F.col("path")[F.col("i") - 1].alias("src"), F.col("path")[F.col("i")].alias("dst"))
    sums = step.join(g.attr("length"), ["src", "dst"], "left").groupBy("qid").agg(F.sum("w").alias("walked"), F.count_if(F.col("w").isNull()).alias("gaps"))
    ends = found.join(query_set(g.nodes), "qid").join(sums, "qid", "left")
    whole = (F.element_at("path", 1) == F.col("s")) & (F.element_at("path", -1) == F.col("t")) & (F.coalesce("gaps", F.lit(0)) == 0)
    return ends.select("qid", F.coalesce("walked", F.lit(0)).alias("cost"), whole.alias("whole"))


def _sound_rules(spark, sf_dir) -> DataFrame:
    """Wrong costs of the sound stop rules and of the hybrid search with nothing and with everything embedded: none."""
    g, q, c, emb = _sparse_setting(spark, sf_dir)
    exact = search.run_astar(q, search.space(g, "length", None, graph=c)).select("qid", "cost").cache()
    sp, out = search.space(g, "length", embed.restrict(emb, choose.hashed_sample(g, 294)), graph=c), None
    whole = search.space(g, "length", emb, graph=c)
    for name, space, o in (("exact_key", sp, {}), ("goal_entry", sp, {"stop": "goal_entry"}), ("interior", sp, {"border": "interior"}), ("not inherited", sp, {"inherit": False}), ("no border minimum", sp, {"use_border_min": False}), ("nothing embedded", whole.keeping([]), {}), ("all embedded", whole, {})):
        row = measures.mismatches(search.run_hybrid(q, space, **o), exact).select(F.lit(name).alias("rule"), "mismatches")
        out = row if out is None else out.unionByName(row)
    return out


def _visited(spark, sf_dir) -> DataFrame:
    g, r = _city(spark, sf_dir)
    got = search.run_astar(query_set(g.nodes), search.space(g, "length", embed.build(g, r, "length")), "refs", "shallow")
    return measures.visited_share(got, g.nodes.count()).select(F.round("share", 6).alias("share"))


# ---------------------------------------------------------------- choices, references, statistics


def _audit(spark, sf_dir) -> DataFrame:
    """The longest gap and the largest surround that a random half of the nodes leaves."""
    g, _ = _city(spark, sf_dir)
    c = csr(g, "length")
    kept = {c.at(r.node_id) for r in choose.hashed_sample(g, 750).collect()}
    return local_rows(spark.range(1).coalesce(1), c, lambda c, rows: [(int(choose.max_gap(c, kept)), choose.max_surround(c, kept)) for _ in rows], "max_gap long, max_surround long")


_AUDIT_SQL = f"""WITH RECURSIVE {sql_net('customer')}, {_KEPT.format(n=750)}, bare AS (SELECT node_id AS s FROM nodes WHERE node_id NOT IN (SELECT node_id FROM kept)),
gap(s, node_id, d) USING KEY (s, node_id) AS (
  SELECT s, s, 0::BIGINT FROM bare
  UNION
  SELECT f.s, e.dst, min(f.d + e.length) FROM gap f JOIN edges e ON e.src = f.node_id JOIN bare ON bare.s = e.dst LEFT JOIN recurring.gap r ON r.s = f.s AND r.node_id = e.dst
  WHERE r.d IS NULL OR f.d + e.length < r.d GROUP BY f.s, e.dst),
rim AS (SELECT DISTINCT s, node_id FROM gap UNION SELECT gap.s, e.src FROM gap JOIN edges e ON e.dst = gap.node_id WHERE e.src IN (SELECT node_id FROM kept))
SELECT (SELECT max(d) FROM gap)::BIGINT AS max_gap, (SELECT max(n) FROM (SELECT count(*) AS n FROM rim GROUP BY s))::BIGINT AS max_surround"""


def _tree_sql() -> str:
    return f"""WITH RECURSIVE {sql_net('customer')}, {_QUERIES_SQL}, qs AS (SELECT s FROM starts), {sql_dist('exact', 'qs', 'length')},
up AS (SELECT x.s, x.node_id, arg_min(u.node_id, (u.d, u.node_id)) AS parent FROM exact x JOIN edges e ON e.dst = x.node_id JOIN exact u ON u.s = x.s AND u.node_id = e.src AND u.d + e.length = x.d WHERE x.node_id <> x.s GROUP BY ALL),
depth(s, node_id, hops) AS (SELECT s, s, 0::BIGINT FROM qs UNION ALL SELECT up.s, up.node_id, hops + 1 FROM depth JOIN up ON up.s = depth.s AND up.parent = depth.node_id)
SELECT d.s, count(*) AS leaves, round(avg(hops), 6) AS mean_hops FROM depth d WHERE NOT EXISTS (SELECT 1 FROM up WHERE up.s = d.s AND up.parent = d.node_id) GROUP BY d.s"""


_TREE_NET_SQL = """links AS (SELECT n_nationkey::BIGINT AS a, n_regionkey::BIGINT + 1000 AS b, n_nationkey::BIGINT + 1 AS length FROM nation UNION ALL SELECT r_regionkey::BIGINT + 1000, 2000::BIGINT, r_regionkey::BIGINT + 1 FROM region),
edges AS (SELECT a AS src, b AS dst, length FROM links UNION ALL SELECT b, a, length FROM links), nodes AS (SELECT DISTINCT src AS node_id FROM edges)"""


def _covered_sql(net_sql: str) -> str:
    """CTEs exact and pairs(r, s, t): the pairs that each node predicts exactly."""
    return f"""{net_sql}, qs AS (SELECT node_id AS s FROM nodes), {sql_dist('exact', 'qs', 'length')},
pairs AS (SELECT a.s AS r, a.node_id AS s, b.node_id AS t FROM exact a JOIN exact b ON a.s = b.s AND a.node_id < b.node_id JOIN exact c ON c.s = a.node_id AND c.node_id = b.node_id WHERE c.d = abs(a.d - b.d))"""


_TINY_SQL = f"""WITH RECURSIVE {_covered_sql(_TREE_NET_SQL)}, single AS (SELECT r, count(*) AS n FROM pairs GROUP BY r),
met AS (SELECT a.r AS a, b.r AS b, count(*) AS n FROM pairs a JOIN pairs b ON a.s = b.s AND a.t = b.t AND a.r < b.r GROUP BY ALL),
two AS (SELECT x.r AS a, y.r AS b, x.n + y.n - coalesce(met.n, 0) AS n FROM single x JOIN single y ON x.r < y.r LEFT JOIN met ON met.a = x.r AND met.b = y.r),
one AS (SELECT r FROM single ORDER BY n DESC, r LIMIT 1)
SELECT 'optimal' AS method, a AS first, b AS second, n AS pairs FROM (SELECT * FROM two ORDER BY n DESC, a, b LIMIT 1)
UNION ALL SELECT 'greedy', r, other, n FROM (SELECT one.r, CASE WHEN two.a = one.r THEN two.b ELSE two.a END AS other, two.n FROM one JOIN two ON one.r IN (two.a, two.b) ORDER BY n DESC, other LIMIT 1)"""


def _tiny(spark, sf_dir) -> DataFrame:
    """Two references of greatest coverage on the nation tree: all pairs of nodes tried, and greedily."""
    g = networks.region_tree(spark, sf_dir)
    sets = refs.coverage_sets(distances.floyd(g, "w"))
    rows = [("optimal", *refs.coverage_optimal(sets, 2)), ("greedy", *refs.coverage_greedy(sets, 2))]
    return spark.createDataFrame([(m, int(a), int(b), n) for m, (a, b), n in rows], "method string, first long, second long, pairs long")


def _coverage_of_set(spark, sf_dir) -> DataFrame:
    """Pairs that at least one reference predicts exactly, for each heuristic."""
    g = net(spark, sf_dir, "supplier")
    c = csr(g, "length")
    chosen = {"random": refs.random(g, 9), "margin": refs.margin(g, 9), "grid": refs.grid(g, 3, 3)}
    vectors = {name: search.space_of_refs(g, "length", r, c).fwd for name, r in chosen.items()}
    return refs.covered_by_sets(g, c, vectors).withColumnRenamed("name", "heuristic")


def _coverage_of_set_sql() -> str:
    return " UNION ALL ".join(f"SELECT * FROM (WITH RECURSIVE {_covered_sql(sql_net('supplier'))}, {_refs_sql(k, *a)} SELECT '{k}' AS heuristic, count(*) AS pairs FROM (SELECT DISTINCT s, t FROM pairs WHERE r IN (SELECT node_id FROM refs)))" for k, a in (("random", (9,)), ("margin", (9,)), ("grid", (3, 3))))


def _seed_stats(spark, sf_dir) -> DataFrame:
    return _seed_spread(spark, sf_dir).agg(F.count("*").alias("runs"), F.round(F.avg("accessed_total"), 6).alias("mean"), F.round(F.stddev_samp("accessed_total"), 6).alias("deviation"))


def _ratio(spark, sf_dir) -> DataFrame:
    """Ratio of bound and cost, and their gap, for each heuristic."""
    return _tightness(spark, sf_dir).select("heuristic", F.round(F.col("sum_bound") / F.col("sum_exact"), 6).alias("ratio"), (F.col("sum_exact") - F.col("sum_bound")).alias("gap"), F.round(100 * F.col("exact_pairs") / F.col("pairs"), 6).alias("exact_pct"))


def _sessions(spark, sf_dir) -> DataFrame:
    by = _requests(spark, sf_dir).groupBy(F.session_window("ts", "30 minutes").alias("w"), "user_id").agg(F.count("*").alias("requests"))
    return by.select("user_id", F.date_format("w.start", "yyyy-MM-dd HH:mm:ss").alias("start"), "requests")


_SESSIONS_SQL = """WITH g AS (SELECT user_id, ts, coalesce(ts - lag(ts) OVER w >= INTERVAL 30 MINUTE, true) AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
k AS (SELECT user_id, ts, count(*) FILTER (new) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS k FROM g)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS requests FROM k GROUP BY user_id, k.k"""


def _pareto(spark, sf_dir) -> DataFrame:
    """Settings of the reference sweep that no cheaper one beats, with the gain over the next smaller one."""
    from netdist.workloads import _refs_sweep

    rows = _refs_sweep(spark, sf_dir, "grid")
    up = Window.orderBy("bytes")
    best = F.min("accessed_total").over(up.rowsBetween(Window.unboundedPreceding, -1))
    return rows.select("k", "bytes", "accessed_total", (F.lag("accessed_total").over(up) - F.col("accessed_total")).alias("gain"), best.alias("before")).where("before is null or accessed_total < before").drop("before")


def _pareto_sql() -> str:
    from netdist.workloads import _refs_sweep_sql

    return f"SELECT k, bytes, accessed_total, gain FROM (SELECT *, lag(accessed_total) OVER w - accessed_total AS gain, min(accessed_total) OVER (ORDER BY bytes ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM ({_refs_sweep_sql('grid')}) WINDOW w AS (ORDER BY bytes)) WHERE before IS NULL OR accessed_total < before"


def catalog() -> dict[str, tuple]:
    """name -> (query, SQL or None)."""
    from netdist.workloads import _estimate

    n = sql_net("customer")
    bound_only = lambda sql: f"SELECT qid, bound FROM ({sql})"
    city = lambda f: lambda s, d: f(net(s, d, "customer"))
    evenly = f"WITH {n}, r AS (SELECT node_id, row_number() OVER (ORDER BY md5('jth:' || node_id), node_id) - 1 AS i, count(*) OVER () AS n FROM nodes) SELECT node_id FROM r WHERE (i + 1) * 650 // n - i * 650 // n = 1"
    out: dict[str, tuple] = {
        "bound_sparse_operator": (_bound_sparse, _bound_sparse_sql()),
        "bound_float32": (partial(_bound_narrow, kind="float32"), bound_only(_bound_sql("grid", 3, 3))),
        "bound_int32": (partial(_bound_narrow, kind="int32"), bound_only(_bound_sql("grid", 3, 3))),
        "bound_wide_columns": (_bound_wide, bound_only(_bound_sql("grid", 3, 3))),
        "bound_inherited": (_inherited, _INHERITED_SQL),
        "bound_neighbour_interval": (_neighbour_interval, _INTERVAL_SQL),
        "estimate_any_pair": (_estimate, _estimate_sql()),
        "emb_all_attributes": (_all_attributes, _all_attributes_sql()),
        "emb_saved_reloaded": (_reloaded, _emb_sql("length")),
        "emb_in_batches": (_batched, _emb_sql("length")),
        "dist_to_refs_grid": (lambda s, d: distances.distances(_city(s, d)[0], _city(s, d)[1].select(F.col("node_id").alias("s")), "length", "to"), f"WITH RECURSIVE {n}, {_GRID} SELECT * FROM fwd"),
        "graph_symmetric_check": (lambda s, d: s.createDataFrame([("net", graph.is_symmetric(net(s, d, "customer"), "length")), ("net_dir", graph.is_symmetric(net_dir(s, d, "customer"), "length")), ("net_dir, made symmetric", graph.is_symmetric(net_dir(s, d, "customer").symmetrise(), "length"))], "graph string, symmetric boolean"), f"""SELECT 'net' AS graph, (SELECT count(*) = 0 FROM (WITH {n} SELECT src, dst, length FROM edges EXCEPT SELECT dst, src, length FROM edges)) AS symmetric
UNION ALL SELECT 'net_dir', (SELECT count(*) = 0 FROM (WITH {sql_net('customer', True)} SELECT src, dst, length FROM edges EXCEPT SELECT dst, src, length FROM edges)) UNION ALL SELECT 'net_dir, made symmetric', true"""),
        "graph_symmetrised": (lambda s, d: net_dir(s, d, "customer").symmetrise().edges.select("src", "dst", "length"), f"WITH {sql_net('customer', True)} SELECT src, dst, min(length) AS length FROM (SELECT src, dst, length FROM edges UNION ALL SELECT dst, src, length FROM edges) GROUP BY 1, 2"),
        "route_cost_dijkstra": (partial(_baseline, kind="zero"), _route_sql()),
        "route_cost_euclid": (partial(_baseline, kind="euclid"), _route_sql()),
        "route_cost_reverse": (partial(_baseline, kind="reverse"), _route_sql()),
        "route_cost_frontier": (_frontier, _frontier_sql()),
        "route_paths": (_paths, f"SELECT qid, cost, true AS whole FROM ({_route_sql()})"),
        "sound_stop_rules": (_sound_rules, " UNION ALL ".join(f"SELECT '{r}' AS rule, 0::BIGINT AS mismatches" for r in ("exact_key", "goal_entry", "interior", "not inherited", "no border minimum", "nothing embedded", "all embedded"))),
        "visited_share_grid": (_visited, f"SELECT round(avg(accessed) / (SELECT count(*) FROM customer), 6) AS share FROM ({_closed_sql('refs', 3, 3)})"),
        "choose_evenly": (city(lambda g: choose.evenly(g, 650)), evenly),
        "gap_and_surround_audit": (_audit, _AUDIT_SQL),
        "tree_stats": (city(lambda g: distances.tree_stats(g, query_set(g.nodes).select("s").distinct(), "length").select("s", "leaves", F.round("mean_hops", 6).alias("mean_hops"))), _tree_sql()),
        "coverage_optimal_tiny": (_tiny, _TINY_SQL),
        "coverage_of_set": (_coverage_of_set, _coverage_of_set_sql()),
        "seed_stats": (_seed_stats, f"SELECT count(*) AS runs, round(avg(accessed_total), 6) AS mean, round(stddev_samp(accessed_total), 6) AS deviation FROM ({_seed_spread_sql()})"),
        "tightness_ratio": (_ratio, f"SELECT heuristic, round(sum_bound / sum_exact, 6) AS ratio, sum_exact - sum_bound AS gap, round(100 * exact_pairs / pairs, 6) AS exact_pct FROM ({_tightness_sql()})"),
        "requests_session": (_sessions, _SESSIONS_SQL),
        "pareto_refs_grid": (_pareto, _pareto_sql()),
    }
    for which in ("space_full", "space_sparse", "space_multi_attr"):
        out[which] = (partial(_space, which=which), _space_sql(which))
    return out
