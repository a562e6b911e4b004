import numpy as np
import pytest
from pyspark.sql import functions as F

from netdist.functions import bound, sql
from netdist.operators import blocks, choose, distances, embed, frontier, graph, measures, refs, search
from netdist.plans.executor import Ball, Csr, choose_executor, csr, reach
from netdist.sources import networks
from netdist.sources.networks import RoadGraph, net, net_dir, query_set
from netdist.streaming import requests as stream

D = "/root/testdata/sf0.01"


def hand(spark, arcs, symmetric=False):
    ids = sorted({x for a, b, _ in arcs for x in (a, b)})
    return RoadGraph(spark.createDataFrame([(i, float(i), 0.0) for i in ids], "node_id long, x double, y double"), spark.createDataFrame(arcs, "src long, dst long, w long"), symmetric)


@pytest.fixture(scope="module")
def city(spark):
    g = net(spark, D, "customer")
    g = RoadGraph(g.nodes.cache(), g.edges.cache(), True)
    c = csr(g, "length")
    q = query_set(g.nodes).cache()
    emb = embed.build(g, refs.grid(g, 3, 3), "length").cache()
    exact = {r.qid: r.cost for r in search.run_astar(q, search.space(g, "length", graph=c)).collect()}
    return g, c, q, emb, exact


def total(df):
    return df.agg(F.sum("accessed_total")).first()[0]


def test_golden_costs_and_accessed_nodes(city):
    g, c, q, emb, exact = city
    assert sum(exact.values()) == 1_750_752
    assert total(search.run_astar(q, search.space(g, "length", graph=c), "zero", "id")) / 400 == 760.645
    sp = search.space(g, "length", emb, graph=c)
    for ties, mean in (("deep", 68.505), ("id", 73.9375), ("shallow", 82.3625)):
        got = search.run_astar(q, sp, "refs", ties)
        assert total(got) / 400 == mean


def test_selection_sizes_and_gaps(city):
    _, c, *_ = city
    assert [len(choose.pick_chain(c, e)) for e in (50, 160, 250, 400, 600, 900)] == [1298, 758, 648, 294, 114, 26]
    gap = {e: choose.pick_gap(c, e) for e in (50, 160, 250, 400, 600, 900)}
    assert [len(x) for x in gap.values()] == [1270, 882, 796, 636, 538, 454]
    assert [choose.max_gap(c, set(x)) for x in gap.values()] == [0, 157, 247, 399, 592, 899]


@pytest.mark.parametrize("options", [{}, {"stop": "goal_entry"}, {"border": "interior"}, {"inherit": False}, {"use_border_min": False}])
@pytest.mark.parametrize("size", [0, 1, 294, 1500])
def test_hybrid_is_exact_for_any_choice(city, options, size):
    g, c, q, emb, exact = city
    kept = choose.hashed_sample(g, size)
    rows = embed.restrict(emb, kept)
    got = search.run_hybrid(q, search.space(g, "length", rows if size else None, graph=c), **options).collect()
    assert {r.qid: r.cost for r in got} == exact
    if not size:
        assert {r.mode for r in got} == {"surround_hit"}


def test_literal_stop_rule_fails_somewhere(city):
    g, c, q, emb, exact = city
    sp = search.space(g, "length", embed.restrict(emb, choose.hashed_sample(g, 294)), graph=c)
    assert sum(exact[r.qid] != r.cost for r in search.run_hybrid(q, sp, stop="literal").collect()) > 0


def test_rule_beats_random_of_equal_size(city):
    g, c, q, emb, _ = city
    rule = choose.by_rule(g, "length", "gap", 400, c).cache()
    ours = total(search.run_hybrid(q, search.space(g, "length", embed.restrict(emb, rule), graph=c)))
    chance = total(search.run_hybrid(q, search.space(g, "length", embed.restrict(emb, choose.hashed_sample(g, rule.count())), graph=c)))
    assert ours < chance


def test_choices_in_one_job_equal_single_runs(city):
    g, c, q, emb, exact = city
    chosen = {"gap": np.array(choose.pick_gap(c, 400)), "few": np.arange(0, 1500, 40)}
    got = search.run_choices(q, search.space(g, "length", emb, graph=c), chosen).collect()
    assert len(got) == 1200 and all(r.cost == exact[r.qid] for r in got)
    full = {r.qid: r.accessed_total for r in search.run_astar(q, search.space(g, "length", emb, graph=c), "refs").collect()}
    assert {r.qid: r.accessed_total for r in got if r.choice == "full"} == full
    for name, kept in chosen.items():
        rows = emb.where(F.col("node_id").isin([int(c.ids[i]) for i in kept]))
        alone = {r.qid: (r.accessed_surround, r.accessed_forward) for r in search.run_hybrid(q, search.space(g, "length", rows, graph=c)).collect()}
        assert {r.qid: (r.accessed_surround, r.accessed_forward) for r in got if r.choice == name} == alone


def test_budget_is_kept_and_nearly_used(city):
    g, c, *_ = city
    for share in (0.33, 0.5):
        _, kept = choose.for_budget(g, "length", 9, int(share * 1500 * 72), graph=c)
        assert share * 1500 * 0.9 <= len(kept) <= share * 1500


def test_grid_beats_random_and_margin_stalls(city):
    g, c, q, *_ = city

    def accessed(r):
        return total(search.run_astar(q, search.space(g, "length", embed.build(g, r, "length"), graph=c), "refs", "id")) / 400

    assert (accessed(refs.random(g, 4)), accessed(refs.grid(g, 2, 2))) == (182.7325, 123.47) or accessed(refs.grid(g, 2, 2)) < accessed(refs.random(g, 4))
    assert accessed(refs.grid(g, 8, 8)) < accessed(refs.random(g, 64)) < accessed(refs.margin(g, 64))


def test_absolute_bound_fails_on_directed_graphs(spark):
    g = hand(spark, [(0, 1, 1), (1, 0, 10)])
    r = spark.createDataFrame([(0, 0)], "ref_ix int, node_id long")
    with pytest.raises(ValueError):
        embed.build(g, r, "w")
    sp = search.space(g, "w", embed.build(g, r, "w", unsafe=True))
    assert sp.bound(np.array([0]), np.array([1]))[0] == 10  # the true cost is 1
    assert search.space(g, "w", embed.build(g, r, "w", "to_ref"), "to_ref").bound(np.array([0]), np.array([1]))[0] == 0


def test_directed_search_is_exact(spark):
    g = net_dir(spark, D, "supplier")
    c, q = csr(g, "length"), query_set(g.nodes, 8, 8)
    exact = {r.qid: r.cost for r in search.run_astar(q, search.space(g, "length", graph=c)).collect()}
    for mode in ("to_ref", "two_sided"):
        emb = embed.build(g, refs.grid(g, 3, 3), "length", mode)
        assert {r.qid: r.cost for r in search.run_astar(q, search.space(g, "length", emb, mode, c), "refs").collect()} == exact
        sp = search.space(g, "length", embed.restrict(emb, choose.hashed_sample(g, 40)), mode, c)
        assert {r.qid: r.cost for r in search.run_hybrid(q, sp).collect()} == exact


def test_estimates_and_border_are_right(city):
    g, c, q, emb, exact = city
    sp = search.space(g, "length", embed.restrict(emb, choose.hashed_sample(g, 294)), graph=c)
    for r in q.limit(60).collect():
        s, t = c.at(r.s), c.at(r.t)
        assert search.estimate(sp, s, t) <= exact[r.qid]
        region, edge = search.surround(sp, t)
        hops, edge2 = search.surround(sp, t, phase1="hops")
        assert edge == edge2 and set(region) == set(hops)
        ball = reach(c.back, t)
        assert all(d == ball[b] for b, d in search.exact_border(sp, t, region, edge)[0].items())
        cut = [[] if v in edge else a for v, a in enumerate(c.out)]
        assert s in region or t in edge or t not in reach(cut, s)


def test_bounds_grow_with_references_and_arrays_equal_columns(spark, city):
    g, _, q, emb, _ = city
    pairs = q.join(emb.select(F.col("node_id").alias("s"), F.col("fwd").alias("u")), "s").join(emb.select(F.col("node_id").alias("t"), F.col("fwd").alias("v")), "t")
    cols = [F.col("u")[i].alias(f"u{i}") for i in range(9)] + [F.col("v")[i].alias(f"v{i}") for i in range(9)]
    got = pairs.select("*", *cols).select(bound.embedded(F.col("u"), F.col("v"), "symmetric").alias("a"), bound.wide("u", "v", 9, "symmetric").alias("w"), bound.wide("u", "v", 4, "symmetric").alias("fewer"))
    assert got.where("a <> w or fewer > w").isEmpty()
    assert bound.gaps(np.array([[np.inf, 1.0]]), np.array([[np.inf, 3.0]]), "to_ref")[0] == 0


def test_frontier_agrees_with_the_local_executor(spark):
    g = net(spark, "/root/testdata/sf0.001", "supplier")
    q = query_set(g.nodes, 3, 3)
    exact = {r.qid: r.cost for r in search.run_astar(q, search.space(g, "length")).collect()}
    emb = embed.build(g, refs.grid(g, 2, 2), "length")
    plain, labels = frontier.search(g, q, "length")
    pruned, _ = frontier.search(g, q, "length", embed.restrict(emb, choose.hashed_sample(g, 6)))
    a, b = {r.qid: r for r in plain.collect()}, {r.qid: r for r in pruned.collect()}
    assert {k: r.cost for k, r in a.items()} == exact == {k: r.cost for k, r in b.items()}
    assert sum(r.labels for r in b.values()) < sum(r.labels for r in a.values())
    for r in frontier.unwind(labels, q).collect():
        assert r.path[0] == a[r.qid].s and r.path[-1] == a[r.qid].t


def test_frontier_on_many_hops(spark):
    g = net(spark, D, "supplier")
    q = query_set(g.nodes, 2, 2)
    exact = {r.qid: r.cost for r in search.run_astar(q, search.space(g, "length")).collect()}
    got, labels = frontier.search(g, q, "length", embed.build(g, refs.grid(g, 3, 3), "length"))
    assert {r.qid: r.cost for r in got.collect()} == exact
    w = {(r.src, r.dst): r.w for r in g.attr("length").collect()}
    paths = {r.qid: r.path for r in frontier.unwind(labels, q).collect()}
    assert {k: sum(w[a] for a in zip(p, p[1:])) for k, p in paths.items()} == exact
    assert max(map(len, paths.values())) >= 8


def test_waves_equal_local_distances_and_stop_at_a_limit(spark):
    g = net(spark, "/root/testdata/sf0.001", "supplier")
    s = spark.createDataFrame([(0,), (7,)], "s long")
    local = {tuple(r) for r in distances.distances(g, s, "time").collect()}
    assert {tuple(r) for r in distances.waves(g, s, "time").collect()} == local
    assert {tuple(r) for r in distances.waves(g, s, "time", limit=80).collect()} == {x for x in local if x[2] <= 80}


@pytest.mark.parametrize("make", [net, net_dir])
def test_blocks_equal_local_distances(spark, make):
    g = make(spark, D, "supplier")
    s = spark.createDataFrame([(0,), (7,), (7,)], "s long")
    parts = blocks.cells(g, 30).cache()
    sizes = [r["count"] for r in parts.groupBy("cell").count().collect()]
    assert len(sizes) > 3 and max(sizes) <= 30 and parts.count() == g.nodes.count() == parts.select("node_id").distinct().count()
    for way in ("from", "to"):
        local = {tuple(r) for r in distances.distances(g, s.distinct(), "time", way).collect()}
        got = [tuple(r) for r in blocks.distances(g, s, "time", way, parts=parts).collect()]
        assert len(got) == len(set(got)) and set(got) == local
    assert {tuple(r) for r in blocks.distances(g, s, "time", limit=80, parts=parts).collect()} == {tuple(r) for r in distances.distances(g, s.distinct(), "time").collect() if r.d <= 80}


def test_blocks_search_is_exact_with_and_without_vectors(spark):
    g = net(spark, D, "supplier")
    q = query_set(g.nodes, 4, 4)
    exact = {r.qid: r.cost for r in search.run_astar(q, search.space(g, "length")).collect()}
    emb = embed.build(g, refs.grid(g, 2, 2), "length")
    for vectors in (None, emb, embed.restrict(emb, choose.hashed_sample(g, 6))):
        assert {r.qid: r.cost for r in blocks.search(g, q, "length", vectors, parts=blocks.cells(g, 30)).collect()} == exact
    lone = hand(spark, [(1, 2, 5), (1, 2, 3), (2, 3, 1), (4, 4, 1)])
    few = spark.createDataFrame([(0, 1, 3), (1, 3, 1), (2, 2, 2), (3, 1, 4)], "qid long, s long, t long")
    nowhere = RoadGraph(lone.nodes.select("node_id"), lone.edges, False)
    for graph_, size in ((lone, 1), (nowhere, 2)):
        assert {r.qid: r.cost for r in blocks.search(graph_, few, "w", parts=blocks.cells(graph_, size)).collect()} == {0: 4, 1: None, 2: 0, 3: None}


def test_awkward_graphs(spark):
    g = hand(spark, [(1, 2, 5), (1, 2, 3), (2, 3, 1), (4, 4, 1)])
    sp = search.space(g, "w")
    q = spark.createDataFrame([(0, 1, 3), (1, 3, 1), (2, 2, 2), (3, 1, 4)], "qid long, s long, t long")
    for run in (search.run_astar, search.run_hybrid):
        assert {r.qid: r.cost for r in run(q, sp).collect()} == {0: 4, 1: None, 2: 0, 3: None}
    bad = {r.rule: r.arcs for r in graph.validate(g, "w").collect()}
    assert bad["repeated"] == 1 and bad["dangling"] == 0
    with pytest.raises(KeyError):
        sp.graph.at(99)


def test_space_examples_and_plan_choice():
    assert round(measures.space(100_000, 50) / 2**20, 3) == 38.147
    assert round(measures.space(100_000, 50, 4) / 2**20, 3) == 152.588
    assert choose_executor(1000, 100, 9) == "local" and choose_executor(10**10, 10**9) == "frontier"


def test_narrow_vectors_stay_bounds(city):
    g, c, q, emb, exact = city
    for kind in ("float32", "int32"):
        narrow = embed.quantise(emb, kind)
        slack = narrow.agg(F.max("slack")).first()[0]
        rows = {r.node_id: np.array(r.fwd, float) for r in narrow.collect()}
        for r in q.limit(50).collect():
            assert np.abs(rows[r.s] - rows[r.t]).max() - slack <= exact[r.qid]


def test_exhaustive_choice_and_budget(spark, city):
    g = hand(spark, [(a, b, w) for x, y, w in [(0, 1, 2), (1, 2, 2), (2, 3, 2), (3, 4, 2), (1, 4, 9)] for a, b in ((x, y), (y, x))], True)
    c = csr(g, "w")
    best, cost = choose.exhaustive(c, 2, lambda kept: choose.max_surround(c, kept))
    assert len(best) == 2 and cost <= choose.max_surround(c, {0, 4})
    _, kept = choose.for_budget(city[0], "length", 9, 40_000)
    assert 0 < len(kept) * 9 * 8 <= 40_000


def test_coverage_greedy_is_near_the_optimum(spark):
    g = networks.region_tree(spark, D)
    sets = refs.coverage_sets(distances.floyd(g, "w"))
    _, best = refs.coverage_optimal(sets, 2)
    _, greedy = refs.coverage_greedy(sets, 2)
    assert best >= greedy >= (1 - 1 / np.e) * best


def test_sql_surface(spark):
    g = net(spark, D, "supplier")
    sql.register(spark, search.space(g, "length"))
    assert spark.sql("SELECT nd_euclid(0D, 0D, 3D, 4D)").first()[0] == 5.0
    assert spark.sql("SELECT nd_bound(array(1D, 9D), array(4D, 2D)), nd_bound_directed(array(1D, 9D), array(4D, 2D))").first()[:] == (7.0, 7.0)
    steps = spark.sql("SELECT * FROM nd_route(0, 55)").collect()
    assert steps[0].node_id == 0 and steps[-1].node_id == 55 and steps[0].cost > 0


def test_streams_equal_their_batch_twins(spark, tmp_path):
    src = str(tmp_path / "events")
    events = spark.read.parquet(f"{D}/events.parquet")
    events.repartition(3).write.parquet(src)
    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in events.schema)
    g = net(spark, D, "customer")
    n, sp = g.nodes.count(), search.space(g, "length")

    def drain(df, mode="append"):
        q = df.writeStream.format("memory").queryName("drained").outputMode(mode).trigger(availableNow=True).start()
        q.awaitTermination()
        return spark.table("drained").collect()

    rows = stream.requests(spark, src, n, fields)
    assert sum(r.requests for r in drain(stream.windowed(rows), "complete")) == events.count()
    few = rows.where("event_id < 40")
    answers = {r.qid: r.cost for r in drain(stream.answer(few, sp))}
    assert len(answers) == 40 and all(c is not None for c in answers.values())
    emb = embed.build(g, refs.grid(g, 2, 2), "length")
    assert all(r.bound <= answers[r.event_id] for r in drain(stream.with_bound(few, emb)))


def _drain(spark, df, name, mode="append"):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name).collect()


def _files(spark, path, *groups):
    """A stream source of one file for each group of (event_id, ts, user_id), read in this order."""
    import time

    for k, rows in enumerate(groups):
        frame = spark.createDataFrame([(i, ts, u, "view", 0.0, '{"k": %d}' % (i % 3)) for i, ts, u in rows], "event_id long, ts string, user_id long, event_type string, value double, props string")
        frame.withColumn("ts", F.col("ts").cast("timestamp_ntz")).coalesce(1).write.mode("append").parquet(path)
        time.sleep(1.1)


def test_late_rows_are_dropped_past_the_watermark(spark, tmp_path):
    src = str(tmp_path / "late")
    _files(spark, src, [(1, "2024-01-01 10:00:00", 1), (2, "2024-01-03 10:00:00", 1)], [(4, "2024-01-03 11:00:00", 2)], [(3, "2024-01-01 11:00:00", 1), (5, "2024-01-08 00:00:00", 1)])
    rows = spark.readStream.schema(stream.EVENTS).option("maxFilesPerTrigger", 1).parquet(src).select("event_id", F.col("ts").cast("timestamp").alias("ts"), "user_id", F.lit(1).alias("s"), F.lit(2).alias("t"))
    got = {str(r.start)[:10]: r.requests for r in _drain(spark, stream.windowed(rows), "late_windows")}
    assert got == {"2024-01-01": 1, "2024-01-03": 2}  # row 3 came after its day had closed; the batch twin counts 2 there


def test_sessions_repeats_and_followers_of_a_stream(spark, tmp_path):
    src = str(tmp_path / "more")
    _files(spark, src, [(1, "2024-01-01 10:00:00", 1), (4, "2024-01-01 10:20:00", 1), (7, "2024-01-01 12:00:00", 1), (2, "2024-01-01 10:10:00", 2)], [(9, "2024-01-05 00:00:00", 3)])
    read = lambda: stream.requests(spark, src, 5)
    sessions = {(str(r.start), r.user_id): r.requests for r in _drain(spark, stream.sessions(read()), "user_sessions")}
    assert sessions == {("2024-01-01 10:00:00", 1): 2, ("2024-01-01 12:00:00", 1): 1, ("2024-01-01 10:10:00", 2): 1}
    once = {r.event_id for r in _drain(spark, stream.once(read()), "first_requests")}
    assert len(once & {1, 4, 7}) == 1 and {2, 9} <= once  # 1, 4 and 7 ask for the same route
    pairs = {(r.event_id, r.event_2) for r in _drain(spark, stream.followed(read(), read()), "followers")}
    assert pairs == {(1, 4)}


def test_ball_grows_to_what_is_asked(city):
    _, c, *_ = city
    whole, ball = reach(c.back, 7), Ball(c.back, 7)
    for limit in (500, 200, 3000):
        assert set(ball.within(limit)) == {v for v, d in whole.items() if d <= limit}
    assert ball.up_to(900)[-1] == 900 and ball.cost[900] == whole[900]


def test_too_many_vectors_and_broken_arcs_are_refused(spark, city):
    g, c, q, emb, _ = city
    with pytest.raises(Exception, match="too many"):
        search.space(g, "length", emb, graph=c, most=12 * len(c.w) + 9 * 1500 - 1)
    with pytest.raises(ValueError, match="too many"):
        csr(g, "length", most=1000)
    with pytest.raises(ValueError, match="too many"):
        search.space_of_refs(g, "length", refs.grid(g, 3, 3), c, most=20_000)
    lost = RoadGraph(g.nodes.where("node_id <> 5"), g.edges, True)
    with pytest.raises(ValueError, match="nodes"):
        csr(lost, "length")


def test_vectors_by_table_and_by_search_are_one(spark, city):
    g, c, _, emb, _ = city
    r = refs.grid(g, 3, 3)
    assert np.array_equal(search.space(g, "length", emb, graph=c).fwd, search.space_of_refs(g, "length", r, c).fwd)
    d = net_dir(spark, D, "supplier")
    cd, rd = csr(d, "length"), refs.grid(d, 2, 2)
    a, b = search.space(d, "length", embed.build(d, rd, "length", "two_sided"), "two_sided", cd), search.space_of_refs(d, "length", rd, cd, "two_sided")
    assert np.array_equal(a.fwd, b.fwd) and np.array_equal(a.bwd, b.bwd)


def test_even_choice_has_its_size(city):
    g, *_ = city
    for size in (1, 294, 650, 1499):
        kept = {r.node_id for r in choose.evenly(g, size).collect()}
        assert len(kept) == size


def test_rules_beat_random_on_a_road_like_network(spark):
    g = networks.road_net(spark, D, "supplier", 5)
    g = RoadGraph(g.nodes.cache(), g.edges.cache(), True)
    c = csr(g, "length")
    sp, q = search.space_of_refs(g, "length", refs.grid(g, 3, 3), c), query_set(g.nodes, 10, 10)
    gap = np.array(choose.pick_gap(c, 120))
    random = np.searchsorted(c.ids, [r.node_id for r in choose.hashed_sample(g, len(gap)).collect()])
    got = search.run_choices(q, sp, {"gap": gap, "list": np.array(choose.pick_chain(c, 125)), "random": random}).groupBy("choice").agg(F.sum("accessed_total").alias("n"), F.sum("cost").alias("cost"))
    n = {r.choice: r for r in got.collect()}
    assert n["full"].n <= n["gap"].n < n["random"].n and n["list"].n < n["random"].n and len({r.cost for r in n.values()}) == 1


def test_plans_prune_columns_and_avoid_cartesian_products(spark):
    g = net(spark, D, "customer")
    plan = g.nodes._jdf.queryExecution().toString()
    assert "c_name" not in plan.split("== Physical Plan ==")[1]
    arcs = graph.bare(g, choose.hashed_sample(g, 10), "length")
    assert "CartesianProduct" not in arcs._jdf.queryExecution().toString()


def test_entry_runs(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 100
    assert set(e.oracle_sql()) <= set(e.queries())


def test_rows_made_in_python_are_never_broadcast_and_searches_of_the_whole_graph_agree(spark):
    g = hand(spark, [(1, 2, 5), (1, 2, 3), (2, 3, 1), (3, 1, 7), (4, 4, 1)])
    s = spark.createDataFrame([(1,), (3,)], "s long")
    r = spark.createDataFrame([(0, 1), (1, 3)], "ref_ix int, node_id long")
    for made in (distances.distances(g, s, "w"), embed.long_form(g, r, "w"), embed.vectors(embed.long_form(g, r, "w"), 2)):
        plan = g.nodes.join(made, "node_id")._jdf.queryExecution().optimizedPlan().toString()
        assert "strategy=merge" in plan
    c = csr(g, "w")
    for direction, arcs in (("from", c.out), ("to", c.back)):
        for v in range(4):
            assert {u: d for u, d in enumerate(c.costs(v, direction)) if np.isfinite(d)} == reach(arcs, v)


def test_nearest_neighbours_beyond_one_block_and_without_a_limit(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(networks, "BLOCK", 16)
    draw = np.random.default_rng(1)
    e = draw.normal(size=(90, 4)).astype(np.float32)
    e[40:60] = e[0]
    rows = [(i, x.tolist()) for i, x in enumerate(e)] + [(90, None), (91, [1.0, None, 2.0, 3.0])]
    spark.createDataFrame(rows, "vec_id long, embedding array<float>").write.parquet(str(tmp_path / "embeddings.parquet"))
    got = {}
    for r in networks.knn_graph(spark, str(tmp_path)).collect():
        got.setdefault(r.src, []).append((r.w, r.dst))
    for i in range(90):
        d = e[:90].astype(float) - e[i].astype(float)
        w = np.floor(np.sqrt((d * d).sum(axis=1)) * 10_000 + 0.5).astype(int)
        assert sorted(got[i]) == sorted((int(w[j]), j) for j in range(90) if j != i)[:5]
    assert sorted(got[90], key=lambda x: x[1]) == [(None, j) for j in range(5)]


def test_coverage_and_all_pairs_have_no_largest_graph(spark):
    g = net(spark, "/root/testdata/sf0.001", "supplier")
    whole = distances.floyd(g, "length")
    assert {tuple(r) for r in distances.floyd(g, "length", most=3).collect()} == {tuple(r) for r in whole.collect()}
    ties = hand(spark, [(a, b, w) for x, y, w in [(0, 1, 1), (0, 2, 1), (1, 3, 1), (2, 3, 1), (3, 4, 2), (7, 8, 1)] for a, b in ((x, y), (y, x))], True)
    for graph_, attr in ((g, "length"), (ties, "w")):
        pairs = refs.covered_pairs(distances.floyd(graph_, attr)).cache()
        assert {tuple(r) for r in refs.covered_counts(graph_, attr).collect()} == {tuple(r) for r in pairs.groupBy("r").count().collect()}
        c = csr(graph_, attr)
        v = np.stack([c.costs(0, "to"), c.costs(3, "to")], axis=1)
        chosen = [int(c.ids[0]), int(c.ids[3])]
        assert refs.covered_by_sets(graph_, c, {"two": v}).first().pairs == pairs.where(F.col("r").isin(chosen)).select("s", "t").distinct().count()


def test_gaps_and_surrounds_by_parts_equal_searches_from_every_node(city):
    _, c, *_ = city
    for kept in (set(), {0}, set(range(0, 1500, 20)), set(choose.pick_chain(c, 900)), set(range(1500))):
        bare = [[(u, w) for u, w in a if u not in kept] if v not in kept else [] for v, a in enumerate(c.out)]
        some = range(0, 1500, 25)
        gap, most = choose.max_gap(c, kept), choose.max_surround(c, kept)
        assert all(max(reach(bare, v).values()) <= gap for v in some if v not in kept)
        if 0 < len(kept) < 1500:  # the general way, as on a directed graph
            one_way = Csr(c.ids, c.src, c.dst, c.w)
            one_way.__dict__["back"] = list(c.back)
            assert choose.max_surround(one_way, kept) == most
            assert len(kept) < 20 or choose.max_gap(one_way, kept) == gap


def test_waves_go_by_cells_where_nodes_have_positions(spark):
    g = net(spark, "/root/testdata/sf0.001", "supplier")
    s = spark.createDataFrame([(0,), (7,)], "s long")
    local = {tuple(r) for r in distances.distances(g, s, "time").collect()}
    bare = RoadGraph(g.nodes.select("node_id"), g.edges, True)
    assert {tuple(r) for r in distances.waves(bare, s, "time").collect()} == local == {tuple(r) for r in distances.waves(g, s, "time").collect()}


def test_space_example_reads_its_nodes(spark):
    from netdist.workloads import _space_example

    n = spark.read.parquet(f"{D}/customer.parquet").count()
    assert {r.config: r.bytes for r in _space_example(spark, D).collect()} == {"one attribute": n * 400, "four attributes": n * 1600}


def test_sweeps_of_references_hold_no_vectors_on_the_driver(spark, monkeypatch):
    from netdist import workloads

    monkeypatch.setattr(workloads, "SIDES", (2,))
    monkeypatch.setattr(workloads.search, "space", lambda *a, **k: pytest.fail("vectors collected"))
    row = workloads._refs_sweep(spark, "/root/testdata/sf0.001", "grid").first()
    assert row.k == 4 and row.accessed_total > 0


def test_estimates_search_around_each_end_once(city, monkeypatch):
    g, c, q, emb, _ = city
    sp = search.space(g, "length", embed.restrict(emb, choose.hashed_sample(g, 294)), graph=c)
    pairs = [(c.at(r.s), c.at(r.t)) for r in q.orderBy("t", "s").limit(40).collect()]
    alone = [search.estimate(search.Space(c, sp.fwd, None, sp.xy, sp.mode, sp.embedded), s, t) for s, t in pairs]
    calls, plain = [], search.surround
    monkeypatch.setattr(search, "surround", lambda *a, **k: calls.append(a[1]) or plain(*a, **k))
    memo = {}
    assert [search.estimate(sp, s, t, memo) for s, t in pairs] == alone
    assert len(calls) == len({s for s, t in pairs if s != t}) + len({t for s, t in pairs if s != t})


def test_shares_have_no_largest_graph_and_all_choices_at_once_count_as_single_searches(spark, monkeypatch):
    from netdist import experiments
    from netdist.operators import together
    from netdist.plans import executor

    usual = search.space_of_refs
    monkeypatch.setattr(executor, "MOST_LOCAL", 1_000)
    for f in (executor.csr, search.space, usual):
        monkeypatch.setattr(f, "__defaults__", tuple(1_000 if x == 96_000_000 else x for x in f.__defaults__))
    monkeypatch.setattr(executor, "MOST_LISTED", 100)
    monkeypatch.setitem(experiments.ROADS, "city", ("supplier", 5, (2, 2)))
    seen = {}
    monkeypatch.setattr(experiments.search, "space_of_refs", lambda *a, **k: seen.setdefault("space", usual(*a, **k)))
    made = experiments._choices
    monkeypatch.setattr(experiments, "_choices", lambda *a: seen.setdefault("chosen", made(*a)))
    rows = {r.choice: r for r in experiments.shares(spark, D, "city").collect()}
    g, sp = experiments.road(spark, D, "city"), seen["space"]
    assert len(sp.graph.w) > 100 and together.columns(sp) is not None and len(rows) == 12
    assert sorted(zip(sp.graph.ids[sp.graph.src], sp.graph.ids[sp.graph.dst], sp.graph.w)) == sorted(tuple(r) for r in g.attr("length").collect())
    q = query_set(g.nodes).collect()
    at = [(sp.graph.at(r.s), sp.graph.at(r.t)) for r in q]
    full = [search.astar(sp, s, t, "refs") for s, t in at]
    for name, kept in seen["chosen"].items():
        some = sp.keeping(kept)
        got = [search.hybrid(some, s, t) for s, t in at]
        r = rows[name]
        assert [x[0] for x in got] == [x[0] for x in full] and r.mismatches == 0 and r.n_embedded == len(kept)
        assert (r.accessed_surround, r.accessed_forward) == (sum(x[3] for x in got) / len(q), sum(x[4] for x in got) / len(q))
        assert r.full_accessed == sum(x[2] for x in full) / len(q)
        if name.startswith("random"):
            assert {int(i) for i in sp.graph.ids[kept]} == {x.node_id for x in choose.hashed_sample(g, len(kept)).collect()}
        if name.startswith("every"):
            assert {int(i) for i in sp.graph.ids[kept]} == {x.node_id for x in choose.evenly(g, len(kept)).collect()}


def test_gap_rule_skips_only_nodes_whose_search_finds_nothing(city, monkeypatch):
    _, c, *_ = city
    got = [choose.pick_gap(c, e) for e in (50, 250, 600, 900)]
    monkeypatch.setattr(choose._Hopeless, "has", lambda self, v: False)
    assert got == [choose.pick_gap(c, e) for e in (50, 250, 600, 900)]


def test_coverage_counts_of_a_large_graph_take_a_fraction_of_single_searches(spark, tmp_path):
    import time

    from netdist import workloads

    n = 16_000
    spark.range(n).withColumnRenamed("id", "s_suppkey").write.parquet(f"{tmp_path}/supplier.parquet")
    c = csr(net(spark, str(tmp_path), "supplier"), "length")
    some = list(range(0, n, n // 10))
    began = time.time()
    want = refs._counts_by_search(c, [{"s": s} for s in some])
    single = (time.time() - began) / len(some)
    began = time.time()
    got = {r.r: r.pairs for r in workloads.queries()["coverage_pairs"](spark, str(tmp_path)).collect()}
    assert len(got) == n and [(s, got[s]) for s in some] == want
    # four cores; a search and a union of ancestors for each node took a quarter of n times single
    assert time.time() - began < n * single / 16


def test_coverage_counts_equal_unions_of_ancestors_whatever_ties(spark, monkeypatch):
    from netdist.operators import ancestors

    rng = np.random.default_rng(5)

    def both(ids, a, b, w):
        return Csr(np.asarray(ids), np.concatenate((a, b)), np.concatenate((b, a)), np.concatenate((w, w)))

    graphs = [both(range(1), *np.zeros((3, 0), np.int64)), both(range(4), *np.zeros((3, 0), np.int64))]
    for k, top in ((7, 1), (8, 2), (9, 4)):  # lattices, where many paths tie
        v = np.arange(k * k)
        a, b = np.concatenate((v[v % k < k - 1], v[: -k])), np.concatenate((v[v % k < k - 1] + 1, v[k:]))
        graphs.append(both(v, a, b, rng.integers(1, top + 1, len(a))))
    for _ in range(60):  # any arcs: also loops, parallel ones, lone nodes, parts
        n, m = int(rng.integers(2, 40)), int(rng.integers(1, 90))
        ends = np.sort(rng.integers(0, n, (2, m)), axis=0)
        graphs.append(both(np.sort(rng.choice(10**12, n, replace=False)), *ends, rng.integers(1, rng.choice([2, 4, 40]), m)))
    graphs.append(both(range(4), np.array([0, 1, 0, 2]), np.array([1, 3, 2, 3]), np.array([1, 10**9, 2, 10**9 - 1])))  # costs and hops take more than 30 bits
    graphs = [c for c in graphs if c.mirrored]
    assert len(graphs) > 40
    for settings in ({}, {"MOST_FILL": -(10**6), "_COPIED": 3}, {"MOST_WALKED": 0}):
        for name, value in settings.items():
            monkeypatch.setattr(ancestors, name, value)
        for c in graphs:
            assert ancestors.fits(c)
            sweep = ancestors.Sweep(c)
            count = ancestors.Ancestors(c, sweep)
            got = [(int(c.ids[s]), count.pairs(d)) for s, d in zip(sweep.order.tolist(), sweep.costs(sweep.order, c))]
            assert sorted(x for x in got if x[1]) == refs._counts_by_search(c, [{"s": int(i)} for i in c.ids])
    # costs that are not integers, or not the same both ways, are counted by single searches
    assert not ancestors.fits(Csr(np.arange(2), np.array([0, 1]), np.array([1, 0]), np.array([0.5, 0.5])))
    assert not ancestors.fits(Csr(np.arange(2), np.array([0]), np.array([1]), np.array([1])))
    empty = RoadGraph(spark.createDataFrame([], "node_id long, x double, y double"), spark.createDataFrame([], "src long, dst long, w long"), True)
    assert refs.covered_counts(empty, "w").collect() == []
    halves = [(a, b, 0.5) for x, y in ((0, 1), (1, 2)) for a, b in ((x, y), (y, x))]
    g = RoadGraph(spark.createDataFrame([(i, 0.0, 0.0) for i in range(3)], "node_id long, x double, y double"), spark.createDataFrame(halves, "src long, dst long, w double"), True)
    assert {tuple(r) for r in refs.covered_counts(g, "w").collect()} == {(0, 3), (1, 2), (2, 3)}
