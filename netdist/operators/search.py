"""Point-to-point search on graphs that a worker holds: A*, and the hybrid search on sparse embeddings."""

from __future__ import annotations

import heapq
from functools import cached_property

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from netdist.functions.bound import gaps
from netdist.plans.executor import ARC, MOST_LOCAL, Ball, Csr, choose_executor, csr, dealt, local_rows, reach
from netdist.sources.networks import RoadGraph

_INF = float("inf")
RESULT = "qid long, cost long, path array<long>, mode string, accessed_surround long, accessed_forward long, expansions long, accessed_total long"
#: Order among equal keys: larger cost so far first, smaller id first, smaller cost so far first.
TIES = {"deep": lambda g, v: (-g, v), "id": lambda g, v: (v, 0), "shallow": lambda g, v: (g, v)}


class Space:
    """A graph with vectors (rows of NaN: none), positions and a bound mode, as sent to workers.

    embedded: which nodes keep their vector, by default all that have one.
    """

    def __init__(self, graph: Csr, fwd: np.ndarray | None = None, bwd: np.ndarray | None = None, xy: np.ndarray | None = None, mode: str = "symmetric", embedded: np.ndarray | None = None):
        self.graph, self.fwd, self.bwd, self.xy, self.mode = graph, fwd, bwd, xy, mode
        n = len(graph.ids)
        self.embedded = embedded if embedded is not None else np.zeros(n, bool) if fwd is None else ~np.isnan(fwd).any(axis=1)

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k not in ("closed", "flipped", "exits")}

    @cached_property
    def closed(self) -> list[bool]:
        return self.embedded.tolist()

    @cached_property
    def exits(self) -> dict[int, tuple[np.ndarray, np.ndarray]]:
        """Borders around starts with interior costs, kept by estimate() for the next query from the same start."""
        return {}

    @cached_property
    def flipped(self) -> Space:
        return self if self.graph.back is self.graph.out else Space(self.graph.reverse(), self.fwd, self.bwd, self.xy, self.mode, self.embedded)

    def keeping(self, positions) -> Space:
        """The same space with the vectors of these nodes only."""
        kept = np.zeros(len(self.graph.ids), bool)
        kept[positions] = True
        return Space(self.graph, self.fwd, self.bwd, self.xy, self.mode, kept & self.embedded)

    def bound(self, v, t) -> np.ndarray:
        """Lower bounds from nodes v to nodes t (broadcast); both embedded."""
        one = gaps(self.fwd[v], self.fwd[t], "symmetric" if self.mode == "symmetric" else "to_ref")
        return one if self.bwd is None or self.mode != "two_sided" else np.maximum(one, gaps(self.bwd[t], self.bwd[v], "to_ref"))


def space(g: RoadGraph, attr: str, emb: DataFrame | None = None, mode: str = "symmetric", graph: Csr | None = None, most: int = MOST_LOCAL) -> Space:
    """A space for this process and its workers. Vectors count: arcs and components above ``most`` are refused before they are collected."""
    graph = graph or csr(g, attr, most)
    n, fwd, bwd = len(graph.ids), None, None
    if emb is not None:
        too_many = F.size("fwd") * n + ARC * len(graph.w) > most
        row = F.when(too_many, F.raise_error(F.lit(f"{len(graph.w)} arcs and the vectors of {n} nodes are too many for the local executor (over {most}): use operators.blocks"))).otherwise(F.col("node_id")).cast("long")
        names = ["fwd", "bwd"] if mode == "two_sided" else ["fwd"]
        rows = emb.select(row.alias("node_id"), *names).limit(n + 1).toArrow()
        at = np.searchsorted(graph.ids, rows.column(0).to_numpy())
        fwd, bwd = ([_matrix(rows.column(c), at, n) for c in names] + [None])[:2]
    xy = np.full((n, 2), np.nan)
    if "x" in g.nodes.columns:
        rows = g.nodes.select("node_id", "x", "y").toArrow()
        xy[np.searchsorted(graph.ids, rows.column(0).to_numpy())] = np.stack([rows.column(c).to_numpy() for c in (1, 2)], axis=1)
    return Space(graph, fwd, bwd, xy, mode)


def space_of_refs(g: RoadGraph, attr: str, refs: DataFrame, graph: Csr, mode: str = "symmetric", most: int | None = MOST_LOCAL) -> Space:
    """A space with the full embedding of refs (ref_ix, node_id), one search a reference; no table of vectors between.

    most None: no limit but memory; vectors take four bytes a component where that loses nothing, and positions are left out.
    """
    n, k = len(graph.ids), refs.count()
    if most is not None and choose_executor(len(graph.w), n, k * (2 if mode == "two_sided" else 1), most) != "local":
        raise ValueError(f"{len(graph.w)} arcs and {k} components for each of {n} nodes are too many for the local executor: use operators.blocks")
    sp = space(g, attr, None, mode, graph) if most is not None else Space(graph, mode=mode)
    narrow = most is None

    def run(c: Csr, rows):
        out = []
        for r in rows:
            for way, direction in (("fwd", "to"), ("bwd", "from"))[: 1 + (mode == "two_sided")]:
                d = c.costs(c.at(r["node_id"]), direction)
                fits = narrow and np.isfinite(d).all() and d.max() < 2**30 and (d == np.floor(d)).all()
                out.append((r["ref_ix"], way, bool(fits), (d.astype(np.int32) if fits else d).tobytes()))
        return out

    rows = local_rows(dealt(refs.select("ref_ix", "node_id"), "node_id"), graph, run, "ref_ix long, way string, narrow boolean, d binary").toArrow()
    ix, ways, fits, d = rows.columns
    for way in ("fwd", "bwd")[: 1 + (mode == "two_sided")]:
        mine = [i for i in range(len(rows)) if ways[i].as_py() == way]
        of = np.empty((k, n), np.int32 if all(fits[i].as_py() for i in mine) else float)
        for i in mine:
            of[ix[i].as_py()] = np.frombuffer(d[i].as_buffer(), np.int32 if fits[i].as_py() else float)
        setattr(sp, way, of.T)
    sp.embedded = np.ones(n, bool)
    return sp


def _matrix(lists, at: np.ndarray, n: int) -> np.ndarray:
    """A row for each of n nodes: NaN without a vector, infinity for what is out of reach."""
    k = next((len(x) for x in lists if x.is_valid), 1)
    out = np.full((n, k), np.nan)
    whole = np.flatnonzero(lists.is_valid().to_numpy())
    out[at] = np.inf
    parts = lists.drop_null().combine_chunks()
    values = (parts.flatten() if not hasattr(parts, "chunks") else pa.chunked_array([c.flatten() for c in parts.chunks], pa.float64())).to_numpy(zero_copy_only=False) if len(whole) else np.zeros(0)
    values = np.where(np.isnan(values), np.inf, values)
    out[at[whole]] = values.reshape(len(whole), k)
    return out


def _path(parent: dict, v: int) -> list[int]:
    out = [v]
    while parent.get(out[-1]) is not None:
        out.append(parent[out[-1]])
    return out[::-1]


def _ahead(sp: Space, t: int, bound: str) -> list[float]:
    """The bound from every node to t."""
    if bound == "refs":
        return sp.bound(np.arange(len(sp.graph.ids)), t).tolist()
    if bound == "euclid":
        return np.hypot(*(sp.xy - sp.xy[t]).T).tolist()
    return [0] * len(sp.graph.ids)


def astar(sp: Space, s: int, t: int, bound: str = "zero", ties: str = "deep", memo: dict | None = None):
    """(cost, path, nodes accessed, expansions); bound: zero, euclid or refs (all nodes embedded).

    memo keeps the bounds to a target for calls that share it, the space and the bound.
    """
    arcs, tie = sp.graph.out, TIES[ties]
    memo = {} if memo is None else memo
    if ("ahead", t) not in memo:
        memo["ahead", t] = _ahead(sp, t, bound)
    h = memo["ahead", t]
    best, parent, done, expansions = {s: 0}, {s: None}, set(), 0
    heap = [(h[s], *tie(0, s), 0, s)]
    while heap:
        *_, g, v = heapq.heappop(heap)
        if g > best[v]:
            continue
        done.add(v)
        if v == t:
            return g, _path(parent, t), len(done), expansions
        expansions += 1
        for u, w in arcs[v]:
            e = g + w
            if e < best.get(u, _INF) and h[u] < _INF:
                best[u], parent[u] = e, v
                heapq.heappush(heap, (e + h[u], *tie(e, u), e, u))
    return None, [], len(done), expansions


def reverse_search(sp: Space, s: int, t: int):
    """The same by a plain search from the target along reversed arcs: what the hybrid search falls back to without vectors."""
    ball = Ball(sp.graph.back, t)
    settled = ball.up_to(s)
    return (ball.cost[s], _descend(sp, s, t, ball), len(settled), len(settled) - 1) if s in ball.cost else (None, [], len(settled), len(settled))


def _descend(sp: Space, v: int, t: int, ball: Ball) -> list[int]:
    """The path from v to t along arcs that lose exactly their cost."""
    path = [v]
    while v != t:
        v = next(u for u, w in sp.graph.out[v] if u in ball.cost and ball.cost[u] + w == ball.cost[v])
        path.append(v)
    return path


def surround(sp: Space, t: int, s: int = -1, phase1: str = "cost") -> tuple[dict[int, float], list[int]]:
    """Interior costs of the nodes around t up to embedded ones (and s), and the border among them.

    phase1 ``hops`` goes by numbers of arcs instead of costs: the same nodes, sooner found.
    """
    closed = sp.closed
    if 0 <= s and not closed[s]:
        closed = closed.copy()
        closed[s] = True
    if closed[t]:
        return {t: 0}, [t]
    if phase1 == "hops":
        region, level = {t: 0}, [t]
        while level:
            level = [u for v in level if not closed[v] for u, _ in sp.graph.back[v] if u not in region and not region.update({u: region[v] + 1})]
    else:
        region = reach(sp.graph.back, t, closed=closed)
    return region, sorted(v for v in region if closed[v])


def exact_border(sp: Space, t: int, region: dict[int, float], border: list[int], ball: Ball | None = None) -> tuple[dict[int, float], int]:
    """Exact costs of the border nodes: a traversal through embedded nodes as far as the dearest interior cost."""
    if not border:
        return {}, 0
    ball = ball or Ball(sp.graph.back, t)
    near = ball.within(max(region[b] for b in border))
    return {b: ball.cost[b] for b in border}, sum(v not in region for v in near)


def hybrid(sp: Space, s: int, t: int, stop: str = "exact_key", border: str = "exact", ties: str = "deep", inherit: bool = True, use_border_min: bool = True, memo: dict | None = None, with_path: bool = True):
    """Shortest path on a sparse embedding: (cost, path, mode, accessed around t, accessed forward, expansions).

    stop: exact_key ends at a border node keyed by its true remaining cost; goal_entry queues
    finished paths; literal is a wrong rule kept to show that it fails. border: exact, or
    interior costs with goal entries. memo keeps what depends on the target alone, for calls that
    share it, the space and the options; without with_path no path is returned.
    """
    if s == t:
        return 0, [s], "same", 1, 0, 0
    memo = {} if memo is None else memo
    if ("ball", t) not in memo:
        memo["ball", t] = Ball(sp.graph.back, t)
    ball = memo["ball", t]
    if ("region", t) not in memo:
        memo["region", t] = surround(sp, t)
    region, edge = memo["region", t]
    hit = s in region
    if hit:  # the start ends the traversal too
        region, edge = surround(sp, t, s, "hops")
    real = [b for b in edge if sp.closed[b]]
    if hit or not real:
        near = ball.up_to(s)
        around = len(region) + sum(v not in region for v in near)
        if s not in ball.cost:
            return None, [], "unreachable", around, 0, 0
        return ball.cost[s], _descend(sp, s, t, ball) if with_path else [], "surround_hit", around, 0, 0
    if border == "exact":
        if ("border", t) not in memo:
            memo["border", t] = exact_border(sp, t, region, real, ball)
        left, more = memo["border", t]
    else:
        left, more = {b: region[b] for b in real}, 0
        stop = "goal_entry"
    around = len(region) + more
    b_ix, b_cost = np.array(real), np.array([left[b] for b in real], float)
    least = float(b_cost.min())
    known: dict[int, float] = memo.setdefault(("rest", t), {})

    def rest(v: int) -> float:
        if v not in known:
            known[v] = float((sp.bound(v, b_ix) + b_cost).min()) if sp.closed[v] and use_border_min else least if use_border_min else 0.0
        return known[v]

    tie = TIES[ties]
    best, parent, seen, expansions, last = {s: 0}, {s: None}, set(), 0, None
    heap = [(rest(s), False, *tie(0, s), 0, s, False)]
    while heap:
        f, *_, g, v, goal = heapq.heappop(heap)
        if goal:
            last, cost = v, g
            break
        if g > best[v]:
            continue
        seen.add(v)
        if v in left and stop in ("exact_key", "literal"):
            last, cost = v, g + left[v]
            break
        if v in left and stop == "goal_entry":
            heapq.heappush(heap, (g + left[v], False, *tie(g + left[v], v), g + left[v], v, True))
            if border == "exact":
                continue
        expansions += 1
        for u, w in sp.graph.out[v]:
            e = g + w
            if e < best.get(u, _INF):
                best[u], parent[u] = e, v
                h = left[u] if u in left and stop == "exact_key" else rest(u)
                if h < _INF:
                    # nodes expanded before wait behind new ones of the same key, the cheapest first: else a
                    # bound that jumps at embedded nodes makes the same nodes improve again and again
                    again = u in seen
                    heapq.heappush(heap, (max(f if inherit else 0, e, e + h), again, *((e, u) if again else tie(e, u)), e, u, False))
    if last is None:
        return None, [], "unreachable", around, len(seen), expansions
    if not with_path:
        return cost, [], "forward", around, len(seen), expansions
    path = _path(parent, last)
    if stop != "literal" and border == "exact":
        return cost, path + _descend(sp, last, t, ball)[1:], "forward", around, len(seen), expansions
    ball.within(left[last])
    v = last
    while v != t:  # an interior cost or a wrong rule may lead through a node of no exact cost
        v = next((u for u, w in sp.graph.out[v] if u in ball.cost and v in ball.cost and ball.cost[u] + w == ball.cost[v]), t)
        path.append(v)
    return cost, path, "forward", around, len(seen), expansions


def _by_target(rows, answer):
    """answer(row, memo) for rows sorted by target, with one memo for each target."""
    memo, last, out = {}, None, []
    for r in rows:
        if r["t"] != last:
            memo, last = {}, r["t"]
        out.append(answer(r, memo))
    return out


def _dealt(queries: DataFrame) -> DataFrame:
    return dealt(queries.select("qid", "s", "t"), "t", "qid")


def run_astar(queries: DataFrame, sp: Space, bound: str = "zero", ties: str = "deep") -> DataFrame:
    """A* for each (qid, s, t): RESULT rows; cost is null where t is out of reach. bound ``reverse`` searches plainly from t."""

    def run(x: Space, rows):
        def answer(r, memo):
            s, t = x.graph.at(r["s"]), x.graph.at(r["t"])
            cost, path, n, e = reverse_search(x, s, t) if bound == "reverse" else astar(x, s, t, bound, ties, memo)
            return r["qid"], None if cost is None else int(cost), [int(x.graph.ids[v]) for v in path], "forward", 0, n, e, n

        return _by_target(rows, answer)

    return local_rows(_dealt(queries), sp, run, RESULT)


def run_hybrid(queries: DataFrame, sp: Space, **options) -> DataFrame:
    """The hybrid search for each (qid, s, t): RESULT rows."""

    def run(x: Space, rows):
        def answer(r, memo):
            cost, path, mode, a, f, e = hybrid(x, x.graph.at(r["s"]), x.graph.at(r["t"]), memo=memo, **options)
            return r["qid"], None if cost is None else int(cost), [int(x.graph.ids[v]) for v in path], mode, a, f, e, a + f

        return _by_target(rows, answer)

    return local_rows(_dealt(queries), sp, run, RESULT)


def run_choices(queries: DataFrame, sp: Space, choices: dict[str, np.ndarray]) -> DataFrame:
    """The hybrid search under each choice of kept nodes, beside A* on all vectors (choice ``full``).

    choices: positions of the kept nodes. The graph and its vectors are sent once for all choices,
    and what a query touches is found for all of them at once (``together``) where that applies; returns
    (choice, qid, cost, accessed_surround, accessed_forward, accessed_total).
    """
    from netdist.operators import together

    schema = "choice string, qid long, cost long, accessed_surround long, accessed_forward long, accessed_total long"
    by_ref = together.columns(sp) if len(choices) <= together.MOST_CHOICES else None
    if by_ref is not None:
        shared = together.Together(sp.graph, by_ref, list(choices), together.masks(len(sp.graph.ids), choices))

        def at_once(x, rows):
            out, by = [], {}
            for r in rows:
                by.setdefault(r["s"], []).append(r)
            for s, mine in by.items():
                for r, found in zip(mine, x.from_start(x.graph.at(s), [x.graph.at(r["t"]) for r in mine])):
                    out += [(name, r["qid"], cost, around, forward, around + forward) for name, cost, around, forward in found]
            return out

        return local_rows(dealt(queries.select("qid", "s", "t"), "s", "t"), shared, at_once, schema)

    def run(x, rows):
        whole, kept = x
        made, memo, ball, last, out = {}, {}, None, None, []
        for r in rows:
            s, t, name = whole.graph.at(r["s"]), whole.graph.at(r["t"]), r["choice"]
            if (t, name) != last:
                ball = ball if last and last[0] == t else Ball(whole.graph.back, t)
                memo, last = {("ball", t): ball}, (t, name)
            if name == "full":
                cost, _, forward, _ = astar(whole, s, t, "refs", memo=memo)
                around = 0
            else:
                if name not in made:
                    made[name] = whole.keeping(kept[name])
                cost, _, _, around, forward, _ = hybrid(made[name], s, t, memo=memo, with_path=False)
            out.append((name, r["qid"], None if cost is None else int(cost), around, forward, around + forward))
        return out

    names = F.explode(F.array(*(F.lit(c) for c in ("full", *choices))))
    tasks = dealt(queries.select("qid", "s", "t").withColumn("choice", names), "t", "choice")
    return local_rows(tasks, (sp, choices), run, schema)


def run_border(queries: DataFrame, sp: Space, phase: str = "exact") -> DataFrame:
    """(qid, node_id, d): the region around each target (``interior``) or its border with exact costs."""

    def run(x: Space, rows):
        def answer(r, memo):
            if "found" not in memo:
                t = x.graph.at(r["t"])
                region, edge = surround(x, t)
                found = region if phase == "interior" else exact_border(x, t, region, edge)[0]
                memo["found"] = [(int(x.graph.ids[v]), int(d)) for v, d in found.items()]
            return [(r["qid"], *f) for f in memo["found"]]

        return [row for part in _by_target(rows, answer) for row in part]

    return local_rows(_dealt(queries), sp, run, "qid long, node_id long, d long")


def estimate(sp: Space, u: int, v: int, memo: dict | None = None) -> float:
    """A lower bound on d(u, v) from a sparse embedding, by the borders of both ends. memo keeps what depends on v alone."""
    if u == v:
        return 0.0
    memo = {} if memo is None else memo
    if ("region", v) not in memo:
        memo["region", v] = surround(sp, v)
    around_v, border_v = memo["region", v]
    if u not in sp.exits:
        region, border = surround(sp.flipped, u)
        sp.exits[u] = np.array(border, np.int64), np.array([region[x] for x in border], float)
    exit_u, left_u = sp.exits[u]
    direct = around_v.get(u, _INF) if not sp.embedded[u] and not sp.embedded[v] else _INF
    if not len(exit_u) or not border_v:
        return direct
    a, b = exit_u, np.array(border_v)
    d = sp.bound(np.repeat(a, len(b)), np.tile(b, len(a))).reshape(len(a), len(b))
    through = (left_u[:, None] + d + np.array([around_v[x] for x in b])[None, :]).min()
    return min(direct, float(through))


def run_estimate(queries: DataFrame, sp: Space) -> DataFrame:
    def run(x: Space, rows):
        return _by_target(rows, lambda r, memo: (r["qid"], float(estimate(x, x.graph.at(r["s"]), x.graph.at(r["t"]), memo))))

    return local_rows(_dealt(queries), sp, run, "qid long, bound double")

