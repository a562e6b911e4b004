"""Numbers of (ancestor, node) pairs in the graphs of shortest paths from every node of a symmetric graph.

Costs come from sweeps over the graph with its nodes eliminated one by one, for many sources at
once. Where a node has one predecessor on shortest paths its ancestors are those of it and itself;
only where paths tie are ancestors of several predecessors united, by the nodes that dominate them.
"""

from __future__ import annotations

import heapq
from functools import cached_property

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession

from netdist.plans.executor import MOST_LISTED, Csr, fanned

#: Bytes of the costs of one sweep, and the most sources in it.
SWEEP_BYTES, MOST_AT_ONCE = 96_000_000, 512
#: Steps of the elimination for each arc of the graph; beyond, its fill is too large and costs come from single searches.
MOST_FILL = 200
#: Walked nodes for each node of the graph beyond which one source's ancestors are united as sets of bits.
MOST_WALKED = 20
#: Sources whose costs are copied from the rows of a sweep together.
_COPIED = 16


class Sweep:
    """Costs and least hops of shortest paths from many sources at once, as cost << bits | hops.

    Nodes are eliminated by least degree and their neighbours joined, so every shortest path has an
    equal one that first climbs in the order of elimination and then descends. Of each node only
    arcs to nodes eliminated later are kept.
    """

    def __init__(self, c: Csr):
        self.n = len(c.ids)
        self.bits, longest = packing(c)
        self.far = 1 << 30 if longest < 1 << 30 else 1 << 62
        self.rows = None
        most = MOST_FILL * len(c.w) + 1_000
        steps = _eliminated(self.n, c.src.tolist(), c.dst.tolist(), _packed(c, self.bits).tolist(), most) if len(c.w) <= MOST_LISTED else None
        if steps:
            kept = _needed(steps)
            self.rows = np.array([v for v, _ in kept], np.int32), np.cumsum([0, *(len(up) for _, up in kept)]), np.array([u for _, up in kept for u, _ in up], np.int32), np.array([x for _, up in kept for _, x in up], np.int64)

    def __getstate__(self):
        return {k: v for k, v in self.__dict__.items() if k != "lists"}

    @property
    def dtype(self):
        return np.int32 if self.far == 1 << 30 else np.int64

    @property
    def order(self) -> np.ndarray:
        """Nodes such that near ones have common nodes above them."""
        return self.rows[0] if self.rows else np.arange(self.n, dtype=np.int32)

    @cached_property
    def lists(self) -> list:
        nodes, ends, heads, costs = (x.tolist() for x in self.rows)
        arcs = list(zip(heads, costs))
        return [(v, arcs[a:b]) for v, a, b in zip(nodes, ends, ends[1:])]

    def at_once(self) -> int:
        return int(max(1, min(MOST_AT_ONCE, SWEEP_BYTES // (np.dtype(self.dtype).itemsize * max(1, self.n)))))

    def costs(self, sources: np.ndarray, c: Csr):
        """A row of costs of all nodes for each source, ``far`` where there is no way."""
        if self.rows is None:
            joined = Csr(c.ids, c.src, c.dst, _packed(c, self.bits))
            for s in sources.tolist():
                d = joined.costs(s)
                yield np.where(np.isfinite(d), d, self.far).astype(self.dtype)
            return
        d = np.full((self.n, len(sources)), self.far, self.dtype)
        d[sources, np.arange(len(sources))] = 0
        over, add, least = np.empty(len(sources), self.dtype), np.add, np.minimum
        reached = bytearray(self.n)
        for s in sources.tolist():
            reached[s] = 1
        for v, up in self.lists:
            if reached[v]:
                row = d[v]
                for u, x in up:
                    reached[u] = 1
                    add(row, x, over)
                    to = d[u]
                    least(to, over, to)
        for v, up in reversed(self.lists):
            row = d[v]
            for u, x in up:
                add(d[u], x, over)
                least(row, over, row)
        for i in range(0, len(sources), _COPIED):
            yield from np.ascontiguousarray(d[:, i : i + _COPIED].T)


def packing(c: Csr) -> tuple[int, int]:
    """Bits that hold the hops of any shortest path, and a bound on cost << bits | hops of all of them."""
    around = 2 * _radius(c)
    bits = (min(around // int(c.w.min()), len(c.ids)) if len(c.w) else 1).bit_length()
    return bits, around + 1 << bits


def _packed(c: Csr, bits: int) -> np.ndarray:
    return c.w.astype(np.int64) << bits | 1


def _radius(c: Csr) -> int:
    """The largest cost from one node of each connected part."""
    n, (ends, head, w) = len(c.ids), c.flat
    best, most = [-1] * n, 0
    for s in range(n):
        heap = [(0, s)] if best[s] < 0 else []
        while heap:
            d, v = heapq.heappop(heap)
            if best[v] < 0:
                best[v], most = d, max(most, d)
                for i in range(ends[v], ends[v + 1]):
                    if best[head[i]] < 0:
                        heapq.heappush(heap, (d + w[i], head[i]))
    return most


def _eliminated(n: int, src: list, dst: list, w: list, most: int) -> list | None:
    """(node, arcs to nodes eliminated later) in order of elimination; None where it takes more than ``most`` steps."""
    near: list[dict] = [{} for _ in range(n)]
    for u, v, x in zip(src, dst, w):
        if u != v:
            near[u][v] = x
    heap = [(len(a), v) for v, a in enumerate(near)]
    heapq.heapify(heap)
    out, steps = [], 0
    while heap:
        k, v = heapq.heappop(heap)
        up = near[v]
        if up is None or k != len(up):
            continue
        steps += k * k
        if steps > most:
            return None
        arcs = list(up.items())
        near[v] = None
        out.append((v, arcs))
        for i, (a, x) in enumerate(arcs):
            to = near[a]
            del to[v]
            for b, y in arcs[:i]:
                if b not in to or x + y < to[b]:
                    to[b] = near[b][a] = x + y
        for a, _ in arcs:
            heapq.heappush(heap, (len(near[a]), a))
    return out


def _needed(steps: list) -> list:
    """steps without the arcs that cost as much as a way over another node eliminated later; those that stay are shortest paths."""
    exact: dict[int, dict] = {}
    out = []
    for v, arcs in reversed(steps):
        least, dropped = dict(arcs), set()
        for i, (a, x) in enumerate(arcs):
            to = exact[a]
            for b, y in arcs[:i]:
                d = to[b] if b in to else exact[b][a]
                if x + d < least[b]:
                    least[b] = x + d
                if y + d < least[a]:
                    least[a] = y + d
                if x + d <= y:
                    dropped.add(b)
                elif y + d <= x:
                    dropped.add(a)
        out.append((v, [a for a in arcs if a[0] not in dropped]))
        exact[v] = least
    return out[::-1]


class Ancestors:
    """Pairs of an ancestor and a node in the graph of one source's shortest paths."""

    def __init__(self, c: Csr, sweep: Sweep):
        once = c.src < c.dst
        self.bits = sweep.bits
        self.a, self.b, self.w = c.src[once].astype(np.intp), c.dst[once].astype(np.intp), c.w[once].astype(sweep.dtype)
        self.own = np.arange(len(c.ids))

    def pairs(self, packed: np.ndarray) -> int:
        cost = packed >> self.bits
        hops = packed & ((1 << self.bits) - 1)  # 0 for nodes that are not reached
        step = cost.take(self.b, mode="clip") - cost.take(self.a, mode="clip")  # clip: positions are right, the check of them is left out
        ahead, back = np.flatnonzero(step == self.w), np.flatnonzero(step == -self.w)
        tail = np.concatenate((self.a.take(ahead, mode="clip"), self.b.take(back, mode="clip")))
        head = np.concatenate((self.b.take(ahead, mode="clip"), self.a.take(back, mode="clip")))
        total = int(hops.sum(dtype=np.int64))
        up = self.own.copy()
        up[head] = tail
        other = np.flatnonzero(up.take(head, mode="clip") != tail)  # predecessors besides the one kept
        if not len(other):
            return total
        more: dict[int, list] = {}
        for t, p in zip(head[other].tolist(), tail[other].tolist()):
            more.setdefault(t, [int(up[t])]).append(p)
        tied = np.array(list(more))
        above = up.copy()
        above[tied] = tied  # tied nodes are the roots of parts whose other nodes have one predecessor each
        lifts = [above]
        for _ in range(int(hops.max()).bit_length()):
            lifts.append(lifts[-1].take(lifts[-1], mode="clip"))
        found = self._tied(tied[np.argsort(cost[tied], kind="stable")].tolist(), more, up, lifts, cost, hops)
        if found is None:
            return self._by_bits(tail, head, cost)
        sizes = np.bincount(lifts[-1], minlength=len(up))
        return total + sum(e * k for e, k in zip(found.values(), sizes[list(found)].tolist()))

    def _tied(self, tied: list, more: dict, up: np.ndarray, lifts: list, cost: np.ndarray, hops: np.ndarray) -> dict[int, int] | None:
        """By tied node its ancestors less its hops, which all nodes of its part have too; None if that takes too long.

        The ancestors that all predecessors of a tied node share are those of the last node x that is
        on all their paths, unless paths of two pass the same node next after x in the tree of
        dominators: then the nodes between are walked.
        """
        excess: dict[int, int] = {}
        over: dict[int, int] = {}  # last node on all paths to a tied one
        ways: dict[int, set] = {}  # nodes next after it in the tree of dominators that are on some of the paths
        up, cost, hops, jumps = memoryview(up), memoryview(cost), memoryview(hops), [memoryview(x) for x in lifts]
        top, budget = jumps[-1], MOST_WALKED * len(up)

        def raised(v: int, by: int) -> int:
            i = 0
            while by:
                if by & 1:
                    v = jumps[i][v]
                by >>= 1
                i += 1
            return v

        def common(a: int, b: int) -> int:
            ta, tb = top[a], top[b]
            while ta != tb:
                if cost[ta] >= cost[tb]:
                    a = over[ta]
                    ta = top[a]
                else:
                    b = over[tb]
                    tb = top[b]
            by = hops[a] - hops[b]
            if by > 0:
                a = raised(a, by)
            elif by:
                b = raised(b, -by)
            if a != b:
                for j in reversed(jumps):
                    if j[a] != j[b]:
                        a, b = j[a], j[b]
                a = up[a]
            return a

        for t in tied:
            before = more[t]
            x = before[0]
            for p in before[1:]:
                x = common(x, p)
            part = top[x]
            at_x = excess.get(part, 0) + hops[x]
            every, met, size = set(), False, at_x + 1
            for p in before:
                size += excess.get(top[p], 0) + hops[p] - at_x
                a, last = p, -1
                while top[a] != part:
                    last = top[a]
                    a = over[last]
                if a != x:
                    own = {raised(a, hops[a] - hops[x] - 1)}
                elif last >= 0:
                    own = ways[last] | {last}
                else:
                    own = set()
                met = met or not every.isdisjoint(own)
                every |= own
            over[t], ways[t] = x, every
            if met:
                seen, stack = {x}, list(before)
                while stack:
                    v = stack.pop()
                    while v not in seen:
                        seen.add(v)
                        if v in more:
                            stack += more[v]
                            break
                        v = up[v]
                size = at_x + len(seen)
                budget -= len(seen)
                if budget < 0:
                    return None
            excess[t] = size - hops[t]
        return excess

    def _by_bits(self, tail: np.ndarray, head: np.ndarray, cost: np.ndarray) -> int:
        """The same by sets of bits by rank, whatever ties."""
        by_head = np.argsort(head, kind="stable")
        ends = np.searchsorted(head[by_head], np.arange(len(cost) + 1)).tolist()
        before, above, total = tail[by_head].tolist(), {}, 0
        for i, v in enumerate(np.argsort(cost, kind="stable").tolist()):
            mine = 0
            for u in before[ends[v] : ends[v + 1]]:
                mine |= above[u]
            total += mine.bit_count()
            above[v] = mine | 1 << i
        return total


def fits(c: Csr) -> bool:
    """Whether arcs go both ways at one cost, an integer above zero, and costs of paths are exact with their hops."""
    return np.issubdtype(c.w.dtype, np.integer) and bool((c.w > 0).all()) and c.mirrored and packing(c)[1] < 1 << 53


def counted(spark: SparkSession, c: Csr) -> DataFrame:
    """(r, pairs) of each node that has any, for a graph that ``fits``."""
    sweep = Sweep(c)
    most = max(1, min(sweep.at_once(), -(-sweep.n // (4 * spark.sparkContext.defaultParallelism))))
    groups = max(1, -(-sweep.n // most))
    shared = c.sent(spark), spark.sparkContext.broadcast(sweep)

    def run(frames):
        graph, sweep_ = (x.value for x in shared)
        count = Ancestors(graph, sweep_)
        for f in frames:
            for g in f["id"].tolist():
                sources = sweep_.order[g * most : (g + 1) * most]
                pairs = np.fromiter((count.pairs(d) for d in sweep_.costs(sources, graph)), np.int64, len(sources))
                yield pd.DataFrame({"r": graph.ids[sources[pairs > 0]], "pairs": pairs[pairs > 0]})

    return fanned(spark.range(0, groups, 1, groups).mapInPandas(run, "r long, pairs long"))
