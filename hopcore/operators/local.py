"""Small graphs and tails in one Arrow task: the same methods on adjacency sets.

Callers check the number of rows first (TAIL_ROWS); nothing here grows with the data unchecked.
"""
import heapq
from collections import defaultdict

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import HopGraph

TAIL_ROWS = 400_000  # arcs at most that one task may hold


def small(g: HopGraph, most: int = TAIL_ROWS) -> bool:
    """Whether the arcs are few enough for one task; reads no more than most + 1 of them."""
    return g.arcs.limit(most + 1).count() <= most


def within(adj: dict, v: int, h: int, alive=None) -> dict[int, int]:
    """Members of the ball of v with their distance, over living vertices."""
    seen, layer = {v: 0}, [v]
    for d in range(1, h + 1):
        layer = [u for w in layer for u in adj[w] if u not in seen and (alive is None or u in alive) and not seen.setdefault(u, d) < d]
    del seen[v]
    return seen


def ball_size(adj: dict, v: int, h: int, alive=None, many: dict | None = None) -> int:
    """Members of the ball; ``many``: how many each vertex stands for, its own others two hops away."""
    near = within(adj, v, h, alive)
    if many is None:
        return len(near)
    return sum(many[u] for u in near) + (many[v] - 1 if near and h > 1 else 0)


def best_reach(adj: dict, est: dict, v: int, h: int, many: dict | None = None) -> dict[int, int]:
    """Bottleneck reach from v, depth by depth; of v itself over two hops if it stands for ``many``."""
    best = {u: est[u] for u in adj[v]}
    edge = best
    own = {v: min(est[v], max(best.values()))} if many and many[v] > 1 and h > 1 and best else {}
    for _ in range(h - 1):
        step: dict[int, int] = {}
        for w, a in edge.items():
            for u in adj[w]:
                x = min(a, est[u])
                if u != v and x > step.get(u, -1):
                    step[u] = x
        edge = {u: x for u, x in step.items() if x > best.get(u, -1)}
        best = best | edge
    return best | own


def level(adj: dict, est: dict, v: int, h: int, many: dict | None = None) -> int:
    """The h-index of the reach from v, with no value above the own estimate."""
    near = best_reach(adj, est, v, h, many)
    if many is None:
        return h_index(min(a, est[v]) for a in near.values())
    n = 0
    for a, u in sorted(((min(a, est[v]), u) for u, a in near.items()), reverse=True):
        if a <= n:
            break
        n = min(a, n + many[u] - (u == v))
    return n


def h_index(values) -> int:
    n = 0
    for k, x in enumerate(sorted(values, reverse=True), 1):
        if x < k:
            break
        n = k
    return n


def settle(adj: dict, est: dict, h: int, todo=None, many: dict | None = None) -> int:
    """Lowers est to the fixpoint in place; a drop wakes the ball members it crosses. Returns the updates computed."""
    queue = sorted(adj if todo is None else todo, key=lambda v: (est[v], v))
    waiting, computed, at = set(queue), 0, 0
    while at < len(queue):
        v = queue[at]
        at += 1
        waiting.discard(v)
        was, computed = est[v], computed + 1
        if was == 0:
            continue
        now = min(was, level(adj, est, v, h, many))
        if now < was:
            est[v] = now
            for u in within(adj, v, h):
                if now < est[u] <= was and u not in waiting:
                    waiting.add(u)
                    queue.append(u)
        if at > 10_000 and at * 2 > len(queue):
            queue, at = queue[at:], 0
    return computed


def peel(adj: dict, h: int, lower: bool = False) -> dict[int, int]:
    """Removes one least vertex after another; ``lower`` lets vertices wait at a lower bound before their first count."""
    alive, out, k = set(adj), {}, 0
    if lower:
        half = {v: len(within(adj, v, h // 2)) if h > 1 else 0 for v in adj}
        bound = {v: max([half[v], *(half[u] for u in within(adj, v, -(-h // 2)))], default=0) if h > 1 else 0 for v in adj}
        size, counted = dict(bound), set()
    else:
        size, counted = {v: len(within(adj, v, h)) for v in adj}, set(adj)
    heap = [(s, v) for v, s in size.items()]
    heapq.heapify(heap)
    while heap:
        s, v = heapq.heappop(heap)
        if v not in alive or s != size[v]:
            continue
        if v not in counted:
            counted.add(v)
            size[v] = max(len(within(adj, v, h, alive)), k)
            heapq.heappush(heap, (size[v], v))
            continue
        k = max(k, s)
        out[v] = k
        near = within(adj, v, h, alive)
        alive.discard(v)
        for u in near:
            if u in counted and size[u] > k:
                new = size[u] - 1 if h == 1 else max(len(within(adj, u, h, alive)), k)
                if new != size[u]:
                    size[u] = new
                    heapq.heappush(heap, (new, u))
    return out


def strip(adj: dict, h: int, many: dict | None = None) -> dict[int, int]:
    """Layer and coreness of each vertex, as layer * 2^32 + coreness: all vertices of least ball size go at once."""
    alive, out, level, k = set(adj), {}, 0, 0
    size = {v: ball_size(adj, v, h, None, many) for v in adj}
    while alive:
        low = min(size[v] for v in alive)
        k = max(k, low)
        gone = {v for v in alive if size[v] == low}
        near = set().union(*(within(adj, v, h, alive) for v in gone)) - gone
        alive -= gone
        out.update((v, level << 32 | k) for v in gone)
        size.update((v, ball_size(adj, v, h, alive, many)) for v in near)
        level += 1
    return out


def colour(adj: dict, h: int, order: list[int]) -> dict[int, int]:
    """Greedy colours in the given order; equal colours lie more than h apart."""
    out: dict[int, int] = {}
    for v in order:
        taken = {out[u] for u in within(adj, v, h) if u in out}
        out[v] = next(c for c in range(len(taken) + 1) if c not in taken)
    return out


def colour_rest(adj: dict, have: dict) -> dict[int, int]:
    """Greedy colours, in the order of the ids, of the vertices whose colour in ``have`` is negative; adj holds the neighbours of these."""
    out = {v: c for v, c in have.items() if c >= 0}
    rest = sorted(v for v, c in have.items() if c < 0)
    for v in rest:
        taken = {out[u] for u in adj[v] if u in out}
        out[v] = next(c for c in range(len(taken) + 1) if c not in taken)
    return {v: out[v] for v in rest}


def adjacency(rows: pd.DataFrame) -> tuple[dict, dict, dict | None]:
    """rows(src, dst, x, arc): arcs, and vertices (src) with their value x and how many they stand for (dst; None if all for one)."""
    adj, val, many = defaultdict(set), {}, {}
    for s, d, x, arc in zip(rows["src"].tolist(), rows["dst"].tolist(), rows["x"].tolist(), rows["arc"].tolist()):
        if arc:
            adj[s].add(d)
        else:
            adj[s]
            val[s], many[s] = x, d
    return dict(adj), val, many if any(n != 1 for n in many.values()) else None


def vertex_rows(g: HopGraph, df: DataFrame, *also: str) -> DataFrame:
    df = df.withColumn("w", F.lit(1)) if g.weight is None else df.join(g.weight, "v")
    return df.select(*also, F.col("v").alias("src"), F.col("w").cast("long").alias("dst"), F.col("x").cast("long").alias("x"), F.lit(False).alias("arc"))


def arc_rows(arcs: DataFrame, *also: str) -> DataFrame:
    return arcs.select(*also, "src", "dst", F.lit(0).cast("long").alias("x"), F.lit(True).alias("arc"))


def apply(g: HopGraph, f, out: str, value: DataFrame | None = None) -> DataFrame:
    """f(adjacency, values, counts) -> {v: number} in one task over a graph of checked size; value(v, x) is optional."""
    rows = vertex_rows(g, g.vertices.withColumn("x", F.lit(0)) if value is None else value).union(arc_rows(g.arcs))

    def run(df: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame(sorted(f(*adjacency(df)).items()), columns=["v", out]).astype("int64")

    return rows.withColumn("one", F.lit(0)).groupBy("one").applyInPandas(run, f"v long, {out} long")
