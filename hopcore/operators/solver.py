"""Per-vertex fixpoint solvers for the hop coreness.

A round over many vertices is a few Spark jobs that write the state once per block and return one scalar to the driver;
tables older than one round are deleted. A graph of at most TAIL_ROWS arcs may be finished in one Arrow task instead.
Columns of the state: v, est, prev.
"""
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import HopGraph, counted, fold, total
from ..runtime import cut, drop
from . import ball, hindex, local, reach


@dataclass
class Decomposition:
    coreness: DataFrame
    rounds: int
    loose_rounds: int = 0
    log: list = field(default_factory=list)


def start(g: HopGraph, h: int) -> DataFrame:
    return ball.sizes(g, h).select("v", F.col("size").alias("est"))


def walk_start(g: HopGraph, h: int) -> DataFrame:
    """Cheap valid start: walks of at most h hops are at least as many as ball members."""
    return ball.walk_bound(g, h).select("v", F.col("ub").alias("est"))


def round(g: HopGraph, est: DataFrame, h: int, centres: DataFrame | None = None) -> DataFrame:
    """One pass as a pure function: (v, est) of the centres (default all), never above the old value."""
    old = est if centres is None else est.join(centres.select("v"), "v", "left_semi")
    r = reach.compute(g, est, h, centres).join(old.select("v", F.col("est").alias("own")), "v")
    r = r if g.weight is None else counted(g, r)
    r = r.withColumn("a", F.least("a", "own")).drop("u", "own")  # values above the own estimate count alike
    new = hindex.histogram(r, "v", "a")
    return old.join(new, "v", "left").select("v", F.least("est", F.coalesce("hidx", F.lit(0))).alias("est"))


def estimate(g: HopGraph, h: int, n: int) -> DataFrame:
    f = fold(g.pinned())
    est = cut(start(f.graph, h))
    for _ in range(n):
        est = cut(round(f.graph, est, h))
    return f.back(est)


def loose_round(pairs: DataFrame, est: DataFrame) -> DataFrame:
    vals = pairs.join(est.select(F.col("v").alias("u"), F.col("est").alias("a")), "u").drop("u")
    return est.join(hindex.histogram(vals, "v", "a"), "v", "left").select(
        "v", F.least("est", F.coalesce("hidx", F.lit(0))).alias("est"))


def loose_estimate(g: HopGraph, h: int, n: int) -> DataFrame:
    """The loose estimate after n rounds."""
    pairs, est = cut(ball.pairs(g, h)), cut(start(g, h))
    for _ in range(n):
        est = cut(loose_round(pairs, est))
    return est


def power_core(g: HopGraph, h: int) -> DataFrame:
    """(v, est): ordinary core number of the graph that joins vertices within h hops; equals the loose limit."""
    f = fold(g.pinned())
    pairs = ball.expand(f.graph, h).select(F.col("v").alias("src"), F.col("u").alias("dst"))
    power = HopGraph(f.graph.vertices, cut(pairs), f.graph.weight)
    return f.back(run(power, 1, start(power, 1))[0])


def _merge(state: DataFrame, new: DataFrame) -> DataFrame:
    """New values into (v, est, prev); prev stays, so the blocks of one pass share one comparison."""
    return cut(state.join(new.withColumnRenamed("est", "n"), "v", "left").select("v", F.coalesce("n", "est").alias("est"), "prev"))


def _opened(est: DataFrame) -> DataFrame:
    return est.select("v", "est", F.col("est").alias("prev"))


def _crossed(pairs: DataFrame, state: DataFrame) -> DataFrame:
    """Vertices with a ball member whose value fell from at least theirs to below it.

    ``prev`` is the value at the start of the pass, so falls after a vertex's own block are still seen in the next pass."""
    fell = state.where("est < prev").select(F.col("v").alias("u"), F.col("est").alias("now"), F.col("prev").alias("was"))
    mine = state.select("v", F.col("est").alias("own"))
    return pairs.join(fell, "u").join(mine, "v").where("was >= own and own > now").select("v").distinct()


def _touched(pairs: DataFrame, state: DataFrame) -> DataFrame:
    """Vertices with any changed ball member."""
    return pairs.join(state.where("est < prev").select(F.col("v").alias("u")), "u", "left_semi").select("v").distinct()


def supported(g: HopGraph, est: DataFrame, centres: DataFrame) -> DataFrame:
    """Centres that cannot drop: one neighbour alone offers as many others of their level as they need (radius 2 and more)."""
    e = est.select("v", "est")
    mine = g.arcs.join(centres.select(F.col("v").alias("src")), "src", "left_semi").join(e.toDF("src", "own"), "src").join(e.toDF("dst", "mid"), "dst")
    mine = mine.where("mid >= own").select(F.col("src").alias("v"), F.col("dst").alias("w"), "own")
    far = g.arcs.join(e.toDF("dst", "a"), "dst").select(F.col("src").alias("w"), F.col("dst").alias("u"), "a")
    met = mine.join(far, "w").where("a >= own")
    met = met.where("u <> v") if g.weight is None else counted(g, met.withColumnRenamed("w", "via")).withColumnRenamed("via", "w")
    n = met.groupBy("v", "w", "own").agg((F.count("*") if g.weight is None else F.sum("n")).alias("n"))
    return n.where("n + 1 >= own").select("v").distinct()


def loose(g: HopGraph, h: int, pairs: DataFrame | None = None) -> tuple[DataFrame, int]:
    """Limit of the loose estimate (upper bound of the coreness) and its rounds."""
    if pairs is None and (f := fold(g.pinned())).members is not None:
        est, rounds = loose(f.graph, h)
        return f.back(est), rounds
    pairs = cut(ball.pairs(g, h)) if pairs is None else pairs
    sizes = g.vertices.join(pairs.groupBy("v").agg((F.count("*") if g.weight is None else F.sum("n")).alias("n")), "v", "left")
    est, rounds = cut(sizes.select("v", F.coalesce("n", F.lit(0)).cast("long").alias("est"))), 0
    held = est
    while True:
        state, rounds = _merge(_opened(est), loose_round(pairs, est)), rounds + 1
        drop(held)
        held, est = state, state.select("v", "est")
        if state.where("est < prev").isEmpty():
            return est, rounds


def sweep(g: HopGraph, est: DataFrame, h: int, sweeps: int, blocks: int = 8) -> DataFrame:
    """Each vertex block lowers its own estimates ``sweeps`` times in one task; values of other blocks are stale."""
    block = F.pmod(F.xxhash64("v"), F.lit(blocks))
    mine = g.vertices.withColumn("block", block)
    near = ball.expand(g, h).withColumn("block", block).select("block", F.col("u").alias("v")).union(mine.select("block", "v")).distinct()
    arcs = near.join(g.arcs.withColumnRenamed("src", "v"), "v").select("block", F.col("v").alias("src"), "dst")
    known = arcs.select("block", F.col("dst").alias("v")).union(near.select("block", "v")).distinct().join(est.select("v", F.col("est").alias("x")), "v")
    rows = local.vertex_rows(g, known, "block").union(local.arc_rows(arcs, "block"))
    own = rows.join(mine.select("block", F.col("v").alias("src"), F.lit(True).alias("own")), ["block", "src"], "left").withColumn("own", F.coalesce("own", F.lit(False)))

    def go(df: pd.DataFrame) -> pd.DataFrame:
        adj, val, many = local.adjacency(df)
        mine = sorted(set(df.loc[df["own"], "src"].tolist()))
        for _ in range(sweeps):
            for v in mine:
                val[v] = min(val[v], local.level(adj, val, v, h, many))
        return pd.DataFrame({"v": mine, "est": [val[v] for v in mine]}).astype("int64")

    return own.groupBy("block").applyInPandas(go, "v long, est long")


def run(g: HopGraph, h: int, est: DataFrame, blocks: int = 1, selective: bool = False, mark: str = "cross",
        active: DataFrame | None = None, stop_at: DataFrame | None = None, log: list | None = None, pairs: DataFrame | None = None,
        shortcut: bool = False, sweeps: int = 0, max_rounds: int = 100_000, keep: list | None = None) -> tuple[DataFrame, int]:
    """Rounds to the fixpoint from any start that is not below the coreness.

    blocks > 1 lets later blocks see values of earlier ones; selective recomputes only marked vertices (mark 'cross' or 'quiet');
    stop_at(v, floor) drops a vertex from the active set once it reaches a proven lower bound; shortcut skips vertices that
    one neighbour supports; sweeps lowers blocks locally; keep receives the estimates after each round."""
    if selective and pairs is None:
        pairs = cut(ball.pairs(g, h))
    est, rounds, n = cut(est), 0, total(g, g.vertices) if log is not None else 0
    held = est  # the table behind est
    while rounds < max_rounds:
        state, todo = _opened(est), active
        if stop_at is not None:
            open_ = est.join(stop_at, "v", "left").where("floor is null or est > floor").select("v")
            todo = open_ if todo is None else todo.join(open_, "v", "left_semi")
        if shortcut and h > 1:
            base = g.vertices if todo is None else todo
            todo = cut(base.join(supported(g, est, base), "v", "left_anti"))
        for b in range(1 if sweeps else blocks):
            part = todo
            if blocks > 1 and not sweeps:
                part = (g.vertices if todo is None else todo).where(F.pmod(F.xxhash64("v"), F.lit(blocks)) == b)
            state = _merge(state, sweep(g, est, h, sweeps) if sweeps else round(g, est, h, part))
            if keep is None:
                drop(held)
            held, est = state, state.select("v", "est")
        rounds += 1
        changed = total(g, state.where("est < prev"))
        if log is not None:
            log.append({"round": rounds, "changed": changed, "computed": n if todo is None else total(g, todo)})
        if keep is not None:
            keep.append(est)
        if not changed:
            break
        if selective:
            active = cut((_touched if mark == "quiet" else _crossed)(pairs, state))
    return est, rounds


METHODS = {
    "sync": {}, "fresh": {"blocks": 4}, "sweep": {"sweeps": 2}, "selective": {"selective": True}, "quiet": {"selective": True, "mark": "quiet"},
    "shortcut": {"shortcut": True}, "seeded": {"seed": "loose"}, "walk": {"seed": "walk"},
    "full": {"blocks": 4, "selective": True, "seed": "loose", "tail_rows": local.TAIL_ROWS},
}


def finish(g: HopGraph, h: int, est: DataFrame, todo: DataFrame | None = None) -> DataFrame:
    """The tail in one Arrow task, from any valid start; todo(v) limits the first visits."""
    awake = None if todo is None else {r["v"] for r in todo.collect()}  # a subset of a graph of checked size

    def settle(adj, val, many):
        local.settle(adj, val, h, awake, many)
        return val

    return local.apply(g, settle, "est", est.select("v", F.col("est").alias("x")))


def decompose(g: HopGraph, h: int, method: str = "full", init: DataFrame | None = None, log: bool = False, **opts) -> Decomposition:
    """``init``: any start not below the coreness. ``tail_rows``: graphs of at most that many arcs are settled in one task.

    Vertices with the same neighbours are solved as one (graph.fold)."""
    f = fold(g.pinned())
    d = _decompose(f.graph, h, method, None if init is None else f.to(init, F.min, "est"), log, **opts)
    return Decomposition(f.back(d.coreness), d.rounds, d.loose_rounds, d.log)


def _decompose(g: HopGraph, h: int, method: str, init: DataFrame | None, log: bool, **opts) -> Decomposition:
    o = METHODS[method] | opts
    rows, lr, pairs = [] if log else None, 0, None
    seed, tail = o.pop("seed", None), o.pop("tail_rows", 0)
    if tail and local.small(g, tail):
        # few rows: the start and all updates of one task cost less than the jobs of a round
        est = start(g, h) if init is None else init
        return Decomposition(cut(finish(g, h, est)).select("v", F.col("est").alias("coreness")), 1, 0, rows or [])
    if o.get("selective") or seed == "loose":
        pairs = cut(ball.pairs(g, h))
    if seed == "loose" and init is None:
        init, lr = loose(g, h, pairs)
    elif seed == "walk" and init is None:
        init = walk_start(g, h)
    est, rounds = run(g, h, start(g, h) if init is None else init, log=rows, pairs=pairs, **o)
    return Decomposition(est.select("v", F.col("est").alias("coreness")), rounds, lr, rows or [])
