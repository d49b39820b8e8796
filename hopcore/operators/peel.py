"""Peeling baselines and the layer hierarchy."""
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import HopGraph, fold, induce
from ..runtime import cut
from . import ball, local, solver


def _all(parts: list[DataFrame], none: DataFrame) -> DataFrame:
    """Every level's rows were written once; they are only put together here."""
    return reduce(DataFrame.union, parts) if parts else none


def layers(g: HopGraph, h: int, tail_rows: int = local.TAIL_ROWS) -> DataFrame:
    """(v, layer, coreness): strip all vertices of least ball size; the running maximum is the coreness.

    Graphs of at most tail_rows arcs are stripped in one task."""
    f = fold(g.pinned())
    g, out, level, k = f.graph, [], 0, 0
    if tail_rows and local.small(g, tail_rows):
        x = f.back(cut(local.apply(g, lambda adj, _, many: local.strip(adj, h, many), "x")))
        return x.select("v", F.shiftright("x", 32).alias("layer"), F.col("x").bitwiseAND(F.lit((1 << 32) - 1)).alias("coreness"))
    while True:
        size = cut(ball.sizes(g, h))
        low = size.agg(F.min("size")).first()[0]
        if low is None:
            none = F.lit(0).cast("long")
            return f.back(_all(out, size.select("v", none.alias("layer"), none.alias("coreness"))))
        k = max(k, low)
        out.append(size.where(F.col("size") == low).select("v", F.lit(level).cast("long").alias("layer"), F.lit(k).cast("long").alias("coreness")))
        g, level = induce(g, size.where(F.col("size") > low).select("v")).pinned(), level + 1


def layer_bound(layer: DataFrame) -> DataFrame:
    """One row: the number of layers, which bounds the rounds of any synchronous run."""
    return layer.agg((F.coalesce(F.max("layer"), F.lit(-1)) + 1).alias("layer_bound"))


def stable_rounds(g: HopGraph, h: int) -> DataFrame:
    """(v, round): the first synchronous round after which the estimate of v no longer moves."""
    f, kept = fold(g.pinned()), []
    g = f.graph
    first = cut(solver.start(g, h))
    final, _ = solver.run(g, h, first, keep=kept)
    hits = [e.join(final.withColumnRenamed("est", "end"), "v").where("est = end").select("v", F.lit(i).cast("long").alias("round")) for i, e in enumerate([first, *kept])]
    return f.back(reduce(DataFrame.union, hits).groupBy("v").agg(F.min("round").alias("round")))


def check_bound(g: HopGraph, h: int) -> DataFrame:
    """Vertices that settle later than their layer allows (none if the bound holds)."""
    return stable_rounds(g, h).join(layers(g, h), "v").where("round > layer").select("v", "round", "layer")


def bulk(g: HopGraph, h: int, start_at: int = 0) -> DataFrame:
    """(v, coreness): removes everything of ball size <= k at once, then raises k."""
    f, out, k = fold(g.pinned()), [], start_at
    g = f.graph
    while True:
        size = cut(ball.sizes(g, h))
        low = size.agg(F.min("size")).first()[0]
        if low is None:
            return f.back(_all(out, size.select("v", F.lit(0).cast("long").alias("coreness"))))
        k = max(k, low)
        out.append(size.where(F.col("size") <= k).select("v", F.lit(k).cast("long").alias("coreness")))
        g = induce(g, size.where(F.col("size") > k).select("v")).pinned()


def crowded(g: HopGraph, k: int) -> DataFrame:
    """(v) that have k others within two hops by one neighbour alone: the neighbours of vertices of degree k or more, and these."""
    arcs = g.arcs.select("src", F.lit(1).alias("w")) if g.weight is None else g.arcs.join(g.weight.withColumnRenamed("v", "dst"), "dst")
    big = cut(arcs.groupBy("src").agg(F.sum("w").alias("n")).where(F.col("n") >= k).select(F.col("src").alias("dst")))
    return big.union(g.arcs.join(big, "dst", "left_semi").select("src")).toDF("v").distinct()


def prune(g: HopGraph, h: int, k: int) -> HopGraph:
    """Hop core at level k straight from its definition. From two hops on, balls are first counted where no neighbour alone gives k; then
    only where a vertex that left was within h hops."""
    g = g.pinned()
    if (f := fold(g)).members is not None:
        return induce(g, f.back(prune(f.graph, h, k).vertices))
    doubt = None if h == 1 else cut(g.vertices.join(crowded(g, k), "v", "left_anti"))
    while True:
        gone = cut(ball.sizes(g, h, doubt).where(F.col("size") < k).select("v"))
        if gone.isEmpty():
            return g
        doubt = cut(ball.expand(g, h, gone).select(F.col("u").alias("v")).distinct().join(gone, "v", "left_anti"))
        g = induce(g, g.vertices.join(gone, "v", "left_anti")).pinned()


def by_level(g: HopGraph, h: int) -> DataFrame:
    f = fold(g.pinned())
    g, k, out = f.graph, 0, [f.graph.vertices.select("v", F.lit(0).cast("long").alias("coreness"))]
    while not g.vertices.isEmpty():
        k += 1
        g = prune(g, h, k)
        out.append(g.vertices.select("v", F.lit(k).cast("long").alias("coreness")))
    return f.back(_all(out, g.vertices).groupBy("v").agg(F.max("coreness").alias("coreness")))


def lower_bounds(g: HopGraph, h: int) -> DataFrame:
    """(v, lb1, lb2): ball size at half the radius, and the greatest such size within the other half."""
    if h == 1:
        return g.vertices.select("v", F.lit(0).cast("long").alias("lb1"), F.lit(0).cast("long").alias("lb2"))
    half = cut(ball.sizes(g, h // 2).withColumnRenamed("size", "lb1"))
    near = ball.expand(g, -(-h // 2)).join(half.toDF("u", "x"), "u").groupBy("v").agg(F.max("x").alias("x"))
    return half.join(near, "v", "left").select("v", "lb1", F.greatest("lb1", F.coalesce("x", F.lit(0))).alias("lb2"))


def one_by_one(g: HopGraph, h: int, lower: bool = False, most: int = local.TAIL_ROWS) -> DataFrame:
    """(v, coreness): the sequential peel, one least vertex after another, in one task; only for graphs of at most ``most`` arcs.

    ``lower`` makes vertices wait at their lower bound before the first count."""
    if not local.small(g, most):
        raise ValueError(f"the sequential peel takes graphs of at most {most} arcs; use bulk or a solver")
    return local.apply(g, lambda adj, *_: local.peel(adj, h, lower), "coreness")


def bounded(g: HopGraph, h: int, step: int = 4) -> DataFrame:
    """Intervals of levels from the top of the upper bound down; each keeps vertices whose bound reaches it.

    A vertex whose lower bound is at least the level is not counted at it: it cannot fall below."""
    f = fold(g.pinned())
    g = f.graph
    ub = cut(solver.loose(g, h)[0])
    lb = cut(lower_bounds(g, h).select("v", "lb2"))
    top = ub.agg(F.max("est")).first()[0] or 0
    out = [ub.select("v", F.lit(0).cast("long").alias("coreness"))]
    hi = top
    while hi > 0:
        lo = max(1, hi - step + 1)
        sub = induce(g, ub.where(F.col("est") >= lo).select("v"))
        for k in range(lo, hi + 1):
            sub = _prune_unsafe(sub, h, k, lb)
            if sub.vertices.isEmpty():
                break
            out.append(sub.vertices.select("v", F.lit(k).cast("long").alias("coreness")))
        hi = lo - 1
    return f.back(_all(out, g.vertices).groupBy("v").agg(F.max("coreness").alias("coreness")))


def _prune_unsafe(g: HopGraph, h: int, k: int, lb: DataFrame) -> HopGraph:
    """As prune, but vertices whose lower bound in the whole graph reaches k are never counted: they stay at level k."""
    g = g.pinned()
    while True:
        open_ = g.vertices.join(lb.where(F.col("lb2") < k), "v", "left_semi")
        low = cut(ball.sizes(g, h, open_).where(F.col("size") < k).select("v"))
        if low.isEmpty():
            return g
        g = induce(g, g.vertices.join(low, "v", "left_anti")).pinned()
