"""Bottleneck reach: best over walks of at most h hops of the least estimate met, the centre left out."""
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import Folding, HopGraph, doubled


def compute(g: HopGraph, est: DataFrame, h: int, centres: DataFrame | None = None) -> DataFrame:
    """(v, u, a). est(v, est). The maximum is taken over all predecessors at each depth.

    In a folded graph a vertex that stands for several reaches itself over two hops; longer ways back are never better."""
    step = g.arcs.join(est.select(F.col("v").alias("dst"), "est"), "dst").select(
        F.col("src").alias("w"), F.col("dst").alias("u"), F.col("est").alias("e"))
    cur = step.select(F.col("w").alias("v"), "u", F.col("e").alias("a"))
    if centres is not None:
        cur = cur.join(centres.select("v"), "v", "left_semi")
    for d in range(h - 1):
        nxt = cur.withColumnRenamed("u", "w").join(step, "w").select("v", "u", F.least("a", "e").alias("a"))
        nxt = doubled(g, nxt) if d == 0 else nxt.where("u <> v")
        cur = cur.union(nxt).groupBy("v", "u").agg(F.max("a").alias("a"))
    return cur


def compute_sym(g: HopGraph, est: DataFrame, h: int) -> DataFrame:
    """As compute, from the least estimate strictly between the two ends: that is the same both ways, so only v < u is walked on."""
    top = 1 << 40  # nothing lies between neighbours
    e = est.select("v", "est")
    cur = g.arcs.select(F.col("src").alias("v"), F.col("dst").alias("u"), F.lit(top).alias("b"))
    best, via = cur.where("v < u"), g.arcs.join(e.toDF("src", "mid"), "src").select(F.col("src").alias("w"), F.col("dst").alias("u"), "mid")
    for d in range(h - 1):
        cur = cur.withColumnRenamed("u", "w").join(via, "w").select("v", "u", F.least("b", "mid").alias("b"))
        cur = (doubled(g, cur) if d == 0 else cur.where("u <> v")).groupBy("v", "u").agg(F.max("b").alias("b"))
        best = best.union(cur.where("v <= u"))
    half = best.groupBy("v", "u").agg(F.max("b").alias("b"))
    both = half.union(half.where("v < u").select("u", "v", "b"))
    return both.join(e.toDF("u", "est"), "u").select("v", "u", F.least("b", "est").alias("a"))


def unfolded(f: Folding, r: DataFrame) -> DataFrame:
    """(v, u, a) between all vertices from the reach in the folded graph."""
    return r if f.members is None else f.back(f.back(r, "v"), "u").where("u <> v")
