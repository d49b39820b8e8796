"""Vertices within h hops of each centre (the centre itself excluded)."""
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import HopGraph, counted, doubled


def expand(g: HopGraph, h: int, centres: DataFrame | None = None) -> DataFrame:
    """(v, u, dist); one equi-join with the arcs per extra hop, least distance kept by a partial aggregate.

    In a folded graph a vertex that stands for several is in its own ball, at distance two."""
    arcs = g.arcs.select(F.col("src").alias("w"), F.col("dst").alias("u"))
    layer = arcs.select(F.col("w").alias("v"), "u")
    if centres is not None:
        layer = layer.join(centres.select("v"), "v", "left_semi")
    found = layer.withColumn("dist", F.lit(1))
    for d in range(2, h + 1):
        layer = layer.withColumnRenamed("u", "w").join(arcs, "w").select("v", "u")
        layer = (doubled(g, layer) if d == 2 else layer.where("u <> v")).distinct()
        found = found.union(layer.withColumn("dist", F.lit(d)))
    return found.groupBy("v", "u").agg(F.min("dist").alias("dist"))


def pairs(g: HopGraph, h: int, centres: DataFrame | None = None) -> DataFrame:
    """(v, u), of a folded graph with n: how many others u stands for."""
    p = expand(g, h, centres).select("v", "u")
    return p if g.weight is None else counted(g, p)


def sizes(g: HopGraph, h: int, centres: DataFrame | None = None) -> DataFrame:
    """(v, size), isolated vertices with 0."""
    n = pairs(g, h, centres).groupBy("v").agg((F.count("*") if g.weight is None else F.sum("n")).alias("size"))
    return (g.vertices if centres is None else centres.select("v")).join(n, "v", "left").select(
        "v", F.coalesce("size", F.lit(0)).cast("long").alias("size"))


def sizes_approx(g: HopGraph, h: int, lg: int = 12) -> DataFrame:
    """(v, size) from sketches merged over the arcs h times, without any pair; the centre's own share is taken off.

    Planning only: may undershoot, so never a start value."""
    cur = g.vertices.groupBy("v").agg(F.hll_sketch_agg("v", F.lit(lg)).alias("s"))
    for _ in range(h):
        got = g.arcs.join(cur.toDF("dst", "s"), "dst").select(F.col("src").alias("v"), "s").union(cur)
        cur = got.groupBy("v").agg(F.hll_union_agg("s").alias("s"))
    return cur.select("v", (F.hll_sketch_estimate("s") - 1).alias("size"))


def walk_bound(g: HopGraph, h: int) -> DataFrame:
    """(v, ub): number of walks of length 1..h, at most all other vertices: an upper bound on the ball size at h*m cost."""
    cur = g.vertices.withColumn("c", F.lit(1).cast("long"))
    arcs = g.arcs.withColumn("w", F.lit(1).cast("long")) if g.weight is None else g.arcs.join(g.weight.withColumnRenamed("v", "dst"), "dst")
    total = g.vertices.withColumn("ub", F.lit(0).cast("long"))
    for _ in range(h):
        cur = (arcs.join(cur.withColumnRenamed("v", "dst"), "dst").groupBy(F.col("src").alias("v"))
               .agg(F.least(F.sum(F.least(F.col("c") * F.col("w"), F.lit(1 << 40))), F.lit(1 << 40)).alias("c")))
        total = total.join(cur, "v", "left").select("v", (F.col("ub") + F.coalesce("c", F.lit(0))).alias("ub"))
    all_ = g.vertices.agg(F.count("*").alias("n")) if g.weight is None else g.weight.agg(F.sum("w").alias("n"))
    most = F.broadcast(all_.select((F.col("n") - 1).alias("most")))  # one row
    return total.crossJoin(most).select("v", F.least("ub", "most").alias("ub"))


def min_size(g: HopGraph, h: int) -> DataFrame:
    return sizes(g, h).agg(F.min("size").alias("min_size"))
