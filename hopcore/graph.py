"""Undirected simple graphs as two DataFrames: vertices(v) and symmetric arcs(src, dst).

A folded graph has one vertex for each set of vertices with the same neighbours, and weight(v, w): how many it stands for.
"""
from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .runtime import cut


@dataclass(frozen=True)
class HopGraph:
    vertices: DataFrame
    arcs: DataFrame
    weight: DataFrame | None = None

    def edges(self) -> DataFrame:
        return self.arcs.where("src < dst")

    def pinned(self) -> "HopGraph":
        return HopGraph(cut(self.vertices), cut(self.arcs), self.weight)


def from_edges(df: DataFrame, src: str = "src", dst: str = "dst", vertices: DataFrame | None = None) -> HopGraph:
    """Cleans loops, repeats, nulls and reversed repeats; keeps isolated ``vertices`` (column v)."""
    a, b = F.col(src).cast("long"), F.col(dst).cast("long")
    edges = df.select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst")).where("src < dst").distinct()
    edges = edges.where(F.col("src").isNotNull() & F.col("dst").isNotNull())
    arcs = edges.union(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    vs = arcs.select(F.col("src").alias("v"))
    if vertices is not None:
        vs = vs.union(vertices.select(F.col("v").cast("long")))
    return HopGraph(vs.where("v is not null").distinct(), arcs)


def degrees(g: HopGraph) -> DataFrame:
    d = g.arcs.groupBy(F.col("src").alias("v")).agg(F.count("*").alias("deg"))
    return g.vertices.join(d, "v", "left").select("v", F.coalesce("deg", F.lit(0)).cast("long").alias("deg"))


def induce(g: HopGraph, keep: DataFrame) -> HopGraph:
    """Subgraph on the vertices of keep(v): two semi-joins."""
    k = keep.select("v")
    arcs = g.arcs.join(k.withColumnRenamed("v", "src"), "src", "left_semi")
    return HopGraph(k, arcs.join(k.withColumnRenamed("v", "dst"), "dst", "left_semi").select("src", "dst"), g.weight)


def total(g: HopGraph, some: DataFrame) -> int:
    """How many vertices some(v) stands for."""
    if g.weight is None:
        return some.count()
    return some.join(g.weight, "v").agg(F.coalesce(F.sum("w"), F.lit(0))).first()[0]


def counted(g: HopGraph, df: DataFrame) -> DataFrame:
    """df(v, u, ...) with n: how many others than v itself u stands for; rows of none go."""
    if g.weight is None:
        return df.withColumn("n", F.lit(1).cast("long"))
    own = (F.col("u") == F.col("v")).cast("long")
    return df.join(g.weight.select(F.col("v").alias("u"), "w"), "u").withColumn("n", F.col("w") - own).where("n > 0").drop("w")


def doubled(g: HopGraph, df: DataFrame) -> DataFrame:
    """df(v, u, ...) without the rows of v with itself, but for vertices that stand for several."""
    if g.weight is None:
        return df.where("u <> v")
    return df.where("u <> v").unionByName(df.where("u = v").join(g.weight.where("w > 1").select("v"), "v", "left_semi"))


@dataclass(frozen=True)
class Folding:
    graph: HopGraph
    members: DataFrame | None = None  # (v, rep); None if the graph is not folded

    def back(self, df: DataFrame, col: str = "v") -> DataFrame:
        """Rows of a representative given to each vertex that it stands for."""
        if self.members is None:
            return df
        return df.join(self.members.select(F.col("rep").alias(col), F.col("v").alias("_v")), col).select(*[F.col("_v").alias(c) if c == col else c for c in df.columns])

    def to(self, df: DataFrame, how: Callable, *cols: str) -> DataFrame:
        """df(v, cols) by representative, each column the one that ``how`` picks among the members."""
        if self.members is None:
            return df
        d = df.join(self.members, "v").drop("v").withColumnRenamed("rep", "v").groupBy("v")
        return d.agg(*[how(c).alias(c) for c in cols]) if cols else d.agg(F.count("*").alias("n")).select("v")


def fold(g: HopGraph, most: float = 0.5) -> Folding:
    """Folds vertices with the same neighbours, if at most this share of vertices is left.

    An automorphism swaps any two of them, so balls, estimates, layers and coreness are the same for both. Equal sets are found by
    hashes and then checked on the arcs: all members of a class must hold each of its neighbours."""
    if g.weight is not None:
        return Folding(g)
    key = cut(g.arcs.groupBy(F.col("src").alias("v")).agg(
        F.count("*").alias("deg"), F.bit_xor(F.xxhash64("dst")).alias("x"), F.bit_xor(F.xxhash64("dst", F.lit(1))).alias("y")))
    same = ["deg", "x", "y"]
    rep = key.groupBy(*same).agg(F.min("v").alias("rep"), F.count("*").alias("w"))
    if rep.count() >= most * key.count():
        return Folding(g)
    of = cut(key.join(rep, same).select("v", "rep", "w"))
    held = g.arcs.join(of.withColumnRenamed("v", "src"), "src").groupBy("rep", "dst").agg(F.count("*").alias("n"), F.first("w").alias("w"))
    bad = held.where("n <> w").select("rep").distinct().withColumn("bad", F.lit(True))
    of = of.join(bad, "rep", "left").select("v", F.expr("if(bad, v, rep)").alias("rep"))
    members = cut(g.vertices.join(of, "v", "left").select("v", F.coalesce("rep", "v").alias("rep")))
    weight = cut(members.groupBy(F.col("rep").alias("v")).agg(F.count("*").alias("w")))
    return Folding(HopGraph(weight.select("v"), cut(induce(g, weight.select("v")).arcs), weight), members)


def stats(g: HopGraph) -> DataFrame:
    return degrees(g).agg(F.count("*").alias("n"), (F.sum("deg") / 2).cast("long").alias("m"),
                          F.avg("deg").alias("d_avg"), F.max("deg").alias("d_max"))
