"""Coreness after edge insertions and deletions, single or in batches."""
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..graph import HopGraph, fold, from_edges, induce
from ..runtime import cut
from . import ball, local, solver


def net(g: HopGraph, inserts: DataFrame | None, deletes: DataFrame | None) -> tuple[DataFrame | None, DataFrame | None]:
    """Canonical changes that have an effect: loops, repeats, absent deletes, present inserts and cancelling pairs go.

    An edge both deleted and inserted ends up present."""
    i = from_edges(inserts).edges() if inserts is not None else None
    d = from_edges(deletes).edges() if deletes is not None else None
    if d is not None:
        d = d.join(g.arcs, ["src", "dst"], "left_semi")
        d = cut(d if i is None else d.join(i, ["src", "dst"], "left_anti"))
    return (None if i is None else cut(i.join(g.arcs, ["src", "dst"], "left_anti"))), d


def apply(g: HopGraph, inserts: DataFrame | None = None, deletes: DataFrame | None = None) -> HopGraph:
    i, d = net(g, inserts, deletes)
    arcs, vs = g.arcs, g.vertices
    if d is not None:
        arcs = arcs.join(from_edges(d).arcs, ["src", "dst"], "left_anti")
    if i is not None:
        new = from_edges(i)
        arcs, vs = arcs.union(new.arcs), vs.union(new.vertices).distinct()
    return HopGraph(vs, arcs)


def delete_threshold(coreness: DataFrame, deleted: DataFrame) -> DataFrame:
    """One row (t): vertices above t keep their coreness."""
    c = coreness.select("v", "coreness")
    e = from_edges(deleted).edges()
    return (e.join(c.toDF("src", "cs"), "src").join(c.toDF("dst", "cd"), "dst")
            .agg(F.coalesce(F.max(F.least("cs", "cd")), F.lit(-1)).alias("t")))


def around(g: HopGraph, h: int, ends: DataFrame) -> DataFrame:
    """The ends and everything within h hops of them."""
    return ends.select("v") if h < 1 else ends.select("v").union(ball.expand(g, h, ends).select(F.col("u").alias("v"))).distinct()


def delete(g: HopGraph, h: int, coreness: DataFrame, deleted: DataFrame, start: str = "sizes", tail_rows: int = local.TAIL_ROWS) -> DataFrame:
    """start 'sizes': all vertices up to the threshold begin at min(old coreness, new ball size);
    'frontier': the old coreness is kept as start and only what lies within h - 1 hops of a lost edge is visited first."""
    _, d = net(g, None, deleted)
    t = delete_threshold(coreness, d).first()["t"]
    if t < 0:
        return coreness.select("v", "coreness")
    g2 = apply(g, deletes=d).pinned()
    f = fold(g2)
    active = cut(coreness.where(F.col("coreness") <= t).select("v"))
    if start == "frontier":
        active = cut(around(g, h - 1, from_edges(d).vertices).join(active, "v", "left_semi"))
        est = cut(coreness.select("v", F.col("coreness").alias("est")))
    else:
        size = f.back(ball.sizes(f.graph, h, f.to(active, F.min)))
        est = cut(coreness.join(size, "v", "left").select("v", F.least("coreness", F.coalesce("size", "coreness")).alias("est")))
    # vertices with the same neighbours end up alike, so the least of their starts is not below the coreness of any
    est, active = cut(f.to(est, F.min, "est")), cut(f.to(active, F.min))
    if local.small(f.graph, tail_rows):
        est = cut(solver.finish(f.graph, h, est, active))
    else:
        # every vertex whose start was lowered counts as fallen, so the first marks follow from the visits
        est, _ = solver.run(f.graph, h, est, selective=True, active=active)
    est = f.back(est)
    return est.select("v", F.col("est").alias("coreness"))


def insert_floor(g: HopGraph, h: int, coreness: DataFrame, inserted: DataFrame) -> DataFrame:
    """One row (floor): least coreness among the ends and everything within h-1 hops of them."""
    near = around(g, h - 1, from_edges(inserted).vertices)
    return near.join(coreness, "v", "left").agg(F.min(F.coalesce("coreness", F.lit(0))).alias("floor"))


def component(g: HopGraph, seeds: DataFrame) -> DataFrame:
    """Vertices connected with any of seeds(v)."""
    seen = cut(g.vertices.join(seeds.select("v"), "v", "left_semi"))
    n = seen.count()
    while True:
        new = cut(around(g, 1, seen))
        m = new.count()
        if m == n:
            return seen
        seen, n = new, m


def insert(g: HopGraph, h: int, coreness: DataFrame, inserted: DataFrame, restrict: str | None = None, tail_rows: int = local.TAIL_ROWS) -> DataFrame:
    """restrict 'component': only what is connected with a new edge above the floor is recomputed."""
    i, _ = net(g, inserted, None)
    if i.isEmpty():
        return coreness.select("v", "coreness")
    floor = insert_floor(g, h, coreness, i).first()["floor"] or 0
    g2 = apply(g, inserts=i).pinned()
    old = cut(g2.vertices.join(coreness, "v", "left").select("v", F.coalesce("coreness", F.lit(0)).alias("floor")))
    sub = induce(g2, old.where(F.col("floor") >= floor).select("v")).pinned()
    if restrict == "component":
        sub = induce(sub, component(sub, from_edges(i).vertices)).pinned()
    f = fold(sub)
    if local.small(f.graph, tail_rows):
        est = solver.finish(f.graph, h, solver.start(f.graph, h))
    else:
        est, _ = solver.run(f.graph, h, solver.start(f.graph, h), stop_at=f.to(old, F.max, "floor"))
    est = f.back(est)
    return (old.join(est, "v", "left").select("v", F.coalesce(F.greatest("est", "floor"), "floor").alias("coreness")))


def batch(g: HopGraph, h: int, coreness: DataFrame, inserts: DataFrame, deletes: DataFrame) -> tuple[HopGraph, DataFrame]:
    """Mixed batch: changes that cancel are netted, deletions run first."""
    i, d = net(g, inserts, deletes)
    mid = cut(delete(g, h, coreness, d))
    g2 = apply(g, deletes=d).pinned()
    return apply(g2, inserts=i), insert(g2, h, mid, i)


def add_vertices(g: HopGraph, h: int, coreness: DataFrame, new: DataFrame, edges: DataFrame | None = None) -> tuple[HopGraph, DataFrame]:
    """New vertices start alone; their edges are insertions."""
    vs = g.vertices.union(new.select(F.col("v").cast("long"))).distinct()
    g2 = HopGraph(vs, g.arcs)
    c = vs.join(coreness, "v", "left").select("v", F.coalesce("coreness", F.lit(0)).cast("long").alias("coreness"))
    return (g2, c) if edges is None else (apply(g2, inserts=edges), insert(g2, h, cut(c), edges))


def drop_vertices(g: HopGraph, h: int, coreness: DataFrame, gone: DataFrame) -> tuple[HopGraph, DataFrame]:
    """All edges of the vertices are deleted, then the vertices leave."""
    gone = gone.select(F.col("v").cast("long"))
    lost = cut(g.arcs.join(gone.toDF("src"), "src", "left_semi").select("src", "dst"))
    c = delete(g, h, coreness, lost)
    g2 = apply(g, deletes=lost)
    return HopGraph(g2.vertices.join(gone, "v", "left_anti"), g2.arcs), c.join(gone, "v", "left_anti")


def recompute(g: HopGraph, h: int, method: str = "full") -> DataFrame:
    """The baseline that forgets the old answer."""
    return solver.decompose(g, h, method).coreness


def touched(g: HopGraph, g2: HopGraph, h: int) -> DataFrame:
    """(v): vertices whose ball has other members in g2 than in g."""
    a, b = ball.expand(g, h).select("v", "u"), ball.expand(g2, h).select("v", "u")
    return a.exceptAll(b).union(b.exceptAll(a)).select("v").distinct()


def diff(old: DataFrame, new: DataFrame) -> DataFrame:
    return (new.join(old.withColumnRenamed("coreness", "old"), "v", "left")
            .select("v", F.coalesce("old", F.lit(0)).alias("old"), F.col("coreness").alias("new"))
            .withColumn("delta", F.col("new") - F.col("old")).where("delta <> 0"))
