"""Queries over a finished decomposition, checks and the light applications."""
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..graph import HopGraph, fold, induce
from ..runtime import cut
from . import ball, hindex, local, maintain, peel, reach, solver


def subgraph(g: HopGraph, coreness: DataFrame, k: int) -> HopGraph:
    return induce(g, coreness.where(F.col("coreness") >= k).select("v"))


def profile(coreness: DataFrame, g: HopGraph | None = None) -> DataFrame:
    """(k, members) for each level met: vertices of coreness >= k; with the graph also edges and density inside the core."""
    run = lambda c: F.sum(c).over(Window.orderBy(F.desc("k")))  # noqa: E731  one row per level
    n = coreness.groupBy(F.col("coreness").alias("k")).agg(F.count("*").alias("n"))
    if g is None:
        return n.select("k", run("n").alias("members"))
    c = coreness.select("v", "coreness")
    e = g.edges().join(c.toDF("src", "cs"), "src").join(c.toDF("dst", "cd"), "dst").groupBy(F.least("cs", "cd").alias("k")).agg(F.count("*").alias("m"))
    out = n.join(e, "k", "left").select("k", run("n").alias("members"), run(F.coalesce("m", F.lit(0))).alias("edges"))
    return out.withColumn("density", F.when(F.col("members") > 1, 2.0 * F.col("edges") / (F.col("members") * (F.col("members") - 1))).otherwise(F.lit(0.0)))


def check_nested(coreness: DataFrame, cores: dict[int, DataFrame]) -> DataFrame:
    """Vertices where given cores {k: members(v)} differ from the levels of the coreness, or a deeper core leaves a shallower one."""
    bad, prev = coreness.where("false").select("v", F.lit(0).cast("long").alias("k")), None
    for k in sorted(cores):
        mine, level = cores[k].select("v"), coreness.where(F.col("coreness") >= k).select("v")
        off = mine.exceptAll(level).union(level.exceptAll(mine))
        if prev is not None:
            off = off.union(mine.join(prev, "v", "left_anti"))
        bad, prev = bad.union(off.select("v", F.lit(k).cast("long").alias("k"))), mine
    return bad.distinct()


def verify_local(g: HopGraph, coreness: DataFrame, h: int) -> DataFrame:
    """Vertices whose h-index over bottleneck reach differs from the coreness (none if right)."""
    est = coreness.select("v", F.col("coreness").alias("est"))
    x = hindex.histogram(reach.compute(g, est, h), "v", "a")
    return coreness.join(x, "v", "left").where(F.coalesce("hidx", F.lit(0)) != F.col("coreness")).select("v", "coreness")


def verify_lemmas(g: HopGraph, h: int, n: int, sub: HopGraph | None = None, layer: DataFrame | None = None) -> DataFrame:
    """(lemma, v) of violations over n rounds (none): estimates never grow and never fall below the least ball; reach never falls
    below the least estimate; a subgraph's estimate never exceeds the graph's; an earlier layer never has the larger coreness."""
    f = fold(g.pinned())
    g = f.graph
    ests = [cut(solver.start(g, h))]
    for _ in range(n):
        ests.append(cut(solver.round(g, ests[-1], h)))
    low = ests[0].agg(F.min("est").alias("low"))
    name = lambda df, s: df.select(F.lit(s).alias("lemma"), "v")
    bad = []
    for a, b in zip(ests, ests[1:]):
        bad.append(name(a.join(b.toDF("v", "nxt"), "v").where("nxt > est"), "monotone"))
        bad.append(name(b.crossJoin(F.broadcast(low)).where("est < low"), "least ball"))
        least = F.broadcast(a.agg(F.min("est").alias("low")))  # one row
        bad.append(name(reach.compute(g, a, h).crossJoin(least).where("a < low"), "reach"))
    bad = [f.back(b) for b in bad]
    if sub is not None:
        for k, e in enumerate(ests):
            bad.append(name(solver.estimate(sub, h, k).join(f.back(e).toDF("v", "whole"), "v").where("est > whole"), "subgraph"))
    if layer is not None:
        top = Window.orderBy("layer").rowsBetween(Window.unboundedPreceding, -1)  # one row per layer
        per = layer.groupBy("layer").agg(F.min("coreness").alias("lo"), F.max("coreness").alias("hi")).withColumn("before", F.max("hi").over(top))
        bad.append(name(layer.join(per.where("before > lo"), "layer"), "layers"))
    out = bad[0]
    for b in bad[1:]:
        out = out.union(b)
    return out.distinct()


def attainable(g: HopGraph, coreness: DataFrame, k: int, h: int, pairs: DataFrame | None = None) -> DataFrame:
    """(v, u) joined by a path of at most h hops inside the core at level k."""
    found = ball.expand(subgraph(g, coreness, k), h).select("v", "u")
    return found if pairs is None else found.join(pairs.select("v", "u"), ["v", "u"], "left_semi")


def landmarks(coreness: DataFrame, sizes: DataFrame, top: int) -> DataFrame:
    return coreness.join(sizes, "v").orderBy(F.desc("coreness"), F.desc("size"), "v").limit(top)


def club_candidates(coreness: DataFrame, size: int) -> DataFrame:
    return coreness.where(F.col("coreness") >= size - 1).select("v")


def club_members(g: HopGraph, size: int, h: int) -> DataFrame:
    """The club candidates from the graph: the core at their level by its definition, without the coreness of the others."""
    return peel.prune(g, h, size - 1).vertices


def colour_bounds(coreness: DataFrame, loose: DataFrame) -> DataFrame:
    """Only ``safe`` bounds the colours that keep equal colours more than h apart."""
    return coreness.join(loose, "v").agg((F.max("est") + 1).alias("safe"), (F.max("coreness") + 1).alias("core_based"))


def cover(g: HopGraph, h: int) -> DataFrame:
    """(a, b, v): sets of vertices, by a and b; two vertices are within h hops exactly if some set holds both.

    A path of at most 2r hops has a vertex within r hops of both ends, one of at most 2r + 1 hops a vertex or an edge."""
    near = g.vertices.select(F.col("v").alias("c"), "v")
    if h > 1:
        near = near.union(ball.expand(g, h // 2).select(F.col("v").alias("c"), F.col("u").alias("v")))
    if h % 2 == 0:
        return near.select(F.col("c").alias("a"), F.col("c").alias("b"), "v")
    ends = g.edges().select(F.col("src").alias("a"), F.col("dst").alias("b"), F.explode(F.array("src", "dst")).alias("c"))
    alone = g.vertices.select(F.col("v").alias("a"), F.col("v").alias("b"), "v")
    return ends.join(near, "c").select("a", "b", "v").union(alone).distinct()


def clashes(g: HopGraph, colour: DataFrame, h: int) -> DataFrame:
    """(v, u) of one colour within h hops, found in the sets of the cover, without the other pairs (none if the colouring is right)."""
    sets = cut(cover(g, h).join(colour.select("v", "colour"), "v"))
    same = ["a", "b", "colour"]
    twice = cut(sets.groupBy(*same).agg(F.count("*").alias("n")).where("n > 1").select(*same))
    met = sets.join(twice, same, "left_semi")
    return met.join(met.withColumnRenamed("v", "u"), same).where("u <> v").select("v", "u").distinct()


def distance_colouring(g: HopGraph, h: int, most: int = 4 * local.TAIL_ROWS) -> DataFrame:
    """(v, colour): greedy in reverse peel order of the graph that joins vertices within h hops; in rounds if that has more than ``most`` walks."""
    g = g.pinned()
    if (ball.walk_bound(g, h).agg(F.sum("ub")).first()[0] or 0) > most:
        return colour_in_rounds(g, h, most)
    power = HopGraph(g.vertices, cut(ball.expand(g, h).select(F.col("v").alias("src"), F.col("u").alias("dst"))))
    return local.apply(power, lambda adj, *_: local.colour(adj, 1, list(local.peel(adj, 1))[::-1]), "colour")


def colour_in_rounds(g: HopGraph, h: int, most: int) -> DataFrame:
    """(v, colour): in each round every vertex left picks, by hash, one of as many free colours as it has rivals and one more, and keeps
    it unless a rival of larger hash picks the same; at most ``most`` pairs are left to one task.

    A colour is no larger than the number of walks of at most h hops allows. The first round, of all vertices, needs no pairs: rivals are
    those of one set of the cover."""
    sets = cut(cover(g, h))
    rivals = sets.groupBy("a", "b").agg((F.count("*") - 1).alias("n")).join(sets, ["a", "b"]).groupBy("v").agg(F.sum("n").alias("m"))
    first = cut(rivals.select("v", F.pmod(F.xxhash64("v", F.lit(0)), F.col("m") + 1).alias("colour")))
    rank = F.struct(F.xxhash64("v"), "v")
    met = sets.join(first, "v").groupBy("a", "b", "colour").agg(F.count("*").alias("n"), F.max(rank).alias("best"), F.collect_list("v").alias("vs")).where("n > 1")
    left = cut(met.select("best", F.explode("vs").alias("v")).where("v <> best.v").select("v").distinct())
    done = cut(first.join(left, "v", "left_anti"))
    near = cut(sets.join(left, "v", "left_semi").join(sets.withColumnRenamed("v", "u"), ["a", "b"]).where("u <> v").select("v", "u").distinct())
    turn = 0
    while near.count() > most:
        turn += 1
        seen = near.join(done.toDF("u", "c"), "u", "left").groupBy("v").agg(F.collect_set("c").alias("taken"), F.count(F.when(F.col("c").isNull(), 1)).alias("m"))
        free = F.array_except(F.sequence(F.lit(0).cast("long"), F.size("taken") + F.col("m")), "taken")
        pick = cut(seen.select("v", F.element_at(free, (F.pmod(F.xxhash64("v", F.lit(turn)), F.col("m") + 1) + 1).cast("int")).alias("colour")))
        lost = near.join(pick, "v").join(pick.toDF("u", "other"), "u").where((F.col("colour") == F.col("other")) & (F.struct(F.xxhash64("u"), "u") > rank))
        left = cut(lost.select("v").distinct())
        done, near = cut(done.union(pick.join(left, "v", "left_anti"))), cut(near.join(left, "v", "left_semi"))
    rest = near.select("v").union(near.select("u")).distinct()
    have = rest.join(done, "v", "left").select("v", F.coalesce("colour", F.lit(-1)).alias("x"))
    last = local.apply(HopGraph(rest, near.toDF("src", "dst")), lambda adj, have, _: local.colour_rest(adj, have), "colour", have)
    return done.union(last)


def community(g: HopGraph, coreness: DataFrame, query: list[int]) -> DataFrame:
    """(v, k): the component that holds all query vertices in the deepest core that still joins them."""
    seeds = coreness.where(F.col("v").isin(query))
    top = seeds.agg(F.min("coreness"), F.count("*")).first()
    if top[1] < len(set(query)):
        return coreness.where("false").select("v", F.col("coreness").alias("k"))
    lo, hi, best = 0, top[0], None
    one = seeds.where(F.col("v") == query[0])
    while lo <= hi:  # components only shrink as k grows
        k = (lo + hi + 1) // 2
        part = maintain.component(subgraph(g, coreness, k).pinned(), one)
        if part.where(F.col("v").isin(query)).count() == len(set(query)):
            best, lo = part.select("v", F.lit(k).cast("long").alias("k")), k + 1
        else:
            hi = k - 1
    return coreness.where("false").select("v", F.col("coreness").alias("k")) if best is None else best


def compare_radius(g: HopGraph, radii: list[int]) -> DataFrame:
    """(h, kmax, members, edges): the innermost core of each radius."""
    out = None
    for h in radii:
        c = cut(solver.decompose(g, h).coreness)
        k = c.agg(F.max("coreness")).first()[0] or 0
        inner = subgraph(g, c, k)
        row = inner.vertices.agg(F.count("*").alias("members")).crossJoin(F.broadcast(inner.edges().agg(F.count("*").alias("edges")))).select(
            F.lit(h).cast("long").alias("h"), F.lit(k).cast("long").alias("kmax"), "members", "edges")
        out = row if out is None else out.union(row)
    return out
