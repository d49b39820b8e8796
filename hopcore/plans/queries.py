"""Registered queries of the core methods and their SQL."""
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..graph import fold
from ..operators import ball, core, hindex, local, maintain, peel, reach, solver
from ..runtime import cut
from ..streaming import contacts
from . import catalogue
from . import oracles as O  # noqa: E741
from . import workloads as W

GRAPHS = ("co_part", "user_contact", "doc_line")
SOLVED = ("co_part", "user_contact", "doc_line", "page_link", "knn", "order_chain")
GONE = "(src * 7 + dst) % 29 = 3"


def _long(df):
    return df.select(*[F.col(c).cast("long").alias(c) if t in ("int", "bigint") else F.col(c) for c, t in df.dtypes])


def _core(s, d, g, h=2, m="full"):
    return solver.decompose(W.load(s, d, g), h, m).coreness


def _few(g, n: int):
    """The n edges of least md5: a repeatable choice."""
    return g.edges().orderBy(F.md5(F.concat_ws("-", "src", "dst"))).limit(n)


def _few_sql(n: int, of: str = "e0") -> str:
    return f"SELECT src, dst FROM {of} ORDER BY md5(concat_ws('-', src, dst)) LIMIT {n}"


def rounds(g, h: int) -> DataFrame:
    """One row: synchronous rounds with the confirming one, and the layer bound."""
    d = solver.decompose(g, h, "sync")
    n = F.lit(d.rounds).cast("long").alias("rounds")
    return peel.layer_bound(peel.layers(g, h)).select(n, "layer_bound", (n / F.col("layer_bound")).alias("share"))


def rate(g, h: int) -> DataFrame:
    """(round, settled, bound): share of vertices whose estimate is final after each synchronous round, and in layers so far."""
    r = peel.stable_rounds(g, h).groupBy("round").agg(F.count("*").alias("a"))
    lay = peel.layers(g, h).groupBy(F.col("layer").alias("round")).agg(F.count("*").alias("b"))
    w, n = Window.orderBy("round").rowsBetween(Window.unboundedPreceding, 0), g.vertices.count()
    j = r.join(lay, "round", "full").select("round", F.coalesce("a", F.lit(0)).alias("a"), F.coalesce("b", F.lit(0)).alias("b"))
    return j.select("round", (F.sum("a").over(w) / n).alias("settled"), (F.sum("b").over(w) / n).alias("bound"))


def saved(g, h: int) -> DataFrame:
    """One row: share of estimates that selective rounds need not compute, and the rounds of both ways."""
    d, s = solver.decompose(g, h, "selective", log=True), solver.decompose(g, h, "sync")
    n, done = g.vertices.count(), sum(x["computed"] for x in d.log)
    return g.vertices.sparkSession.createDataFrame([(d.rounds, s.rounds, 1.0 - done / max(n * d.rounds, 1))], "rounds long, sync_rounds long, saved double")


def gap(g, h: int) -> DataFrame:
    """One row: how far the loose limit lies above the coreness, and how often it is exact."""
    lo, c = solver.loose(g, h)[0], solver.decompose(g, h).coreness
    return lo.join(c, "v").agg(F.sum(F.col("est") - F.col("coreness")).alias("gap"), F.avg((F.col("est") == F.col("coreness")).cast("double")).alias("exact"))


def methods_report(s, d, g: str, h: int = 2) -> DataFrame:
    """(method, loose_rounds, rounds): the ablation; block-wise counts depend on the block count."""
    G = W.load(s, d, g).pinned()
    rows = []
    for m in ("sync", "fresh", "selective", "seeded", "full"):
        x = solver.decompose(G, h, m, **({"tail_rows": 0} if m == "full" else {}))
        rows.append((m, x.loose_rounds, x.rounds))
    return s.createDataFrame(rows, "method string, loose_rounds long, rounds long")


def affected(g, h: int, gone: DataFrame) -> DataFrame:
    """One row: share of vertices that a deletion may change, and that change."""
    c = cut(solver.decompose(g, h).coreness)
    t = maintain.delete_threshold(c, gone)
    new = maintain.delete(g, h, c, gone)
    return c.join(new.withColumnRenamed("coreness", "now"), "v").crossJoin(F.broadcast(t)).agg(
        F.avg((F.col("coreness") <= F.col("t")).cast("double")).alias("may_change"), F.avg((F.col("coreness") != F.col("now")).cast("double")).alias("changed"))


def queries():
    q = {}
    for g in W.BUILDERS:
        q[f"edges_{g}"] = lambda s, d, g=g: W.load(s, d, g).edges()
    from ..graph import degrees, stats
    for g in ("co_part", "page_link", "order_part"):
        q[f"degree_{g}"] = lambda s, d, g=g: degrees(W.load(s, d, g))
        q[f"graph_stats_{g}"] = lambda s, d, g=g: stats(W.load(s, d, g))
    for g in GRAPHS:
        q[f"ball_{g}_h2"] = lambda s, d, g=g: _long(ball.expand(W.load(s, d, g), 2))
        q[f"ball_size_{g}_h2"] = lambda s, d, g=g: ball.sizes(W.load(s, d, g), 2)
        q[f"reach_{g}_h2"] = lambda s, d, g=g: reach.compute(G := W.load(s, d, g), solver.start(G, 2), 2)
        for n in (1, 2):
            q[f"est_n{n}_{g}_h2"] = lambda s, d, g=g, n=n: solver.estimate(W.load(s, d, g), 2, n)
            q[f"loose_n{n}_{g}_h2"] = lambda s, d, g=g, n=n: solver.loose_estimate(W.load(s, d, g), 2, n)
    for g, h in (("knn", 1), ("knn", 3), ("order_chain", 3)):
        q[f"ball_size_{g}_h{h}"] = lambda s, d, g=g, h=h: ball.sizes(W.load(s, d, g), h)
    q["walk_bound_co_part_h2"] = lambda s, d: _long(ball.walk_bound(W.load(s, d, "co_part"), 2))
    q["min_ball_knn_h2"] = lambda s, d: ball.min_size(W.load(s, d, "knn"), 2)
    def links_reach(s, d, how):
        f = fold(W.load(s, d, "page_link").pinned())
        return reach.unfolded(f, cut(how(f.graph, cut(solver.start(f.graph, 3)), 3)))

    q["reach_page_link_h3"] = lambda s, d: links_reach(s, d, reach.compute)
    q["reach_sym_co_part_h2"] = lambda s, d: reach.compute_sym(G := W.load(s, d, "co_part"), solver.start(G, 2), 2)
    q["reach_sym_page_link_h3"] = lambda s, d: links_reach(s, d, reach.compute_sym)
    for m in ("sync", "fresh", "selective", "seeded", "full"):
        q[f"dec_{m}_doc_line_h2"] = lambda s, d, m=m: _core(s, d, "doc_line", 2, m)
    for m in solver.METHODS:
        for g in ("user_contact", "page_link"):
            q[f"dec_{m}_{g}_h2"] = lambda s, d, g=g, m=m: _core(s, d, g, 2, m)
    for g in SOLVED:
        q[f"dec_full_{g}_h2"] = lambda s, d, g=g: _core(s, d, g)
    for g in ("co_part", "page_link"):
        for h in (1, 3):
            q[f"dec_full_{g}_h{h}"] = lambda s, d, g=g, h=h: _core(s, d, g, h)
    q["dec_full_jobs_user_contact_h2"] = lambda s, d: solver.decompose(W.load(s, d, "user_contact"), 2, "full", tail_rows=0).coreness
    for g in ("user_contact", "page_link"):
        q[f"loose_limit_{g}_h2"] = lambda s, d, g=g: solver.loose(W.load(s, d, g), 2)[0]
        q[f"power_core_{g}_h2"] = lambda s, d, g=g: solver.power_core(W.load(s, d, g), 2)
        q[f"layers_{g}_h2"] = lambda s, d, g=g: peel.layers(W.load(s, d, g), 2)
        q[f"peel_bulk_{g}_h2"] = lambda s, d, g=g: peel.bulk(W.load(s, d, g), 2)
        q[f"peel_bounded_{g}_h2"] = lambda s, d, g=g: peel.bounded(W.load(s, d, g), 2, 16)
    for g in ("user_contact", "co_part", "doc_line", "knn"):
        q[f"peel_sequential_{g}_h2"] = lambda s, d, g=g: peel.one_by_one(W.load(s, d, g), 2)
        q[f"peel_lower_{g}_h2"] = lambda s, d, g=g: peel.one_by_one(W.load(s, d, g), 2, True)
    q["peel_level_conv_turn_h2"] = lambda s, d: peel.by_level(W.load(s, d, "conv_turn"), 2)
    q["layer_bound_page_link_h2"] = lambda s, d: peel.layer_bound(peel.layers(W.load(s, d, "page_link"), 2))
    q["bound_check_page_link_h2"] = lambda s, d: peel.check_bound(W.load(s, d, "page_link"), 2)
    q["profile_user_contact_h2"] = lambda s, d: core.profile(_core(s, d, "user_contact"))
    q["core_profile_co_part_h2"] = lambda s, d: core.profile(_core(s, d, "co_part"), W.load(s, d, "co_part"))
    q["core_subgraph_co_part_k8"] = lambda s, d: core.subgraph(G := W.load(s, d, "co_part"), solver.decompose(G, 2).coreness, 8).edges()
    q["core_path_knn_k20"] = lambda s, d: core.attainable(G := W.load(s, d, "knn"), solver.decompose(G, 2).coreness, 20, 2)
    q["nested_page_link"] = lambda s, d: core.check_nested(solver.decompose(G := W.load(s, d, "page_link"), 2).coreness, {k: peel.prune(G, 2, k).vertices for k in (2, 5, 9)})
    q["verify_local_user_contact_h2"] = lambda s, d: core.verify_local(G := W.load(s, d, "user_contact"), solver.decompose(G, 2).coreness, 2)
    q["verify_lemmas_page_link_h2"] = lambda s, d: core.verify_lemmas(G := W.load(s, d, "page_link"), 2, 2, W.fraction(G, 60), peel.layers(G, 2))

    def changed(s, d, insert):
        g = W.load(s, d, "user_contact").pinned()
        some = g.edges().where(GONE)
        less = maintain.apply(g, deletes=some).pinned()
        if insert:
            return maintain.insert(less, 2, solver.decompose(less, 2).coreness, some)
        return maintain.delete(g, 2, solver.decompose(g, 2).coreness, some)

    q["upd_del_batch_user_contact_h2"] = lambda s, d: changed(s, d, False)
    q["upd_ins_batch_user_contact_h2"] = lambda s, d: changed(s, d, True)

    def update(s, d, g, h, n, kind, **opts):
        G = W.load(s, d, g).pinned()
        some = cut(_few(G, n))
        if kind == "del":
            return maintain.delete(G, h, cut(solver.decompose(G, h).coreness), some, **opts)
        less = maintain.apply(G, deletes=some).pinned()
        if kind == "re":
            return maintain.recompute(less, h)
        return maintain.insert(less, h, cut(solver.decompose(less, h).coreness), some, **opts)

    for g, hs in (("co_part", (2, 3)), ("knn", (2, 3)), ("doc_line", (2,))):
        for h in hs:
            for n, name in ((1, "single"), (10, "batch10")):
                q[f"upd_del_{name}_{g}_h{h}"] = lambda s, d, g=g, h=h, n=n: update(s, d, g, h, n, "del")
                q[f"upd_ins_{name}_{g}_h{h}"] = lambda s, d, g=g, h=h, n=n: update(s, d, g, h, n, "ins")
    q["upd_del_frontier_co_part_h2"] = lambda s, d: update(s, d, "co_part", 2, 10, "del", start="frontier")
    q["upd_del_jobs_page_link_h2"] = lambda s, d: update(s, d, "page_link", 2, 10, "del", start="frontier", tail_rows=0)
    q["upd_ins_component_co_part_h2"] = lambda s, d: update(s, d, "co_part", 2, 10, "ins", restrict="component")
    q["upd_ins_jobs_page_link_h2"] = lambda s, d: update(s, d, "page_link", 2, 10, "ins", tail_rows=0)
    q["upd_recompute_co_part_h2"] = lambda s, d: update(s, d, "co_part", 2, 10, "re")

    def mixed(s, d):
        G = W.load(s, d, "co_part").pinned()
        some = cut(_few(G, 12).withColumn("r", F.row_number().over(Window.orderBy(F.md5(F.concat_ws("-", "src", "dst"))))))  # 12 rows
        first, second = some.where("r <= 6").select("src", "dst"), some.where("r > 6").select("src", "dst")
        less = maintain.apply(G, deletes=first).pinned()
        return maintain.batch(less, 2, cut(solver.decompose(less, 2).coreness), first, second)[1]

    q["upd_mixed_co_part_h2"] = mixed

    def vertex(s, d, add):
        G = W.load(s, d, "knn").pinned()
        c = cut(solver.decompose(G, 2).coreness)
        if not add:
            return maintain.drop_vertices(G, 2, c, s.createDataFrame([(0,), (7,)], "v long"))[1]
        return maintain.add_vertices(G, 2, c, s.createDataFrame([(1_000_000,), (1_000_001,)], "v long"), s.createDataFrame([(0, 1_000_000), (1, 1_000_000)], "src long, dst long"))[1]

    q["upd_vertex_drop_knn_h2"] = lambda s, d: vertex(s, d, False)
    q["upd_vertex_add_knn_h2"] = lambda s, d: vertex(s, d, True)

    def over(s, d, f):
        G = W.load(s, d, "co_part").pinned()
        some = cut(_few(G, 10))
        return f(G, some, cut(solver.decompose(G, 2).coreness))

    q["upd_diff_co_part_h2"] = lambda s, d: over(s, d, lambda G, e, c: maintain.diff(c, maintain.delete(G, 2, c, e)))
    q["upd_threshold_co_part_h2"] = lambda s, d: over(s, d, lambda G, e, c: maintain.delete_threshold(c, e))
    q["upd_floor_co_part_h2"] = lambda s, d: over(s, d, lambda G, e, c: maintain.insert_floor(G, 2, c, e))
    q["upd_touched_co_part_h2"] = lambda s, d: over(s, d, lambda G, e, c: maintain.touched(G, maintain.apply(G, deletes=e), 2))
    q["upd_affected_knn_h2"] = lambda s, d: affected(G := W.load(s, d, "knn").pinned(), 2, cut(_few(G, 1)))
    for g in ("page_link", "user_contact"):
        q[f"rounds_{g}_h2"] = lambda s, d, g=g: rounds(W.load(s, d, g), 2)
        q[f"rate_{g}_h2"] = lambda s, d, g=g: rate(W.load(s, d, g), 2)
        q[f"saved_{g}_h2"] = lambda s, d, g=g: saved(W.load(s, d, g), 2)
        q[f"gap_{g}_h2"] = lambda s, d, g=g: gap(W.load(s, d, g), 2)
    q["methods_page_link_h2"] = lambda s, d: methods_report(s, d, "page_link")
    q["colour_bounds_co_part"] = lambda s, d: core.colour_bounds(_core(s, d, "page_link"), solver.loose(W.load(s, d, "page_link"), 2)[0])
    q["colouring_check_knn"] = lambda s, d: core.clashes(G := W.load(s, d, "knn").pinned(), core.distance_colouring(G, 2), 2)
    q["landmarks_co_part"] = lambda s, d: core.landmarks(solver.decompose(G := W.load(s, d, "co_part"), 2).coreness, ball.sizes(G, 2), 10)
    q["club_knn"] = lambda s, d: core.club_members(W.load(s, d, "knn"), 15, 2)
    q["community_co_part"] = lambda s, d: core.community(G := W.load(s, d, "co_part").pinned(), c := cut(solver.decompose(G, 2).coreness), [r["v"] for r in c.orderBy(F.desc("coreness"), "v").limit(2).collect()])
    q["radius_compare_co_part"] = lambda s, d: core.compare_radius(W.load(s, d, "co_part").pinned(), [1, 2])
    q["fraction_co_part_p40_h2"] = lambda s, d: solver.decompose(W.fraction(W.load(s, d, "co_part"), 40), 2).coreness
    qty = lambda s, d: s.read.parquet(f"{d}/lineitem.parquet").select("l_partkey", F.col("l_quantity").cast("long").alias("x"))
    q["hindex_rank"] = lambda s, d: hindex.rank(qty(s, d), "l_partkey", "x")
    q["hindex_hist"] = lambda s, d: hindex.histogram(qty(s, d), "l_partkey", "x")
    q["hindex_array"] = lambda s, d: qty(s, d).groupBy("l_partkey").agg(hindex.array_expr(F.collect_list("x")).alias("hidx"))
    q["hindex_udaf"] = lambda s, d: qty(s, d).groupBy("l_partkey").agg(hindex.udaf("x").alias("hidx"))
    q |= contacts.QUERIES | catalogue.QUERIES
    return q


def oracle_sql():
    o = {f"edges_{g}": W.EDGE_SQL[g] for g in W.BUILDERS}
    for g in ("co_part", "page_link", "order_part"):
        o[f"degree_{g}"] = O.arcs(g) + " SELECT src AS v, count(*) AS deg FROM arc GROUP BY src"
        o[f"graph_stats_{g}"] = O.arcs(g) + ", d AS (SELECT count(*) AS deg FROM arc GROUP BY src) SELECT count(*) AS n, CAST(sum(deg) / 2 AS BIGINT) AS m, avg(deg) AS d_avg, max(deg) AS d_max FROM d"
    for g in GRAPHS:
        o[f"ball_{g}_h2"] = O.arcs(g) + f", {O.ball(2)} SELECT v, u, dist FROM ball"
        o[f"ball_size_{g}_h2"] = O.arcs(g) + f", {O.ball(2)} SELECT v, est AS size FROM est0"
        o[f"reach_{g}_h2"] = O.reach(g, 2)
        for n in (1, 2):
            o[f"est_n{n}_{g}_h2"], o[f"loose_n{n}_{g}_h2"] = O.estimates(g, 2, n), O.loose(g, 2, n)
    for g, h in (("knn", 1), ("knn", 3), ("order_chain", 3)):
        o[f"ball_size_{g}_h{h}"] = O.arcs(g) + f", {O.ball(h)} SELECT v, est AS size FROM est0"
    o["walk_bound_co_part_h2"] = O.arcs("co_part") + """, d AS (SELECT src AS v, count(*) AS c FROM arc GROUP BY src), w AS (SELECT src AS v, sum(c) AS c FROM arc JOIN d ON d.v = dst GROUP BY src)
 SELECT v, CAST(least(d.c + w.c, (SELECT count(*) FROM vert) - 1) AS BIGINT) AS ub FROM d JOIN w USING (v)"""
    o["min_ball_knn_h2"] = O.arcs("knn") + f", {O.ball(2)} SELECT min(est) AS min_size FROM est0"
    o["reach_page_link_h3"] = o["reach_sym_page_link_h3"] = O.reach("page_link", 3)
    o["reach_sym_co_part_h2"] = O.reach("co_part", 2)
    for m in ("sync", "fresh", "selective", "seeded", "full"):
        o[f"dec_{m}_doc_line_h2"] = O.coreness("doc_line", 2)
    for g in ("user_contact", "page_link"):
        for m in solver.METHODS:
            o[f"dec_{m}_{g}_h2"] = O.coreness(g, 2)
        o[f"loose_limit_{g}_h2"] = o[f"power_core_{g}_h2"] = O.traced(g, 2, "SELECT v, CAST(est AS BIGINT) AS est FROM fin", True)
        o[f"layers_{g}_h2"] = O.layers(g, 2)
        o[f"peel_bulk_{g}_h2"] = o[f"peel_bounded_{g}_h2"] = O.coreness(g, 2)
        last = "last AS (SELECT f.v, min(f.i) AS r FROM f JOIN fin USING (v) WHERE f.est = fin.est GROUP BY f.v)"
        shape = O.layers(g, 2, "")
        o[f"rounds_{g}_h2"] = f"""{shape}, {O.trace(2)}, n AS (SELECT max(i) AS r FROM f), b AS (SELECT max(layer) + 1 AS b FROM lay)
 SELECT CAST(r AS BIGINT) AS rounds, CAST(b AS BIGINT) AS layer_bound, r / b AS share FROM n, b"""
        o[f"rate_{g}_h2"] = f"""{shape}, {O.trace(2)}, {last}, a AS (SELECT r AS round, count(*) AS a FROM last GROUP BY r), b AS (SELECT layer AS round, count(*) AS b FROM lay GROUP BY layer),
 j AS (SELECT CAST(round AS BIGINT) AS round, coalesce(a, 0) AS a, coalesce(b, 0) AS b FROM a FULL JOIN b USING (round))
 SELECT round, sum(a) OVER (ORDER BY round) / (SELECT count(*) FROM est0) AS settled, sum(b) OVER (ORDER BY round) / (SELECT count(*) FROM est0) AS bound FROM j"""
        o[f"gap_{g}_h2"] = O.traced(g, 2, f", {O.pruning(2)} SELECT CAST(sum(est - coreness) AS BIGINT) AS gap, avg(CAST(est = coreness AS DOUBLE)) AS exact FROM fin JOIN core USING (v)", True)
    for g in SOLVED:
        o[f"dec_full_{g}_h2"] = O.coreness(g, 2)
    for g in ("co_part", "page_link"):
        for h in (1, 3):
            o[f"dec_full_{g}_h{h}"] = O.coreness(g, h)
    o["dec_full_jobs_user_contact_h2"] = O.coreness("user_contact", 2)
    for g in ("user_contact", "co_part", "doc_line", "knn"):
        o[f"peel_sequential_{g}_h2"] = o[f"peel_lower_{g}_h2"] = O.coreness(g, 2)
    o["peel_level_conv_turn_h2"] = O.coreness("conv_turn", 2)
    o["layer_bound_page_link_h2"] = O.layers("page_link", 2, "SELECT max(layer) + 1 AS layer_bound FROM lay")
    o["profile_user_contact_h2"] = O.coreness("user_contact", 2, out="SELECT coreness AS k, CAST(sum(count(*)) OVER (ORDER BY coreness DESC) AS BIGINT) AS members FROM allcore GROUP BY coreness")
    o["core_profile_co_part_h2"] = O.coreness("co_part", 2, out=""", n AS (SELECT coreness AS k, count(*) AS n FROM allcore GROUP BY 1),
 m AS (SELECT least(a.coreness, b.coreness) AS k, count(*) AS m FROM e JOIN allcore a ON a.v = src JOIN allcore b ON b.v = dst GROUP BY 1),
 r AS (SELECT k, CAST(sum(n) OVER (ORDER BY k DESC) AS BIGINT) AS members, CAST(sum(coalesce(m, 0)) OVER (ORDER BY k DESC) AS BIGINT) AS edges FROM n LEFT JOIN m USING (k))
 SELECT k, members, edges, CASE WHEN members > 1 THEN 2.0 * edges / (members * (members - 1)) ELSE 0.0 END AS density FROM r""").replace("WHEN members > 1 THEN 2.0 * edges /", "WHEN members > 1 THEN CAST(2 AS DOUBLE) * edges /").replace("ELSE 0.0", "ELSE CAST(0 AS DOUBLE)")
    inside = lambda k: f"SELECT src, dst FROM e JOIN allcore a ON a.v = src AND a.coreness >= {k} JOIN allcore b ON b.v = dst AND b.coreness >= {k}"
    o["core_subgraph_co_part_k8"] = O.coreness("co_part", 2, out=inside(8))
    o["core_path_knn_k20"] = O.coreness("knn", 2, out=f", deep AS (SELECT v FROM allcore WHERE coreness >= 20) SELECT DISTINCT v, u FROM ({O.near(2, 'deep')})")
    o["nested_page_link"] = O.coreness("page_link", 2, out="SELECT v, coreness AS k FROM allcore WHERE coreness > (SELECT count(*) FROM vert)")
    o["verify_local_user_contact_h2"] = O.coreness("user_contact", 2, out=f", est AS (SELECT v, coreness AS est FROM allcore), again AS ({O.one_round('est')}) SELECT v, coreness FROM allcore JOIN again USING (v) WHERE est <> coreness")
    o["bound_check_page_link_h2"] = O.layers("page_link", 2, f""", {O.trace(2)}, last AS (SELECT f.v, min(f.i) AS r FROM f JOIN fin USING (v) WHERE f.est = fin.est GROUP BY f.v)
 SELECT v, CAST(r AS BIGINT) AS round, layer FROM last JOIN lay USING (v) WHERE r > layer""")
    less, both = f"SELECT src, dst FROM e0 WHERE NOT ({GONE})", "SELECT src AS v FROM e0 UNION SELECT dst FROM e0"
    o["upd_del_batch_user_contact_h2"] = O.coreness("user_contact", 2, less, both)
    o["upd_ins_batch_user_contact_h2"] = O.coreness("user_contact", 2)
    fewer = lambda n: f"SELECT src, dst FROM e0 WHERE (src, dst) NOT IN ({_few_sql(n)})"
    for g, hs in (("co_part", (2, 3)), ("knn", (2, 3)), ("doc_line", (2,))):
        for h in hs:
            for n, name in ((1, "single"), (10, "batch10")):
                o[f"upd_del_{name}_{g}_h{h}"] = O.coreness(g, h, fewer(n), both)
                o[f"upd_ins_{name}_{g}_h{h}"] = O.coreness(g, h)
    o["upd_del_frontier_co_part_h2"] = o["upd_recompute_co_part_h2"] = O.coreness("co_part", 2, fewer(10), both)
    o["upd_del_jobs_page_link_h2"] = O.coreness("page_link", 2, fewer(10), both)
    o["upd_ins_component_co_part_h2"], o["upd_ins_jobs_page_link_h2"] = O.coreness("co_part", 2), O.coreness("page_link", 2)
    twelve = f"SELECT src, dst FROM (SELECT src, dst, row_number() OVER (ORDER BY md5(concat_ws('-', src, dst))) AS r FROM ({_few_sql(12)})) WHERE r > 6"
    o["upd_mixed_co_part_h2"] = O.coreness("co_part", 2, f"SELECT src, dst FROM e0 WHERE (src, dst) NOT IN ({twelve})", both)
    o["upd_vertex_drop_knn_h2"] = O.coreness("knn", 2, "SELECT src, dst FROM e0 WHERE src NOT IN (0, 7) AND dst NOT IN (0, 7)", f"SELECT v FROM ({both}) WHERE v NOT IN (0, 7)")
    o["upd_vertex_add_knn_h2"] = O.coreness("knn", 2, "SELECT src, dst FROM e0 UNION ALL VALUES (0, 1000000), (1, 1000000)", f"{both} UNION VALUES (1000000), (1000001)")
    cut_ = f", gone AS ({_few_sql(10, 'e')})"
    o["upd_threshold_co_part_h2"] = O.coreness("co_part", 2, out=f"{cut_} SELECT max(least(a.coreness, b.coreness)) AS t FROM gone JOIN allcore a ON a.v = src JOIN allcore b ON b.v = dst")
    o["upd_floor_co_part_h2"] = O.coreness("co_part", 2, out=f"""{cut_}, ends AS (SELECT src AS v FROM gone UNION SELECT dst FROM gone), s AS (SELECT v FROM ends UNION SELECT dst FROM arc JOIN ends ON src = v)
 SELECT min(coreness) AS floor FROM allcore JOIN s USING (v)""")
    o["colour_bounds_co_part"] = O.traced("page_link", 2, f", {O.pruning(2)} SELECT CAST(max(est) + 1 AS BIGINT) AS safe, CAST(max(coreness) + 1 AS BIGINT) AS core_based FROM fin JOIN core USING (v)", True)
    o["colouring_check_knn"] = O.arcs("knn") + f", {O.ball(2)} SELECT v, u FROM ball WHERE v = u"
    o["landmarks_co_part"] = O.coreness("co_part", 2, out="SELECT v, coreness, est AS size FROM allcore JOIN est0 USING (v) ORDER BY coreness DESC, size DESC, v LIMIT 10")
    o["club_knn"] = O.coreness("knn", 2, out="SELECT v FROM allcore WHERE coreness >= 14")
    o["fraction_co_part_p40_h2"] = O.coreness("co_part", 2, "SELECT src, dst FROM e0 WHERE CAST('0x' || substr(md5(CAST(src AS VARCHAR)), 1, 8) AS BIGINT) % 100 < 40 AND CAST('0x' || substr(md5(CAST(dst AS VARCHAR)), 1, 8) AS BIGINT) % 100 < 40",
                                             f"SELECT v FROM ({both}) WHERE CAST('0x' || substr(md5(CAST(v AS VARCHAR)), 1, 8) AS BIGINT) % 100 < 40")
    h = """SELECT l_partkey, CAST(max(least(x, rn)) AS BIGINT) AS hidx FROM (SELECT l_partkey, CAST(l_quantity AS BIGINT) AS x,
 row_number() OVER (PARTITION BY l_partkey ORDER BY l_quantity DESC) AS rn FROM lineitem) GROUP BY l_partkey"""
    o |= {f"hindex_{x}": h for x in ("rank", "hist", "array", "udaf")}
    o["stream_maintain"] = O.coreness("page_link", 2)
    return o | contacts.SQL | catalogue.SQL
