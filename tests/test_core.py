"""Fixtures with known answers, and all registered SQL against Spark on the smallest tables."""
import random

import duckdb
import pytest

from hopcore.graph import HopGraph, fold, from_edges
from hopcore.operators import ball, core, local, maintain, peel, reach, solver
from hopcore.plans import queries as Q

DATA = "/root/testdata/sf0.001"
HAZARD = [(0, 2), (0, 4), (1, 2), (2, 3), (2, 5), (3, 4)]
FIG = [(1, 2), (1, 5), (2, 3), (2, 5), (3, 4), (3, 6), (3, 7), (5, 6), (6, 7)]


def graph(spark, edges):
    return from_edges(spark.createDataFrame(edges, "src long, dst long"))


def values(df, col="coreness"):
    return [r[col] for r in df.orderBy("v").collect()]


@pytest.mark.parametrize("method", list(solver.METHODS))
def test_hazard(spark, method):
    assert values(solver.decompose(graph(spark, HAZARD), 2, method).coreness) == [4, 4, 4, 4, 3, 4]


def test_baselines_and_layers(spark):
    g = graph(spark, FIG)
    assert values(ball.sizes(g, 2), "size") == [4, 6, 6, 4, 5, 6, 5]
    for f in (peel.bulk, peel.bounded, peel.by_level):
        assert values(f(g, 2)) == [4] * 7
    for tail in (0, 1000):
        assert values(peel.layers(g, 2, tail), "layer") == [0, 1, 1, 0, 1, 1, 1]
    assert values(peel.one_by_one(g, 2)) == values(peel.one_by_one(g, 2, True)) == [4] * 7
    assert solver.decompose(g, 2, "sync").rounds == 2
    assert core.verify_local(g, peel.bulk(g, 2), 2).isEmpty()


def test_radius(spark):
    g = graph(spark, [(i, i + 1) for i in range(5)])
    for h, rounds in ((1, 3), (2, 3), (3, 2)):
        d = solver.decompose(g, h, "sync")
        assert values(d.coreness) == [h] * 6 and d.rounds == rounds


def test_updates(spark):
    stars = graph(spark, [(0, i) for i in range(1, 5)] + [(5, i) for i in range(6, 10)])
    new = spark.createDataFrame([(0, 5)], "src long, dst long")
    c = solver.decompose(stars, 2).coreness
    assert values(maintain.insert(stars, 2, c, new)) == [5] * 10
    star = graph(spark, [(0, i) for i in range(1, 6)])
    gone = maintain.delete(star, 2, solver.decompose(star, 2).coreness, new)
    assert values(gone) == [4, 4, 4, 4, 4, 0]


def test_cleaning_and_empty(spark):
    g = graph(spark, [(1, 1), (1, 2), (2, 1), (1, 2)])
    assert [tuple(r) for r in g.edges().collect()] == [(1, 2)]
    e = graph(spark, [])
    assert solver.decompose(e, 2).coreness.isEmpty()


FAST = ["edges_nation_trade", "edges_conv_turn", "edges_user_contact", "degree_page_link", "ball_user_contact_h2", "reach_user_contact_h2", "reach_sym_page_link_h3",
        "est_n2_user_contact_h2", "loose_n2_user_contact_h2", "dec_full_page_link_h3", "hindex_udaf", "q_rollup", "q_win_frame", "q_udtf", "stream_contact_session"]


@pytest.mark.parametrize("name", FAST)
def test_sql(spark, name):
    """The driver compares all registered SQL; these are a quick part of it on the smallest tables."""
    con = duckdb.connect()
    for t in ("lineitem", "orders", "events", "documents", "pages", "customer", "supplier", "conversations"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{DATA}/{t}.parquet'")
    want = con.execute(Q.oracle_sql()[name])
    at = [x[0] for x in want.description]
    got = Q.queries()[name](spark, DATA)
    cols = sorted(got.columns)
    assert cols == sorted(at)
    assert sorted(map(tuple, got.select(cols).collect()), key=repr) == sorted((tuple(r[at.index(c)] for c in cols) for r in want.fetchall()), key=repr)


def balls_inside(adj, v, h, alive):
    seen, edge = {v}, {v}
    for _ in range(h):
        edge = {u for w in edge for u in adj[w] if u in alive} - seen
        seen |= edge
    return seen - {v}


def by_definition(adj, h):
    """Coreness by pruning each level on its own."""
    out, k, alive = dict.fromkeys(adj, 0), 1, set(adj)
    while alive:
        while low := {v for v in alive if len(balls_inside(adj, v, h, alive)) < k}:
            alive -= low
        out.update(dict.fromkeys(alive, k))
        k += 1
    return out


def random_graph(r):
    n = r.randint(2, 14)
    adj = {v: set() for v in range(n)}
    for _ in range(r.randint(1, 2 * n)):
        a, b = r.sample(range(n), 2)
        adj[a].add(b)
        adj[b].add(a)
    return adj


@pytest.mark.parametrize("h", [1, 2, 3, 4])
def test_kernel_against_definition(h):
    """Random graphs: settling from any order, both peels and the layers give the coreness of the definition."""
    from hopcore.operators import local

    r = random.Random(h)
    for _ in range(150):
        adj = random_graph(r)
        want = by_definition(adj, h)
        est = {v: len(balls_inside(adj, v, h, set(adj))) for v in adj}
        local.settle(adj, est, h, r.sample(sorted(adj), len(adj)))
        assert est == want
        assert local.peel(adj, h) == local.peel(adj, h, True) == want
        assert {v: x & 0xFFFFFFFF for v, x in local.strip(adj, h).items()} == want


@pytest.mark.parametrize("method", ["full", "quiet", "shortcut", "sweep", "walk"])
def test_jobs_against_definition(spark, method):
    """The distributed rounds, without the one-task finish, on a union of random graphs; no pass over all vertices certifies them."""
    r, edges, want, at = random.Random(9), [], {}, 0
    for _ in range(40):
        adj = random_graph(r)
        edges += [(a + at, b + at) for a in adj for b in adj[a] if a < b]
        want |= {v + at: c for v, c in by_definition(adj, 2).items() if adj[v]}
        at += 100
    g = graph(spark, edges)
    opts = {"tail_rows": 0} if method == "full" else {}
    assert {x["v"]: x["coreness"] for x in solver.decompose(g, 2, method, **opts).coreness.collect()} == want


@pytest.mark.parametrize("edges,h,want", [
    ([(0, 3), (0, 5), (1, 2), (1, 3), (2, 3), (2, 4), (2, 6), (3, 6), (4, 5)], 2, [4] * 7),
    ([(i, (i + 1) % 8) for i in range(8)], 3, [6] * 8),
    ([(4 * i + j, 4 * i + j + d) for i in range(4) for j in range(4) for d in (1, 4) if (d == 4 and i < 3) or (d == 1 and j < 3)], 2, [5] * 16),
])
def test_fixtures(spark, edges, h, want):
    g = graph(spark, edges)
    assert values(solver.decompose(g, h).coreness) == want
    assert core.verify_local(g, solver.decompose(g, h).coreness, h).isEmpty()


def test_loose_limit_lies_above(spark):
    g = graph(spark, [(0, 3), (0, 5), (1, 2), (1, 3), (2, 3), (2, 4), (2, 6), (3, 6), (4, 5)])
    assert values(solver.loose(g, 2)[0], "est") == values(solver.power_core(g, 2), "est") == [5, 5, 5, 5, 5, 4, 5]


def test_more_updates(spark):
    """A cycle that loses an edge drops by two; a batch that cancels itself changes nothing; absent deletes are rejected."""
    cycle = graph(spark, [(0, 1), (1, 2), (2, 3), (3, 4), (0, 4)])
    c = solver.decompose(cycle, 2).coreness
    e = spark.createDataFrame([(0, 4)], "src long, dst long")
    for opts in ({}, {"start": "frontier"}, {"tail_rows": 0}, {"start": "frontier", "tail_rows": 0}):
        assert values(maintain.delete(cycle, 2, c, e, **opts)) == [2] * 5
    assert values(maintain.batch(cycle, 2, c, e, e)[1]) == [4] * 5
    assert values(maintain.delete(cycle, 2, c, spark.createDataFrame([(0, 2)], "src long, dst long"))) == [4] * 5


def test_frequent_line_connects_its_documents(spark, tmp_path):
    """A line in more than 50 documents: every one of them reaches the others through the line's vertex."""
    from pyspark.sql import functions as F

    from hopcore.plans import workloads

    docs = spark.range(60).select(F.col("id").alias("doc_id"), F.concat(F.lit("one line that all sixty documents hold\n"), F.col("id")).alias("text"))
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    g = workloads.load(spark, str(tmp_path), "doc_line_hub")
    assert g.edges().count() == 60
    assert values(ball.sizes(g, 2), "size") == [60] * 61  # 59 documents and the line, or 60 documents
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tmp_path}/documents.parquet/*.parquet'")
    assert sorted(con.execute(workloads.EDGE_SQL["doc_line_hub"]).fetchall()) == sorted(map(tuple, g.edges().collect()))


def crowd(copies: int = 9):
    """Nine links held by copies of five pages, one page of its own, and a triangle of two pages' links."""
    kinds = [(0, 1, 2), (2, 3, 4), (4, 5), (5, 6, 7, 8), (0, 8)]
    return [(2 * (k * copies + i), 2 * x + 1) for k, held in enumerate(kinds) for i in range(copies) for x in held] + [(2000, 1), (2000, 15), (1, 5), (5, 9), (9, 1)]


def known(edges, h):
    adj = {}
    for a, b in edges:
        adj.setdefault(a, set()).add(b)
        adj.setdefault(b, set()).add(a)
    return dict(sorted(local.peel(adj, h).items()))


def plain(df, col):
    return {r["v"]: r[col] for r in df.collect()}


@pytest.mark.parametrize("h", [2, 3])
def test_vertices_with_the_same_neighbours_are_solved_as_one(spark, h):
    g = graph(spark, crowd()).pinned()
    f = fold(g)
    assert f.graph.vertices.count() < 20 < g.vertices.count() == 55
    want = known(crowd(), h)
    for m in ("full", "shortcut", "sweep") if h == 2 else ("walk",):
        assert plain(solver.decompose(g, h, m, **({"tail_rows": 0} if m == "full" else {})).coreness, "coreness") == want, m
    assert plain(peel.bulk(g, h), "coreness") == want
    same = HopGraph(g.vertices, g.arcs, g.vertices.selectExpr("v", "1L AS w"))  # counts of one: nothing is folded
    assert plain(peel.layers(g, h), "layer") == plain(peel.layers(same, h), "layer")
    assert plain(solver.loose(g, h)[0], "est") == plain(solver.loose(same, h)[0], "est")
    assert plain(solver.estimate(g, h, 1), "est") == plain(solver.estimate(same, h, 1), "est")
    if h == 3:
        whole = {(r["v"], r["u"]): r["a"] for r in reach.compute(g, solver.start(g, h), h).collect()}
        for how in (reach.compute, reach.compute_sym):
            assert {(r["v"], r["u"]): r["a"] for r in reach.unfolded(f, how(f.graph, solver.start(f.graph, h), h)).collect()} == whole
        assert plain(peel.stable_rounds(g, h), "round") == plain(peel.stable_rounds(same, h), "round")
    if h == 2:
        gone = spark.createDataFrame([(0, 1), (18, 5), (36, 9)], "src long, dst long")
        left = known([e for e in crowd() if e not in {(0, 1), (18, 5), (36, 9)}], h)
        c, less = peel.bulk(g, h), maintain.apply(g, deletes=gone).pinned()
        for start in ("sizes", "frontier"):
            assert plain(maintain.delete(g, h, c, gone, start, 0), "coreness") == left
        assert plain(maintain.insert(less, h, spark.createDataFrame(list(left.items()), "v long, coreness long"), gone, None, 0), "coreness") == want
        assert {r["v"] for r in peel.prune(g, h, 12).vertices.collect()} == {v for v, k in want.items() if k >= 12}
        assert core.verify_lemmas(g, h, 2, less, peel.layers(g, h)).isEmpty()


def test_nearest_in_blocks_and_colours_in_rounds(spark, tmp_path):
    """Ties, copies, a zero vector and a missing one; the same edges whatever the block size."""
    import numpy as np
    from hopcore.plans import workloads as W

    r = np.random.default_rng(3)
    v = [x.tolist() for x in r.normal(size=(60, 4))]
    v += [v[0]] * 9 + [None]
    spark.createDataFrame(list(enumerate(v)), "vec_id long, embedding array<double>").write.parquet(f"{tmp_path}/embeddings.parquet")
    got = {(a, b) for a, b in W.knn(spark, str(tmp_path), 5, 16).collect()}
    x = np.array(v[:-1])
    cos = (x[:, None, :] * x[None, :, :]).sum(2) / np.sqrt((x * x).sum(1)[:, None] * (x * x).sum(1)[None, :])
    np.fill_diagonal(cos, -2)
    want = {(i, int(j)) for i in range(69) for j in np.lexsort((np.arange(69), -np.round(cos[i], 12)))[:5]}
    assert {e for e in got if e[0] != 69} == want
    assert {e for e in got if e[0] == 69} == {(69, j) for j in range(5)}
    assert {j for j, in W.pd.DataFrame(W.nearest(W.pd.DataFrame({"id": [1], "x": [v[1]]}), W.pd.DataFrame({"id": [2, 3, 4], "x": [v[2], [0.0] * 4, v[1]]}), 1))[["dst"]].values} == {3}
    g = graph(spark, list(want))
    c = plain(core.distance_colouring(g, 2, 10), "colour")
    near = ball.expand(g, 2).collect()
    assert len(c) == 69 and all(c[p["v"]] != c[p["u"]] for p in near)


def test_nearest_in_groups_of_columns(spark, tmp_path):
    """Many blocks and many zero and missing vectors: the same edges as by hand, and each block is sent to few tasks."""
    import numpy as np
    from hopcore.plans import workloads as W

    r = np.random.default_rng(4)
    x = r.normal(size=(900, 16)).astype(np.float32)
    x[5:300:9], x[700:720] = 0, x[1]
    df = W.pd.DataFrame({"id": r.permutation(900), "x": [None if i % 50 == 7 else v for i, v in enumerate(x)]})
    got = W.nearest(df.sample(frac=1, random_state=1), df, 5)
    assert len(got) == 4500
    y = {i: v for i, v in zip(df["id"], df["x"])}
    def level(a, b):
        if a is None or b is None:
            return -2.0
        a, b = a.astype(float), b.astype(float)
        n = np.sqrt(a @ a) * np.sqrt(b @ b)
        return 2.0 if n == 0 else round(float(a @ b) / n, 12)
    for i in list(y)[::9]:
        want = sorted((-level(y[i], v), j) for j, v in y.items() if j != i)[:5]
        assert set(got[got["src"] == i]["dst"]) == {j for _, j in want}, i
    df["x"] = [None if v is None else v.tolist() for v in df["x"]]
    spark.createDataFrame(df.rename(columns={"id": "vec_id", "x": "embedding"}), "vec_id long, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    assert {tuple(e) for e in W.knn(spark, str(tmp_path), 5, 100).collect()} == set(zip(got["src"], got["dst"]))


def test_nearest_both_ways_in_one_product(spark):
    """Blocks of several tiles, one with itself too: the same as one way at a time by hand; each pair of blocks has its own partition."""
    import numpy as np
    from pyspark.sql import functions as F
    from hopcore.plans import workloads as W

    r = np.random.default_rng(6)
    def block(n, at):
        x = r.normal(size=(n, 8)).astype(np.float32)
        x[3::50], x[20:30] = 0, x[1]
        return W.pd.DataFrame({"id": r.permutation(n) + at, "x": [None if i % 60 == 7 else v for i, v in enumerate(x)]})
    def hand(a, b, k=5):
        x, y = (np.array([np.zeros(8) if v is None else v for v in d["x"]], float) for d in (a, b))
        norm = np.sqrt((x * x).sum(1))[:, None] * np.sqrt((y * y).sum(1))[None, :]
        with np.errstate(all="ignore"):
            c = np.where(norm == 0, 2.0, np.round(x @ y.T / norm, 12))
        c[a["x"].isna().to_numpy()] = c[:, b["x"].isna().to_numpy()] = -2
        c[a["id"].to_numpy()[:, None] == b["id"].to_numpy()[None, :]] = -3
        j = b["id"].to_numpy()
        return {(int(i), int(v)) for i, row in zip(a["id"], c) for v in j[np.lexsort((j, -row))[:k]]}
    a, b = block(2300, 0), block(2100, 5000)
    pairs = lambda d: {(int(i), int(j)) for i, j in zip(d["src"], d["dst"])}
    both = W.nearest(a, b, 5, True)
    assert len(both) == 5 * 4400 and pairs(both) == hand(a, b) | hand(b, a)
    assert pairs(W.nearest(a, a, 5, True)) == hand(a, a)
    got = spark.createDataFrame([(x,) for x in W.spread(spark, 21)], "x int").repartition(21, "x").select("x", F.spark_partition_id().alias("p")).collect()
    assert sorted(x["p"] for x in got) == list(range(21))


@pytest.mark.parametrize("h", [2, 3])
def test_clubs_and_colours_without_all_pairs(spark, h, monkeypatch):
    """Members of a level as the coreness gives them; a colouring in few rounds (by hash order one round for each link of a chain), its clashes found."""
    import random

    r = random.Random(h)
    edges = [(i, r.randrange(i)) for i in range(1, 160)] + [(r.randrange(160), r.randrange(160)) for _ in range(60)] + [(0, i) for i in range(100, 130)]
    g = graph(spark, edges)
    want = plain(solver.decompose(g, h).coreness, "coreness")
    for size in (20,):
        assert {x["v"] for x in core.club_members(g, size, h).collect()} == {v for v, k in want.items() if k >= size - 1}, size
    cuts, cut = [], core.cut
    monkeypatch.setattr(core, "cut", lambda df: cuts.append(1) or cut(df))
    c = core.cut(core.distance_colouring(g, h, 20))
    assert len(cuts) < 40
    colour, near = plain(c, "colour"), {(p["v"], p["u"]) for p in ball.expand(g, h).collect()}
    assert len(colour) == len(want) == c.count() and all(colour[v] != colour[u] for v, u in near)
    assert core.clashes(g, c, h).isEmpty()
    wrong = c.selectExpr("v", "colour div 4 as colour")
    assert {(p["v"], p["u"]) for p in core.clashes(g, wrong, h).collect()} == {(v, u) for v, u in near if colour[v] // 4 == colour[u] // 4}
