"""SQL that answers the registered queries from the definitions, apart from the solvers' own iteration."""
from . import workloads as W


def arcs(g: str, edges: str | None = None) -> str:
    """Head of a query: edges e, arcs, and the vertices that have any edge of the graph."""
    return f"WITH RECURSIVE e0 AS ({W.EDGE_SQL[g]}), e AS ({edges or 'SELECT src, dst FROM e0'}), arc AS (SELECT src, dst FROM e UNION ALL SELECT dst, src FROM e), vert AS (SELECT DISTINCT src AS v FROM arc)"


def ball(h: int) -> str:
    """ball(v, u, dist) and est0(v, est)."""
    hops = ["SELECT src AS v, dst AS u, 1 AS d FROM arc"]
    for d in range(2, h + 1):
        path = " ".join(f"JOIN arc a{i} ON a{i}.src = a{i - 1}.dst" for i in range(2, d + 1))
        hops.append(f"SELECT DISTINCT a1.src, a{d}.dst, {d} FROM arc a1 {path} WHERE a1.src <> a{d}.dst")
    return f"""ball AS (SELECT v, u, CAST(min(d) AS BIGINT) AS dist FROM ({' UNION ALL '.join(hops)}) GROUP BY v, u),
est0 AS (SELECT v, count(*) AS est FROM ball GROUP BY v)"""


def near(h: int, alive: str, key: str = "") -> str:
    """Pairs (key, v, u) within h hops over living vertices; alive names a relation with v and the key."""
    k, same = (f"x0.{key} AS {key}, ", lambda i: f" AND x{i}.{key} = x0.{key}") if key else ("", lambda i: "")
    out = []
    for d in range(1, h + 1):
        path = " ".join(f"JOIN arc a{i} ON a{i}.src = x{i - 1}.v JOIN {alive} x{i} ON x{i}.v = a{i}.dst{same(i)}" for i in range(1, d + 1))
        out.append(f"SELECT {k}x0.v AS v, x{d}.v AS u FROM {alive} x0 {path} WHERE x{d}.v <> x0.v")
    return " UNION ".join(out)


def pruning(h: int) -> str:
    """core(v, coreness) by definition: at every level k at once, vertices with fewer than k others around go until none is left to go."""
    return f"""live AS (SELECT v, k, 0 AS i, TRUE AS moved FROM est0, LATERAL (SELECT unnest(range(1, est + 1)) AS k) UNION ALL
 SELECT s.v, s.k, o.i + 1, count(*) OVER () < o.n FROM (SELECT v, k FROM ({near(h, 'live', 'k')}) GROUP BY v, k HAVING count(*) >= k) s
  CROSS JOIN (SELECT max(i) AS i, count(*) AS n, bool_or(moved) AS moved FROM live) o WHERE o.moved),
core AS (SELECT v, max(k) AS coreness FROM live WHERE i = (SELECT max(i) FROM live) GROUP BY v)"""


def coreness(g: str, h: int, edges: str | None = None, vertices: str = "SELECT v FROM vert", out: str = "SELECT v, coreness FROM allcore") -> str:
    return arcs(g, edges) + f""", {ball(h)}, {pruning(h)}, av AS ({vertices}),
allcore AS (SELECT av.v, CAST(coalesce(core.coreness, 0) AS BIGINT) AS coreness FROM av LEFT JOIN core USING (v)) {out}"""


def layers(g: str, h: int, out: str = "SELECT v, layer, coreness FROM lay") -> str:
    """Layers by stripping all vertices of least ball size."""
    keep = "(SELECT v, i FROM strip WHERE size > (SELECT min(size) FROM strip))"
    return arcs(g) + f""", {ball(h)}, strip AS (SELECT v, est AS size, 0 AS i FROM est0 UNION ALL
 SELECT s.v, coalesce(c.n, 0), s.i + 1 FROM {keep} s LEFT JOIN (SELECT v, count(*) AS n FROM ({near(h, keep)}) GROUP BY v) c ON c.v = s.v),
low AS (SELECT i, max(min(size)) OVER (ORDER BY i) AS k FROM strip GROUP BY i),
lay AS (SELECT v, CAST(max(i) AS BIGINT) AS layer, CAST(max_by(k, i) AS BIGINT) AS coreness FROM strip JOIN low USING (i) GROUP BY v) {out}"""


def one_round(prev: str, h: int = 2) -> str:
    """One exact round over the estimates in ``prev``."""
    walks = []
    for d in range(1, h + 1):
        path = " ".join(f"JOIN arc a{i} ON a{i}.src = a{i - 1}.dst" for i in range(2, d + 1))
        vals = " ".join(f"JOIN {prev} p{i} ON p{i}.v = a{i}.dst" for i in range(1, d + 1))
        least = "p1.est" if d == 1 else f"least({', '.join(f'p{i}.est' for i in range(1, d + 1))})"
        ends = " AND ".join(f"a{i}.dst <> a1.src" for i in range(2, d + 1)) or "TRUE"
        walks.append(f"SELECT a1.src AS v, a{d}.dst AS u, {least} AS a FROM arc a1 {path} {vals} WHERE {ends}")
    return f"""SELECT v, CAST(max(least(a, rn)) AS BIGINT) AS est FROM (SELECT v, a, row_number() OVER (PARTITION BY v ORDER BY a DESC) AS rn
 FROM (SELECT v, u, max(a) AS a FROM ({' UNION ALL '.join(walks)}) GROUP BY v, u)) GROUP BY v"""


def reach(g: str, h: int) -> str:
    r = one_round("est0", h)
    inner = r[r.index("(SELECT v, u, max(a)"):r.rindex(")) GROUP BY v") + 1]
    return arcs(g) + f", {ball(h)} SELECT v, u, a FROM {inner}"


def estimates(g: str, h: int, n: int) -> str:
    return arcs(g) + ", " + ball(h) + "".join(f", est{i} AS ({one_round(f'est{i - 1}', h)})" for i in range(1, n + 1)) + f" SELECT v, est FROM est{n}"


def loose_round(prev: str) -> str:
    return f"""SELECT v, CAST(max(least(est, rn)) AS BIGINT) AS est FROM (SELECT b.v, p.est, row_number() OVER (PARTITION BY b.v ORDER BY p.est DESC) AS rn
 FROM ball b JOIN {prev} p ON p.v = b.u) GROUP BY v"""


def loose(g: str, h: int, n: int) -> str:
    return arcs(g) + ", " + ball(h) + "".join(f", est{i} AS ({loose_round(f'est{i - 1}')})" for i in range(1, n + 1)) + f" SELECT v, est FROM est{n}"


def trace(h: int, loosely: bool = False) -> str:
    """f(v, est, i): every round until nothing moves, the last one confirming."""
    step = loose_round("f") if loosely else one_round("f", h)
    return f"""f AS (SELECT v, est, 0 AS i, TRUE AS moved FROM est0 UNION ALL
 SELECT n.v, n.est, o.i + 1, bool_or(n.est < o.est) OVER () FROM ({step}) n JOIN f o ON o.v = n.v WHERE o.moved),
 fin AS (SELECT v, est FROM f WHERE i = (SELECT max(i) FROM f))"""


def traced(g: str, h: int, out: str, loosely: bool = False) -> str:
    return arcs(g) + f", {ball(h)}, {trace(h, loosely)} {out}"
