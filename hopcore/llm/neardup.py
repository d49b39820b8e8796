"""MinHash LSH forest: several sorted signature orders, neighbours with a long common prefix are candidates.

A document's set is its distinct shingles of WIDTH words (A-Z lower-cased); shorter texts give one shingle;
null or wordless text gives none and is linked with nothing. Equal sets form one class; classes are compared in each
order with their next neighbours whose common prefix is deep enough, and every candidate is confirmed on full sets.
Where a prefix holds more classes than that window and they are not yet one component, all of them go to an exact
join: pairs that share a rare shingle meet in a prefix-filter join; of the others the intersection lies in the
frequent shingles, so they are counted in blocks over distinct sets of these. No group is expanded into pairs of
rows. A pair of similarity J is thus linked if any of the orders has a common prefix of LEAST hashes, with
probability 1-(1-J^LEAST)^TREES (0.99999 at 0.8), however crowded its region is. Repeated rows fall into one class;
an empty table gives no rows.
"""
import math
import re
from functools import reduce
from itertools import count

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, drop, lean, sent

TREES, DEPTH, LEAST, NEXT = 16, 6, 3, 3
RARE = 32  # rows that share a shingle and are still compared one by one
BLOCK = 512  # distinct sets of frequent shingles counted against each other in one task
SALTS = 32
WORDS = re.compile(r"[^\x20\x09-\x0D]+")
M1, M2 = np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(30))) * M1
    x = (x ^ (x >> np.uint64(27))) * M2
    return x ^ (x >> np.uint64(31))


SEEDS = mix(np.arange(1, TREES * DEPTH + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15)) | np.uint64(1)


class Hashes(dict):
    """Hashes by word; forgotten all at once at a bound."""

    def __missing__(self, w: bytes) -> int:
        if len(self) >= 500_000:
            self.clear()
        self[w] = h = xxhash.xxh64_intdigest(w)
        return h


def shingles(text: str | None, width: int, memo: Hashes) -> np.ndarray:
    """Sorted distinct 64-bit shingle hashes."""
    w = text.encode("utf-8", "surrogatepass").lower().split() if text else []  # of bytes, both know ASCII only
    if not w:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(memo.__getitem__, w), np.uint64, len(w))
    n = max(1, len(w) - width + 1)
    acc = np.full(n, len(w) if len(w) < width else width, np.uint64)
    for k in range(min(width, len(w))):
        acc = mix(acc * M2 + h[k:k + n])
    return np.unique(acc)


def signature(s: np.ndarray) -> np.ndarray:
    """Least high halves of the products with each seed; the hashes are mixed already."""
    out = np.full(TREES * DEPTH, np.uint64(2**64 - 1))
    for a in range(0, len(s), 1024):
        out = np.minimum(out, (SEEDS[:, None] * s[None, a:a + 1024]).min(1))
    return (out >> np.uint64(32)).astype(">u4")


def sets(docs: DataFrame, width: int, signed: bool) -> DataFrame:
    """(doc_id, n_shingles, cls, and set or signature)."""
    def run(parts):
        memo = Hashes()
        for p in parts:
            rows = []
            for d, t in zip(p["doc_id"], p["text"]):
                s = shingles(t, width, memo)
                cls = xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None
                rows.append((d, len(s), cls, signature(s).tobytes() if signed and len(s) else None if signed else s.tobytes()))
            yield pd.DataFrame(rows, columns=["doc_id", "n_shingles", "cls", "x"])

    return docs.select("doc_id", "text").mapInPandas(lean(run), "doc_id long, n_shingles long, cls binary, x binary")


def candidates(reps: DataFrame, percent: int) -> DataFrame:
    """reps(id, sig, n) -> distinct (a, b, close): next neighbours in each sorted order whose set sizes allow a link.

    ``close`` pairs are next to each other in an order and agree in its whole key."""
    step, cols = DEPTH * 4, "kind int, part int, tree int, k binary, a long, b long, n long, m long, close boolean"
    rows = reps.select("id", "n", F.posexplode(F.array(*[F.substring("sig", t * step + 1, step) for t in range(TREES)])).alias("tree", "k"))
    parts = max(reps.sparkSession.sparkContext.defaultParallelism, int(reps.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    order = rows.repartitionByRange(parts, "tree", "k", "id").sortWithinPartitions("tree", "k", "id")
    names = [c.split()[0] for c in cols.split(", ")]

    def neighbours(it):
        """Pairs inside the partition, and its first and last rows (kind 1, 2) to join partitions."""
        from pyspark import TaskContext

        part, prev, first, out = TaskContext.get().partitionId(), [], [], []
        for p in it:
            for tree, k, i, n in zip(p["tree"], p["k"], p["id"], p["n"]):
                for d, (t2, k2, i2, n2) in enumerate(reversed(prev)):
                    if t2 == tree and k2[:LEAST * 4] == k[:LEAST * 4] and i2 != i and 100 * min(n, n2) >= percent * max(n, n2):
                        out.append((0, part, tree, None, min(i, i2), max(i, i2), n, n2, d == 0 and k2 == k))
                prev = [*prev[-(NEXT - 1):], (tree, k, i, n)]
                if len(first) < NEXT:
                    first.append((1, part, tree, k, i, len(first), n, 0, False))
            yield pd.DataFrame(out, columns=names)
            out = []
        yield pd.DataFrame(first + [(2, part, t, k, i, j, n, 0, False) for j, (t, k, i, n) in enumerate(prev)], columns=names)

    found = cut(order.mapInPandas(lean(neighbours), cols))
    # at most 2*NEXT rows per partition; neighbours over a border share the tree and a prefix of the key
    pre = F.substring("k", 1, LEAST * 4)
    ends = found.where("kind = 2").select((F.col("part") + 1).alias("part"), "tree", pre.alias("pre"), F.col("a").alias("i"), "n")
    heads = found.where("kind = 1").select("part", "tree", pre.alias("pre"), F.col("a").alias("j"), F.col("n").alias("m"))
    over = ends.join(heads, ["part", "tree", "pre"]).where(f"i <> j and 100 * least(n, m) >= {percent} * greatest(n, m)")
    over = over.select(F.least("i", "j").alias("a"), F.greatest("i", "j").alias("b"), F.lit(False).alias("close"))
    return found.where("kind = 0").select("a", "b", "close").union(over).groupBy("a", "b").agg(F.max("close").alias("close"))


def picked(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """One row of each of the ids(doc_id). Few ids go to all tasks, so that the other texts are not shuffled."""
    return docs.join(sent(ids), "doc_id", "left_semi").dropDuplicates(["doc_id"])


def slices(size: int, rows: int, pairs: int, most: int) -> int:
    """Least p for which a p-th of both sides and a p*p-th of the pairs, each with a set of mean size, are at most so many bytes."""
    mean = size / max(rows, 1)
    return next(p for p in count(1) if 2 * size / p + pairs * mean / p**2 <= most or p * p >= pairs)


def confirm(pairs: DataFrame, full: DataFrame, percent: int, most: int) -> DataFrame:
    """Pairs whose full sets have 100*intersection >= percent*union. full(id, x); both are read several times.

    Each pair takes a set along, so they meet in slices of both sides that shuffle about ``most`` bytes at a time."""
    @F.pandas_udf("boolean")
    def ok(x: pd.Series, y: pd.Series) -> pd.Series:
        def one(p, q):
            s, t = np.frombuffer(p, np.uint64), np.frombuffer(q, np.uint64)
            if 100 * min(len(s), len(t)) < percent * max(len(s), len(t)):
                return False
            both = len(np.intersect1d(s, t, assume_unique=True))
            return 100 * both >= percent * (len(s) + len(t) - both)
        return pd.Series([one(p, q) for p, q in zip(x, y)], dtype=bool)

    size, rows = full.agg(F.sum(F.octet_length("x")), F.count("*")).first()
    p = slices(size or 0, rows, pairs.count(), most)

    def part(df, **at):
        return reduce(lambda d, c: d.where(F.pmod(F.xxhash64(c), F.lit(p)) == at[c]), at, df) if p > 1 else df

    def met(i, j):
        x, y = part(full.toDF("a", "x"), a=i), part(full.toDF("b", "y"), b=j)
        both = part(pairs.select("a", "b"), a=i, b=j).join(x.hint("merge"), "a").join(y.hint("merge"), "b")  # sets are never broadcast
        return cut(both.where(ok("x", "y")).select("a", "b"))

    return reduce(DataFrame.union, [met(i, j) for i in range(p) for j in range(p)])


def components(pairs: DataFrame) -> DataFrame:
    """(id, component): least id reachable; minimum labels with pointer jumping.

    Each round renames the ends of the links by their labels and drops loops and repeats, so a dense group is soon one row."""
    arcs = cut(pairs.union(pairs.select("b", "a")).distinct().toDF("i", "j"))
    lab = cut(arcs.groupBy(F.col("i").alias("id")).agg(F.least(F.min("j"), F.first("i")).alias("c")))
    while True:
        a = arcs.join(lab.toDF("i", "x"), "i").join(lab.toDF("j", "y"), "j").where("x <> y").select(F.col("x").alias("i"), F.col("y").alias("j")).distinct()
        arcs = cut(a)
        if arcs.isEmpty():
            break
        hook = arcs.groupBy(F.col("i").alias("c")).agg(F.least(F.min("j"), F.first("i")).alias("m"))
        lab = _jump(cut(lab.join(hook, "c", "left").select("id", F.coalesce("m", "c").alias("c"))))
    return _jump(lab).withColumnRenamed("c", "component")


def _jump(lab: DataFrame) -> DataFrame:
    """Labels followed to their ends, twice as far each time."""
    while True:
        up = lab.where("id <> c").toDF("c", "up")
        nxt = cut(lab.join(up, "c", "left").select("id", F.coalesce("up", "c").alias("c"), F.col("up").isNotNull().alias("moved")))
        if nxt.where("moved").isEmpty():
            return lab
        lab = nxt.select("id", "c")


def salted(df: DataFrame) -> DataFrame:
    """A copy for each salt, so that the rows of a frequent key can be dealt over SALTS tasks."""
    return df.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))


def salt(col: str):
    return F.pmod(F.xxhash64(col), F.lit(SALTS)).cast("int").alias("salt")


def crowded(reps: DataFrame, comp: DataFrame) -> DataFrame:
    """(id, c): rows, with their component so far, under prefixes with more rows than the window and several components."""
    rows = reps.join(comp, "id", "left").select("id", F.coalesce("component", "id").alias("c"), salt("id"), F.posexplode(F.array(*[F.substring("sig", t * DEPTH * 4 + 1, LEAST * 4) for t in range(TREES)])).alias("tree", "pre"))
    many = rows.groupBy("tree", "pre").agg(F.count("*").alias("n"), F.min("c").alias("lo"), F.max("c").alias("hi")).where((F.col("n") > NEXT + 1) & (F.col("lo") < F.col("hi")))
    return rows.join(salted(many.select("tree", "pre")), ["tree", "pre", "salt"], "left_semi").select("id", "c").distinct()


def common(left: list[np.ndarray], right: list[np.ndarray], width: int = 4096) -> np.ndarray:
    """Sizes of all intersections of sorted distinct arrays, counted by matrix products over slices of the shared values."""
    x, y = np.concatenate(left), np.concatenate(right)
    i, j = np.repeat(np.arange(len(left)), [len(v) for v in left]), np.repeat(np.arange(len(right)), [len(v) for v in right])
    both = np.intersect1d(x, y)
    out = np.zeros((len(left), len(right)), np.float32)  # whole numbers stay exact below 2^24
    for k in range(0, len(both), width):
        part, sides = both[k:k + width], []
        for v, at, n in ((x, i, len(left)), (y, j, len(right))):
            pos = np.minimum(np.searchsorted(part, v), len(part) - 1)
            hit = part[pos] == v
            m = np.zeros((n, len(part)), np.float32)
            m[at[hit], pos[hit]] = 1
            sides.append(m)
        out += sides[0] @ sides[1].T
    return out.astype(np.int64)


def forest(ok: np.ndarray) -> list[tuple[int, int]]:
    """Links (row, column) of a spanning forest of the bipartite graph ok."""
    left, right, out = np.zeros(ok.shape[0], bool), np.zeros(ok.shape[1], bool), []
    for start in np.flatnonzero(ok.any(1)):
        if left[start]:
            continue
        left[start], todo = True, [(0, start)]
        while todo:
            side, k = todo.pop()
            new = np.flatnonzero(ok[:, k] & ~left) if side else np.flatnonzero(ok[k] & ~right)
            (left if side else right)[new] = True
            out += [(x, k) if side else (k, x) for x in new]
            todo += [(1 - side, x) for x in new]
    return out


def over_blocks(groups: DataFrame, percent: int) -> DataFrame:
    """groups(g, id, c, s, hot) -> (g, a, b): links of groups whose common frequent shingles suffice, enough to connect all of them.

    c is the component of all rows of the group, or null; blocks within one component are not compared.
    """
    big = groups.groupBy("c").agg(F.count("*").alias("n")).where(f"n >= {BLOCK} and c is not null").select("c", F.col("c").alias("big"))
    step = max(math.log(100 / percent), 0.01) * 1.0001  # sizes more than one band apart cannot match
    rows = groups.join(F.broadcast(big), "c", "left").withColumn("big", F.coalesce("big", F.lit(-1))).withColumn("alone", F.expr("big <> -1")).withColumn("band", F.floor(F.log("s") / step))
    key = ["alone", "big", "band"]
    count = rows.groupBy(*key).agg(F.ceil(F.count("*") / BLOCK).alias("chunks"))
    rows = cut(rows.join(F.broadcast(count), key).withColumn("chunk", F.pmod(F.xxhash64("id"), F.col("chunks"))).withColumn("block", F.concat_ws(":", *key, "chunk")))
    blocks = rows.groupBy("block", *key).agg(F.count("*").alias("n")).drop("n")
    a, b = blocks.alias("a"), blocks.alias("b")
    pairs = a.join(b, F.expr("a.block <= b.block and abs(a.band - b.band) <= 1 and not (a.alone and b.alone and a.big = b.big)"))
    pairs = pairs.select(F.concat_ws("|", "a.block", "b.block").alias("pair"), F.explode(F.array(F.struct(F.lit(0).alias("side"), F.col("a.block").alias("block")), F.struct(F.lit(1).alias("side"), F.col("b.block").alias("block")))).alias("x")).select("pair", "x.*")

    def links(df: pd.DataFrame) -> pd.DataFrame:
        p, q = df[df["side"] == 0], df[df["side"] == 1]
        if p.empty or q.empty:
            return pd.DataFrame({"g": [], "a": [], "b": []})
        both = common([np.asarray(v, np.int64) for v in p["hot"]], [np.asarray(v, np.int64) for v in q["hot"]])
        total = p["s"].to_numpy()[:, None] + q["s"].to_numpy()[None, :] - both
        ok = (100 * both >= percent * total) & (p["id"].to_numpy()[:, None] != q["id"].to_numpy()[None, :])
        found = [(int(i), int(j)) for i, j in forest(ok)]
        pg, qg, pi, qi = (list(v) for v in (p["g"], q["g"], p["id"], q["id"]))
        return pd.DataFrame([(pg[i], pi[i], qi[j]) for i, j in found] + [(qg[j], qi[j], pi[i]) for i, j in found], columns=["g", "a", "b"])

    return rows.select("block", "g", "id", "s", "hot").join(pairs, "block").groupBy("pair").applyInPandas(links, "g string, a long, b long")


def sharing(rows: DataFrame, percent: int) -> DataFrame:
    """rows(id, c, s, rare) -> (a, b): pairs of two components that can be similar by the rare shingles of their first parts.

    A row lacks at most s minus the least intersection of the other's shingles. The first part that ends earlier in the common order
    thus has all its rare ones but so many in common with the other first part."""
    a, b = (rows.select("id", "c", "s", (F.col("s") - F.size("rare")).alias("late"), F.explode("rare").alias("w")).alias(n) for n in "ab")
    near = a.join(b, F.expr(f"a.w = b.w and a.id < b.id and a.c <> b.c and 100 * least(a.s, b.s) >= {percent} * greatest(a.s, b.s)"))
    need = near.select(F.col("a.id").alias("a"), F.col("b.id").alias("b"), F.expr(f"{percent} * (a.s + b.s) - {100 + percent} * greatest(a.late, b.late)").alias("need"))
    return need.groupBy("a", "b").agg(F.count("*").alias("n"), F.first("need").alias("need")).where(f"{100 + percent} * n >= need").select("a", "b")


def exact(full: DataFrame, percent: int, most: int) -> DataFrame:
    """full(id, c, x) -> (a, b): true links that connect all rows of similarity percent or more not yet in one component c."""
    def spread(parts):
        for p in parts:
            for i, c, x in zip(p["id"], p["c"], p["x"]):
                yield pd.DataFrame({"id": i, "c": c, "w": np.frombuffer(x, np.int64)})

    words = cut(full.mapInPandas(lean(spread), "id long, c long, w long"))
    often = words.groupBy("w").agg(F.count("*").alias("n")).where(F.col("n") > RARE).select("w", F.lit(True).alias("often"))
    marked = words.select("*", salt("id")).join(salted(often), ["w", "salt"], "left").select("id", "c", F.struct(F.coalesce("often", F.lit(False)).alias("often"), "w").alias("w"))
    rows = marked.groupBy("id", "c").agg(F.sort_array(F.collect_list("w")).alias("ws")).withColumn("s", F.size("ws"))  # rare ones first
    first = F.slice("ws", 1, F.col("s") - F.ceil(F.col("s") * percent / 100).cast("int") + 1)
    rows = cut(rows.select("id", "c", "s", F.filter(first, lambda v: ~v["often"])["w"].alias("rare"), F.filter("ws", lambda v: v["often"])["w"].alias("hot")))
    drop(words)
    # a pair with a rare shingle in common has its first common one in both first parts
    found = confirm(cut(sharing(rows, percent)), full.select("id", "x"), percent, most)
    # any other pair has its whole intersection among the frequent ones; rows of equal size and frequent set are alike
    dense = cut(rows.where(100 * F.size("hot") >= percent * F.col("s")).where("size(hot) > 0").withColumn("g", F.md5(F.concat_ws(",", "s", F.col("hot").cast("array<string>")))))
    groups = cut(dense.groupBy("g").agg(F.min("id").alias("id"), F.min("c").alias("lo"), F.max("c").alias("hi"), F.first("s").alias("s"), F.first("hot").alias("hot")))
    inner = groups.where(f"lo < hi and 100 * size(hot) >= {percent} * (2 * s - size(hot))").select("g", F.col("id").alias("to"))
    outer = cut(over_blocks(groups.select("g", "id", F.expr("if(lo = hi, lo, null)").alias("c"), "s", "hot"), percent))
    star = inner.union(outer.groupBy("g").agg(F.min("b").alias("to")))
    rest = dense.select("id", "g", salt("id")).join(salted(star), ["g", "salt"]).where("id <> to").select(F.col("id").alias("a"), F.col("to").alias("b"))
    return found.union(outer.select("a", "b")).union(rest).select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def merged(comp: DataFrame, pairs: DataFrame, labels: DataFrame) -> DataFrame:
    """comp after more links; labels(id, c) has the components so far of their ends."""
    c = pairs.join(labels.toDF("a", "x"), "a").join(labels.toDF("b", "y"), "b").where("x <> y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()
    new = cut(components(c).toDF("old", "component"))
    known = comp.union(new.join(comp, F.col("old") == F.col("id"), "left_anti").select("old", "old").toDF("id", "component")).withColumnRenamed("component", "old")
    return known.join(new, "old", "left").select("id", F.coalesce("component", "old").alias("component"))


def near_duplicates(docs: DataFrame, width: int = 5, percent: int = 80) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept)."""
    signed = cut(sets(docs, width, True))
    reps = cut(signed.where("cls is not null").groupBy("cls").agg(F.min_by("x", "doc_id").alias("sig"), F.min("doc_id").alias("id"), F.first("n_shingles").alias("n")))
    s = cut(signed.drop("x"))
    drop(signed)
    most = max(1 << 26, 4 * (reps.agg(F.sum("n")).first()[0] or 0))  # half of all sets, of eight bytes a shingle
    pairs = cut(candidates(reps.select("id", "sig", "n"), percent))
    used = cut(pairs.select(F.col("a").alias("doc_id")).union(pairs.select("b")).distinct())
    full = cut(sets(picked(docs, used), width, False).select("doc_id", "x"))
    # the closest pairs settle most groups; of the others only those between two groups are left to confirm
    comp = cut(components(confirm(pairs.where("close"), full, percent, most)))
    a, b = comp.toDF("a", "x"), comp.toDF("b", "y")
    rest = cut(pairs.where("not close").join(a, "a", "left").join(b, "b", "left").where("coalesce(x, a) <> coalesce(y, b)").select("a", "b"))
    rest = confirm(rest, full, percent, most)
    drop(full)
    ends = rest.select(F.col("a").alias("id")).union(rest.select("b")).distinct().join(comp, "id", "left").select("id", F.coalesce("component", "id").alias("c"))
    comp = cut(merged(comp, rest, ends))
    more = cut(crowded(reps.select("id", "sig"), comp))
    if not more.isEmpty():
        full = cut(sets(picked(docs, more.select(F.col("id").alias("doc_id"))), width, False).select(F.col("doc_id").alias("id"), "x").join(more, "id"))
        comp = merged(comp, cut(exact(full, percent, most)), more)
        drop(full)
    cls = reps.join(comp, "id", "left").select("cls", F.coalesce("component", "id").alias("component"))
    out = s.select("doc_id", "n_shingles", "cls").join(cls, "cls", "left")
    return out.select("doc_id", "n_shingles", F.coalesce("component", "doc_id").alias("component_id")).withColumn("kept", F.col("doc_id") == F.col("component_id"))


def stage_neardup(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group stays: five words, similarity 0.8."""
    keep = near_duplicates(docs).where("kept").select("doc_id")
    return docs.join(keep, "doc_id", "left_semi").dropDuplicates(["doc_id"]).select(docs.columns)


def op10_lsh_forest(spark, sf_dir):
    from .common import documents
    return near_duplicates(documents(spark, sf_dir), 2, 80)
