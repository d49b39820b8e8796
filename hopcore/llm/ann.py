"""Inverted file of coarse centroids with product-quantised residuals and exact reranking.

The quantisers are fitted on a bounded sample (SAMPLE vectors); every valid vector is indexed with the length of what its
code leaves out. By that length the approximate score bounds the true one from above, and a cell's radius bounds all scores
in it, so a candidate or a cell is passed over only if it cannot be among the k nearest: the result is exact on any rows.
Null, zero or non-finite vectors take no part. Ties go to the smaller id; repeated vectors are all candidates; an empty table gives
no rows. Queries and candidates meet per (cell, candidate block, query block), so no task holds a whole cell.
"""
import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

SAMPLE = 8192
BLOCK_BYTES = 8 << 20  # of vectors of each side in a task
SHORT = 100
SLACK = 1e-9  # more than the rounding of a bound


def kmeans(x: np.ndarray, k: int, rounds: int = 12, seed: int = 7) -> np.ndarray:
    rng = np.random.default_rng(seed)
    u = np.unique(x, axis=0)
    c = u[rng.permutation(len(u))[:k]].copy()
    for _ in range(rounds):
        near = (x @ c.T - 0.5 * (c * c).sum(1)).argmax(1)
        for j in range(len(c)):
            m = x[near == j]
            if len(m):
                c[j] = m.mean(0)
    return c


class Quantiser:
    def __init__(self, x: np.ndarray, cells: int = 32, parts: int = 16, codes: int = 64):
        self.cells = kmeans(x, cells)
        r = x - self.cells[self.cell(x)]
        while x.shape[1] % parts:
            parts -= 1
        self.books = [kmeans(p, codes) for p in np.split(r, parts, axis=1)]

    def order(self, x):
        return np.argsort(0.5 * (self.cells**2).sum(1) - x @ self.cells.T, axis=1, kind="stable")

    def cell(self, x):
        return self.order(x)[:, 0]

    def encode(self, x, cell):
        r = np.split(x - self.cells[cell], len(self.books), axis=1)
        return np.stack([(p @ b.T - 0.5 * (b * b).sum(1)).argmax(1) for p, b in zip(r, self.books)], axis=1).astype(np.uint8)

    def decode(self, code, cell):
        """What the codes stand for: centroid and codewords."""
        return self.cells[cell] + np.concatenate([b[code[:, j]] for j, b in enumerate(self.books)], axis=1)


def scaled(x: np.ndarray) -> np.ndarray:
    """Rows times a power of two each, so that squares neither overflow nor vanish; cosines stay the same."""
    return np.ldexp(x, -np.frexp(np.abs(x).max(1))[1][:, None])


def unit(x: np.ndarray) -> np.ndarray:
    x = scaled(x)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def valid(df: DataFrame, id_col: str, vec: str) -> DataFrame:
    d = df.select(F.col(id_col).cast("long").alias("id"), F.col(vec).cast("array<double>").alias("v")).where("id is not null and v is not null")
    fine = F.forall("v", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return d.where(fine & F.exists("v", lambda x: x != 0))


def nearest(qz: Quantiser, ids, vec, code, err, cell: int, qids, x, least, k: int) -> list[tuple]:
    """(query, id, score) of the k nearest in one block of a cell; ``least`` is a score each query has k times already.

    ids must be ascending. The best by code come first; of the others those follow whose bound reaches the k-th score."""
    rows, norm, u = [], np.linalg.norm(vec, axis=1), unit(x)
    base, x = vec / norm[:, None], scaled(x)
    coded = qz.decode(code, np.full(len(code), cell))
    for s in range(0, len(x), 64):
        part = slice(s, s + 64)
        approx = u[part] @ coded.T
        mine = ids[None, :] == qids[part][:, None]
        approx[mine] = -np.inf
        m = min(SHORT, len(ids))
        short = np.argpartition(-approx, m - 1, axis=1)[:, :m]
        first = np.einsum("qmd,qd->qm", base[short], u[part])
        first[np.take_along_axis(mine, short, 1)] = -np.inf
        floor = least[part]
        if m >= k:
            floor = np.maximum(floor, np.partition(first, m - k, axis=1)[:, m - k])
        open_ = approx + err[None, :] >= floor[:, None] - SLACK
        cols = np.flatnonzero(open_.any(0))
        near = (u[part] @ base[cols].T >= floor[:, None] - SLACK) & open_[:, cols] & ~mine[:, cols]
        for i, qid in enumerate(qids[part]):
            z = cols[near[i]]
            q = x[s + i]
            exact = (vec[z] * q).sum(1) / (norm[z] * np.linalg.norm(q))
            rows += [(qid, ids[z[j]], float(exact[j])) for j in np.lexsort((ids[z], -exact))[:k]]
    return rows


def search(df: DataFrame, is_query, k: int = 5, probes: int = 8, cells: int = 32, id_col: str = "vec_id", vec: str = "embedding") -> DataFrame:
    """(query_id, rank, vec_id, score) of each row that is_query(id column) names; probes cells give each query a first k-th score."""
    v = valid(df, id_col, vec)
    n = v.count()
    dim = v.select(F.size("v")).first()
    share = min(1.0, SAMPLE / max(n, 1))
    sample = v.where(F.pmod(F.xxhash64("id"), F.lit(1 << 30)) < int(share * (1 << 30))).orderBy(F.xxhash64("id"), "id").limit(SAMPLE).select("v").toPandas()
    if dim is None or not len(sample):
        return df.sparkSession.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    block = max(256, BLOCK_BYTES // (8 * dim[0]))
    shared = df.sparkSession.sparkContext.broadcast(Quantiser(unit(np.stack(sample["v"].to_numpy())), cells))

    def index(parts):
        qz = shared.value
        for p in parts:
            if len(p):
                x = unit(np.stack(p["v"].to_numpy()))
                c = qz.cell(x)
                code = qz.encode(x, c)
                yield pd.DataFrame({"id": p["id"].to_numpy(), "v": p["v"].to_numpy(), "cell": c.astype("int32"), "code": [bytes(z) for z in code],
                                    "err": np.linalg.norm(x - qz.decode(code, c), axis=1), "far": np.linalg.norm(x - qz.cells[c], axis=1)})

    cand = cut(v.mapInPandas(index, "id long, v array<double>, cell int, code binary, err double, far double"))
    size = cut(cand.groupBy("cell").agg(F.ceil(F.count("*") / block).alias("nb"), F.max("far").alias("far")))  # one row per cell
    radius = {r["cell"]: r["far"] for r in size.collect()}

    def visits(parts, first: bool):
        """The nearest cells, or those of the others that may hold a score of ``least``."""
        qz, held = shared.value, np.array(sorted(radius))
        far = np.array([radius[c] for c in held])
        for p in parts:
            if not len(p):
                continue
            u, least = unit(np.stack(p["v"].to_numpy())), p["least"].to_numpy()
            c = qz.cells[held]
            rank = np.argsort(np.argsort(0.5 * (c**2).sum(1) - u @ c.T, axis=1, kind="stable"), axis=1)
            dot = u @ c.T
            gap = np.sqrt(np.maximum(1 - 2 * dot + (c**2).sum(1), 0)) - far
            bound = np.minimum(dot + far, 1 - np.maximum(gap, 0) ** 2 / 2)
            i, j = np.nonzero(rank < probes if first else (rank >= probes) & (bound >= least[:, None] - SLACK))
            yield pd.DataFrame({"id": p["id"].to_numpy()[i], "v": p["v"].to_numpy()[i], "least": least[i], "cell": held[j].astype("int32")})

    def meet(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        rows = []
        if len(a) and len(b):
            b = b.sort_values("id")
            code = np.stack([np.frombuffer(z, np.uint8) for z in b["code"]])
            rows = nearest(shared.value, b["id"].to_numpy(), scaled(np.stack(b["v"].to_numpy())), code, b["err"].to_numpy(), int(b["cell"].iloc[0]),
                           a["id"].to_numpy(), np.stack(a["v"].to_numpy()), a["least"].to_numpy(), k)
        return pd.DataFrame(rows, columns=["query_id", "vec_id", "score"])

    def found(queries: DataFrame, first: bool) -> DataFrame:
        keys = ["cell", "cb", "qb"]
        qs = cut(queries.mapInPandas(lambda it: visits(it, first), "id long, v array<double>, least double, cell int"))
        both = size.select("cell", "nb").join(qs.groupBy("cell").agg(F.ceil(F.count("*") / block).alias("nq")), "cell")
        c = (cand.join(F.broadcast(both), "cell").withColumn("cb", F.pmod(F.xxhash64("id"), F.col("nb")))
             .withColumn("qb", F.explode(F.sequence(F.lit(0).cast("long"), F.col("nq") - 1))).select(*keys, "id", "v", "code", "err"))
        q = (qs.join(F.broadcast(both), "cell").withColumn("qb", F.pmod(F.xxhash64("id"), F.col("nq")))
             .withColumn("cb", F.explode(F.sequence(F.lit(0).cast("long"), F.col("nb") - 1))).select(*keys, "id", "v", "least"))
        return cut(q.groupBy(*keys).cogroup(c.groupBy(*keys)).applyInPandas(meet, "query_id long, vec_id long, score double"))

    def best(near: DataFrame) -> DataFrame:
        rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
        return near.withColumn("rank", rank).where(F.col("rank") <= k)

    qs = v.where(is_query(F.col("id"))).withColumn("least", F.lit(float("-inf")))
    near = found(qs, True)
    known = best(near).where(F.col("rank") == k).select(F.col("query_id").alias("id"), "score")
    again = qs.join(known, "id", "left").select("id", "v", F.coalesce("score", "least").alias("least"))
    return best(near.union(found(again, False))).select("query_id", "rank", "vec_id", "score")


def op5_ivfpq_search(spark, sf_dir):
    return search(spark.read.parquet(f"{sf_dir}/embeddings.parquet"), lambda i: i % 50 == 0)
