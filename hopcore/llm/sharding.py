"""K-d tree sharding: nodes are cut at weighted medians along their widest metadata dimension.

Null text counts as no bytes; equal coordinates are spread by a hash of the id and text, so ties
and repeated rows split evenly; an empty table gives no rows. Only cuts (at most one per
shard) and per-node totals come to the driver, never rows.
"""
import math

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, unit

BINS = 4096
DIMS = 4


def coordinates(docs: DataFrame) -> DataFrame:
    """doc_id, size, text_crc32 and four coordinates in [0, 1): byte size, source, language, id."""
    raw = docs.select("doc_id", (F.coalesce(F.octet_length("text"), F.lit(0)) + 16).cast("long").alias("size"),
                      F.crc32(F.coalesce("text", F.lit("")).cast("binary")).alias("text_crc32"), "source", "lang")
    tie = unit("doc_id", "text_crc32")
    part = lambda c: F.floor(F.crc32(F.coalesce(c, F.lit("")).cast("binary")) / 2**32 * 1000) / 1000 + tie * 1e-3
    return raw.select("doc_id", "size", "text_crc32", F.array(
        (F.floor(F.log2(F.col("size")) * 100) + tie) / 6400, part("source"), part("lang"), tie).alias("c"))


def _chosen(nodes: dict, key, field: int):
    pairs = [F.lit(x) for n, v in nodes.items() for x in (n, v[field])]
    return F.element_at(F.create_map(*pairs), key)


def kd_leaves(rows: DataFrame, n_shards: int) -> DataFrame:
    """Adds ``shard`` in 0..n_shards-1. rows: size and c, read once per pass."""
    if n_shards > 4096:
        raise ValueError("cuts are kept as literals; shard in two tiers beyond 4096 leaves")
    node = F.lit(0).cast("long")
    width = {0: n_shards}  # node -> leaves below it
    first = {0: 0}
    state = rows.withColumn("node", node)
    while max(width.values()) > 1:
        live = [n for n, w in width.items() if w > 1]
        spans = state.where(F.col("node").isin(live)).groupBy("node").agg(
            F.sum("size").alias("total"), *[F.min(F.col("c")[d]).alias(f"lo{d}") for d in range(DIMS)],
            *[F.max(F.col("c")[d]).alias(f"hi{d}") for d in range(DIMS)]).collect()
        box, cuts = {}, {}
        for r in spans:
            d = max(range(DIMS), key=lambda d: r[f"hi{d}"] - r[f"lo{d}"])
            box[r["node"]] = (d, r[f"lo{d}"], max(r[f"hi{d}"] - r[f"lo{d}"], 1e-12), float(r["total"]) * (width[r["node"]] // 2) / width[r["node"]], 0.0)
        for _ in range(2):
            if not box:
                break
            key = F.col("node")
            x = F.element_at("c", _chosen(box, key, 0) + 1)
            bin_ = F.floor((x - _chosen(box, key, 1)) / _chosen(box, key, 2) * BINS)
            # values outside the current bin interval are already counted on its left
            hist = (state.where(key.isin(list(box))).withColumn("bin", bin_).where((F.col("bin") >= 0) & (F.col("bin") <= BINS))
                    .groupBy("node", "bin").agg(F.sum("size").alias("b")))
            run = hist.withColumn("cum", F.sum("b").over(Window.partitionBy("node").orderBy("bin")))
            at = run.where(F.col("cum") + _chosen(box, key, 4) >= _chosen(box, key, 3)).groupBy("node").agg(
                F.min_by(F.struct("bin", (F.col("cum") - F.col("b")).alias("left"), "cum"), "bin").alias("m")).collect()
            for r in at:
                d, lo, w, goal, done = box[r["node"]]
                before = goal - done - r["m"]["left"] < done + r["m"]["cum"] - goal  # the nearer side of the bin that holds the median
                cuts[r["node"]] = (d, lo + w * (r["m"]["bin"] + (not before)) / BINS)
                box[r["node"]] = (d, lo + w * r["m"]["bin"] / BINS, w / BINS, goal, done + r["m"]["left"])
        nxt, nfirst = {}, {}
        for n, w in width.items():
            left = w // 2 if w > 1 else 1
            nxt[2 * n], nfirst[2 * n] = left, first[n]
            if w > 1:
                nxt[2 * n + 1], nfirst[2 * n + 1] = w - left, first[n] + left
        if cuts:
            right = F.coalesce((F.element_at("c", _chosen(cuts, F.col("node"), 0) + 1) >= _chosen(cuts, F.col("node"), 1)).cast("long"), F.lit(0))
        else:
            right = F.lit(0)
        state = cut(state.withColumn("node", F.col("node") * 2 + right))  # else each level would inline the ones above
        width, first = nxt, nfirst
    return state.withColumn("shard", _chosen({n: (s,) for n, s in first.items()}, F.col("node"), 0).cast("int"))


def slots(rows: DataFrame, blocks: int = 64) -> DataFrame:
    """Gapless ``slot`` in each shard: offsets of hash blocks, then a rank inside each block."""
    r = rows.withColumn("blk", F.pmod(F.xxhash64("doc_id", "text_crc32"), F.lit(blocks)))
    n = r.groupBy("shard", "blk").agg(F.count("*").alias("n"))
    off = n.withColumn("off", F.sum("n").over(Window.partitionBy("shard").orderBy("blk")) - F.col("n")).drop("n")
    rank = F.row_number().over(Window.partitionBy("shard", "blk").orderBy("doc_id")) - 1
    return r.withColumn("rank", rank).join(F.broadcast(off), ["shard", "blk"]).withColumn("slot", (F.col("off") + F.col("rank")).cast("long"))


def shard(docs: DataFrame, n_shards: int | None = None, target_bytes: int | None = None) -> DataFrame:
    """Splits until leaves reach target_bytes (or into n_shards leaves of near equal bytes)."""
    rows = cut(coordinates(docs))
    if n_shards is None:
        n_shards = max(1, math.ceil((rows.agg(F.sum("size")).first()[0] or 0) / target_bytes))
    return slots(kd_leaves(rows, n_shards))


def op1_kd_shards(spark, sf_dir):
    from .common import documents
    return shard(documents(spark, sf_dir), 40).select(
        "doc_id", "size", "text_crc32", F.lit("bytes").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
