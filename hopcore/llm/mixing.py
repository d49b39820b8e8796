"""Pivotal dependent rounding of fractional copy counts, folded in bounded blocks up a reduction tree.

Each pair of fractional documents trades word mass until one is integral; the trade keeps the pair's
words, and the last residuals of a source are settled longest first, so it ends within half a short document of its target. Null text has size 0 and takes 0; a null
source is a source of its own, last in order; repeated ids share one decision; an empty table gives no rows.
"""
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import cut, sent, unit, words

BLOCK = 48
TOP = 16  # residual documents of a source that are settled together


def targets(per_source: DataFrame, weights=(5, 2, 1), share: float = 1.5, cap: float = 2.0, rounds: int = 64) -> DataFrame:
    """(source, source_size, target): water filling; excess over cap*size is reshared by weight.

    One row per source. The fill level solves sum(min(cap*size, level*weight)) = budget, found exactly from
    the sources ordered by cap*size/weight with cumulative sums."""
    w = F.array(*[F.lit(float(x)) for x in weights])
    order = Window.orderBy(F.col("source").isNull(), F.col("source").cast("binary"))
    s = per_source.withColumn("k", F.row_number().over(order) - 1).withColumn("w", F.element_at(w, (F.pmod("k", F.lit(len(weights))) + 1).cast("int")))
    s = s.withColumn("top", F.col("source_size") * F.lit(cap)).withColumn("r", F.col("top") / F.col("w"))
    al = Window.orderBy("r", "k").rowsBetween(Window.unboundedPreceding, -1)
    on = Window.orderBy("r", "k").rowsBetween(0, Window.unboundedFollowing)
    al_all = Window.orderBy("r", "k").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    s = (s.withColumn("budget", F.sum("source_size").over(al_all) * F.lit(share)).withColumn("below", F.coalesce(F.sum("top").over(al), F.lit(0.0)))
         .withColumn("wleft", F.sum("w").over(on)).withColumn("level", (F.col("budget") - F.col("below")) / F.col("wleft")))
    # the level is that of the first source which does not fill up
    s = s.withColumn("fill", F.min(F.when(F.col("level") <= F.col("r"), F.struct("r", "k", "level"))).over(al_all)["level"])
    return s.select("source", "source_size", F.least("top", F.coalesce(F.col("fill") * F.col("w"), F.col("top"))).alias("target"))


def _fold(units):
    """Sequential pivotal trades in one bounded array; returns (cur, done)."""
    def step(acc, u):
        a_s, a_p, b_s, b_p = acc["cur"]["s"], acc["cur"]["p"], u["s"], u["p"]
        up = F.least((1 - a_p) * a_s, b_p * b_s)
        down = F.least(a_p * a_s, (1 - b_p) * b_s)
        move = F.when(unit(acc["cur"]["id"], u["id"], F.lit("trade")) * (up + down) < down, up).otherwise(-down)
        na, nb = a_p + move / a_s, b_p - move / b_s
        eps = 1e-9
        integral = lambda p: (p < eps) | (p > 1 - eps)
        mk = lambda i, s, p: F.struct(i.alias("id"), s.alias("s"), p.alias("p"))
        fixed = lambda i, p: F.struct(i.alias("id"), F.round(p).cast("int").alias("take"))
        first = acc["cur"]["id"].isNull()
        a_done = integral(na)
        cur = F.when(first, mk(u["id"], u["s"], u["p"])).when(a_done, mk(u["id"], b_s, nb)).otherwise(mk(acc["cur"]["id"], a_s, na))
        out = F.when(first, acc["done"]).when(a_done, F.concat(acc["done"], F.array(fixed(acc["cur"]["id"], na)))).otherwise(F.concat(acc["done"], F.array(fixed(u["id"], nb))))
        return F.struct(cur.alias("cur"), out.alias("done"))

    empty = F.struct(
        F.struct(F.lit(None).cast("long").alias("id"), F.lit(None).cast("double").alias("s"), F.lit(None).cast("double").alias("p")).alias("cur"),
        F.expr("cast(array() as array<struct<id:bigint,take:int>>)").alias("done"))
    return F.aggregate(units, empty, step)


def _settle(units):
    """Longest first: a document is taken if the words still due are at least half its own; returns [(id, take)]."""
    due = F.aggregate(units, F.lit(0.0), lambda a, u: a + u["s"] * u["p"])
    start = F.struct(due.alias("due"), F.expr("cast(array() as array<struct<id:bigint,take:int>>)").alias("done"))

    def step(acc, u):
        take = F.when(acc["due"] >= u["s"] / 2, 1).otherwise(0)
        return F.struct((acc["due"] - take * u["s"]).alias("due"), F.concat(acc["done"], F.array(F.struct(u["id"].alias("id"), take.alias("take")))).alias("done"))

    return F.aggregate(F.reverse(units), start, step)["done"]


def pivotal(units: DataFrame) -> DataFrame:
    """units(grp, id, s, p) with 0<p<1 and s>0 -> (id, take 0/1). Each level shrinks rows up to BLOCK-fold.

    Blocks are kept small enough that some residuals of different lengths are left at the top; these are settled longest
    first, so that what a source is off by is about half its shortest residual document."""
    done, level = None, 0
    while True:
        units = cut(units)
        n = units.groupBy("grp").agg(F.count("*").alias("n"))
        most = n.agg(F.max("n")).first()[0] or 0
        if level and most <= BLOCK or not most:
            top = units.groupBy("grp").agg(F.sort_array(F.collect_list(F.struct("s", "id", "p"))).alias("u"))  # at most BLOCK a source
            last = top.select(F.explode(_settle(F.col("u"))).alias("d")).select("d.id", "d.take")
            return last if done is None else done.union(last)
        b = units.join(F.broadcast(n.withColumnRenamed("grp", "g")), F.col("grp").eqNullSafe(F.col("g"))).select(  # one row per source
            "grp", "id", "s", "p", F.pmod(F.xxhash64("id", F.lit(level)), F.greatest(F.ceil(F.col("n") / BLOCK), F.least(F.ceil(F.col("n") / 4), F.lit(TOP)))).alias("blk"))
        folded = cut(b.groupBy("grp", "blk").agg(F.sort_array(F.collect_list(F.struct("id", "s", "p"))).alias("u"))
                     .select("grp", _fold(F.col("u")).alias("f")))
        fixed = folded.select(F.explode("f.done").alias("d")).select("d.id", "d.take")
        done = fixed if done is None else done.union(fixed)
        rest = folded.select("grp", "f.cur.id", "f.cur.s", "f.cur.p")
        whole = (F.col("p") < 1e-9) | (F.col("p") > 1 - 1e-9)
        done = done.union(rest.where(whole).select("id", F.round("p").cast("int").alias("take")))
        units, level = rest.where(~whole), level + 1


def mix(docs: DataFrame, weights=(5, 2, 1), share: float = 1.5, cap: float = 2.0) -> DataFrame:
    """(doc_id, source, size, source_size, target, copies): copies 0, 1 or 2 of each document."""
    d = cut(docs.select("doc_id", "source", F.size(words(F.col("text"))).cast("long").alias("size")))
    t = targets(d.groupBy("source").agg(F.sum("size").alias("source_size")), weights, share, cap)
    t = cut(t).withColumnRenamed("source", "src")  # one row per source
    d = d.join(F.broadcast(t), F.col("source").eqNullSafe(F.col("src"))).drop("src")
    d = d.withColumn("rate", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(0.0))
    d = d.withColumn("whole", F.floor(F.col("rate") + 1e-12).cast("int")).withColumn("p", F.col("rate") - F.col("whole"))
    frac = d.where("p > 1e-9 and size > 0").groupBy("doc_id").agg(F.first("source").alias("grp"), F.max("size").cast("double").alias("s"), F.max("p").alias("p"))
    taken = pivotal(frac.select("grp", F.col("doc_id").alias("id"), "s", "p")).groupBy("id").agg(F.max("take").alias("take"))
    return d.join(taken.withColumnRenamed("id", "doc_id"), "doc_id", "left").select(
        "doc_id", "source", "size", "source_size", "target", (F.col("whole") + F.coalesce("take", F.lit(0))).alias("copies"))


def stage_mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows of documents, each as often as the mix takes it."""
    copies = cut(mix(docs).groupBy("doc_id").agg(F.max("copies").alias("__hopcore_n")).where("__hopcore_n > 0"))
    out = docs.join(sent(copies), "doc_id").withColumn("__hopcore_copy", F.explode(F.sequence(F.lit(1), F.col("__hopcore_n"))))
    return out.select(docs.columns)


def op9_pivotal_mixing(spark, sf_dir):
    from .common import documents
    return mix(documents(spark, sf_dir)).select(
        "doc_id", "size", F.col("source_size").cast("long").alias("source_size"), F.col("target").cast("double").alias("target"),
        (F.col("size") * F.col("copies")).cast("long").alias("taken"))
