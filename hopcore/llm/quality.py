"""Hashed n-gram log-likelihood ratio of trusted against raw text, after base rules.

Null or empty text has no words and fails the base rules; repeated rows are each judged; a null id is never trusted;
an empty table gives no rows; other columns are ignored. Counts cover all documents; the weight table has BUCKETS entries whatever the
input. Verdicts are a fixed threshold: mean minus SPREAD standard deviations of the trusted documents' own
length-normalised scores (all pass where none is trusted).
"""
from functools import reduce
from operator import or_

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import GAP, cut

BUCKETS = 8192
SPREAD = 3.0
BROADCAST_IDS = 4_000_000  # trusted ids sent to all executors at most (32 MB of longs); beyond, a join by shuffle
SPACES, SYMBOLS = " \t\n\x0b\f\r", "#*$%&|<>"
PLACES = 20  # bits of a window's place beside its hash; longer texts are sorted as text


def split_words(text):
    """Words of a text without nulls."""
    bare = F.btrim(text, F.lit(SPACES))
    return F.when(bare == "", F.array().cast("array<string>")).otherwise(F.split(bare, GAP))


def _covered(at):
    """Words in the 3-word windows at these sorted places."""
    gaps = F.zip_with(F.slice(at, 2, F.greatest(F.size(at), F.lit(1))), F.slice(at, 1, F.greatest(F.size(at) - 1, F.lit(0))), lambda b, a: F.least(b - a, F.lit(3)))
    return F.when(F.size(at) > 0, F.aggregate(gaps, F.lit(3), lambda s, x: s + x)).otherwise(0)


def _window(w, i):
    return F.concat_ws(" ", F.get(w, i), F.get(w, i + 1), F.get(w, i + 2))


def hashes(text):
    """Hashes of the lower-cased words of a text without nulls."""
    return F.transform(split_words(F.lower(text)), lambda x: F.xxhash64(x))


def bucket(h):
    return h.bitwiseAND(F.lit(BUCKETS - 1).cast("long")).cast("int")


def pairs(col: str, f):
    """f of each two neighbours of an array."""
    n = F.size(col)
    return F.zip_with(F.slice(col, 1, F.greatest(n - 1, F.lit(0))), F.slice(col, 2, F.greatest(n, F.lit(1))), f)


def base(docs: DataFrame, weights: DataFrame | None = None) -> DataFrame:
    """(doc_id, the base columns, score, any column ``good``); weights(lw) is one row, without it the score is null."""
    also, text = [c for c in docs.columns if c == "good"], F.coalesce("text", F.lit(""))
    d = docs.select("doc_id", *also, text.alias("text")).withColumn("h", hashes(F.col("text"))).withColumn(
        "lines", F.filter(F.split("text", "\n"), lambda x: F.regexp_like(x, F.lit(r"[^\x20\x09-\x0D]"))))
    n, mask = F.size("h"), F.lit((1 << PLACES) - 1).cast("long")
    some = reduce(or_, [F.contains("text", F.lit(c)) for c in SYMBOLS])
    d = d.select("doc_id", *also, "text", "h", pairs("h", lambda a, b: F.xxhash64(a, b)).alias("p"), n.cast("long").alias("n_words"),
                 F.length(F.translate("text", SPACES, "")).cast("long").alias("word_chars"),
                 F.when(some, F.regexp_count("text", F.lit(f"[{SYMBOLS}]"))).otherwise(0).cast("long").alias("n_symbols"),
                 (F.size("lines") - F.size(F.array_distinct("lines"))).cast("long").alias("n_dup_lines"))
    add = lambda s, x: s + F.get("lw", bucket(x))
    total = (F.aggregate("h", F.lit(0.0), add) + F.aggregate("p", F.lit(0.0), add)) / (n + F.size("p"))
    d = d.withColumn("score", F.lit(None).cast("double")) if weights is None else d.join(F.broadcast(weights)).withColumn("score", F.when(n > 0, total)).drop("lw")
    n = F.col("n_words").cast("int")
    d = d.withColumn("hash", pairs("p", lambda a, b: F.shiftright(F.xxhash64(a, b), PLACES))).drop("h", "p")
    # most texts repeat no window: their hashes are all different
    again = F.size(F.array_distinct("hash")) < F.size("hash")
    d = d.withColumn("w", F.when(again, split_words(F.col("text")))).drop("text")
    d = d.withColumn("keys", F.when(F.col("w").isNotNull() & (n < mask), F.sort_array(F.transform("hash", lambda h, i: F.shiftleft(h, PLACES).bitwiseOR(i.cast("long")))))).drop("hash")
    same = lambda x, y: F.coalesce(F.shiftright(x, PLACES) == F.shiftright(y, PLACES), F.lit(False))
    d = d.withColumn("twice", F.filter("keys", lambda x, i: same(x, F.get("keys", i - 1)) | same(x, F.get("keys", i + 1))))
    place = lambda x: x.bitwiseAND(mask).cast("int")
    # equal hashes of different windows (also of other case), or a text beyond PLACES: compare the windows themselves
    clash = F.exists(F.transform("twice", lambda x, i: F.struct(x.alias("x"), F.get("twice", i + 1).alias("y"))),
                     lambda p: same(p["x"], p["y"]) & (_window("w", place(p["x"])) != _window("w", place(p["y"]))))
    d = d.withColumn("plain", F.col("w").isNotNull() & (F.col("keys").isNull() | F.coalesce(clash, F.lit(False))))
    win = F.array_sort(F.transform(F.sequence(F.lit(0), F.greatest(n - 3, F.lit(0))), lambda i: F.struct(_window("w", i).alias("t"), i.alias("i"))))
    d = d.withColumn("win", F.when(F.col("plain"), win))
    m = F.size("win")
    alike = lambda j, k: F.coalesce(F.get("win", j)["t"] == F.get("win", k)["t"], F.lit(False))
    hits = F.filter(F.sequence(F.lit(0), F.greatest(m - 1, F.lit(0))), lambda j: alike(j, j - 1) | alike(j, j + 1))
    slow, fast = F.array_sort(F.transform(hits, lambda j: F.get("win", j)["i"])), F.sort_array(F.transform("twice", place))
    d = d.withColumn("at", F.when(F.col("plain"), slow).when(F.size("twice") > 0, fast).otherwise(F.array().cast("array<int>")))
    return d.select("doc_id", *also, "score", "n_words", "word_chars", "n_symbols", "n_dup_lines", _covered(F.col("at")).cast("long").alias("n_repeat_words")).withColumn(
        "base_failed", (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))


def marked(docs: DataFrame, trusted: DataFrame) -> DataFrame:
    """docs with ``good``; ids up to a checked number are broadcast, more meet the documents by a shuffle."""
    t = trusted.where("doc_id is not null").select("doc_id").distinct().withColumn("good", F.lit(True))
    t = cut(t)
    t = F.broadcast(t) if t.count() <= BROADCAST_IDS else t.hint("merge")
    return docs.join(t, "doc_id", "left").withColumn("good", F.coalesce("good", F.lit(False)))


def judge(docs: DataFrame, trusted: DataFrame) -> DataFrame:
    """docs, trusted(doc_id) -> base columns, score, kept. The text is read twice: once for counts, once for verdicts."""
    own = marked(docs.select("doc_id", "text"), trusted)
    w = split_words(F.lower(F.coalesce("text", F.lit(""))))
    g = own.select("good", w.alias("w")).select("good", F.explode(F.arrays_zip(F.col("w").alias("a"), F.slice("w", 2, F.greatest(F.size("w"), F.lit(1))).alias("b"))).alias("x"))
    g = g.select("good", F.xxhash64("x.a").alias("a"), F.when(F.col("x.b").isNotNull(), F.xxhash64("x.b")).alias("b"))
    g = g.select("good", F.explode(F.array(bucket(F.col("a")), F.when(F.col("b").isNotNull(), bucket(F.xxhash64("a", "b"))))).alias("b")).where("b is not null")
    counts = g.groupBy("b").agg(F.count("*").alias("raw"), F.count_if("good").alias("tgt"))
    c = docs.sparkSession.range(BUCKETS).select(F.col("id").cast("int").alias("b")).join(counts, "b", "left").fillna(0)
    tot = c.agg(F.sum("raw").alias("nr"), F.sum("tgt").alias("nt"))
    lw = F.log((F.col("tgt") + 0.5) / (F.col("nt") + 0.5 * BUCKETS)) - F.log((F.col("raw") + 0.5) / (F.col("nr") + 0.5 * BUCKETS))
    table = c.join(F.broadcast(tot)).select("b", lw.alias("x")).agg(F.transform(F.array_sort(F.collect_list(F.struct("b", "x"))), lambda s: s["x"]).alias("lw"))
    table = cut(table)  # one row of BUCKETS doubles
    scored = cut(base(own, table))
    lim = scored.where("good and not base_failed").agg((F.avg("score") - SPREAD * F.stddev_pop("score")).alias("limit"))
    return scored.join(F.broadcast(lim)).withColumn("kept", ~F.col("base_failed") & (F.col("score") >= F.coalesce("limit", F.lit(float("-inf")))))


def op6_llr_quality(spark, sf_dir):
    from .common import documents
    good = spark.read.parquet(f"{sf_dir}/labels.parquet").where("quality = 1")
    return judge(documents(spark, sf_dir), good).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", F.coalesce("kept", F.lit(False)).alias("kept"), "score")
