"""Contact counts over event streams, and coreness kept up to date from a stream of edge changes."""
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..graph import HopGraph, from_edges
from ..operators import maintain, solver
from ..runtime import cut, shared_folder


def events(spark: SparkSession, d: str) -> DataFrame:
    """The event table as a stream, in the order of its files."""
    schema = spark.read.parquet(f"{d}/events.parquet").schema
    s = spark.readStream.schema(schema).option("pathGlobFilter", "events.parquet").parquet(d)
    return s.withColumn("ts", F.col("ts").cast("timestamp"))


def drained(stream: DataFrame, mode: str) -> DataFrame:
    """All that the stream gives until it has read its input; a replayed batch overwrites its own folder."""
    base = shared_folder(stream.sparkSession)
    out, check = f"{base}/out", f"{base}/check"

    def write(df: DataFrame, batch: int) -> None:
        df.write.mode("overwrite").parquet(f"{out}/batch={0 if mode == 'complete' else batch}")

    stream.writeStream.outputMode(mode).option("checkpointLocation", check).trigger(availableNow=True).foreachBatch(write).start().awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(out).select(stream.columns)


def tumbling(s: DataFrame, width: str = "1 hour") -> DataFrame:
    return s.groupBy(F.window("ts", width).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.unix_seconds("w.start").alias("at"), "user_id", "n")


def sliding(s: DataFrame, width: str = "1 day", step: str = "12 hours") -> DataFrame:
    return s.groupBy(F.window("ts", width, step).alias("w")).agg(F.count("*").alias("n")).select(F.unix_seconds("w.start").alias("at"), "n")


def sessions(s: DataFrame, gap: str = "1 hour") -> DataFrame:
    return s.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n")).select(F.unix_seconds("w.start").alias("at"), "user_id", "n")


def once(s: DataFrame, late: str = "40 days") -> DataFrame:
    """Each user and kind once, as long as its repeat is no later than the watermark."""
    return s.withWatermark("ts", late).dropDuplicates(["user_id", "event_type"]).select("user_id", "event_type")


def as_of(changes: DataFrame, coreness: DataFrame) -> DataFrame:
    """changes(v, ts), coreness(v, coreness, since): the coreness each change finds, the latest one not after it."""
    from pyspark.sql import Window

    none = F.lit(None)
    rows = coreness.select("v", F.col("since").alias("ts"), "coreness", F.lit(0).alias("kind")).union(changes.select("v", "ts", none.cast("long"), F.lit(1)))
    w = Window.partitionBy("v").orderBy("ts", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("coreness", F.last("coreness", True).over(w)).where("kind = 1").select("v", "ts", "coreness")


def keep_up(changes: DataFrame, g: HopGraph, h: int, coreness: DataFrame, base: str) -> DataFrame:
    """changes(op I/D, src, dst) as a stream: every batch is netted and applied, its result is version=batch id below base.

    A replayed batch starts again from the version before it, so it changes nothing twice. The last version is returned."""
    spark = changes.sparkSession
    at = lambda n: (spark.read.parquet(f"{base}/arcs/version={n}"), spark.read.parquet(f"{base}/coreness/version={n}"))

    def write(n: int, g: HopGraph, c: DataFrame) -> None:
        g.arcs.select("src", "dst").write.mode("overwrite").parquet(f"{base}/arcs/version={n}")
        c.select("v", "coreness").write.mode("overwrite").parquet(f"{base}/coreness/version={n}")

    write(-1, g, coreness)
    last = [-1]

    def batch(df: DataFrame, n: int) -> None:
        arcs, c = at(n - 1)
        now = HopGraph(c.select("v"), arcs)
        df = cut(df)
        g2, c2 = maintain.batch(now, h, c, df.where("op = 'I'").select("src", "dst"), df.where("op = 'D'").select("src", "dst"))
        write(n, g2, c2)
        last[0] = n

    changes.writeStream.option("checkpointLocation", f"{base}/check").trigger(availableNow=True).foreachBatch(batch).start().awaitTermination()
    return at(last[0])[1]


def stream_maintain(spark: SparkSession, d: str) -> DataFrame:
    """Page links: ten edges go and come back in a stream of three files, one of them with changes that cancel."""
    from ..plans import workloads

    g = workloads.load(spark, d, "page_link").pinned()
    base = shared_folder(spark)
    some = cut(g.edges().orderBy(F.md5(F.concat_ws("-", "src", "dst"))).limit(10))
    op = lambda x: some.select(F.lit(x).alias("op"), "src", "dst")
    for df in (op("D"), op("I"), op("D").union(op("I"))):
        df.coalesce(1).write.mode("append").parquet(f"{base}/in")
    s = spark.readStream.schema("op string, src long, dst long").option("maxFilesPerTrigger", 1).parquet(f"{base}/in")
    return keep_up(s, g, 2, cut(solver.decompose(g, 2).coreness), f"{base}/state")


QUERIES = {
    "stream_contact_tumbling": lambda s, d: drained(tumbling(events(s, d)), "complete"),
    "stream_contact_sliding": lambda s, d: drained(sliding(events(s, d)), "complete"),
    "stream_contact_session": lambda s, d: drained(sessions(events(s, d)), "complete"),
    "stream_dedup": lambda s, d: drained(once(events(s, d)), "append"),
    "stream_maintain": stream_maintain,
}
SQL = {
    "stream_contact_tumbling": "SELECT CAST(epoch(time_bucket(INTERVAL 1 HOUR, ts)) AS BIGINT) AS at, user_id, count(*) AS n FROM events GROUP BY 1, 2",
    "stream_contact_sliding": """SELECT CAST(epoch(time_bucket(INTERVAL 12 HOUR, ts)) AS BIGINT) - k * 43200 AS at, count(*) AS n FROM events, (VALUES (0), (1)) s(k) GROUP BY 1""",
    "stream_contact_session": """WITH a AS (SELECT user_id, epoch_us(ts) AS t FROM events), b AS (SELECT *, CASE WHEN t - lag(t) OVER (PARTITION BY user_id ORDER BY t) < 3600000000 THEN 0 ELSE 1 END AS new FROM a),
 c AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY t ROWS UNBOUNDED PRECEDING) AS k FROM b) SELECT CAST(floor(min(t) / 1000000) AS BIGINT) AS at, user_id, count(*) AS n FROM c GROUP BY user_id, k""",
    "stream_dedup": "SELECT DISTINCT user_id, event_type FROM events",
}
