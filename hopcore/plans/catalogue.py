"""Relational operators that users of the methods need around them, each with its SQL."""
import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType

from ..operators import solver
from ..sources import edgelist
from . import oracles as O  # noqa: E741
from . import workloads as W


def _t(name):
    return lambda s, d: s.read.parquet(f"{d}/{name}.parquet")


orders, items, cust, part, nation, ev, docs = (_t(x) for x in ("orders", "lineitem", "customer", "part", "nation", "events", "documents"))


@F.pandas_udf(DoubleType())
def half(x: pd.Series) -> pd.Series:
    return x / 2


def edge_text(s, d):
    """Writes the edges as commented text and reads them by the edge list source."""
    from ..runtime import shared_folder

    base = shared_folder(s)
    e = W.load(s, d, "user_contact").edges()
    e.select(F.concat_ws("\t", "src", "dst").alias("value")).union(s.createDataFrame([("# a comment",)], "value string")).write.text(base)
    return edgelist.read(s, base)


def sql_surface(s, d):
    from ..sqlapi import register

    register(s)
    W.load(s, d, "page_link").edges().createOrReplaceTempView("hop_edges")
    from ..sqlapi import hop_core

    hop_core(s, "hop_edges", 2).createOrReplaceTempView("hop_coreness")
    return s.sql("SELECT coreness, count(*) AS n FROM hop_coreness GROUP BY coreness")


def udtf(s, d):
    from ..sqlapi import register

    register(s)
    items(s, d).select("l_partkey", F.col("l_quantity").cast("long").alias("x")).createOrReplaceTempView("hop_bag")
    return s.sql("SELECT grp AS l_partkey, hidx FROM hop_h_index(TABLE(SELECT l_partkey AS grp, x FROM hop_bag) PARTITION BY grp)")


DF = {
    "q_proj": lambda s, d: part(s, d).select((F.col("p_partkey") * 2 + 1).alias("v"), "p_brand"),
    "q_filter": lambda s, d: orders(s, d).where("o_orderdate >= timestamp'1995-01-01' and o_orderdate < timestamp'1996-01-01'").select("o_orderkey"),
    "q_join_bcast": lambda s, d: cust(s, d).join(F.broadcast(nation(s, d)), F.expr("c_nationkey = n_nationkey")).groupBy("n_name").agg(F.count("*").alias("n")),
    "q_join_merge": lambda s, d: orders(s, d).hint("merge").join(cust(s, d), F.expr("o_custkey = c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n")),
    "q_semi": lambda s, d: cust(s, d).join(orders(s, d), F.expr("o_custkey = c_custkey"), "left_semi").select("c_custkey"),
    "q_anti": lambda s, d: cust(s, d).join(orders(s, d), F.expr("o_custkey = c_custkey"), "left_anti").select("c_custkey"),
    "q_isolated": lambda s, d: part(s, d).select(F.col("p_partkey").alias("v")).join(solver.decompose(W.load(s, d, "co_part"), 2).coreness, "v", "left").select("v", F.coalesce("coreness", F.lit(0)).alias("coreness")),
    "q_agg": lambda s, d: items(s, d).groupBy("l_returnflag").agg(F.count("*").alias("n"), F.countDistinct("l_partkey").alias("parts"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), F.count_if(F.col("l_quantity") > 25).alias("many")),
    "q_agg_by": lambda s, d: orders(s, d).groupBy("o_orderpriority").agg(F.max_by("o_orderkey", F.struct("o_totalprice", "o_orderkey")).alias("top")),
    "q_agg_set": lambda s, d: items(s, d).groupBy("l_suppkey").agg(F.size(F.collect_set("l_partkey")).cast("long").alias("parts"), F.size(F.collect_list("l_partkey")).cast("long").alias("n")),
    "q_rollup": lambda s, d: docs(s, d).rollup("lang", "source").agg(F.grouping_id().cast("long").alias("gid"), F.count("*").alias("n")),
    "q_cube": lambda s, d: cust(s, d).cube("c_mktsegment", "c_nationkey").agg(F.count("*").alias("n")).select("c_mktsegment", F.col("c_nationkey").cast("long").alias("nation"), "n"),
    "q_win_rank": lambda s, d: orders(s, d).select("o_orderkey", *[f().over(Window.partitionBy("o_custkey").orderBy("o_totalprice")).cast("long").alias(n) for f, n in ((F.rank, "r"), (F.dense_rank, "dr"))]),
    "q_win_frame": lambda s, d: orders(s, d).select("o_orderkey", F.count("*").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(-2, 0)).alias("n"),
                                                  F.first("o_orderkey").over(Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")).alias("first")),
    "q_win_ntile": lambda s, d: cust(s, d).select("c_custkey", F.ntile(4).over(Window.partitionBy("c_nationkey").orderBy("c_acctbal", "c_custkey")).cast("long").alias("q")),
    "q_topk": lambda s, d: orders(s, d).orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey"),
    "q_topk_group": lambda s, d: orders(s, d).withColumn("r", F.row_number().over(Window.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("r <= 3").select("o_orderpriority", "o_orderkey", F.col("r").cast("long").alias("r")),
    "q_setops": lambda s, d: items(s, d).select("l_partkey").exceptAll(part(s, d).select("p_partkey")).groupBy("l_partkey").agg(F.count("*").alias("n")),
    "q_intersect": lambda s, d: W.load(s, d, "co_part").edges().intersect(W.load(s, d, "supp_part").edges()),
    "q_str": lambda s, d: part(s, d).select("p_partkey", F.length("p_name").cast("long").alias("n"), F.md5("p_name").alias("m"), F.concat_ws("-", "p_brand", "p_type").alias("c")),
    "q_date": lambda s, d: orders(s, d).groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("m")).agg(F.count("*").alias("n")),
    "q_math": lambda s, d: orders(s, d).select("o_orderkey", F.pmod("o_orderkey", F.lit(7)).alias("m"), F.greatest("o_orderkey", "o_custkey").alias("g"), F.floor(F.col("o_totalprice") / 1000).alias("f")),
    "q_array": lambda s, d: docs(s, d).select("doc_id", F.size(F.filter(F.split("text", " "), lambda w: F.length(w) > 3)).cast("long").alias("n")),
    "q_json": lambda s, d: ev(s, d).groupBy(F.get_json_object("props", "$.k").alias("k")).agg(F.count("*").alias("n")),
    "q_pivot": lambda s, d: ev(s, d).groupBy("user_id").pivot("event_type", ["click", "view"]).agg(F.count("event_id")).select("user_id", F.coalesce("click", F.lit(0)).alias("click"), F.coalesce("view", F.lit(0)).alias("view")),
    "q_sample": lambda s, d: W.fraction(W.load(s, d, "order_part"), 20).vertices,
    "q_types": lambda s, d: items(s, d).groupBy("l_returnflag").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("double").alias("s")),
    "q_range": lambda s, d: W.contact_within(s, d, 30).select("src", "dst"),
    "q_udf": lambda s, d: part(s, d).select("p_partkey", half("p_retailprice").alias("x")),
    "q_udtf": udtf,
    "q_sql": sql_surface,
    "q_source_edgelist": edge_text,
    "q_approx": lambda s, d: items(s, d).agg(F.approx_count_distinct("l_partkey").alias("parts"), F.percentile_approx("l_quantity", 0.5).alias("median")),
}
QUERIES = DF
SQL = {
    "q_proj": "SELECT p_partkey * 2 + 1 AS v, p_brand FROM part",
    "q_filter": "SELECT o_orderkey FROM orders WHERE o_orderdate >= TIMESTAMP '1995-01-01' AND o_orderdate < TIMESTAMP '1996-01-01'",
    "q_join_bcast": "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1",
    "q_join_merge": "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1",
    "q_semi": "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders)",
    "q_anti": "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)",
    "q_isolated": O.coreness("co_part", 2, vertices="SELECT p_partkey AS v FROM part"),
    "q_agg": "SELECT l_returnflag, count(*) AS n, count(DISTINCT l_partkey) AS parts, min(l_quantity) AS lo, max(l_quantity) AS hi, count(*) FILTER (l_quantity > 25) AS many FROM lineitem GROUP BY 1",
    "q_agg_by": "SELECT o_orderpriority, arg_max(o_orderkey, (o_totalprice, o_orderkey)) AS top FROM orders GROUP BY 1",
    "q_agg_set": "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts, count(l_partkey) AS n FROM lineitem GROUP BY 1",
    "q_rollup": "SELECT lang, source, grouping_id(lang, source) AS gid, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)",
    "q_cube": "SELECT c_mktsegment, CAST(c_nationkey AS BIGINT) AS nation, count(*) AS n FROM customer GROUP BY CUBE (c_mktsegment, c_nationkey)",
    "q_win_rank": "SELECT o_orderkey, rank() OVER w AS r, dense_rank() OVER w AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice)",
    "q_win_frame": """SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS n,
 first_value(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS first FROM orders""",
    "q_win_ntile": "SELECT c_custkey, ntile(4) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal, c_custkey) AS q FROM customer",
    "q_topk": "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20",
    "q_topk_group": "SELECT o_orderpriority, o_orderkey, r FROM (SELECT *, row_number() OVER (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3",
    "q_setops": "SELECT l_partkey, count(*) AS n FROM (SELECT l_partkey FROM lineitem EXCEPT ALL SELECT p_partkey FROM part) GROUP BY 1",
    "q_intersect": f"SELECT src, dst FROM ({W.EDGE_SQL['co_part']}) INTERSECT SELECT src, dst FROM ({W.EDGE_SQL['supp_part']})",
    "q_str": "SELECT p_partkey, length(p_name) AS n, md5(p_name) AS m, concat_ws('-', p_brand, p_type) AS c FROM part",
    "q_date": "SELECT strftime(date_trunc('month', o_orderdate), '%Y-%m') AS m, count(*) AS n FROM orders GROUP BY 1",
    "q_math": "SELECT o_orderkey, o_orderkey % 7 AS m, greatest(o_orderkey, o_custkey) AS g, CAST(floor(o_totalprice / 1000) AS BIGINT) AS f FROM orders",
    "q_array": "SELECT doc_id, len(list_filter(string_split(text, ' '), lambda w: length(w) > 3)) AS n FROM documents",
    "q_json": "SELECT json_extract_string(props, '$.k') AS k, count(*) AS n FROM events GROUP BY 1",
    "q_pivot": "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY 1",
    "q_sample": f"WITH e AS ({W.EDGE_SQL['order_part']}) SELECT v FROM (SELECT src AS v FROM e UNION SELECT dst FROM e) WHERE CAST('0x' || substr(md5(CAST(v AS VARCHAR)), 1, 8) AS BIGINT) % 100 < 20",
    "q_types": "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18,2))) AS DOUBLE) AS s FROM lineitem GROUP BY 1",
    "q_range": W.EDGE_SQL["contact_within"].replace("60000000", "30000000"),
    "q_udf": "SELECT p_partkey, p_retailprice / 2 AS x FROM part",
    "q_udtf": """SELECT l_partkey, CAST(max(least(x, rn)) AS BIGINT) AS hidx FROM (SELECT l_partkey, CAST(l_quantity AS BIGINT) AS x,
 row_number() OVER (PARTITION BY l_partkey ORDER BY l_quantity DESC) AS rn FROM lineitem) GROUP BY l_partkey""",
    "q_sql": O.coreness("page_link", 2, out="SELECT coreness, count(*) AS n FROM allcore GROUP BY coreness"),
    "q_source_edgelist": W.EDGE_SQL["user_contact"],
}
