"""Largest i such that at least i values of a bag are >= i; empty bag gives 0."""
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import LongType


def rank(df: DataFrame, by: str, val: str) -> DataFrame:
    rn = F.row_number().over(Window.partitionBy(by).orderBy(F.desc(val)))
    return df.select(by, F.least(F.col(val), rn).alias("x")).groupBy(by).agg(F.max("x").cast("long").alias("hidx"))


def histogram(df: DataFrame, by: str, val: str) -> DataFrame:
    """Counts per value first (map-side combined), so a hub ships one row per level, not per member. A column n counts a row so often."""
    c = df.groupBy(by, val).agg((F.sum("n") if "n" in df.columns else F.count("*")).alias("n"))
    run = F.sum("n").over(Window.partitionBy(by).orderBy(F.desc(val)))
    return c.select(by, F.least(F.col(val), run).alias("x")).groupBy(by).agg(F.max("x").cast("long").alias("hidx"))


def array_expr(col: Column) -> Column:
    down = F.reverse(F.array_sort(col))
    return F.coalesce(F.array_max(F.transform(down, lambda x, i: F.least(x.cast("long"), i + 1))), F.lit(0)).cast("long")


@F.pandas_udf(LongType())
def udaf(s: pd.Series) -> int:
    down = s.sort_values(ascending=False).to_numpy()
    return int(max((min(int(x), i + 1) for i, x in enumerate(down)), default=0))
