"""Functions for SQL: the h-index as an aggregate and as a table function, and coreness of a table of edges."""
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from .graph import from_edges
from .operators import hindex, local, solver


@udtf(returnType="grp bigint, hidx bigint")
class HIndex:
    """One row per partition (grp, x): TABLE(...) PARTITION BY grp."""

    def __init__(self):
        self.grp, self.count = None, {}

    def eval(self, row):
        self.grp = row["grp"]
        if row["x"] is not None:
            self.count[row["x"]] = self.count.get(row["x"], 0) + 1

    def terminate(self):
        if self.grp is not None:
            yield self.grp, local.h_index([x for x, n in self.count.items() for _ in range(n)])


def register(spark: SparkSession) -> None:
    spark.udtf.register("hop_h_index", HIndex)
    spark.udf.register("hop_h_index_agg", hindex.udaf)


def hop_core(spark: SparkSession, table: str, h: int, method: str = "full") -> DataFrame:
    """(v, coreness) of the edges (src, dst) in a table or view."""
    return solver.decompose(from_edges(spark.table(table)), h, method).coreness
