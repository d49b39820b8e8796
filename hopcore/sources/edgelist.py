"""Edge lists as text: two numbers a line, white space between them, lines with # left out; also as a Python data source."""
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


def read(spark: SparkSession, path: str) -> DataFrame:
    """(src, dst) of all files below path; lines that do not start with two whole numbers give nothing."""
    m = spark.read.text(path).where("not value like '#%'")
    hit = r"^\s*(-?\d+)\s+(-?\d+)"
    return m.select(F.regexp_extract("value", hit, 1).try_cast("long").alias("src"), F.regexp_extract("value", hit, 2).try_cast("long").alias("dst")).where("src is not null and dst is not null")


def write_coreness(coreness: DataFrame, path: str) -> None:
    """Parquet by ranges of levels, so updates read only the levels up to their threshold."""
    coreness.withColumn("level", F.floor(F.log2(F.col("coreness") + 1)).cast("int")).write.mode("overwrite").partitionBy("level").parquet(path)


class PathGraph(DataSource):
    """Edges of a path of ``size`` vertices, dealt over ``parts`` partitions: a generated input of any size for trials."""

    @classmethod
    def name(cls) -> str:
        return "hop_path"

    def schema(self) -> str:
        return "src long, dst long"

    def reader(self, schema) -> DataSourceReader:
        return PathReader(int(self.options.get("size", 100)), int(self.options.get("parts", 4)))


class PathReader(DataSourceReader):
    def __init__(self, size: int, parts: int):
        self.size, self.parts = size, parts

    def partitions(self):
        return [InputPartition(k) for k in range(self.parts)]

    def read(self, partition):
        for v in range(partition.value, self.size - 1, self.parts):
            yield v, v + 1
