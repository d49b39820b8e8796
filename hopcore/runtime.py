"""Lineage cuts that survive lost executors."""
import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """A fresh folder below spark.checkpoint.dir, seen by driver and executors.

    Where it is unset, a temporary folder serves sessions whose executors are on this machine; a cluster must name one."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base is None:
        named = spark.sparkContext._jsc.sc().getCheckpointDir()
        if named.isDefined():
            base = named.get()
        elif spark.sparkContext.master.startswith("local"):
            base = os.path.join(tempfile.gettempdir(), "hopcore-shared")
        else:
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}"


CLEAN = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"  # read by each query; unknown to older versions


def cut(df: DataFrame) -> DataFrame:
    """Writes a table in the shared folder and reads it: computed once, with sizes known to the planner.

    The shuffle files of the write go at its end, as nothing reads them after it."""
    path, conf = shared_folder(df.sparkSession), df.sparkSession.conf
    before = conf.get(CLEAN, None)
    conf.set(CLEAN, "true")
    try:
        df.write.parquet(path)
    finally:
        if before is None:
            conf.unset(CLEAN)
        else:
            conf.set(CLEAN, before)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._hopcore_path = path
    return out


def drop(df: DataFrame) -> None:
    """Deletes the files of a table that cut() wrote and that nothing reads any more; other frames are left alone."""
    path = getattr(df, "_hopcore_path", None)
    if path:
        jvm, spark = df.sparkSession._jvm, df.sparkSession
        p = jvm.org.apache.hadoop.fs.Path(path)
        p.getFileSystem(spark._jsparkSession.sessionState().newHadoopConf()).delete(p, True)
