"""Small shared pieces."""
import ctypes
import functools
import gc

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..runtime import cut, drop  # noqa: F401

WORD = r"[^\x20\x09-\x0D]+"
GAP = r"[\x20\x09-\x0D]+"
SENT = 2_000_000  # rows of numbers at most that are sent to all tasks to pick rows of text


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def words(text: Column) -> Column:
    return F.filter(F.split(F.coalesce(text, F.lit("")), GAP), lambda w: w != "")


def unit(*cols) -> Column:
    """A repeatable number in [0, 1) from the values."""
    return F.pmod(F.xxhash64(*cols), F.lit(1 << 52)) / F.lit(float(1 << 52))


def sent(ids: DataFrame) -> DataFrame:
    """ids, to join with texts: few go to all tasks, so that the texts are not shuffled; more meet them by a shuffle. Counted first, so cut it before."""
    return F.broadcast(ids) if ids.count() <= SENT else ids.hint("merge")


def give_back() -> None:
    """Returns freed memory to the system: a Python worker otherwise keeps it while it waits for its next task."""
    import pyarrow as pa

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError, TypeError):  # not every C library has it
        pass


def lean(run):
    """run, a function from batches to batches, that gives its memory back at the end of each task."""
    @functools.wraps(run)
    def task(parts):
        yield from run(parts)
        give_back()

    return task
