"""Helpers shared by the training-data operators."""

from __future__ import annotations

from functools import wraps

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from kdiff.functions.session import bounded_batches, shared_folder

#: White space that separates words in every word-based operator here.
WORD = r"[^\x20\x09-\x0D]+"

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the test tables, read by Spark alone so that any file system works."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share; a local one is set only where none is configured and there is one process."""
    return shared_folder(spark)


def lean(task):
    """``task``, a generator function of a Python worker, that gives freed memory back to the system.

    Large arrays get pages of their own, and what is cached goes when the task ends: an idle worker
    beside a busy one then holds little. Where the C library has no such calls, nothing changes.
    """

    @wraps(task)
    def run(*args):
        import ctypes

        import pyarrow as pa

        libc = ctypes.CDLL(None)
        if hasattr(libc, "mallopt"):
            libc.mallopt(-3, 1 << 20)  # M_MMAP_THRESHOLD
        try:
            yield from task(*args)
        finally:
            pa.default_memory_pool().release_unused()
            if hasattr(libc, "malloc_trim"):
                libc.malloc_trim(0)

    return run


def cut(df: DataFrame, eager: bool = True) -> DataFrame:
    """``df`` with its lineage cut by a checkpoint in the shared folder; survives lost executors."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager)


def whole_text(df: DataFrame, *keep: str) -> DataFrame:
    """Only ``keep`` and ``text``, null texts as empty ones; drops clashing extra columns early."""
    bounded_batches(df.sparkSession)
    return df.select(*keep, F.coalesce(F.col("text"), F.lit("")).alias("text"))


def n_words(text: Column) -> Column:
    """Number of words of ``WORD`` in a text that is not null, without a list of them.

    White space becomes the space, each run of it one mark, and what is counted is the marks before
    words; every step is a replacement of bytes, so a long text costs no objects of its own.
    """
    mark = "\x1f"  # a word's character elsewhere: taken out first, where only counts matter
    s = F.replace(text, F.lit(mark), F.lit("x"))
    for c in "\t\n\x0b\x0c\r":
        s = F.replace(s, F.lit(c), F.lit(" "))
    s = F.replace(F.concat(F.lit(" "), s), F.lit(" "), F.lit(" " + mark))
    s = F.replace(s, F.lit(mark + " "), F.lit(""))
    return F.octet_length(s) - F.octet_length(F.replace(s, F.lit(mark), F.lit(""))) - F.when(s.endswith(mark), 1).otherwise(0)


def shuffle_width(spark: SparkSession, at_least: int = 1) -> int:
    """The session's number of shuffle partitions, ``at_least`` as a floor."""
    return max(at_least, int(spark.conf.get("spark.sql.shuffle.partitions")))
