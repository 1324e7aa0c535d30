"""Row types shared by every search method."""

from __future__ import annotations

from pyspark.sql import types as T

CORPUS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("seq", T.StringType())])
PATTERNS = T.StructType([T.StructField("pattern_id", T.LongType()), T.StructField("x", T.StringType())])
#: 1-based inclusive start and end.
HITS = T.StructType([T.StructField(c, T.LongType()) for c in ("doc_id", "pattern_id", "start", "end", "distance")])
ENDS = T.StructType([T.StructField(c, T.LongType()) for c in ("doc_id", "pattern_id", "end", "distance")])
STATS = T.StructType([T.StructField(c, T.LongType()) for c in ("shard_id", "pattern_id", "level", "nodes", "columns", "cells", "steps", "hits", "cut_empty", "cut_high", "cut_similar", "to_suffix")])
NODES = T.StructType(
    [
        T.StructField("node", T.LongType()), T.StructField("parent", T.LongType()), T.StructField("path", T.StringType()), T.StructField("symbol", T.StringType()), T.StructField("low_rank", T.LongType()),
        T.StructField("high_rank", T.LongType()), T.StructField("d", T.ArrayType(T.LongType())), T.StructField("fate", T.StringType()),
    ]
)

OUTPUTS = ("minimal", "ends", "pairs", "best")


def check_corpus(df):
    """``df`` cut down to doc_id and seq; wrong names or types are an error."""
    found = dict(df.dtypes)
    if found.get("seq") != "string" or found.get("doc_id") not in ("bigint", "int"):
        raise ValueError(f"a corpus has doc_id bigint and seq string, not {found}")
    from pyspark.sql import functions as F

    return df.select(F.col("doc_id").cast("bigint").alias("doc_id"), "seq")


def check_output(output: str, allowed=OUTPUTS) -> str:
    if output not in allowed:
        raise ValueError(f"output {output!r} is not one of {allowed}")
    return output
