"""Functions for SQL: a bounded distance, a best-hit aggregate, and a table function that searches a text."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

_EDITS = T.ArrayType(T.StructType([T.StructField("op", T.StringType()), T.StructField("p", T.IntegerType()), T.StructField("t", T.IntegerType())]))
_HITS = T.StructType([T.StructField(c, T.LongType()) for c in ("start", "end", "distance")])


def within(a: Column, b: Column, k: int) -> Column:
    """The two strings are within ``k`` edits; lengths are compared first, which is cheap."""
    return (F.abs(F.length(a) - F.length(b)) <= k) & (F.levenshtein(a, b, k) >= 0)


def weighted_distance(a: Column, b: Column, sub: float = 1.0, ins: float = 1.0, dele: float = 1.0) -> Column:
    """Weighted edit distance as an expression, a row of the matrix a step."""
    first = F.transform(F.sequence(F.lit(0), F.length(b)), lambda j: j * F.lit(float(ins)))

    def row(acc, i):
        def entry(new, j):
            across = F.get(acc, j - 1) + F.when(F.substring(a, i, F.lit(1)) == F.substring(b, j, F.lit(1)), 0.0).otherwise(float(sub))
            return F.concat(new, F.array(F.least(across, F.get(acc, j) + float(dele), F.get(new, j - 1) + float(ins))))

        return F.when(F.length(b) > 0, F.aggregate(F.sequence(F.lit(1), F.greatest(F.length(b), F.lit(1))), F.array(F.get(acc, F.lit(0)) + float(dele)), entry)).otherwise(F.array(F.get(acc, F.lit(0)) + float(dele)))

    last = F.when(F.length(a) > 0, F.aggregate(F.sequence(F.lit(1), F.greatest(F.length(a), F.lit(1))), first, row)).otherwise(first)
    return F.element_at(last, -1)


@F.pandas_udf(T.IntegerType())
def kdiff_distance(a: pd.Series, b: pd.Series, k: pd.Series) -> pd.Series:
    """Distance within k, in a band of 2k + 1 entries a row; -1 beyond it, null for null."""

    def one(x, y, bound):
        if x is None or y is None or bound is None or bound != bound:
            return None
        bound = int(bound)
        if abs(len(x) - len(y)) > bound:
            return -1
        far = bound + 1
        row = {j: j for j in range(min(len(y), bound) + 1)}
        for i, c in enumerate(x, 1):
            new = {}
            for j in range(max(0, i - bound), min(len(y), i + bound) + 1):
                best = i if j == 0 else min(row.get(j - 1, far) + (c != y[j - 1]), new.get(j - 1, far) + 1)
                new[j] = min(best, row.get(j, far) + 1, far)
            row = new
        found = row.get(len(y), far)
        return found if found <= bound else -1

    return pd.Series([one(*r) for r in zip(a, b, k, strict=True)], dtype="Int32")


@F.pandas_udf(_EDITS)
def kdiff_align(a: pd.Series, b: pd.Series) -> pd.Series:
    """A cheapest list of edits from one string to the other, with 1-based places in both."""
    from kdiff.operators.kernels import align

    return pd.Series([None if x is None or y is None else [{"op": o, "p": i, "t": j} for o, i, j in align(x, y)] for x, y in zip(a, b, strict=True)])


@F.udtf(returnType=_HITS)
class KdiffSearch:
    """Minimal hits of a pattern in a text with at most k errors: ``LATERAL kdiff_search(text, x, k)``."""

    def eval(self, text: str, x: str, k: int) -> Iterator[tuple[int, int, int]]:
        from kdiff.operators import kernels

        if not text or not x:
            return
        if k >= len(x):
            raise ValueError(f"k = {k} matches everything for a pattern of {len(x)} symbols")
        texts, codes = kernels.Texts.of([0], [text]), kernels.encode(x)
        at, _ = kernels.ends(texts.codes, codes, k)
        start, d = kernels.starts_of(texts.codes, at, codes, k)
        keep = kernels.minimal(start, at)
        for s, e, dist in zip(start[keep], at[keep], d[keep], strict=True):
            yield int(s), int(e), int(dist)


@F.pandas_udf(T.LongType())
def kdiff_bounded_min(distance: pd.Series, k: pd.Series) -> int:
    """Aggregate: the least distance of a group that is k or less, null if there is none."""
    near = distance[distance <= k]
    return None if near.empty else int(near.min())


def register(spark: SparkSession) -> None:
    """kdiff_distance(a, b, k), kdiff_align(a, b), the aggregate kdiff_bounded_min(distance, k) and the table function kdiff_search(text, x, k)."""
    spark.udf.register("kdiff_bounded_min", kdiff_bounded_min)
    spark.udf.register("kdiff_distance", kdiff_distance)
    spark.udf.register("kdiff_align", kdiff_align)
    spark.udtf.register("kdiff_search", KdiffSearch)


def register_views(spark: SparkSession, hits: DataFrame, patterns: DataFrame) -> None:
    """Views kdiff_hits and kdiff_patterns."""
    hits.createOrReplaceTempView("kdiff_hits")
    patterns.createOrReplaceTempView("kdiff_patterns")


def best_hit(*by: str):
    """Aggregates for ``groupBy(*by)``: the hit of least distance, then first in order of document and place."""
    return F.min(F.struct("distance", "doc_id", "start", "end", "pattern_id")).alias("best")
