"""Equi-joins for near strings and range joins for overlapping intervals."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def _pieces(size, k: int):
    """array<struct<i, at, len>>: k + 1 pieces of a string of ``size`` symbols whose lengths differ by one at most."""
    cut = lambda i: F.floor(i * size / (k + 1)).cast("int")
    return F.transform(F.sequence(F.lit(0), F.lit(k)), lambda i: F.struct(i.alias("i"), cut(i).alias("at"), (cut(i + 1) - cut(i)).alias("len")))


def fuzzy_join(left: DataFrame, right: DataFrame, k: int) -> DataFrame:
    """(name, match, distance) of pairs within ``k`` edits of ``left(name)`` and ``right(match)``.

    Of k + 1 pieces of a name one stands unchanged in any match, moved by k places at most, so
    pairs meet in an equi-join on pieces and are then measured. Names of k symbols or fewer also join by length alone.
    """
    names = left.select("name").where("name is not null").distinct()
    others = right.select("match").where("match is not null").distinct()
    own = names.select("name", F.length("name").alias("size"), F.explode(_pieces(F.length("name"), k)).alias("p"))
    own = own.select("name", "size", F.col("p.i").alias("i"), F.substring("name", F.col("p.at") + 1, F.col("p.len")).alias("piece"))
    sizes = F.filter(F.transform(F.sequence(F.lit(-k), F.lit(k)), lambda d: F.length("match") + d), lambda n: n >= 0)
    moved = others.select("match", F.explode(sizes).alias("size")).select("match", "size", F.explode(_pieces(F.col("size"), k)).alias("p"), F.sequence(F.lit(-k), F.lit(k)).alias("shifts"))
    moved = moved.select("match", "size", F.col("p.i").alias("i"), F.col("p.len").alias("len"), F.explode(F.transform("shifts", lambda d: F.col("p.at") + d)).alias("at")).where("at >= 0 and at + len <= length(match)")
    moved = moved.select("match", "size", "i", F.substring("match", F.col("at") + 1, F.col("len")).alias("piece")).distinct()
    pairs = own.join(moved, ["size", "i", "piece"]).select("name", "match").distinct()
    return pairs.select("name", "match", F.levenshtein("name", "match", k).cast("bigint").alias("distance")).where("distance >= 0")


def overlaps(a: DataFrame, b: DataFrame, width: int = 64) -> DataFrame:
    """Pairs of rows of a and b, each (doc_id, pattern_id, start, end), whose intervals in one document overlap.

    Intervals are dealt to bins of ``width`` symbols; a pair is kept in the bin of its later start, so none comes twice.
    """
    bins = lambda df, s: df.select(F.col("doc_id"), *(F.col(c).alias(f"{c}_{s}") for c in ("pattern_id", "start", "end"))).withColumn("bin", F.explode(F.sequence(F.floor(F.col(f"start_{s}") / width), F.floor(F.col(f"end_{s}") / width))))
    joined = bins(a, "a").join(bins(b, "b"), ["doc_id", "bin"])
    later = F.greatest("start_a", "start_b")
    return joined.where((later <= F.least("end_a", "end_b")) & (F.col("bin") == F.floor(later / width))).drop("bin")


def same_hits(a: DataFrame, b: DataFrame) -> DataFrame:
    """(only_a, only_b, both): counts of hits; exact methods have none apart."""
    keys = ["doc_id", "pattern_id", "start", "end", "distance"]
    sides = a.select(*keys).distinct().withColumn("a", F.lit(1)).join(b.select(*keys).distinct().withColumn("b", F.lit(1)), keys, "full")
    return sides.agg(F.count_if(F.col("b").isNull()).alias("only_a"), F.count_if(F.col("a").isNull()).alias("only_b"), F.count_if(F.col("a").isNotNull() & F.col("b").isNotNull()).alias("both"))
