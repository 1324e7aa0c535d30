"""The index and the tree search as plain relations: one DataFrame for each level, no Python in the plan.

Each sequence is a text of its own. Made for small data, for tests and for reading plans; the shard
kernels answer the same on large data.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from kdiff.functions.session import shared_folder
from kdiff.schemas import check_corpus


def checkpointed(df: DataFrame) -> DataFrame:
    """Lineage cut in the folder of spark.checkpoint.dir."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def symbols(corpus: DataFrame) -> DataFrame:
    """(doc_id, pos, ch): 1-based symbols of each sequence and its end mark, a null symbol, at n + 1."""
    rows = check_corpus(corpus).where(F.length("seq") > 0)
    return rows.select("doc_id", F.length("seq").alias("n"), "seq", F.explode(F.sequence(F.lit(1), F.length("seq") + 1)).alias("pos")).select("doc_id", F.col("pos").cast("bigint").alias("pos"), F.when(F.col("pos") <= F.col("n"), F.substring("seq", F.col("pos"), F.lit(1))).alias("ch"))


def suffix_array(corpus: DataFrame) -> DataFrame:
    """(doc_id, row, pos, ch): suffixes of each sequence in order, from row 0, the end mark first. Prefix doubling by joins."""
    sym = symbols(corpus)
    ranked = sym.withColumn("rank", F.dense_rank().over(Window.partitionBy("doc_id").orderBy(F.col("ch").asc_nulls_first())).cast("bigint"))
    ranked, step = checkpointed(ranked), 1
    while True:
        open_ = ranked.groupBy("doc_id", "rank").count().where("count > 1").limit(1).count()
        if not open_:
            break
        after = ranked.select("doc_id", (F.col("pos") - step).alias("pos"), F.col("rank").alias("next"))
        both = ranked.join(after, ["doc_id", "pos"], "left")
        order = Window.partitionBy("doc_id").orderBy("rank", F.col("next").asc_nulls_first())
        ranked = checkpointed(both.withColumn("rank", F.dense_rank().over(order).cast("bigint")).drop("next"))
        step *= 2
    return ranked.select("doc_id", (F.col("rank") - 1).alias("row"), "pos", "ch")


def transformed(order: DataFrame) -> DataFrame:
    """(doc_id, row, ch): the symbol before each suffix; null stands for the end mark."""
    before = order.select("doc_id", (F.col("pos") + 1).alias("pos"), F.col("ch").alias("before"))
    return order.join(before, ["doc_id", "pos"], "left").select("doc_id", "row", F.col("before").alias("ch"))


def rank_pairs(column: DataFrame) -> DataFrame:
    """(doc_id, row, ch, occurrence): the number of each entry among equal symbols."""
    return column.withColumn("occurrence", F.row_number().over(Window.partitionBy("doc_id", "ch").orderBy("row")).cast("bigint"))


def first_column(column: DataFrame) -> DataFrame:
    """(doc_id, ch, before, count): rows before each symbol's segment, the end mark's row included."""
    counts = column.groupBy("doc_id", "ch").agg(F.count("*").alias("count"))
    smaller = Window.partitionBy("doc_id").orderBy(F.col("ch").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, -1)
    return counts.withColumn("before", F.coalesce(F.sum("count").over(smaller), F.lit(0))).where(F.col("ch").isNotNull()).select("doc_id", "ch", "before", "count")


def rank_table(column: DataFrame) -> DataFrame:
    """(doc_id, ch, row, occurrences): occurrences of each symbol before each row 0..n + 1, plus its segment's start as ``first``."""
    firsts = first_column(column)
    rows = column.select("doc_id", "row").union(column.groupBy("doc_id").agg((F.max("row") + 1).alias("row")))
    grid = rows.join(firsts, "doc_id").join(column.withColumnRenamed("ch", "own"), ["doc_id", "row"], "left")
    before = Window.partitionBy("doc_id", "ch").orderBy("row").rowsBetween(Window.unboundedPreceding, -1)
    return grid.select("doc_id", "ch", "row", F.coalesce(F.sum((F.col("own") == F.col("ch")).cast("bigint")).over(before), F.lit(0)).alias("occurrences"), F.col("before").alias("first"))


def column_step(d: Column, depth: Column, x: Column, ch: Column) -> Column:
    """The anchored column (array of m + 1) after one more symbol, as an expression."""

    def entry(acc, i):
        across = F.get(d, i - 1) + (F.substring(x, i, F.lit(1)) != ch).cast("int")
        return F.concat(acc, F.array(F.least(F.get(d, i) + 1, across, F.get(acc, i - 1) + 1)))

    return F.aggregate(F.sequence(F.lit(1), F.length(x)), F.array(depth.cast("int")), entry)


def tree_search(corpus: DataFrame, patterns: DataFrame, k: int) -> DataFrame:
    """Minimal hits of one pattern length or several, by one plan a level: frontier, alphabet, two joins with the rank table."""
    from kdiff.operators.search import reduce_minimal

    order = checkpointed(suffix_array(corpus))
    ranks = checkpointed(rank_table(transformed(order)))
    sizes = order.groupBy("doc_id").agg(F.count("*").alias("high"))
    letters = ranks.select("doc_id", "ch").distinct()
    start = patterns.select(F.col("pattern_id").cast("bigint").alias("pattern_id"), F.reverse("x").alias("z"))
    frontier = sizes.join(F.broadcast(start)).select("doc_id", "pattern_id", "z", F.lit(0).cast("bigint").alias("low"), "high", F.transform(F.sequence(F.lit(0), F.length("z")), lambda i: i).alias("d"))
    low = ranks.select("doc_id", "ch", F.col("row").alias("low"), (F.col("first") + F.col("occurrences")).alias("new_low"))
    high = ranks.select("doc_id", "ch", F.col("row").alias("high"), (F.col("first") + F.col("occurrences")).alias("new_high"))
    hits, depth = None, 0
    while True:
        depth += 1
        step = frontier.join(letters, "doc_id").join(low, ["doc_id", "ch", "low"]).join(high, ["doc_id", "ch", "high"]).where("new_high > new_low")
        step = step.select("doc_id", "pattern_id", "z", F.col("new_low").alias("low"), F.col("new_high").alias("high"), column_step(F.col("d"), F.lit(depth), F.col("z"), F.col("ch")).alias("d"))
        step = checkpointed(step.where((F.array_min("d") <= k) & (F.lit(depth) <= F.length("z") + k)))
        last = F.element_at("d", -1)
        found = step.where(last <= k).select("doc_id", "pattern_id", "low", "high", F.lit(depth).alias("depth"), last.cast("bigint").alias("distance"))
        hits = found if hits is None else hits.union(found)
        frontier = step.where(last > k)
        if frontier.isEmpty():
            break
    rows = hits.select("doc_id", "pattern_id", "depth", "distance", F.explode(F.sequence("low", F.col("high") - 1)).alias("row"))
    placed = rows.join(order.select("doc_id", "row", "pos"), ["doc_id", "row"])
    return reduce_minimal(placed.select("doc_id", "pattern_id", F.col("pos").alias("start"), (F.col("pos") + F.col("depth") - 1).alias("end"), "distance"))


def register_index(spark: SparkSession, corpus: DataFrame) -> None:
    """Views of the index of a small corpus: kdiff_order, kdiff_ranks."""
    order = checkpointed(suffix_array(corpus))
    order.createOrReplaceTempView("kdiff_order")
    checkpointed(rank_table(transformed(order))).createOrReplaceTempView("kdiff_ranks")


def unbounded_recursion(spark: SparkSession) -> None:
    """No limit on a recursion's rows: it ends with the longest pattern, and its rows grow with the sequences."""
    spark.conf.set("spark.sql.cteRecursionRowLimit", "-1")


def exact_counts_sql(spark: SparkSession, corpus: DataFrame, patterns: DataFrame) -> DataFrame:
    """(doc_id, pattern_id, occurrences) by one recursive SQL statement: a range step a round. Patterns stay below 100 symbols."""
    unbounded_recursion(spark)
    register_index(spark, corpus)
    patterns.createOrReplaceTempView("kdiff_patterns")
    return spark.sql(
        """
        WITH RECURSIVE sizes AS (SELECT doc_id, count(*) AS n FROM kdiff_order GROUP BY doc_id),
        walk AS (
          SELECT s.doc_id, p.pattern_id, p.x, 0 AS done, CAST(0 AS BIGINT) AS low, s.n AS high FROM sizes s CROSS JOIN kdiff_patterns p
          UNION ALL
          SELECT w.doc_id, w.pattern_id, w.x, w.done + 1, a.first + a.occurrences, b.first + b.occurrences
          FROM walk w
          JOIN kdiff_ranks a ON a.doc_id = w.doc_id AND a.row = w.low AND a.ch = substring(w.x, length(w.x) - w.done, 1)
          JOIN kdiff_ranks b ON b.doc_id = w.doc_id AND b.row = w.high AND b.ch = a.ch
          WHERE w.done < length(w.x) AND a.first + a.occurrences < b.first + b.occurrences
        )
        SELECT doc_id, CAST(pattern_id AS BIGINT) AS pattern_id, high - low AS occurrences FROM walk WHERE done = length(x)
        """
    )


def dp_ends(corpus: DataFrame, patterns: DataFrame, k: int) -> DataFrame:
    """(doc_id, pattern_id, end, distance) by the free-start matrix as one expression, a column of it for each text symbol."""
    texts = check_corpus(corpus).where(F.length("seq") > 0)
    both = texts.join(F.broadcast(patterns.select(F.col("pattern_id").cast("bigint").alias("pattern_id"), "x")))
    x, m = F.col("x"), F.length("x")

    def column(acc, ch):
        d = acc["d"]

        def entry(new, i):
            across = F.get(d, i - 1) + (F.substring(x, i, F.lit(1)) != ch).cast("int")
            return F.concat(new, F.array(F.least(F.get(d, i) + 1, across, F.get(new, i - 1) + 1)))

        now = F.aggregate(F.sequence(F.lit(1), m), F.array(F.lit(0)), entry)
        return F.struct(now.alias("d"), (acc["j"] + 1).alias("j"), F.concat(acc["out"], F.array(F.struct((acc["j"] + 1).alias("end"), F.element_at(now, -1).alias("distance")))).alias("out"))

    first = F.struct(F.transform(F.sequence(F.lit(0), m), lambda i: i).alias("d"), F.lit(0).alias("j"), F.array().cast("array<struct<end:int,distance:int>>").alias("out"))
    found = F.filter(F.aggregate(F.split("seq", ""), first, column, lambda acc: acc["out"]), lambda h: h["distance"] <= k)
    hits = both.select("doc_id", "pattern_id", F.explode(found).alias("h"))
    return hits.select("doc_id", "pattern_id", F.col("h.end").cast("bigint").alias("end"), F.col("h.distance").cast("bigint").alias("distance"))
