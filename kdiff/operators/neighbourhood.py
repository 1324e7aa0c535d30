"""Neighbourhood baselines: all strings near the pattern are made first and then looked up in the index."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kdiff.operators import search as se
from kdiff.operators.kernels import columns_step, encode
from kdiff.operators.relational import checkpointed
from kdiff.sources.corpus import chunks

#: Members of one pattern's neighbourhood that are made at most.
MAX_NEIGHBOURS = 2_000_000
#: Entries of the columns of strings that grow together.
AT_ONCE = 2_000_000


def estimate(m: int, k: int, sigma: int) -> float:
    """Rough number of strings within k of a pattern: places and letters of substitutions, insertions and deletions."""
    total, ways = 1.0, 1.0
    for e in range(1, k + 1):
        ways *= (m + e) * (2 * sigma) / e
        total += ways
    return total


def neighbourhood(x: str, k: int, letters: str, condensed: bool = True, max_neighbours: int = MAX_NEIGHBOURS) -> dict[str, int]:
    """Strings over ``letters`` within k of x and their distances; condensed leaves out extensions, at the front, of others.

    The strings grow from their last symbol to the first, as the search in an index does.
    """
    if (guess := estimate(len(x), k, len(letters))) > 50 * max_neighbours:
        raise ValueError(f"an estimated {guess:.0f} neighbours of a pattern of {len(x)} symbols with k = {k}")
    z, m = encode(x)[::-1], len(x)
    codes, most = encode(letters), max(1, AT_ONCE // (len(x) + 1))
    out: dict[str, int] = {}
    todo = [(np.zeros((1, 0), np.uint32), np.arange(m + 1)[None, :])]  # strings of one length as code points, and their columns
    while todo:
        text, d = todo.pop()
        if len(text) > most:
            todo += [(text[most:], d[most:]), (text[:most], d[:most])]
            continue
        hit = (d[:, m] <= k) & (text.shape[1] > 0)
        if hit.any():
            spelled = np.ascontiguousarray(text[hit, ::-1]).tobytes().decode("utf-32-le")
            size = text.shape[1]
            out.update((spelled[i * size : (i + 1) * size], v) for i, v in enumerate(d[hit, m].tolist()))
            if len(out) > max_neighbours:
                raise ValueError(f"more than {max_neighbours} neighbours of a pattern of {m} symbols with k = {k}")
            if condensed:
                text, d = text[~hit], d[~hit]
        if text.shape[1] < m + k and len(text):
            longer = []
            for code in codes:
                new = columns_step(d, code, z)
                near = new.min(1) <= k
                if near.any():
                    longer.append((np.column_stack([text[near], np.full(int(near.sum()), code - 1, np.uint32)]), new[near]))
            if longer:
                todo.append(tuple(np.concatenate(c) for c in zip(*longer, strict=True)))
    return out


def _members(rows, k, letters, condensed):
    for i, x in rows:
        for text, d in neighbourhood(x, k, letters, condensed).items():
            yield i, text, d


def search_neighbourhood(index: DataFrame, patterns: DataFrame, k: int, letters: str, condensed: bool = True) -> DataFrame:
    """Minimal hits through members looked up by backward search in the index, each distinct member once.

    Condensed members leave out what extends another; the full set holds them too and gives more hits to reduce.
    """

    def made(batches):
        import pyarrow as pa

        for batch in batches:
            rows = list(_members(zip(batch.column("pattern_id").to_pylist(), batch.column("x").to_pylist(), strict=True), k, letters, condensed))
            columns = list(zip(*rows, strict=True)) if rows else [[], [], []]
            yield pa.RecordBatch.from_arrays([pa.array(columns[0], pa.int64()), pa.array(columns[1], pa.string()), pa.array(columns[2], pa.int64())], names=["pattern_id", "member", "distance"])

    for some in se.pattern_passes(patterns, k):  # checks the patterns, and each one's guess
        for _, x in some:
            if (guess := estimate(len(x), k, len(letters))) > 50 * MAX_NEIGHBOURS:
                raise ValueError(f"an estimated {guess:.0f} neighbours of a pattern of {len(x)} symbols with k = {k}")
    rows = se.spread(patterns.select(F.col("pattern_id").cast("bigint").alias("pattern_id"), "x"))
    members = checkpointed(rows.mapInArrow(made, "pattern_id bigint, member string, distance bigint"))  # read twice, made once
    distinct = members.select("member").distinct().select(F.xxhash64("member").alias("pattern_id"), F.col("member").alias("x"))
    found = se.exact_search(index, distinct).select(F.col("pattern_id").alias("h"), "doc_id", "start", "end")
    hits = members.withColumn("h", F.xxhash64("member")).join(found, "h").select("doc_id", "pattern_id", "start", "end", "distance")
    return se.reduce_minimal(hits)


def search_qgrams(corpus: DataFrame, patterns: DataFrame, k: int, letters: str) -> DataFrame:
    """The condensed variant without an index: members join the text's grams of their length, a plain equi-join."""
    rows = [(i, x) for some in se.pattern_passes(patterns, k) for i, x in some]
    members = [(i, t, len(t), d) for i, t, d in _members(rows, k, letters, True)]
    if len(members) > MAX_NEIGHBOURS:
        raise ValueError(f"{len(members)} members; the limit is {MAX_NEIGHBOURS}")
    spark = corpus.sparkSession
    table = spark.createDataFrame(members, "pattern_id bigint, gram string, size int, distance bigint")
    sizes = sorted({m[2] for m in members})
    longest = max(sizes, default=1)
    cut = chunks(corpus, se.STRETCH, longest)
    grams = cut.select("doc_id", "base", "own", "text", F.explode(F.array(*map(F.lit, sizes))).alias("size")).where("length(text) >= size")
    grams = grams.select("doc_id", "base", "own", "size", "text", F.explode(F.sequence(F.lit(1), F.length("text") - F.col("size") + 1)).alias("at"))
    grams = grams.select("doc_id", (F.col("base") + F.col("at")).alias("start"), (F.col("base") + F.col("at") + F.col("size") - 1).alias("end"), "own", F.substring("text", F.col("at"), F.col("size")).alias("gram")).where("end > own")
    hits = grams.join(F.broadcast(table) if len(members) < 200_000 else table, "gram").select("doc_id", "pattern_id", "start", "end", "distance")
    return se.reduce_minimal(hits)
