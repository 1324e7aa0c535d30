"""Large k: patterns in pieces, pieces searched with few errors, survivors verified against the whole pattern."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

import numpy as np

from kdiff.operators import kernels
from kdiff.operators.kernels import Texts
from kdiff.operators.search import AT_ONCE, HITS, reduce_minimal, search_online, tree_search
from kdiff.sources.corpus import chunks, is_cut

#: Errors from which a pattern is split, for small alphabets and for large ones.
SMALL_ALPHABET, SPLIT_SMALL, SPLIT_LARGE = 8, 6, 3
#: Symbols of a stretch that windows are checked in, and bytes of windows that are broadcast to the text.
VERIFIED, BROADCAST_BYTES = 4_096, 32 << 20
#: Symbols of a stretch that grams are taken from, and pieces that are broadcast to the grams.
GRAMS, BROADCAST_PIECES = 256, 100_000
#: Inner searches that keep minimal intervals, not every end.
EARLY = ("similar_paths", "both")


def choose_l(k: int, sigma: int) -> int:
    """The least number of pieces whose share of the errors is below the alphabet's threshold; 1 if k itself is."""
    threshold = SPLIT_SMALL if sigma <= SMALL_ALPHABET else SPLIT_LARGE
    return next(pieces for pieces in range(1, k + 2) if k // pieces < threshold)


def split_pattern(patterns: DataFrame, pieces: int, k: int) -> DataFrame:
    """(pattern_id, x, i, offset, piece, k1): exactly ``pieces`` pieces whose lengths differ by one at most, from i = 1.

    A pattern with fewer symbols has a piece for each. ``k1`` is the errors of a piece, from the number of
    pieces there are, so one piece at least is found with them.
    """
    m = F.length("x")
    count = F.least(m, F.lit(pieces))
    some = patterns.select(F.col("pattern_id").cast("bigint").alias("pattern_id"), "x").where(m > 0)
    rows = some.select("pattern_id", "x", count.alias("count"), F.explode(F.sequence(F.lit(1), count)).alias("i"))
    border = lambda i: F.floor(i.cast("bigint") * m / F.col("count")).cast("int")
    offset = border(F.col("i") - 1)
    return rows.select("pattern_id", "x", F.col("i").cast("bigint").alias("i"), offset.cast("bigint").alias("offset"), F.substring("x", offset + 1, border(F.col("i")) - offset).alias("piece"), F.floor(F.lit(k) / F.col("count")).cast("bigint").alias("k1"))


def filter_step(index: DataFrame, pieces: DataFrame, inner: str = "pattern_suffix") -> DataFrame:
    """(pattern_id, i, k1, doc_id, end) of the pieces' occurrences; equal pieces are searched once and joined back."""
    found = None
    for row in pieces.select("k1").distinct().orderBy("k1").collect():  # at most two different shares
        own = pieces.where(F.col("k1") == row.k1)
        texts = own.select("piece").distinct().select(F.xxhash64("piece").alias("pattern_id"), F.col("piece").alias("x"))
        output = "ends" if inner in ("none", "pattern_suffix", "suffix_list") else "minimal"
        hits = tree_search(index, texts, int(row.k1), prune=inner, output=output).select(F.col("pattern_id").alias("h"), "doc_id", "end")
        joined = own.withColumn("h", F.xxhash64("piece")).join(hits, "h").select("pattern_id", "i", "k1", "offset", "x", "piece", "doc_id", "end")
        found = joined if found is None else found.union(joined)
    return found


def windows(occurrences: DataFrame, k: int, early: bool = False) -> DataFrame:
    """(doc_id, pattern_id, x, low, high): the stretch of text, 1-based, that can hold the pattern around a piece's end.

    ``early`` says that ends may be some symbols early; windows are then widened by twice the piece's errors.
    """
    pad = F.col("k1") * 2 if early else F.lit(0)
    reach = F.col("offset") + F.length("piece")
    low = F.col("end") - reach + 1 - k - pad
    return occurrences.select("doc_id", "pattern_id", "x", F.greatest(low, F.lit(1)).alias("low"), (F.col("end") - reach + F.length("x") + k + pad).alias("high"))


def merge_intervals(wins: DataFrame, keys: tuple[str, ...] = ("doc_id", "pattern_id")) -> DataFrame:
    """Overlapping intervals [low, high] of a key become one; other columns are dropped."""
    return counted_intervals(wins, keys).drop("many", "symbols")


def counted_intervals(wins: DataFrame, keys: tuple[str, ...] = ("doc_id", "pattern_id")) -> DataFrame:
    """``merge_intervals`` with the number of intervals in each one and their symbols."""
    order = Window.partitionBy(*keys).orderBy("low", "high")
    top = F.max("high").over(order.rowsBetween(Window.unboundedPreceding, -1))
    island = wins.select(*keys, "low", "high").withColumn("new_", (top.isNull() | (F.col("low") > top + 1)).cast("int"))
    island = island.withColumn("island_", F.sum("new_").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    return island.groupBy(*keys, "island_").agg(F.min("low").alias("low"), F.max("high").alias("high"), F.count("*").alias("many"), F.sum(F.col("high") - F.col("low") + 1).alias("symbols")).drop("island_")


def _checked(k: int, output: str):
    def run(batches):
        import pyarrow as pa

        for batch in batches:
            numbers = np.arange(batch.num_rows)
            xs = np.array(batch.column("x").to_pylist(), dtype=object)
            columns = [[] for _ in range(5)]
            for x in sorted(set(xs)):
                own = numbers[xs == x]
                strings = [batch.column("text")[int(i)].as_py() for i in own]
                sizes = np.cumsum([len(s) for s in strings]) // AT_ONCE
                for part in np.unique(sizes):
                    some = np.flatnonzero(sizes == part)
                    texts, codes = Texts.of(some, [strings[i] for i in some]), kernels.encode(x)
                    at, d = kernels.ends(texts.codes, codes, k)
                    row, end = texts.locate(at)
                    if output == "ends":
                        start = np.zeros(len(end), np.int64)
                    else:
                        start, d = kernels.starts_of(texts.codes, at, codes, k, best=output == "best")
                        if output == "minimal":
                            keep = kernels.minimal(start, at)
                            row, start, end, d = row[keep], start[keep], end[keep], d[keep]
                        start = start - texts.starts[row]
                    at = own[some[row]]
                    base = np.asarray(batch.column("low"))[at]
                    keep = base + end >= np.asarray(batch.column("first"))[at]
                    for c, v in zip(columns, (np.asarray(batch.column("doc_id"))[at], np.asarray(batch.column("pattern_id"))[at], base + start, base + end, d), strict=True):
                        c.append(v[keep])
            yield pa.RecordBatch.from_arrays([pa.array((np.concatenate(c) if c else np.zeros(0)).astype(np.int64)) for c in columns], names=["doc_id", "pattern_id", "start", "end", "distance"])

    return run


def verify(merged: DataFrame, corpus: DataFrame, patterns: DataFrame, k: int, output: str = "minimal", stretch: int = VERIFIED) -> DataFrame:
    """Hits of whole patterns in the merged windows.

    Windows meet their text stretch by stretch, a join on (document, stretch), so a window costs its
    own symbols however long its document is; a window over a border is checked on both sides, and each stretch
    reports the ends that it owns. Few windows are broadcast, more are shuffled with the stretches.
    """
    if is_cut(corpus):
        raise ValueError("windows are checked in whole sequences; search a corpus of stretches by exact_pieces or the index")
    named = patterns.select(F.col("pattern_id").cast("bigint").alias("pattern_id"), "x")
    longest = named.agg(F.max(F.length("x"))).first()[0] or 1
    overlap = 2 * (longest + k)
    size = max(stretch, overlap)
    part = lambda c: F.floor((F.col(c) - 1) / size)
    wins = merged.join(named, "pattern_id").where("low <= high").withColumn("part", F.explode(F.sequence(part("low"), part("high"))))
    few = wins.groupBy("doc_id", "part").agg(F.collect_list(F.struct("pattern_id", "x", "low", "high")).alias("w")).persist()
    weight = few.agg(F.sum(F.size("w"))).first()[0] or 0
    side = F.broadcast(few) if weight * (longest + 64) <= BROADCAST_BYTES else few
    cut = chunks(corpus, size, overlap).withColumn("part", F.floor(F.col("own") / size))
    rows = cut.join(side, ["doc_id", "part"]).select("doc_id", "base", "own", "text", F.explode("w").alias("w"))
    low = F.greatest(F.col("w.low"), F.col("base") + 1)
    rows = rows.select("doc_id", "w.pattern_id", "w.x", low.alias("low"), F.greatest(low, F.col("own") + 1).alias("first"), F.substring("text", (low - F.col("base")).cast("int"), (F.col("w.high") - low + 1).cast("int")).alias("text"))
    out = rows.mapInArrow(_checked(k, output), HITS)
    return out.drop("start") if output == "ends" else out


def two_step(index: DataFrame, corpus: DataFrame, patterns: DataFrame, k: int, pieces: int | None = None, sigma: int = 4, inner: str = "pattern_suffix", output: str = "minimal") -> DataFrame:
    """Search by pieces in the index, then verify in the text. ``pieces`` is chosen from k and sigma if not given.

    A share of the errors that reaches a piece's length is refused. Where the inner search cuts similar
    paths, its ends may be some symbols early, and windows are widened by twice its errors.
    """
    count = pieces or choose_l(k, sigma)
    split = split_pattern(patterns, count, k)
    if split.where("k1 >= length(piece)").limit(1).count():
        raise ValueError(f"{count} pieces leave a piece no longer than its share of the {k} errors")
    found = filter_step(index, split, inner)
    if found is None:
        return corpus.sparkSession.createDataFrame([], HITS if output != "ends" else HITS.replace("start bigint, ", ""))
    return verify(merge_intervals(windows(found, k, inner in EARLY)), corpus, patterns, k, output)


def exact_piece_join(corpus: DataFrame, patterns: DataFrame, k: int, output: str = "minimal") -> DataFrame:
    """k + 1 pieces of each pattern, one of which occurs without errors, joined by hash with the text's grams; no index.

    Both sides may be large: patterns are rows and never gathered. A row that only shares the hash is dropped by
    the check of whole patterns. Patterns of k symbols and less are an error.
    """
    if patterns.where(F.length("x") <= k).limit(1).count():
        raise ValueError(f"k = {k} matches everything for a pattern of as many symbols")
    split = split_pattern(patterns, k + 1, k).withColumn("h", F.xxhash64("piece"))
    sizes = sorted(r[0] for r in split.select(F.length("piece")).distinct().collect())  # as many as lengths of pieces
    if not sizes:
        return corpus.sparkSession.createDataFrame([], HITS if output != "ends" else HITS.replace("start bigint, ", ""))
    cut = chunks(corpus, max(GRAMS, sizes[-1]), sizes[-1] - 1).select("doc_id", "base", "text", (F.col("own") - F.col("base")).cast("int").alias("before"), F.explode(F.array(*map(F.lit, sizes))).alias("size"))
    first = F.greatest(F.col("before") - F.col("size") + 2, F.lit(1))
    cut = cut.where(first <= F.length("text") - F.col("size") + 1)
    grams = cut.select("doc_id", "base", "text", "size", F.explode(F.sequence(first, F.length("text") - F.col("size") + 1)).alias("at"))
    grams = grams.select(F.xxhash64(F.substring("text", F.col("at"), F.col("size"))).alias("h"), "doc_id", (F.col("base") + F.col("at") + F.col("size") - 1).alias("end"))
    side = F.broadcast(split) if split.count() <= BROADCAST_PIECES else split
    found = grams.join(side, "h").select("pattern_id", "i", "k1", "offset", "x", "piece", "doc_id", "end")
    return verify(merge_intervals(windows(found, k)), corpus, patterns, k, output)


def two_step_stats(index: DataFrame, corpus: DataFrame, patterns: DataFrame, k: int, pieces: int, inner: str = "pattern_suffix") -> DataFrame:
    """One row: pieces' occurrences, segments before and after merging, their mean lengths, and symbols verified."""
    split = split_pattern(patterns, pieces, k)
    wins = windows(filter_step(index, split, inner), k, inner in EARLY)
    size = F.col("high") - F.col("low") + 1
    # one search for both: segments know how many windows are in them
    merged = counted_intervals(wins).agg(
        F.coalesce(F.sum("many"), F.lit(0)).alias("occurrences"), (F.sum("symbols") / F.sum("many")).alias("mean_window"), F.count("*").alias("segments"), F.avg(size).alias("mean_segment"), F.sum(size).alias("verified")
    )
    total = corpus.agg(F.sum(F.length("seq")).alias("symbols"))
    row = merged.join(F.broadcast(total)).join(F.broadcast(split.agg(F.max("k1").alias("k1"))))  # rows of one
    return row.select(F.lit(k).cast("bigint").alias("k"), F.lit(pieces).cast("bigint").alias("l"), "k1", "occurrences", F.round("mean_window", 1).alias("mean_window"), "segments", F.round("mean_segment", 1).alias("mean_segment"), F.coalesce("verified", F.lit(0)).alias("verified"), "symbols")


def search(corpus: DataFrame, patterns: DataFrame, k: int, sigma: int, index: DataFrame | None = None, output: str = "minimal") -> DataFrame:
    """The plan that fits: no index, or errors enough to split, means exact pieces in one scan; else the index."""
    if index is None:
        return search_online(corpus, patterns, k, method="exact_pieces", output=output)
    if choose_l(k, sigma) == 1:
        return tree_search(index, patterns, k, prune="both" if output == "minimal" else "pattern_suffix", output=output)
    return two_step(index, corpus, patterns, k, sigma=sigma, output=output)


def pigeonhole_holds(x: str, s: str, pieces: int, k: int) -> bool:
    """If s is within k of x, some piece of x is within k // pieces of a substring of s."""
    from kdiff.operators.online import even_pieces

    if kernels.edit_distance(x, s) > k:
        return True
    parts = even_pieces(x, min(pieces, len(x)))
    own = k // len(parts)
    texts = Texts.of([0], [s])
    return any(own >= len(p) or len(kernels.ends(texts.codes, kernels.encode(p), own)[0]) for _, p in parts)


__all__ = ["choose_l", "exact_piece_join", "filter_step", "merge_intervals", "pigeonhole_holds", "reduce_minimal", "search", "split_pattern", "two_step", "two_step_stats", "verify", "windows"]
