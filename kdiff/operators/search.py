"""Search operators over DataFrames: online methods, the sharded index, tree search and its reports."""

from __future__ import annotations

from collections import defaultdict

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from kdiff import schemas
from kdiff.functions.session import bounded_batches
from kdiff.operators import fmindex, kernels, online, tree
from kdiff.operators.kernels import Texts
from kdiff.sources.corpus import chunks, is_cut

#: Symbols of a stretch for the online methods and of an index shard; symbols worked on at once.
STRETCH, SHARD, AT_ONCE = 16_384, 4_000_000, 2_000_000
#: Methods that work through all stretches side by side have shorter ones, so that there are many.
SIDE_BY_SIDE, SHORT = ("online_cutoff", "online_stretch_linear"), 2_048
#: Tasks for each core where many runs share a scan: a few large ones would leave cores idle at the end.
TASKS = 4
#: Bytes of patterns that one pass over the data carries; more patterns make more passes.
PASS_BYTES = 8_000_000
#: A stretch that holds any sequence.
WHOLE = (1 << 31) - 1
INDEX_SCHEMA = (
    "shard_id int, n bigint, sigma int, beta int, gamma int, alphabet binary, c binary, bwt binary, rank_blocks binary, sa_samples binary, marked binary, "
    "doc_ids array<bigint>, bases array<bigint>, owns array<bigint>, starts array<bigint>, sizes array<bigint>"
)
HITS = "doc_id bigint, pattern_id bigint, start bigint, end bigint, distance bigint"
#: Which of several runs over the same text made a hit.
RUN = "method string, k bigint"
STATS = "shard_id bigint, pattern_id bigint, level bigint, " + ", ".join(f"{c} bigint" for c in tree.COUNTERS)
WORK = "pattern_id bigint, cells bigint, verified bigint, windows bigint, symbols bigint"


def pattern_passes(patterns: DataFrame, k: int) -> list[list[tuple[int, str]]]:
    """Patterns in passes of bounded size; equal ones are together. Null and empty ones, and those with k >= m, are errors."""
    bounded_batches(patterns.sparkSession)
    passes, held, size = [], [], 0
    for row in patterns.select(F.col("pattern_id").cast("bigint"), "x").orderBy("x", "pattern_id").toLocalIterator():
        if not row.x:
            raise ValueError("a pattern is null or empty")
        if k >= len(row.x):
            raise ValueError(f"k = {k} matches everything for a pattern of {len(row.x)} symbols")
        if held and size + len(row.x) + 16 > PASS_BYTES:
            passes.append(held)
            held, size = [], 0
        held.append((row.pattern_id, row.x))
        size += len(row.x) + 16
    return [*passes, held] if held else passes


def both_strands(patterns: DataFrame) -> DataFrame:
    """``patterns`` over acgt and their reverse complements: pattern_id, x, source_id, strand; an id is twice the source's, one more for '-'."""
    own = patterns.select(F.col("pattern_id").cast("bigint").alias("source_id"), "x")
    turned = F.reverse(F.translate("x", "acgt", "tgca"))
    both = own.withColumn("s", F.explode(F.array(F.struct(F.lit("+").alias("strand"), F.col("x").alias("x")), F.struct(F.lit("-").alias("strand"), turned.alias("x")))))
    return both.select((F.col("source_id") * 2 + F.when(F.col("s.strand") == "-", 1).otherwise(0)).alias("pattern_id"), F.col("s.x").alias("x"), "source_id", F.col("s.strand").alias("strand"))


def by_own_k(patterns: DataFrame, run) -> DataFrame:
    """Hits where each pattern has its own ``k``: ``run(patterns, k)`` for each different k, of which there are few."""
    ks = [r.k for r in patterns.select(F.col("k").cast("int").alias("k")).distinct().orderBy("k").collect()]
    if not ks or None in ks:
        raise ValueError("there are no patterns, or one has no k")
    return _union([run(patterns.where(F.col("k") == k).select("pattern_id", "x"), k) for k in ks])


def _by_text(some: list[tuple[int, str]]) -> tuple[list[str], list[list[int]]]:
    """Distinct patterns and the ids of each."""
    ids = defaultdict(list)
    for i, x in some:
        ids[x].append(i)
    return list(ids), list(ids.values())


def _rows(of, columns):
    import pyarrow as pa

    arrays = [np.concatenate(c) if c else np.zeros(0, np.int64) for c in columns]
    return pa.RecordBatch.from_arrays([pa.array(a.astype(np.int64)) for a in arrays], names=of)


def _reduced(texts: Texts, at, d, x: str, k: int, output: str, own: np.ndarray):
    """Rows (text, start, end, distance) of one pattern for an output, owned ends only; 0-based inside the stretch."""
    codes = kernels.encode(x)
    row, end = texts.locate(at)
    if output == "ends":
        keep = end >= own[row]
        return row[keep], np.zeros(int(keep.sum()), np.int64), end[keep], d[keep]
    if output == "pairs":
        out = []
        for lo in range(0, len(at), 5_000):
            last = kernels.anchored_last(kernels.windows_of(texts.codes, at[lo : lo + 5_000], len(codes) + k), codes[::-1])
            last[:, 0] = kernels.FAR
            i, size = np.nonzero(last <= k)
            out.append((row[lo + i], end[lo + i] - size + 1, end[lo + i], last[i, size]))
        row, start, end, d = (np.concatenate(c) if c else np.zeros(0, np.int64) for c in zip(*out, strict=True)) if out else (np.zeros(0, np.int64),) * 4
    else:
        start, d = kernels.starts_of(texts.codes, at, codes, k, best=output == "best")
        if output == "minimal":
            keep = kernels.minimal(start, at)
            row, start, end, d = row[keep], start[keep], end[keep], d[keep]
        start = start - texts.starts[row]
    keep = end >= own[row]
    return row[keep], start[keep], end[keep], d[keep]


def _scan(runs, some, output: str, stats: bool, named: bool = False):
    """Each slice of text is worked through by every (method, k) of ``runs``; ``named`` adds them to the hits."""

    def run(batches):
        import pyarrow as pa

        patterns, ids = _by_text(some)
        shared = online.Shared(patterns, max(k for _, k in runs))
        scanners = [online.Scanner(method, patterns, k, shared) for method, k in runs]
        for batch in batches:
            if not batch.num_rows:
                continue
            docs, base, own = (np.asarray(batch.column(c)) for c in ("doc_id", "base", "own"))
            sizes = np.array([len(t.as_py()) for t in batch.column("text")])
            parts = np.cumsum(sizes) // AT_ONCE
            for part in np.unique(parts):
                rows = np.flatnonzero(parts == part)
                strings = batch.column("text").slice(rows[0], len(rows)).to_pylist()
                texts = Texts.of(rows, strings)
                inner = own[rows] - base[rows]
                for scanner in scanners:
                    columns, work = [[] for _ in range(5)], []
                    for number, at, d, counted in scanner.run(texts, strings):
                        work.append((number, counted))
                        if stats:
                            continue
                        row, start, end, dist = _reduced(texts, at, d, patterns[number], scanner.k, output, inner)
                        for i in ids[number]:
                            for c, v in zip(columns, (docs[rows[row]], np.full(len(row), i), base[rows[row]] + start + 1, base[rows[row]] + end + 1, dist), strict=True):
                                c.append(v)
                    if stats:
                        lists = [[ids[n][0] for n, _ in work], *([w[c] for _, w in work] for c in ("cells", "verified", "windows")), [int(texts.sizes.sum())] * len(work)]
                        yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in lists], names=["pattern_id", "cells", "verified", "windows", "symbols"])
                        continue
                    made = _rows(["doc_id", "pattern_id", "start", "end", "distance"], columns)
                    if named:
                        made = made.append_column("method", pa.array([scanner.method] * made.num_rows, pa.string())).append_column("k", pa.array([scanner.k] * made.num_rows, pa.int64()))
                    yield made

    return run


def _empty(corpus: DataFrame, schema: str) -> DataFrame:
    return corpus.sparkSession.createDataFrame([], schema)


def _union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.union(f)
    return out


def spread(df: DataFrame, tasks: int = 1) -> DataFrame:
    """``df`` in ``tasks`` tasks for each core at least; input of many files is left as it is, without a shuffle."""
    cores = df.sparkSession.sparkContext.defaultParallelism * tasks
    return df.repartition(cores) if not df.isStreaming and df.rdd.getNumPartitions() < cores else df


def search_online(corpus: DataFrame, patterns: DataFrame, k: int, method: str = "online_cutoff", output: str = "minimal", stats: bool = False, stretch: int | None = None) -> DataFrame:
    """Hits of ``patterns(pattern_id, x)`` in ``corpus(doc_id, seq)`` by a scan; nothing is shuffled.

    Long sequences are cut into stretches with context, each of which reports the ends that it
    owns. ``stats`` gives the work instead: matrix entries, symbols verified, windows, by pattern.
    """
    schemas.check_output(output)
    made = [spread(cut).mapInArrow(_scan([(method, k)], some, output, stats), WORK if stats else HITS) for cut, some in _passes(corpus, patterns, [(method, k)], output, stretch)]
    out = _union(made) if made else _empty(corpus, WORK if stats else HITS)
    if stats:
        return out.groupBy("pattern_id").agg(*(F.sum(c).alias(c) for c in ("cells", "verified", "windows", "symbols")))
    return out.drop("start") if output == "ends" else out


def _passes(corpus: DataFrame, patterns: DataFrame, runs, output: str, stretch: int | None = None):
    """(stretches, patterns) of each pass that serves all ``runs``, whose methods take stretches of one length."""
    for method, _ in runs:
        if method not in online.METHODS:
            raise ValueError(f"method {method!r} is not one of {online.METHODS}")
    k, short = max(k for _, k in runs), runs[0][0] in SIDE_BY_SIDE
    for some in pattern_passes(patterns, k):
        longest = max(len(x) for _, x in some)
        size = max(stretch or (SHORT if short else STRETCH), (8 if short else 4) * longest)
        yield chunks(corpus, size, longest + k + (longest + k if output in ("minimal", "pairs") else 0)), some


def search_online_runs(corpus: DataFrame, patterns: DataFrame, runs: list[tuple[str, int]], output: str = "minimal") -> DataFrame:
    """``search_online`` by each (method, k) of ``runs``, with both in the hits: text is read once for all methods with stretches of one length.

    Every method searches with every k of its own. What no k changes, the whole matrix and what only the
    patterns or the text decide, is made once.
    """
    schemas.check_output(output, ("minimal", "pairs", "best"))
    made = []
    for some_runs in ([r for r in runs if r[0] in SIDE_BY_SIDE], [r for r in runs if r[0] not in SIDE_BY_SIDE]):
        if some_runs:
            made += [spread(cut, TASKS).mapInArrow(_scan(some_runs, some, output, False, named=True), f"{HITS}, {RUN}") for cut, some in _passes(corpus, patterns, some_runs, output)]
    return _union(made) if made else _empty(corpus, f"{HITS}, {RUN}")


def rank_width(sigma: int) -> int:
    """Rows between counted ranks for an alphabet: small ones count more often."""
    return 4 if sigma < 9 else fmindex.BETA


def _built(beta, gamma):
    def run(key, pdf):
        import pandas as pd

        pdf = pdf.sort_values(["doc_id", "own"])
        texts = Texts.of(range(len(pdf)), pdf["text"].tolist())
        width = beta or rank_width(len(np.unique(texts.codes)) - 1)
        s = fmindex.build(texts, width, gamma)
        row = {
            "shard_id": int(key[0]), "n": s.n, "sigma": s.sigma, "beta": s.beta, "gamma": s.gamma, "alphabet": s.alphabet.astype(np.int64).tobytes(), "c": s.counts.astype(np.int64).tobytes(), "bwt": s.column.tobytes(),
            "rank_blocks": s.blocks.tobytes(), "sa_samples": s.samples.astype(np.int64).tobytes(), "marked": s.marked.tobytes(), "doc_ids": pdf["doc_id"].tolist(), "bases": pdf["base"].tolist(), "owns": pdf["own"].tolist(),
            "starts": s.starts.tolist(), "sizes": s.sizes.tolist(),
        }
        return pd.DataFrame([row])

    return run


def build_index(corpus: DataFrame, shard_symbols: int = SHARD, overlap: int = 512, beta: int | None = None, gamma: int = fmindex.GAMMA, whole: bool = False) -> DataFrame:
    """One row for each shard of about ``shard_symbols`` symbols: transformed array, ranks, samples, and which texts it holds.

    Texts are dealt to shards by a hash, long ones in stretches with ``overlap`` symbols of context,
    which bounds m + k of later searches twice over, unless ``whole`` is set: then a sequence is in one shard,
    however long. Null and empty sequences are left out.
    """
    corpus = corpus if is_cut(corpus) else schemas.check_corpus(corpus)
    total = corpus.agg(F.sum(F.length("text" if is_cut(corpus) else "seq"))).first()[0] or 0
    count = max(1, -(-total // shard_symbols))
    cut = chunks(corpus, WHOLE if whole else max(shard_symbols // 4, 2 * overlap), overlap)
    dealt = cut.withColumn("shard_id", F.pmod(F.xxhash64("doc_id", "own"), F.lit(count)).cast("int"))
    return dealt.groupBy("shard_id").applyInPandas(_built(beta, gamma), INDEX_SCHEMA)


def write_index(index: DataFrame, path: str) -> None:
    """A shard to a file, so a task reads few of them."""
    index.write.option("maxRecordsPerFile", 1).parquet(path)


def load_shard(row: dict) -> tuple[fmindex.Shard, np.ndarray, np.ndarray, np.ndarray]:
    """(shard, document, base, first owned place of each text) from an index row."""
    long = lambda name: np.frombuffer(row[name], np.int64)
    sigma = row["sigma"]
    shard = fmindex.Shard(
        long("alphabet"), np.frombuffer(row["bwt"], np.uint8 if sigma < 255 else np.uint32), long("c"), np.frombuffer(row["rank_blocks"], np.int32).reshape(-1, sigma), row["beta"],
        long("sa_samples"), np.frombuffer(row["marked"], np.uint64).reshape(2, -1), row["gamma"], np.arange(len(row["doc_ids"])), np.asarray(row["starts"], np.int64), np.asarray(row["sizes"], np.int64),
    )
    return shard, np.asarray(row["doc_ids"], np.int64), np.asarray(row["bases"], np.int64), np.asarray(row["owns"], np.int64)


def _shards(batches):
    names = [f.split()[0] for f in INDEX_SCHEMA.split(", ")]
    for batch in batches:
        for i in range(batch.num_rows):
            row = {c: batch.column(c)[i].as_py() for c in names}
            yield (row["shard_id"], *load_shard(row))


def _check_context(base, own, size: int) -> None:
    """A stretch that begins inside its document must hold enough symbols before what it owns."""
    if ((base > 0) & (own - base < size)).any():
        raise ValueError(f"the index has {int((own - base)[base > 0].min())} symbols of context; matches of {size} symbols need an index built with a larger overlap")


def _located(shard, docs, base, own, pattern, low, high, depth, distance, output):
    """(pattern, doc, start, end, distance) of hits, 1-based, of owned ends; reduced to minimal intervals on demand."""
    many = high - low
    which = np.repeat(np.arange(len(low)), many)
    rows = np.repeat(low - (np.cumsum(many) - many), many) + np.arange(int(many.sum()))
    text, start = shard.locate(shard.places(rows))
    pattern, distance, end = pattern[which], distance[which], start + depth[which] - 1
    if output == "minimal":
        keep = np.zeros(len(text), bool)
        group = pattern * (len(docs) + 1) + text
        order = np.argsort(group, kind="stable")
        edges = np.flatnonzero(np.concatenate([[True], np.diff(group[order]) != 0, [True]]))
        shift = (int(shard.sizes.max(initial=0)) + 1) * 2  # groups one after the other on one line
        line = np.repeat(np.arange(len(edges) - 1), np.diff(edges)) * shift
        keep[order] = kernels.minimal(start[order] + line, end[order] + line)
    else:
        keep = np.ones(len(text), bool)
    keep &= end >= own[text] - base[text]
    pattern, text, start, end, distance = pattern[keep], text[keep], start[keep], end[keep], distance[keep]
    return pattern, docs[text], base[text] + start + 1, base[text] + end + 1, distance


def _tree(some, k: int, output: str, stats: bool, how: dict):
    def run(batches):
        import pyarrow as pa

        patterns, ids = _by_text(some)
        by_size = defaultdict(list)
        for number, x in enumerate(patterns):
            by_size[len(x)].append(number)
        for shard_id, shard, docs, base, own in _shards(batches):
            for size, numbers in sorted(by_size.items()):
                _check_context(base, own, size + k)
                codes = np.array([shard.codes_of(patterns[n]) for n in numbers])
                found = tree.TreeSearch(shard, codes, k, stop_at_hit=output != "pairs", **how).run()
                if stats:
                    for level, table in sorted(found.stats.items()):
                        wide = np.zeros((len(tree.COUNTERS), len(numbers)), np.int64)
                        for c, v in table.items():
                            wide[tree.COUNTERS.index(c), : len(v)] = v
                        lists = [[shard_id] * len(numbers), [ids[n][0] for n in numbers], [level] * len(numbers), *wide.tolist()]
                        yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in lists], names=["shard_id", "pattern_id", "level", *tree.COUNTERS])
                    continue
                pattern, doc, start, end, d = _located(shard, docs, base, own, *found.arrays(), output)
                times = np.array([len(ids[n]) for n in numbers], np.int64)[pattern] if len(pattern) else pattern
                which = np.repeat(np.arange(len(pattern)), times)
                first = np.arange(len(which)) - np.repeat(np.cumsum(times) - times, times)
                flat = [ids[n] for n in numbers]
                out_ids = np.array([flat[p][f] for p, f in zip(pattern[which], first, strict=True)], np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(a) for a in (doc[which], out_ids, start[which], end[which], d[which])], names=["doc_id", "pattern_id", "start", "end", "distance"])

    return run


def tree_search(index: DataFrame, patterns: DataFrame, k: int, prune: str = "both", output: str = "minimal", stats: bool = False, **how) -> DataFrame:
    """Backward tree search with at most ``k`` errors in every shard of ``index``.

    ``prune``: none, pattern_suffix, suffix_list, similar_paths, both, suffix_walk or dominance. ``similar`` is
    free_start or anchored, ``rules`` the stopping rules that are on, ``banded`` the columns' form.
    ``output``: minimal for all; ends where similar paths are not cut; pairs without pruning.
    ``stats`` gives the counters by shard, pattern and level instead.
    """
    schemas.check_output(output, ("minimal", "ends", "pairs"))
    if output == "ends" and prune in ("similar_paths", "both", "suffix_walk", "dominance"):
        raise ValueError(f"prune={prune!r} keeps the minimal intervals, not every end")
    if output == "pairs" and prune != "none":
        raise ValueError("all pairs need prune='none'")
    made = [index.mapInArrow(_tree(some, k, output, stats, {"prune": prune, **how}), STATS if stats else HITS) for some in pattern_passes(patterns, k)]
    out = _union(made) if made else _empty(index, STATS if stats else HITS)
    if stats:
        return out
    if output == "ends":
        return out.groupBy("doc_id", "pattern_id", "end").agg(F.min("distance").alias("distance"))
    return out.distinct() if output == "pairs" else out


def _uncut(base) -> None:
    if (base > 0).any():
        raise ValueError("the index holds sequences in stretches, whose context would count twice; build it with whole=True")


def _named(some, k: int, columns: bool):
    def run(batches):
        import pyarrow as pa

        patterns, ids = _by_text(some)
        by_size = defaultdict(list)
        for number, x in enumerate(patterns):
            by_size[len(x)].append(number)
        for _, shard, _, base, _ in _shards(batches):
            _uncut(base)
            for _, numbers in sorted(by_size.items()):
                codes = np.array([shard.codes_of(patterns[n]) for n in numbers])
                for depth, pattern, path, d in tree.TreeSearch(shard, codes, k, "none", banded=not columns).named_nodes():
                    spelled = [p.tobytes().decode("utf-32-le") for p in path]
                    rows = [(i, n) for n, p in enumerate(pattern) for i in ids[numbers[p]]]
                    lists = [pa.array([i for i, _ in rows], pa.int64()), pa.array([depth] * len(rows), pa.int64()), pa.array([spelled[n] for _, n in rows], pa.string())]
                    if columns:
                        lists.append(pa.array([d[n].tolist() for _, n in rows], pa.list_(pa.int64())))
                    yield pa.RecordBatch.from_arrays(lists, names=["pattern_id", "level", "path", "d"][: len(lists)])

    return run


def tree_nodes(index: DataFrame, patterns: DataFrame, k: int, columns: bool = False) -> DataFrame:
    """(pattern_id, level, path) of the nodes of the unpruned tree over all sequences; ``columns`` adds each node's column, d.

    A node that several shards hold is one row, so the number of shards changes nothing. The index holds whole sequences.
    """
    schema = "pattern_id bigint, level bigint, path string" + (", d array<bigint>" if columns else "")
    made = [index.mapInArrow(_named(some, k, columns), schema) for some in pattern_passes(patterns, k)]
    return _union(made).distinct() if made else _empty(index, schema)


def _traced(some):
    def run(batches):
        import pyarrow as pa

        patterns, ids = _by_text(some)
        for _, shard, _, base, _ in _shards(batches):
            _uncut(base)
            rows = [(i, level, low - first, high - low) for x, own in zip(patterns, ids, strict=True) for level, (first, low, high) in enumerate(shard.ranges(x), 1) for i in own]
            yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], pa.int64()) for c in range(4)], names=["pattern_id", "level", "below", "many"])

    return run


def exact_trace(index: DataFrame, patterns: DataFrame) -> DataFrame:
    """(pattern_id, level, low_rank, high_rank): the range of ranks in all sequences after each symbol, to the first empty one.

    Every shard counts the rows below and in the range, and the counts are added up. The index holds whole sequences.
    """
    from pyspark.sql import Window

    made = [index.mapInArrow(_traced(some), "pattern_id bigint, level bigint, below bigint, many bigint") for some in pattern_passes(patterns, 0)]
    if not made:
        return _empty(index, "pattern_id bigint, level bigint, low_rank bigint, high_rank bigint")
    added = _union(made).groupBy("pattern_id", "level").agg(F.sum("below").alias("below"), F.sum("many").alias("many"))
    over = F.min(F.when(F.col("many") == 0, F.col("level"))).over(Window.partitionBy("pattern_id"))
    kept = added.withColumn("over", over).where("over is null or level <= over")
    return kept.select("pattern_id", "level", (F.col("below") + 1).alias("low_rank"), (F.col("below") + F.col("many")).alias("high_rank"))


def _exact(some, trace: bool):
    def run(batches):
        import pyarrow as pa

        patterns, ids = _by_text(some)
        longest = max(map(len, patterns))
        times = np.array([len(i) for i in ids], np.int64)
        flat = np.array([i for own in ids for i in own], np.int64)
        for shard_id, shard, docs, base, own in _shards(batches):
            _check_context(base, own, longest)
            if trace:
                out = [[] for _ in range(5)]
                for x, own_ids in zip(patterns, ids, strict=True):
                    for level, (symbol, low, high) in enumerate(shard.search(shard.codes_of(x)), 1):
                        at = int(shard.counts[symbol]) if symbol <= shard.sigma else 0
                        for c, v in zip(out, (shard_id, own_ids[0], level, low - at + 1, high - at), strict=True):
                            c.append(v)
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in out], names=["shard_id", "pattern_id", "level", "low_rank", "high_rank"])
                continue
            low, high = shard.search_many(patterns)
            some_ = np.flatnonzero(low < high)
            sizes = np.array([len(patterns[n]) for n in some_], np.int64)
            number, doc, start, end, d = _located(shard, docs, base, own, some_, low[some_], high[some_], sizes, np.zeros(len(some_), np.int64), "pairs")
            which = np.repeat(np.arange(len(number)), times[number])
            inner = np.arange(len(which)) - np.repeat(np.cumsum(times[number]) - times[number], times[number])
            out_ids = flat[(np.cumsum(times) - times)[number[which]] + inner]
            yield pa.RecordBatch.from_arrays([pa.array(a.astype(np.int64)) for a in (doc[which], out_ids, start[which], end[which], d[which])], names=["doc_id", "pattern_id", "start", "end", "distance"])

    return run


def exact_search(index: DataFrame, patterns: DataFrame, trace: bool = False) -> DataFrame:
    """Occurrences without errors, by backward search; ``trace`` gives the range of ranks after each symbol."""
    schema = "shard_id bigint, pattern_id bigint, level bigint, low_rank bigint, high_rank bigint" if trace else HITS
    made = [index.mapInArrow(_exact(some, trace), schema) for some in pattern_passes(patterns, 0)]
    return _union(made) if made else _empty(index, schema)


def _counted(some):
    def run(batches):
        import pyarrow as pa

        patterns, ids = _by_text(some)
        longest = max(map(len, patterns))
        for _, shard, docs, base, own in _shards(batches):
            _check_context(base, own, longest)
            low, high = shard.search_many(patterns)
            many = np.maximum(high - low, 0)
            if (base > 0).any():  # context is in two shards: only ends that this one owns
                at = np.flatnonzero(many)
                sizes = np.array([len(patterns[n]) for n in at], np.int64)
                many = np.bincount(_located(shard, docs, base, own, at, low[at], high[at], sizes, np.zeros(len(at), np.int64), "pairs")[0], minlength=len(patterns))
            rows = [(i, int(m)) for own_ids, m in zip(ids, many, strict=True) if m for i in own_ids]
            yield pa.RecordBatch.from_arrays([pa.array([r[c] for r in rows], pa.int64()) for c in (0, 1)], names=["pattern_id", "occurrences"])

    return run


def count_exact(index: DataFrame, patterns: DataFrame) -> DataFrame:
    """(pattern_id, occurrences) of the patterns that occur: the size of the last range of rows.

    Nothing is located but in shards that hold stretches with context, where some rows belong to another shard.
    """
    schema = "pattern_id bigint, occurrences bigint"
    made = [index.mapInArrow(_counted(some), schema) for some in pattern_passes(patterns, 0)]
    return _union(made).groupBy("pattern_id").agg(F.sum("occurrences").alias("occurrences")) if made else _empty(index, schema)


def index_stats(index: DataFrame) -> DataFrame:
    """Bytes of each part of each shard, and for each symbol."""
    parts = {c: F.length(c) for c in ("bwt", "rank_blocks", "sa_samples", "marked")}
    total = sum(parts.values(), F.lit(0))
    return index.select(F.col("shard_id").cast("bigint").alias("shard_id"), "n", F.col("sigma").cast("bigint").alias("sigma"), *(v.cast("bigint").alias(f"{c}_bytes") for c, v in parts.items()), F.round(total / F.col("n"), 3).alias("bytes_per_symbol"))


def _letters():
    return F.transform(F.sequence(F.lit(1), F.col("sigma")), lambda i: F.substring("alphabet", (i - 1) * 8 + 1, F.lit(8)))


def rows_and_letters(index: DataFrame) -> DataFrame:
    """One row (n, sigma): the rows and the alphabet of the one index that all shards make together; each has a first separator of its own."""
    held = index.where("sigma > 0").agg((F.sum(F.col("n") - 1) + 1).alias("n"), F.size(F.array_distinct(F.flatten(F.collect_set(_letters())))).cast("bigint").alias("sigma"))
    return held.select(F.coalesce("n", F.lit(1)).alias("n"), "sigma")


def index_stats_as_one(index: DataFrame, beta: int | None = None) -> DataFrame:
    """``index_stats`` of the one index that all shards make together, texts in order of doc_id; sequences are in it whole.

    Shards are built and read once and never put together. Which places are kept follows from the texts'
    places, a running sum over ranges of documents.
    """
    from pyspark.sql import Window

    from kdiff.operators.relational import checkpointed

    shards = checkpointed(index.select("n", "sigma", "alphabet", "gamma", "doc_ids", "bases", "sizes"))
    if shards.where(F.exists("bases", lambda b: b > 0)).limit(1).count():
        raise ValueError("the index holds sequences in stretches, whose context would count twice; build it with whole=True")
    texts = shards.select("gamma", F.explode(F.arrays_zip("doc_ids", "sizes")).alias("z")).select("gamma", F.col("z.doc_ids").alias("doc_id"), F.col("z.sizes").alias("size"))
    texts = checkpointed(texts.repartitionByRange("doc_id").withColumn("part", F.spark_partition_id()))
    before = texts.groupBy("part").agg(F.sum(F.col("size") + 1).alias("sum"))
    before = before.select("part", F.coalesce(F.sum("sum").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))  # a row a partition
    inside = F.coalesce(F.sum(F.col("size") + 1).over(Window.partitionBy("part").orderBy("doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    starts = texts.withColumn("inside", inside).join(F.broadcast(before), "part").withColumn("start", F.col("before") + F.col("inside") + 1)
    odd = starts.agg(F.count_if(F.col("start") % F.col("gamma") != 0).alias("odd"))
    one = rows_and_letters(shards).join(F.broadcast(odd)).join(F.broadcast(shards.agg(F.max("gamma").alias("gamma"))))
    n, sigma = F.col("n"), F.col("sigma")
    width = F.lit(beta) if beta else F.when(sigma < 9, rank_width(8)).otherwise(fmindex.BETA)
    parts = {"bwt": n * F.when(sigma < 255, 1).otherwise(4), "rank_blocks": (F.floor(n / width) + 1) * sigma * 4, "sa_samples": (F.floor((n - 1) / F.col("gamma")) + 1 + F.col("odd")) * 8, "marked": (F.floor(n / 64) + 1) * 16}
    total = sum(parts.values(), F.lit(0))
    return one.select(F.lit(0).cast("bigint").alias("shard_id"), n, "sigma", *(v.cast("bigint").alias(f"{c}_bytes") for c, v in parts.items()), F.round(total / n, 3).alias("bytes_per_symbol"))


def reduce_minimal(hits: DataFrame) -> DataFrame:
    """Minimal intervals of any hits, in plain SQL operations: the latest start of each end, if no earlier end starts as late."""
    from pyspark.sql import Window

    latest = hits.groupBy("doc_id", "pattern_id", "end").agg(F.max(F.struct("start", -F.col("distance"))).alias("s"))
    latest = latest.select("doc_id", "pattern_id", F.col("s.start").alias("start"), "end", (-F.col("s")["col2"]).alias("distance"))
    before = F.max("start").over(Window.partitionBy("doc_id", "pattern_id").orderBy("end").rowsBetween(Window.unboundedPreceding, -1))
    return latest.withColumn("before_", before).where(F.col("before_").isNull() | (F.col("before_") < F.col("start"))).drop("before_")


def naive_pairs(corpus: DataFrame, patterns: DataFrame, k: int) -> DataFrame:
    """Every substring of a fitting length against every pattern by the built-in distance; small inputs only."""
    starts = schemas.check_corpus(corpus).where(F.length("seq") > 0).select("doc_id", "seq", F.explode(F.sequence(F.lit(1), F.length("seq"))).alias("start"))
    both = starts.join(F.broadcast(patterns.select(F.col("pattern_id").cast("bigint").alias("pattern_id"), "x").where(F.length("x") > k)))
    sizes = F.sequence(F.greatest(F.length("x") - k, F.lit(1)), F.length("x") + k)
    rows = both.select("doc_id", "pattern_id", "seq", "x", "start", F.explode(sizes).alias("size")).where("start + size - 1 <= length(seq)")
    found = rows.select("doc_id", "pattern_id", F.col("start").cast("bigint").alias("start"), (F.col("start") + F.col("size") - 1).cast("bigint").alias("end"), F.levenshtein("x", F.substring("seq", F.col("start"), F.col("size")), k).cast("bigint").alias("distance"))
    return found.where("distance >= 0")
