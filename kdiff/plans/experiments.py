"""Runs the experiments and prints their tables: ``python -m kdiff.plans.experiments NAME [--sf-dir DIR]``.

Every figure is a row of (experiment, dataset, method, m, k, l, metric, value). Seconds are wall time of this
session; counts (nodes, columns, cells, segments) are what can be compared between machines.
"""

from __future__ import annotations

import argparse
import time
from collections.abc import Callable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kdiff.operators import partition
from kdiff.operators import search as se
from kdiff.plans import cost
from kdiff.plans import workloads as w
from kdiff.sources.corpus import load

METRICS = "experiment string, dataset string, method string, m bigint, k bigint, l bigint, metric string, value double"
NAMES = ("doc4", "doc27", "conv27", "flags6", "events5")
#: Stand-ins with sequences of 300 symbols and more.
LONG = ("doc4", "doc27", "conv27", "flags6")
MANY = (20, 25, 30, 35, 40, 45)
#: Seconds after which a method is left out for larger k.
BUDGET = 600.0
Row = tuple


def _seconds(df: DataFrame) -> tuple[float, int]:
    start = time.perf_counter()
    rows = df.count()
    return time.perf_counter() - start, rows


class Bench:
    """Inputs of one dataset, prepared once."""

    def __init__(self, spark: SparkSession, sf_dir: str, name: str, length: int | None = None, errors: int = 1, n: int = 100):
        self.name, self.m, self.n = name, length or w.LENGTHS[name], n
        self.sigma = len(w.LETTERS[name])
        self.corpus = load(spark, sf_dir, name).persist()
        self.symbols = self.corpus.agg(F.sum(F.length("seq"))).first()[0] or 0
        start = time.perf_counter()
        self.index = se.build_index(self.corpus, overlap=max(512, 3 * self.m)).persist()
        self.index.count()
        self.built = time.perf_counter() - start
        self.patterns = w.reads(spark, sf_dir, name, self.m, errors, n).select("pattern_id", "x").persist()
        self.patterns.count()

    def close(self) -> None:
        for df in (self.corpus, self.index, self.patterns):
            df.unpersist()

    def row(self, experiment, method, k, pieces, metric, value) -> Row:
        return experiment, self.name, method, self.m, k, pieces, metric, float(value)


def index_build(spark, sf_dir, names=NAMES) -> Iterator[Row]:
    """Seconds to build the index of each stand-in, symbols a second, and bytes a symbol."""
    for name in names:
        b = Bench(spark, sf_dir, name)
        yield b.row("index_build", "build", None, None, "symbols", b.symbols)
        yield b.row("index_build", "build", None, None, "seconds", b.built)
        size = b.index.agg(sum((F.sum(F.length(c)) for c in ("bwt", "rank_blocks", "sa_samples", "marked")), F.lit(0))).first()[0]
        yield b.row("index_build", "build", None, None, "bytes_per_symbol", size / max(1, b.symbols))
        b.close()


def small_k(spark, sf_dir, names=NAMES, ks=(1, 2, 3, 4, 5, 6, 7), methods=(*w.ONLINE, "tree_search", "two_step", "suffix_walk", "suffix_tree_walk"), n: int = 100, budget: float = BUDGET) -> Iterator[Row]:
    """Methods on simulated reads as k grows, and each one's ratio to the tree search; the neighbourhood methods have an experiment of their own.

    A method that took longer than ``budget`` seconds, or that refuses a k, is left out from then on, with a row that says so.
    """
    for name in names:
        b, over = Bench(spark, sf_dir, name, n=n), set()
        for k in ks:
            taken = {}
            for method in methods:
                if method in over:
                    yield b.row("small_k", method, k, None, "left_out", 1)
                    continue
                try:
                    taken[method], hits = _seconds(w.run_method(method, b.corpus, b.index, b.patterns, k, name))
                except ValueError:  # the neighbourhood is too large to be made
                    over.add(method)
                    yield b.row("small_k", method, k, None, "refused", 1)
                    continue
                if taken[method] > budget:
                    over.add(method)
                yield b.row("small_k", method, k, None, "seconds", taken[method])
                yield b.row("small_k", method, k, None, "hits", hits)
            for method in taken if "tree_search" in taken else ():
                yield b.row("small_k", method, k, None, "times_tree_search", taken[method] / taken["tree_search"])
        b.close()


def neighbourhoods(spark, sf_dir, name="events5", ks=(1, 2), length=10) -> Iterator[Row]:
    """The neighbourhood methods beside the tree search, on short patterns."""
    b = Bench(spark, sf_dir, name, length)
    for k in ks:
        for method in ("condensed", "full_neighbourhood", "suffix_walk", "tree_search"):
            seconds, hits = _seconds(w.run_method(method, b.corpus, b.index, b.patterns, k, name))
            yield b.row("neighbourhoods", method, k, None, "seconds", seconds)
            yield b.row("neighbourhoods", method, k, None, "hits", hits)
    b.close()


def node_counts(spark, sf_dir, name="doc4", ks=(1, 2, 3, 4, 5, 6, 7), n: int = 100, budget: float = BUDGET) -> Iterator[Row]:
    """Nodes, columns and range steps for each pattern by k and pruning, beside the model's bounds; ``budget`` as for small k."""
    b, over = Bench(spark, sf_dir, name, n=n), set()
    for k in ks:
        for prune in ("none", "pattern_suffix", "similar_paths", "both", "suffix_walk"):
            if prune in over:
                yield b.row("node_counts", prune, k, None, "left_out", 1)
                continue
            start = time.perf_counter()
            stats = se.tree_search(b.index, b.patterns, k, prune, stats=True)
            total = stats.agg(*(F.sum(c).alias(c) for c in ("nodes", "columns", "cells", "steps", "cut_similar", "to_suffix"))).first().asDict()
            if time.perf_counter() - start > budget:
                over.add(prune)
            for metric, value in total.items():
                yield b.row("node_counts", prune, k, None, f"{metric}_per_pattern", (value or 0) / b.n)
        yield b.row("node_counts", "model", k, None, "node_bound", cost.bounds(k, b.sigma)[0])
        yield b.row("node_counts", "model", k, None, "leaf_bound", cost.leaf_bound(b.m, k, b.sigma))
    b.close()


def _two_step(b: Bench, experiment: str, k: int, pieces: int) -> Iterator[Row]:
    split = partition.split_pattern(b.patterns, pieces, k)
    found = partition.filter_step(b.index, split).persist()
    step1, occurrences = _seconds(found)
    merged = partition.merge_intervals(partition.windows(found, k)).persist()
    step2, hits = _seconds(partition.verify(merged, b.corpus, b.patterns, k))
    size = merged.agg(F.count("*"), F.avg(F.col("high") - F.col("low") + 1), F.sum(F.col("high") - F.col("low") + 1)).first()
    share = (size[2] or 0) / max(1, b.symbols * b.n)
    for metric, value in (("step1_seconds", step1), ("step2_seconds", step2), ("occurrences", occurrences), ("segments", size[0]), ("mean_segment", size[1] or 0), ("surviving_share", share), ("hits", hits)):
        yield b.row(experiment, "two_step", k, pieces, metric, value)
    found.unpersist()
    merged.unpersist()


def _online(b: Bench, experiment: str, k: int, methods) -> Iterator[Row]:
    for method in methods:
        seconds, hits = _seconds(w.run_method(method, b.corpus, b.index, b.patterns, k, b.name))
        yield b.row(experiment, method, k, None, "seconds", seconds)
        yield b.row(experiment, method, k, None, "hits", hits)


def large_k(spark, sf_dir, names=LONG, ks=MANY, pieces=10, online=w.LARGE_K[1:], n: int = 100) -> Iterator[Row]:
    """Two-step search against online methods for many errors, with the seconds of both steps and the segments."""
    for name in names:
        b = Bench(spark, sf_dir, name, 300, 10, n)
        for k in ks:
            yield from _two_step(b, "large_k", k, pieces)
            yield from _online(b, "large_k", k, online)
        b.close()


def vary_l(spark, sf_dir, names=("doc4", "doc27", "conv27"), ks=MANY, pieces=(10, 12, 15), n: int = 100) -> Iterator[Row]:
    """Two-step search by number of pieces, k + 1 of which occur without errors, and the join on those."""
    for name in names:
        b = Bench(spark, sf_dir, name, 300, 10, n)
        for k in ks:
            for count in (*pieces, k + 1):
                yield from _two_step(b, "vary_l", k, count)
            yield from _online(b, "vary_l", k, ("exact_piece_join",))
        b.close()


def vary_m(spark, sf_dir, names=LONG, lengths=(100, 150, 200, 250, 300), k=10, pieces=5, online=w.LARGE_K[1:], n: int = 100) -> Iterator[Row]:
    """Two-step search and online methods by length of the patterns."""
    for name in names:
        for m in lengths:
            b = Bench(spark, sf_dir, name, m, 5, n)
            yield from _two_step(b, "vary_m", k, pieces)
            yield from _online(b, "vary_m", k, online)
            b.close()


EXPERIMENTS: dict[str, Callable[..., Iterator[Row]]] = {f.__name__: f for f in (index_build, small_k, neighbourhoods, node_counts, large_k, vary_l, vary_m)}


def metrics(spark: SparkSession, sf_dir: str, name: str, **how) -> DataFrame:
    """One experiment's figures as a DataFrame."""
    return spark.createDataFrame(list(EXPERIMENTS[name](spark, sf_dir, **how)), METRICS)


def main() -> None:
    parser = argparse.ArgumentParser(description=__doc__.splitlines()[0])
    parser.add_argument("name", choices=[*EXPERIMENTS, "all"])
    parser.add_argument("--sf-dir", default="/root/testdata/sf0.01")
    parser.add_argument("--budget", type=float, default=BUDGET)
    args = parser.parse_args()
    spark = SparkSession.builder.config("spark.driver.memory", "8g").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    for name in EXPERIMENTS if args.name == "all" else [args.name]:
        how = {"budget": args.budget} if name in ("small_k", "node_counts") else {}
        for row in EXPERIMENTS[name](spark, args.sf_dir, **how):
            print(" | ".join("" if x is None else f"{x:.6g}" if isinstance(x, float) else str(x) for x in row), flush=True)


if __name__ == "__main__":
    main()
