"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import sys
import time
from pathlib import Path

HERE = Path(__file__).resolve().parent
sys.path.insert(0, str(HERE))
os.environ["PYTHONPATH"] = f"{HERE}:{os.environ.get('PYTHONPATH', '')}"


def main() -> None:
    from pyspark.sql import SparkSession
    from pyspark.sql import functions as F

    sf_dir = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.driver.memory", "10g").config("spark.sql.shuffle.partitions", cpus).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false")
        .config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from kdiff.operators import partition
    from kdiff.operators import search as se
    from kdiff.plans import workloads as w
    from kdiff.sources.corpus import load

    seconds: dict[str, float] = {}
    counts: dict[str, float] = {}

    def timed(name, df, count=None):
        start = time.perf_counter()
        rows = df.agg(*(count or [F.count("*").alias("rows")])).first().asDict()
        seconds[name] = round(time.perf_counter() - start, 3)
        counts.update({f"{name}.{k}": v for k, v in rows.items()})

    corpus = load(spark, sf_dir, "doc4").persist()
    symbols = corpus.agg(F.sum(F.length("seq"))).first()[0]
    index = se.build_index(corpus).persist()
    timed("index_build", index, [F.sum("n").alias("symbols"), F.count("*").alias("shards")])
    short = w.reads(spark, sf_dir, "doc4", 100, 1, 20).select("pattern_id", "x").persist()
    long = w.reads(spark, sf_dir, "doc4", 300, 10, 10).select("pattern_id", "x").persist()
    short.count(), long.count()
    timed("exact_search", se.exact_search(index, short))
    for k in (1, 2, 3, 4):
        timed(f"tree_search_k{k}", se.tree_search(index, short, k))
    for k in (1, 2, 3):
        timed(f"nodes_k{k}", se.tree_search(index, short, k, "none", stats=True), [F.sum("nodes").alias("nodes"), F.countDistinct("shard_id").alias("shards")])
    timed("suffix_walk_k2", se.tree_search(index, short, 2, "suffix_walk"))
    for method in ("online_cutoff", "online_stretch_linear", "online_stretch_sublinear", "exact_pieces"):
        timed(f"{method}_k4", se.search_online(corpus, short, 4, method))
    for k in (20, 30):
        timed(f"two_step_k{k}", partition.two_step(index, corpus, long, k, 10))
    timed("two_step_k20_l12", partition.two_step(index, corpus, long, 20, 12))
    timed("exact_pieces_k20", se.search_online(corpus, long, 20, "exact_pieces"))
    timed("contamination_scan", w.contamination_scan(spark, sf_dir))
    timed("event_motif", w.event_motif(spark, sf_dir))
    timed("fuzzy_lookup", w.fuzzy_lookup(spark, sf_dir))
    out = {"metric": "total seconds of the headline queries", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": Path(sf_dir).name.removeprefix("sf"), "symbols": symbols, "counts": counts}
    out["index_symbols_per_second"] = round(symbols / seconds["index_build"])
    print(json.dumps(out))


if __name__ == "__main__":
    main()
