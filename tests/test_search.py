import random

import brute_match as bm
import pytest
from pyspark.sql import functions as F

from kdiff.operators import neighbourhood, online, partition
from kdiff.operators import search as se

CORPUS, PATTERNS = "doc_id long, seq string", "pattern_id long, x string"


@pytest.fixture(scope="module")
def data(spark):
    rng = random.Random(12)
    docs = [(i, "".join(rng.choice("acgt") for _ in range(rng.choice([0, 1, 5, 30, 90, 300])))) for i in range(30)]
    docs += [(100, "a" * 40), (101, None), (102, "acgtacg"), (103, "tacgt")]
    seqs = [s for _, s in docs if s and len(s) > 20]
    xs = []
    for i in range(8):
        s = rng.choice(seqs)
        at = rng.randrange(len(s) - 8)
        x = list(s[at : at + 8])
        x[rng.randrange(8)] = rng.choice("acgtn")
        xs.append((i, "".join(x)))
    xs += [(20, xs[0][1]), (21, "aaaaaaaa")]
    corpus, patterns = spark.createDataFrame(docs, CORPUS), spark.createDataFrame(xs, PATTERNS)
    index = se.build_index(corpus, shard_symbols=900, overlap=40, beta=4, gamma=3).persist()
    want = {what: {(d, p, *h) for d, s in docs if s for p, x in xs for h in getattr(bm, what)(s, x, 2)} for what in ("minimal", "ends", "pairs")}
    return corpus, patterns, index, want


def rows(df):
    found = [tuple(r) for r in df.collect()]
    assert len(found) == len(set(found))
    return set(found)


@pytest.mark.parametrize("method", ["dp", "online_cutoff", "online_stretch_linear", "online_stretch_sublinear", "exact_pieces"])
@pytest.mark.parametrize("stretch", [32, 16384])
def test_online_methods(data, method, stretch):
    corpus, patterns, _, want = data
    assert rows(se.search_online(corpus, patterns, 2, method, "minimal", stretch=stretch)) == want["minimal"]
    assert rows(se.search_online(corpus, patterns, 2, method, "ends", stretch=stretch)) == want["ends"]


def test_pairs_best_and_naive(data):
    corpus, patterns, index, want = data
    assert rows(se.search_online(corpus, patterns, 2, "dp", "pairs", stretch=32)) == want["pairs"]
    assert rows(se.tree_search(index, patterns, 2, "none", "pairs")) == want["pairs"]
    naive = se.naive_pairs(corpus, patterns, 2)
    assert rows(naive) == want["pairs"] and rows(se.reduce_minimal(naive)) == want["minimal"]
    best = rows(se.search_online(corpus, patterns, 2, "dp", "best"))
    assert {(d, p, e, v) for d, p, _, e, v in best} == want["ends"]
    for d, p, s, e, v in best:
        assert s == max(a for dd, pp, a, b, w in want["pairs"] if (dd, pp, b, w) == (d, p, e, v))


@pytest.mark.parametrize("prune", ["none", "pattern_suffix", "suffix_list", "similar_paths", "both", "suffix_walk"])
def test_tree_search(data, prune):
    _, patterns, index, want = data
    assert rows(se.tree_search(index, patterns, 2, prune)) == want["minimal"]
    if prune in ("none", "pattern_suffix", "suffix_list"):
        assert rows(se.tree_search(index, patterns, 2, prune, "ends")) == {(d, p, e, v) for d, p, e, v in rows(se.tree_search(index, patterns, 2, prune, "ends"))}
        assert {r[:3] for r in rows(se.tree_search(index, patterns, 2, prune, "ends"))} == {r[:3] for r in want["ends"]}
    else:
        with pytest.raises(ValueError):
            se.tree_search(index, patterns, 2, prune, "ends")


@pytest.mark.parametrize("pieces,inner", [(1, "both"), (2, "pattern_suffix"), (3, "none"), (2, "both")])
def test_two_step(data, pieces, inner):
    corpus, patterns, index, want = data
    assert rows(partition.two_step(index, corpus, patterns, 2, pieces, inner=inner)) == want["minimal"]
    assert rows(partition.two_step(index, corpus, patterns, 2, pieces, inner=inner, output="ends")) == want["ends"]


def test_neighbourhoods(data):
    corpus, patterns, index, want = data
    assert rows(neighbourhood.search_neighbourhood(index, patterns.where("pattern_id < 3"), 2, "acgt")) == {r for r in want["minimal"] if r[1] < 3}
    assert rows(neighbourhood.search_neighbourhood(index, patterns.where("pattern_id < 3"), 2, "acgt", condensed=False)) == {r for r in want["minimal"] if r[1] < 3}
    assert rows(neighbourhood.search_qgrams(corpus, patterns.where("pattern_id < 3"), 2, "acgt")) == {r for r in want["minimal"] if r[1] < 3}
    assert len(neighbourhood.neighbourhood("acgtac", 1, "acgt")) < len(neighbourhood.neighbourhood("acgtac", 1, "acgt", condensed=False))
    with pytest.raises(ValueError):
        neighbourhood.neighbourhood("acgt" * 20, 9, "acgt")


def test_exact_search_and_index(data, spark, tmp_path):
    corpus, patterns, index, _ = data
    docs = {r.doc_id: r.seq or "" for r in corpus.collect()}
    want = {(d, p, i + 1, i + len(x), 0) for p, x in map(tuple, patterns.collect()) for d, s in docs.items() for i in range(len(s)) if s.startswith(x, i)}
    se.write_index(index, f"{tmp_path}/index")
    again = spark.read.parquet(f"{tmp_path}/index")
    assert again.count() == index.count() > 3
    assert rows(se.exact_search(again, patterns)) == want
    counts = {}
    for _, p, *_ in want:
        counts[p] = counts.get(p, 0) + 1
    assert dict(map(tuple, se.count_exact(again, patterns).collect())) == counts
    stats = se.index_stats(again).agg(F.sum("n"), F.max("sigma")).first()
    assert stats[0] >= sum(map(len, docs.values())) and stats[1] == 4


def test_statistics(data):
    corpus, patterns, index, _ = data
    stats = {p: se.tree_search(index, patterns, 2, p, stats=True).agg(F.sum("nodes").alias("nodes"), F.sum("columns").alias("columns")).first() for p in ("none", "pattern_suffix", "similar_paths", "both")}
    assert stats["similar_paths"].nodes < stats["none"].nodes and stats["pattern_suffix"].columns < stats["none"].columns and stats["both"].columns <= stats["similar_paths"].columns
    few = se.search_online(corpus, patterns, 2, "online_cutoff", stats=True).agg(F.sum("cells")).first()[0]
    assert 0 < few < se.search_online(corpus, patterns, 2, "dp", stats=True).agg(F.sum("cells")).first()[0]
    (row,) = partition.two_step_stats(index, corpus, patterns, 2, 2).collect()
    assert row.segments <= row.occurrences and row.mean_segment >= row.mean_window - 2 * 2 - 8


def test_bad_input(data, spark):
    corpus, patterns, index, _ = data
    for bad in ([(1, "")], [(1, None)], [(1, "ac")]):
        with pytest.raises(ValueError):
            se.search_online(corpus, spark.createDataFrame(bad, PATTERNS), 2)
    with pytest.raises(ValueError):
        partition.two_step(index, corpus, patterns, 6, 3)
    with pytest.raises(ValueError):
        se.tree_search(index, patterns, 2, "similar_paths", "ends")
    with pytest.raises(ValueError):
        se.search_online(corpus.withColumnRenamed("seq", "s"), patterns, 2)
    with pytest.raises(Exception, match="larger overlap"):
        se.exact_search(se.build_index(corpus, shard_symbols=80, overlap=4), patterns).collect()
    none = spark.createDataFrame([], PATTERNS)
    assert se.search_online(corpus, none, 2).collect() == [] and se.tree_search(index, none, 2).collect() == []
    assert se.search_online(spark.createDataFrame([], CORPUS), patterns, 2).collect() == []


def test_choice_of_pieces_and_pigeonhole():
    assert [partition.choose_l(k, 4) for k in (1, 5, 6, 20, 45)] == [1, 1, 2, 4, 8]
    assert [partition.choose_l(k, 27) for k in (2, 3, 10)] == [1, 2, 4]
    rng = random.Random(3)
    for _ in range(300):
        x = "".join(rng.choice("ab") for _ in range(rng.randrange(4, 12)))
        s = "".join(rng.choice("ab") for _ in range(rng.randrange(1, 14)))
        assert partition.pigeonhole_holds(x, s, rng.randrange(1, 5), rng.randrange(0, 5))


def test_a_scan_is_not_shuffled_and_the_index_is_searched_in_place(data, spark, tmp_path, capsys):
    _, patterns, index, _ = data
    wide = spark.range(64).selectExpr("id as doc_id", "repeat('acgt', 20) as seq").repartition(32)
    wide.write.parquet(f"{tmp_path}/wide")
    source = spark.read.option("maxPartitionBytes", "1").parquet(f"{tmp_path}/wide")
    if source.rdd.getNumPartitions() >= spark.sparkContext.defaultParallelism:
        se.search_online(source, patterns, 2, "exact_pieces").explain()
        assert "Exchange" not in capsys.readouterr().out
    se.write_index(index, f"{tmp_path}/index")
    se.tree_search(spark.read.parquet(f"{tmp_path}/index"), patterns, 2).explain()
    assert "Exchange" not in capsys.readouterr().out


def scans(df):
    return df._jdf.queryExecution().optimizedPlan().toString().count("MapInArrow")


def test_all_scans_of_all_k_read_the_text_twice(data):
    corpus, patterns, _, _ = data
    runs = [(method, k) for method in online.METHODS for k in (1, 2)]
    made = se.search_online_runs(corpus, patterns, runs)
    assert scans(made) == 2
    got = {(r.method, r.k, *(r[c] for c in ("doc_id", "pattern_id", "start", "end", "distance"))) for r in made.collect()}
    assert got == {(method, k, *map(int, h)) for method, k in runs for h in rows(se.search_online(corpus, patterns, k, method))}


def test_neighbours_are_made_once(data):
    _, patterns, index, _ = data
    assert scans(neighbourhood.search_neighbourhood(index, patterns.where("pattern_id < 3"), 1, "acgt")) == scans(se.exact_search(index, patterns))
