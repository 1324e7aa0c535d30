"""What is said of a whole collection is the same in one shard and in many."""

import random

import brute_match as bm
import pytest

from kdiff.operators import partition
from kdiff.operators import search as se

SYMBOLS = 60


def collection(spark):
    rng = random.Random(5)
    rows = [(i, "".join(rng.choice("abc" if i % 4 else "abd") for _ in range(rng.randrange(4, 30)))) for i in range(40)]
    return rows, spark.createDataFrame(rows, "doc_id long, seq string")


@pytest.mark.parametrize("shard", [1 << 20, SYMBOLS])
def test_trace_of_all_shards(spark, shard):
    rows, corpus = collection(spark)
    patterns = [(1, "abca"), (2, "dab"), (3, "cdc"), (4, "cezb"), (5, "abca"), (6, "zz")]
    got = sorted(map(tuple, se.exact_trace(se.build_index(corpus, shard, whole=True), spark.createDataFrame(patterns, "pattern_id long, x string")).collect()))
    suffixes, want = [s[i:] for _, s in rows for i in range(len(s))], []
    for i, x in patterns:
        for level in range(1, len(x) + 1):
            y = x[-level:]
            low, many = sum(t < y and t[0] == y[0] for t in suffixes), sum(t.startswith(y) for t in suffixes)
            want.append((i, level, low + 1, low + many))
            if not many:
                break
    assert got == sorted(want)


def test_a_sequence_in_stretches_is_refused(spark):
    corpus = spark.createDataFrame([(1, "ab" * 500)], "doc_id long, seq string")
    patterns = spark.createDataFrame([(1, "abab")], "pattern_id long, x string")
    with pytest.raises(Exception, match="whole=True"):
        se.exact_trace(se.build_index(corpus, 100, overlap=20), patterns).collect()
    assert [r.high_rank - r.low_rank + 1 for r in se.exact_trace(se.build_index(corpus, 100, overlap=20, whole=True), patterns).orderBy("level").collect()] == [500, 500, 499, 499]


def nodes_of(rows, x, k):
    """{path: column} of the tree without pruning, by its definition."""
    z, grams = x[::-1], {s[i:j][::-1] for _, s in rows for i in range(len(s)) for j in range(i + 1, min(len(s), i + len(x) + k) + 1)}
    column = lambda path: [bm.distance(path, z[:i]) for i in range(len(z) + 1)]
    found, todo = {}, [""]
    while todo:
        path = todo.pop()
        found[path] = d = column(path)
        if d[-1] > k and min(d) <= k and len(path) < len(x) + k:
            todo += [path + c for c in "abcd" if path + c in grams]
    return found


@pytest.mark.parametrize("shard", [1 << 20, SYMBOLS])
def test_nodes_of_all_shards(spark, shard):
    rows, corpus = collection(spark)
    patterns = [(1, "abca"), (2, "dabb"), (3, "abca"), (4, "bcacb")]
    made = se.tree_nodes(se.build_index(corpus, shard, whole=True), spark.createDataFrame(patterns, "pattern_id long, x string"), 1, columns=True)
    got = sorted((r.pattern_id, r.path, r.level, list(r.d)) for r in made.collect())
    assert got == sorted((i, path, len(path), d) for i, x in patterns for path, d in nodes_of(rows, x, 1).items())


def test_figures_of_the_index_as_one(spark):
    _, corpus = collection(spark)
    alone = se.build_index(corpus, whole=True)
    want = tuple(se.index_stats(alone).first())
    for shard in (1 << 20, SYMBOLS):
        index = se.build_index(corpus, shard, whole=True)
        assert (index.count() > 1) == (shard == SYMBOLS)
        assert tuple(se.index_stats_as_one(index).first()) == want


def test_counts_of_the_two_steps_take_one_search(spark):
    rows, corpus = collection(spark)
    patterns = spark.createDataFrame([(1, "abcabcab"), (2, "dabbadab")], "pattern_id long, x string")
    made = partition.two_step_stats(se.build_index(corpus), corpus, patterns, 2, 2)
    assert made._jdf.queryExecution().optimizedPlan().toString().count("MapInArrow") == 1
    wins = partition.windows(partition.filter_step(se.build_index(corpus), partition.split_pattern(patterns, 2, 2)), 2).collect()
    got = made.first()
    assert got.occurrences == len(wins) > 0
    assert got.mean_window == round(sum(w.high - w.low + 1 for w in wins) / len(wins), 1)
    assert got.symbols == sum(len(s) for _, s in rows)
