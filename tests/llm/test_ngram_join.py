import random

import numpy as np
import pytest
from brute import jaccard_components
from pyspark.sql import types as T

from kdiff.llm import wordhash as wh
from kdiff.llm.ngram_join import NgramJoin

SCHEMA = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("tok", T.StringType()), T.StructField("n", T.IntegerType())])


def classes(spark, rows, **how):
    docs = spark.createDataFrame([(i, t, "clash", 1) for i, t in rows], SCHEMA)
    return sorted(tuple(r) for r in NgramJoin(docs, **how).classes().select("doc_id", "n_shingles", "component_id").collect())


@pytest.mark.parametrize("n,num", [(3, 90), (5, 80)])
def test_against_brute_force(spark, n, num):
    rng = random.Random(n)
    vocab = [f"w{i}" for i in range(200)] + ["É", "ß"]
    passage = [rng.choice(vocab) for _ in range(60)]
    rows = []
    for g in range(25):
        base = [rng.choice(vocab) for _ in range(rng.choice([1, 2, 4, 9, 40, 120, 300]))]
        if g % 3 == 0:
            base = passage + base
        for _ in range(rng.choice([1, 2, 12])):
            copy = list(base)
            for _ in range(rng.choice([0, 0, 1, 2, 3])):
                copy[rng.randrange(len(copy))] = rng.choice(vocab)
            rows.append((len(rows) + 5, ("\n" if g % 2 else " ").join(copy).upper() if rng.random() < 0.2 else " ".join(copy)))
    rows += [(1000, None), (1001, ""), (1002, " \t\n"), (1003, "")]
    want = jaccard_components(rows, n, num, 100)
    assert classes(spark, rows, n=n, num=num) == sorted((i, *v) for i, v in want.items())


def test_large_group_of_near_copies(spark):
    rng = random.Random(1)
    base = [f"x{rng.randrange(10**6)}" for _ in range(150)]
    rows = []
    for i in range(120):
        copy = list(base)
        for _ in range(rng.choice([1, 2])):
            copy[rng.randrange(150)] = f"y{i}"
        rows.append((i, " ".join(copy)))
    want = jaccard_components(rows, 3, 90, 100)
    assert classes(spark, rows, n=3, num=90) == sorted((i, *v) for i, v in want.items())


def test_empty_table_null_ids_and_repeated_rows(spark):
    assert classes(spark, []) == []
    text = "one two three four five six seven"
    docs = spark.createDataFrame([(None, text, "", 1), (3, text, "", 1), (3, text, "", 1), (2, text, "", 1)], SCHEMA)
    rows = sorted(map(tuple, NgramJoin(docs).classes().collect()), key=str)
    assert rows == [(2, 3, 2), (3, 3, 2), (3, 3, 2), (None, 3, None)]


def test_slices_of_fewer_words_than_a_shingle():
    for many in range(1, 7):
        raw = np.frombuffer(" ".join("abcdefg"[:many]).encode(), np.uint8)
        doc, hashes, _, _ = wh.words(raw, np.array([0, len(raw)]), fold=True)
        assert len(wh.shingles(doc, hashes, 5)[1]) == max(1, many - 4)
