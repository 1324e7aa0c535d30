import numpy as np
import pytest
from brute import least_reachable
from pyspark.sql import types as T

from kdiff.llm import embeddings

SCHEMA = T.StructType([T.StructField("vec_id", T.LongType()), T.StructField("embedding", T.ArrayType(T.FloatType())), T.StructField("dim", T.StringType()), T.StructField("label", T.IntegerType())])


def brute(rows, least=0.95):
    good = {i: np.array(v, np.float64) for i, v, *_ in rows if v and all(x is not None and np.isfinite(x) for x in v) and any(v)}
    links = [(a, b) for a in good for b in good if a < b and len(good[a]) == len(good[b]) and good[a] @ good[b] / np.sqrt(good[a] @ good[a]) / np.sqrt(good[b] @ good[b]) >= least]
    n = {i: 0 for i, *_ in rows}
    for a, b in links:
        n[a] += 1
        n[b] += 1
    root = least_reachable(n, links)
    return sorted((i, n[i], root[i], root[i] == i) for i in n)


@pytest.mark.parametrize("interval,leaf", [(4096, 256), (16, 4)])
def test_against_brute_force(spark, monkeypatch, interval, leaf):
    monkeypatch.setattr(embeddings, "INTERVAL", interval)
    monkeypatch.setattr(embeddings, "LEAF", leaf)
    rng = np.random.default_rng(1)
    rows = []
    for _ in range(40):
        base = rng.normal(size=12)
        rows += [(base + rng.normal(size=12) * rng.choice([0.0, 0.05, 0.15])).astype(np.float32).tolist() for _ in range(rng.integers(1, 8))]
    rows += [[1.0, 0.0, 0.5]] * 3 + [rows[0]] * 40 + [(2 * np.array(rows[0])).tolist()] * 3
    rows += [None, [], [0.0] * 12, [float("nan")] * 12, [float("inf")] + [0.0] * 11, [None] + [1.0] * 11]
    data = [(1000 - i, v, "x", 1) for i, v in enumerate(rows)]
    got = sorted(map(tuple, embeddings.GridJoin(spark.createDataFrame(data, SCHEMA)).classes().collect()))
    assert got == brute(data)


def test_empty_table_repeated_rows_and_null_ids(spark):
    assert embeddings.GridJoin(spark.createDataFrame([], SCHEMA)).classes().collect() == []
    data = [(1, [1.0, 2.0], "", 0), (1, [1.0, 2.0], "", 0), (None, [1.0, 2.0], "", 0), (2, [1.0, 2.0], "", 0)]
    got = sorted(map(tuple, embeddings.GridJoin(spark.createDataFrame(data, SCHEMA)).classes().collect()), key=str)
    assert got == [(1, 1, 1, True), (2, 1, 1, False), (None, 0, None, False)]
