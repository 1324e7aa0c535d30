from pathlib import Path

import pytest

from kdiff import catalog
from kdiff.plans import experiments as ex
from kdiff.plans import workloads as w

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not Path(SF).exists(), reason="test tables are not here")


def values(rows):
    return {(r[2], r[4], r[5], r[6]): r[7] for r in rows}


def test_methods_agree_and_nodes_grow(spark):
    got = values(ex.small_k(spark, SF, names=("events5",), ks=(1, 2), n=5))
    for k in (1, 2):
        assert len({v for (_, kk, _, metric), v in got.items() if kk == k and metric == "hits"}) == 1
    nodes = values(ex.node_counts(spark, SF, "events5", ks=(1, 2), n=5))
    for prune in ("none", "both"):
        assert nodes[prune, 1, None, "nodes_per_pattern"] < nodes[prune, 2, None, "nodes_per_pattern"]
    assert nodes["both", 2, None, "columns_per_pattern"] < nodes["none", 2, None, "columns_per_pattern"]


def test_two_step_experiments(spark):
    got = values(ex.vary_l(spark, SF, names=("doc4",), ks=(20,), pieces=(10,), n=10))
    assert got["two_step", 20, 10, "hits"] == got["two_step", 20, 21, "hits"] >= 10
    assert got["two_step", 20, 10, "segments"] <= got["two_step", 20, 10, "occurrences"]
    assert ex.metrics(spark, SF, "index_build", names=("sign4",)).count() == 3


def test_a_method_over_its_budget_is_left_out_and_said_so(spark):
    got = values(ex.small_k(spark, SF, names=("events5",), ks=(1, 2), methods=("exact_pieces", "tree_search"), n=3, budget=0.0))
    assert got["tree_search", 2, None, "left_out"] == 1 and ("tree_search", 1, None, "seconds") in got


def test_contamination(spark):
    rows = w.contamination_scan(spark, SF).collect()
    assert rows and all(r.hits >= r.docs >= 1 and r.least <= 4 for r in rows)


def test_vary_m_is_registered_with_all_patterns_and_lengths(spark, monkeypatch):
    asked = []
    reads = w.reads
    monkeypatch.setattr(w, "reads", lambda *a: asked.append(a[-1]) or reads(*a))
    rows = catalog.QUERIES["vary_m"](spark, SF).collect()
    assert sorted(r.m for r in rows) == [100, 150, 200, 250, 300] and asked == [100] * 5
