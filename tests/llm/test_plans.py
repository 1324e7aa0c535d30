"""Operators that must be native have no Python in their plans; no plan has a Cartesian product."""

from pathlib import Path

import pytest

from kdiff.llm import registry

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not Path(SF).exists(), reason="test tables are not here")


@pytest.mark.parametrize("name", ["op1_license_scan", "op2_secret_scan", "op5_mixing", "op10_url_filter"])
def test_native(spark, name, capsys):
    registry.QUERIES[name](spark, SF).explain()
    plan = capsys.readouterr().out
    assert not [w for w in ("Python", "Pandas", "Arrow") if w in plan.replace("pythonUDF", "")], plan


@pytest.mark.parametrize("name", ["op4_ngram_jaccard_join", "op7_bpe", "op8_substring_dedup", "op9_embedding_grid_join"])
def test_no_cartesian_product(spark, name, capsys):
    registry.QUERIES[name](spark, SF).explain()
    plan = capsys.readouterr().out
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
