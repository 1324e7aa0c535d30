import subprocess
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parent.parent
SF = "/root/testdata/sf0.001"
needs_tables = pytest.mark.skipif(not Path(SF).exists(), reason="test tables are not here")

CHECK = """
import sys
class Gone:
    def find_spec(self, name, path=None, target=None):
        if name.startswith("kdiff.llm") or name == "corpus_pipeline":
            raise ModuleNotFoundError(name)
sys.meta_path.insert(0, Gone())
import __spark_entry__ as e
names = list(e.queries())
assert names and not [n for n in names if n.startswith("op") and n[2].isdigit()] and "pipeline" not in names
assert set(e.oracle_sql()) <= set(names)
"""


def test_entry_imports_without_session_and_without_the_optional_part():
    subprocess.run([sys.executable, "-c", CHECK], cwd=ROOT, check=True)


def test_nothing_else_imports_the_optional_part():
    for path in (ROOT / "kdiff").rglob("*.py"):
        if "llm" not in path.relative_to(ROOT).parts:
            assert "kdiff.llm" not in path.read_text() and "corpus_pipeline" not in path.read_text(), path


@needs_tables
def test_flagship(spark):
    import __spark_entry__ as e

    rows = e.entry(spark).collect()
    assert rows and all(r.distance <= 6 and r.start <= r.end for r in rows)


@needs_tables
@pytest.mark.parametrize("name", ["dp_ends", "tree_both_minimal", "two_step_minimal", "flags_minimal", "exact_positions", "hit_asof_event", "hits_by_lang_cube", "read_truth", "fuzzy_lookup", "streaming_motif", "rank_table"])
def test_queries_equal_their_sql(spark, name):
    import duckdb

    import __spark_entry__ as e

    con = duckdb.connect()
    con.execute("set TimeZone='UTC'")
    for path in Path(SF).glob("*.parquet"):
        con.execute(f"create view {path.stem} as select * from '{path}'")
    df = e.queries()[name](spark, SF)
    sql = con.sql(e.oracle_sql()[name])
    order = [sql.columns.index(c) for c in df.columns]
    assert sorted(map(repr, map(tuple, df.collect()))) == sorted(repr(tuple(r[i] for i in order)) for r in sql.fetchall())


@needs_tables
def test_simulated_reads_are_found_again(spark):
    import __spark_entry__ as e

    (row,) = e.queries()["reads_found"](spark, SF).collect()
    assert row.reads == row.found > 0
