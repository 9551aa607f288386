import subprocess
import sys
from pathlib import Path

import pytest

import __spark_entry__

ROOT = Path(__file__).resolve().parent.parent
COMPARED = (
    "build_rule", "dense_ids", "hypergraph_stats", "op_push_weighted", "op_bucket_order", "prefix_sum", "hypertree_e", "rank_entropy", "bc_source",
    "coreness_fixpoint", "hyperedge_overlap", "event_in_window", "prev_event_asof", "degree_cube", "session_groups", "parts_except",
)


def test_entry_and_names(spark):
    queries, sql = __spark_entry__.queries(), __spark_entry__.oracle_sql()
    assert set(sql) <= set(queries) and len(sql) > 80
    rows = __spark_entry__.entry(spark)
    assert rows.columns == ["vertex_id", "rank"] and rows.count() == 200


@pytest.mark.parametrize("name", COMPARED)
def test_against_sql(spark, sf, name):
    import duckdb

    view = duckdb.connect()
    for path in Path(sf).glob("*.parquet"):
        view.execute(f"create view {path.stem} as select * from '{path}'")
    frame = __spark_entry__.queries()[name](spark, sf)
    names = sorted(frame.columns)
    want = view.execute(__spark_entry__.oracle_sql()[name])
    columns = [c[0] for c in want.description]
    assert sorted(columns) == names
    want = sorted([tuple(r[columns.index(n)] for n in names) for r in want.fetchall()], key=repr)
    got = sorted([tuple(r[n] for n in names) for r in frame.collect()], key=repr)
    assert len(got) == len(want)
    for a, b in zip(got, want):
        assert a == pytest.approx(b) if all(isinstance(x, (int, float)) for x in a) else a == b


def test_rest_works_without_the_subpackage(tmp_path):
    """The engine imports nothing of the pipeline operators."""
    for source in (ROOT / "incidence_engine").rglob("*.py"):
        if "llm" not in source.relative_to(ROOT).parts:
            assert "incidence_engine.llm" not in source.read_text()
    code = (
        "import sys, importlib.util as u\n"
        "find = u.find_spec\n"
        "class Hide:\n"
        "    def find_spec(self, name, *a):\n"
        "        if name.startswith('incidence_engine.llm') or name == 'corpus_pipeline':\n"
        "            raise ModuleNotFoundError(name)\n"
        "sys.meta_path.insert(0, Hide())\n"
        "import __spark_entry__ as e\n"
        "print(len(e.queries()), [q for q in e.queries() if q == 'pipeline' or q[:2] == 'op' and q[2].isdigit()])\n"
    )
    done = subprocess.run([sys.executable, "-c", code], cwd=ROOT, capture_output=True, text=True, timeout=120)
    assert done.returncode == 0, done.stderr
    assert done.stdout.strip().endswith("[]") and int(done.stdout.split()[0]) > 80
