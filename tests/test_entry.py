import importlib.util
import subprocess
import sys
from pathlib import Path

import pytest

ROOT = Path(__file__).resolve().parent.parent


def test_contract(spark):
    import __spark_entry__ as e

    names, sql = e.queries(), e.oracle_sql()
    assert set(sql) <= set(names) and len(names) > 100
    df = e.entry(spark)
    assert df.columns == ["node_id", "x", "y", "z", "e_low", "degree"] and df.count() > 0


@pytest.mark.parametrize("name", ["flat_cut_edges", "links_similar", "tilted_resolved_edges", "page_access_tilted", "join_box_range", "win_moving", "stream_cells"])
def test_against_sql(spark, name):
    import duckdb

    import __spark_entry__ as e

    folder = "/root/testdata/sf0.001"
    con = duckdb.connect()
    for f in Path(folder).glob("*.parquet"):
        con.execute(f"CREATE VIEW {f.stem} AS SELECT * FROM '{f}'")
    df = e.queries()[name](spark, folder)
    got = sorted(str(tuple(r[c] for c in sorted(df.columns))) for r in df.collect())
    cur = con.execute(e.oracle_sql()[name])
    order = sorted(range(len(cur.description)), key=lambda i: cur.description[i][0])
    assert got == sorted(str(tuple(r[i] for i in order)) for r in cur.fetchall())


def test_imports_without_the_text_operators(tmp_path):
    """The rest works where the optional subpackage and the pipeline are gone."""
    for f in ROOT.rglob("*.py"):
        rel = f.relative_to(ROOT)
        if "llm" not in rel.parts and rel.name != "corpus_pipeline.py" and ".git" not in rel.parts:
            (tmp_path / rel).parent.mkdir(parents=True, exist_ok=True)
            (tmp_path / rel).write_text(f.read_text())
    code = "import __spark_entry__ as e; q = e.queries(); assert 'flat_cut' in q and 'pipeline' not in q; e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env={"PATH": "/usr/bin:/bin", "PYTHONPATH": str(tmp_path)})
    assert importlib.util.find_spec("meshlod") is not None


@pytest.mark.parametrize("name", ["asof_version", "fn_date_axis", "fn_json_props", "fn_array_links", "scan_csv_round_trip"])
def test_whole_tables_against_sql(spark, name):
    import __spark_entry__ as e

    test_against_sql(spark, name)
    whole = e.queries()[name](spark, "/root/testdata/sf0.001").count()
    table = {"fn_date_axis": "orders", "fn_json_props": "events", "scan_csv_round_trip": "part"}.get(name)
    assert whole > 0 and (table is None or whole == spark.read.parquet(f"/root/testdata/sf0.001/{table}.parquet").count())
