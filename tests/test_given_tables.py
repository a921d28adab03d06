"""Registered queries against their SQL on tables other than the given ones."""

from pathlib import Path

import pytest

GIVEN = "/root/testdata/sf0.001"


def same_as_sql(spark, name, folder, empty=False):
    """The query's rows, which must be those of its SQL on the tables of a folder."""
    import duckdb

    import __spark_entry__ as e

    con = duckdb.connect()
    for f in Path(folder).glob("*.parquet"):
        con.execute(f"CREATE VIEW {f.stem} AS SELECT * FROM '{f}'")
    df = e.queries()[name](spark, str(folder))
    cols, rows = sorted(df.columns), df.collect()
    cur = con.execute(e.oracle_sql()[name])
    at = {d[0]: i for i, d in enumerate(cur.description)}
    assert cols == sorted(at)
    assert sorted(str(tuple(r[c] for c in cols)) for r in rows) == sorted(str(tuple(r[at[c]] for c in cols)) for r in cur.fetchall())
    assert empty or rows
    return rows


def lines(folder, select):
    """A folder whose lineitem is a query on the given one, ``t``."""
    import duckdb

    duckdb.execute(f"COPY (WITH t AS (SELECT * FROM '{GIVEN}/lineitem.parquet') {select}) TO '{folder}/lineitem.parquet' (FORMAT parquet)")
    return folder


def test_flat_cut_pages_above_the_largest_level(spark, tmp_path):
    """A smooth surface has no error up to the level of the cut: its root alone is in use, and has to be found."""
    rows = same_as_sql(spark, "flat_cut_pages", lines(tmp_path, "SELECT * REPLACE (l_extendedprice / 1000 AS l_extendedprice) FROM t"))
    assert len(rows) == 1


def halves_differ(spark, name, folder):
    """The query's result comes from lineitem: other rows, other results."""
    half = lines(folder, "SELECT * FROM t WHERE l_orderkey % 2 = 0 AND l_partkey < 60")
    a, b = same_as_sql(spark, name, GIVEN), same_as_sql(spark, name, half)
    assert sorted(map(str, a)) != sorted(map(str, b))
    return a


def test_box_volume_reads_lineitem(spark, tmp_path):
    rows = halves_differ(spark, "box_volume", tmp_path)
    by_tile = {}
    for r in rows:
        by_tile.setdefault(r.qid, {})[r.k] = r.volume
    assert len(by_tile) == 64 and all(v[1] > v[2] > v[4] > v[8] > 0 for v in by_tile.values())


def test_tilted_diagonal_ranges_reads_lineitem(spark, tmp_path):
    rows = halves_differ(spark, "tilted_diagonal_ranges", tmp_path)
    assert len(rows) == 64 * 15
    whole = {r.qid: r.e1 for r in rows if r.k == 1}
    for r in rows:
        assert 0 <= r.e0 < r.e1 <= whole[r.qid] and r.e1 - r.e0 == pytest.approx(whole[r.qid] * (1 + 1 / r.k) / 2)


def test_sample_places_reads_lineitem(spark, tmp_path):
    rows = halves_differ(spark, "sample_places", tmp_path)
    assert len(rows) == 20 and all(r.n > 0 for r in rows)


def test_sample_places_without_rows(spark, tmp_path):
    """Two rows in the corners: places stay, those that hold neither with nothing there."""
    rows = same_as_sql(spark, "sample_places", lines(tmp_path, "SELECT * FROM t WHERE l_shipdate = (SELECT min(l_shipdate) FROM t) OR l_shipdate = (SELECT max(l_shipdate) FROM t)"))
    assert len(rows) == 20 and any((r.n, r.sz) == (0, 0) for r in rows)


@pytest.mark.parametrize("dx,dy", [(0.0, 1.0), (1.0, 0.0), (1.0, 1.0)])
def test_strip_table_is_strips_for_every_query(spark, dx, dy):
    from meshlod.functions.lod import Rect, TiltedQuery, query_table
    from meshlod.operators import tilted

    qs = [TiltedQuery(r, e0, e1, dx, dy) for r in (Rect(1.0, 6.0, 2.0, 11.0), Rect(3.0, 3.0, 4.0, 4.0)) for e0, e1 in ((0.0, 7e5), (9e5, 1e5))]
    got = {(r.qid, r.k, r.strip): tuple(r)[3:] for r in tilted.strip_table(query_table(spark, qs), (1, 3, 8)).collect()}
    assert got == {(i, k, j): b for i, q in enumerate(qs) for k in (1, 3, 8) for j, b in enumerate(tilted.strips(q, k))}
