import duckdb
import pytest

import __spark_entry__ as entry

SOME = ["filter_extent", "window_cover_share", "key_gaps", "boxes_in_time", "build_hilbert", "udf_scalars", "batch_session_boxes", "stream_running_box"]


def test_names_and_oracles():
    queries, sql = entry.queries(), entry.oracle_sql()
    assert set(sql) <= set(queries) and len(sql) > 90


@pytest.mark.parametrize("name", SOME)
def test_equals_sql(spark, sf, name):
    import pathlib

    con = duckdb.connect()
    con.sql("set TimeZone='UTC'")
    for f in pathlib.Path(sf).glob("*.parquet"):
        con.sql(f"create view {f.stem} as select * from '{f}'")
    got, want = entry.queries()[name](spark, sf), con.sql(entry.oracle_sql()[name])
    columns = sorted(got.columns)
    assert columns == sorted(want.columns)
    norm = lambda rows: sorted(tuple(round(v, 5) if isinstance(v, float) else v for v in r) for r in rows)
    assert norm(tuple(r) for r in got.select(columns).collect()) == norm(want.select(", ".join(f'"{c}"' for c in columns)).fetchall())


def test_flagship(spark):
    assert entry.entry(spark).columns == ["qid", "id", "dist2", "rnk"]
