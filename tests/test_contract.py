"""Keys, names and a few queries of the driver contract against DuckDB."""

import duckdb
import pytest

import __spark_entry__ as entry

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def test_keys():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(entry.queries()) > 100


@pytest.mark.parametrize("name", ["m01_background_cube", "m08_prefix_tree", "b05_mixed_sum", "a03_cell_counts", "x03_q3", "op_window_share", "s03_running_base", "u03_udtf"])
def test_against_duckdb(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    df = entry.queries()[name](spark, SF)
    cols = sorted(df.columns)
    got = con.execute(entry.oracle_sql()[name])
    names = [d[0] for d in got.description]
    assert sorted(names) == cols
    tidy = lambda x: round(float(x), 4) if isinstance(x, float) or "Decimal" in type(x).__name__ else x
    want = sorted(str([tidy(r[names.index(c)]) for c in cols]) for r in got.fetchall())
    assert sorted(str([tidy(r[c]) for c in cols]) for r in df.collect()) == want
