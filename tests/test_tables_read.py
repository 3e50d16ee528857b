"""Queries on laws and schedules read given tables; their rows are those of their SQL."""

import pytest

duckdb = pytest.importorskip("duckdb")


@pytest.mark.parametrize("name, table", [("collision_law", "embeddings"), ("radius_map", "embeddings"), ("alsh_schedule", "lineitem")])
def test_laws_read_a_table(spark, sf, name, table):
    import __spark_entry__ as e

    df = e.queries()[name](spark, sf)
    assert any(f"/{table}.parquet" in f for f in df.inputFiles())
    con = duckdb.connect()
    con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{sf}/{table}.parquet'")
    out = con.execute(e.oracle_sql()[name])
    assert [c[0] for c in out.description] == df.columns
    rows = lambda found: sorted([tuple(round(x, 6) if isinstance(x, float) else x for x in r) for r in found])
    assert rows(df.collect()) == rows(out.fetchall())
