"""The corpus queries that SQL can express against DuckDB."""

import duckdb
import pytest

from veragg.llm import queries


@pytest.mark.parametrize("name", sorted(queries.ORACLE_SQL))
def test_twin(spark, tiny, name):
    con = duckdb.connect()
    con.execute(f"CREATE VIEW documents AS SELECT * FROM '{tiny}/documents.parquet'")
    df = queries.QUERIES[name](spark, tiny)
    columns = sorted(df.columns)
    twin = con.execute(f"SELECT {', '.join(columns)} FROM ({queries.ORACLE_SQL[name]})").fetchall()
    assert sorted(map(str, map(tuple, df.select(*columns).collect()))) == sorted(map(str, twin))
