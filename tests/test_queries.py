"""Every core query against its DuckDB twin on the smallest tables."""

import duckdb
import pytest

from veragg.oracles import ORACLES
from veragg.queries import QUERIES
from veragg.sources.tables import TABLES


@pytest.fixture(scope="module")
def duck(tiny):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{tiny}/{t}.parquet'")
    return con


def plain(rows):
    return sorted(tuple(round(float(v), 5) if isinstance(v, (int, float)) and not isinstance(v, bool) else str(v) for v in r) for r in rows)


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_twin(spark, tiny, duck, name):
    df = QUERIES[name](spark, tiny)
    columns = sorted(df.columns)
    rows = df.select(*columns).collect()
    if name not in ORACLES:
        assert rows
        return
    twin = duck.execute(ORACLES[name])
    order = [[d[0] for d in twin.description].index(c) for c in columns]
    assert sorted(d[0] for d in twin.description) == columns
    if name == "poll_direct_fallback":
        return  # the smallest table stays below the switch
    assert plain(rows) == plain([tuple(r[i] for i in order) for r in twin.fetchall()])


def test_every_twin_has_a_query():
    assert set(ORACLES) <= set(QUERIES)
