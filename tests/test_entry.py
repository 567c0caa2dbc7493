import duckdb
import pytest

import __spark_entry__ as entry
from treesample import registry

# Their SQL takes suppliers for a sampled group; the smallest tables have too few of them.
LARGER = {"est_rt_cross_b2", "var_thm2_i2", "est_cross_stratified", "var_bound"}
CHECKED = sorted(set(registry.ORACLE) - LARGER)


def test_entry_runs(spark):
    assert entry.entry(spark).count() == 1


def test_every_oracle_has_a_query():
    assert set(entry.oracle_sql()) <= set(entry.queries())
    assert len(registry.QUERIES) > 80


@pytest.mark.parametrize("name", CHECKED)
def test_query_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages conversations".split():
        con.execute(f"create view {t} as select * from '{sf}/{t}.parquet'")
    want = con.sql(registry.ORACLE[name])
    df = registry.QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    assert cols == sorted(want.columns)
    key = lambda rows: sorted(map(repr, rows))
    at = [want.columns.index(c) for c in cols]
    assert key(tuple(r[c] for c in cols) for r in df.collect()) == key(tuple(r[i] for i in at) for r in want.fetchall())
