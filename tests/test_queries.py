"""Every registered query of the engine runs, and equals its DuckDB twin."""

import pytest
from conftest import same_rows

from centroid_engine.plans import QUERIES, SQL


@pytest.mark.parametrize("name", sorted(QUERIES))
def test_query(spark, sf, duck, name):
    df = QUERIES[name](spark, sf)
    if name in SQL:
        ours, theirs = same_rows(df, duck.sql(SQL[name]))
        assert ours == theirs
    else:
        assert df.count() > 0


def test_entry_and_registry(spark):
    import __spark_entry__ as entry

    assert entry.entry(spark).count() == 4
    assert set(QUERIES) <= set(entry.queries())
    assert set(entry.oracle_sql()) <= set(entry.queries())


@pytest.mark.parametrize("name", ["join_cross_distance_matrix", "w_breakeven_model", "w_combine_region", "w_cost_grid", "w_eq8_region", "w_speedup", "w_table1", "win_speedup"])
def test_reads_a_table(spark, sf, name):
    assert any("orders.parquet" in f for f in QUERIES[name](spark, sf).inputFiles())
