"""Formulas and table functions take their arguments from a given table, and equal their SQL."""

import duckdb
import pytest

from treegrow.operators import relational
from treegrow.plans import catalogue

TABLE = {
    "window_rule_grid": "lineitem",
    "overlap_pairs_k": "lineitem",
    "file_counts_grid": "lineitem",
    "slot_labels": "lineitem",
    "attribute_schedule_rule": "lineitem",
    "op_udtf_subsets": "lineitem",
    "op_udtf_paths": "orders",
}


@pytest.mark.parametrize("name", TABLE)
def test_reads_its_table(spark, sf, name):
    run, sql = (catalogue.REGISTRY | relational.REGISTRY)[name]
    df = run(spark, sf)
    assert any(f.endswith(f"/{TABLE[name]}.parquet") for f in df.inputFiles())
    con = duckdb.connect()
    con.sql(f"create view {TABLE[name]} as select * from '{sf}/{TABLE[name]}.parquet'")
    assert sorted(map(tuple, df.collect())) == sorted(con.sql(sql).fetchall())
