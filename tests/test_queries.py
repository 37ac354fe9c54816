"""Queries of the registry against their SQL, on the smallest of the given tables."""

import math
import pathlib

import duckdb
import pytest

from __spark_entry__ import oracle_sql, queries

SF = pathlib.Path("/root/testdata/sf0.001")


def against_sql(spark, name):
    """Rows of a query and of its SQL, in the query's columns."""
    con = duckdb.connect()
    for f in SF.glob("*.parquet"):
        con.execute(f"CREATE VIEW {f.stem} AS SELECT * FROM read_parquet('{f}')")
    got = queries()[name](spark, str(SF))
    want = con.execute(oracle_sql()[name])
    at = [[c[0] for c in want.description].index(c) for c in got.columns]
    return sorted(map(str, (tuple(r) for r in got.collect()))), sorted(str(tuple(r[i] for i in at)) for r in want.fetchall())


@pytest.mark.skipif(not SF.exists(), reason="needs the given tables")
@pytest.mark.parametrize("name", ["near_duplicate_documents", "ann_join_k3", "ann_self_join_k3", "toy_example_trace", "hard_set_scan", "index_size_published", "comparison_table", "dims_growth", "planner_table_function", "planner_grid"])
def test_equals_sql(spark, name):
    got, want = against_sql(spark, name)
    assert got and got == want


@pytest.mark.skipif(not SF.exists(), reason="needs the given tables")
def test_parameters_follow_the_table(spark):
    """The competitors' needs are those of the embeddings, not of a made-up million."""
    n = spark.read.parquet(f"{SF}/embeddings.parquet").select("embedding").distinct().count()
    got = {r.parameter: r.value for r in queries()["parameter_examples"](spark, str(SF)).collect()}
    assert got["forest_trees"] == math.ceil(math.sqrt(n * 64 / 1024)) and got["jl_dims"] == math.ceil(4 * math.log(n) / 0.36) and got["scan_share"] == 0.0625
