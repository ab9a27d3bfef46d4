"""Queries that once made their data up take it from a given table now."""

import duckdb
import pytest

from hopmatch.queries import QUERIES, SQL

DIR = "/root/testdata/sf0.001"


@pytest.mark.parametrize("name, least", [("graph_synth", 1000), ("gen_graph", 1), ("op_udtf_pattern", 400)])
def test_reads_a_table(spark, name, least):
    c = duckdb.connect()
    for t in ("part", "orders"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{DIR}/{t}.parquet')")
    want = c.execute(SQL[name]).fetchall()
    frame = QUERIES[name](spark, DIR)
    got = frame.select(*[x[0] for x in c.description]).collect()
    assert sorted(map(repr, map(tuple, got))) == sorted(map(repr, want)) and len(want) >= least
    assert any("sf0.001" in f for f in frame.inputFiles())
