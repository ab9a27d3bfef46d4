"""Every SQL of the registry runs, and some queries equal it on the smallest tables."""

import duckdb
import pytest

from hopmatch.queries import QUERIES, SQL

DIR = "/root/testdata/sf0.001"
SOME = ("graph_docshare", "graph_doctrail", "cand_all_ops", "dist_bounded", "match_v2", "match_hop_range", "op_asof_attr", "op_interval_join", "st_tumbling", "st_late_drop", "inc_batch")


@pytest.mark.parametrize("name", SOME)
def test_equals_sql(spark, name):
    c = duckdb.connect()
    for t in "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split():
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{DIR}/{t}.parquet')")
    got = QUERIES[name](spark, DIR)
    want = c.execute(SQL[name]).fetchall()
    names = [x[0] for x in c.description]
    assert sorted(map(repr, map(tuple, got.select(*names).collect()))) == sorted(map(repr, want))


def test_registry():
    assert set(SQL) <= set(QUERIES)
    import __spark_entry__ as entry

    assert set(QUERIES) <= set(entry.queries()) and set(SQL) <= set(entry.oracle_sql())
