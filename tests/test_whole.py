"""Queries and operators that do the whole job, where an earlier version did a part of it."""

import random

import duckdb
from fixtures import graph

from hopmatch.operators import distance, maintain
from hopmatch.operators.generate import generate_pattern
from hopmatch.queries import QUERIES, SQL
from hopmatch.sources import graph_sql as S

DIR = "/root/testdata/sf0.001"


def tables():
    c = duckdb.connect()
    for t in ("part", "lineitem"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{DIR}/{t}.parquet')")
    return c


def same_as_sql(spark, name):
    """Rows of a query, which must be those of its SQL."""
    c = tables()
    want = c.execute(SQL[name]).fetchall()
    got = QUERIES[name](spark, DIR).select(*[x[0] for x in c.description]).collect()
    assert sorted(map(repr, map(tuple, got))) == sorted(map(repr, want))
    return want


def test_repair_of_every_source(spark):
    assert SQL["aff1_all_sources"] == SQL["aff1_batch"]
    assert {r[0] % 10 for r in same_as_sql(spark, "aff1_all_sources")} == set(range(10))


def test_matrix_strategy_has_matches(spark):
    assert SQL["match_v1_matrix_dense"] == SQL["match_v1_search"]
    assert len(same_as_sql(spark, "match_v1_matrix_dense")) == 7


def test_all_pairs_where_most_are_reachable(spark):
    out = {}
    for a, b in tables().execute(S.copurchase(0.03)[1]).fetchall():
        out.setdefault(a, set()).add(b)
    want = set()
    for v in out:
        seen, front, d = {}, {v}, 0
        while front:
            d += 1
            front = {w for x in front for w in out.get(x, ())} - seen.keys()
            seen |= dict.fromkeys(front, d)
        want |= {(v, w, d) for w, d in seen.items()}
    assert {tuple(r) for r in QUERIES["dist_all_pairs_dense"](spark, DIR).select("src", "dst", "dist").collect()} == want
    reached = {r["src"]: r["reached"] for r in QUERIES["dist_reachability_dense"](spark, DIR).collect()}
    assert reached == {v: sum(a == v for a, *_ in want) for v in out} and 2 * len(want) > len(out) ** 2


def test_generated_patterns_use_every_vertex(spark):
    # 200 hubs, and 600 vertices of one out-edge
    edges = [(v, w) for v in range(200) for w in (v + 1, v + 2)] + [(v, 0) for v in range(1000, 1600)]
    g = graph(spark, {v: (str(v), 0) for v in [*range(202), *range(1000, 1600)]}, edges)
    bases = {int(generate_pattern(g, 1, 0, 1, seed=s, attributes=("kind",)).nodes[0].atoms[0].value) for s in range(8)}
    assert len(bases) > 4 and max(bases) >= 1000
    # one vertex with 400 neighbours: those of greater ids are drawn too
    star = graph(spark, {v: (str(v), 0) for v in range(401)}, [(0, v) for v in range(1, 401)])
    leaves = {int(generate_pattern(star, 2, 1, 1, spread=0, seed=s, attributes=("kind",)).nodes[1].atoms[0].value) for s in range(8)}
    assert max(leaves) > 200
    # no bound: a chain of 12, k = 1
    chain = graph(spark, {v: (str(v), 0) for v in range(12)}, [(v, v + 1) for v in range(11)])
    made = [generate_pattern(chain, 2, 1, 1, star=1.0, seed=s, attributes=("kind",)).nodes for s in range(4)]
    assert max(int(b.atoms[0].value) - int(a.atoms[0].value) for a, b in made) > 1


def test_repair_starts_from_the_old_rows(spark, monkeypatch):
    dice = random.Random(5)
    old = {(dice.randrange(9), dice.randrange(9)) for _ in range(16)}
    gone, more = set(dice.sample(sorted(old), 4)), {(dice.randrange(9), dice.randrange(9)) for _ in range(5)} - old
    frame = lambda pairs: spark.createDataFrame(sorted(pairs), "src long, dst long")
    index, fresh = (distance.bounded(frame(e), None).cache() for e in (old, old - gone | more))
    net = spark.createDataFrame([("-", *e) for e in sorted(gone)] + [("+", *e) for e in sorted(more)], "op string, src long, dst long")
    want = {tuple(r) for r in maintain.changes(index, fresh).collect()}
    monkeypatch.setattr(distance, "bounded", None)  # nothing is searched anew
    got = maintain.repair_sources(index, frame(old), net, spark.createDataFrame([(v,) for v in range(9)], "vid long"))
    assert {tuple(r) for r in got.collect()} == want
