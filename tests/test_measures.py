"""Measures, experiment sweeps and the organisation example."""

import random

from fixtures import brute, graph, rows

from hopmatch.experiments import pool, suites
from hopmatch.operators import metrics
from hopmatch.operators.isomorphism import embedding_pairs, isomorphisms
from hopmatch.operators.match import STRATEGIES, match, result_graph
from hopmatch.plans.pattern_text import parse
from hopmatch.queries import QUERIES

# a boss, assistants of whom the last is the secretary too, and field workers in hierarchies of three levels
ORG = {0: ("B", 0), 1: ("AM", 0), 2: ("AM", 0), 3: ("AM", 1)} | {10 * a + d: ("FW", 0) for a in (1, 2, 3) for d in (1, 2, 3)}
ORG_EDGES = [e for a in (1, 2, 3) for e in [(0, a), (a, 0), (a, 10 * a + 1), (10 * a + 1, a), *[x for d in (1, 2) for x in ((10 * a + d, 10 * a + d + 1), (10 * a + d + 1, 10 * a + d))]]]
ORG_PATTERN = parse("node B where kind = 'B'; node AM where kind = 'AM'; node S where flag = 1; node FW where kind = 'FW'; edge B -> AM; edge AM -> B; edge AM -> FW within 3; edge FW -> AM within 3; edge B -> S; edge S -> FW")


def test_organisation(spark):
    g = graph(spark, ORG, ORG_EDGES)
    want = {("B", 0), ("S", 3), *(("AM", a) for a in (1, 2, 3)), *(("FW", v) for v in ORG if v > 9)}
    assert brute(ORG, ORG_EDGES, ORG_PATTERN) == want
    for strategy in STRATEGIES:
        assert rows(match(g, ORG_PATTERN, strategy).relation()) == want
    # the assistant and the secretary are one person, and a path stands for one edge: no embedding
    assert isomorphisms(g, ORG_PATTERN.uniform(1), "lookahead").isEmpty()
    assert (1, 13, "AM", "FW", 3) in rows(result_graph(match(g, ORG_PATTERN))[1])


def test_times_are_of_what_was_run(spark):
    dice = random.Random(2)
    g = graph(spark, {v: (dice.choice("xy"), 0) for v in range(30)}, [(dice.randrange(30), dice.randrange(30)) for _ in range(60)])
    p = parse("node a where kind = 'x'; node b where kind = 'y'; node c; edge a -> b within 2; edge b -> c within 2")
    for strategy in STRATEGIES:
        m = match(g, p, strategy).metrics
        assert m["total_s"] >= m["match_s"] > 0.05 and m["rounds"] >= 1
    log = match(g, p, "support").metrics["removed"]
    assert len(log) == match(g, p, "support").metrics["rounds"]


def test_plain_measures():
    assert metrics.failed_patterns({"a": True, "b": False, "c": False}) == 2
    assert metrics.crossover([(4, 1.0, 2.0), (8, 2.0, 2.0), (16, 3.0, 2.5), (32, 4.0, 2.0)]) == 16
    assert metrics.crossover([(4, 1.0, 2.0)]) is None


def test_pool_is_as_asked():
    for p in pool.twenty():
        assert (len(p.nodes), len(p.edges)) == (4, 4) and p.is_dag and all(e.hi in (2, 3) for e in p.edges)
    assert [len(p.edges) for p in pool.growing()] == list(range(4, 13)) and len({p for p in pool.twenty()}) == 20
    assert all(len(p.nodes) == len(p.edges) == n for n, p in ((n, pool.chain(n, 7)) for n in range(4, 11)))
    assert len(pool.grid()) == 12


def test_sweeps_run(spark):
    dice = random.Random(3)
    g = graph(spark, {v: (dice.choice("xy"), dice.randint(0, 3)) for v in range(40)}, [(dice.randrange(40), dice.randrange(40)) for _ in range(90)])
    for r in suites.effectiveness(g, n=2, nodes=3, edges=3, k=2):
        assert r["relation"] >= r["isomorphism"] >= 0
    p = parse("node a where kind = 'x'; node b where kind = 'y'; node c where kind = 'x'; edge a -> b within 2; edge b -> c within 2")
    assert {r["strategy"] for r in suites.strategies(g, pattern=p)} == set(STRATEGIES)
    wider = g.edges.unionByName(spark.createDataFrame([(v, (v * 3 + 1) % 40) for v in range(40)], "src long, dst long")).distinct()
    found, _ = suites.update_sweep(g, wider, (4, 10), pattern=p)
    assert [r["updates"] for r in found] == [4, 10] and all(r["total"] == r["aff1"] + r["aff2"] for r in found)


def test_lookahead_finds_what_enumeration_does(spark):
    dice = random.Random(9)
    g = graph(spark, {v: (dice.choice("xy"), 0) for v in range(16)}, [(dice.randrange(16), dice.randrange(16)) for _ in range(50)])
    for text in ("node a where kind = 'x'; node b where kind = 'y'; node c where kind = 'y'; edge a -> b; edge a -> c", "node a; node b where kind = 'x'; node c where kind = 'x'; node d where kind = 'y'; edge b -> a; edge c -> a; edge a -> d; edge d -> b", "node a where kind = 'x'; node b where kind = 'y'"):
        p = parse(text)
        one, other = isomorphisms(g, p), isomorphisms(g, p, "lookahead")
        assert sorted(map(tuple, one.collect())) == sorted(map(tuple, other.select(*one.columns).collect()))
        assert rows(embedding_pairs(one)) == rows(embedding_pairs(other))


def test_approximate_counts(spark):
    d = "/root/testdata/sf0.001"
    exact = {r[0]: r[1] for r in spark.read.parquet(f"{d}/lineitem.parquet").groupBy("l_returnflag").agg({"l_partkey": "count"}).collect()}
    distinct = {r["l_returnflag"]: r["n"] for r in spark.read.parquet(f"{d}/lineitem.parquet").selectExpr("l_returnflag", "l_partkey").distinct().groupBy("l_returnflag").count().withColumnRenamed("count", "n").collect()}
    got = {r["l_returnflag"]: r["parts"] for r in QUERIES["op_approx_distinct"](spark, d).collect()}
    assert got.keys() == exact.keys() and all(abs(got[k] - distinct[k]) <= 0.1 * distinct[k] for k in got)
