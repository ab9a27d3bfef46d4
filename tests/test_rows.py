"""Distances by rows: many sources at once in a task, without tables of pairs."""

import random

import numpy as np
import pytest
from fixtures import graph, rows

from hopmatch.operators import distance
from hopmatch.operators import rows as by_rows


def near(edges, v, hops=None):
    out, seen, front, d = {}, {}, {v}, 0
    for a, b in edges:
        out.setdefault(a, set()).add(b)
    while front and (hops is None or d < hops):
        d += 1
        front = {w for x in front for w in out.get(x, ())} - seen.keys()
        seen |= dict.fromkeys(front, d)
    return seen


@pytest.fixture(scope="module")
def drawn(spark):
    """150 sources, cycles, and a chain of 60 edges: more sources than a word has bits, more hops than 40."""
    dice = random.Random(3)
    edges = {(dice.randrange(90), dice.randrange(90)) for _ in range(140)}
    edges = sorted({(a, b) for a, b in edges if a != b} | {(v, v + 1) for v in range(1000, 1060)})
    return edges, spark.createDataFrame(edges, "src long, dst long").cache()


def test_all_pairs(spark, drawn):
    edges, frame = drawn
    want = {(v, w, d) for v in {a for a, _ in edges} for w, d in near(edges, v).items()}
    g = graph(spark, {1: ("x", 0)}, edges)
    assert rows(distance.all_pairs(g)) == want and max(d for *_, d in want) == 60
    some, heads = (spark.createDataFrame([(v,) for v in ids], "vid long") for ids in (range(0, 3000, 3), range(0, 3000, 2)))
    assert rows(by_rows.pairs(frame, 4, some, heads)) == {(v, w, d) for v, w, d in want if v % 3 == 0 and w % 2 == 0 and d <= 4}
    # edges that a task does not hold are joined
    assert rows(by_rows.pairs(frame, 3, most_edges=10)) == {r for r in want if r[2] <= 3}


@pytest.mark.parametrize("most_edges", [by_rows.MOST_EDGES, 10])
def test_cycles(drawn, most_edges):
    edges, frame = drawn
    want = {(v, v, d) for v in {a for a, _ in edges} for w, d in near(edges, v, 6).items() if v == w}
    assert rows(by_rows.cycles(frame, 6, most_edges)) == want and want


def test_pairs_come_in_small_batches():
    """a batch of pairs fits a processor's cache, and a few sources are not searched with words that none of them fills."""
    n = 3000
    # all go to 0 and 0 to all: two hops join nearly everything
    spokes = np.arange(1, n)
    star = by_rows.Rows(np.concatenate([spokes, 0 * spokes]), np.concatenate([0 * spokes, spokes]))
    starts, seen = np.arange(1024), np.zeros((n, 16), np.uint64)
    found = list(by_rows._pairs(star, starts, None, seen, None))
    assert max(len(b["src"]) for b in found) <= 1_000_000
    pairs = {(v, w, d) for b in found for v, w, d in zip(*(b[c].tolist() for c in ("src", "dst", "dist")))}
    assert pairs == {(v, w, 1 if 0 in (v, w) and v != w else 2) for v in range(1024) for w in range(n)}
    assert [star.words(k) for k in (1, 64, 65, 390, 5000)] == [1, 1, 2, 8, 16]


def test_reached(drawn):
    edges, frame = drawn
    assert rows(by_rows.reached(frame)) == {(v, len(near(edges, v))) for v in {a for a, _ in edges}}


@pytest.mark.parametrize("cores", [0, 1, by_rows.MOST_CORES])
def test_reached_over_components(spark, monkeypatch, cores):
    """sources of a strong component are counted once, and what a large one reaches is not searched by each source."""
    dice = random.Random(7)
    rings = [(k * 100 + v, k * 100 + (v + 1) % 70) for k in range(3) for v in range(70)]
    edges = {*rings, (5, 105), (900, 900), (900, 901), *[(dice.randrange(400), dice.choice([*range(70, 100), *range(170, 200), *range(300, 400)])) for _ in range(300)]}
    edges |= {(v, v + dice.randrange(1, 20)) for v in range(600, 760)} | {(610, 2), (620, 203), (630, 110), (630, 207)}
    monkeypatch.setattr(by_rows, "MOST_CORES", cores)
    monkeypatch.setattr(by_rows, "_searched", None)  # sources are not searched one by one
    frame = spark.createDataFrame(sorted(edges), "src long, dst long")
    assert rows(by_rows.reached(frame)) == {(v, len(near(edges, v))) for v in {a for a, _ in edges}}
    assert not rows(by_rows.reached(frame.limit(0)))


def test_sweep_takes_over_from_too_many_pairs(spark, monkeypatch):
    from hopmatch.operators import match as module
    from hopmatch.plans.pattern_text import parse

    p = parse("node a where kind = 'A'; node b where kind = 'B'; edge a -> b within 3; edge b -> a within 2")
    nodes = {v: ("AB"[v % 2], 0) for v in range(20)}
    g = graph(spark, nodes, [(v, v + 1) for v in range(19)] + [(9, 2)])
    want = rows(module.match(g, p, "frontier").raw)
    monkeypatch.setattr(module, "MOST_PAIRS", 3)
    r = module.match(g, p, "support")
    assert want and rows(r.raw) == want and r.metrics["strategy"] == "frontier"


def test_each_bound_has_its_own_search(spark, monkeypatch):
    """A hub next to every tail: only the edge of three hops is searched three hops deep, and from its tails alone."""
    from hopmatch.operators.support import support_pairs
    from hopmatch.plans.pattern_text import parse

    p = parse("node a where kind = 'A'; node b where kind = 'B'; node c where kind = 'C'; edge a -> b; edge b -> c within 3")
    nodes = {0: ("C", 0), 1: ("A", 0), 2: ("B", 0), **{v: ("A", 0) for v in range(3, 30)}}
    edges = [(1, 2), (2, 1), (1, 0), *[(v, 1) for v in range(3, 30)]]
    cand = spark.createDataFrame([(n.lower(), v) for v, (n, _) in nodes.items()], "pnode string, vid long")
    real, asked = distance.bounded, []
    monkeypatch.setattr(distance, "bounded", lambda e, hops, tails, heads, most: asked.append((hops, tails.count(), heads.count())) or real(e, hops, tails, heads, most))
    assert rows(support_pairs(graph(spark, nodes, edges), p, cand)) == {(0, 1, 2), (1, 2, 0)} and asked == [(1, 28, 1), (3, 1, 1)]
