"""The literal result graph has every pair, whatever their number."""

from fixtures import graph

from hopmatch.operators import distance
from hopmatch.operators.match import match, result_graph
from hopmatch.plans.pattern_text import parse


def test_literal_result_graph_of_any_size(spark, monkeypatch):
    p = parse("node a where kind = 'A'; node b where kind = 'B'; edge a -> b within 2; edge a -> b; edge b -> a any")
    nodes = {v: ("AB"[v % 2], 0) for v in range(12)}
    r = match(graph(spark, nodes, [(v, (v + 1) % 12) for v in range(12)]), p)
    want = sorted((a, b, *names) for a in range(12) for b in range(12) for names in [("a", "b"), ("b", "a")] if (nodes[a][0].lower(), nodes[b][0].lower()) == names)
    from hopmatch.operators import match as module

    for most in (module.BROADCAST_ROWS, 3):
        monkeypatch.setattr(module, "BROADCAST_ROWS", most)
        monkeypatch.setattr(distance, "MOST_PAIRS", 3, raising=False)
        assert sorted(map(tuple, result_graph(r, "literal")[1].select("src", "dst", "p_from", "p_to").collect())) == want
