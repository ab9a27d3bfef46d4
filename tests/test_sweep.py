"""The frontier sweep: plans of linear size, edges that stay where they are, hubs, bounds from below, colours; components;
many patterns at once; maintenance of distances in both phases; streams that go on after a restart."""

import random
import re

import pytest
from fixtures import COLLAB, COLLAB_EDGES, COLLAB_PATTERN, brute, graph, rows

from hopmatch.model import DataGraph, side_by_side
from hopmatch.operators import distance, maintain, sweep, updates
from hopmatch.operators.candidates import candidate_masks, mask_to_rows
from hopmatch.operators.condense import condense
from hopmatch.operators.incremental import LAYERS, MatchState
from hopmatch.operators.match import check_match, match, match_together, result_graph, result_sizes, union
from hopmatch.operators.reach import strong_components
from hopmatch.plans.pattern_text import parse
from hopmatch.streaming import stream


def chain_pattern(nodes, bound):
    return parse("; ".join(f"node n{i} where kind = 'x'" for i in range(nodes)) + "; " + "; ".join(f"edge n{i} -> n{i + 1} within {bound}" for i in range(nodes - 1)))


def written_plans(spark, monkeypatch, pattern, g, steps):
    """Joins of the largest plan that a sweep writes, and how many it writes."""
    joins = []

    def noted(df, name, write=sweep.materialise):
        joins.append(df._jdf.queryExecution().optimizedPlan().toString().count("Join Inner"))
        return write(df, name)

    with monkeypatch.context() as m:
        m.setattr(sweep, "materialise", noted)
        out = sweep.sweep(g, pattern, candidate_masks(g, pattern), steps=steps)[0]
    return max(joins), len(joins), rows(mask_to_rows(out, pattern))


def test_plans_grow_with_the_hops_of_one_job_alone(spark, monkeypatch):
    nodes, edges = {v: ("x", 0) for v in range(40)}, [(v, v + 1) for v in range(39)]
    g = graph(spark, nodes, edges)
    steps = sweep.Steps.of(g)
    for length, bound in ((3, 2), (12, 2), (5, 9)):
        most, plans, found = written_plans(spark, monkeypatch, chain_pattern(length, bound), g, steps)
        assert most <= sweep.HOPS_A_JOB + 1 and plans <= 1 + length * (bound // sweep.HOPS_A_JOB + 1)
        assert found == brute(nodes, edges, chain_pattern(length, bound))


def test_edges_are_not_moved(spark):
    g = graph(spark, {v: ("x", 0) for v in range(40)}, [(v, (v * 7) % 40) for v in range(40)])
    steps = sweep.Steps.of(g)
    with_shuffles = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        p = chain_pattern(2, 3)
        plan = sweep.served(steps, p, sweep.materialise(candidate_masks(g, p), "masks"), [0])._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", with_shuffles)
    lines = plan.splitlines()
    for k, line in enumerate(lines):
        if "hopmatch_steps" in line:
            # up from the scan of the edges: no exchange below the join
            depth = len(re.match(r"[\s:+\-*()0-9]*", line)[0])
            above = [x for x in lines[:k] if len(re.match(r"[\s:+\-*()0-9]*", x)[0]) < depth]
            names = []
            for x in reversed(above):
                d = len(re.match(r"[\s:+\-*()0-9]*", x)[0])
                if d < depth:
                    names.append(x)
                    depth = d
                if "Join" in x:
                    break
            assert "Join" in names[-1] and not any("Exchange" in x for x in names), names
    assert any("hopmatch_steps" in x for x in lines) and "SortMergeJoin" in plan


def test_hubs_are_dealt_out(spark):
    dice = random.Random(3)
    nodes = {v: (dice.choice("xyz"), 0) for v in range(60)}
    edges = [(v, 0) for v in range(1, 60)] + [(dice.randrange(60), dice.randrange(60)) for _ in range(60)]
    g = graph(spark, nodes, edges)
    steps = sweep.Steps.of(g, hub=20, salts=4)
    assert steps.hubs is not None and steps.edges.filter("dst = 0 and not loop").select("salt").distinct().count() == 4
    p = parse("node a where kind = 'x'; node b where kind = 'y'; node c where kind != 'x'; edge a -> b within 3; edge b -> c within 2; edge c -> b any")
    assert rows(mask_to_rows(sweep.sweep(g, p, candidate_masks(g, p), steps=steps)[0], p)) == brute(nodes, edges, p)
    with pytest.raises(ValueError, match="hubs"):
        sweep.MOST_HUBS, most = 0, sweep.MOST_HUBS
        try:
            sweep.Steps.of(g, hub=20)
        finally:
            sweep.MOST_HUBS = most


def test_bounds_from_below_and_colours(spark):
    dice = random.Random(8)
    for trial in range(3):
        n = 12
        nodes = spark.createDataFrame([(v, dice.choice("xy")) for v in range(n)], "vid long, kind string")
        edges = spark.createDataFrame(sorted({(dice.randrange(n), dice.randrange(n), dice.choice(["red", "blue"])) for _ in range(22)}), "src long, dst long, color string")
        p = parse("node a where kind = 'x'; node b where kind = 'y'; node c; edge a -> b between 2 and 3; edge b -> c within 2 color red; edge c -> b between 1 and 4" + ("; edge a -> c between 3 and 3" if trial else ""))
        g = DataGraph(nodes, edges)
        assert rows(match(g, p, "frontier").raw) == rows(match(g, p, "support").raw)
        assert rows(match(g, p, "auto").raw) == rows(match(g, p, "support").raw)


def test_many_patterns_at_once(spark):
    dice = random.Random(4)
    nodes = {v: (dice.choice("xyz"), 0) for v in range(14)}
    edges = [(dice.randrange(14), dice.randrange(14)) for _ in range(30)]
    patterns = [parse(f"node a where kind = '{a}'; node b where kind = '{b}'; edge a -> b within {k}") for a in "xyz" for b in "xy" for k in (1, 2)] + [parse("node a where kind = 'x' and kind = 'y'")]
    assert [own for _, own in side_by_side(patterns, 10)][0] == [0, 1, 2, 3, 4]
    g, found = graph(spark, nodes, edges), {}
    together = match_together(g, patterns)
    for k, name, v in rows(together):
        found.setdefault(k, set()).add((name, v))
    for k, p in enumerate(patterns):
        want = brute(nodes, edges, p)
        assert found.get(k, set()) == (want if len({n for n, _ in want}) == len(p.nodes) else set())
    sizes = {r["pattern"]: (r["vertices"], r["edges"]) for r in result_sizes(g, patterns[:3], together.filter("pattern < 3")).collect()}
    for k in range(3):
        vertices, pairs = result_graph(match(g, patterns[k]))
        assert sizes.get(k, (0, 0)) == (vertices.count(), pairs.select("src", "dst").distinct().count())


def test_components(spark):
    dice = random.Random(6)
    for n, m in ((30, 40), (12, 30), (5, 0)):
        edges = [(dice.randrange(n), dice.randrange(n)) for _ in range(m)]
        out = {}
        for a, b in edges:
            out.setdefault(a, []).append(b)
        comp = strong_components(list(range(n)), out)
        sizes = {c: list(comp.values()).count(c) for c in comp.values()}
        want = {(v, comp[v], sizes[comp[v]] > 1 or v in out.get(v, [])) for v in range(n)}
        frame = spark.createDataFrame(edges, "src long, dst long")
        assert rows(condense(DataGraph(spark.range(n).withColumnRenamed("id", "vid"), frame))) == want


def test_distances_follow_random_changes(spark):
    dice = random.Random(21)
    for hops in (3, None, 2, None):
        n = 10
        old = {(dice.randrange(n), dice.randrange(n)) for _ in range(18)}
        gone = set(dice.sample(sorted(old), 4))
        new = {(dice.randrange(n), dice.randrange(n)) for _ in range(4)} - old
        frame = lambda pairs: spark.createDataFrame(sorted(pairs), "src long, dst long")
        index = distance.bounded(frame(old), hops).cache()
        net = spark.createDataFrame([("-", *e) for e in sorted(gone)] + [("+", *e) for e in sorted(new)], "op string, src long, dst long")
        m = maintain.maintain(index, frame(old), net, hops)
        fresh = distance.bounded(frame(old - gone | new), hops)
        assert rows(m.index) == rows(fresh)
        assert rows(m.changed) == rows(maintain.changes(index, fresh)) and m.rows == m.changed.count()
        edge = sorted(old)[0]
        unit = maintain.delete_edge(index, frame(old), *edge, hops)
        assert rows(unit.index) == rows(distance.bounded(frame(old - {edge}), hops))
        if new:
            edge = sorted(new)[0]
            assert rows(maintain.insert_edge(index, frame(old), *edge, hops).index) == rows(distance.bounded(frame(old | {edge}), hops))
        assert maintain.maintain(index, frame(old), net.limit(0), hops).changed.isEmpty()


def test_many_updates_in_a_row(spark):
    """More updates than layers: the index is written anew in between."""
    state, now = MatchState.start(graph(spark, COLLAB, COLLAB_EDGES), COLLAB_PATTERN), set(COLLAB_EDGES)
    for k in range(LAYERS + 1):
        edge = sorted(COLLAB_EDGES)[k % 3]
        state = (state.on_delete if edge in now else state.on_insert)(*edge).after
        now ^= {edge}
    assert state.layers < LAYERS and rows(state.raw) == brute(COLLAB, sorted(now), COLLAB_PATTERN)


def test_vertices_come_and_go(spark):
    state = MatchState.start(graph(spark, COLLAB, COLLAB_EDGES), COLLAB_PATTERN)
    more = spark.createDataFrame([(8, "Soc", 0), (9, "CS", 0)], "vid long, kind string, flag int")
    after = state.with_vertices(more, spark.createDataFrame([(7,)], "vid long"))
    nodes = {v: x for v, x in COLLAB.items() if v != 7} | {8: ("Soc", 0), 9: ("CS", 0)}
    edges = [e for e in COLLAB_EDGES if 7 not in e]
    assert rows(after.raw) == brute(nodes, edges, COLLAB_PATTERN)
    again = after.apply(spark.createDataFrame([(0, "+", 4, 8), (1, "+", 9, 3)], "seq long, op string, src long, dst long")).after
    assert rows(again.raw) == brute(nodes, [*edges, (4, 8), (9, 3)], COLLAB_PATTERN)
    assert rows(updates.remove_vertices(state.graph, spark.createDataFrame([(7,)], "vid long"))[1].select("src", "dst")) == {(4, 7)}


def test_unions_of_matches_and_faults(spark):
    g = graph(spark, COLLAB, COLLAB_EDGES)
    whole = match(g, COLLAB_PATTERN).raw
    assert check_match(g, COLLAB_PATTERN, union(whole, whole.filter("vid < 5")), maximal=True).isEmpty()
    bad = whole.filter("pnode <> 'Soc'").unionByName(spark.createDataFrame([("Med", 7), ("CS", 2)], "pnode string, vid long"))
    found = rows(check_match(g, COLLAB_PATTERN, bad, maximal=True))
    assert ("Med", 7, "condition") in found and ("Soc", 7, "left out") in found and ("CS", 1, "edge 1") in found


def test_streamed_changes_go_on_after_a_restart(spark, tmp_path):
    start = MatchState.start(graph(spark, COLLAB, COLLAB_EDGES), COLLAB_PATTERN)
    schema = "seq long, op string, src long, dst long"
    put = lambda k, change: spark.createDataFrame([(k, *change)], schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    run = lambda: stream.maintain_matches(spark.readStream.schema(schema).parquet(f"{tmp_path}/in"), start, f"{tmp_path}/state")
    put(0, ("+", 3, 7))
    assert ("CS", 2) in rows(run().relation())
    put(1, ("-", 1, 3))
    now = [e for e in COLLAB_EDGES if e != (1, 3)] + [(3, 7)]
    assert rows(run().raw) == brute(COLLAB, now, COLLAB_PATTERN)
    assert rows(run().raw) == brute(COLLAB, now, COLLAB_PATTERN)  # nothing new
