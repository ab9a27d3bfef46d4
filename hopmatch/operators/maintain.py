"""Maintenance of distances under edge deletions and insertions.

An index is a table (src, dst, dist) of all pairs, or of those within a window of ``hops``; a pair that leaves the window
is one that becomes unreachable. What is written follows the change: the index stays where it is, and its new state is the
old table without the changed pairs, and these beside it. Both halves work in the two phases of the unit procedures, for all
edges at once: which pairs can change (a join of the index's columns at one end of the edges with its rows at the other),
then their new distances."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.lineage import counted, materialise, sent
from . import distance

PAIR = ["src", "dst"]


@dataclass
class Maintained:
    """``changed``: (src, dst, old_dist, new_dist), null for no path; ``index``: the new distances; ``rows``: of changed."""

    changed: DataFrame
    index: DataFrame
    rows: int = 0


def overlay(index: DataFrame, changed: DataFrame, rows: int) -> DataFrame:
    """The index with its changed pairs replaced; nothing is written."""
    kept = index.join(sent(changed.select(*PAIR), rows), PAIR, "left_anti")
    return kept.unionByName(changed.filter("new_dist is not null").select("src", "dst", F.col("new_dist").cast("int").alias("dist")))


def _ways_to(index: DataFrame, some: DataFrame, n: int, hops: int | None) -> DataFrame:
    """(x, t, a): the least length of a path from x that ends with an edge of ``some`` into t. A tail is at 0 from itself in
    this join only: in the index, the diagonal holds cycles."""
    edge = some.select(F.col("src").alias("s"), F.col("dst").alias("t"))
    into = index.select(F.col("src").alias("x"), F.col("dst").alias("s"), F.col("dist").alias("a")).join(sent(edge.select("s").distinct(), n), "s", "left_semi")
    into = into.unionByName(edge.select(F.col("s").alias("x"), "s", F.lit(0).alias("a")).distinct())
    if hops is not None:
        into = into.filter(F.col("a") < hops)
    return into.join(sent(edge, n), "s").groupBy("x", "t").agg((F.min("a") + 1).alias("a"))


def _ways(near: DataFrame, on: DataFrame, hops: int | None) -> DataFrame:
    """(x, y, way) over ``near`` (x, t, a) and on by ``on`` (t, y, b)."""
    met = near.join(on, "t")
    if hops is not None:
        met = met.filter(F.col("a") + F.col("b") <= hops)
    return met.groupBy("x", "y").agg(F.min(F.col("a") + F.col("b")).alias("way"))


def _paths_over(index: DataFrame, some: DataFrame, n: int, hops: int | None) -> DataFrame:
    """(x, y, way): the least length of a path from x to an edge of ``some``, over it, and on to y."""
    heads = some.select(F.col("dst").alias("t")).distinct()
    out = index.select(F.col("src").alias("t"), F.col("dst").alias("y"), F.col("dist").alias("b")).join(sent(heads, n), "t", "left_semi")
    out = out.unionByName(heads.select("t", F.col("t").alias("y"), F.lit(0).alias("b")))
    return _ways(_ways_to(index, some, n, hops), out if hops is None else out.filter(F.col("b") < hops), hops)


def _deleted(index: DataFrame, kept: DataFrame, gone: DataFrame, n: int, hops: int | None) -> tuple[DataFrame, int]:
    """(src, dst, old_dist, new_dist) of every pair that had a shortest path over an edge of ``gone``, changed or not.

    Phase 1: pairs whose distance equals the way over such an edge. Phase 2: all others keep theirs; a pair in question gets
    one more than the best of its next vertices, first from pairs that keep theirs, then from one another until nothing
    falls."""
    ways = _paths_over(index, gone, n, hops).select(F.col("x").alias("src"), F.col("y").alias("dst"), "way")
    asked, many = counted(ways.join(index, PAIR).filter("dist = way").select("src", "dst", F.col("dist").alias("old_dist")), "asked")
    if not many:
        return asked.withColumn("new_dist", F.lit(None).cast("int")), 0
    step = kept.select(F.col("src").alias("x"), F.col("dst").alias("c"))
    via, wide = counted(step.join(sent(asked.select(F.col("src").alias("x"), F.col("dst").alias("y")), many), "x"), "via")
    names = sent(asked.select(F.col("src").alias("c"), F.col("dst").alias("y")), many)
    firm = index.select(F.col("src").alias("c"), F.col("dst").alias("y"), "dist").join(sent(via, wide), ["c", "y"]).join(names, ["c", "y"], "left_anti").select("x", "y", (F.col("dist") + 1).alias("dist"))
    first = firm.unionByName(via.filter("c = y").select("x", "y", F.lit(1).alias("dist"))).groupBy("x", "y").agg(F.min("dist").alias("dist"))
    if hops is not None:
        first = first.filter(F.col("dist") <= hops)
    value = new = materialise(first, "value")
    inner = via.filter("c <> y").join(names, ["c", "y"], "left_semi")
    while True:
        found = inner.join(new.select(F.col("x").alias("c"), "y", F.col("dist").alias("dc")), ["c", "y"]).groupBy("x", "y").agg((F.min("dc") + 1).alias("better"))
        if hops is not None:
            found = found.filter(F.col("better") <= hops)
        new, more = counted(found.join(value, ["x", "y"], "left").filter("dist is null or better < dist").select("x", "y", F.col("better").alias("dist")), "better")
        if not more:
            break
        value = materialise(value.unionByName(new).groupBy("x", "y").agg(F.min("dist").alias("dist")), "value")
    settled = value.select(F.col("x").alias("src"), F.col("y").alias("dst"), F.col("dist").cast("int").alias("new_dist"))
    return asked.join(settled, PAIR, "left"), many


def _inserted(now: DataFrame, new: DataFrame, n: int, hops: int | None) -> DataFrame:
    """(src, dst, dist, was) of the pairs that edges ``new`` bring nearer: over one of them first, then from what improved,
    once for each further inserted edge on a shortest path."""
    best, ways = None, _paths_over(now, new, n, hops)
    while True:
        found, many = counted(ways.select(F.col("x").alias("src"), F.col("y").alias("dst"), "way"), "ways")
        have = now.join(sent(found.select(*PAIR), many), PAIR, "left_semi").withColumnRenamed("dist", "was")
        asked = found.join(have, PAIR, "left")
        asked = asked.withColumn("dist", F.lit(None).cast("int")) if best is None else asked.join(best.select("src", "dst", "dist"), PAIR, "left")
        better, more = counted(asked.filter("way < coalesce(dist, was, way + 1)").select("src", "dst", F.col("way").cast("int").alias("dist"), "was"), "better")
        if not more:
            return better if best is None else best
        best = better if best is None else materialise(best.join(better.select(*PAIR), PAIR, "left_anti").unionByName(better), "best")
        if n == 1:
            # a shortest path takes one edge once
            return best
        # what improved may begin behind another inserted edge
        gain = better.select(F.col("src").alias("t"), F.col("dst").alias("y"), F.col("dist").alias("b"))
        ways = _ways(_ways_to(now, new, n, hops), sent(gain, more), hops)


def changes(old: DataFrame, new: DataFrame) -> DataFrame:
    both = old.withColumnRenamed("dist", "old_dist").join(new.withColumnRenamed("dist", "new_dist"), PAIR, "full")
    return both.filter("not (old_dist <=> new_dist)").select("src", "dst", "old_dist", "new_dist")


def maintain(index: DataFrame, edges: DataFrame, net: DataFrame, hops: int | None = None) -> Maintained:
    """Distances after the net changes (op, src, dst) of ``edges``: deletions first, then insertions into what is left. With
    changes of one sign only, the other half is skipped. The index is read, never rewritten."""
    net = materialise(net, "net")
    signs = {r["op"]: r["n"] for r in net.groupBy("op").agg(F.count("*").alias("n")).collect()}
    gone, new = net.filter("op = '-'").select(*PAIR), net.filter("op = '+'").select(*PAIR)
    changed, now, rows = None, index, 0
    if n := signs.get("-", 0):
        kept = edges.select(*PAIR).distinct().join(sent(gone, n), PAIR, "left_anti")
        changed, rows = counted(_deleted(index, kept, gone, n, hops)[0].filter("not (old_dist <=> new_dist)"), "changed")
        now = overlay(index, changed, rows)
    if n := signs.get("+", 0):
        best = _inserted(now, new, n, hops)
        if changed is None:
            both = best.select("src", "dst", F.col("was").alias("old_dist"), F.col("dist").alias("new_dist"))
        else:
            both = changed.join(best, PAIR, "full").select("src", "dst", F.when(F.col("old_dist").isNotNull(), F.col("old_dist")).otherwise(F.col("was")).alias("old_dist"), F.coalesce("dist", "new_dist").alias("new_dist"))
        changed, rows = counted(both.filter("not (old_dist <=> new_dist)"), "changed")
        now = overlay(index, changed, rows)
    if changed is None:
        changed = index.select("src", "dst", F.col("dist").alias("old_dist"), F.col("dist").alias("new_dist")).limit(0)
    return Maintained(changed, now, rows)


def delete_edge(index: DataFrame, edges: DataFrame, src: int, dst: int, hops: int | None = None) -> Maintained:
    """The unit deletion."""
    return maintain(index, edges, index.sparkSession.createDataFrame([("-", src, dst)], "op string, src long, dst long"), hops)


def insert_edge(index: DataFrame, edges: DataFrame, src: int, dst: int, hops: int | None = None) -> Maintained:
    """The unit insertion: one pass, since a shortest path takes the edge once."""
    return maintain(index, edges, index.sparkSession.createDataFrame([("+", src, dst)], "op string, src long, dst long"), hops)


def recompute(edges: DataFrame, hops: int | None = None) -> DataFrame:
    return distance.bounded(edges, hops)


def repair_sources(index: DataFrame, edges: DataFrame, net: DataFrame, sources: DataFrame, hops: int | None = None) -> DataFrame:
    """Changed pairs of some sources only: each source's row is made consistent with one plus the best of its in-neighbours.

    Only ends of changed edges that the row reaches can be inconsistent at first. The inconsistent entries are settled by
    the lesser of stored and derived distance, level by level: one stored too great takes the derived distance, one stored too
    small is forgotten, and the entries behind it are looked at again. So each entry is settled twice at most."""
    names = sources.select(F.col("vid").alias("src")).distinct()
    after = edges.select("src", "dst").join(net.filter("op = '-'").select("src", "dst"), ["src", "dst"], "left_anti").unionByName(net.filter("op = '+'").select("src", "dst"))
    step = materialise(after.select(F.col("src").alias("x"), F.col("dst").alias("y")).distinct(), "steps")
    old = now = materialise(index.join(names, "src", "left_semi").select("src", "dst", "dist"), "rows")
    ends = net.select(F.col("src").alias("x"), F.col("dst").alias("y"))
    reached = now.select("src", F.col("dst").alias("x")).unionByName(names.select("src", F.col("src").alias("x")))
    dirty = reached.join(ends, "x").select("src", F.col("y").alias("dst")).distinct()
    while True:
        # the source itself is at 0 as a tail: its own entry is the shortest cycle
        tails = dirty.join(step.withColumnRenamed("y", "dst"), "dst").join(now.select("src", F.col("dst").alias("x"), F.col("dist").alias("dx")), ["src", "x"], "left")
        derived = tails.groupBy("src", "dst").agg((F.min(F.when(F.col("x") == F.col("src"), 0).otherwise(F.col("dx"))) + 1).alias("best"))
        if hops is not None:
            derived = derived.filter(F.col("best") <= hops)
        seen = dirty.join(derived, ["src", "dst"], "left").join(now, ["src", "dst"], "left").filter("not (best <=> dist)")
        wrong = materialise(seen.select("src", "dst", "dist", "best", F.least("dist", "best").alias("level")), "inconsistent")
        level = wrong.agg(F.min("level")).first()[0]
        if level is None:
            return changes(old, now)
        here = wrong.filter(F.col("level") == level)
        fits = here.filter("best is not null and (dist is null or best < dist)").select("src", "dst", F.col("best").cast("int").alias("dist"))
        now = materialise(now.join(here.select("src", "dst"), ["src", "dst"], "left_anti").unionByName(fits), "rows")
        behind = here.filter("src <> dst").select("src", F.col("dst").alias("x")).join(step, "x").select("src", F.col("y").alias("dst"))
        dirty = materialise(wrong.select("src", "dst").unionByName(behind).distinct(), "dirty")


def affected_endpoints(changed: DataFrame) -> DataFrame:
    return changed.select(F.col("src").alias("vid"), F.lit("source").alias("side")).unionByName(changed.select(F.col("dst").alias("vid"), F.lit("sink").alias("side"))).distinct()
