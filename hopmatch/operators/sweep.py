"""The frontier sweep: no pairs, only which pattern edges each vertex can serve.

State is one row a vertex (a bit for each pattern node), so this is the strategy for graphs of any size. The edges are
written once, bucketed by the end that messages start from, and stay where they are; a hop moves one message for each vertex
that can be reached, its bits joined before the shuffle."""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.predicates import has_bit
from ..model import DataGraph, Pattern
from ..plans.lineage import materialise, shared_dir
from . import rows

#: Hops that are planned as one job; a job's result is written.
HOPS_A_JOB = 4
#: In-edges from which a vertex counts as a hub: its edges are dealt out over SALTS parts, and its message goes to each.
HUB, SALTS = 1_000_000, 64
#: Hubs up to which their ids are sent to every task; there are at most edges / HUB of them.
MOST_HUBS = 100_000


@dataclass(frozen=True)
class Steps:
    """Edges as (src, dst, color, loop), with one loop a vertex that lets a message stay. If there are hubs, edges have a
    ``salt`` and ``hubs`` the further parts (vid, part) that a hub's message goes to."""

    edges: DataFrame
    hubs: DataFrame | None

    @classmethod
    def of(cls, graph: DataGraph, hub: int = HUB, salts: int = SALTS) -> Steps:
        color = F.col("color") if "color" in graph.edges.columns else F.lit(None).cast("string")
        edges = graph.edges.select("src", "dst", color.alias("color"), F.lit(False).alias("loop")).distinct()
        loops = graph.vertices.select(F.col("vid").alias("src"), F.col("vid").alias("dst"), F.lit(None).cast("string").alias("color"), F.lit(True).alias("loop"))
        heavy = materialise(graph.edges.groupBy(F.col("dst").alias("vid")).agg(F.count("*").alias("n")).filter(F.col("n") > hub).select("vid"), "hubs")
        n = heavy.count()
        if n > MOST_HUBS:
            raise ValueError(f"{n} hubs: raise the number of in-edges from which a vertex counts as one")
        every = edges.unionByName(loops)
        if not n:
            return cls(_bucketed(every, "dst"), None)
        marked = every.join(F.broadcast(heavy.select(F.col("vid").alias("dst"), F.lit(True).alias("heavy"))), "dst", "left")
        every = marked.withColumn("salt", F.when(F.col("heavy"), F.pmod(F.xxhash64("src"), F.lit(salts)).cast("int")).otherwise(0)).drop("heavy")
        return cls(_bucketed(every, "dst", "salt"), heavy.select("vid", F.explode(F.sequence(F.lit(1), F.lit(salts - 1))).alias("part")))


def _bucketed(edges: DataFrame, *keys: str) -> DataFrame:
    """A table bucketed by ``keys``: a join on these moves only the other side."""
    spark = edges.sparkSession
    buckets = int(spark.conf.get("spark.sql.shuffle.partitions"))
    name = f"hopmatch_steps_{uuid.uuid4().hex}"
    edges.repartition(buckets, *keys).write.bucketBy(buckets, *keys).sortBy(*keys).option("path", f"{shared_dir(spark)}/hopmatch/{name}").saveAsTable(name)
    return spark.table(name)


def _hop(steps: Steps, state: DataFrame, stay: int, colors: dict[str, int], every: int) -> DataFrame:
    """What the vertices have one hop further: bits of ``stay`` over loops, and over an edge those that its colour lets pass."""
    at = F.col("dst") == F.col("vid")
    if steps.hubs is not None:
        parts = F.broadcast(steps.hubs.groupBy("vid").agg(F.collect_list("part").alias("parts")))
        state = state.join(parts, "vid", "left").select("vid", "bits", F.explode(F.concat(F.array(F.lit(0)), F.coalesce("parts", F.array().cast("array<int>")))).alias("part"))
        at = at & (F.col("salt") == F.col("part"))
    passing: Column = F.lit(every & ~sum(colors.values()))
    for color, bits in colors.items():
        passing = F.when(F.col("color") == color, F.lit(every & ~(sum(colors.values()) & ~bits))).otherwise(passing)
    mask = F.when(F.col("loop"), F.lit(stay)).otherwise(passing).cast("long")
    moved = steps.edges.join(state, at)
    return moved.select(F.col("src").alias("vid"), F.col("bits").bitwiseAND(mask).alias("bits")).filter("bits <> 0").groupBy("vid").agg(F.bit_or("bits").alias("bits"))


def served(steps: Steps, pattern: Pattern, masks: DataFrame, which: list[int]) -> DataFrame:
    """vid and bits: bit k where some vertex that now stands for the head of pattern edge k is within its bounds.

    A path of lo..hi edges is hi - lo hops on which a message may stay, then lo that it must take; so all edges, whatever
    their bounds and colours, advance in the same hops, and an edge enters when as many hops are left as it has. Unbounded
    edges go first: in one task where that holds the edges, so long chains take no jobs, else until a job changes nothing."""
    edges, every = pattern.edges, sum(1 << k for k in which)
    heads = lambda own: masks.select("vid", sum((F.when(has_bit(F.col("mask"), pattern.index[edges[k].head]), 1 << k).otherwise(0) for k in own), F.lit(0)).cast("long").alias("bits")).filter("bits <> 0")
    colors: dict[str, int] = {}
    for k in which:
        if edges[k].color is not None:
            colors[edges[k].color] = colors.get(edges[k].color, 0) | 1 << k
    hops = max((edges[k].hi for k in which if edges[k].hi is not None), default=0)
    open_ = [k for k in which if edges[k].hi is None]
    state, size, since = None, -1, 0
    if open_:
        hops = max(hops, max(edges[k].lo for k in open_))
        own = sum(1 << k for k in open_)
        state = heads(open_)
        far = None if own & sum(colors.values()) else rows.carried(steps.edges.filter("not loop"), state)
        if far is not None:
            state = materialise(far, "reach")
        while far is None:
            for _ in range(HOPS_A_JOB):
                state = _hop(steps, state, own, colors, every)
            state = materialise(state, "reach")
            was, size = size, state.agg(F.sum(F.bit_count("bits"))).first()[0] or 0
            if size == was:
                break
    for left in range(hops, 0, -1):
        entering = [k for k in which if edges[k].hi == left]
        if entering:
            state = heads(entering) if state is None else state.unionByName(heads(entering)).groupBy("vid").agg(F.bit_or("bits").alias("bits"))
        stay = sum(1 << k for k in which if left > edges[k].lo)
        state = _hop(steps, state, stay, colors, every)
        since += 1
        if since % HOPS_A_JOB == 0 and left > 1:
            state = materialise(state, "reach")
            was, size = size, state.agg(F.sum(F.bit_count("bits"))).first()[0] or 0
            rest = [edges[k] for k in which if edges[k].hi is not None and edges[k].hi < left]
            if size == was and not entering and not rest and all(left > edges[k].lo for k in which):
                # nothing grows any more: only the hops that must be taken are left
                for last in range(max(edges[k].lo for k in which), 0, -1):
                    state = _hop(steps, state, sum(1 << k for k in which if last > edges[k].lo), colors, every)
                return state
        else:
            size = -1 if entering else size
    return state


def _keep(masks: DataFrame, near: DataFrame, pattern: Pattern, which: list[int]) -> DataFrame:
    """Clear the bits of pattern nodes with an out-edge (of ``which``) that is not served."""
    joined = masks.join(near, "vid", "left")
    bits, lost = F.coalesce("bits", F.lit(0).cast("long")), F.lit(0).cast("long")
    for name in dict.fromkeys(pattern.edges[k].tail for k in which):
        need = sum(1 << k for k in which if pattern.edges[k].tail == name)
        lost = lost + F.when(bits.bitwiseAND(F.lit(need).cast("long")) == need, 0).otherwise(1 << pattern.index[name])
    return joined.select("vid", F.col("mask").bitwiseAND(F.bitwise_not(lost)).alias("mask")).filter("mask <> 0")


def sweep(graph: DataGraph, pattern: Pattern, masks: DataFrame, rounds: int = 10_000, steps: Steps | None = None) -> tuple[DataFrame, int]:
    """The greatest match as masks, and the rounds it took. For a pattern without cycles one pass over its levels suffices;
    else passes repeat until no bit falls, for the edges whose heads lost bits only. Masks are written after each pass, so a
    plan holds the hops of one pass at most, and of HOPS_A_JOB hops."""
    if len(pattern.edges) > 62:
        raise ValueError("more than 62 pattern edges")
    masks = materialise(masks, "masks")
    if not pattern.edges:
        return masks, 0
    steps = steps or Steps.of(graph)
    if pattern.levels is not None:
        for level in pattern.levels[1:]:
            which = [k for name in level for k in pattern.out_edges(name)]
            masks = materialise(_keep(masks, served(steps, pattern, masks, which), pattern, which), "masks")
        return masks, 1
    sizes = _sizes(masks, pattern)
    which = list(range(len(pattern.edges)))
    for turn in range(1, rounds + 1):
        masks = materialise(_keep(masks, served(steps, pattern, masks, which), pattern, which), "masks")
        was, sizes = sizes, _sizes(masks, pattern)
        shrunk = {n.name for k, n in enumerate(pattern.nodes) if sizes[k] < was[k]}
        which = [k for k, e in enumerate(pattern.edges) if e.head in shrunk]
        if not which:
            return masks, turn
    raise RuntimeError("no fixpoint")


def _sizes(masks: DataFrame, pattern: Pattern) -> list[int]:
    return list(masks.agg(*[F.count(F.when(has_bit(F.col("mask"), k), 1)) for k in range(len(pattern.nodes))]).first())
