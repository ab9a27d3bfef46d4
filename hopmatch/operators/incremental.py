"""Maintenance of matches: what distances became longer shrinks the raw state, what became shorter lets it grow."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import DataGraph, Pattern
from ..plans.lineage import counted, materialise, sent
from ..plans.optimizer import normalize as normal_form
from . import distance, maintain, updates
from .candidates import candidates, mask_to_rows, rows_to_masks
from .match import MatchResult
from .refine import refine
from .search import keep_witnessed
from .sweep import sweep


#: Updates after which the index and the edges are written anew; before, changes lie beside them.
LAYERS = 6


@dataclass
class MatchState:
    """A pattern's raw state over a graph, with the distance index it rests on. The raw state is kept while the visible
    answer is empty: matches can come back. Without an index (see ``start``) updates sweep the edges."""

    graph: DataGraph
    pattern: Pattern
    index: DataFrame | None
    cand: DataFrame
    raw: DataFrame
    hops: int | None
    layers: int = 0

    @classmethod
    def start(cls, graph: DataGraph, pattern: Pattern, hops: int | None = None, window: bool = True, most_pairs: int | None = None) -> MatchState:
        """``window``: keep only distances up to the largest bound (none if an edge is unbounded). ``most_pairs``: where an
        index could have more, none is made."""
        pattern = normal_form(pattern)
        if any(e.color or e.lo > 1 for e in pattern.edges):
            raise ValueError("maintenance takes plain bounds")
        if window and hops is None and all(e.hi is not None for e in pattern.edges):
            hops = pattern.most_hops
        graph = graph.prepared()
        if most_pairs is not None and not distance.few_pairs(graph.plain_edges(), hops, most_pairs):
            cand = materialise(candidates(graph, pattern), "candidates")
            return cls(graph, pattern, None, cand, _swept(graph, pattern, cand), hops)
        index = materialise(distance.bounded(graph.plain_edges(), hops), "index")
        # a vertex without out-edges may get some later: sinks stay candidates
        cand = materialise(candidates(graph, pattern), "candidates")
        raw, _ = refine(graph, pattern, cand, _support(graph, pattern, index, cand, cand))
        return cls(graph, pattern, index, cand, materialise(raw, "raw"), hops)

    def relation(self) -> DataFrame:
        return MatchResult(self.graph, self.pattern, self.raw).relation()

    def apply(self, delta: DataFrame) -> Update:
        """The state after an update list. Increased distances come first and shrink the state; decreased ones then let it
        grow: level by level for patterns without cycles, by an optimistic set that is refined again for others. Index and
        edges are read, and rewritten only every LAYERS updates."""
        net = materialise(updates.normalize(delta, self.graph.plain_edges()), "net")
        if self.index is None:
            graph = self.graph.with_edges(materialise(updates.applied(self.graph.plain_edges(), net), "edges"))
            # deletions alone only shrink the state; an inserted edge may bring back any candidate
            start = self.raw if net.filter("op = '+'").isEmpty() else self.cand
            return Update(self, replace(self, graph=graph, raw=_swept(graph, self.pattern, start)), net, None)
        m = maintain.maintain(self.index, self.graph.plain_edges(), net, self.hops)
        index, edges, layers = m.index, updates.applied(self.graph.plain_edges(), net), self.layers + 1
        if layers >= LAYERS:
            index, edges, layers = materialise(index, "index"), materialise(edges, "edges"), 0
        graph = self.graph.with_edges(edges)
        relevant = relevant_pairs(self.pattern, m.changed, self.cand, self.cand, m.rows)
        raw = self.raw
        shrunk = relevant.filter("farther").select("pedge", "x").distinct()
        if not shrunk.isEmpty():
            raw = self._shrink(graph, index, raw, shrunk)
        grown = relevant.filter("not farther").select("pedge", "x").distinct()
        if not grown.isEmpty():
            raw = self._grow(graph, index, raw, grown)
        return Update(self, MatchState(graph, self.pattern, index, self.cand, raw, self.hops, layers), net, m.changed)

    def apply_sequential(self, delta: DataFrame) -> MatchState:
        """One update at a time, in order: the reference that ``apply`` is tested against."""
        state = self
        for r in sorted(delta.select("seq", "op", "src", "dst").collect()):
            state = state.apply(state.graph.spark.createDataFrame([tuple(r)], "seq long, op string, src long, dst long")).after
        return state

    def with_vertices(self, more: DataFrame | None = None, gone: DataFrame | None = None) -> MatchState:
        """After deleting vertices ``gone`` (vid) with their edges, and adding vertices ``more`` (vid and attributes) that
        have none yet: an added vertex joins the state where its pattern node has no out-edges."""
        state, vertices = self, self.graph.vertices
        if gone is not None:
            graph, delta = updates.remove_vertices(self.graph, gone)
            state, vertices = self.apply(delta).after, graph.vertices
            ids = gone.select("vid").distinct()
            state = replace(state, cand=materialise(state.cand.join(ids, "vid", "left_anti").select("pnode", "vid"), "candidates"), raw=materialise(state.raw.join(ids, "vid", "left_anti").select("pnode", "vid"), "raw"))
        if more is not None:
            new = materialise(candidates(DataGraph(more, state.graph.edges), state.pattern).join(state.cand, ["pnode", "vid"], "left_anti"), "candidates")
            vertices = vertices.unionByName(more, allowMissingColumns=True)
            free = [n.name for n in state.pattern.nodes if not state.pattern.out_edges(n.name)]
            state = replace(state, cand=materialise(state.cand.unionByName(new), "candidates"), raw=materialise(state.raw.unionByName(new.filter(F.col("pnode").isin(free))), "raw"))
        return replace(state, graph=DataGraph(vertices, state.graph.edges))

    def on_delete(self, src: int, dst: int) -> Update:
        return self.apply(self.graph.spark.createDataFrame([(0, "-", src, dst)], "seq long, op string, src long, dst long"))

    def on_insert(self, src: int, dst: int) -> Update:
        return self.apply(self.graph.spark.createDataFrame([(0, "+", src, dst)], "seq long, op string, src long, dst long"))

    def _shrink(self, graph: DataGraph, index: DataFrame, raw: DataFrame, asked: DataFrame) -> DataFrame:
        """Removal rounds from the tails of changed pairs, each round looking only at tails that lean on what just fell."""
        pattern = self.pattern
        spec = _spec(graph, pattern)
        asked, n = counted(asked, "asked")
        while n:
            met = _witnessed(spec, index, raw, asked, n)
            fallen, many = counted(asked.join(met, ["pedge", "x"], "left_anti").join(spec, "pedge").select(F.col("tail").alias("pnode"), F.col("x").alias("vid")).distinct().join(raw, ["pnode", "vid"], "left_semi"), "fallen")
            if not many:
                break
            raw = materialise(raw.join(sent(fallen, many), ["pnode", "vid"], "left_anti"), "raw")
            tails = raw.select(F.col("pnode").alias("tail"), F.col("vid").alias("src"))
            asked, n = counted(_leaning(spec, index, fallen, many).join(tails, ["tail", "src"], "left_semi").select("pedge", F.col("src").alias("x")).distinct(), "asked")
        return raw

    def _grow(self, graph: DataGraph, index: DataFrame, raw: DataFrame, proposals: DataFrame) -> DataFrame:
        """Admissions from the tails of ``proposals`` (pedge, x). Without cycles they go on only from what was admitted, so
        the work follows the growth of the match."""
        pattern = self.pattern
        spec = _spec(graph, pattern)
        can = self.cand.join(raw, ["pnode", "vid"], "left_anti")
        seeds = proposals.join(spec, "pedge").select(F.col("tail").alias("pnode"), F.col("x").alias("vid")).distinct()
        if pattern.levels is None:
            return self._regrow(graph, index, raw, seeds.join(can, ["pnode", "vid"], "left_semi"), can)
        for level in pattern.levels[1:]:
            some, n = counted(seeds.filter(F.col("pnode").isin(level)).distinct().join(can, ["pnode", "vid"], "left_semi"), "proposed")
            if not n:
                continue
            asked = some.join(spec, F.col("pnode") == F.col("tail")).select("pedge", F.col("vid").alias("x"))
            admitted, many = counted(keep_witnessed(pattern, some, _witnessed(spec, index, raw, asked, n * len(pattern.edges))), "admitted")
            if many:
                raw = materialise(raw.unionByName(admitted), "raw")
                seeds = seeds.unionByName(_leaning(spec, index, admitted, many).select(F.col("tail").alias("pnode"), F.col("src").alias("vid")))
        return raw

    def _regrow(self, graph: DataGraph, index: DataFrame, raw: DataFrame, seeds: DataFrame, can: DataFrame) -> DataFrame:
        """With cycles, rows may be admitted only together: everything whose admission could follow from the seeds' is taken
        in, and the whole is refined again."""
        pattern = self.pattern
        spec = _spec(graph, pattern)
        new, n = counted(seeds, "optimistic")
        reach = new
        while n:
            lean = _leaning(spec, index, new, n).select(F.col("tail").alias("pnode"), F.col("src").alias("vid")).distinct()
            new, n = counted(lean.join(can, ["pnode", "vid"], "left_semi").join(reach, ["pnode", "vid"], "left_anti"), "optimistic")
            reach = reach.unionByName(new)
        both = materialise(raw.unionByName(reach), "optimistic")
        return refine(graph, pattern, both, _support(graph, pattern, index, both, both))[0]


@dataclass
class Update:
    before: MatchState
    after: MatchState
    net: DataFrame
    changed: DataFrame | None

    def match_delta(self, raw: bool = True) -> DataFrame:
        """(op, pnode, vid): what came and went, of the raw states or of the visible answers."""
        old, new = (self.before.raw, self.after.raw) if raw else (self.before.relation(), self.after.relation())
        return new.join(old, ["pnode", "vid"], "left_anti").select(F.lit("+").alias("op"), "pnode", "vid").unionByName(old.join(new, ["pnode", "vid"], "left_anti").select(F.lit("-").alias("op"), "pnode", "vid"))


def _swept(graph: DataGraph, pattern: Pattern, start: DataFrame) -> DataFrame:
    """The greatest fixpoint within ``start`` (pnode, vid), without pairs."""
    return materialise(mask_to_rows(sweep(graph, pattern, rows_to_masks(start, pattern))[0], pattern), "raw")


def _spec(graph: DataGraph, pattern: Pattern) -> DataFrame:
    rows = [(k, e.tail, e.head, e.hi if e.hi is not None else 1 << 30) for k, e in enumerate(pattern.edges)]
    return F.broadcast(graph.spark.createDataFrame(rows or [(-1, "", "", 0)], "pedge int, tail string, head string, bound int"))


def _support(graph: DataGraph, pattern: Pattern, index: DataFrame, tails: DataFrame, heads: DataFrame) -> DataFrame:
    tail = tails.select(F.col("pnode").alias("tail"), F.col("vid").alias("src")).join(_spec(graph, pattern), "tail")
    head = heads.select(F.col("pnode").alias("head"), F.col("vid").alias("dst"))
    return index.join(tail, "src").filter("dist <= bound").join(head, ["head", "dst"]).select("pedge", F.col("src").alias("x"), F.col("dst").alias("y")).distinct()


def _leaning(spec: DataFrame, index: DataFrame, heads: DataFrame, n: int) -> DataFrame:
    """(pedge, tail, src, ...): rows within an edge's bound of its ``heads`` (pnode, vid)."""
    asked = spec.join(heads.select(F.col("pnode").alias("head"), F.col("vid").alias("dst")), "head")
    return index.join(sent(asked, n * 4), "dst").filter("dist <= bound")


def _witnessed(spec: DataFrame, index: DataFrame, raw: DataFrame, asked: DataFrame, n: int) -> DataFrame:
    """Those of ``asked`` (pedge, x) with a live witness."""
    near = index.select(F.col("src").alias("x"), F.col("dst").alias("y"), "dist").join(sent(asked.join(spec, "pedge"), n), "x").filter("dist <= bound")
    return near.join(raw.select(F.col("pnode").alias("head"), F.col("vid").alias("y")), ["head", "y"], "left_semi").select("pedge", "x").distinct()


def relevant_pairs(pattern: Pattern, changed: DataFrame, tails: DataFrame, heads: DataFrame, rows: int = 1 << 40) -> DataFrame:
    """(pedge, x, y, farther): changed pairs that cross a pattern edge's bound between rows of ``tails`` and ``heads``, and
    whether they leave it. ``rows``: how many changed pairs there are, if known."""
    spec = [(k, e.tail, e.head, e.hi if e.hi is not None else 1 << 30) for k, e in enumerate(pattern.edges)]
    spec = F.broadcast(changed.sparkSession.createDataFrame(spec or [(-1, "", "", 0)], "pedge int, tail string, head string, bound int"))
    within = [F.coalesce(F.col(c) <= F.col("bound"), F.lit(False)) for c in ("old_dist", "new_dist")]
    crossing = sent(changed, rows).join(spec, within[0] != within[1]).select("pedge", "tail", "head", "src", "dst", within[0].alias("farther"))
    near = tails.select(F.col("pnode").alias("tail"), F.col("vid").alias("src")).join(crossing, ["tail", "src"])
    far = heads.select(F.col("pnode").alias("head"), F.col("vid").alias("dst"))
    return materialise(near.join(far, ["head", "dst"], "left_semi").select("pedge", F.col("src").alias("x"), F.col("dst").alias("y"), "farther"), "relevant")
