"""Distances by rows of the matrix: a task holds the edges as arrays and searches breadth first from many sources at once, a bit
for each, so pairs are neither joined nor shuffled nor kept.

This is for graphs whose edges fit a task (``MOST_EDGES``, checked); beyond, ``distance.bounded`` joins pairs."""

from __future__ import annotations

from array import array
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.lineage import counted, materialise
from . import distance

MOST_EDGES = 10_000_000
#: Bytes of bits that a hop may gather, words (of 64 sources) of a search at most, and cells that are unpacked at a time: what
#: a batch of pairs is made from and into should stay in a processor's cache.
GATHERED, MOST_WORDS, UNPACKED = 64_000_000, 16, 1_000_000
#: Strong components whose reach is known before sources are counted.
MOST_CORES = 16


class Rows:
    """Edges between places of ``ids`` (ascending), by tail and by head."""

    def __init__(self, src: np.ndarray, dst: np.ndarray, ids: np.ndarray | None = None) -> None:
        self.ids = np.unique(np.concatenate([src, dst])) if ids is None else ids
        tails, heads = (np.searchsorted(self.ids, x).astype(np.int32) for x in (src, dst))
        order = np.argsort(tails, kind="stable")
        self.heads = heads[order]
        self.first = np.searchsorted(tails[order], np.arange(len(self.ids) + 1))
        order = np.argsort(heads, kind="stable")
        self.into = tails[order], heads[order]

    def places(self, ids: np.ndarray) -> np.ndarray:
        """Places of those ``ids`` that have edges."""
        at = np.searchsorted(self.ids, ids)
        return at[(at < len(self.ids)) & (self.ids[np.minimum(at, len(self.ids) - 1)] == ids)] if len(self.ids) else at[:0]

    def components(self) -> np.ndarray:
        """The strong component of every vertex; a component's number is above those of the components it reaches."""
        n = len(self.ids)
        first, heads = memoryview(self.first), memoryview(self.heads)
        at, order, low, comp = array("q", self.first[:-1].tobytes()), array("q", bytes(8 * n)), array("q", bytes(8 * n)), array("q", [-1]) * n
        met, found, stack = 0, 0, []
        for root in range(n):
            work = [] if order[root] else [root]
            while work:
                v = work[-1]
                if not order[v]:
                    met += 1
                    order[v] = low[v] = met
                    stack.append(v)
                k = at[v]
                if k < first[v + 1]:
                    at[v], w = k + 1, heads[k]
                    if not order[w]:
                        work.append(w)
                    elif comp[w] < 0 and order[w] < low[v]:
                        low[v] = order[w]
                    continue
                work.pop()
                if work and low[v] < low[work[-1]]:
                    low[work[-1]] = low[v]
                if low[v] == order[v]:
                    while (w := stack.pop()) != v:
                        comp[w] = found
                    comp[v] = found
                    found += 1
        return np.frombuffer(comp, np.int64)

    def words(self, sources: int | None = None) -> int:
        """Words of a search, a power of two; no more than ``sources`` fill."""
        most = int(max(1, min(MOST_WORDS, GATHERED // (8 * max(1, len(self.heads))))))
        most = 1 << (most.bit_length() - 1)
        return most if sources is None else min(most, 1 << (max(0, sources - 1) // 64).bit_length())

    def _out(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Out-edges of ``rows``, as places in ``rows`` and heads, in the order of heads."""
        degree = self.first[rows + 1] - self.first[rows]
        if 4 * degree.sum() > len(self.heads):
            place = np.full(len(self.ids), -1, np.int32)
            place[rows] = np.arange(len(rows), dtype=np.int32)
            own = place[self.into[0]]
            at = np.flatnonzero(own >= 0)
            return own[at], self.into[1][at]
        which = np.repeat(self.first[rows] - np.cumsum(degree) + degree, degree) + np.arange(degree.sum())
        to, own = self.heads[which], np.repeat(np.arange(len(rows)), degree)
        order = np.argsort(to, kind="stable")
        return own[order], to[order]

    def search(self, starts: np.ndarray, hops: int | None, seen: np.ndarray, barred: Callable[[np.ndarray], np.ndarray] | None = None) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(d, rows, bits): vertices first met after ``d`` edges; bit j: from starts[j]. ``seen``: zeros, a row a vertex; its
        last state may be read before the generator is closed, which clears it. ``barred``: bits that do not enter rows."""
        n, touched = len(starts), []
        rows, bits = starts, np.zeros((n, seen.shape[1]), np.uint64)
        bits[np.arange(n), np.arange(n) // 64] = np.uint64(1) << (np.arange(n, dtype=np.uint64) % np.uint64(64))
        d = 0
        while len(rows) and (hops is None or d < hops):
            d += 1
            own, to = self._out(rows)
            if not len(to):
                break
            at = np.flatnonzero(np.concatenate([[True], to[1:] != to[:-1]]))
            rows, bits = to[at], np.bitwise_or.reduceat(bits[own], at, axis=0)
            bits &= ~seen[rows]
            if barred is not None:
                bits &= ~barred(rows)
            new = bits.any(axis=1)
            rows, bits = rows[new], bits[new]
            seen[rows] |= bits
            touched.append(rows)
            yield d, rows, bits
        for rows in touched:
            seen[rows] = 0

    def carried(self, rows: np.ndarray, bits: np.ndarray) -> np.ndarray:
        """Bits of every vertex once those of ``rows`` (different ones) have gone over edges until nothing changes."""
        have = np.zeros(len(self.ids), np.uint64)
        have[rows] = bits
        while len(rows):
            own, to = self._out(rows)
            if not len(to):
                break
            at = np.flatnonzero(np.concatenate([[True], to[1:] != to[:-1]]))
            rows, bits = to[at], np.bitwise_or.reduceat(bits[own], at)
            bits &= ~have[rows]
            rows, bits = rows[bits != 0], bits[bits != 0]
            have[rows] |= bits
        return have


def _cells(bits: np.ndarray, most: int = UNPACKED) -> Iterator[tuple[int, np.ndarray]]:
    """Bits as booleans, a column a source, some rows at a time."""
    step = max(1, most // (64 * bits.shape[1]))
    for k in range(0, len(bits), step):
        yield k, np.unpackbits(np.ascontiguousarray(bits[k : k + step]).view(np.uint8), axis=1, bitorder="little").view(bool)


def _pairs(rows: Rows, starts: np.ndarray, hops: int | None, seen: np.ndarray, wanted: np.ndarray | None) -> Iterator[dict]:
    tails, width = rows.ids[starts], 64 * seen.shape[1]
    for d, at, bits in rows.search(starts, hops, seen):
        if wanted is not None:
            bits, at = bits[wanted[at]], at[wanted[at]]
        heads, sizes = rows.ids[at], np.bitwise_count(bits).sum(axis=1, dtype=np.int64)
        for k, cells in _cells(bits):
            found, own = np.flatnonzero(cells) & (width - 1), slice(k, k + len(cells))
            yield {"src": tails[found], "dst": np.repeat(heads[own], sizes[own]), "dist": np.full(len(found), d, np.int32)}


def _counts(rows: Rows, starts: np.ndarray, hops: int | None, seen: np.ndarray, wanted: np.ndarray | None) -> Iterator[dict]:
    n = np.zeros(64 * seen.shape[1], np.int64)
    for _, at, bits in rows.search(starts, hops, seen):
        for _, cells in _cells(bits if wanted is None else bits[wanted[at]]):
            n += np.count_nonzero(cells, axis=0)
    n = n[: len(starts)]
    yield {"src": rows.ids[starts[n > 0]], "reached": n[n > 0]}


def _cycles(rows: Rows, starts: np.ndarray, hops: int | None, seen: np.ndarray, wanted: np.ndarray | None) -> Iterator[dict]:
    j = np.arange(len(starts))
    bit, found = np.uint64(1) << (j.astype(np.uint64) % np.uint64(64)), np.zeros(len(starts), np.int32)
    for d, _, _ in rows.search(starts, hops, seen):
        found[(found == 0) & ((seen[starts, j // 64] & bit) != 0)] = d
    yield {"src": rows.ids[starts[found > 0]], "dst": rows.ids[starts[found > 0]], "dist": found[found > 0]}


def _searched(what, schema: str, edges: DataFrame, hops: int | None, sources: DataFrame | None, targets: DataFrame | None, most_edges: int) -> DataFrame | None:
    """``what`` of every source by blocks of sources; None if the edges do not fit a task."""
    edges, n = counted(edges.select("src", "dst").distinct(), "row-edges")
    if n > most_edges:
        return None
    spark = edges.sparkSession
    table = edges.toArrow()
    rows = Rows(table.column("src").to_numpy(), table.column("dst").to_numpy())
    wanted = None
    if targets is not None:
        wanted = np.zeros(len(rows.ids), bool)
        near = edges.select(F.col("dst").alias("vid")).distinct().join(targets.select("vid").distinct(), "vid", "left_semi")
        wanted[rows.places(near.toArrow().column("vid").to_numpy())] = True
    shared = spark.sparkContext.broadcast((rows, wanted))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows, wanted = shared.value
        ids = np.concatenate([np.zeros(0, np.int64), *[b.column(0).to_numpy(zero_copy_only=False) for b in batches]])
        starts = rows.places(ids)
        words = rows.words(len(starts))
        seen = np.zeros((len(rows.ids), words), np.uint64)
        for k in range(0, len(starts), 64 * words):
            for out in what(rows, starts[k : k + 64 * words], hops, seen, wanted):
                yield pa.RecordBatch.from_pydict(out)

    own = edges.select(F.col("src").alias("vid")).distinct()
    if sources is not None:
        own = own.join(sources.select("vid").distinct(), "vid", "left_semi")
    parts = 8 * spark.sparkContext.defaultParallelism
    return own.repartitionByRange(parts, "vid").sortWithinPartitions("vid").mapInArrow(run, schema)


def pairs(edges: DataFrame, hops: int | None, sources: DataFrame | None = None, targets: DataFrame | None = None, most_edges: int = MOST_EDGES) -> DataFrame:
    """What ``distance.bounded`` gives, not kept: each use searches again."""
    out = _searched(_pairs, "src long, dst long, dist int", edges, hops, sources, targets, most_edges)
    return distance.bounded(edges, hops, sources, targets) if out is None else out


class _Reach:
    """How much each component of an acyclic ``rows`` reaches: of the largest that have a cycle (cores) it is known which
    components they reach and which reach them, so a search ends where a core that its source reaches has been."""

    def __init__(self, rows: Rows, sizes: np.ndarray, cyclic: np.ndarray) -> None:
        self.rows, self.sizes, self.cyclic = rows, sizes, cyclic
        cores = np.flatnonzero(cyclic)
        cores = np.sort(cores[np.argsort(-sizes[cores], kind="stable")[:MOST_CORES]])
        marks = np.uint64(1) << np.arange(len(cores), dtype=np.uint64)
        tails, heads = rows.into
        #: Cores that a component is reached by, and cores that it reaches; a core is among its own.
        self.by, self.to = rows.carried(cores, marks), Rows(heads, tails, rows.ids).carried(cores, marks)
        # sizes of components that only cores of a set reach, summed over the subsets of each set
        within = np.zeros(1 << len(cores), np.int64)
        np.add.at(within, self.by.astype(np.int64), sizes)
        for k in range(len(cores)):
            halves = within.reshape(-1, 2, 1 << k)
            halves[:, 1] += halves[:, 0]
        self.known = within[-1] - within[::-1]

    def counts(self, starts: np.ndarray, seen: np.ndarray) -> np.ndarray:
        to, by, j = self.to[starts], self.by, np.arange(len(starts))
        out = self.known[to.astype(np.int64)] + np.where(self.cyclic[starts] & (to & by[starts] == 0), self.sizes[starts], 0)
        own = {}
        for k in range(int(np.bitwise_or.reduce(to)).bit_length()):
            bits = np.zeros(64 * seen.shape[1], np.uint8)
            bits[j] = (to >> np.uint64(k)) & np.uint64(1)
            if bits.any():
                own[k] = np.packbits(bits, bitorder="little").view(np.uint64)

        def barred(rows: np.ndarray) -> np.ndarray:
            bits, met = np.zeros((len(rows), seen.shape[1]), np.uint64), by[rows]
            for k, sources in own.items():
                bits[(met >> np.uint64(k)) & np.uint64(1) == 1] |= sources
            return bits

        more = np.zeros(64 * seen.shape[1], np.int64)
        for _, at, bits in self.rows.search(starts, None, seen, barred):
            for k, cells in _cells(bits):
                size = self.sizes[at[k : k + len(cells)]]
                more += np.count_nonzero(cells, axis=0)
                for r in np.flatnonzero(size > 1):
                    more += cells[r] * (size[r] - 1)
        return out + more[: len(starts)]


def _condensed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of edges (src, dst): a row (vid, comp) a vertex, and a row (comp, head) an edge between components or into its own tail's."""
    table = pa.Table.from_batches(list(batches), pa.schema([("src", pa.int64()), ("dst", pa.int64())]))
    rows = Rows(table.column("src").to_numpy(), table.column("dst").to_numpy())
    del table
    comp = rows.components()
    tails, heads = (comp[x] for x in rows.into)
    # an edge inside a component of several vertices says nothing that its size does not
    links = np.unique(np.stack([tails, heads], axis=1)[(tails != heads) | (rows.into[0] == rows.into[1])], axis=0)
    for k in range(0, len(comp), 1 << 16):
        part = comp[k : k + (1 << 16)]
        yield pa.RecordBatch.from_pydict({"vid": pa.array(rows.ids[k : k + (1 << 16)]), "comp": pa.array(part), "head": pa.nulls(len(part), pa.int64())})
    for k in range(0, len(links), 1 << 16):
        part = links[k : k + (1 << 16)]
        yield pa.RecordBatch.from_pydict({"vid": pa.nulls(len(part), pa.int64()), "comp": pa.array(part[:, 0]), "head": pa.array(part[:, 1])})


def _all_reached(edges: DataFrame, most_edges: int) -> DataFrame | None:
    """What each source reaches, over its strong component: one task finds components, tasks count by blocks of them."""
    spark, edges = edges.sparkSession, edges.select("src", "dst").distinct()
    edges, n = counted(edges, "row-edges")
    if n > most_edges:
        return None
    table = materialise(edges.repartition(1).mapInArrow(_condensed, "vid long, comp long, head long"), "components")
    members = table.filter("vid is not null").select("vid", "comp")
    last = members.agg(F.max("comp")).first()[0]
    if last is None:
        return members.select(F.col("vid").alias("src"), F.col("comp").alias("reached"))
    several = members.groupBy("comp").agg(F.count("*").alias("n")).filter("n > 1").toArrow()
    sizes = np.ones(last + 1, np.int64)
    sizes[several.column("comp").to_numpy()] = several.column("n").to_numpy()
    links = table.filter("vid is null").select("comp", "head").toArrow()
    tails, heads = links.column("comp").to_numpy(), links.column("head").to_numpy()
    cyclic, across = sizes > 1, tails != heads
    cyclic[tails[~across]] = True
    shared = spark.sparkContext.broadcast(_Reach(Rows(tails[across], heads[across], np.arange(last + 1)), sizes, cyclic))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        reach = shared.value
        words = reach.rows.words()
        seen = np.zeros((len(reach.rows.ids), words), np.uint64)
        for b in batches:
            vids, (own, place) = b.column(0), np.unique(b.column(1).to_numpy(zero_copy_only=False), return_inverse=True)
            found = np.concatenate([np.zeros(0, np.int64), *[reach.counts(own[k : k + 64 * words], seen) for k in range(0, len(own), 64 * words)]])
            out = found[place]
            yield pa.RecordBatch.from_pydict({"src": vids.filter(pa.array(out > 0)), "reached": out[out > 0]})

    # sorted: a batch has few components that another has too
    parts = 8 * spark.sparkContext.defaultParallelism
    return members.repartitionByRange(parts, "comp", "vid").sortWithinPartitions("comp", "vid").mapInArrow(run, "src long, reached long")


def reached(edges: DataFrame, hops: int | None = None, most_edges: int = MOST_EDGES) -> DataFrame:
    """(src, reached): how many vertices each source reaches, of those that reach any."""
    out = _all_reached(edges, most_edges) if hops is None else _searched(_counts, "src long, reached long", edges, hops, None, None, most_edges)
    return distance.bounded(edges, hops).groupBy("src").agg(F.count("*").alias("reached")) if out is None else out


def cycles(edges: DataFrame, hops: int | None, most_edges: int = MOST_EDGES) -> DataFrame:
    """The diagonal of ``pairs``: the shortest cycle through each vertex."""
    out = _searched(_cycles, "src long, dst long, dist int", edges, hops, None, None, most_edges)
    return distance.bounded(edges, hops).filter("src = dst") if out is None else out


def carried(edges: DataFrame, state: DataFrame, most_edges: int | None = None) -> DataFrame | None:
    """``state`` (vid, bits; a vertex once) after its bits have gone from heads to tails until nothing changes, whatever the
    number of hops: one task holds the edges and walks only from what is new. None if the edges do not fit a task."""
    edges = edges.select("src", "dst").distinct()
    if edges.count() > (MOST_EDGES if most_edges is None else most_edges):
        return None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        batches = list(batches)
        if not batches:
            return
        table = pa.Table.from_batches(batches)
        alone = table.column("dst").is_null()
        own, links = table.filter(alone), table.filter(pc.invert(alone))
        rows = Rows(links.column("dst").to_numpy(), links.column("src").to_numpy())
        ids, bits = own.column("src").to_numpy(), own.column("bits").to_numpy().view(np.uint64)
        at = np.searchsorted(rows.ids, ids)
        known = np.isin(ids, rows.ids)
        have = rows.carried(at[known], bits[known])
        out = np.flatnonzero(have)
        yield pa.RecordBatch.from_pydict({"vid": np.concatenate([rows.ids[out], ids[~known]]), "bits": np.concatenate([have[out], bits[~known]]).view(np.int64)})

    both = edges.withColumn("bits", F.lit(0).cast("long")).unionByName(state.select(F.col("vid").alias("src"), F.lit(None).cast("long").alias("dst"), "bits"))
    return both.repartition(1).mapInArrow(run, "vid long, bits long")
