"""Long repeated passages across a corpus: difference-cover anchors first, then the windows around repeated ones.

Texts are cut into chunks of whole documents, written once. What crosses the network are not rows for single positions but
sorted, delta-coded digests of a chunk, dealt by digest range into buckets that are sorted one at a time; a bucket answers
with one bit for each digest it was sent. A chunk sends a digest once however often it has it, so that a passage that is
everywhere costs a bucket one entry for each chunk."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass
from math import ceil, log2

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import in_batches, materialise, mix, text_buffers, window_hashes, word_hashes, words_of
from .near_dedup import _sent

#: Perfect difference sets; the differences of their members give every residue modulo the period.
COVERS = {7: (1, 2, 4), 13: (0, 1, 3, 9), 21: (3, 6, 7, 12, 14), 31: (1, 5, 11, 24, 25, 27)}
#: Bytes of text in a chunk (whole documents; a longer document is a chunk of its own), digests in a bucket.
CHUNK, BUCKET = 2 << 20, 3_000_000
#: Answers of one pass up to which they are sent to every task (bytes); beyond, chunks and answers meet by a shuffle.
ANSWERS = 64 << 20


def is_cover(period: int, members: tuple[int, ...]) -> bool:
    return {(a - b) % period for a in members for b in members} == set(range(period))


@dataclass(frozen=True)
class Problem:
    """Windows of ``length`` units (words or bytes); ``earlier``: an occurrence counts if a document of a smaller id has it
    too, else if it is anywhere else too."""

    length: int
    period: int
    words: bool
    earlier: bool

    @property
    def anchor(self) -> int:
        """Units of an anchor: wherever two equal windows lie, both have an anchor at one same offset."""
        return self.length - self.period + 1


@dataclass
class Chunk:
    """A chunk's documents as units: word hashes or bytes."""

    ids: np.ndarray
    data: np.ndarray
    cuts: np.ndarray
    starts: np.ndarray
    ends: np.ndarray
    bounds: np.ndarray
    units: np.ndarray
    part: np.ndarray  # documents that take part: not copies of an earlier one

    @classmethod
    def read(cls, row: dict, problem: Problem) -> Chunk:
        ids, cuts = np.frombuffer(row["ids"], np.int64), np.frombuffer(row["cuts"], np.int64)
        data = np.frombuffer(row["blob"], np.uint8)
        part = np.frombuffer(row["copy"], np.uint8) != 2
        if problem.words:
            starts, ends, bounds = words_of(data, cuts)
            units = word_hashes(data, starts, ends)
        else:
            starts, ends, bounds, units = cuts[:0], cuts[:0], cuts, data.astype(np.uint64) + np.uint64(1)
        return cls(ids, data, cuts, starts, ends, bounds, units, part)

    def owner(self) -> np.ndarray:
        return np.repeat(np.arange(len(self.ids)), np.diff(self.bounds))

    def anchors(self, problem: Problem) -> tuple[np.ndarray, np.ndarray]:
        """Positions and digests of the anchors."""
        member = np.zeros(problem.period, bool)
        member[list(COVERS[problem.period])] = True
        owner = self.owner()
        at = np.arange(len(owner))
        at = at[member[(at - self.bounds[owner]) % problem.period] & self.part[owner] & (at + problem.anchor <= self.bounds[owner + 1])]
        return at, window_hashes(self.units, problem.anchor)[at]

    def candidates(self, problem: Problem, repeated: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Starts and digests of the windows that hold a repeated anchor (its position given)."""
        owner = self.owner()
        step = np.zeros(len(owner) + 1, np.int32)
        first = np.maximum(repeated - (problem.length - problem.anchor), self.bounds[owner[repeated]] if len(repeated) else 0)
        np.add.at(step, first, 1)
        np.add.at(step, repeated + 1, -1)
        at = np.flatnonzero(np.cumsum(step[:-1]) > 0)
        at = at[at + problem.length <= self.bounds[owner[at] + 1]]
        return at, window_hashes(self.units, problem.length)[at]


@dataclass
class Digests:
    """Distinct digests of a chunk in ascending order, and where each of its positions finds its own."""

    values: np.ndarray
    place: np.ndarray
    counts: np.ndarray

    @classmethod
    def of(cls, hashes: np.ndarray) -> Digests:
        return cls(*np.unique(hashes, return_inverse=True, return_counts=True)[:3])

    def cuts(self, bits: int) -> np.ndarray:
        return np.searchsorted(self.values, np.arange(1 << bits, dtype=np.uint64) << np.uint64(64 - bits)).tolist() + [len(self.values)]


def pack_sorted(values: np.ndarray) -> bytes:
    """Ascending digests as differences, byte plane by byte plane."""
    gaps = np.diff(values, prepend=np.uint64(0))
    planes = max(1, -(-int(gaps.max()).bit_length() // 8)) if len(gaps) else 1
    raw = np.ascontiguousarray(gaps.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :planes].T).tobytes()
    return bytes([planes]) + len(raw).to_bytes(4, "little") + pa.compress(raw, codec="zstd", asbytes=True)


def unpack_sorted(data: bytes) -> np.ndarray:
    planes, size = data[0], int.from_bytes(data[1:5], "little")
    raw = np.frombuffer(pa.decompress(data[5:], size, codec="zstd", asbytes=True), np.uint8).reshape(planes, -1)
    wide = np.zeros((raw.shape[1], 8), np.uint8)
    wide[:, :planes] = raw.T
    return np.cumsum(wide.view("<u8").reshape(-1), dtype=np.uint64)


CHUNKS = "chunk long, lo long, hi long, units long, ids binary, cuts binary, copy binary, blob binary"


def _chunks(docs: DataFrame, words: bool) -> DataFrame:
    """Chunks of whole documents in the order of the rows; documents of one id are never parted."""

    def cut(batches):
        part, serial = TaskContext.get().partitionId(), 0
        ids, pieces, copies, held = [], [], [], 0

        def close():
            nonlocal serial, ids, pieces, copies, held
            blob = b"".join(pieces)
            cuts = np.concatenate([[0], np.cumsum([len(p) for p in pieces])]).astype(np.int64)
            units = len(blob) // 5 if words else len(blob)
            row = {"chunk": part << 32 | serial, "lo": min(ids), "hi": max(ids), "units": units, "ids": np.array(ids, np.int64).tobytes(), "cuts": cuts.tobytes(), "copy": bytes(copies), "blob": blob}
            serial += 1
            ids, pieces, copies, held = [], [], [], 0
            return pa.RecordBatch.from_pylist([row], pa.schema([*((c, pa.int64()) for c in ("chunk", "lo", "hi", "units")), *((c, pa.binary()) for c in ("ids", "cuts", "copy", "blob"))]))

        for batch in in_batches(batches):
            data, bounds = text_buffers(batch.column("text"))
            raw = data.tobytes()
            for doc, copy, a, b in zip(batch.column("doc_id").to_pylist(), batch.column("copy").to_pylist(), bounds[:-1].tolist(), bounds[1:].tolist(), strict=True):
                if held and held + b - a > CHUNK and ids[-1] != doc:
                    yield close()
                ids.append(doc)
                copies.append(copy)
                pieces.append(raw[a:b])
                held += b - a
        if ids:
            yield close()

    return docs.mapInArrow(cut, CHUNKS)


def chunked(docs: DataFrame, problem: Problem) -> DataFrame:
    """The chunk table. Where ids order matters, chunks have id ranges apart from each other: as they come if the input is
    so ordered, else after a range partitioning."""
    slim = docs.select(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))).alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"))
    digest = F.md5("text")
    same = slim.select("doc_id", digest.alias("md5")).groupBy("md5").agg(F.min("doc_id").alias("first"), F.count("*").alias("n")).filter("n > 1").select("md5", "first")
    same = materialise(same, "copied-texts")
    # 0: a text that occurs once; 1: the first of several copies; 2: a later copy, whose text need not be looked at again
    copy = F.when(F.col("first").isNull(), 0).when(F.col("first") == F.col("doc_id"), 1).otherwise(2).cast("int")
    marked = slim.withColumn("md5", digest).join(_sent(same, 4 * same.count()), "md5", "left").select("doc_id", "text", copy.alias("copy"))
    chunks = materialise(_chunks(marked, problem.words), "chunks", "zstd")
    if problem.earlier:
        # within a part by a window of its own; across parts by one row a part
        part = F.shiftright("chunk", 32)
        order = Window.partitionBy("part").orderBy("chunk")
        inner = chunks.select(part.alias("part"), "chunk", "lo", "hi").withColumn("before", F.lag("hi").over(order)).filter("before >= lo").limit(1).count()
        parts = chunks.groupBy(part.alias("part")).agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))
        overlap = inner or parts.withColumn("before", F.lag("hi").over(Window.orderBy("lo", "hi"))).filter("before >= lo").limit(1).count()
        if overlap:
            chunks = materialise(_chunks(marked.repartitionByRange("doc_id").sortWithinPartitions("doc_id"), problem.words), "chunks", "zstd")
    return chunks


def _exchange(chunks: DataFrame, digests: Callable[[dict], Digests], bits: int, kept_bits: int) -> DataFrame:
    """Send each chunk's digests to the buckets and get the answers: chunk, and for each bucket a bit for each digest, set
    if the digest occurs elsewhere too. Only the upper ``kept_bits`` are sent."""
    drop = np.uint64(64 - kept_bits)

    def send(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                row = batch.slice(k, 1).to_pylist()[0]
                own = digests(row)
                cuts = own.cuts(bits)
                rows = []
                for bucket in range(1 << bits):
                    a, b = cuts[bucket], cuts[bucket + 1]
                    if a < b:
                        low = (own.values[a:b] << np.uint64(bits)) >> (drop + np.uint64(bits)) if bits else own.values[a:b] >> drop
                        rows.append({"bucket": bucket, "chunk": row["chunk"], "many": np.packbits(own.counts[a:b] > 1).tobytes(), "packed": pack_sorted(low)})
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, pa.schema([("bucket", pa.int32()), ("chunk", pa.int64()), ("many", pa.binary()), ("packed", pa.binary())]))

    def answer(group: pa.Table) -> pa.Table:
        rows = group.select(["bucket", "chunk", "many", "packed"]).to_pylist()
        parts = [unpack_sorted(r["packed"]) for r in rows]
        sizes = [len(p) for p in parts]
        values = np.concatenate(parts)
        del parts
        order = np.argsort(values, kind="stable")
        ranked = values[order]
        same = ranked[1:] == ranked[:-1]
        del ranked, values
        hit = np.zeros(len(order), bool)
        hit[order[1:][same]] = True
        hit[order[:-1][same]] = True
        out, at = [], 0
        for r, n in zip(rows, sizes, strict=True):
            own = hit[at : at + n] | np.unpackbits(np.frombuffer(r["many"], np.uint8), count=n).astype(bool)
            out.append({"chunk": r["chunk"], "bucket": r["bucket"], "hits": np.packbits(own).tobytes()})
            at += n
        return pa.Table.from_pylist(out, pa.schema([("chunk", pa.int64()), ("bucket", pa.int32()), ("hits", pa.binary())]))

    sent = chunks.mapInArrow(send, "bucket int, chunk long, many binary, packed binary")
    answered = sent.groupBy("bucket").applyInArrow(answer, "chunk long, bucket int, hits binary")
    return answered.groupBy("chunk").agg(F.collect_list(F.struct("bucket", "hits")).alias("answers"))


def _hits(own: Digests, bits: int, answers: list[dict] | None) -> np.ndarray:
    """The answered bits, one for each digest."""
    hit = np.zeros(len(own.values), bool)
    cuts = own.cuts(bits)
    for a in answers or []:
        k = a["bucket"]
        hit[cuts[k] : cuts[k + 1]] = np.unpackbits(np.frombuffer(a["hits"], np.uint8), count=cuts[k + 1] - cuts[k]).astype(bool)
    return hit


def _anchored(row: dict, problem: Problem, bits: int, kept: int) -> tuple[Chunk, np.ndarray, np.ndarray]:
    """The chunk and its candidate windows, from the answers on its anchors."""
    chunk = Chunk.read(row, problem)
    at, hashes = chunk.anchors(problem)
    own = Digests.of(_upper(hashes, kept))
    starts, windows = chunk.candidates(problem, at[_hits(own, bits, row["anchor_answers"])[own.place]])
    return chunk, starts, windows


def _upper(hashes: np.ndarray, kept: int) -> np.ndarray:
    return hashes & ~np.uint64((1 << (64 - kept)) - 1)


def anchor_bits(chunks: DataFrame, problem: Problem) -> tuple[int, int, int]:
    """Bits of a bucket's number, upper bits of an anchor's digest that are sent, and about how many anchors there are.
    Anchors only single out candidates: eight bits more than their number needs leave few to chance, at any size."""
    units = chunks.agg(F.coalesce(F.sum("units"), F.lit(0))).first()[0]
    anchors = units * len(COVERS[problem.period]) // problem.period
    return max(4, ceil(log2(max(1, anchors / BUCKET)))), min(64, max(40, ceil(log2(anchors + 1)) + 8)), anchors


def _meet(chunks: DataFrame, answers: DataFrame, name: str) -> DataFrame:
    answers = materialise(answers.withColumnRenamed("answers", name), name)
    size = answers.select(F.sum(F.aggregate(name, F.lit(0).cast("long"), lambda n, x: n + F.octet_length(x["hits"])))).first()[0] or 0
    return chunks.join(F.broadcast(answers) if size <= ANSWERS else answers, "chunk", "left")


def covered(docs: DataFrame, problem: Problem) -> DataFrame:
    """doc_id, units, removed, spans, kept (bytes of the text that stays) of every row: each unit of a window that starts
    anywhere else too is gone.

    Windows around repeated anchors extend them to the whole length; those whose digest repeats are then held against each
    other by a second, independent digest, so that what is removed agrees in 128 bits.

    Null text: empty. Null id: smaller than all. Repeated rows count as occurrences of each other. Shorter texts than a
    window lose nothing. Empty table: empty result."""
    chunks = chunked(docs, problem)
    bits, kept, _ = anchor_bits(chunks, problem)

    def of_anchors(row: dict) -> Digests:
        return Digests.of(_upper(Chunk.read(row, problem).anchors(problem)[1], kept))

    def of_windows(row: dict) -> Digests:
        return Digests.of(_anchored(row, problem, bits, kept)[2])

    def extended(row: dict) -> tuple[Chunk, np.ndarray, Digests]:
        """Starts of the windows that repeat by their first digest, and their second ones."""
        chunk, starts, windows = _anchored(row, problem, bits, kept)
        own = Digests.of(windows)
        starts = starts[_hits(own, bits, row["window_answers"])[own.place]]
        return chunk, starts, Digests.of(window_hashes(mix(chunk.units), problem.length)[starts])

    marked = _meet(chunks, _exchange(chunks, of_anchors, bits, kept), "anchor_answers")
    marked = _meet(marked, _exchange(marked, of_windows, bits, 64), "window_answers")
    marked = _meet(marked, _exchange(marked, lambda row: extended(row)[2], bits, 64), "second_answers")

    def finish(batches):
        for batch in batches:
            for k in range(batch.num_rows):
                row = batch.slice(k, 1).to_pylist()[0]
                chunk, starts, own = extended(row)
                hit = starts[_hits(own, bits, row["second_answers"])[own.place]]
                step = np.zeros(chunk.bounds[-1] + 1, np.int32)
                np.add.at(step, hit, 1)
                np.add.at(step, hit + problem.length, -1)
                yield _finished(chunk, np.cumsum(step[:-1]) > 0, np.frombuffer(row["copy"], np.uint8), problem)

    return marked.mapInArrow(finish, "doc_id long, units long, removed long, spans long, kept binary")


def _finished(chunk: Chunk, gone: np.ndarray, copy: np.ndarray, problem: Problem) -> pa.RecordBatch:
    raw = chunk.data.tobytes()
    units, removed, spans, kept = [], [], [], []
    for k in range(len(chunk.ids)):
        a, b = int(chunk.bounds[k]), int(chunk.bounds[k + 1])
        whole = b - a >= problem.length and (copy[k] == 2 or copy[k] == 1 and not problem.earlier)
        own = np.ones(b - a, bool) if whole else gone[a:b]
        edges = np.flatnonzero(np.diff(own, prepend=False, append=False))
        units.append(b - a)
        removed.append(int(own.sum()))
        spans.append(len(edges) // 2)
        if problem.words:
            left = np.flatnonzero(~own) + a
            kept.append(b" ".join([raw[s:e] for s, e in zip(chunk.starts[left].tolist(), chunk.ends[left].tolist(), strict=True)]))
        else:
            text = raw[chunk.cuts[k] : chunk.cuts[k + 1]]
            ends = [0, *edges.tolist(), b - a]
            kept.append(b"".join(text[s:e] for s, e in zip(ends[::2], ends[1::2], strict=True)) if len(edges) else text)
    return pa.RecordBatch.from_arrays([pa.array(chunk.ids), pa.array(units, pa.int64()), pa.array(removed, pa.int64()), pa.array(spans, pa.int64()), pa.array(kept, pa.binary())], ["doc_id", "units", "removed", "spans", "kept"])
