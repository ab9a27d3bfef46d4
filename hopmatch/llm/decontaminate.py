"""Benchmark decontamination: size-partitioned MinHash containment search, verified by exact shingle containment."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import in_batches, lowered, materialise, mix, shingle_hashes, text_buffers, with_rows, word_hashes, words_of
from .near_dedup import SHINGLE, _sent, _sets_of, shingle_sets

#: Least share (per cent) of an item's shingles that a contaminated document contains.
PERCENT = 75
#: Minhashes of an item and of a window. Items of U/2..U shingles are sought in windows of 2U shingles, where a contained
#: item has a similarity of 0.176 or more: it is missed with a chance of (1 - 0.176)**64 = 4e-6 at most.
HASHES = 64
#: Items with fewer shingles are looked up shingle by shingle.
LEAST = 8
#: Bits of the map of item keys that is sent to the scan: 16 a key, and 2**MAP_BITS (64 MB) at most. With more keys than
#: that the map is fuller and lets more through to the join, which is exact in any case.
KEY_BITS, MAP_BITS = 16, 29

MULTIPLIERS = np.random.default_rng(7).integers(1, 1 << 63, HASHES, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def size_class(n: int) -> int:
    """Upper size of the partition that an item of n shingles belongs to: a power of two, or 0 below LEAST."""
    return 0 if n < LEAST else 1 << max(0, int(n - 1).bit_length())


def _key(value: np.ndarray, size: int, k: int) -> np.ndarray:
    return mix(value * np.uint64(2) + np.uint64((size << 8 | k) * 2 + 1))


def item_keys(column: pa.Array) -> list[tuple[int, int, list[int]]]:
    """Shingles, size class and search keys of each item."""
    sets, cuts = shingle_sets(column)
    out = []
    for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        size = size_class(b - a)
        own = sets[a:b]
        keys = _key(own, 0, 0) if not size else np.array([_key((own * m).min(keepdims=True), size, k)[0] for k, m in enumerate(MULTIPLIERS)])
        out.append((b - a, size, keys.view(np.int64).tolist()))
    return out


def _map_place(key: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    place = key >> np.uint64(64 - bits)
    return (place >> np.uint64(3)).astype(np.int64), np.uint8(1) << (place & np.uint64(7)).astype(np.uint8)


def _map_has(seen: np.ndarray, key: np.ndarray, bits: int) -> np.ndarray:
    at, bit = _map_place(key, bits)
    return seen[at] & bit > 0


@dataclass
class Windows:
    """Search keys of documents, by size class: minima over blocks of U shingles, joined pairwise to windows of 2U."""

    sizes: list[int]
    seen: np.ndarray  # packed bits, by the upper bits of a key
    bits: int

    def keys(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        data, bounds = text_buffers(column)
        data = lowered(data)
        starts, ends, rows = words_of(data, bounds)
        hashes, cuts = shingle_hashes(word_hashes(data, starts, ends), rows, SHINGLE)
        counts = np.diff(cuts)
        found = []

        def note(row: np.ndarray, key: np.ndarray) -> None:
            hit = np.flatnonzero(_map_has(self.seen, key, self.bits))
            found.append((row[hit], key[hit]))

        for size in self.sizes:
            if not size:
                note(np.repeat(np.arange(len(counts)), counts), _key(hashes, 0, 0))
                continue
            blocks = -(-counts // size)
            row = np.repeat(np.arange(len(counts)), blocks)
            if not len(row):
                continue
            within = np.arange(len(row)) - np.repeat(np.cumsum(blocks) - blocks, blocks)
            at = cuts[row] + within * size
            # a window is a block and the next one; the last block of a document with several has no window of its own
            begins = np.flatnonzero((within < blocks[row] - 1) | (blocks[row] == 1))
            after = np.minimum(begins + (blocks[row[begins]] > 1), len(row) - 1)
            for k, m in enumerate(MULTIPLIERS):
                least = np.minimum.reduceat(hashes * m, at)
                note(row[begins], _key(np.minimum(least[begins], least[after]), size, k))
        if not found:
            return np.zeros(0, np.int64), np.zeros(0, np.uint64)
        return np.concatenate([r for r, _ in found]), np.concatenate([k for _, k in found])


def _leaks(docs: DataFrame, items: DataFrame) -> DataFrame:
    """doc_id, item_id, shared, item_shingles, where both ids name one row each."""
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")

    def index(batches):
        for batch in batches:
            rows = [{"item_id": i, "item_shingles": n, "size": size, "keys": keys} for i, (n, size, keys) in zip(batch.column("item_id").to_pylist(), item_keys(batch.column("text")), strict=True) if n]
            yield pa.RecordBatch.from_pylist(rows, pa.schema([("item_id", pa.int64()), ("item_shingles", pa.int64()), ("size", pa.int32()), ("keys", pa.list_(pa.int64()))]))

    indexed = items.select(F.col("item_id").cast("long").alias("item_id"), "text").mapInArrow(index, "item_id long, item_shingles long, size int, keys array<long>")
    indexed = materialise(indexed, "items")
    sizes = sorted(r[0] for r in indexed.select("size").distinct().collect())
    n = indexed.select(F.coalesce(F.sum(F.size("keys")), F.lit(0))).first()[0]
    bits = min(MAP_BITS, max(23, int(KEY_BITS * n).bit_length()))
    seen = np.zeros(1 << (bits - 3), np.uint8)
    # the map has a fixed size; keys pass through the driver one partition at a time
    for r in indexed.select(F.col("keys")).toLocalIterator():
        at, bit = _map_place(np.array(r["keys"], np.int64).view(np.uint64), bits)
        np.bitwise_or.at(seen, at, bit)
    sent_map = docs.sparkSession.sparkContext.broadcast(pa.compress(seen.tobytes(), codec="zstd", asbytes=True))
    size_of_map = len(seen)

    def search(batches):
        windows = Windows(sizes, np.frombuffer(pa.decompress(sent_map.value, size_of_map, codec="zstd", asbytes=True), np.uint8), bits)
        for batch in in_batches(batches, 1 << 20):
            row, key = windows.keys(batch.column("text"))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(pa.array(row)), pa.array(key.view(np.int64))], ["doc_id", "key"])

    hits = slim.mapInArrow(search, "doc_id long, key long").distinct()
    keyed = indexed.select("item_id", F.explode("keys").alias("key"))
    pairs = materialise(hits.join(keyed, "key").select("doc_id", "item_id").distinct(), "leak-candidates")
    rows = pairs.count()
    sets = _sets_of(slim.withColumn("text", F.coalesce("text", F.lit(""))), pairs.select("doc_id").distinct(), rows)

    def shingles(batches):
        for batch in batches:
            own, cuts = shingle_sets(batch.column("text"))
            yield pa.RecordBatch.from_arrays([batch.column("item_id"), pa.ListArray.from_arrays(pa.array(cuts.astype(np.int32)), pa.array(own.view(np.int64)))], ["item_id", "own"])

    asked = items.select(F.col("item_id").cast("long").alias("item_id"), "text").mapInArrow(shingles, "item_id long, own array<long>")
    both = sets.join(_sent(pairs, rows), "doc_id").join(asked, "item_id")
    both = both.select("doc_id", "item_id", F.size(F.array_intersect("shingles", "own")).cast("long").alias("shared"), F.size("own").cast("long").alias("item_shingles"))
    return both.filter(f"100 * shared >= {PERCENT} * item_shingles and item_shingles > 0").distinct()


def _named(df: DataFrame, ident: str) -> DataFrame:
    return df.select(F.col("_row").alias(ident), "text")


def contaminated(docs: DataFrame, items: DataFrame) -> DataFrame:
    """doc_id, item_id, shared, item_shingles of every document that contains PERCENT or more of an item's shingles.

    Items are partitioned by size; long documents are searched in overlapping windows of the size class, so that a short
    item is never diluted. Candidates are verified on the documents' full shingle sets. Null or empty texts, and items
    without words, are in no pair; repeated rows give one pair; either table empty: no pairs. Every row is judged by itself:
    one whose id is null gives pairs with a null, and rows of one id with different texts give the pairs of each."""
    (own, many_docs), (asked, many_items) = with_rows(docs.select("doc_id", "text"), "doc_id"), with_rows(items.select("item_id", "text"), "item_id")
    found = _leaks(_named(own, "doc_id"), _named(asked, "item_id"))
    for rows, numbered, ident in ((own, many_docs, "doc_id"), (asked, many_items, "item_id")):
        if numbered:
            back = rows.select(F.col("_row").alias("named"), F.col(ident).cast("long").alias("own_id"))
            found = found.join(back, F.col(ident) == F.col("named")).withColumn(ident, F.col("own_id")).drop("named", "own_id")
    return found.distinct() if many_docs or many_items else found


def drop_contaminated(docs: DataFrame, items: DataFrame) -> DataFrame:
    """``docs`` without the rows that contain an item. Null and repeated ids are judged row by row, on either side."""
    (own, _), (asked, _) = with_rows(docs, "doc_id"), with_rows(items.select("item_id", "text"), "item_id")
    leaked = _leaks(_named(own, "doc_id"), _named(asked, "item_id")).select(F.col("doc_id").alias("_row")).distinct()
    leaked = materialise(leaked, "leaked")
    return own.join(_sent(leaked, leaked.count()), "_row", "left_anti").select(*docs.columns)
