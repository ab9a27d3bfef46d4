"""Near duplicates by MinHash with tensored banding, confirmed on full shingle sets."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import in_batches, lowered, materialise, mix, shingle_hashes, text_buffers, with_rows, word_hashes, words_of
from .components import connected_components

#: Words of a shingle; least similarity in per cent.
SHINGLE, PERCENT = 5, 75
#: Tensored banding: two collections of HALF keys of ROWS minhashes each. A table key pairs one key of either, so
#: 2 * HALF * ROWS = 102 minhashes serve HALF**2 = 289 tables of 2 * ROWS = 6 (apart, these would take 1734). A pair at
#: similarity 0.75 is missed with a chance of 2 * (1 - 0.75**3)**17 = 2e-4, one at 0.8 with 6e-6.
HALF, ROWS = 17, 3
#: Keys of both collections that a true pair shares at least (14 of 34 are expected at 0.75; fewer than 4: 3e-5).
AGREE = 4
#: Ids or pairs (16 bytes each) up to which a table is sent to every task; beyond, it is joined by a shuffle.
BROADCAST_ROWS = 500_000
#: Words of a parity map: bit h of it is the parity of the shingles whose digest ends in h, 64 * PARITY bits in all.
PARITY = 16
#: Rows of an open bucket from which it is split by keys of DEEP_ROWS minhashes in DEEP tables: two texts at similarity
#: 0.6 meet there 0.5 times (13 times in the first tables), a pair at 0.75 is missed with a chance of 8e-4.
CROWD, DEEP, DEEP_ROWS = 4096, 220, 12

_random = np.random.default_rng(20240229)
MULTIPLIERS = _random.integers(1, 1 << 63, 2 * HALF * ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
DEEP_MULTIPLIERS = _random.integers(1, 1 << 63, DEEP * DEEP_ROWS, dtype=np.uint64) * np.uint64(2) + np.uint64(1)


def shingle_sets(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Distinct shingle hashes of each row, ascending, and their bounds."""
    data, bounds = text_buffers(column)
    data = lowered(data)
    starts, ends, rows = words_of(data, bounds)
    hashes, cuts = shingle_hashes(word_hashes(data, starts, ends), rows, SHINGLE)
    row = np.repeat(np.arange(len(bounds) - 1), np.diff(cuts))
    order = np.lexsort((hashes, row))
    hashes, row = hashes[order], row[order]
    once = np.ones(len(hashes), bool)
    once[1:] = (hashes[1:] != hashes[:-1]) | (row[1:] != row[:-1])
    return hashes[once], np.concatenate([[0], np.cumsum(np.bincount(row[once], minlength=len(bounds) - 1))])


def parity_maps(sets: np.ndarray, cuts: np.ndarray, most: int = 1024) -> np.ndarray:
    """Of each row the parity map of its set. Where the maps of two sets differ, the sets do: the number of differing bits
    is at most the size of the symmetric difference."""
    bits, out = 64 * PARITY, []
    for a in range(0, max(1, len(cuts) - 1), most):
        b = min(a + most, len(cuts) - 1)
        row = np.repeat(np.arange(b - a), np.diff(cuts[a : b + 1]))
        place = row * bits + (sets[cuts[a] : cuts[b]] & np.uint64(bits - 1)).astype(np.int64)
        odd = np.bincount(place, minlength=(b - a) * bits).astype(np.uint8) & 1
        out.append(np.packbits(odd.reshape(b - a, bits), axis=1).view(np.int64))
    return np.concatenate(out)


SIGNED = "doc_id long, n long, f1 long, f2 long, a array<long>, b array<long>, m array<long>"


def signatures(docs: DataFrame) -> DataFrame:
    """Of every row: size and fingerprint (128 bits) of its shingle set and its keys in both collections."""

    def sign(batches):
        for batch in in_batches(batches, 1 << 20):
            sets, cuts = shingle_sets(batch.column("text"))
            sizes = np.diff(cuts)
            full = np.flatnonzero(sizes)
            at = cuts[:-1][full]
            n = len(sizes)
            f1, f2 = np.zeros(n, np.uint64), np.zeros(n, np.uint64)
            keys = np.zeros((n, 2 * HALF), np.uint64)
            if len(full):
                f1[full], f2[full] = np.add.reduceat(mix(sets ^ np.uint64(0x51ED27)), at), np.add.reduceat(mix(sets * np.uint64(3)), at)
                for k in range(2 * HALF):
                    key = np.full(len(full), k + 1, np.uint64)
                    for m in MULTIPLIERS[k * ROWS : (k + 1) * ROWS]:
                        key = mix(key * np.uint64(31) + np.minimum.reduceat(sets * m, at))
                    keys[full, k] = key
            keys = keys.view(np.int64)
            ends = pa.array(np.arange(n + 1, dtype=np.int32) * HALF)
            halves = [pa.ListArray.from_arrays(ends, pa.array(np.ascontiguousarray(x).reshape(-1))) for x in (keys[:, :HALF], keys[:, HALF:])]
            maps = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * PARITY), pa.array(parity_maps(sets, cuts).reshape(-1)))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sizes), pa.array(f1.view(np.int64)), pa.array(f2.view(np.int64)), *halves, maps], ["doc_id", "n", "f1", "f2", "a", "b", "m"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(sign, SIGNED)


def _sent(df: DataFrame, rows: int) -> DataFrame:
    return F.broadcast(df) if rows <= BROADCAST_ROWS else df


def _sets_of(docs: DataFrame, ids: DataFrame, rows: int) -> DataFrame:
    """doc_id and shingle set of the wanted rows; one row for each id."""

    def sets(batches):
        for batch in in_batches(batches, 1 << 20):
            hashes, cuts = shingle_sets(batch.column("text"))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.ListArray.from_arrays(pa.array(cuts.astype(np.int32)), pa.array(hashes.view(np.int64)))], ["doc_id", "shingles"])

    wanted = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(_sent(ids, rows), "doc_id", "left_semi")
    return wanted.mapInArrow(sets, "doc_id long, shingles array<long>")


def _confirmed(docs: DataFrame, pairs: DataFrame) -> DataFrame:
    """Those of the candidate pairs (u, v) whose full sets are similar enough. The sets of u go to where v's set is, once
    for each pair."""
    rows = pairs.count()
    left = _sets_of(docs, pairs.select(F.col("u").alias("doc_id")).distinct(), rows).join(_sent(pairs, rows), F.col("doc_id") == F.col("u")).select("u", "v", "shingles")
    right = _sets_of(docs, pairs.select(F.col("v").alias("doc_id")).distinct(), rows).select(F.col("doc_id").alias("w"), F.col("shingles").alias("others"))
    both = left.join(right.hint("merge"), F.col("v") == F.col("w"))
    same = F.size(F.array_intersect("shingles", "others"))
    union = F.size("shingles") + F.size("others") - same
    return both.filter(100 * same.cast("long") >= PERCENT * union.cast("long")).select("u", "v").distinct()


#: Key bytes in a word (seven, so that sums stay positive); fixed values: the low seven bits and the top bit of each.
LANES = 7
LOW7, TOP = 0x007F7F7F7F7F7F7F, 0x0080808080808080


def _sketched(signed: DataFrame) -> DataFrame:
    """doc_id, n, a byte of each key, LANES in a word, and the parity map."""
    keys = F.concat("a", "b")
    words = []
    for at in range(0, 2 * HALF, LANES):
        word = F.lit(0).cast("long")
        for k in range(at, min(at + LANES, 2 * HALF)):
            word = word.bitwiseOR(F.shiftleft(F.get(keys, F.lit(k)).bitwiseAND(F.lit(255).cast("long")), 8 * (k - at)))
        words.append(word)
    return signed.select("doc_id", "n", *[w.alias(f"s{k}") for k, w in enumerate(words)], *[F.get("m", F.lit(k)).alias(f"m{k}") for k in range(PARITY)])


SKETCH = [f"s{k}" for k in range(-(-2 * HALF // LANES))]


def _agree(one: str, two: str) -> Column:
    """Keys whose bytes are equal: zero bytes of the exclusive or, counted without a loop. The padding of the last word is
    always equal and taken off."""
    total = F.lit(2 * HALF - LANES * len(SKETCH))
    for s in SKETCH:
        x = F.col(f"{one}.{s}").bitwiseXOR(F.col(f"{two}.{s}"))
        low = F.lit(LOW7).cast("long")
        some = (x.bitwiseAND(low) + low).bitwiseOR(x).bitwiseOR(low)
        total = total + F.bit_count(F.bitwise_not(some).bitwiseAND(F.lit(TOP).cast("long")))
    return total


def _alike(one: str, two: str) -> Column:
    """Sizes that allow the similarity, enough equal keys, and parity maps that differ in no more bits than the symmetric
    difference of similar sets may have: 25 of 175 parts of both sizes. The last bound loses no pair."""
    n, m = F.col(f"{one}.n"), F.col(f"{two}.n")
    apart = sum((F.bit_count(F.col(f"{one}.m{k}").bitwiseXOR(F.col(f"{two}.m{k}"))) for k in range(PARITY)), F.lit(0))
    return (100 * F.least(n, m) >= PERCENT * F.greatest(n, m)) & (_agree(one, two) >= AGREE) & ((100 + PERCENT) * apart <= (100 - PERCENT) * (n + m))


def _likely(pairs: DataFrame, sketches: DataFrame) -> DataFrame:
    both = pairs.alias("p").join(sketches.alias("x"), F.col("p.u") == F.col("x.doc_id")).join(sketches.alias("y"), F.col("p.v") == F.col("y.doc_id"))
    return both.filter(_alike("x", "y")).select("p.u", "p.v")


def _repeated(rows: DataFrame, key: str, ident: str) -> DataFrame:
    """Rows of keys with at least two different ids; sums are pre-aggregated, so a frequent key is never gathered."""
    keys = rows.groupBy(key).agg(F.min(ident).alias("lo"), F.max(ident).alias("hi")).filter("lo <> hi").select(key)
    return rows.join(keys, key)


def _ordered(rows: DataFrame) -> DataFrame:
    return rows.select(F.least("doc_id", "head").alias("u"), F.greatest("doc_id", "head").alias("v")).distinct()


def _deep_keys(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """doc_id and key of the wanted rows in every deep table."""

    def deep(batches):
        for batch in in_batches(batches, 1 << 18):
            sets, cuts = shingle_sets(batch.column("text"))
            at = cuts[:-1]
            keys = np.empty((DEEP, len(at)), np.uint64)
            for t in range(DEEP):
                key = np.full(len(at), t + 1, np.uint64)
                for m in DEEP_MULTIPLIERS[t * DEEP_ROWS : (t + 1) * DEEP_ROWS]:
                    key = mix(key * np.uint64(31) + np.minimum.reduceat(sets * m, at))
                keys[t] = key
            for a in range(0, DEEP, 20):
                part = keys[a : a + 20].reshape(-1).view(np.int64)
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").take(pa.array(np.tile(np.arange(len(at)), len(part) // len(at)))), pa.array(part)], ["doc_id", "key"])

    wanted = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(ids, "doc_id", "left_semi").dropDuplicates(["doc_id"])
    return wanted.mapInArrow(deep, "doc_id long, key long")


def _split(docs: DataFrame, open_: DataFrame, crowd: int) -> DataFrame:
    """``open_`` with its crowded buckets replaced by deep ones (table -1) of the documents in them."""
    crowded = materialise(open_.groupBy("key").agg(F.count("*").alias("n")).filter(F.col("n") > crowd).select("key"), "crowded")
    n = crowded.count()
    if not n:
        return open_
    inside = materialise(open_.join(_sent(crowded, n), "key", "left_semi").groupBy("doc_id").agg(F.first("component").alias("component")), "crowd")
    deep = _deep_keys(docs, inside.select("doc_id")).join(inside, "doc_id").select("key", "doc_id", F.lit(-1).alias("table"), "component")
    return materialise(open_.join(_sent(crowded, n), "key", "left_anti").unionByName(_repeated(deep, "key", "component")), "split-buckets")


def near_duplicates(docs: DataFrame, crowd: int = CROWD) -> DataFrame:
    """Components of near duplicates among ``docs`` (doc_id, text): doc_id, n_shingles, component_id, kept.

    Steps: (1) rows of equal shingle sets collapse to their least id; (2) only representatives that share a key of either
    collection with another form table keys; (3) in each table bucket every member is a candidate against one of them (the
    first in one random order), which links most groups with one pair a member; (4) of buckets that still hold several
    components, crowded ones (more than ``crowd`` rows) are split by longer keys; (5) what is still open gives the pairs across
    components that size, keys and parity maps allow; (6) candidates are confirmed on their full sets; components come from
    confirmed links alone.

    Null or empty texts and texts without words: empty set, linked with nothing. Fewer than five words: the whole sequence
    is the set. Repeated rows share a component. Empty table: empty result. A row with a null id is compared with nothing:
    it has a null component and is kept."""
    signed = materialise(signatures(docs), "signatures")
    full = signed.filter("n > 0 and doc_id is not null")
    classes = materialise(full.groupBy("f1", "f2", "n").agg(F.min("doc_id").alias("class")), "set-classes")
    reps = materialise(full.join(classes.select(F.col("class").alias("doc_id"), "f1", "f2", "n"), ["doc_id", "f1", "f2", "n"], "left_semi").dropDuplicates(["doc_id"]).select("doc_id", "n", "a", "b", "m"), "representatives")
    shared = [_repeated(reps.select("doc_id", F.explode(x).alias("key")), "key", "doc_id").select("doc_id").distinct() for x in ("a", "b")]
    some = reps.join(shared[0], "doc_id", "left_semi").join(shared[1], "doc_id", "left_semi")
    tables = some.select("doc_id", F.posexplode("a").alias("i", "x"), "b").select("doc_id", "i", "x", F.posexplode("b").alias("j", "y")).select("doc_id", F.xxhash64("x", "y").alias("key"), (F.col("i") * HALF + F.col("j")).alias("table"))
    first = F.struct(F.xxhash64("doc_id", F.lit(5)).alias("order"), "doc_id")
    heads = tables.groupBy("key").agg(F.min(first).alias("lo"), F.max(first).alias("hi")).filter("lo <> hi").select("key", F.col("lo.doc_id").alias("head"))
    buckets = materialise(tables.join(heads, "key"), "buckets")
    sketches = materialise(_sketched(reps), "sketches")
    seen = materialise(_likely(_ordered(buckets.filter("doc_id <> head")), sketches), "star-pairs")
    links = materialise(_confirmed(docs, seen), "star-links")
    known = materialise(connected_components(links), "star-components").withColumnRenamed("id", "doc_id")
    placed = buckets.select("key", "doc_id", "table").join(known, "doc_id", "left").select("key", "doc_id", "table", F.coalesce("component", "doc_id").alias("component"))
    open_ = _split(docs, materialise(_repeated(placed, "key", "component"), "open-buckets"), crowd)
    short = [F.transform(x, lambda k: k.bitwiseAND(F.lit(0x7FFFFFFF).cast("long")).cast("int")).alias(x) for x in ("a", "b")]
    rest = open_.join(sketches, "doc_id").join(reps.select("doc_id", *short), "doc_id")
    # a pair shares many buckets: it is formed in that of its first equal key of either collection alone. Both sides have the
    # same columns, so that one shuffle serves both
    first = [F.array_position(F.zip_with(f"p.{x}", f"q.{x}", lambda k, m: k == m), True) - 1 for x in ("a", "b")]
    near = (F.col("p.key") == F.col("q.key")) & (F.col("p.table") == F.col("q.table")) & (F.col("p.component") < F.col("q.component")) & _alike("p", "q") & ((F.col("p.table") < 0) | (first[0] * HALF + first[1] == F.col("p.table")))
    pairs = rest.alias("p").join(rest.alias("q"), near).select(F.least("p.doc_id", "q.doc_id").alias("u"), F.greatest("p.doc_id", "q.doc_id").alias("v")).distinct()
    more = _confirmed(docs, materialise(pairs.join(seen, ["u", "v"], "left_anti"), "cross-pairs"))
    final = connected_components(links.unionByName(more)).select(F.col("id").alias("class"), "component")
    of = signed.select("doc_id", "n", "f1", "f2").join(classes, ["f1", "f2", "n"], "left").join(final, "class", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component", "class", "doc_id"))
    return of.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id"), (F.coalesce(F.col("doc_id") == component, F.lit(True))).alias("kept"))


def keep_one_of_each(docs: DataFrame) -> DataFrame:
    """``docs`` without the rows that are near duplicates of an earlier id; the first row of each group stays. Rows with
    equal ids are judged by their own texts, and so are rows with a null id, which come last in their group."""
    own, numbered = with_rows(docs, "doc_id")
    result = materialise(near_duplicates(own.select(F.col("_row").alias("doc_id"), "text")), "components").withColumnRenamed("doc_id", "_row")
    if numbered:
        place = F.struct(F.col("doc_id").isNull(), F.col("doc_id").cast("long"), F.col("_row"))
        firsts = result.join(own.select("_row", "doc_id"), "_row").groupBy("component_id").agg(F.min_by("_row", place).alias("_row"))
        gone = materialise(result.join(firsts, "_row", "left_anti").select("_row"), "later-rows")
    else:
        gone = result.filter(~F.col("kept")).select("_row").distinct()
    return own.join(_sent(gone, gone.count()), "_row", "left_anti").select(*docs.columns)
