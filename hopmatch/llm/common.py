"""Shared helpers: the folder all executors see, written intermediate tables, and word hashing over Arrow text buffers."""

from __future__ import annotations

import ctypes
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Fixed value: a word is a longest run of characters other than these ASCII white-space bytes.
WORD = r"[^\x20\x09-\x0D]+"


_written: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: ``spark.checkpoint.dir`` of the session. Only a local master may do without
    (in tests): it gets a new temporary folder, which executors of a cluster would not see."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not where:
        if spark.sparkContext.master.split("[")[0] != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        where = getattr(shared_dir, "own", None) or "file://" + tempfile.mkdtemp(prefix="hopmatch-")
        shared_dir.own = where
    return where.rstrip("/")


def materialise(df: DataFrame, name: str, compression: str = "snappy") -> DataFrame:
    """Cut the lineage: write ``df`` as a Parquet table in the shared folder and read it back. A lost executor then costs a
    reread, not a recomputation."""
    path = f"{shared_dir(df.sparkSession)}/hopmatch/{name}-{uuid.uuid4().hex}"
    df.write.option("compression", compression).parquet(path)
    _written.append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def written() -> int:
    """Intermediate tables that stand, for ``discard``."""
    return len(_written)


def discard(spark: SparkSession, since: int, until: int | None = None) -> None:
    """Delete the intermediate tables written after the first ``since`` (and before ``until``). For callers that have written
    their own result: frames that rest on a deleted table can't be read any more."""
    for path in _written[since:until]:
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    del _written[since:until]


#: Rows of an Arrow batch: a batch of whole texts is held by the JVM, the worker and the buffers between them.
BATCH_ROWS = 1000


def small_batches(spark: SparkSession) -> None:
    """Lower the session's Arrow batches to BATCH_ROWS, where it has more."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if not 0 < int(spark.conf.get(key)) <= BATCH_ROWS:
        spark.conf.set(key, str(BATCH_ROWS))


try:
    _trim = ctypes.CDLL(None).malloc_trim
except (OSError, AttributeError):
    _trim = None


def tidy() -> None:
    """Give freed memory back to the system: a worker is kept for later tasks of other kinds."""
    pa.default_memory_pool().release_unused()
    if _trim is not None:
        _trim(0)


def carried(names: tuple[str, ...], taken: tuple[str, ...]) -> dict[str, str]:
    """Result names of carried columns: one that a result column has already gets ``_own`` at its end, as often as needed."""
    out: dict[str, str] = {}
    for name in names:
        new = name
        while new in taken or new in out.values():
            new += "_own"
        out[name] = new
    return out


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def with_rows(df: DataFrame, ident: str) -> tuple[DataFrame, bool]:
    """``df`` with a column ``_row`` that names each row, and whether rows had to be numbered. An id that is in every row and
    never repeated is that name; otherwise the rows are numbered, and written so that the numbers stay."""
    own = df.withColumn("_row", F.col(ident).cast("long"))
    # one row an id, so that a frequent id is pre-aggregated
    ids = own.groupBy("_row").agg(F.count("*").alias("n"))
    if ids.filter("n > 1 or _row is null").isEmpty():
        return own, False
    return materialise(df.withColumn("_row", F.monotonically_increasing_id()), "rows"), True


def word_count(text: Column) -> Column:
    """Words of a text, as a native expression: word starts are counted, so nothing is split."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def text_buffers(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes and row bounds (n + 1 offsets, from 0) of an Arrow string or binary column; null counts as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("" if pa.types.is_string(column.type) or pa.types.is_large_string(column.type) else b"")
    wide = pa.types.is_large_string(column.type) or pa.types.is_large_binary(column.type)
    if not len(column):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offsets, data = column.buffers()
    bounds = np.frombuffer(offsets, np.int64 if wide else np.int32)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[bounds[0] : bounds[-1]], bounds - bounds[0]


def mix(x: np.ndarray) -> np.ndarray:
    """Bijective 64-bit finaliser."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


#: Places in a word whose byte values are looked up; later places are computed.
PLACES = 64
PLACED = mix(np.arange(1, PLACES * 256 + 1, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))
#: Bytes that are hashed at once: a very long text costs no more memory beside it than this many do.
STRIDE = 1 << 20


def joined(left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Hash of two neighbouring spans from theirs. Not linear, so that no family of texts collides by construction."""
    return mix(left * np.uint64(0xD6E8FEB86659FD93) + right)


def window_hashes(units: np.ndarray, width: int) -> np.ndarray:
    """Hash of units[i : i + width] for each i that has so many; spans of 1, 2, 4, ... units are joined pairwise."""
    n = len(units) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    out, done, power, size = None, 0, units, 1
    while True:
        if width & size:
            piece = power[done : done + n]
            out = piece if out is None else joined(out, piece)
            done += size
        if 2 * size > width:
            return out
        power = joined(power[:-size], power[size:])
        size *= 2


def words_of(data: np.ndarray, bounds: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Start and end byte of every word, and the word bounds of the rows (n + 1)."""
    inside = np.zeros(len(data) + 2, bool)
    inside[1:-1] = (data != 32) & ((data < 9) | (data > 13))
    edge = np.zeros(len(data) + 1, bool)
    edge[bounds] = True
    starts = np.flatnonzero(inside[1:] & (~inside[:-1] | edge))
    ends = np.flatnonzero(inside[:-1] & (~inside[1:] | edge))
    return starts, ends, np.searchsorted(starts, bounds)


def lowered(data: np.ndarray) -> np.ndarray:
    """A-Z as a-z; other bytes stay."""
    return data + np.where((data >= 65) & (data <= 90), np.uint8(32), np.uint8(0))


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """Of each word the sum of a random value for each pair of place and byte, in strides of whole words."""
    out = np.zeros(len(starts), np.uint64)
    at = 0
    while at < len(starts):
        end = max(at + 1, int(np.searchsorted(ends, starts[at] + STRIDE, side="right")))
        own, lengths = starts[at:end], ends[at:end] - starts[at:end]
        first = np.cumsum(lengths) - lengths
        place = np.arange(int(lengths.sum())) - np.repeat(first, lengths)
        byte = data[place + np.repeat(own, lengths)]
        value = PLACED[(np.minimum(place, PLACES - 1) << 8) + byte]
        late = np.flatnonzero(place >= PLACES)
        value[late] = mix(((place[late].astype(np.uint64) << np.uint64(8)) + byte[late] + np.uint64(1)) * np.uint64(0x9E3779B97F4A7C15))
        out[at:end] = np.add.reduceat(value, first)
        at = end
    return mix(out)


def shingle_hashes(words: np.ndarray, bounds: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all runs of ``size`` words within a row (a shorter row: its whole sequence as one; an empty row: none) and
    their bounds by row (n + 1)."""
    counts = np.diff(bounds)
    each = np.where(counts >= size, counts - size + 1, np.minimum(counts, 1))
    out = np.zeros(len(counts) + 1, np.int64)
    np.cumsum(each, out=out[1:])
    hashes = np.zeros(out[-1], np.uint64)
    full = np.repeat(counts >= size, each)
    at = np.arange(out[-1]) - np.repeat(out[:-1], each) + np.repeat(bounds[:-1], each)
    hashes[full] = window_hashes(words, size)[at[full]]
    for few in range(1, size):
        rows = np.flatnonzero(counts == few)
        if len(rows):
            hashes[out[rows]] = window_hashes(words, few)[bounds[rows]]
    return hashes, out


def in_batches(batches, most: int = 8 << 20, column: str = "text"):
    """Arrow batches cut so that each holds about ``most`` bytes of text, whatever the length of the rows."""
    held = 0
    for batch in batches:
        if not batch.num_rows:
            continue
        _, bounds = text_buffers(batch.column(column))
        cut = 0
        while cut < batch.num_rows:
            end = max(cut + 1, int(np.searchsorted(bounds, bounds[cut] + most, side="right")) - 1)
            yield batch.slice(cut, end - cut)
            held += int(bounds[end] - bounds[cut])
            cut = end
        if held > 32 << 20:
            tidy()
            held = 0
    tidy()
