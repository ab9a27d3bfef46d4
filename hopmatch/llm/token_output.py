"""Token ids in fixed-width bit-packed blocks: written in document order, read back by vectorised unpacking."""

from __future__ import annotations

import json
import struct
import zlib
from pathlib import Path

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import in_batches, materialise

#: Fixed values of the block format: magic, version, bits of an id, documents, ids.
MAGIC, HEADER = b"HMTB", struct.Struct("<4sBBxxIQ")
#: Ids after which a block is closed (a longer document makes a block of its own).
BLOCK_IDS = 1 << 20


def bits_for(vocabulary: int) -> int:
    """Fewest bits that hold the ids 0 .. vocabulary - 1."""
    return max(1, (vocabulary - 1).bit_length())


def pack(ids: np.ndarray, width: int) -> bytes:
    """``width`` bits an id, least significant bit first, into whole bytes."""
    if width in (8, 16, 32):
        return ids.astype(f"<u{width // 8}").tobytes()
    bits = np.unpackbits(np.ascontiguousarray(ids.astype("<u4")).view(np.uint8).reshape(-1, 4), axis=1, count=width, bitorder="little")
    return np.packbits(bits.reshape(-1), bitorder="little").tobytes()


def unpack(data: bytes | memoryview, width: int, start: int, count: int) -> np.ndarray:
    """Ids start .. start + count - 1 of a packed run, without reading what stands before them."""
    if width in (8, 16, 32):
        return np.frombuffer(data, f"<u{width // 8}", count, start * width // 8).astype(np.uint32)
    first = start * width
    raw = np.frombuffer(data, np.uint8, (first + count * width + 7) // 8 - first // 8, first // 8)
    bits = np.unpackbits(raw, bitorder="little")[first % 8 : first % 8 + count * width].reshape(count, width)
    wide = np.zeros((count, 32), np.uint8)
    wide[:, :width] = bits
    return np.packbits(wide, axis=1, bitorder="little").view("<u4").reshape(-1)


def encode_block(doc_ids: np.ndarray, ends: np.ndarray, ids: np.ndarray, width: int) -> bytes:
    """One block: header, document ids (int64), id offsets of the documents' ends (uint64), packed ids."""
    return HEADER.pack(MAGIC, 1, width, len(doc_ids), len(ids)) + doc_ids.astype("<i8").tobytes() + ends.astype("<u8").tobytes() + pack(ids, width)


class Block:
    """Random access to the documents of an encoded block."""

    def __init__(self, image: bytes):
        magic, version, self.width, n, self.total = HEADER.unpack_from(image)
        if magic != MAGIC or version != 1:
            raise ValueError("not a token block")
        self.doc_ids = np.frombuffer(image, "<i8", n, HEADER.size)
        self.bounds = np.concatenate([[0], np.frombuffer(image, "<u8", n, HEADER.size + 8 * n).astype(np.int64)])
        self.packed = memoryview(image)[HEADER.size + 16 * n :]

    def __len__(self) -> int:
        return len(self.doc_ids)

    def document(self, k: int) -> np.ndarray:
        return unpack(self.packed, self.width, int(self.bounds[k]), int(self.bounds[k + 1] - self.bounds[k]))

    def all(self) -> np.ndarray:
        return unpack(self.packed, self.width, 0, self.total)


#: Punctuation that, after a letter at the end of a piece, is a pre-token of its own.
TAIL = ".,;:!?%&*$#"
#: Letters below this have no combining marks, are in composed form and are lower-cased one by one.
PLAIN = "\u0250"


def _byte_letters() -> dict[int, str]:
    """The public byte-level alphabet: printable Latin-1 bytes stand for themselves, the others for 256 and up, in order."""
    own = [*range(33, 127), *range(161, 173), *range(174, 256)]
    others = [b for b in range(256) if b not in set(own)]
    return {b: chr(b) for b in own} | {b: chr(256 + k) for k, b in enumerate(others)}


#: Fixed value: the rules of the tokenizer file for which piecewise encoding is right.
PIECEWISE = {
    "normalizer": {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": "\\s+"}, "content": " "}, {"type": "Lowercase"}]},
    "pre_tokenizer": {
        "type": "Sequence",
        "pretokenizers": [
            {"type": "Split", "pattern": {"Regex": "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"}, "behavior": "Removed", "invert": True},
            {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
        ],
    },
    "post_processor": None,
    "truncation": None,
    "padding": None,
}


def piecewise(rules: str) -> bool:
    """Whether a tokenizer file (its JSON text) has the rules under which a text's ids are those of its pieces: white space
    dropped and never joined over, letters lower-cased and byte-coded, and nothing that depends on chance."""
    rules = json.loads(rules)
    model = rules.get("model", {})
    spaced = [t for t in rules.get("added_tokens", []) if any(c.isspace() for c in t["content"]) or t.get("lstrip") or t.get("rstrip") or t.get("single_word")]
    return all(rules.get(k) == v for k, v in PIECEWISE.items()) and model.get("type") == "BPE" and not model.get("dropout") and not spaced


class _Whole:
    """Ids of whole texts, for tokenizers with other rules."""

    def __init__(self, tokenizer):
        self.tokenizer = tokenizer
        tokenizer.no_truncation()
        tokenizer.no_padding()

    def text(self, text: str) -> bytes:
        return np.array(self.tokenizer.encode(text, add_special_tokens=False).ids, "<u4").tobytes()


class _Memo(dict):
    """Ids of white-space-free pieces as little-endian uint32 bytes; emptied when it holds ``most`` pieces.

    Only for tokenizer files with the rules PIECEWISE. Such a tokenizer drops white space and never joins over it, so a text's ids are its pieces' ids in order. A run of plain
    letters is one pre-token, and goes to the tokenizer's BPE model at once; everything else goes through the whole
    tokenizer. (Tested against whole-text encoding.)"""

    def __init__(self, tokenizer, most: int = 600_000):
        self.tokenizer, self.model, self.most = tokenizer, tokenizer.model, most
        self.cores: dict[str, bytes] = {}
        self.letters = _byte_letters()
        self[""] = b""

    def _whole(self, piece: str) -> bytes:
        return np.array(self.tokenizer.encode(piece, add_special_tokens=False).ids, "<u4").tobytes()

    def _letters(self, core: str) -> bytes:
        low = core.lower()
        ids = self.cores.get(low)
        if ids is None:
            if len(self.cores) >= self.most:
                self.cores.clear()
            mapped = low if low.isascii() else low.encode().decode("latin-1").translate(self.letters)
            ids = self.cores[low] = np.array([t.id for t in self.model.tokenize(mapped)], "<u4").tobytes()
        return ids

    def text(self, text: str) -> bytes:
        for gap in "\t\n\v\f\r":
            if gap in text:
                text = text.replace(gap, " ")
        return b"".join(map(self.__getitem__, text.split(" ")))

    def __missing__(self, piece: str) -> bytes:
        if len(self) >= self.most:
            self.clear()
            self[""] = b""
        core = piece.rstrip(TAIL)
        if core.isalpha() and max(core) < PLAIN and core.lower().isalpha():
            tail = piece[len(core) :]
            out = self._letters(core) + (self[tail] if tail else b"")
        else:
            out = self._whole(piece)
        self[piece] = out
        return out


_tokenizers: dict[str, tuple[_Memo | _Whole, int]] = {}


def encoder(path: str) -> tuple[_Memo | _Whole, int]:
    """The encoder for a tokenizer file, and its number of ids."""
    if path not in _tokenizers:
        from tokenizers import Tokenizer

        tokenizer = Tokenizer.from_file(path)
        own = _Memo(tokenizer) if piecewise(Path(path).read_text(encoding="utf-8")) else _Whole(tokenizer)
        _tokenizers[path] = own, tokenizer.get_vocab_size(with_added_tokens=True)
    return _tokenizers[path]


def encode_text(text: str, memo: _Memo | _Whole) -> bytes:
    """Ids of a whole text, as little-endian uint32 bytes."""
    return memo.text(text)


BLOCKS = "part int, block int, start_in_part long, n_tokens long, lo long, hi long, image binary"


def write_blocks(docs: DataFrame, path: str, ident: str = "doc_id", text: str = "text", end_id: int = 2) -> DataFrame:
    """Encode every text with the tokenizer at ``path``, append ``end_id``, and write bit-packed blocks in ascending id
    order. Returns the written table (part, block, start_in_part, n_tokens, lo, hi, image): parts ascend by id, blocks within
    them, and lo and hi are a block's least and greatest id.

    Null text: empty, so just ``end_id``. Null id: sorts first and is stored as the smallest 64-bit integer. Repeated rows
    are kept. A very long text makes a block of its own. Empty table: no blocks."""
    slim = docs.select(F.coalesce(F.col(ident).cast("long"), F.lit(-(1 << 63))).alias("doc_id"), F.col(text).alias("text"))
    ordered = slim.repartitionByRange("doc_id").sortWithinPartitions("doc_id")

    def encode(batches):
        memo, vocabulary = encoder(path)
        width, end = bits_for(max(vocabulary, end_id + 1)), np.array([end_id], "<u4").tobytes()
        part, block, start = TaskContext.get().partitionId(), 0, 0
        owners, lengths, pieces, held = [], [], [], 0

        def close():
            nonlocal block, start, owners, lengths, pieces, held
            ids = np.frombuffer(b"".join(pieces), "<u4")
            image = encode_block(np.array(owners, np.int64), np.cumsum(lengths), ids, width)
            row = pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([block], pa.int32()), pa.array([start], pa.int64()), pa.array([len(ids)], pa.int64()), pa.array([owners[0]], pa.int64()), pa.array([owners[-1]], pa.int64()), pa.array([image], pa.binary())], ["part", "block", "start_in_part", "n_tokens", "lo", "hi", "image"])
            block, start = block + 1, start + len(ids)
            owners, lengths, pieces, held = [], [], [], 0
            return row

        for batch in in_batches(batches):
            for doc, content in zip(batch.column("doc_id").to_pylist(), batch.column("text").to_pylist(), strict=True):
                ids = encode_text(content or "", memo) + end
                if held and held + len(ids) // 4 > BLOCK_IDS:
                    yield close()
                owners.append(doc)
                lengths.append(len(ids) // 4)
                pieces.append(ids)
                held += len(ids) // 4
        if owners:
            yield close()

    return materialise(ordered.mapInArrow(encode, BLOCKS), "token-blocks", "zstd")


def fetch(blocks: DataFrame, wanted: list[int]) -> DataFrame:
    """doc_id and ids (array) of a few documents by their ids: the files' statistics of lo and hi leave out what can't hold
    them, and of a block only the wanted documents are unpacked. An id of several rows gives each; unknown ids give none."""
    asked = sorted({int(w) for w in wanted})
    if not asked:
        return blocks.sparkSession.createDataFrame([], "doc_id long, ids array<int>")
    near = F.lit(False)
    for w in asked:
        near = near | ((F.col("lo") <= w) & (F.col("hi") >= w))

    def unpacked(batches):
        for batch in batches:
            for image in batch.column("image"):
                block = Block(image.as_py())
                rows = np.flatnonzero(np.isin(block.doc_ids, asked)).tolist()
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(block.doc_ids[rows], pa.int64()), pa.array([block.document(k).tolist() for k in rows], pa.list_(pa.int32()))], ["doc_id", "ids"])

    return blocks.filter(near).select("image").mapInArrow(unpacked, "doc_id long, ids array<int>")


def read_documents(blocks: DataFrame) -> DataFrame:
    """doc_id, start (ids of all documents before), n_tokens, ids_crc32 of every document, from the written blocks."""
    # one row for each part: at most the number of shuffle partitions, checked here
    totals = blocks.groupBy("part").agg(F.sum("n_tokens").alias("n")).collect()
    if len(totals) > 1_000_000:
        raise ValueError("too many parts to send their offsets to every task")
    offsets, before = [], 0
    for r in sorted(totals):
        offsets.append((r["part"], before))
        before += r["n"]
    starts = F.broadcast(blocks.sparkSession.createDataFrame(offsets, "part int, before long"))

    def decode(batches):
        for batch in batches:
            for image, first in zip(batch.column("image"), batch.column("first").to_pylist(), strict=True):
                block = Block(image.as_py())
                ids = block.all().astype("<u4").tobytes()
                crcs = [zlib.crc32(ids[4 * a : 4 * b]) for a, b in zip(block.bounds[:-1].tolist(), block.bounds[1:].tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([pa.array(block.doc_ids), pa.array(first + block.bounds[:-1]), pa.array(np.diff(block.bounds)), pa.array(crcs, pa.int64())], ["doc_id", "start", "n_tokens", "ids_crc32"])

    return blocks.join(starts, "part").select("image", (F.col("start_in_part") + F.col("before")).alias("first")).mapInArrow(decode, "doc_id long, start long, n_tokens long, ids_crc32 long")


def token_path(name: str = "word_bpe_49k.json") -> str:
    """Place of a public tokenizer file; the files are installed on every machine and never copied."""
    from hopmatch import _tokenizer_assets

    return _tokenizer_assets.path(name)


def encode_documents(spark: SparkSession, docs: DataFrame, path: str | None = None, end_id: int = 2) -> DataFrame:
    return read_documents(write_blocks(docs, path or token_path(), end_id=end_id))
