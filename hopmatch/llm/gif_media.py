"""GIF columns: LZW streams coded and decoded many at a time, timed frames composed by palette, disposal and transparency."""

from __future__ import annotations

import hashlib
import struct
import zlib
from collections.abc import Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import in_batches, materialise, text_buffers

#: Samples are laid out in rows of WIDTH; a frame has at most ROWS of them, so that its code table never fills.
WIDTH, ROWS = 192, 19
#: Streams that are coded side by side.
LANES = 1024
#: Fixed values of the format: blank byte that pads a payload, hundredths of a second a frame stays, grey palette.
BLANK, DELAY = 32, 4
GREY = bytes(np.repeat(np.arange(256, dtype=np.uint8), 3))
#: First row and step of the four passes of an interlaced image.
PASSES = ((0, 8), (4, 8), (2, 4), (1, 2))


def lzw_encode(frames: list[np.ndarray]) -> list[bytes]:
    """LZW streams (8-bit samples, at most WIDTH * ROWS each) of many frames, one sample of every frame at a time: the
    dictionaries are open-addressing hash tables, one row for each frame."""
    out: list[bytes] = [b""] * len(frames)
    order = sorted(range(len(frames)), key=lambda k: -len(frames[k]))
    for at in range(0, len(frames), LANES):
        part = order[at : at + LANES]
        for k, stream in zip(part, _encode_lanes([frames[k] for k in part]), strict=True):
            out[k] = stream
    return out


def _encode_lanes(frames: list[np.ndarray]) -> list[bytes]:
    """Frames in descending length, so that those still running are always the first ones."""
    n, lengths = len(frames), np.array([len(f) for f in frames])
    samples = np.zeros((n, int(lengths[0])), np.int32)
    for k, f in enumerate(frames):
        samples[k, : len(f)] = f
    samples = np.ascontiguousarray(samples.T)
    slots = 8192
    keys, codes = np.full(n * slots, -1, np.int32), np.zeros(n * slots, np.int16)
    base, now, free = np.arange(n) * slots, samples[0].copy(), np.full(n, 258, np.int32)
    lanes_out, codes_out = [], []
    running = n - np.searchsorted(lengths[::-1], np.arange(len(samples)), side="right")
    for step in range(1, len(samples)):
        m = int(running[step])
        if not m:
            break
        sample, cur = samples[step, :m], now[:m]
        key = (cur << 8) | sample
        place = base[:m] + ((key * np.int32(40503) ^ (key >> 7)) & (slots - 1))
        held = keys[place]
        todo = np.flatnonzero((held != key) & (held != -1))
        while len(todo):
            p = place[todo] + 1
            p -= ((p & (slots - 1)) == 0) * slots
            place[todo] = p
            h = keys[p]
            todo = todo[(h != key[todo]) & (h != -1)]
        held = keys[place]
        new = np.flatnonzero(held == -1)
        following = codes[place].astype(np.int32)
        if len(new):
            lanes_out.append(new)
            codes_out.append(cur[new])
            p = place[new]
            keys[p] = key[new]
            codes[p] = free[new]
            free[new] += 1
            following[new] = sample[new]
        now[:m] = following
    lanes_out += [np.arange(n), np.arange(n)]
    codes_out += [now, np.full(n, 257, np.int32)]
    lane, code = np.concatenate(lanes_out), np.concatenate(codes_out).astype(np.int64)
    order = np.argsort(lane, kind="stable")
    lane, code = lane[order], code[order]
    counts = np.bincount(lane, minlength=n)
    j = np.arange(len(lane)) - np.repeat(np.cumsum(counts) - counts, counts)
    width = np.clip(np.frexp((257 + j).astype(np.float64))[1], 9, 12)
    # the clear code comes first, in nine bits
    total = np.bincount(lane, weights=width, minlength=n).astype(np.int64) + 9
    size = (total + 7) // 8
    start = np.concatenate([[0], np.cumsum(size)])
    ends = np.cumsum(width)
    bit = ends - width - np.repeat((ends - width)[np.cumsum(counts) - counts], counts) + 9 + start[lane] * 8
    code, bit = np.concatenate([np.full(n, 256, np.int64), code]), np.concatenate([start[:-1] * 8, bit])
    value, byte = code << (bit & 7), bit >> 3
    data = sum(np.bincount(byte + k, weights=value >> (8 * k) & 255, minlength=start[-1] + 3) for k in range(3)).astype(np.uint8).tobytes()
    return [data[a:b] for a, b in zip(start[:-1].tolist(), start[1:].tolist(), strict=True)]


def lzw_decode(streams: list[tuple[bytes, int, int]]) -> list[np.ndarray]:
    """Samples of many LZW streams (data, least code size, samples wanted). A code stands for a span of what its own stream
    has put out before, so one pass reads the codes of all streams side by side and notes spans, and pointer doubling then
    follows every sample to the literal it comes from. Clear codes anywhere, full tables and missing end codes are
    understood; a stream with an impossible code ends there, and what is missing is 0."""
    out: list[np.ndarray] = [np.zeros(0, np.uint8)] * len(streams)
    order = sorted(range(len(streams)), key=lambda k: -len(streams[k][0]))
    for at in range(0, len(streams), LANES):
        part = order[at : at + LANES]
        for k, samples in zip(part, _decode_lanes([streams[k] for k in part]), strict=True):
            out[k] = samples
    return out


def _decode_lanes(streams: list[tuple[bytes, int, int]]) -> list[np.ndarray]:
    n = len(streams)
    base = np.concatenate([[0], np.cumsum([len(d) for d, _, _ in streams])])
    flat = np.frombuffer(b"".join(d for d, _, _ in streams) + b"\0\0\0", np.uint8).astype(np.uint32)
    words = flat[:-2] | flat[1:-1] << np.uint32(8) | flat[2:] << np.uint32(16)
    least = np.array([m for _, m, _ in streams], np.int64)
    wanted = np.array([w for _, _, w in streams], np.int64)
    clear = np.int64(1) << least
    bit, last_bit = base[:-1] * 8, base[1:] * 8
    width, free, done = least + 1, clear + 2, np.zeros(n, np.int64)
    prev_at, prev_len = np.full(n, -1, np.int64), np.zeros(n, np.int64)
    begins, sizes = np.zeros(n * 4096, np.int32), np.zeros(n * 4096, np.int32)
    lanes = np.arange(n)
    notes: list[tuple[np.ndarray, ...]] = []
    while len(lanes):
        lanes = lanes[(bit[lanes] + width[lanes] <= last_bit[lanes]) & (done[lanes] < wanted[lanes])]
        if not len(lanes):
            break
        b, w, c = bit[lanes], width[lanes], clear[lanes]
        code = (words[b >> 3] >> (b & 7).astype(np.uint32)).astype(np.int64) & ((1 << w) - 1)
        bit[lanes] = b + w
        special = (code == c) | (code == c + 1)
        if special.any():
            reset = lanes[code == c]
            width[reset], free[reset], prev_at[reset] = least[reset] + 1, clear[reset] + 2, -1
            stop, lane, code, c = code == c + 1, lanes[~special], code[~special], c[~special]
            lanes = lanes[~stop]
        else:
            lane = lanes
        if not len(lane):
            continue
        f, p = free[lane], prev_at[lane]
        grow = (p >= 0) & (f < 4096)
        g = lane[grow]
        entry = g * 4096 + f[grow]
        begins[entry], sizes[entry] = p[grow], prev_len[g] + 1
        f = f + grow
        free[lane] = f
        width[lane] = np.where((f == (1 << width[lane])) & (width[lane] < 12) & grow, width[lane] + 1, width[lane])
        bad = (code >= f) | ((p < 0) & (code >= c))
        if bad.any():
            lanes = np.setdiff1d(lanes, lane[bad])
            lane, code, c = lane[~bad], code[~bad], c[~bad]
        literal = code < c
        entry = lane * 4096 + code
        size = np.where(literal, 1, sizes[entry]).astype(np.int64)
        at = done[lane]
        notes.append((lane, at, np.where(literal, -1 - code, begins[entry]), np.minimum(size, wanted[lane] - at)))
        prev_at[lane], prev_len[lane] = at, size
        done[lane] = at + size
    got = np.concatenate([[0], np.cumsum(wanted)])
    result = np.zeros(got[-1], np.uint8)
    if notes:
        lane, at, source, size = (np.concatenate(x) for x in zip(*notes, strict=True))
        literal = source < 0
        result[got[lane[literal]] + at[literal]] = -1 - source[literal]
        lane, at, source, size = lane[~literal], at[~literal], source[~literal], size[~literal]
        within = np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
        target = np.repeat(got[lane] + at, size) + within
        comes = np.arange(got[-1])
        comes[target] = np.repeat(got[lane] + source, size) + within
        todo = target
        while len(todo):
            was = comes[todo]
            step = comes[was]
            comes[todo] = step
            todo = todo[step != was]
        result[target] = result[comes[target]]
    return [result[a:b] for a, b in zip(got[:-1].tolist(), got[1:].tolist(), strict=True)]


def write_gif(frames: list[tuple[int, int, bytes]], width: int, height: int, palette: bytes = GREY, delay: int = DELAY) -> bytes:
    """A GIF of coded frames (columns, rows, LZW stream of 8-bit samples), each at the upper left corner."""
    out = [b"GIF89a", struct.pack("<HHBBB", width, height, 0xF7, 0, 0), palette]
    for columns, rows, stream in frames:
        out.append(struct.pack("<BBBBHBB", 0x21, 0xF9, 4, 1 << 2, delay, 0, 0) + struct.pack("<BHHHHB", 0x2C, 0, 0, columns, rows, 0) + b"\x08")
        out += [bytes([len(stream[k : k + 255])]) + stream[k : k + 255] for k in range(0, len(stream), 255)]
        out.append(b"\0")
    out.append(b"\x3b")
    return b"".join(out)


@dataclass
class Image:
    left: int
    top: int
    width: int
    height: int
    palette: np.ndarray
    interlaced: bool
    least: int
    data: bytes
    delay: int = 0
    disposal: int = 0
    transparent: int = -1
    samples: np.ndarray = field(default_factory=lambda: np.zeros(0, np.uint8))


def is_gif(blob: bytes | None) -> bool:
    return bool(blob) and blob[:6] in (b"GIF87a", b"GIF89a") and len(blob) >= 13


def parse_gif(blob: bytes) -> tuple[int, int, list[Image]]:
    """Canvas size and undecoded images. A file that breaks off gives the images before that; no GIF: ValueError."""
    if not is_gif(blob):
        raise ValueError("not a GIF")
    width, height, flags, _, _ = struct.unpack_from("<HHBBB", blob, 6)
    at = 13
    colours = np.zeros((0, 3), np.uint8)
    if flags & 0x80:
        n = 2 << (flags & 7)
        if len(blob) < at + 3 * n:
            return width, height, []
        colours = np.frombuffer(blob, np.uint8, 3 * n, at).reshape(-1, 3)
        at += 3 * n
    images: list[Image] = []
    delay, disposal, transparent = 0, 0, -1
    try:
        while (kind := blob[at]) != 0x3B:
            if kind == 0x21:
                if blob[at + 1] == 0xF9:
                    how, delay, index = struct.unpack_from("<BHB", blob, at + 3)
                    disposal, transparent = how >> 2 & 7, index if how & 1 else -1
                _, at = _blocks(blob, at + 2)
            elif kind == 0x2C:
                left, top, w, h, how = struct.unpack_from("<HHHHB", blob, at + 1)
                at += 10
                own = colours
                if how & 0x80:
                    n = 2 << (how & 7)
                    own = np.frombuffer(blob, np.uint8, 3 * n, at).reshape(-1, 3)
                    at += 3 * n
                least = min(11, max(1, blob[at]))
                data, at = _blocks(blob, at + 1)
                images.append(Image(left, top, w, h, own, bool(how & 0x40), least, data, delay, disposal, transparent))
                delay, disposal, transparent = 0, 0, -1
            else:
                break
    except (IndexError, struct.error, ValueError):
        pass
    return width, height, images


def _blocks(blob: bytes, at: int) -> tuple[bytes, int]:
    parts = []
    while size := blob[at]:
        parts.append(blob[at + 1 : at + 1 + size])
        at += size + 1
    return b"".join(parts), at + 1


def read_gifs(blobs: list[bytes]) -> list[tuple[int, int, list[Image]]]:
    """Parse many GIFs and decode all their images side by side."""
    parsed = [parse_gif(b) for b in blobs]
    images = [i for _, _, own in parsed for i in own]
    for image, samples in zip(images, lzw_decode([(i.data, i.least, i.width * i.height) for i in images]), strict=True):
        image.samples, image.data = samples, b""
        if image.interlaced and image.height:
            rows = np.concatenate([np.arange(first, image.height, step) for first, step in PASSES])
            turned = np.empty((image.height, image.width), np.uint8)
            turned[rows] = samples.reshape(image.height, image.width)
            image.samples = turned.reshape(-1)
    return parsed


def compose(width: int, height: int, images: list[Image]) -> Iterator[np.ndarray]:
    """The canvas (RGBA) as each frame is shown: its palette applied, transparent samples left out, and the frame before
    disposed of as it asks (kept, cleared, or what was there before restored)."""
    canvas = np.zeros((height, width, 4), np.uint8)
    for image in images:
        before = canvas.copy() if image.disposal == 3 else None
        area = (slice(image.top, min(height, image.top + image.height)), slice(image.left, min(width, image.left + image.width)))
        samples = image.samples.reshape(image.height, image.width)[: max(0, height - image.top), : max(0, width - image.left)]
        table = np.zeros((256, 4), np.uint8)
        table[: len(image.palette), :3], table[:, 3] = image.palette, 255
        shown = table[samples]
        if image.transparent >= 0:
            seen = samples != image.transparent
            canvas[area][seen] = shown[seen]
        else:
            canvas[area] = shown
        yield canvas
        if image.disposal == 2:
            canvas[area] = 0
        elif before is not None:
            canvas = before


def colour_histogram(canvas: np.ndarray) -> np.ndarray:
    """Counts of 64 colours (two bits of red, green and blue) among seen pixels, and of the unseen ones last."""
    c = canvas.reshape(-1, 4) >> 6
    index = np.where(c[:, 3] > 0, c[:, 0].astype(np.int64) << 4 | c[:, 1] << 2 | c[:, 2], 64)
    return np.bincount(index, minlength=65)


FRAMES = "doc_id long, frame int, delay_cs int, shown_at_cs long, width int, height int, pixels binary, histogram array<long>"


def decode_frames(media: DataFrame, ident: str = "doc_id", blob: str = "media") -> DataFrame:
    """Timed frames of GIF columns: for each frame its time, the composed canvas (RGBA bytes) and its colour histogram.
    Null, empty or broken blobs give no frames; frames before a break are kept."""

    def decode(batches):
        for batch in in_batches(batches, 4 << 20, "blob"):
            ids, blobs = batch.column("doc_id").to_pylist(), batch.column("blob").to_pylist()
            good = [(i, b) for i, b in zip(ids, blobs, strict=True) if is_gif(b)]
            for (ident_, _), (w, h, images) in zip(good, read_gifs([b for _, b in good]), strict=True):
                at, rows = 0, []
                for k, (image, canvas) in enumerate(zip(images, compose(w, h, images), strict=True)):
                    rows.append({"doc_id": ident_, "frame": k, "delay_cs": image.delay, "shown_at_cs": at, "width": w, "height": h, "pixels": canvas.tobytes(), "histogram": colour_histogram(canvas).tolist()})
                    at += image.delay
                if rows:
                    yield pa.RecordBatch.from_pylist(rows, pa.schema([("doc_id", pa.int64()), ("frame", pa.int32()), ("delay_cs", pa.int32()), ("shown_at_cs", pa.int64()), ("width", pa.int32()), ("height", pa.int32()), ("pixels", pa.binary()), ("histogram", pa.list_(pa.int64()))]))

    return media.select(F.col(ident).cast("long").alias("doc_id"), F.col(blob).alias("blob")).mapInArrow(decode, FRAMES)


def payloads_of(column: pa.Array) -> tuple[list[bytes], list[int]]:
    """Payloads (UTF-8, padded with BLANK to a positive multiple of WIDTH) and their unpadded sizes."""
    data, bounds = text_buffers(column)
    raw = data.tobytes()
    texts = [raw[a:b] for a, b in zip(bounds[:-1].tolist(), bounds[1:].tolist(), strict=True)]
    return [t.ljust(max(1, -(-len(t) // WIDTH)) * WIDTH, bytes([BLANK])) for t in texts], [len(t) for t in texts]


def encode_payloads(payloads: Iterable[bytes]) -> list[bytes]:
    """One GIF for each payload: its bytes are the samples, frame after frame."""
    cuts, frames = [], []
    for p in payloads:
        own = [np.frombuffer(p, np.uint8, min(WIDTH * ROWS, len(p) - k), k) for k in range(0, len(p), WIDTH * ROWS)]
        cuts.append((len(frames), len(frames) + len(own)))
        frames += own
    streams = lzw_encode(frames)
    return [write_gif([(WIDTH, len(frames[k]) // WIDTH, streams[k]) for k in range(a, b)], WIDTH, len(frames[a]) // WIDTH) for a, b in cuts]


def store_texts(docs: DataFrame, ident: str = "doc_id", text: str = "text") -> DataFrame:
    """Write every text as a GIF column: doc_id, n_bytes, media. Null text: empty, stored as one blank row of samples."""

    def encode(batches):
        for batch in in_batches(batches, 6 << 20):
            payloads, sizes = payloads_of(batch.column("text"))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(encode_payloads(payloads), pa.binary())], ["doc_id", "n_bytes", "media"])

    slim = docs.select(F.col(ident).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return materialise(slim.mapInArrow(encode, "doc_id long, n_bytes long, media binary"), "gif-media", "zstd")


FEATURES = "doc_id long, n_bytes long, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string, n_frames int"


def payload_features(media: DataFrame) -> DataFrame:
    """Decode stored GIFs and derive digests and the summed colour histogram of their composed frames, all from what is
    read back. A null medium has null digests and no frames. One that is empty or no GIF has an empty payload and no frames;
    of a broken one, what stands before the break counts."""

    def decode(batches):
        for batch in in_batches(batches, 4 << 20, "media"):
            blobs = batch.column("media").to_pylist()
            whole = [k for k, b in enumerate(blobs) if is_gif(b)]
            decoded = dict(zip(whole, read_gifs([blobs[k] for k in whole]), strict=True))
            rows = []
            for k, (doc, n, blob) in enumerate(zip(batch.column("doc_id").to_pylist(), batch.column("n_bytes").to_pylist(), blobs, strict=True)):
                if blob is None:
                    rows.append((doc, n, None, None, None, None, None, None, 0))
                    continue
                w, h, images = decoded.get(k, (0, 0, []))
                payload = b"".join(i.samples.tobytes() for i in images)
                histogram = sum((colour_histogram(c) for c in compose(w, h, images)), np.zeros(65, np.int64))
                feature = ",".join(f"{k}:{v}" for k, v in enumerate(histogram.tolist()) if v)
                rows.append((doc, n, len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]), len(blob), hashlib.sha256(blob).hexdigest(), feature, len(images)))
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], [x.split()[0] for x in FEATURES.split(", ")])

    return media.mapInArrow(decode, FEATURES)
