"""Broken media, rewriting templates, clashing names, other tokenizers, correlated voters and very long texts."""

import hashlib
import random
import zlib

import numpy as np
import pyarrow as pa
import pytest

from hopmatch.llm import chat_format, common, gif_media, mixing, near_dedup, sharding, substring_dedup, suffix_dedup, token_output, toxicity


def lzw(samples, least, clear_every=None, clear_when_full=True):
    """Plain LZW of GIF, one sample at a time; clears in mid-stream, or never and goes on with a full table."""
    clear, end = 1 << least, (1 << least) + 1
    bits, out, table, width = 0, 0, {}, least + 1

    def put(code):
        nonlocal bits, out
        out |= code << bits
        bits += width

    def fresh():
        nonlocal table, width
        put(clear)
        table, width = {(k,): k for k in range(clear)}, least + 1

    fresh()
    following, now, since = end + 1, (), 0
    for s in samples:
        if (*now, s) in table:
            now = (*now, s)
            continue
        put(table[now])
        since += 1
        if following < 4096:
            table[(*now, s)] = following
            if following == 1 << width and width < 12:
                width += 1
            following += 1
        now = (s,)
        if (clear_every and since % clear_every == 0) or (following == 4096 and clear_when_full):
            put(table[now])
            now = ()
            fresh()
            following = end + 1
    if now:
        put(table[now])
        if following == 1 << width and width < 12:
            width += 1
    put(end)
    return out.to_bytes((bits + 7) // 8, "little")


def gif(width, height, data, least=8, interlaced=False):
    blocks = b"".join(bytes([len(data[k : k + 255])]) + data[k : k + 255] for k in range(0, len(data), 255)) + b"\0"
    palette = bytes(c for k in range(256) for c in (k, k, k))
    size = width.to_bytes(2, "little") + height.to_bytes(2, "little")
    return b"GIF89a" + size + b"\xf7\0\0" + palette + b"\x2c\0\0\0\0" + size + bytes([0x40 if interlaced else 0, least]) + blocks + b";"


@pytest.mark.parametrize("how", [{}, {"clear_every": 100}, {"clear_when_full": False}])
def test_full_tables_and_clears(how):
    dice = random.Random(5)
    samples = [dice.choice((0, 1, 2, 200, 255)) if k % 3 else dice.randrange(256) for k in range(120 * 100)]
    (w, h, images) = gif_media.read_gifs([gif(120, 100, lzw(samples, 8, **how))])[0]
    assert (w, h, images[0].samples.tolist()) == (120, 100, samples)


def test_interlaced():
    for height in (1, 2, 5, 8, 19):
        rows = [*range(0, height, 8), *range(4, height, 8), *range(2, height, 4), *range(1, height, 2)]
        samples = [r for r in rows for _ in range(7)]
        (_, _, images) = gif_media.read_gifs([gif(7, height, lzw(samples, 8), interlaced=True)])[0]
        assert images[0].samples.reshape(height, 7)[:, 0].tolist() == list(range(height))


def test_broken_media(spark):
    good = gif_media.encode_payloads([b"a" * 192])[0]
    none = b"GIF89a" + bytes([2, 0, 2, 0, 0, 0, 0]) + b";"
    rows = [(1, 5, None), (2, 5, b""), (3, 5, b"no GIF at all"), (4, 5, good), (5, 5, good[:20]), (6, 5, none)]
    media = spark.createDataFrame(rows, "doc_id long, n_bytes long, media binary")
    got = {r["doc_id"]: r for r in gif_media.payload_features(media).collect()}
    assert [got[i]["n_frames"] for i in range(1, 7)] == [0, 0, 0, 1, 0, 0]
    assert got[1]["payload_sha256"] is None and got[2]["payload_sha256"] == hashlib.sha256(b"").hexdigest() and got[3]["media_bytes"] == 13
    assert {r["doc_id"] for r in gif_media.decode_frames(media).collect()} == {4}


def test_frames_are_timed(spark):
    media = gif_media.store_texts(spark.createDataFrame([(1, "x" * 10_000)], "doc_id long, text string"))
    frames = sorted(gif_media.decode_frames(media).collect(), key=lambda r: r["frame"])
    assert [r["frame"] for r in frames] == list(range(len(frames))) and len(frames) == 3
    assert [r["shown_at_cs"] for r in frames] == [sum(f["delay_cs"] for f in frames[:k]) for k in range(3)]
    assert all(sum(r["histogram"]) == r["width"] * r["height"] == len(r["pixels"]) // 4 for r in frames)


def test_rewriting_template():
    turns = [("user", "first"), ("assistant", "<|end|> one"), ("user", "x"), ("assistant", "two")]
    r = chat_format.render_incrementally(turns, chat_format.latest_only_template)
    assert r.rewrites == [3] and r.bodies[1] == (-1, -1)
    assert [chat_format.unescape(r.text[a:b]) for k, (a, b) in enumerate(r.bodies) if k != 1] == ["first", "x", "two"]


def test_rewritten_turns_are_not_in_the_loss(spark):
    rows = [(1, k, role, text) for k, (role, text) in enumerate([("user", "a"), ("assistant", "bb"), ("user", "c"), ("assistant", "dd")])]
    talks = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    r = chat_format.format_conversations(talks, chat_format.latest_only_template).first()
    loss = [r["formatted"][a:b] for a, b, on in zip(r["body_starts"], r["body_ends"], r["in_loss"], strict=True) if on]
    assert loss == ["dd"]


def test_clashing_names(spark):
    rows = spark.createDataFrame([(k, "s", "t" * k, 7 * k, 8 * k, 9 * k) for k in range(12)], "doc_id long, source string, text string, size long, shard long, target long")
    dealt = sharding.shard_records(rows, "doc_id", common.F.length("text"), 3, ("size", "shard", "target"))
    assert dealt.columns == ["doc_id", "size_own", "shard_own", "target", "size", "shard", "slot"]
    assert all(r["size_own"] == 7 * r["doc_id"] and r["shard_own"] == 8 * r["doc_id"] and r["shard"] < 3 for r in dealt.collect())
    mixed = mixing.mix_sources(rows, "source", common.F.length("text"), "doc_id", carry=("size", "target"))
    assert len(set(mixed.columns)) == len(mixed.columns) and all(r["size_own"] == 7 * r["doc_id"] for r in mixed.collect())


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_ids_of_every_tokenizer_file(name):
    path = token_output.token_path(name)
    encode, _ = token_output.encoder(path)
    tokenizer = encode.tokenizer
    assert isinstance(encode, token_output._Memo) == (name == "word_bpe_49k.json")
    for text in ("", "Hello, World!  Two\n\nlines\t", "ÉCOLE 123 don't", " lead", "日本 x", "a" * 300):
        assert np.frombuffer(token_output.encode_text(text, encode), "<u4").tolist() == tokenizer.encode(text, add_special_tokens=False).ids


def test_random_access(spark):
    docs = spark.createDataFrame([(k, f"text number {k} " * (k % 7)) for k in range(200)] + [(17, "again"), (None, None)], "doc_id long, text string").repartition(3)
    blocks = token_output.write_blocks(docs, token_output.token_path())
    encode, _ = token_output.encoder(token_output.token_path())
    want = lambda t: [*np.frombuffer(token_output.encode_text(t, encode), "<u4").tolist(), 2]
    got = sorted((r["doc_id"], list(r["ids"])) for r in token_output.fetch(blocks, [3, 17, 5000]).collect())
    assert got == sorted([(3, want("text number 3 " * 3)), (17, want("text number 17 " * 3)), (17, want("again"))])
    assert token_output.fetch(blocks, []).count() == 0


def test_voters_that_say_the_same_count_once():
    dice = np.random.default_rng(4)
    label = dice.random(6000) < 0.3
    vote = lambda right: np.where(dice.random(6000) < right, np.where(label, 1, -1), np.where(label, -1, 1))
    weak = vote(0.7)
    same = np.where(dice.random(6000) < 0.02, -weak, weak)
    votes = np.stack([vote(0.9), vote(0.85), vote(0.8), weak, same, np.where(dice.random(6000) < 0.02, -weak, weak)], axis=1)
    model = toxicity.LabelModel.fit(votes, 0.3)
    found = model.posterior(votes)
    assert ((found > 0.5) == label).mean() > 0.94
    assert np.abs(model.accuracies.mean(axis=0)[:4] - [0.9, 0.85, 0.8, 0.7]).max() < 0.06
    shared = model.correlations
    assert min(shared[3, 4], shared[3, 5], shared[4, 5]) > 10 * shared[:3, :3].max()
    # three copies of a weak voter move the posterior little more than one
    one = model.posterior(np.array([[1, 1, -1, -1, -1, -1], [1, 1, -1, 1, 1, 1]]))
    assert one[0] > 0.5 and np.log(one[1] / (1 - one[1])) - np.log(one[0] / (1 - one[0])) < 3


@pytest.fixture(scope="module")
def long_rows():
    """A text of over 10 MB in many words, one of over 2 MB without a space, and short ones that repeat parts of them."""
    dice = random.Random(9)
    long = " ".join(f"w{dice.randrange(10**6):x}" for _ in range(1_600_000))
    solid = "".join(chr(97 + dice.randrange(26)) for _ in range(2_500_000))
    assert len(long) > 10_000_000
    return [(1, long), (2, "start " + long[5_000_000:5_003_000] + " end"), (3, solid), (4, solid[1_200_000:1_201_000]), (5, "short"), (6, None)]


def test_very_long_texts(spark, long_rows):
    docs = spark.createDataFrame(long_rows, "doc_id long, text string")
    encode, _ = token_output.encoder(token_output.token_path())
    ids = {r["doc_id"]: r for r in token_output.encode_documents(spark, docs).collect()}
    raw = {i: token_output.encode_text(t or "", encode) + np.array([2], "<u4").tobytes() for i, t in long_rows}
    assert {i: (r["n_tokens"], r["ids_crc32"]) for i, r in ids.items()} == {i: (len(b) // 4, zlib.crc32(b)) for i, b in raw.items()}
    media = {r["doc_id"]: r for r in gif_media.payload_features(gif_media.store_texts(docs)).collect()}
    for i, t in long_rows:
        body = (t or "").encode()
        assert media[i]["payload_sha256"] == hashlib.sha256(body.ljust(max(1, -(-len(body) // 192)) * 192, b" ")).hexdigest()
    cut = {r["doc_id"]: r for r in suffix_dedup.digests(docs).collect()}
    assert {i: r["n_removed"] for i, r in cut.items()} == {1: 0, 2: 3000, 3: 0, 4: 1000, 5: 0, 6: 0}
    words = {r["doc_id"]: r for r in substring_dedup.digests(docs).collect()}
    whole = len(long_rows[1][1].split()) - 4  # without start and end, and the two words cut at the ends
    assert words[2]["n_removed"] in (whole, whole + 1, whole + 2) and words[1]["n_removed"] == words[2]["n_removed"] and words[3]["n_removed"] == 0
    scored = toxicity.score_documents(docs, toxicity.fit(pa.array(["good text", "bad text"] * 30), np.array([0, 1] * 30)))
    assert scored.count() == 6
    assert near_dedup.near_duplicates(docs).filter("component_id = doc_id").count() == 6


def test_pieces_of_suffix_buckets(spark):
    """Many small buckets give what one does, against brute force, with NUL bytes and repeated ids."""
    dice = random.Random(12)
    base = "".join(dice.choice("ab\x00é") for _ in range(600))
    rows = []
    for i in range(60):
        a, n = dice.randrange(500), dice.randint(10, 250)
        rows.append((i // 2 if i % 3 else i, "".join(dice.choice("ab\x00") for _ in range(dice.randint(0, 80))) + base[a : a + n]))
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    seen, want = {}, []
    for i, t in sorted(rows, key=lambda r: r[0]):
        raw = t.encode()
        for k in range(len(raw) - 49):
            seen.setdefault(raw[k : k + 50], i)
    for i, t in rows:
        raw = t.encode()
        gone = {x for k in range(len(raw) - 49) if seen[raw[k : k + 50]] < i for x in range(k, k + 50)}
        want.append((i, len(raw), len(gone), bytes(b for k, b in enumerate(raw) if k not in gone)))
    for samples in (50, 400_000):
        got = [(r["doc_id"], r["units"], r["removed"], bytes(r["kept"])) for r in suffix_dedup.cut_earlier(docs, samples).collect()]
        assert sorted(got) == sorted(want)
