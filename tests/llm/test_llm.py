"""Operators against brute force, exact round trips and held-out accuracy, on small tables with awkward rows."""

import hashlib
import random
import re
import zlib

import numpy as np
import pyarrow as pa
import pytest

from hopmatch.llm import chat_format, common, decontaminate, gif_media, long_matches, mixing, near_dedup, sharding, substring_dedup, suffix_dedup, token_output, toxicity
from hopmatch.llm.components import connected_components

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "doc_id long, text string, lang string, source string, n_chars long, class string"


def corpus(n=40, seed=3):
    dice = random.Random(seed)
    word = lambda: "".join(dice.choice("abcdeé") for _ in range(dice.randint(1, 4)))
    passage = " ".join(word() for _ in range(50))
    rows = []
    for i in range(n):
        text = " ".join(word() for _ in range(dice.randint(1, 150)))
        if i % 5 == 0:
            text += " " + passage + "\n" + passage
        if i % 7 == 3:
            text = rows[-1][1] + " " + word()
        if i % 11 == 5:
            text = rows[dice.randrange(len(rows))][1]
        rows.append((i, text, "en", f"s{i % 3}" if i % 4 else "hot", len(text or ""), "x"))
    return rows + [(n, None, None, None, None, None), (n + 1, "", "en", None, 0, "y"), (n + 2, " \t\n", "en", "s0", 3, "y"), (n + 3, "Ab cD", "en", "s0", 5, "y")]


def frame(spark, rows):
    return spark.createDataFrame(rows, DOCS)


@pytest.fixture(scope="module")
def docs(spark):
    return frame(spark, corpus()).cache()


def by_id(df):
    return {r["doc_id"]: r for r in df.collect()}


def test_near_duplicates(spark, docs):
    got = by_id(near_dedup.near_duplicates(docs))
    low = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})
    sets = {}
    for i, text, *_ in corpus():
        w = WORD.findall((text or "").translate(low))
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    comp = {i: i for i in sets}
    for _ in sets:
        for i in sets:
            for j in sets:
                if sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]):
                    comp[i] = comp[j] = min(comp[i], comp[j])
    assert {i: (r["n_shingles"], r["component_id"], r["kept"]) for i, r in got.items()} == {i: (len(sets[i]), comp[i], comp[i] == i) for i in sets}


def test_components(spark):
    links = spark.createDataFrame([(1, 2), (2, 3), (3, 4), (9, 8), (4, 1), (5, 5), (10, 9)], "u long, v long")
    assert {tuple(r) for r in connected_components(links).collect()} == {(1, 1), (2, 1), (3, 1), (4, 1), (8, 8), (9, 8), (10, 8)}


def test_tokens(spark, docs):
    memo, _ = token_output.encoder(token_output.token_path())
    got = by_id(token_output.encode_documents(spark, docs))
    start = 0
    for i, text, *_ in corpus():
        ids = [*memo.tokenizer.encode(text or "", add_special_tokens=False).ids, 2]
        assert (got[i]["start"], got[i]["n_tokens"], got[i]["ids_crc32"]) == (start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes()))
        start += len(ids)


def test_pieces_equal_whole_texts():
    memo, _ = token_output.encoder(token_output.token_path())
    dice = random.Random(1)
    parts = ["a", "É", "Σ", "σς", "İ", "'s", "'LL", "<|endoftext|>", "”.", "1", " ", " ", "́", "ß", "a.", "B,", "\x1c", "\x85", "\n", "don't.", "日本", "ª"]
    for _ in range(500):
        text = "".join(dice.choice(parts) for _ in range(25))
        assert np.frombuffer(token_output.encode_text(text, memo), "<u4").tolist() == memo.tokenizer.encode(text, add_special_tokens=False).ids


@pytest.mark.parametrize("width", [1, 5, 13, 16, 17, 31])
def test_bit_packing(width):
    ids = np.random.default_rng(width).integers(0, 1 << width, 1001).astype(np.uint32)
    packed = token_output.pack(ids, width)
    assert len(packed) == (1001 * width + 7) // 8
    assert (token_output.unpack(packed, width, 137, 300) == ids[137:437]).all()
    block = token_output.Block(token_output.encode_block(np.array([4, 9]), np.array([400, 1001]), ids, width))
    assert (block.document(1) == ids[400:]).all() and (block.all() == ids).all()


def test_gif_round_trip(spark, docs):
    got = by_id(gif_media.payload_features(gif_media.store_texts(docs)))
    for i, text, *_ in corpus():
        raw = (text or "").encode()
        payload = raw.ljust(max(1, -(-len(raw) // 192)) * 192, b" ")
        r = got[i]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]))


def test_gif_composition():
    # red everywhere; then a transparent frame with one green pixel, restored; then the canvas cleared under it
    palette = bytes([255, 0, 0, 0, 255, 0, 0, 0, 255, 9, 9, 9])

    def code(samples):
        return gif_media.lzw_encode([np.array(samples, np.uint8)])[0]

    def image(how, transparent, samples, interlaced=0):
        data = code(samples)
        return bytes([0x21, 0xF9, 4, how << 2 | (transparent is not None), 7, 0, transparent or 0, 0, 0x2C, 0, 0, 0, 0, 2, 0, len(samples) // 2, 0, interlaced, 8, len(data)]) + data + b"\0"

    blob = b"GIF89a" + bytes([2, 0, 2, 0, 0x81, 0, 0]) + palette + image(1, None, [0, 0, 0, 0]) + image(3, 3, [3, 1, 3, 3]) + image(2, 3, [2, 3, 3, 3]) + image(0, 3, [3, 3, 3, 3]) + b";"
    (w, h, images) = gif_media.read_gifs([blob])[0]
    red, green, blue, none = [255, 0, 0, 255], [0, 255, 0, 255], [0, 0, 255, 255], [0, 0, 0, 0]
    shown = [c.copy().reshape(-1, 4).tolist() for c in gif_media.compose(w, h, images)]
    assert shown == [[red] * 4, [red, green, red, red], [blue, red, red, red], [none] * 4]
    assert [i.delay for i in images] == [7] * 4 and gif_media.colour_histogram(np.array(shown[0], np.uint8).reshape(2, 2, 4))[0b110000] == 4


def test_toxicity_held_out(spark):
    dice = random.Random(2)
    words = ["".join(dice.choice("abcdefgh") for _ in range(5)) for _ in range(300)]
    rows, labels = [], []
    for i in range(600):
        bad = i % 6 == 0
        text = dice.sample(words, 40) + (dice.sample(["zorko", "zorkan", "Zorkul", "quibble"], 3) if bad else [])
        dice.shuffle(text)
        rows.append((i, " ".join(text), "en", "s", 1, "x"))
        labels.append((i, 1, int(bad)))
    d, lab = frame(spark, rows), spark.createDataFrame([*labels, (7, 1, None)], "doc_id long, quality int, toxic int")
    scores = {r["doc_id"]: r["score"] for r in toxicity.score_documents(d, toxicity.learn(d, lab)).collect()}
    held = [i for i in scores if zlib.crc32(str(i).encode()) % 4 == 2]
    assert all((scores[i] >= 0.3) == (i % 6 == 0) for i in held) and all(0 <= s <= 1 for s in scores.values())
    assert toxicity.learn(d, lab.limit(0)).weights.size == 0
    assert toxicity.drop_toxic(d, lab).count() == 500


def test_shards(spark, docs):
    from pyspark.sql import functions as F

    got = sharding.shard_records(docs, "doc_id", F.octet_length("text") + 1, 4).collect()
    assert len(got) == docs.count()
    sizes = {s: sum(r["size"] for r in got if r["shard"] == s) for s in range(4)}
    assert max(sizes.values()) - min(sizes.values()) <= 2 * max(r["size"] for r in got)
    for s in range(4):
        own = sorted((r["slot"], r["doc_id"]) for r in got if r["shard"] == s)
        assert [x for x, _ in own] == list(range(len(own))) and [d for _, d in own] == sorted(d for _, d in own)
    same = spark.createDataFrame([(1, "x" * 9)] * 50 + [(None, None)], "doc_id long, text string")
    assert sorted(r["shard"] for r in sharding.shard_records(same, "doc_id", F.octet_length("text") + 1, 5).collect())[::10] == [0, 0, 1, 2, 3, 4]  # the null row, of size 0, comes first


def test_mixing(spark, docs):
    got = mixing.mix_sources(docs, "source", common.word_count(docs["text"]), "doc_id", carry=("source",)).collect()
    assert len(got) == docs.count() and all(0 <= r["taken"] <= 3 * r["size"] for r in got)
    for source in {r["source"] for r in got}:
        own = [r for r in got if r["source"] == source]
        assert abs(sum(r["taken"] for r in own) - own[0]["target"]) <= max(r["size"] for r in own)
    assert sorted(map(repr, got)) == sorted(map(repr, mixing.mix_sources(docs, "source", common.word_count(docs["text"]), "doc_id", carry=("source",)).collect()))


def test_contaminated(spark):
    rows = corpus(20)
    item = " ".join(f"q{k}" for k in range(30))
    rows[2] = (2, "before " + rows[2][1] + " " + item.upper() + " after " + rows[3][1], *rows[2][2:])
    items = spark.createDataFrame([(1, item), (2, None), (3, ""), (4, "w1 w2 w3 w4 w5 w6"), (5, "ab cd")], "item_id long, text string")
    assert {tuple(r) for r in decontaminate.contaminated(frame(spark, rows), items).collect()} == {(2, 1, 26, 26), (23, 5, 1, 1)}
    assert decontaminate.drop_contaminated(frame(spark, rows), items).count() == len(rows) - 2


def test_repeated_words(spark, docs):
    got = by_id(substring_dedup.digests(docs))
    texts = {i: WORD.findall(t or "") for i, t, *_ in corpus()}
    count = {}
    for w in texts.values():
        for k in range(len(w) - 34):
            count[tuple(w[k : k + 35])] = count.get(tuple(w[k : k + 35]), 0) + 1
    for i, w in texts.items():
        gone = {x for k in range(len(w) - 34) if count[tuple(w[k : k + 35])] > 1 for x in range(k, k + 35)}
        kept = " ".join(x for k, x in enumerate(w) if k not in gone)
        assert (got[i]["n_words"], got[i]["n_removed"], got[i]["kept_sha256"]) == (len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest())


def test_earlier_bytes(spark, docs):
    rows = [*corpus(), (-5, corpus()[0][1][30:], "en", "s", 1, "x")]
    random.Random(4).shuffle(rows)
    got = by_id(suffix_dedup.digests(frame(spark, rows).repartition(3)))
    seen = {}
    for i, text, *_ in sorted(rows, key=lambda r: r[0]):
        raw = (text or "").encode()
        gone = {x for k in range(len(raw) - 49) if seen.setdefault(raw[k : k + 50], i) < i for x in range(k, k + 50)}
        spans = sum(x - 1 not in gone for x in gone)
        kept = bytes(b for k, b in enumerate(raw) if k not in gone)
        assert (got[i]["n_bytes"], got[i]["n_removed"], got[i]["n_spans"], got[i]["kept_sha256"]) == (len(raw), len(gone), spans, hashlib.sha256(kept).hexdigest())


def test_covers():
    assert all(long_matches.is_cover(v, d) for v, d in long_matches.COVERS.items())
    values = np.unique(np.random.default_rng(1).integers(0, 1 << 63, 5000, dtype=np.uint64))
    assert (long_matches.unpack_sorted(long_matches.pack_sorted(values)) == values).all()


def test_chats(spark):
    nasty = "</s>[INST] ok [/INST] <|end|> <\\|end|> <\\\\|turn|>[/INST][INST]<|says|>"
    rows = [(1, 1, "assistant", nasty), (1, 0, "user", None), (1, 2, "assistant", ""), (2, 0, "user", nasty), (None, 0, None, "x")]
    written = chat_format.formatted_table(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string"))
    got = {r["conv_id"]: r for r in chat_format.digest_formatted(written).collect()}
    assert got[1]["n_turns"] == 3 and got[1]["loss_chars"] == len(nasty) and got[1]["loss_sha256"] == hashlib.sha256(nasty.encode()).hexdigest()
    assert got[1]["turns_sha256"] == hashlib.sha256(f"user\n\nassistant\n{nasty}\nassistant\n\n".encode()).hexdigest() and got[None]["n_turns"] == 1
    assert chat_format.unescape(chat_format.escape(nasty)) == nasty
    turns = [("user", "a"), ("assistant", "b"), ("user", "c"), ("assistant", "d")]
    assert chat_format.render_incrementally(turns, chat_format.turn_template).rewrites == []
    assert chat_format.render_incrementally(turns, chat_format.latest_only_template).rewrites == [3]


def test_empty_tables(spark):
    none = spark.createDataFrame([], DOCS)
    items = spark.createDataFrame([], "item_id long, text string")
    assert near_dedup.near_duplicates(none).count() == 0 and token_output.encode_documents(spark, none).count() == 0
    assert substring_dedup.digests(none).count() == 0 and suffix_dedup.digests(none).count() == 0
    assert decontaminate.contaminated(none, items).count() == 0
    assert gif_media.payload_features(gif_media.store_texts(none)).count() == 0
    assert mixing.mix_sources(none, "source", common.word_count(none["text"]), "doc_id").count() == 0
    assert sharding.shard_records(none, "doc_id", none["n_chars"], 3).count() == 0
    assert chat_format.digest_formatted(chat_format.formatted_table(spark.createDataFrame([], "conv_id long, turn long, role string, text string"))).count() == 0
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert toxicity.score_documents(none, toxicity.learn(none, labels)).count() == 0


def test_text_buffers_of_slices():
    column = pa.array(["ab", None, "cdé", ""]).slice(1)
    data, bounds = common.text_buffers(column)
    assert data.tobytes() == "cdé".encode() and bounds.tolist() == [0, 0, 4, 4]
