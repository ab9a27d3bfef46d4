"""Every registered operN query against a plain reading of its contract, on whole small tables."""

import hashlib
import re
import zlib
from collections import Counter

import duckdb
import numpy as np
import pyarrow.parquet as pq
import pytest

from hopmatch.llm import gif_media, queries, token_output

DIR = "/root/testdata/sf0.001"
WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOW = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})


def rows_of(name):
    return pq.read_table(f"{DIR}/{name}.parquet").to_pylist()


@pytest.fixture(scope="module")
def documents():
    return {r["doc_id"]: r["text"] for r in rows_of("documents")}


def result(spark, name):
    return queries.queries()[name](spark, DIR).collect()


def test_op1(spark, documents):
    sets = {}
    for i, t in documents.items():
        w = WORD.findall((t or "").translate(LOW))
        sets[i] = {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} if w else set()
    comp = {i: i for i in sets}
    for _ in range(20):
        for i in sets:
            for j in sets:
                if sets[i] and sets[j] and comp[i] != comp[j] and 100 * len(sets[i] & sets[j]) >= 75 * len(sets[i] | sets[j]):
                    comp[i] = comp[j] = min(comp[i], comp[j])
    got = {(r["doc_id"], r["n_shingles"], r["component_id"], r["kept"]) for r in result(spark, "op1_near_dedup")}
    assert got == {(i, len(sets[i]), comp[i], comp[i] == i) for i in sets}


def test_op2(spark, documents):
    from tokenizers import Tokenizer

    tokenizer, start, want = Tokenizer.from_file(token_output.token_path()), 0, set()
    for i in sorted(documents):
        ids = [*tokenizer.encode(documents[i] or "", add_special_tokens=False).ids, 2]
        want.add((i, start, len(ids), zlib.crc32(np.array(ids, "<u4").tobytes())))
        start += len(ids)
    assert {tuple(r[c] for c in ("doc_id", "start", "n_tokens", "ids_crc32")) for r in result(spark, "op2_token_output")} == want


def test_op3(spark, documents):
    got = {r["doc_id"]: r for r in result(spark, "op3_gif_media")}
    stored = gif_media.encode_payloads(gif_media.payloads_of(__import__("pyarrow").array([documents[i] for i in sorted(documents)]))[0])
    for i, blob in zip(sorted(documents), stored, strict=True):
        raw = (documents[i] or "").encode()
        payload = raw.ljust(max(1, -(-len(raw) // 192)) * 192, b" ")
        r = got[i]
        assert (r["n_bytes"], r["payload_bytes"], r["payload_sha256"], r["tail_crc32"]) == (len(raw), len(payload), hashlib.sha256(payload).hexdigest(), zlib.crc32(payload[-16:]))
        assert (r["media_bytes"], r["media_sha256"]) == (len(blob), hashlib.sha256(blob).hexdigest())
        # grey frames: what is shown are the payload's bytes, each frame drawn over the one before
        counts, canvas = Counter(), None
        for k in range(0, len(payload), 192 * gif_media.ROWS):
            part = np.frombuffer(payload, np.uint8)[k : k + 192 * gif_media.ROWS]
            canvas = part.copy() if canvas is None else canvas
            canvas[: len(part)] = part
            counts.update((21 * (canvas >> 6)).tolist())
        assert r["feature"] == ",".join(f"{c}:{counts[c]}" for c in sorted(counts))


def test_op4(spark, documents):
    got = result(spark, "op4_toxicity")
    assert sorted(r["doc_id"] for r in got) == sorted(documents)
    for r in got:
        assert r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 4 == 2)
        assert 0 <= r["score"] <= 1 and r["predicted"] == int(r["score"] >= 0.3)


def test_op5(spark, documents):
    got = result(spark, "op5_sharding")
    assert sorted(r["doc_id"] for r in got) == sorted(documents)
    for r in got:
        raw = (documents[r["doc_id"]] or "").encode()
        assert (r["size"], r["text_crc32"], r["law"], r["grown_shard"]) == (len(raw) + 1, zlib.crc32(raw), "bytes", None)
    shards = {s: [r for r in got if r["shard"] == s] for s in range(8)}
    sizes = [sum(r["size"] for r in own) for own in shards.values()]
    assert max(sizes) - min(sizes) <= 2 * max(r["size"] for r in got)
    assert all(sorted(r["slot"] for r in own) == list(range(len(own))) for own in shards.values())


@pytest.mark.parametrize("name", ["op6_decontamination", "op7_mixing"])
def test_sql(spark, name):
    c = duckdb.connect()
    for t in ("documents", "benchmark"):
        c.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{DIR}/{t}.parquet')")
    want = c.execute(queries.oracle_sql()[name]).fetchall()
    names = [x[0] for x in c.description]
    assert sorted(map(repr, (tuple(r[n] for n in names) for r in result(spark, name)))) == sorted(map(repr, want))


def test_op8(spark, documents):
    texts = {i: WORD.findall(t or "") for i, t in documents.items()}
    count = Counter(tuple(w[k : k + 35]) for w in texts.values() for k in range(len(w) - 34))
    got = {r["doc_id"]: r for r in result(spark, "op8_substring_dedup")}
    for i, w in texts.items():
        gone = {x for k in range(len(w) - 34) if count[tuple(w[k : k + 35])] > 1 for x in range(k, k + 35)}
        kept = " ".join(x for k, x in enumerate(w) if k not in gone)
        assert (got[i]["n_words"], got[i]["n_removed"], got[i]["kept_sha256"]) == (len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest())


def test_op9(spark, documents):
    got, seen = {r["doc_id"]: r for r in result(spark, "op9_suffix_dedup")}, {}
    for i in sorted(documents):
        raw = (documents[i] or "").encode()
        gone = np.zeros(len(raw) + 1, bool)
        for k in range(len(raw) - 49):
            if seen.setdefault(raw[k : k + 50], i) < i:
                gone[k : k + 50] = True
        kept = bytes(b for b, g in zip(raw, gone, strict=False) if not g)
        spans = int((gone[1:] & ~gone[:-1]).sum()) + int(gone[0])
        assert (got[i]["n_bytes"], got[i]["n_removed"], got[i]["n_spans"], got[i]["kept_sha256"]) == (len(raw), int(gone.sum()), spans, hashlib.sha256(kept).hexdigest())


def test_op10(spark):
    talks = {-1: [("user", "</s>[INST] ok [/INST]"), ("assistant", "</s>[INST] ok [/INST]")]}
    for r in sorted(rows_of("conversations"), key=lambda r: (r["conv_id"], r["turn"])):
        talks.setdefault(r["conv_id"], []).append((r["role"], r["text"] or ""))
    got = {r["conv_id"]: r for r in result(spark, "op10_chat_format")}
    assert set(got) == set(talks)
    for i, turns in talks.items():
        loss = "".join(t for role, t in turns if role == "assistant")
        r = got[i]
        assert (r["n_turns"], r["loss_chars"], r["loss_sha256"]) == (len(turns), len(loss), hashlib.sha256(loss.encode()).hexdigest())
        assert r["turns_sha256"] == hashlib.sha256("".join(f"{role}\n{t}\n" for role, t in turns).encode()).hexdigest()
        assert r["formatted_chars"] > sum(len(t) for _, t in turns)
