"""Near duplicates in large groups against exact sets, and hashes on texts that are made to collide."""

import random
import re

import numpy as np
import pyarrow as pa
import pytest

from hopmatch.llm import common, near_dedup

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def shingles(text):
    w = WORD.findall((text or "").lower())
    return frozenset(tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))) if w else frozenset()


def exact_components(texts):
    """Least id reachable by links of 75 per cent, over an inverted index."""
    sets = {i: shingles(t) for i, t in texts.items()}
    holders, comp = {}, {i: i for i in sets}

    def root(i):
        while comp[i] != i:
            comp[i] = comp[comp[i]]
            i = comp[i]
        return i

    for i in sorted(sets):
        shared = {}
        for s in sets[i]:
            for j in holders.setdefault(s, []):
                shared[j] = shared.get(j, 0) + 1
            holders[s].append(i)
        for j, n in shared.items():
            if 100 * n >= 75 * (len(sets[i]) + len(sets[j]) - n):
                a, b = sorted((root(i), root(j)))
                comp[b] = a
    return {i: root(i) for i in sets}


def near_copies(n, seed):
    """Copies of one text with up to a quarter of its words replaced: similarities lie on both sides of the threshold."""
    dice = random.Random(seed)
    base = [f"w{dice.randrange(1000)}" for _ in range(120)]
    out = {}
    for i in range(n):
        words = list(base)
        for k in dice.sample(range(120), dice.randint(0, 30) if i % 3 else dice.randint(0, 3)):
            words[k] = f"x{dice.randrange(10**6)}"
        out[i] = " ".join(words)
    return out


@pytest.mark.parametrize("crowd", [near_dedup.CROWD, 20])
def test_large_group(spark, crowd):
    texts = near_copies(500, 5)
    want = exact_components(texts)
    assert 50 < len(set(want.values())) < 400
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string").repartition(3)
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(docs, crowd).collect()}
    assert got == want


def test_parity_maps_bound_the_difference():
    column = pa.array(list(near_copies(60, 1).values()))
    sets, cuts = near_dedup.shingle_sets(column)
    maps = near_dedup.parity_maps(sets, cuts, most=7)
    own = [set(sets[a:b].tolist()) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
    for i in range(60):
        for j in range(i):
            apart = sum(int(x).bit_count() for x in (maps[i] ^ maps[j]).view(np.uint64))
            assert apart <= len(own[i] ^ own[j])


def balanced(n):
    """A word of two letters and its complement, on which polynomial hashes modulo powers of two agree."""
    bits = [k.bit_count() % 2 for k in range(n)]
    return "".join("ab"[b] for b in bits), "".join("ba"[b] for b in bits)


@pytest.mark.parametrize("n", [1024, 4096])
def test_complementary_words_stay_apart(spark, n):
    one, two = balanced(n)
    docs = spark.createDataFrame([(1, one), (2, two), (3, " ".join(one[:n])), (4, " ".join(two[:n])), (5, one)], "doc_id long, text string")
    got = {r["doc_id"]: r["component_id"] for r in near_dedup.near_duplicates(docs).collect()}
    sets = {i: shingles(t) for i, t in ((3, " ".join(one)), (4, " ".join(two)))}
    alike = 100 * len(sets[3] & sets[4]) >= 75 * len(sets[3] | sets[4])
    assert got == {1: 1, 2: 2, 3: 3, 4: 3 if alike else 4, 5: 1}
    data = np.frombuffer((one + two).encode(), np.uint8).astype(np.uint64)
    whole = common.window_hashes(data, n)
    assert whole[0] != whole[n] and len(whole) == n + 1


def test_hashes_follow_the_text():
    text = "ab abc abc " + "long" * 500 + " ab é"
    data, bounds = common.text_buffers(pa.array([text]))
    starts, ends, _ = common.words_of(data, bounds)
    h = common.word_hashes(data, starts, ends).tolist()
    words = text.split()
    assert all((h[i] == h[j]) == (words[i] == words[j]) for i in range(len(words)) for j in range(len(words)))
    units = np.array([1, 2, 3, 4, 5, 1, 2, 3, 4, 5, 6], np.uint64)
    for width in range(1, 12):
        got = common.window_hashes(units, width)
        assert len(got) == 12 - width
        for i in range(len(got)):
            for j in range(len(got)):
                assert (got[i] == got[j]) == (units[i : i + width].tolist() == units[j : j + width].tolist())


def test_null_ids_and_very_long_texts(spark):
    dice = random.Random(3)
    long = " ".join(f"w{dice.randrange(10**5)}" for _ in range(1_500_000))  # over 10 MB
    rows = [(1, "one two three four five six"), (None, "one two three four five six"), (2, long), (3, long + " end"), (4, long[::-1]), (5, None), (6, "x" * 12_000_000)]
    got = {(r["doc_id"], r["n_shingles"] > 0, r["component_id"], r["kept"]) for r in near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert got == {(1, True, 1, True), (None, True, None, True), (2, True, 2, True), (3, True, 2, False), (4, True, 4, True), (5, False, 5, True), (6, True, 6, True)}
