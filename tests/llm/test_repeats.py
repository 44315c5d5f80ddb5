"""op1 and op9: against brute force; the sorting and parsing they are named for."""

import random

import numpy as np
import pytest

from quadlets.llm.op01_substring_dedup import Reference, follow, parse, substring_dedup
from quadlets.llm.op09_suffix_dedup import blind_trie, deep_shallow, suffix_array, suffix_dedup


def brute(units_of, texts, window):
    seen, out = {}, {}
    for i in sorted(texts):
        units = units_of(texts[i])
        hit, new = [False] * len(units), []
        for k in range(len(units) - window + 1):
            w = tuple(units[k : k + window])
            if seen.get(w, i) < i:
                hit[k : k + window] = [True] * window
            else:
                new.append(w)
        for w in new:
            seen.setdefault(w, i)
        out[i] = (len(units), sum(hit), [u for u, h in zip(units, hit) if not h])
    return out


def test_substring_dedup(docs, texts):
    want = brute(lambda t: (t or "").encode().split(), texts, 50)
    got = {r.doc_id: r for r in substring_dedup(docs).collect()}
    assert len(got) == len(texts) and sum(r.n_removed for r in got.values()) > 500
    for i, (n, gone, kept) in want.items():
        assert (got[i].n_words, got[i].n_removed, got[i].kept_text) == (n, gone, b" ".join(kept).decode())
        assert sum(s.end - s.start for s in got[i].spans) == gone


def test_suffix_dedup(docs, texts):
    want = brute(lambda t: (t or "").encode(), texts, 50)
    got = {r.doc_id: r for r in suffix_dedup(docs).collect()}
    for i, (n, gone, kept) in want.items():
        assert (got[i].n_bytes, got[i].n_removed, bytes(got[i].kept)) == (n, gone, bytes(kept))


def test_ties_nulls_and_carry(spark, empty):
    long = " ".join(f"x{i}" for i in range(80))
    rows = [(1, long), (1, long), (None, long), (2, None), (3, long)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(((r.doc_id is None, r.doc_id or 0, r.n_removed) for r in substring_dedup(df).collect()))
    assert got == [(False, 1, 0), (False, 1, 0), (False, 2, 0), (False, 3, 80), (True, 0, 80)]
    assert substring_dedup(empty, carry=("doc_id", "kept", "lang")).count() == 0
    assert suffix_dedup(empty).count() == 0


def test_greedy_parse():
    # reference 0..9 and 20..26; the text follows the first from 2 on for five words, then the second for four
    one, two = list(range(10)), list(range(20, 27))
    text = [90, 2, 3, 4, 5, 6, 22, 23, 24, 25, 91]
    words = np.array(one + two + text)
    got = parse(words, np.array([0, 10, 17]), np.array([10, 7, 11]), np.array([1, 2, 3]), 3)
    assert list(zip(*(x.tolist() for x in got))) == [(18, 2, 5), (23, 12, 4)]
    # blocks of the same owner are no reference; the first of two equal windows is the factor's
    assert len(parse(words, np.array([0, 10, 17]), np.array([10, 7, 11]), np.array([3, 3, 3]), 3)[0]) == 0
    assert Reference.of(np.array([9, 4, 9], np.uint64), np.arange(3)).look_up(np.array([9, 4, 5], np.uint64)).tolist() == [0, 1, -1]
    long = np.array([7] * 300 + [8] + [7] * 300)
    assert follow(long, np.array([0, 301]), np.array([301, 0]), np.array([300, 250])).tolist() == [300, 250]


def test_boundary_windows():
    # the greedy factor ends after "c", but "b c d" starts elsewhere in the reference
    words = np.array([1, 2, 3, 9, 2, 3, 4, 8, 1, 2, 3, 4])
    here, there, n = parse(words, np.array([0, 4, 8]), np.array([4, 4, 4]), np.array([1, 2, 3]), 3)
    assert list(zip(here.tolist(), there.tolist(), n.tolist())) == [(8, 0, 3), (9, 4, 3)]


def thue_morse(n):
    return "".join("ab"[bin(i).count("1") % 2] for i in range(n))


def test_words_that_linear_hashes_confuse(spark):
    a = thue_morse(1024)
    b = a.translate(str.maketrans("ab", "ba"))
    base = [f"x{i}" for i in range(49)]
    rows = [(1, " ".join([*base[:20], a, *base[20:]])), (2, " ".join([*base[:20], b, *base[20:]])), (3, a), (4, b)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert [r.n_removed for r in substring_dedup(df).collect()] == [0] * 4
    got = {r.doc_id: r.n_removed for r in suffix_dedup(df).collect()}
    want = brute(lambda t: t.encode(), dict(rows), 50)
    assert got == {i: want[i][1] for i in got}


def test_long_texts_cross_blocks(spark):
    rng = random.Random(5)
    shared = [f"s{rng.randrange(10**6)}" for _ in range(150)]
    rows = []
    for i in range(3):
        w = [f"w{rng.randrange(10**6)}" for _ in range(170_000)]  # more than one block of 1 << 17 words
        at = (1 << 17) - 30 - i * 20
        w[at : at + 150] = shared
        rows.append((i, " ".join(w)))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: (r.n_removed, [(s.start, s.end) for s in r.spans]) for r in substring_dedup(df).collect()}
    assert got == {0: (0, []), **{i: (150, [((1 << 17) - 30 - i * 20, (1 << 17) + 120 - i * 20)]) for i in (1, 2)}}


def test_ids_must_be_integers(spark):
    with pytest.raises(TypeError):
        substring_dedup(spark.createDataFrame([("a", "x")], "doc_id string, text string"))


@pytest.mark.parametrize("seed", range(8))
def test_suffix_array(seed):
    rng = random.Random(seed)
    text = bytes(rng.choice(b"ab") for _ in range(200)) * (1 + seed % 2)
    assert suffix_array(text).tolist() == sorted(range(len(text)), key=lambda i: text[i:])


def test_deep_shallow_classes():
    text = b"the quick brown fox jumps over the lazy dog and runs; the quick brown fox jumps over the lazy cat and runs"
    order, classes = deep_shallow(np.frombuffer(text, np.uint8), np.arange(60), 40)
    keys = [text[p : p + 40] for p in order]
    assert keys == sorted(keys)
    assert [a == b for a, b in zip(keys, keys[1:])] == [a == b for a, b in zip(classes, classes[1:])]


def test_blind_trie():
    rng = random.Random(3)
    keys = [bytes(rng.choice(b"xyz") for _ in range(6)) for _ in range(200)]
    got = blind_trie(keys)
    assert [keys[c[0]] for c in got] == sorted(set(keys))
    assert all(keys[i] == keys[c[0]] for c in got for i in c) and sum(map(len, got)) == 200
