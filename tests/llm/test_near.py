"""op2: sketches, components and links against all pairs."""

import itertools
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from quadlets.llm.components import components
from quadlets.llm.op02_near_dedup import BUCKETS, band_keys, estimate, exact_sets, linked_in_blocks, near_duplicates, packed_texts, registers, shared_bands, shingle_sets, sketches


def shingles(text, size):
    w = bytes(c + 32 if 65 <= c <= 90 else c for c in (text or "").encode()).split()
    return frozenset(tuple(w[i : i + size]) for i in range(len(w) - size + 1)) if len(w) >= size else frozenset([tuple(w)] if w else [])


def brute(texts, size, percent):
    sets = {i: shingles(t, size) for i, t in texts.items()}
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in sets:
        for j in sets:
            if i < j and sets[i] and sets[j] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j]):
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), find(i)) for i in sets}


def test_against_all_pairs(docs, texts):
    for size in (2, 5):
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates(docs, size).collect()}
        assert got == brute(texts, size, 80)


def test_group_of_near_copies(spark):
    base = [f"t{i}" for i in range(120)]
    rows = [(i, " ".join(base[: 40 + i % 3] + [f"e{i}"] + base[41 + i % 3 :])) for i in range(80)] + [(200, None), (None, " ".join(base))]
    texts = {i: t for i, t in rows if i is not None}
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_duplicates(spark.createDataFrame(rows, "doc_id long, text string")).collect() if r.doc_id is not None}
    assert got == brute(texts, 2, 80)


def test_empty(empty):
    assert near_duplicates(empty).count() == 0


def test_estimate_and_bands():
    rng = np.random.default_rng(1)
    common = [f"c{i}" for i in range(300)]
    a, b = " ".join(common + [f"a{i}" for i in range(30)]), " ".join(common + [f"b{i}" for i in range(30)])
    d, h, _ = shingle_sets([a.encode(), b.encode(), b"one", b"one"], 1)
    reg = registers(d, h, 4)
    assert reg.shape == (4, BUCKETS)
    assert abs(float(estimate(reg[0], reg[1])) - 300 / 360) < 0.12
    keys = band_keys(reg)
    assert (keys[2] == keys[3]).all() and (keys[0] == keys[1]).any() and not (keys[0] == keys[2]).any()
    assert rng is not None


def test_words_that_linear_hashes_confuse(spark):
    a = "".join("ab"[bin(i).count("1") % 2] for i in range(1024))
    b = a.translate(str.maketrans("ab", "ba"))
    got = {r.doc_id: r.component_id for r in near_duplicates(spark.createDataFrame([(3, a), (4, b), (5, a.upper())], "doc_id long, text string")).collect()}
    assert got == {3: 3, 4: 4, 5: 3}


def test_exact_sets():
    assert exact_sets([b"A b  a B", b"a", b""], 2) == [{(0, 1), (1, 0)}, {(0,)}, set()]


def test_recall_of_planted_pairs(spark):
    """400 pairs just above the threshold, the rest of each pair's words its own."""
    rows = []
    for i in range(400):
        common = [f"c{i}x{k}" for k in range(81)]  # 81 shared of 101 different single words: 0.802
        rows += [(2 * i, " ".join(common + [f"a{i}x{k}" for k in range(10)])), (2 * i + 1, " ".join(common + [f"b{i}x{k}" for k in range(10)]))]
    got = near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), shingle=1).collect()
    assert sum(r.component_id == r.doc_id - r.doc_id % 2 for r in got) == 800


def test_links_in_blocks(spark):
    """Near pairs within a band of many components, compared in several small blocks: the links join the same components."""
    base = [f"t{i}" for i in range(100)]
    rng = np.random.default_rng(3)
    rows = []
    for i in range(60):
        w = list(base)
        for k in rng.choice(100, 2 + i % 4, replace=False):
            w[k] = f"u{i // 2}x{k}"
        rows.append((i, " ".join(w)))
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    known = sketches(docs, 2).selectExpr("doc_id as id", "n_shingles as n", "sketch").join(packed_texts(docs), "id").persist()
    keys = {r.id: band_keys(np.frombuffer(r.sketch, np.uint16).reshape(1, -1))[0] for r in known.collect()}
    sets = {i: shingles(t, 2) for i, t in rows}
    like = [(a, b, int(np.flatnonzero(keys[a] == keys[b])[0])) for a, b in itertools.combinations(range(60), 2) if (keys[a] == keys[b]).any() and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b])]
    # the band that is the first common one of most similar pairs
    band = Counter(int(keys[a][k]) for a, b, k in like).most_common(1)[0][0]
    mine = [i for i, k in keys.items() if band in k]
    open_ = known.where(F.col("id").isin(mine)).selectExpr(f"{band}L as band", "id", "n", "id as component")
    want = {(a, b) for a, b, k in like if keys[a][k] == band}
    assert len(mine) > 3 and len(want) > 1

    def classes(links):
        label = {i: i for i in mine}
        for a, b in links:
            old, new = max(label[a], label[b]), min(label[a], label[b])
            label = {i: new if x == old else x for i, x in label.items()}
        return label

    for block in (2048, 3):
        got = {tuple(r) for r in linked_in_blocks(open_, known.drop("n"), 2, 80, block=block).collect()}
        assert got <= want and classes(got) == classes(want)


def test_chunks_of_classes(docs, texts):
    found = sketches(docs, 2).where("n_shingles > 0").groupBy("text_key").agg(F.min(F.struct(F.col("doc_id").alias("rep"), "n_shingles", "sketch")).alias("m")).select("m.*").persist()
    one, many = (sorted(map(tuple, shared_bands(found, chunk=c).collect())) for c in (1000, 7))
    assert one == many and one
    with pytest.raises(TypeError):
        near_duplicates(docs.withColumn("doc_id", F.col("doc_id").cast("string")))


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(100, 90), (90, 95), (7, 7)], "a long, b long")
    for one_task in (0, 1000):
        got = dict(map(tuple, components(edges, one_task=one_task).collect()))
        assert got == {**{i: 0 for i in range(41)}, 90: 90, 95: 90, 100: 90}
    assert components(edges.limit(0)).count() == 0


def test_components_do_not_stop_early(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(12)], "a long, b long").coalesce(1)
    with pytest.raises(RuntimeError):
        components(edges, most_rounds=1, one_task=0)
