"""op10: replies hold counts alone, a chunk's words are taken apart once, attention without shift by the maximum."""

import zlib

import numpy as np
import pyarrow as pa
import pytest

from quadlets.llm import op10_lm_scoring as op10
from quadlets.llm import tokens
from quadlets.llm.attention import BEFORE, Attention, before_counts


def test_replies_hold_counts_alone(spark):
    rng = np.random.default_rng(2)
    hashes = [np.unique(rng.integers(0, 3000, 1500).astype("<u8") * np.uint64(0x9E3779B97F4A7C15)) for _ in range(3)]
    counts = [rng.zipf(2.0, len(h)).clip(0, 1 << 40) - 1 for h in hashes]
    rows = [(5, k, bytearray(h.tobytes()), bytearray(op10.packed(c))) for k, (h, c) in enumerate(zip(hashes, counts))]
    words = spark.createDataFrame(rows, "bucket int, chunk int, hashes binary, counts binary").groupBy("bucket")
    got = {r["__chunk"]: r for r in op10.answers(words).collect()}
    every = {}
    for h, c in zip(hashes, counts):
        for x, n in zip(h.tolist(), c.tolist()):
            every[x] = every.get(x, 0) + n
    for k, h in enumerate(hashes):
        assert set(got[k].asDict()) == {"__chunk", "bucket", "counts"} and got[k].bucket == 5
        assert op10.unpacked(got[k].counts).tolist() == [every[x] for x in h.tolist()]
        assert len(zlib.compress(got[k].counts, 1)) < 1.5 * len(h)


def test_texts_by_ranges_have_the_ids_of_all(texts):
    column = pa.array([t or "" for t in texts.values()] + ["", " x ", "THE the"], pa.large_string())
    coder = op10.coder_for(tokens.vocabulary("byte_bpe_50k.json"))
    words = op10.Words(column)
    coded = op10.Coded(coder, words)
    cuts = [0, 1, 1, 7, 30, len(column)]
    parts = [coded.texts(a, b) for a, b in zip(cuts, cuts[1:])]
    each = [coder.encode(op10.Words(column[i : i + 1])) for i in range(len(column))]
    for k in (0, 1):
        assert np.concatenate([p[k] for p in parts]).tolist() == np.concatenate([e[k] for e in each]).tolist()
    h, at = words.keys()
    assert (np.diff(h.astype(object)) > 0).all() and h[-1] == op10.END
    assert all(h[i] == x for w, i, x in zip(words.distinct, at, words.hashes) if w) and len(h) == len([w for w in words.distinct if w]) + 1


def test_pairs_of_the_ids_in_use(texts):
    ids, lengths = np.array([7, 900, 7, 7, 41, 900, 3]), np.array([3, 0, 4])
    used = np.unique(ids)
    row = np.zeros(1000, np.int64)
    row[used] = np.arange(len(used))
    whole = before_counts(ids, lengths, 1000).reshape(1000, BEFORE)
    assert (before_counts(ids, lengths, len(used), row).reshape(-1, BEFORE) == whole[used]).all() and whole.sum() == 7


def test_documents_that_change_between_readings_are_an_error(spark):
    from pyspark.sql import functions as F

    docs = spark.createDataFrame([(i, f"a{i} b c") for i in range(20)], "doc_id long, text string")
    read = spark.sparkContext.accumulator(0)

    @F.udf("string")
    def other(text):
        read.add(1)
        return text + " ".join(f" {np.random.default_rng().integers(1 << 40)}" for _ in range(int(np.random.default_rng().integers(1, 50))))

    changing = docs.withColumn("text", other.asNondeterministic()("text"))
    with pytest.raises(Exception, match="not the same at each reading"):
        op10.lm_scores(changing, F.col("doc_id") > 3, steps=1).collect()


def test_attention_without_shift():
    """Logits of the attention that can't leave float32's exponentials are not shifted; larger ones are."""
    ids = np.random.default_rng(6).integers(0, 50, 600)
    lengths = np.array([200, 0, 400])
    m = Attention.for_counts(before_counts(ids, lengths, 60).reshape(-1, BEFORE))
    m.descend(m.share(ids, lengths, 0, 1, 20), 1e-2)
    tables = m.tables()
    x, _ = m.windows(ids, lengths)
    assert m.steady(tables)
    shifted, plain = (m.forward(x, 32, tables, m.mask(32), s)[-1] for s in (False, True))
    assert np.allclose(shifted, plain, atol=1e-5)
    m.weights["query"] *= 1000
    assert not m.steady(m.tables()) and np.isfinite(m.score(ids, lengths)).all()


def test_gradient_is_the_slope_of_the_loss():
    ids = np.random.default_rng(9).integers(0, 40, 500)
    lengths = np.array([130, 370])
    m = Attention.for_counts(before_counts(ids, lengths, 45).reshape(-1, BEFORE))
    m.descend(m.share(ids, lengths, 0, 1, 10), 1e-2)
    batch = next(m.share(ids, lengths, 0, 1, 1))
    _, grads = m.gradient(*batch)
    for name, g in grads.items():
        w, step = m.weights[name], np.float32(1e-2) * g / np.abs(g).max()
        m.weights[name] = w + step
        above, _ = m.gradient(*batch)
        m.weights[name] = w - step
        below, _ = m.gradient(*batch)
        m.weights[name] = w
        assert abs((above - below) / 2 - float((g * step).sum())) < 0.02 * float((g * step).sum()) + 1e-6, name
