"""op3 to op8 and op10, and the pipeline: brute force, round trips and held-out accuracy."""

import hashlib
import math
import re
import zlib
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from quadlets.llm import tokens
from quadlets.llm.attention import BEFORE, CONTEXT, Attention, before_counts
from quadlets.llm.op03_media import document_media, interleave, media_features, parse, payload_of, png, resolve, samples
from quadlets.llm.op04_decontamination import decontaminate
from quadlets.llm.op05_token_counts import Spliced, token_counts
from quadlets.llm.op06_token_files import document_index, read_token_files, write_token_files
from quadlets.llm.op07_language_id import UNKNOWN, RankOrder, counted, held_out, language_id, top_ranked
from quadlets.llm.op08_packing import best_pattern, pack, plan_slots
from quadlets.llm.op10_lm_scoring import lm_scores

ODD = ["a  b", "a \x1c b", "x<|endoftext|> y <|endoftext|>", "<|ENDOFTEXT|> Z", "a  b   c\n\n d", "é é ́x", "  lead", "trail  ", "\n\n", "it's I'LL we'RE", "١٢٣ 12a3", "a\u0085b c", "x ​ y", "ÀÉ İ ẞ", ""]


def library_ids(name, texts):
    tok = tokens.tokenizer(tokens.vocabulary(name))
    return [e.ids for e in tok.encode_batch(texts, add_special_tokens=False)]


def crc(ids):
    return zlib.crc32(np.array(ids, "<u4").tobytes())


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_ids_equal_the_library(name, texts):
    every = ODD + [t or "" for t in texts.values()]
    got = [np.frombuffer(x, "<u4").tolist() for x in tokens.ids_bytes(tokens.vocabulary(name), every)]
    assert got == library_ids(name, every)


def test_png_round_trip():
    for text in (b"", b"x", b"y" * 64, bytes(range(256)) * 3):
        payload = payload_of(text)
        assert len(payload) % 64 == 0 and payload.startswith(text) and samples(png(payload)) == payload
    with pytest.raises(ValueError):
        samples(png(payload)[:-20] + b"0" * 20)


def test_document_media(docs, texts, empty):
    store = document_media(docs).persist()
    got = {r.doc_id: r for r in resolve(interleave(store.select("doc_id", "n_bytes", "html")), media_features(store)).collect()}
    assert len(got) == len(texts)
    for i, t in texts.items():
        p = payload_of((t or "").encode())
        assert (got[i].payload_bytes, got[i].payload_sha256, got[i].tail_crc32) == (len(p), hashlib.sha256(p).hexdigest(), zlib.crc32(p[-64:]))
        assert (got[i].position, got[i].caption) == (1, f"{len((t or '').encode())} bytes")
        media, x = png(p), np.frombuffer(p, np.uint8).reshape(-1, 64)
        assert (got[i].media_bytes, got[i].media_sha256) == (len(media), hashlib.sha256(media).hexdigest())
        sums = [sum(row[c] for row in x.tolist()) for c in range(64)]
        bits = "".join("1" if 64 * v > sum(sums) else "0" for v in sums)
        bins = Counter(b >> 4 for b in p)
        assert got[i].feature == f"{len(x)};{sum(sums)};{int(bits, 2):016x};{','.join(str(bins[k]) for k in range(16))}"
    assert document_media(empty).count() == 0


def test_parse_keeps_order_and_captions():
    items = parse('<p>one</p><script>no</script><figure><img src="a.png"><img src="b.png" alt="B"><figcaption>both &amp; all</figcaption></figure>two<img src="c.png" alt="C">')
    assert [(x["kind"], x["text"] or x["reference"], x["caption"]) for x in items] == [("text", "one", None), ("media", "a.png", "both & all"), ("media", "b.png", "both & all"), ("text", "two", None), ("media", "c.png", "C")]
    assert [x["position"] for x in items] == list(range(5)) and parse(None) == []


def test_resolve_with_clashing_columns_and_repeated_rows(spark, tmp_path):
    html = '<p>a</p><img src="media:sha256:d1" alt="one"><p>b</p><img src="media:sha256:d2">'
    pages = spark.createDataFrame([(1, html, "x", 9, "c", "f")] * 2 + [(None, None, "x", 9, "c", "f")], "page_id long, html string, digest string, position int, caption string, feature string")
    store = spark.createDataFrame([("d1", "f1"), ("d2", "f2")], "digest string, feature string")
    resolve(interleave(pages), store).write.parquet(str(tmp_path / "out"))  # no column comes twice
    got = sorted((r.page_id, r.position, r.caption or "", r.feature) for r in spark.read.parquet(str(tmp_path / "out")).collect())
    assert got == [(1, 1, "one", "f1")] * 2 + [(1, 3, "", "f2")] * 2


def test_pages_keep_their_order(spark, tiny):
    """Every page of the given table: items stand in order, and text and media are as a plain parse finds them."""
    pages = spark.read.parquet(f"{tiny}/pages.parquet")
    rows = interleave(pages, html="html").collect()
    plain = {r[0]: r.html for r in pages.select(pages.columns[0], "html").collect()}
    assert len(rows) == len(plain)
    for r in rows:
        assert [x.position for x in r["items"]] == list(range(len(r["items"])))
        assert [(x.kind, x.text, x.reference) for x in r["items"]] == [(x["kind"], x["text"], x["reference"]) for x in parse(plain[r[0]])]


def test_unresolved_reference(spark):
    pages = spark.createDataFrame([(1, '<img src="x.png">', "c"), (2, None, "c")], "page_id long, html string, digest_ string")
    none = spark.createDataFrame([], "digest string, feature string")
    assert [(r.page_id, r.reference, r.feature) for r in resolve(interleave(pages), none).collect()] == [(1, "x.png", None)]


def test_decontaminate(spark, docs, texts, empty):
    t = {i: (x or "").split() for i, x in texts.items()}
    items = [(1, " ".join(t[20][100:140])), (2, " ".join(t[20][300:305]).upper()), (3, None), (4, ""), (4, " ".join(t[0][:20])), (5, "never seen words in any of the documents that are here today friends")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    word = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    low = lambda x: word.findall(bytes(c + 32 if 65 <= c <= 90 else c for c in (x or "").encode()))
    for size in (512 << 10, 60):
        got = {r.doc_id: r for r in decontaminate(docs, bench, item_bytes=size).collect()}
        for i, x in texts.items():
            u = low(x)
            hit, found = [0] * len(u), set()
            for item, text in items:
                w = low(text)
                n = min(13, len(w))
                for k in range(len(w) - n + 1 if n else 0):
                    for p in range(len(u) - n + 1):
                        if u[p : p + n] == w[k : k + n]:
                            found.add(str(item))
                            hit[p : p + n] = [1] * n
            assert (got[i].n_words, got[i].n_hit, got[i]["items"]) == (len(u), sum(hit), sorted(found))
    assert decontaminate(empty, bench).count() == 0
    assert decontaminate(docs, bench.limit(0)).where("contaminated").count() == 0


def test_token_counts(docs, texts, empty):
    got = {r.doc_id: (r.n_bytes, r.n_tokens) for r in token_counts(docs).collect()}
    want = library_ids("word_bpe_49k.json", [t or "" for t in texts.values()])
    assert got == {i: (len((t or "").encode()), len(w)) for (i, t), w in zip(texts.items(), want)}
    assert token_counts(empty).count() == 0


def test_splice(texts):
    long = [texts[20], "x" * 3000, " ".join(ODD) + " word" * 900]
    s = Spliced(tokens.vocabulary("word_bpe_49k.json"), chunk=200, overlap=4)
    assert s(long).tolist() == [len(x) for x in library_ids("word_bpe_49k.json", long)]
    assert s.widened > 0
    wide = "　".join(["漢字 it's", "x" * 40, "ñandú."] * 400)  # white space that isn't ASCII parts chunks as well
    s = Spliced(tokens.vocabulary("word_bpe_49k.json"), chunk=500, overlap=60)
    assert s.count(wide) == len(library_ids("word_bpe_49k.json", [wide])[0]) and s.widened == 0


def test_counts_above_the_default_chunk(spark):
    rows = [(1, "word, and another one; " * 9000), (2, "x" * 100_000), (3, "​".join(["ab"] * 30_000)), (None, "null id"), (1, "a b")]
    got = token_counts(spark.createDataFrame(rows, "doc_id long, text string").withColumn("n_tokens", F.lit("clash"))).collect()
    assert sorted(r.n_tokens for r in got) == sorted(map(len, library_ids("word_bpe_49k.json", [t for _, t in rows])))


def test_token_files(spark, docs, texts, tmp_path):
    path = str(tmp_path / "ids")
    write_token_files(docs, path, parts=3)
    want = [x + [2] for x in library_ids("word_bpe_49k.json", [t or "" for t in texts.values()])]
    start = np.cumsum([0] + [len(x) for x in want])
    got = {r.doc_id: (r.start, r.n_tokens, r.ids_crc32) for r in document_index(spark, path).collect()}
    assert got == {i: (int(start[k]), len(want[k]), crc(want[k])) for k, i in enumerate(texts)}
    assert read_token_files(spark, path, ("doc_id", "n_tokens")).where("doc_id = 20").first().n_tokens == len(want[20])


def test_token_files_of_odd_tables(spark, empty, tmp_path):
    """Null and repeated ids, an empty table, and as many files as Spark makes."""
    rows = [(2, "b c"), (None, "last"), (1, "a"), (2, "b c"), (1, None)]
    write_token_files(spark.createDataFrame(rows, "doc_id long, text string").withColumn("ids", F.lit("clash")), str(tmp_path / "x"))
    got = sorted((r.start, r.doc_id is None, r.n_tokens) for r in document_index(spark, str(tmp_path / "x")).collect())
    assert sum(n for _, _, n in got) == got[-1][0] + got[-1][2] and got[-1][1] and [x[1] for x in got] == [False] * 4 + [True]
    write_token_files(empty, str(tmp_path / "y"))
    assert document_index(spark, str(tmp_path / "y")).count() == 0


def test_language_id(spark, empty):
    en, de = "the house and the garden of the old man with that thing", "das haus und der garten von dem alten mann mit jenem ding"
    rows = [(i, (en if i % 2 else de) + f" {i}", "en" if i % 2 else "de") for i in range(20)] + [(20, None, "en"), (21, "123 !!", "de"), (22, en, None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string").withColumn("lang_pred", F.lit("clash"))
    got = {r.doc_id: r for r in language_id(df, F.col("doc_id") % 3 != 0).collect()}
    assert all(got[i].lang_pred == ("en" if i % 2 else "de") for i in range(20)) and got[22].lang_pred == "en"
    assert got[20].lang_pred == got[21].lang_pred == UNKNOWN and all(0 <= r.lang_score <= 1 for r in got.values())
    assert language_id(empty, F.lit(True)).count() == 0
    odd = spark.createDataFrame([(None, "²½Ⅷ", None), (1, en + " " + "und " * 200_000, None), (1, "², ", None)], "doc_id long, text string, lang string")
    both = {(r.text[:3], r.lang_pred) for r in language_id(df.drop("lang_pred").unionByName(odd), F.col("lang").isNotNull()).where("lang is null and text <> '" + en + "'").collect()}
    assert both == {("²½Ⅷ", UNKNOWN), ("the", "en"), ("², ", UNKNOWN)}


def test_held_out_languages(spark):
    """Accuracy on documents that were not learned from, against a plain version of the out-of-place measure."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang")
    rows = {r.doc_id: r for r in docs.collect()}
    held = {i: zlib.crc32(str(i).encode()) % 5 == 0 for i in rows}
    counts = {}
    for i, r in rows.items():
        if not held[i] and r.lang is not None:
            counts.setdefault(r.lang, Counter()).update(grams(r.text))
    ranks = {lang: {g: k for k, (g, _) in enumerate(ordered(c)[:400])} for lang, c in counts.items()}
    got = {r.doc_id: r for r in language_id(docs, ~held_out()).collect()}
    right = total = 0
    for i in [i for i in rows if held[i]]:
        own = ordered(Counter(grams(rows[i].text)))[:300]
        if not own:
            assert got[i].lang_pred == UNKNOWN
            continue
        away = {lang: sum(min(abs(t[g] - k), len(t)) if g in t else len(t) for k, (g, _) in enumerate(own)) / len(own) / len(t) for lang, t in ranks.items()}
        best = min(sorted(away), key=away.get)
        assert abs(away[best] - away[got[i].lang_pred]) < 1e-9
        if rows[i].lang is not None:
            total += 1
            right += got[i].lang_pred == rows[i].lang
    assert right >= 0.9 * total > 0


def grams(text):
    words = "".join(c if c.isalpha() else " " for c in (text or "").lower()).split()
    line = " " + " ".join(words) + " " if words else ""
    return [line[i : i + k] for k in (1, 2, 3) for i in range(len(line) - k + 1) if line[i : i + k] != " "]


def ordered(counts):
    return sorted(counts.items(), key=lambda x: (-x[1], sum(ord(c) << 21 * (len(x[0]) - 1 - i) for i, c in enumerate(x[0]))))


def test_out_of_place():
    profile = top_ranked(*counted("aaa bbb"), 10)
    model = RankOrder({"x": profile, "y": top_ranked(*counted("zzz"), 10)}, text_top=10)
    assert model.distances("aaa bbb").tolist() == [0.0, 1.0] and model("...") == (UNKNOWN, 0.0)


def test_packing(docs, texts, empty):
    want = [x + [0] for x in library_ids("byte_bpe_50k.json", [t or "" for t in texts.values()])]
    rows = pack(docs).collect()
    by, seq = {}, {}
    for r in rows:
        by.setdefault(r.doc_id, []).append(r)
        seq.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for i, ids in zip(texts, want):
        at = 0
        for r in sorted(by[i], key=lambda r: r.start):
            assert (r.start, r.ids_crc32, r.doc_tokens) == (at, crc(ids[at : at + r.length]), len(ids))
            at += r.length
        assert at == len(ids)
    for s in seq.values():
        at = 0
        for offset, length in sorted(s):
            assert offset == at
            at += length
        assert at <= 1024
    assert len(seq) <= sum(map(len, want)) / 1024 * 1.02 + 2
    assert pack(empty).count() == 0


def test_column_generation():
    value, pattern = best_pattern(np.array([3, 5]), np.array([3.0, 5.5]), 11)
    assert value == 11.5 and pattern == {0: 2, 1: 1}
    rng = np.random.default_rng(2)
    lengths, demand = np.unique(rng.integers(1, 129, 5000), return_counts=True)
    slots = plan_slots(lengths, demand, 128)
    assert slots.sequences <= math.ceil((lengths * demand).sum() / 128) * 1.01 + 1


def test_lm_scores(docs, texts, empty):
    held = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i in texts}
    training = F.crc32(F.col("doc_id").cast("string").cast("binary")) % 7 != 2
    got = {r.doc_id: r for r in lm_scores(docs, training, steps=300).collect()}
    toks = {i: bytes(c + 32 if 65 <= c <= 90 else c for c in (t or "").encode()).split() + [None] for i, t in texts.items()}
    c = Counter(w for i, t in toks.items() if not held[i] for w in t)
    n, v = sum(c.values()), len(c)
    for i, t in toks.items():
        assert (got[i].n_tokens, got[i].n_known, got[i].train_tokens) == (len(t), sum(c[w] > 0 for w in t), n)
        assert abs(got[i].base_score - sum(math.log10((c[w] + 1) / (n + v + 1)) for w in t)) < 1e-6 * len(t)
        assert got[i].score < 0
    total = lambda k: sum(getattr(r, k) for r in got.values())
    # words without any order: nothing to learn beyond their frequencies, which the base knows exactly
    assert total("score") > 1.1 * total("base_score")
    assert lm_scores(empty, training, steps=1).count() == 0


def test_lm_beats_the_base_on_held_out_texts(spark):
    """Texts whose words mostly follow from the word before; null ids, repeated rows and clashing columns as well."""
    import random

    rng = random.Random(8)
    follows = {w: rng.randrange(300) for w in range(300)}

    def text():
        w, out = rng.randrange(300), []
        for _ in range(120):
            out.append(f"word{w}")
            w = follows[w] if rng.random() < 0.9 else rng.randrange(300)
        return " ".join(out)

    rows = [(i, text(), 5) for i in range(200)]
    rows += [(None, rows[0][1], 5), (300, rows[1][1], 5), (300, rows[1][1], 5), (301, "  ", 5), (302, None, 5)]
    df = spark.createDataFrame(rows, "doc_id long, text string, __chunk int")
    got = lm_scores(df, F.col("doc_id") % 5 != 0, steps=600).collect()
    held = [r for r in got if r.doc_id is not None and r.doc_id < 200 and r.doc_id % 5 == 0]
    assert len(got) == 205 and not any(r.trained_on for r in held)
    assert sum(r.score for r in held) > 0.8 * sum(r.base_score for r in held)
    a, b = (r for r in got if r.doc_id == 300)
    assert a.base_score == b.base_score and abs(a.score - b.score) < 1e-5 * abs(a.score)
    assert len({(r.n_tokens, round(r.score, 4)) for r in got if r.doc_id in (301, 302)}) == 1
    assert [r.trained_on for r in got if r.doc_id is None] == [False]


def model_of(ids):
    return Attention.for_counts(before_counts(ids, np.array([len(ids)]), int(ids.max()) + 10).reshape(-1, BEFORE))


def test_attention_is_causal_and_scores_once():
    rng = np.random.default_rng(0)
    ids = rng.integers(0, 50, 100)
    m = model_of(ids)
    whole = m.score(ids, np.array([70, 30]))
    changed = ids.copy()
    changed[60] = (changed[60] + 1) % 50
    again = m.score(changed, np.array([70, 30]))
    assert np.allclose(whole[:60], again[:60]) and np.allclose(whole[70:], again[70:]) and not np.allclose(whole[60:70], again[60:70])
    assert np.allclose(m.score(ids[70:], np.array([30])), whole[70:], atol=1e-5)


def test_attention_is_a_distribution_over_ids():
    """The probabilities of all ids at one place, seen and unseen, add up to one, before and after training."""
    rng = np.random.default_rng(4)
    ids = rng.integers(0, 40, 400)
    m = model_of(ids)
    for _ in range(2):
        start = ids[:20]
        each = [m.score(np.append(start, k), np.array([21]))[-1] for k in range(len(m.kind))]
        assert abs(np.exp(each).sum() - 1) < 1e-4
        m.descend(m.share(ids, np.array([400]), 0, 1, 30), 1e-2)


def test_attention_learns_order():
    """After training on a fixed cycle, each id is foretold by the one before it."""
    ids = np.tile(np.arange(30), 60)
    m = model_of(ids)
    before = m.score(ids, np.array([len(ids)])).mean()
    m.descend(m.share(ids, np.array([len(ids)]), 0, 1, 300), 1e-2)
    after = m.score(ids, np.array([len(ids)])).mean()
    assert after > before + 1 and after > -1


def test_attention_gradient():
    rng = np.random.default_rng(1)
    ids = rng.integers(0, 30, 96)
    m = model_of(ids)
    x, at = m.windows(ids, np.array([96]), CONTEXT)
    _, g = m.gradient(x, at, ids)
    for name in ("query", "key", "value", "self", "far", "out", "leaf", "embed"):
        w = m.weights[name]
        where = np.unravel_index(int(np.abs(g[name]).argmax()), w.shape)
        keep, step = w[where], np.float32(1e-2)
        w[where] = keep + step
        up = m.gradient(x, at, ids)[0]
        w[where] = keep - step
        down = m.gradient(x, at, ids)[0]
        w[where] = keep
        assert abs((up - down) / (2 * step) - g[name][where]) < 2e-3 + 0.05 * abs(g[name][where]), name


def test_pipeline(spark, docs, tmp_path):
    import corpus_pipeline

    folder = str(tmp_path)
    docs.drop("kept", "n_words").write.parquet(f"{folder}/documents.parquet")
    spark.createDataFrame([(1, " ".join(docs.where("doc_id = 20").first().text.split()[:200]))], "item_id long, text string").write.parquet(f"{folder}/benchmark.parquet")
    now, kept = spark.read.parquet(f"{folder}/documents.parquet"), []
    for name, stage in corpus_pipeline.STAGES:
        after = stage(spark, now, folder)
        path = f"{folder}/{name}"
        after.write.parquet(path)
        if name != "packing":
            assert sorted(after.columns) == sorted(now.columns)
        now = spark.read.parquet(path)
        kept.append({r[0] for r in now.select("doc_id").collect()})
    assert 5 not in kept[0] and 6 not in kept[0] and 12 not in kept[0] and len(kept[0]) == docs.count() - 3
    assert kept[1] < kept[0] and kept[2] <= kept[1] and kept[4] == kept[3] and 0 in kept[3]
    assert {r[0] for r in corpus_pipeline.run(spark, folder).select("doc_id").collect()} == kept[4]


def test_attention_learns_from_every_training_text(spark):
    from quadlets.llm import op10_lm_scoring as op10

    plain = [(i, f"common words number {i % 5} again") for i in range(900)]
    long = [(900 + i, " ".join(f"rare{i}x{k}" for k in range(400))) for i in range(3)]
    path = tokens.vocabulary("byte_bpe_50k.json")
    coder, df = op10.coder_for(path), spark.createDataFrame(plain + long + [(999, "heldout only zebra")], "doc_id long, text string")
    parted = df.selectExpr("doc_id", "text", "doc_id < 999 as train", "cast(doc_id % 3 as int) as __chunk")
    asked = op10.corpus_counts(parted, "train", 4, lambda: tokens.vocabulary("byte_bpe_50k.json")).persist()
    kept = asked.where("bucket = -2")
    want = [tokens.byte_level(path).tok.encode("".join(" " + w for w in t.split()), add_special_tokens=False).ids + [coder.end] for _, t in plain + long]
    got = [x.tolist() for ids, n in op10.id_texts(kept.toArrow().to_batches(), coder.total) for x in np.split(ids, np.cumsum(n)[:-1])]
    assert sorted(got) == sorted(want)
    pairs = op10.id_counts(asked, coder.total)
    assert pairs.sum(1).tolist() == np.bincount(np.concatenate(want), minlength=coder.total).tolist()
    model, shown = op10.learned(kept, pairs, 1)
    assert shown == op10.window_count(kept) == sum(-(-len(x) // CONTEXT) for x in want)
    begun = model.for_counts(pairs)
    assert all((model.weights["embed"][model.rows[i]] != begun.weights["embed"][model.rows[i]]).any() for i in np.flatnonzero(pairs.sum(1)) if i != coder.end)


def test_every_id_has_seventeen_inputs_before_it():
    from quadlets.llm.attention import STRIDE

    ids = np.random.default_rng(4).integers(0, 50, 4 * STRIDE)
    m = model_of(ids)
    whole = m.score(ids, np.array([len(ids)]))
    changed = ids.copy()
    at = 2 * STRIDE
    changed[at - 17] = (changed[at - 17] + 1) % 50
    assert CONTEXT >= 32 and CONTEXT - STRIDE >= 16
    assert m.score(changed, np.array([len(ids)]))[at] != whole[at]
