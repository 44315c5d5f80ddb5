"""Scores whole texts with a causal self-attention model over subword ids.

A text is the ids of its lower-cased words, each with a blank before it (so words part themselves), and an end id. Every id's
probability is `MODEL` parts the attention model's, given the ids before it, and the rest its add-one frequency in the
training documents; a text's score is the sum over its ids.

Word counts, for `n_known` and `base_score`, cover every training document: chunks of documents send each distinct word's
hash and count once to buckets of the hash space, and buckets answer the corpus counts of the words a chunk asked for, in
the order of their hashes and without them. So a frequent word costs a row per chunk, and no task holds all words. Counts of subword ids by the ids before them cover
all training documents as well; they shape the model's classes.

The attention weights learn from every id of every training document. The first job keeps the documents' ids; in each
of `ROUNDS` rounds all tasks start from the same weights, take steps over their share of the windows, and the mean of
their weights, by windows, is the next round's start. A task has enough texts for about `steps` steps; small corpora are
passed over again in one task until these are had. The weights depend on how the ids are dealt to tasks; one run has one set of weights.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.group import GroupedData

from quadlets.llm import tokens
from quadlets.llm.attention import BATCH, BEFORE, CONTEXT, Attention, before_counts
from quadlets.llm.common import U64, chunk_count, chunked, expand, release, slice_hashes, written

#: Rounds of training, Adam's rate in the first, and slices of a sum over tasks.
ROUNDS, RATE, SLICES = 6, 6e-3, 8
#: Weight of the attention model; the ids' frequency has the rest.
MODEL = 0.95
#: Slices of the table of id counts.
COUNT_SLICES = 64
#: Hash that stands for the end of a text.
END = U64(0xFFFFFFFFFFFFFFFF)


class Words:
    """The lower-cased words of some texts: distinct ones, their hashes, each word's number among them, words per text."""

    def __init__(self, texts: pa.Array) -> None:
        split = pc.ascii_split_whitespace(pc.ascii_lower(texts))
        coded = split.values.dictionary_encode()
        self.distinct = coded.dictionary.to_pylist()
        number, cut = coded.indices.to_numpy(zero_copy_only=False), np.asarray(split.offsets)
        if "" in self.distinct:  # what stands before a blank at the start, or after one at the end, is no word
            word = number != self.distinct.index("")
            cut = np.append(0, np.cumsum(word))[cut]
            number = number[word]
        self.number, self.count = number, np.diff(cut).astype(np.int64)
        raw = [w.encode() for w in self.distinct]
        stop = np.cumsum(np.fromiter(map(len, raw), np.int64, len(raw)))
        start = np.append(0, stop)[:-1]
        self.hashes = slice_hashes(np.frombuffer(b"".join(raw), np.uint8), start, stop) if raw else np.zeros(0, U64)

    def tokens(self) -> np.ndarray:
        """Where the texts' ends stand among all tokens (words and ends)."""
        return np.cumsum(self.count + 1) - 1

    def keys(self) -> tuple[np.ndarray, np.ndarray]:
        """Sorted hashes of the words that occur, the end's as the last, and the place of each of `distinct` among them."""
        some = np.unique(np.append(self.hashes[np.bincount(self.number, minlength=len(self.hashes)) > 0], END))
        return some, np.searchsorted(some, self.hashes)


def pieces(texts: pa.Array, most: int = 1 << 19) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about `most` bytes together."""
    lo = size = 0
    for i, n in enumerate(pc.binary_length(texts).to_pylist()):
        size += n
        if size >= most:
            yield lo, i + 1
            lo, size = i + 1, 0
    if lo < len(texts):
        yield lo, len(texts)


def text_column(table: pa.Table) -> pa.Array:
    """The texts of a table, empty for null."""
    return pc.fill_null(table.column("text").cast(pa.large_string()).combine_chunks(), "")


class Coder:
    """Subword ids of lower-cased words; the end id comes after the vocabulary's."""

    def __init__(self, path: str) -> None:
        self.end = tokens.tokenizer(path).get_vocab_size()
        self.total = self.end + 1
        self.cache = tokens.UnitCache(tokens.byte_level(path).words)

    def encode(self, words: Words) -> tuple[np.ndarray, np.ndarray]:
        """Ids of all texts one after the other, each with its end, and ids per text."""
        return Coded(self, words).texts(0, len(words.count))


class Coded:
    """Subword ids of some texts, made for ranges of texts; a distinct word is looked up once for all of them."""

    def __init__(self, coder: Coder, words: Words) -> None:
        ids = [b"" if not w else x for w, x in zip(words.distinct, coder.cache.values(words.distinct))]
        self.size = np.fromiter(map(len, ids), np.int64, len(ids)) // 4
        self.start = np.cumsum(self.size) - self.size
        self.pool = np.append(np.frombuffer(b"".join(ids), "<u4").astype(np.int64), coder.end)
        self.words, self.cut = words, np.append(0, np.cumsum(words.count))

    def texts(self, lo: int, hi: int) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the texts from lo to hi, one after the other, each with its end, and ids per text."""
        number, count = self.words.number[self.cut[lo] : self.cut[hi]], self.words.count[lo:hi]
        stop = np.cumsum(count + 1) - 1
        n, start = np.ones(len(number) + len(count), np.int64), np.full(len(number) + len(count), len(self.pool) - 1)
        word = np.ones(len(n), bool)
        word[stop] = False
        n[word], start[word] = self.size[number], self.start[number]
        per = np.add.reduceat(n, stop - count) if len(count) else n
        return self.pool[expand(start, n)], per


_coders: dict[str, Coder] = {}


def coder_for(path: str) -> Coder:
    """One per process, so its cache serves every task of a worker."""
    if path not in _coders:
        _coders[path] = Coder(path)
    return _coders[path]


def added(keys: list[np.ndarray], counts: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys, sorted, and their summed counts."""
    k, c = np.concatenate(keys), np.concatenate(counts)
    order = np.argsort(k, kind="stable")
    k, c = k[order], c[order]
    first = np.flatnonzero(np.append(True, k[1:] != k[:-1])) if len(k) else np.zeros(0, np.int64)
    return k[first], np.add.reduceat(c, first) if len(first) else c


def binary_rows(names: tuple[str, ...], rows: list[tuple]) -> pa.Table:
    """int32 columns; hashes and counts are binary."""
    return pa.table({n: pa.array([r[i] for r in rows], pa.binary() if n in ("hashes", "counts") else pa.int32()) for i, n in enumerate(names)})


def packed(counts: np.ndarray) -> bytes:
    """Counts with all lowest bytes first, then all second bytes, and so on: few are large, and zeros compress well."""
    return counts.astype("<i8").view(np.uint8).reshape(-1, 8).T.tobytes()


def unpacked(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, np.uint8).reshape(8, -1).T.copy().view("<i8").ravel()


def corpus_counts(parted: DataFrame, training: str, nb: int, path_of: Callable[[], str]) -> DataFrame:
    """bucket, chunk, hashes, counts: a chunk's distinct words with their counts in its training documents.

    Words of other documents are sent with a count of 0: they ask. Bucket -2 has ids and lengths of the training documents,
    in rows of about 512 KB of text; buckets -3, -4, ... have slices of the counts of ids by the ids before them.
    """

    def ask(key: tuple, table: pa.Table) -> pa.Table:
        texts = text_column(table)
        learn = np.array(table.column(training).to_pylist(), bool)
        coder = coder_for(path_of())
        words, kept = Words(texts), []
        h, at = words.keys()
        c = np.zeros(len(h), np.int64)
        np.add.at(c, at, np.bincount(words.number[np.repeat(learn, words.count)], minlength=len(at)))
        c[-1] += int(learn.sum())
        coded = Coded(coder, words)
        used = np.unique(coded.pool)
        pairs = np.zeros(len(used) * BEFORE, np.int64)
        row = np.zeros(coder.total, np.int64)
        row[used] = np.arange(len(used))
        for lo, hi in pieces(texts):
            if learn[lo:hi].any():
                ids, per = coded.texts(lo, hi)
                ids, per = ids[np.repeat(learn[lo:hi], per)], per[learn[lo:hi]]
                pairs += before_counts(ids, per, len(used), row)
                kept.append((-2, ids.astype(id_type(coder.total)).tobytes(), per.astype("<i4").tobytes()))
        cut = np.searchsorted((h >> U64(32)) * U64(nb) >> U64(32), np.arange(nb + 1, dtype=U64))
        rows = [(b, h[x:y].tobytes(), packed(c[x:y])) for b, (x, y) in enumerate(zip(cut[:-1], cut[1:])) if y > x]
        pairs, some = pairs[pairs > 0], (used[:, None] * BEFORE + np.arange(BEFORE)).ravel()[pairs > 0]
        cut = np.searchsorted(some, np.arange(COUNT_SLICES + 1) * -(-coder.total * BEFORE // COUNT_SLICES))
        rows += kept + [(-3 - b, some[x:y].astype("<i8").tobytes(), pairs[x:y].astype("<i8").tobytes()) for b, (x, y) in enumerate(zip(cut[:-1], cut[1:])) if y > x]
        release()
        return binary_rows(("bucket", "chunk", "hashes", "counts"), [(r[0], key[0].as_py(), *r[1:]) for r in rows])

    return parted.groupBy("__chunk").applyInArrow(ask, "bucket int, chunk int, hashes binary, counts binary")


def id_counts(asked: DataFrame, total: int) -> np.ndarray:
    """Counts of ids by the ids before them, (total, BEFORE), over all chunks: bounded by the vocabulary."""

    def add(key: tuple, table: pa.Table) -> pa.Table:
        k, c = added(*([np.frombuffer(x, "<i8") for x in table.column(n).to_pylist()] for n in ("hashes", "counts")))
        return binary_rows(("bucket", "hashes", "counts"), [(key[0].as_py(), k.tobytes(), c.tobytes())])

    out = np.zeros(total * BEFORE, np.int64)
    for r in asked.where("bucket <= -3").select("bucket", "hashes", "counts").groupBy("bucket").applyInArrow(add, "bucket int, hashes binary, counts binary").toLocalIterator():
        out[np.frombuffer(r.hashes, "<i8")] = np.frombuffer(r.counts, "<i8")
    return out.reshape(total, BEFORE)


def id_type(total: int) -> str:
    return "<u2" if total <= 1 << 16 else "<i4"


def id_texts(batches: Iterator[pa.RecordBatch], total: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Ids and lengths of the texts of each row of bucket -2."""
    for batch in batches:
        for h, c in zip(batch.column("hashes"), batch.column("counts")):
            yield np.frombuffer(h.as_py(), id_type(total)).astype(np.int64), np.frombuffer(c.as_py(), "<i4").astype(np.int64)


def task_sum(texts: DataFrame, total: int, work: Callable[[Iterator], tuple[float, np.ndarray]]) -> tuple[float, np.ndarray]:
    """Sums of the weight and the numbers that `work` makes of each task's texts; slices of the numbers are added apart."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        weight, numbers = work(id_texts(batches, total))
        if weight:
            for k, part in enumerate(np.array_split(numbers.astype(np.float32), SLICES)):
                yield pa.record_batch({"slice": pa.array([k], pa.int32()), "weight": pa.array([float(weight)]), "numbers": pa.array([part.tobytes()], pa.binary())})
        release()

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, list] = {}
        for batch in batches:
            for k, weight, x in zip(*(batch.column(i).to_pylist() for i in range(3))):
                part = sums.setdefault(k, [0.0, 0.0])
                part[0] += weight
                part[1] = part[1] + np.frombuffer(x, "<f4").astype(np.float64)
        for k, (weight, x) in sums.items():
            yield pa.record_batch({"slice": pa.array([k], pa.int32()), "weight": pa.array([weight]), "numbers": pa.array([x.tobytes()], pa.binary())})

    kind = "slice int, weight double, numbers binary"
    got = sorted(texts.select("hashes", "counts").mapInArrow(run, kind).repartitionById(SLICES, "slice").mapInArrow(add, kind).collect())
    return (got[0].weight, np.concatenate([np.frombuffer(r.numbers, "<f8") for r in got])) if got else (0.0, np.zeros(0))


def window_count(texts: DataFrame) -> int:
    """Training windows of all texts in bucket -2."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            n = sum(int((-(-np.frombuffer(c, "<i4") // CONTEXT)).sum()) for c in batch.column("counts").to_pylist())
            yield pa.record_batch({"n": pa.array([n], pa.int64())})

    return int(texts.select("counts").mapInArrow(run, "n long").agg(F.sum("n")).first()[0] or 0)


def learned(texts: DataFrame, pairs: np.ndarray, steps: int) -> tuple[Attention, int]:
    """The model after all rounds over the ids in `texts` (rows of bucket -2), and how many windows it was shown."""
    model, windows = Attention.for_counts(pairs), window_count(texts)
    passes, shown = max(1, -(-steps * BATCH // max(windows, 1))), 0
    texts = texts.coalesce(max(1, windows // (steps * BATCH)))  # a task takes about `steps` steps at least in all
    names = sorted(model.weights)
    for turn in range(ROUNDS if windows else 0):

        def work(rows: Iterator, turn: int = turn) -> tuple[float, np.ndarray]:
            mine = Attention(model.rows, model.kind, model.leaf, model.cut, {n: w.copy() for n, w in model.weights.items()})
            n = mine.descend((b for ids, lengths in rows for b in mine.share(ids, lengths, turn, ROUNDS, passes)), RATE * (1 - turn / ROUNDS) ** 0.5)
            return n, n * np.concatenate([(mine.weights[k] - model.weights[k]).ravel() for k in names])

        n, moved = task_sum(texts, len(pairs), work)
        if n:
            cut = np.cumsum([model.weights[k].size for k in names])[:-1]
            for k, d in zip(names, np.split(moved / n, cut)):
                model.weights[k] = (model.weights[k] + d.reshape(model.weights[k].shape)).astype(np.float32)
        shown += int(n)
    return model, shown


def answers(words: GroupedData) -> DataFrame:
    """__chunk, bucket, counts: the corpus counts of the words a chunk asked a bucket for. The chunk knows their hashes, which don't go back."""

    def answer(key: tuple, table: pa.Table) -> pa.Table:
        h, c, own = summed(table)
        out = binary_rows(("__chunk", "bucket", "counts"), [(k, key[0].as_py(), packed(c[np.searchsorted(h, x)])) for k, x in zip(table.column("chunk").to_pylist(), own)])
        release()
        return out

    return words.applyInArrow(answer, "__chunk int, bucket int, counts binary")


def lm_scores(docs: DataFrame, training: Column, vocabulary: str = "byte_bpe_50k.json", folder: str | None = None, model_weight: float = MODEL, steps: int = 600) -> DataFrame:
    """doc_id, trained_on, n_tokens, n_known, train_tokens, base_score, score of every row of docs.

    Tokens are the lower-cased words and one end. base_score: add-one word frequencies of the training documents. Both
    scores are log10 probabilities of the whole text. A null text is its end alone; repeated rows score alike (to single precision); a null
    doc_id stays null; without training documents all counts are 0 and the attention weights stay as they begin; an empty
    table gives an empty result. Other columns are ignored.
    """
    n = chunk_count(docs)
    nb = 2 * n

    def path_of() -> str:
        return tokens.vocabulary(vocabulary, folder)

    parted = chunked(docs.select("doc_id", "text", F.coalesce(training, F.lit(False)).alias("__train")), n)
    asked = written(corpus_counts(parted, "__train", nb, path_of), "word-counts", compression="zstd")

    def total(key: tuple, table: pa.Table) -> pa.Table:
        _, c, _ = summed(table)
        return pa.table({"n": pa.array([int(c.sum())], pa.int64()), "v": pa.array([int((c > 0).sum())], pa.int64())})

    words = asked.where("bucket >= 0").repartitionById(nb, "bucket").groupBy("bucket")
    sums = words.applyInArrow(total, "n long, v long").agg(F.sum("n").alias("n"), F.sum("v").alias("v")).first()
    n_all, v_all = int(sums.n or 0), int(sums.v or 0)
    pairs = id_counts(asked, coder_for(path_of()).total)
    model, _ = learned(asked.where("bucket = -2"), pairs, steps)
    counts = pairs.sum(1)
    frequency = np.log((counts + 1) / (counts.sum() + len(counts))).astype(np.float32)

    def finish(key: tuple, table: pa.Table, replies: pa.Table) -> pa.Table:
        texts, coder = text_column(table), coder_for(path_of())
        words = Words(texts)
        h, at = words.keys()
        c = np.concatenate([np.zeros(0, np.int64), *map(unpacked, replies.sort_by("bucket").column("counts").to_pylist())])
        if len(c) != len(h):
            raise ValueError(f"asked for {len(c)} words, read {len(h)}: the documents are not the same at each reading")
        first, stop = words.tokens() - words.count, words.tokens()
        word = np.ones(len(words.number) + len(words.count), bool)  # each text's words, then its end
        word[stop] = False
        place = np.full(len(word), len(h) - 1)
        place[word] = at[words.number]
        n_known = np.add.reduceat((c > 0).astype(np.int64)[place], first)
        base = np.add.reduceat(np.log10((c + 1) / (n_all + v_all + 1))[place], first)
        coded, score = Coded(coder, words), [np.zeros(0)]
        for lo, hi in pieces(texts):
            ids, per = coded.texts(lo, hi)
            by_model = model.score(ids, per)
            mixed = np.logaddexp(by_model + np.float32(math.log(model_weight)), frequency[ids] + np.float32(math.log(1 - model_weight)))
            score.append(np.add.reduceat(mixed.astype(np.float64), np.cumsum(per) - per) / math.log(10))
        cols = [words.count + 1, n_known, base, np.concatenate(score)]
        release()
        return pa.table({"doc_id": table.column("doc_id"), "trained_on": table.column("__train"), "n_tokens": pa.array(cols[0]), "n_known": pa.array(cols[1]), "train_tokens": pa.array(np.full(len(table), n_all, np.int64)), "base_score": pa.array(cols[2]), "score": pa.array(cols[3])})

    replies = answers(words).repartitionById(n, "__chunk")
    kind = docs.schema["doc_id"].dataType.simpleString()
    return parted.groupBy("__chunk").cogroup(replies.groupBy("__chunk")).applyInArrow(finish, f"doc_id {kind}, trained_on boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double")


def summed(table: pa.Table) -> tuple[np.ndarray, np.ndarray, list[np.ndarray]]:
    """Distinct hashes, their summed counts, and each row's own hashes."""
    own = [np.frombuffer(x, "<u8") for x in table.column("hashes").to_pylist()]
    h, c = added(own, [unpacked(x) for x in table.column("counts").to_pylist()])
    return h, c, own


def op10_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    held = F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 7 == 2, F.lit(False))
    out = lm_scores(docs, ~held)
    return out.select("doc_id", (~F.col("trained_on")).alias("held_out"), "n_tokens", "n_known", "train_tokens", "base_score", "score")
