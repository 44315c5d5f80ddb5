"""Benchmark decontamination with a generalised suffix automaton of the normalised test items.

The automaton of all items' words is built once and sent to every task. Training words stream through it and the length
of the longest match is kept; where it reaches a window's length the words of that window are hit. Words that no item
has end every match at once, so only stretches of known words that are long enough are streamed at all.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from quadlets.llm.common import release, slice_hashes, text_bytes, written

WINDOW = 13
#: Items are taken in groups of at most this many bytes, so an automaton's size has a bound whatever the benchmark's.
ITEM_BYTES = 512 << 10

_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
#: A word byte is a digit, a letter or no ASCII.
_IN_WORD = np.zeros(256, bool)
_IN_WORD[[*range(0x30, 0x3A), *range(0x61, 0x7B), *range(0x80, 0x100)]] = True


def word_hashes(text: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Hashes, lowered bytes, starts and ends of the words of a text."""
    buf = _LOWER[np.frombuffer(text, np.uint8)]
    inside = _IN_WORD[buf].view(np.int8)
    edge = np.diff(inside, prepend=np.int8(0), append=np.int8(0))
    start, end = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
    return slice_hashes(buf, start, end), buf, start, end


class SuffixAutomaton:
    """Generalised suffix automaton over word numbers; `marks` holds, per state, the items with a window there."""

    def __init__(self, window: int = WINDOW) -> None:
        self.window = window
        self.next: list[dict[int, int]] = [{}]
        self.link, self.length = [-1], [0]
        self.marks: dict[int, dict[int, list]] = {}
        self.words: dict[bytes, int] = {}

    def _extend(self, last: int, word: int) -> int:
        nxt, link, length = self.next, self.link, self.length

        def split(p: int, q: int) -> int:
            """A copy of q that holds the shorter strings."""
            clone = len(nxt)
            nxt.append(dict(nxt[q]))
            link.append(link[q])
            length.append(length[p] + 1)
            link[q] = clone
            while p >= 0 and nxt[p].get(word) == q:
                nxt[p][word] = clone
                p = link[p]
            return clone

        if word in nxt[last]:
            q = nxt[last][word]
            return q if length[q] == length[last] + 1 else split(last, q)
        new = len(nxt)
        nxt.append({})
        link.append(0)
        length.append(length[last] + 1)
        p = last
        while p >= 0 and word not in nxt[p]:
            nxt[p][word] = new
            p = link[p]
        if p >= 0:
            q = nxt[p][word]
            link[new] = q if length[q] == length[p] + 1 else split(p, q)
        return new

    def numbers(self, text: bytes) -> list[int]:
        _, buf, start, end = word_hashes(text)
        raw = buf.tobytes()
        return [self.words.setdefault(raw[a:b], len(self.words)) for a, b in zip(start.tolist(), end.tolist())]

    def build(self, items: list[tuple[object, bytes]]) -> None:
        """Adds all items, then marks the states of their windows."""
        parts = [(i, self.numbers(t)) for i, t in items]
        for _, words in parts:
            last = 0
            for w in words:
                last = self._extend(last, w)
        for item, words in parts:
            size = min(self.window, len(words))
            if size:
                for end_state in self.walk(words, size):
                    if end_state is not None:
                        self.marks.setdefault(end_state, {}).setdefault(size, [])
                        if item not in self.marks[end_state][size]:
                            self.marks[end_state][size].append(item)
        self.least = min((s for m in self.marks.values() for s in m), default=0)
        self.sizes = sorted({s for m in self.marks.values() for s in m})
        known = list(self.words)
        if known:
            sep = np.frombuffer(b" ".join(known), np.uint8)
            size = np.array([len(w) for w in known])
            stop = np.cumsum(size + 1) - 1
            self.hashes = np.unique(slice_hashes(sep, stop - size, stop))
        else:
            self.hashes = np.zeros(0, np.uint64)

    def walk(self, words: list[int], size: int) -> Iterator[int | None]:
        """After each word, the state of the last `size` words if they occur in the items, else None."""
        nxt, link, length = self.next, self.link, self.length
        state = matched = 0
        for w in words:
            while state and w not in nxt[state]:
                state = link[state]
                matched = length[state]
            if w in nxt[state]:
                state = nxt[state][w]
                matched += 1
                while length[link[state]] >= size:  # the state of the suffix of `size` words
                    state = link[state]
                matched = min(matched, length[state])
            yield state if matched >= size else None

    def hits(self, text: bytes) -> tuple[int, np.ndarray, set]:
        """Words of the text, which are hit, and the items whose windows occur.

        Hashes only find the stretches that may be known; their words are then looked up by their bytes.
        """
        hashes, buf, start, end = word_hashes(text)
        n, hit, items = len(hashes), np.zeros(len(hashes) + 1, np.int32), set()
        if not n or not len(self.hashes):
            return n, hit[:n] > 0, items
        at = np.minimum(np.searchsorted(self.hashes, hashes), len(self.hashes) - 1)
        known = self.hashes[at] == hashes
        edge = np.diff(known.view(np.int8), prepend=np.int8(0), append=np.int8(0))
        first, stop = np.flatnonzero(edge == 1), np.flatnonzero(edge == -1)
        long = stop - first >= self.least
        raw = buf.tobytes() if long.any() else b""
        for a, b in zip(first[long].tolist(), stop[long].tolist()):
            words = [self.words.get(raw[x:y], -1) for x, y in zip(start[a:b].tolist(), end[a:b].tolist())]
            for size in self.sizes:
                if b - a < size:
                    break
                for i, state in enumerate(self.walk(words, size), a):
                    if state is not None and (found := self.marks.get(state, {}).get(size)):
                        hit[i - size + 1] += 1
                        hit[i + 1] -= 1
                        items.update(found)
        return n, np.cumsum(hit[:-1]) > 0, items


def automata(benchmark: DataFrame, window: int, item_bytes: int = ITEM_BYTES) -> Iterator[SuffixAutomaton]:
    """One automaton per group of items of about `item_bytes` together (an item that is longer makes it larger); the
    benchmark is read once, in the order of the groups, and the driver holds one group at a time."""
    groups = text_bytes(benchmark) // item_bytes + 1
    tagged = benchmark.select(F.col("item_id").alias("item"), F.col("text").alias("words"), F.pmod(F.xxhash64("item_id", "text"), F.lit(groups)).alias("g"))
    rows = tagged.where("words is not null").repartitionById(groups, F.col("g").cast("int")).toLocalIterator()
    some = False
    for _, part in groupby(rows, key=lambda r: r.g):
        made = SuffixAutomaton(window)
        made.build([(r.item, r.words.encode()) for r in part])
        some = True
        yield made
    if not some:
        made = SuffixAutomaton(window)
        made.build([])
        yield made


FOUND = [T.StructField("n_words", T.LongType()), T.StructField("n_hit", T.LongType()), T.StructField("items", T.ArrayType(T.StringType())), T.StructField("spans", T.ArrayType(T.LongType())), T.StructField("clean_text", T.StringType())]
KINDS = (pa.int64(), pa.int64(), pa.list_(pa.string()), pa.list_(pa.int64()), pa.string())


def mark(made: SuffixAutomaton, text: str | None, items: list[str] | None, spans: list[int] | None) -> tuple:
    """One document against one automaton; items and spans are what earlier groups of items have found."""
    raw = (text or "").encode()
    n, hit, found = made.hits(raw)
    for a, b in zip(spans[::2], spans[1::2]) if spans else ():
        hit[a:b] = True
    if not hit.any():
        return n, 0, [], [], text
    edge = np.flatnonzero(np.diff(hit.view(np.int8), prepend=np.int8(0), append=np.int8(0)))
    _, _, start, end = word_hashes(raw)
    keep, last = [], 0
    for a, b in zip(edge[::2], edge[1::2]):
        keep.append(raw[last : start[a]])
        last = end[b - 1]
    return n, int(hit.sum()), sorted({*map(str, found), *(items or ())}), edge.tolist(), b"".join([*keep, raw[last:]]).decode()


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, percent: int = 5, item_bytes: int = ITEM_BYTES) -> DataFrame:
    """All columns of docs, and n_words, n_hit, items, spans (word offsets, flat pairs), clean_text, contaminated.

    `contaminated`: some word is hit, and hit words are at least `percent` of 100 of all. clean_text lacks the hit
    spans. Null texts have no words; repeated items count by item_id; columns of docs with these names are replaced;
    an empty benchmark hits nothing; an empty table gives an empty result; a null item_id counts as the item "None". A
    benchmark of k times `item_bytes` takes about k + 1 passes over the documents, and what a pass has found is written
    before the next, so memory stays bounded.
    """
    names = [f.name for f in FOUND]
    out = docs.drop(*names, "contaminated")
    n_in = len(out.columns)
    at = out.schema.names.index("text")
    schema = T.StructType([*out.schema.fields, *FOUND])
    shared = None
    for k, made in enumerate(automata(benchmark, window, item_bytes)):
        if k:
            out = written(out, "decontaminated")
            shared.destroy()
        shared = docs.sparkSession.sparkContext.broadcast(made)

        def run(batches: Iterator[pa.RecordBatch], k=k, shared=shared) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                texts = batch.column(at).to_pylist()
                before = [batch.column(n_in + names.index(c)).to_pylist() if k else [None] * len(texts) for c in ("items", "spans")]
                got = [mark(shared.value, *x) for x in zip(texts, *before)]
                more = [pa.array([g[i] for g in got], kind) for i, kind in enumerate(KINDS)]
                yield pa.RecordBatch.from_arrays([*batch.columns[:n_in], *more], schema.names)
            release()

        out = out.mapInArrow(run, schema)
    return out.withColumn("contaminated", (F.col("n_hit") > 0) & (100 * F.col("n_hit") >= percent * F.col("n_words")))


def op4_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    out = decontaminate(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    return out.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("long").alias("n_items"),
        F.sha2(F.concat_ws(",", "items").cast("binary"), 256).alias("items_sha256"), "contaminated",
    )
