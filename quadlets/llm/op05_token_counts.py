"""Token counts with overlap resynchronisation for huge documents.

A document longer than a chunk is encoded by the library as chunks that overlap, with the tokens' offsets. A place is
stable when white space begins there after a visible character, for the tokenizer splits there whatever stands on either
side and no token holds white space; what is left to prove is that both chunks' tokens agree at it. In an overlap the
last stable place that tokens of both chunks end at, and that no token of either crosses, is the splice: the left
chunk's tokens count up to it and the right chunk's from it on. Without such a place the overlap is widened, twofold
each time, over the text that is not yet counted, and then by growing the left chunk.

Documents of one chunk need no splice: their tokens are counted by units, a batch of documents at a time.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from quadlets.llm import tokens
from quadlets.llm.common import release

CHUNK = 1 << 15
OVERLAP = 256
TOKEN_LIMIT = 2048
#: Characters that may be white space to a tokenizer; which of them are is asked of the tokenizer itself.
SPACES = " \t\n\r\x0b\x0c\x85\xa0\u1680" + "".join(map(chr, range(0x2000, 0x200B))) + "\u2028\u2029\u202f\u205f\u3000"


class Encoded:
    """A chunk's tokens: where each begins and ends in the whole text."""

    def __init__(self, tok, text: str, start: int, stop: int) -> None:
        self.start, self.stop = start, stop
        offsets = np.array(tok.encode(text[start:stop], add_special_tokens=False).offsets, np.int64).reshape(-1, 2) + start
        self.begin, self.end = offsets[:, 0], offsets[:, 1]

    def between(self, lo: int, hi: int) -> int:
        """Tokens that begin in [lo, hi)."""
        return int(((self.begin >= lo) & (self.begin < hi)).sum())

    def splits_at(self, place: int) -> bool:
        """Whether a token ends at the place and none crosses it."""
        return bool((self.end == place).any()) and not bool(((self.begin < place) & (self.end > place)).any())


class Spliced:
    """Counts of texts; `widened` says how often an overlap had to grow."""

    def __init__(self, path: str, chunk: int = CHUNK, overlap: int = OVERLAP) -> None:
        if overlap >= chunk:
            raise ValueError("the overlap must be smaller than the chunk")
        self.tok, self.chunk, self.overlap = tokens.tokenizer(path), chunk, overlap
        self.units = tokens.encoder(path)
        whole = self.units.ids("a b")
        self.spaces = {c for c in SPACES if self.units.ids(c) == [] and self.units.ids(f"a{c}b") == whole}
        self.widened = 0

    def splice(self, text: str, left: Encoded, right: Encoded, done: int) -> int | None:
        """The last common boundary of two chunks that is stable and beyond `done`; None if the overlap has none."""
        for i in range(min(left.stop, right.stop) - 1, max(right.start, done), -1):
            if text[i] in self.spaces and text[i - 1] not in self.spaces and left.splits_at(i) and right.splits_at(i):
                return i
        return None

    def count(self, text: str) -> int:
        """Tokens of one text, chunk by chunk."""
        left = Encoded(self.tok, text, 0, min(self.chunk, len(text)))
        total = done = 0  # tokens that begin before `done` are counted
        while left.stop < len(text):
            overlap = self.overlap
            while True:
                start = max(done, left.stop - overlap)
                right = Encoded(self.tok, text, start, min(start + max(self.chunk, 2 * overlap), len(text)))
                place = self.splice(text, left, right, done)
                if place is not None or start == done:
                    break
                overlap *= 2
                self.widened += 1
            if place is None:  # nothing stable in all that is left of the chunk: it grows
                self.widened += 1
                left = Encoded(self.tok, text, done, min(left.stop + max(self.chunk, left.stop - done), len(text)))
                continue
            total += left.between(done, place)
            left, done = right, place
        return total + left.between(done, len(text) + 1)

    def __call__(self, texts: list[str]) -> np.ndarray:
        huge = [i for i, t in enumerate(texts) if len(t) > self.chunk]
        out = self.units.counts(["" if len(t) > self.chunk else t for t in texts])
        for i in huge:
            out[i] = self.count(texts[i])
        return out


def token_counts(docs: DataFrame, vocabulary: str = "word_bpe_49k.json", folder: str | None = None, limit: int = TOKEN_LIMIT, chunk: int = CHUNK, overlap: int = OVERLAP) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit of each row. Null text is empty; a null doc_id stays null; equal and
    repeated rows count alike; an empty table gives an empty result; other columns are ignored. Memory: a batch of rows,
    the unit cache, and one chunk of a huge text (more only where a text has no stable place for longer than that).
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = Spliced(tokens.vocabulary(vocabulary, folder), chunk, overlap)
        for batch in batches:
            for lo in range(0, len(batch), 1000):
                part = batch.slice(lo, 1000)
                texts = [t or "" for t in part.column("text").to_pylist()]
                n = count(texts)
                yield pa.record_batch({"doc_id": part.column("doc_id"), "n_bytes": pa.array([len(t.encode()) for t in texts], pa.int64()), "n_tokens": pa.array(n, pa.int64()), "over_limit": pa.array(n > limit)})
        release()

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, n_bytes long, n_tokens long, over_limit boolean")


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts(spark.read.parquet(f"{sf_dir}/documents.parquet"))
