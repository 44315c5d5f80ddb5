"""Substring dedup by relative Lempel-Ziv parsing.

Documents are factored against reference blocks: the texts that `repeats` brings together because they share an anchor,
each with the least doc_id that has it. Words are numbered exactly. An index holds, for each word sequence of window
length, its first place in the blocks by ascending doc_id. A text is parsed from left to right against the blocks of
smaller doc_ids. Where the index knows the window at the cursor, a factor begins: it goes on, word by word, for as long as
the text follows the block. Its windows are duplicates and are not looked up again; the cursor moves to the factor's
boundary, for the windows across it may start elsewhere in the reference. Where the index knows nothing, the word is a
literal. So look-ups happen at literals, factor starts and factor boundaries alone, and a factor counts only after its
words were compared.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quadlets.llm.common import U64, Numbering, expand, gram_hashes, mix
from quadlets.llm.repeats import Units, remove_repeats

#: Windows that one step looks up at a cursor (more when few texts are left), and words compared at a time.
AHEAD, FAR_AHEAD, STRETCH = 4, 256, 64
#: Cursors that one step takes at a time.
TOGETHER = 20_000


@dataclass
class Reference:
    """First place of each window of the reference blocks, sorted by hash."""

    hashes: np.ndarray
    place: np.ndarray

    @classmethod
    def of(cls, hashes: np.ndarray, place: np.ndarray) -> Reference:
        """Of equal windows the first in the arrays stays: pass them by ascending owner."""
        kept, first = np.unique(hashes, return_index=True)
        return cls(kept, place[first])

    def look_up(self, hashes: np.ndarray) -> np.ndarray:
        """Place of each window, -1 where the reference lacks it."""
        if not len(self.hashes):
            return np.full(hashes.shape, -1)
        at = np.minimum(np.searchsorted(self.hashes, hashes), len(self.hashes) - 1)
        return np.where(self.hashes[at] == hashes, self.place[at], -1)


def follow(words: np.ndarray, here: np.ndarray, there: np.ndarray, most: np.ndarray) -> np.ndarray:
    """How many words from `here` on equal those from `there` on, `most` at most. `words` ends in STRETCH numbers more."""
    n, live = np.zeros(len(here), np.int64), np.arange(len(here))
    while len(live):
        step = n[live][:, None] + np.arange(STRETCH)
        end = len(words) - 1
        same = words[np.minimum(here[live][:, None] + step, end)] == words[np.minimum(there[live][:, None] + step, end)]
        same &= step < most[live][:, None]
        whole = same.all(1)
        n[live] += np.where(whole, STRETCH, (~same).argmax(1))
        live = live[whole]
    return n


def parse(words: np.ndarray, first: np.ndarray, per: np.ndarray, owners: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Factors (place in `words`, place in the reference, words) of the segments, which are given by ascending owner.

    Segment i has the `per[i]` words from `first[i]` on. A factor has at least `window` words and lies within a segment of
    a smaller owner.
    """
    hashes = gram_hashes(mix(words.astype(U64) + U64(1)), window) if len(words) >= window else np.zeros(0, U64)
    counts = np.maximum(per - window + 1, 0)
    starts = expand(first, counts)
    index = Reference.of(hashes[starts], starts)
    segment = np.repeat(np.arange(len(per)), per)
    words = np.append(words, np.full(STRETCH, -1, words.dtype))
    cursor, limit = first.copy(), first + counts
    live = np.flatnonzero(counts > 0)
    got: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
    while len(live):
        ahead = AHEAD if len(live) > 256 else FAR_AHEAD
        going = []
        for lo in range(0, len(live), TOGETHER):
            part = live[lo : lo + TOGETHER]
            at = cursor[part][:, None] + np.arange(ahead)
            inside = at < limit[part][:, None]
            place = index.look_up(hashes[np.minimum(at, len(hashes) - 1)])
            hit = inside & (place >= 0)
            hit &= owners[segment[np.maximum(place, 0)]] < owners[part][:, None]
            any_, k = hit.any(1), hit.argmax(1)
            cursor[part[~any_]] += ahead  # literals
            s, rows = part[any_], np.flatnonzero(any_)
            here, there = at[rows, k[rows]], place[rows, k[rows]]
            n = follow(words, here, there, np.minimum(first[s] + per[s] - here, first[segment[there]] + per[segment[there]] - there))
            long = n >= window  # else another window has the hash
            got.append((here[long], there[long], n[long]))
            cursor[s] = here + np.where(long, n - window + 1, 1)
            going.append(part[cursor[part] < limit[part]])
        live = np.concatenate(going)
    return tuple(np.concatenate([x[i] for x in got]) if got else np.zeros(0, np.int64) for i in range(3))


def relative_parse(units: Units, buf: np.ndarray, ends: np.ndarray, owners: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Kernel of `remove_repeats` for words: for every window a smaller owner that has it, else the segment's own; and
    windows per segment."""
    parts = [x.split() for x in buf.tobytes().split(b"\n")[:-1]]
    per = np.fromiter(map(len, parts), np.int64, len(parts))
    numbers = Numbering()
    words = np.fromiter((numbers[w] for x in parts for w in x), np.int64, int(per.sum()))
    first = np.cumsum(per) - per
    counts = np.maximum(per - units.window + 1, 0)
    here, there, n = parse(words, first, per, owners, units.window)
    found = np.repeat(owners, per)
    found[expand(here, n - units.window + 1)] = np.repeat(found[there], n - units.window + 1)
    return found[expand(first, counts)], counts


def substring_dedup(docs: DataFrame, window: int = 50, carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Removes every word covered by a `window`-word sequence that also starts in a document with a smaller doc_id.

    Returns the carried columns, n_words, n_removed, spans array<struct<start, end>> (word offsets) and kept_text.
    Null text has no words; documents shorter than the window stay; ties in doc_id count as one document; a null doc_id
    counts as the largest; doc_id must be an integer (TypeError otherwise); an empty table gives an empty result; other
    columns are ignored unless carried.
    """
    carry = tuple(c for c in carry if c not in ("n_words", "n_removed", "spans", "kept_text"))
    out = remove_repeats(docs, Units(words=True, window=window, gram=min(8, window)), relative_parse, carry)
    pairs = F.expr("transform(sequence(0, size(__spans) div 2 - 1, 1), i -> named_struct('start', __spans[2 * i], 'end', __spans[2 * i + 1]))")
    empty = F.expr("cast(array() as array<struct<start: bigint, end: bigint>>)")
    return out.select(*carry, F.col("__units").alias("n_words"), F.col("__removed").alias("n_removed"), F.when(F.size("__spans") == 0, empty).otherwise(pairs).alias("spans"), F.decode("__kept", "UTF-8").alias("kept_text"))


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    out = substring_dedup(docs)
    return out.select("doc_id", "n_words", "n_removed", F.sha2(F.encode("kept_text", "UTF-8"), 256).alias("kept_sha256"))
