"""Suffix-array dedup with deep-shallow sorting.

Suffixes are ordered by their first `window` bytes, which is all that duplicate strings of that length need. Shallow
part: multikey quicksort on characters of eight bytes, each level ordering only the groups that are still tied. Deep
part: the groups tied at `SHALLOW` bytes go into blind tries, which keep one branching depth per inner node and
compare a suffix with a single leaf. `repeats` brings the suffixes that can match into one bucket.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quadlets.llm.common import expand
from quadlets.llm.repeats import Units, remove_repeats, unit_grams

SHALLOW = 24
WORD = 8


def characters(buf: np.ndarray, at: np.ndarray) -> np.ndarray:
    """The eight bytes from each place as one big-endian number; bytes past the end count as 0."""
    padded = np.concatenate([buf, np.zeros(WORD, np.uint8)])
    return np.lib.stride_tricks.sliding_window_view(padded, WORD)[np.minimum(at, len(buf))].copy().view(">u8").ravel().astype(np.uint64)


def blind_trie(keys: list[bytes]) -> list[list[int]]:
    """Indices of keys of one length in ascending order, equal keys together."""
    if len(keys) == 2:
        a, b = keys
        return [[0, 1]] if a == b else [[0], [1]] if a < b else [[1], [0]]
    root: list = [keys[0], [0]]
    for i in range(1, len(keys)):
        key, node = keys[i], root
        while type(node[1]) is dict:  # blind descent: only branching bytes are looked at
            node = node[1].get(key[node[0]]) or next(iter(node[1].values()))
        leaf = node[0]
        if leaf == key:
            node[1].append(i)
            continue
        depth = next(j for j in range(len(key)) if key[j] != leaf[j])
        node = root
        while type(node[1]) is dict and node[0] < depth:
            node = node[1][key[node[0]]]
        if type(node[1]) is dict and node[0] == depth:
            node[1][key[depth]] = [key, [i]]
        else:
            node[:] = [depth, {leaf[depth]: node[:], key[depth]: [key, [i]]}]
    out: list[list[int]] = []
    stack = [root]
    while stack:
        node = stack.pop()
        if type(node[1]) is dict:
            stack.extend(node[1][c] for c in sorted(node[1], reverse=True))
        else:
            out.append(node[1])
    return out


def deep_shallow(buf: np.ndarray, at: np.ndarray, limit: int) -> tuple[np.ndarray, np.ndarray]:
    """Order of the suffixes at `at` by their first `limit` bytes, and a class number for each place of the order.

    Suffixes with equal first `limit` bytes share a class and stay in the order given.
    """
    n = len(at)
    order, group = np.arange(n), np.zeros(n, np.int64)
    shallow = min(SHALLOW, limit // WORD * WORD)
    for depth in range(0, shallow, WORD):
        size = np.bincount(group)
        tied = np.flatnonzero(size[group] > 1)
        if not len(tied):
            break
        key = characters(buf, at[order[tied]] + depth)
        inner = np.lexsort((key, group[tied]))
        order[tied] = order[tied][inner]
        key, old = key[inner], group[tied][inner]
        new = np.zeros(n, bool)
        new[tied] = np.append(True, (old[1:] != old[:-1]) | (key[1:] != key[:-1]))
        new |= np.append(True, group[1:] != group[:-1])
        group = np.cumsum(new) - 1
    first = np.flatnonzero(np.append(True, group[1:] != group[:-1])) if n else np.zeros(0, np.int64)
    size = np.diff(np.append(first, n))
    raw, rest = buf.tobytes(), limit - shallow
    ends = np.zeros(n, bool)
    ends[first] = True
    if rest:
        for f, m in zip(first[size > 1].tolist(), size[size > 1].tolist()):
            places = (at[order[f : f + m]] + shallow).tolist()
            classes = blind_trie([raw[p : p + rest].ljust(rest, b"\0") for p in places])
            if len(classes) > 1:
                mine = order[f : f + m].copy()
                order[f : f + m] = mine[[i for c in classes for i in c]]
                ends[f + np.cumsum([len(c) for c in classes])[:-1]] = True
    return order, np.cumsum(ends) - 1


def suffix_array(text: bytes, limit: int | None = None) -> np.ndarray:
    """Suffix array of a text, by the first `limit` bytes of the suffixes (whole ones if None)."""
    buf = np.frombuffer(text, np.uint8)
    order, classes = deep_shallow(buf, np.arange(len(buf)), limit or len(buf))
    # of padded ties the shorter suffix comes first
    return order[np.lexsort((-order, classes))]


def suffix_classes(units: Units, buf: np.ndarray, ends: np.ndarray, owners: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Kernel of `remove_repeats`: the least owner of every window, and windows per segment.

    A segment that is alone with its anchor has no window in common with another: only the rest is sorted.
    """
    size = np.diff(np.append(0, ends)) - 1
    begin, counts = ends - 1 - size, size - units.window + 1
    value = np.repeat(owners, counts)
    grams = size - units.gram + 1
    anchor = np.minimum.reduceat(unit_grams(units, buf, begin, ends)[expand(begin, grams)], np.cumsum(grams) - grams)
    order = np.argsort(anchor, kind="stable")
    new = np.append(True, anchor[order[1:]] != anchor[order[:-1]])
    group = np.cumsum(new) - 1
    several = np.zeros(len(ends), bool)
    several[order] = np.bincount(group)[group] > 1
    pick = np.flatnonzero(several)
    slot = expand((np.cumsum(counts) - counts)[pick], counts[pick])
    if len(slot):
        order, classes = deep_shallow(buf, expand(begin[pick], counts[pick]), units.window)
        first = np.flatnonzero(np.append(True, classes[1:] != classes[:-1]))
        value[slot[order]] = np.minimum.reduceat(value[slot[order]], first)[classes]
    return value, counts


def suffix_dedup(docs: DataFrame, window: int = 50, carry: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Removes every byte covered by a `window`-byte string that also starts in a document with a smaller doc_id.

    Returns the carried columns, n_bytes, n_removed, n_spans, spans (flat pairs of byte offsets) and kept (binary: a
    span may cut a character). Null text is empty; ties in doc_id count as one document; a null doc_id counts as the
    largest; doc_id must be an integer (TypeError otherwise); an empty table gives an empty result; other columns are
    ignored unless carried, and none is carried under a result's name.
    """
    carry = tuple(c for c in carry if c not in ("n_bytes", "n_removed", "n_spans", "spans", "kept"))
    out = remove_repeats(docs, Units(words=False, window=window, gram=min(24, window)), suffix_classes, carry)
    return out.select(*carry, F.col("__units").alias("n_bytes"), F.col("__removed").alias("n_removed"), (F.size("__spans") / 2).cast("long").alias("n_spans"), F.col("__spans").alias("spans"), F.col("__kept").alias("kept"))


def op9_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = suffix_dedup(spark.read.parquet(f"{sf_dir}/documents.parquet"))
    return out.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))
