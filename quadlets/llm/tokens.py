"""Token ids of whole texts from the vocabulary files of public tokenizers, by way of a bounded cache of units.

A unit is a stretch of text whose ends are boundaries of the tokenizer's own pre-splitting whatever stands beside it:
encoding the units one by one gives the ids of the whole text. Every id comes from the library.
"""

from __future__ import annotations

import os
import re
from bisect import bisect_left
from collections.abc import Callable, Iterator
from functools import cache
from itertools import accumulate
from unicodedata import normalize

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from quadlets.llm.common import expand

os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

#: White space beyond ASCII and the controls, which the byte-level libraries class differently: such texts go through the file.
ODD_SPACE = re.compile(r"[\x1c-\x1f\x85\xa0 ᠎ -​    　﻿]")
CACHED_UNITS = 500_000
JOINED = 400

_loaded: dict[str, object] = {}


def vocabulary(name: str, folder: str | None = None) -> str:
    """Place of a vocabulary file; the folder is a parameter, by default that of the installed package."""
    if folder:
        return os.path.join(folder, name)
    from quadlets import _tokenizer_assets

    return _tokenizer_assets.path(name)


def tokenizer(path: str):
    """The tokenizer of a file, loaded once per process, without truncation or padding."""
    if path not in _loaded:
        from tokenizers import Tokenizer

        tok = Tokenizer.from_file(path)
        tok.no_truncation()
        tok.no_padding()
        _loaded[path] = tok
    return _loaded[path]


@cache
def drops_space(path: str) -> bool:
    """Whether the tokenizer drops white space, so that words are units."""
    tok = tokenizer(path)
    return tok.encode("a b", add_special_tokens=False).ids == [i for w in "ab" for i in tok.encode(w, add_special_tokens=False).ids] and tok.encode(" \n", add_special_tokens=False).ids == []


def as_bytes(ids: list[int]) -> bytes:
    """Ids as little-endian unsigned 32-bit integers."""
    return np.array(ids, "<u4").tobytes()


class UnitCache(dict):
    """unit -> its ids (little-endian unsigned 32-bit integers); a miss is encoded by the library.

    When full, it becomes the old generation, whose units come back as they are seen: memory is bounded by two
    generations, and frequent units are never encoded again.
    """

    def __init__(self, encode: Callable[[list[str]], list[bytes]]) -> None:
        super().__init__()
        self.encode, self.old = encode, {}

    def values(self, units: list[str]) -> list[bytes]:
        got = list(map(self.get, units))
        gaps = [i for i, v in enumerate(got) if v is None]
        if gaps:
            new = list(dict.fromkeys(units[i] for i in gaps))
            if len(self) + len(new) > CACHED_UNITS:
                self.old = dict(self)
                self.clear()
            old, fresh, have = self.old, [], {}
            for u in new:
                if (v := old.get(u)) is None:
                    fresh.append(u)
                else:
                    have[u] = v
            have.update(zip(fresh, self.encode(fresh)))
            for i in gaps:
                got[i] = have[units[i]]
            if len(have) <= CACHED_UNITS:
                self.update(have)
        return got


class WordEncoder:
    """Ids of words without white space by a tokenizer that drops white space.

    Words go to the library many in one text, for a call's cost is per text. Words of letters alone are one piece to
    the tokenizer's pre-splitting, so each ends with its first id that ends a piece; of the other words, a token belongs
    to the word in which its offsets begin.
    """

    def __init__(self, path: str) -> None:
        self.tok = tokenizer(path)
        vocabulary_ = self.tok.get_vocab()
        self.ends = np.zeros(max(vocabulary_.values()) + 1, bool)
        self.ends[[i for t, i in vocabulary_.items() if t.endswith("</w>")]] = True

    def __call__(self, words: list[str]) -> list[bytes]:
        letters = [i for i, w in enumerate(words) if w.isalpha() and (w.isascii() or normalize("NFC", w).lower().isalpha())]
        alone = set(letters)
        out: list[bytes] = [b""] * len(words)
        for where, way in ((letters, self.by_ends), ([i for i in range(len(words)) if i not in alone], self.by_offsets)):
            for lo in range(0, len(where), JOINED * 50):
                part = where[lo : lo + JOINED * 50]
                for i, ids in zip(part, way([words[i] for i in part])):
                    out[i] = ids
        return out

    def by_ends(self, words: list[str]) -> list[bytes]:
        out: list[bytes] = []
        joined = [words[lo : lo + JOINED] for lo in range(0, len(words), JOINED)]
        for part, e in zip(joined, self.tok.encode_batch_fast([" ".join(p) for p in joined], add_special_tokens=False)):
            ids = np.array(e.ids, "<u4")
            stop = np.flatnonzero(self.ends[ids]) + 1
            if len(stop) != len(part):
                out += self.by_offsets(part)
                continue
            raw, cut = ids.tobytes(), [0, *(4 * stop).tolist()]
            out += [raw[a:b] for a, b in zip(cut, cut[1:])]
        return out

    def by_offsets(self, words: list[str]) -> list[bytes]:
        out: list[bytes] = []
        joined = [words[lo : lo + JOINED] for lo in range(0, len(words), JOINED)]
        for part, e in zip(joined, self.tok.encode_batch([" ".join(p) for p in joined], add_special_tokens=False)):
            raw, at = as_bytes(e.ids), 0
            begin = [o[0] for o in e.offsets]
            for stop in accumulate(len(u) + 1 for u in part):
                stop = bisect_left(begin, stop, at)
                out.append(raw[4 * at : 4 * stop])
                at = stop
        return out


class Encoder:
    """Whole texts by their units: a batch's distinct units are found column by column and encoded once."""

    def __init__(self, path: str) -> None:
        if not drops_space(path):
            raise ValueError("units of words need a tokenizer that drops white space")
        self.tok = tokenizer(path)
        self.lowers = self.ids("ABC") == self.ids("abc")
        # a mark after a letter or digit begins a piece of its own, so it may stand apart
        self.parts_marks = all(self.ids(f"{c}{m}") == self.ids(c) + self.ids(m) for c in ("ab", "7") for m in ".,;:!?")
        self.cache = UnitCache(WordEncoder(path))

    def ids(self, text: str) -> list[int]:
        return self.tok.encode(text, add_special_tokens=False).ids

    def units(self, texts: list[str]) -> tuple[list[str], np.ndarray, np.ndarray]:
        """Distinct units, number of every unit among them, and where each text's units begin (and end)."""
        raw = pa.array(texts, pa.large_string())
        flat = raw
        if self.lowers:  # the tokenizer lowers letters itself, but special strings are found before that
            flat = pc.if_else(pc.match_substring(raw, "<|"), raw, pc.ascii_lower(raw))
        if self.parts_marks:
            flat = pc.replace_substring_regex(flat, r"([a-z0-9])([.,;:!?])", r"\1 \2")
        words = pc.ascii_split_whitespace(flat)
        coded = words.values.dictionary_encode()
        return coded.dictionary.to_pylist(), coded.indices.to_numpy(zero_copy_only=False), np.asarray(words.offsets)

    def batch(self, texts: list[str]) -> tuple[list[bytes], np.ndarray, np.ndarray]:
        """Ids of the distinct units, number of every unit, where each text's units begin."""
        distinct, number, cut = self.units(texts)
        return self.cache.values(distinct), number, cut

    def counts(self, texts: list[str]) -> np.ndarray:
        """Ids of each text, counted."""
        out = []
        for lo, hi in stretches(texts):
            ids, number, cut = self.batch(texts[lo:hi])
            size = np.fromiter(map(len, ids), np.int64, len(ids)) // 4
            out.append(np.diff(np.append(0, np.cumsum(size[number]))[cut]))
        return np.concatenate(out) if out else np.zeros(0, np.int64)

    def flat(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """All ids one after the other, and ids of each text, counted."""
        out, per = [np.zeros(0, "<u4")], [np.zeros(0, np.int64)]
        for lo, hi in stretches(texts):
            ids, number, cut = self.batch(texts[lo:hi])
            size = np.fromiter(map(len, ids), np.int64, len(ids)) // 4
            pool = np.frombuffer(b"".join(ids), "<u4")
            per.append(np.diff(np.append(0, np.cumsum(size[number]))[cut]))
            out.append(pool[expand((np.cumsum(size) - size)[number], size[number])])
        return np.concatenate(out), np.concatenate(per)


def stretches(texts: list[str], most: int = 1 << 21) -> Iterator[tuple[int, int]]:
    """Ranges of texts of about `most` characters together."""
    lo = size = 0
    for i, t in enumerate(texts):
        size += len(t)
        if size >= most:
            yield lo, i + 1
            lo, size = i + 1, 0
    if lo < len(texts):
        yield lo, len(texts)


_encoders: dict[str, Encoder] = {}


def encoder(path: str) -> Encoder:
    """One per process."""
    if path not in _encoders:
        _encoders[path] = Encoder(path)
    return _encoders[path]


class ByteLevel:
    """Whole texts by a byte-level vocabulary: by its table of ranks where there is one beside it, which gives the same ids.

    Texts with a special token's string or with white space that libraries class differently go through the
    tokenizer's own file.
    """

    def __init__(self, path: str) -> None:
        self.tok = tokenizer(path)
        self.special = [t.content for t in self.tok.get_added_tokens_decoder().values()]
        ranks = path.removesuffix(".json") + ".tiktoken"
        self.fast, self.size = None, np.zeros(0, np.int64)
        if os.path.exists(ranks):
            import base64

            from quadlets import _tokenizer_assets
            import tiktoken

            table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(ranks, "rb"))}
            self.fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=table, special_tokens={})
            self.size = np.zeros(max(table.values()) + 1, np.int64)
            self.size[list(table.values())] = [len(t) for t in table]

    def ids(self, text: str) -> bytes:
        if self.fast is None or ODD_SPACE.search(text) or any(s in text for s in self.special):
            return as_bytes(self.tok.encode(text, add_special_tokens=False).ids)
        return as_bytes(self.fast.encode_ordinary(text))

    def words(self, units: list[str]) -> list[bytes]:
        """Ids of words with a blank before each."""
        out: list[bytes] = []
        for lo in range(0, len(units), JOINED):
            part = units[lo : lo + JOINED]
            out += self.joined(part) or [self.ids(" " + u) for u in part]
        return out

    def joined(self, units: list[str]) -> list[bytes] | None:
        """Ids of words as one text, for a call's cost is per text; none where a word goes through the file or ids don't end with the words."""
        text = " " + " ".join(units)
        if self.fast is None or "" in units or ODD_SPACE.search("".join(units)) or any(s in text for s in self.special):
            return None
        ids = np.array(self.fast.encode_ordinary(text), "<u4")
        stop, ends = np.cumsum(self.size[ids]), np.cumsum([len(u.encode()) + 1 for u in units])
        cut = np.searchsorted(stop, ends)
        if not np.array_equal(stop[np.minimum(cut, len(stop) - 1)], ends):
            return None
        raw, cut = ids.tobytes(), [0, *(4 * (cut + 1)).tolist()]
        return [raw[a:b] for a, b in zip(cut, cut[1:])]


_byte_level: dict[str, ByteLevel] = {}


def byte_level(path: str) -> ByteLevel:
    if path not in _byte_level:
        _byte_level[path] = ByteLevel(path)
    return _byte_level[path]


def flat_ids(path: str, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """All ids of whole texts one after the other (unsigned 32-bit), and ids of each text, counted."""
    if drops_space(path):
        return encoder(path).flat(texts)
    got = list(map(byte_level(path).ids, texts))
    return np.frombuffer(b"".join(got), "<u4"), np.fromiter(map(len, got), np.int64, len(got)) // 4


def ids_bytes(path: str, texts: list[str]) -> list[bytes]:
    """Little-endian unsigned 32-bit ids of each whole text."""
    ids, n = flat_ids(path, texts)
    raw, cut = ids.astype("<u4").tobytes(), np.append(0, 4 * np.cumsum(n)).tolist()
    return [raw[a:b] for a, b in zip(cut, cut[1:])]
