"""Repeated runs of units (words or bytes) over all documents, without a pair of documents or a row per unit.

A *window* is `window` consecutive units of one document. The least hash among the window's grams of `gram` units
is its anchor. Equal windows have equal anchors, and neighbouring windows mostly share theirs, so the windows of a
document fall into *runs* with one anchor each (about two in `window - gram` units). Four steps between chunks of
documents and buckets of the hash space:

1. each chunk sends every anchor once (five bytes of its hash, and whether several documents of the chunk have it);
2. buckets answer which anchors more than one document has (a hash clash only adds work);
3. each chunk sends the text of each different run with such an anchor once, with its least doc_id;
4. buckets find equal windows among the runs' texts with the given kernel and answer the least doc_id of each
   window; chunks mark units of windows that a document with a smaller doc_id has.

A key's copies meet only as one entry for each chunk, so a hot passage costs a bucket a row per chunk, not per document.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from quadlets.llm.common import U64, Numbering, byte_gram_hashes, chunk_count, chunked, expand, gram_hashes, ids_of, mix, release, slice_hashes, sliding_min, texts_of

KEY_BYTES = 5
PIECE = 1 << 19


@dataclass(frozen=True)
class Units:
    """words: a document is its words joined by one space; else it is its bytes."""

    words: bool
    window: int = 50
    gram: int = 8

    def parts(self, text: bytes) -> list:
        return text.split() if self.words else text

    def join(self, part) -> bytes:
        return b" ".join(part) if self.words else part

    def bounds(self, buf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Start and end byte of each unit in a buffer of segments that end in a line feed (bytes: anything)."""
        if not self.words:
            at = np.arange(len(buf))
            return at, at + 1
        gap = np.flatnonzero((buf == 32) | (buf == 10))
        start = np.concatenate([[0], gap[:-1] + 1]) if len(gap) else gap
        keep = gap > start
        return start[keep], gap[keep]


@dataclass
class Runs:
    """The runs of a block: document index, first window's unit in the document, windows, anchor, bytes."""

    doc: np.ndarray
    at: np.ndarray
    n: np.ndarray
    anchor: np.ndarray
    byte_start: np.ndarray
    byte_end: np.ndarray
    raw: bytes

    def contents(self, pick: np.ndarray) -> list[bytes]:
        """The units' bytes of the chosen runs."""
        return [self.raw[a:b] for a, b in zip(self.byte_start[pick].tolist(), self.byte_end[pick].tolist())]


def blocks(units: Units, texts: list[bytes]) -> Iterator[tuple[list[int], list[int], list[bytes]]]:
    """Segments of about PIECE bytes together: (document, first unit, bytes). Long documents are cut with overlap."""
    docs, offs, segs, size = [], [], [], 0
    overlap = units.window - 1
    for d, text in enumerate(texts):
        part = units.parts(text)
        step = PIECE if not units.words else PIECE // 4
        for off in range(0, max(len(part) - overlap, 0), step):
            seg = units.join(part[off : off + step + overlap])
            docs.append(d)
            offs.append(off)
            segs.append(seg)
            size += len(seg)
            if size >= PIECE:
                yield docs, offs, segs
                docs, offs, segs, size = [], [], [], 0
    if segs:
        yield docs, offs, segs


def unit_grams(units: Units, buf: np.ndarray, ustart: np.ndarray, uend: np.ndarray) -> np.ndarray:
    """Hash of each `gram` consecutive units."""
    return gram_hashes(slice_hashes(buf, ustart, uend), units.gram) if units.words else byte_gram_hashes(buf, units.gram)


def runs_of(units: Units, texts: list[bytes]) -> Iterator[Runs]:
    """All runs of the documents, block by block."""
    window, width = units.window, units.window - units.gram + 1
    for docs, offs, segs in blocks(units, texts):
        raw = b"\n".join(segs) + b"\n"
        buf = np.frombuffer(raw, np.uint8)
        ends = np.cumsum([len(s) + 1 for s in segs])
        ustart, uend = units.bounds(buf)
        if len(ustart) < window:
            continue
        least = sliding_min(unit_grams(units, buf, ustart, uend), width)
        seg = np.searchsorted(ends, ustart, side="right")
        last_unit = len(ustart) - window + 1
        inside = seg[:last_unit] == seg[window - 1 :]
        if not units.words:  # the line feed that ends a segment is no unit of it
            inside &= uend[window - 1 :] < ends[seg[:last_unit]]
        least = least[:last_unit]
        new = np.ones(last_unit, bool)
        new[1:] = (least[1:] != least[:-1]) | (inside[1:] != inside[:-1]) | (seg[1:last_unit] != seg[: last_unit - 1])
        first = np.flatnonzero(new)
        n = np.diff(np.append(first, last_unit))
        ok = inside[first]
        first, n = first[ok], n[ok]
        if not len(first):
            continue
        of = seg[first]
        seg_first_unit = np.searchsorted(ustart, np.concatenate([[0], ends[:-1]]))
        b0, b1 = ustart[first], uend[first + n + window - 2]
        yield Runs(
            doc=np.asarray(docs)[of], at=first - seg_first_unit[of] + np.asarray(offs)[of], n=n,
            anchor=mix(least[first] ^ U64(0x5851F42D4C957F2D)), byte_start=b0, byte_end=b1, raw=raw,
        )


def bucket_of(keys: np.ndarray, n: int) -> np.ndarray:
    return ((keys >> U64(32)) * U64(n) >> U64(32)).astype(np.int64)


def pack_keys(keys: np.ndarray) -> bytes:
    return keys.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :KEY_BYTES].tobytes()


def unpack_keys(raw: bytes) -> np.ndarray:
    got = np.zeros((len(raw) // KEY_BYTES, 8), np.uint8)
    got[:, :KEY_BYTES] = np.frombuffer(raw, np.uint8).reshape(-1, KEY_BYTES)
    return got.reshape(-1).view("<u8").astype(U64)


def short_keys(anchor: np.ndarray, n: int) -> np.ndarray:
    """Bucket and the low bits of an anchor's hash in one number: 40 bits beside the bucket at every size."""
    return (bucket_of(anchor, n).astype(U64) << U64(8 * KEY_BYTES)) | (anchor & U64((1 << 8 * KEY_BYTES) - 1))


def sorted_docs(table: pa.Table) -> pa.Table:
    order = np.argsort(ids_of(table), kind="stable")
    return table.take(pa.array(order))


def chunk_anchors(units: Units, table: pa.Table, n: int) -> Iterator[tuple[int, bytes, bytes]]:
    """(bucket, keys of one document, keys of several documents) of a chunk."""
    table = sorted_docs(table)
    ids = ids_of(table)
    got, owner = [], []
    for r in runs_of(units, texts_of(table)):
        keys, docs = short_keys(r.anchor, n), ids[r.doc]
        order = np.lexsort((docs, keys))
        keys, docs = keys[order], docs[order]
        once = np.ones(len(keys), bool)
        once[1:] = (keys[1:] != keys[:-1]) | (docs[1:] != docs[:-1])
        got.append(keys[once])
        owner.append(docs[once])
    if not got:
        return
    keys, docs = np.concatenate(got), np.concatenate(owner)
    order = np.argsort(keys, kind="stable")
    keys, docs = keys[order], docs[order]
    first = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
    several = np.minimum.reduceat(docs, first) != np.maximum.reduceat(docs, first)
    keys = keys[first]
    cut = np.searchsorted(keys >> U64(8 * KEY_BYTES), np.arange(n + 1, dtype=U64))
    for b in range(n):
        lo, hi = cut[b], cut[b + 1]
        if hi > lo:
            k, s = keys[lo:hi], several[lo:hi]
            yield b, pack_keys(k[~s]), pack_keys(k[s])


def shared_anchors(table: pa.Table) -> pa.Table:
    """In a bucket: for each chunk, its anchors that another document has."""
    chunks = table.column("chunk").to_numpy()
    ones = [unpack_keys(x) for x in table.column("ones").to_pylist()]
    many = [unpack_keys(x) for x in table.column("many").to_pylist()]
    keys = np.concatenate(ones + many)
    sure = np.concatenate([np.zeros(sum(map(len, ones)), bool), np.ones(sum(map(len, many)), bool)])
    of = np.concatenate([np.repeat(np.arange(len(x)), [len(y) for y in x]) for x in (ones, many)])
    order = np.argsort(keys, kind="stable")
    keys, sure, of = keys[order], sure[order], of[order]
    new = np.append(True, keys[1:] != keys[:-1])
    group = np.cumsum(new) - 1
    shared = (np.bincount(group) > 1) | (np.bincount(group, sure) > 0)
    pick = shared[group]
    keys, of = keys[pick], of[pick]
    order = np.argsort(of, kind="stable")
    keys, of = keys[order], of[order]
    cut = np.searchsorted(of, np.arange(len(chunks) + 1))
    rows = [(int(c), pack_keys(keys[cut[i] : cut[i + 1]])) for i, c in enumerate(chunks) if cut[i + 1] > cut[i]]
    bucket = int(table.column("bucket")[0].as_py())
    return pa.table({"chunk": pa.array([r[0] for r in rows], pa.int32()), "bucket": pa.array([bucket] * len(rows), pa.int32()), "keys": pa.array([r[1] for r in rows], pa.binary())})


def candidates(units: Units, table: pa.Table, replies: pa.Table, n: int) -> Iterator[tuple[Runs, np.ndarray, np.ndarray]]:
    """Blocks of a chunk's runs with a shared anchor: (runs, chosen, number of the run's content within the chunk).

    Contents are numbered by their bytes in the order of doc_id and position, so every pass numbers alike.
    """
    marks = [np.uint64(b) << U64(8 * KEY_BYTES) | unpack_keys(k) for b, k in zip(replies.column("bucket").to_pylist(), replies.column("keys").to_pylist())]
    shared = np.sort(np.concatenate(marks)) if marks else np.zeros(0, U64)
    numbers = Numbering()
    for r in runs_of(units, texts_of(table)) if len(shared) else ():
        keys = short_keys(r.anchor, n)
        at = np.minimum(np.searchsorted(shared, keys), len(shared) - 1)
        pick = np.flatnonzero(shared[at] == keys)
        yield r, pick, np.fromiter(map(numbers.__getitem__, r.contents(pick)), np.int64, len(pick))


def chunk_runs(units: Units, table: pa.Table, replies: pa.Table, n: int) -> Iterator[tuple[int, bytes, bytes, bytes, bytes]]:
    """(bucket, numbers, least ids, lengths, texts) of a chunk's different runs with a shared anchor."""
    table = sorted_docs(table)
    ids = ids_of(table)
    seen = 0
    parts: dict[int, list] = {}
    for r, pick, number in candidates(units, table, replies, n):
        fresh = number >= seen
        _, first = np.unique(number[fresh], return_index=True)
        pick, number = pick[fresh][first], number[fresh][first]
        seen = max(seen, int(number.max()) + 1) if len(number) else seen
        where = bucket_of(r.anchor[pick], n)
        order = np.argsort(where, kind="stable")
        pick, number, where = pick[order], number[order], where[order]
        size = r.byte_end[pick] - r.byte_start[pick]
        data = b"".join(r.contents(pick))
        cut = np.flatnonzero(np.append(True, where[1:] != where[:-1])) if len(where) else []
        stop = np.cumsum(size)
        for lo, hi in zip(cut, [*cut[1:], len(where)]):
            parts.setdefault(int(where[lo]), []).append((number[lo:hi], ids[r.doc[pick[lo:hi]]], size[lo:hi], data[stop[lo] - size[lo] : stop[hi - 1]]))
    pack = zstandard.ZstdCompressor(3)
    for b, got in parts.items():
        number, least, size = (np.concatenate([x[i] for x in got]) for i in range(3))
        yield b, number.astype("<u4").tobytes(), least.astype("<i8").tobytes(), size.astype("<u4").tobytes(), pack.compress(b"".join(x[3] for x in got))


#: Given the runs' texts by ascending least doc id (buffer, ends in it, least doc ids): for each window, run by run, a doc
#: id smaller than the run's that has the window, or the run's own where there is none.
Kernel = Callable[[Units, np.ndarray, np.ndarray, np.ndarray], np.ndarray]


def least_ids(units: Units, kernel: Kernel, table: pa.Table) -> pa.Table:
    """In a bucket: for each chunk's run, stretches of windows that a document with a smaller id than the run's has."""
    unpack = zstandard.ZstdDecompressor()
    cols = [table.column(c).to_pylist() for c in ("numbers", "least", "sizes", "texts")]
    per = [len(x) // 4 for x in cols[0]]
    number, least, size = (np.frombuffer(b"".join(c), d).astype(np.int64) for c, d in zip(cols, ("<u4", "<i8", "<u4")))
    raw = b"".join(unpack.decompress(x) for x in cols[3])
    of = np.repeat(np.arange(len(per)), per)
    stop = np.cumsum(size)
    cut = [0, *stop.tolist()]
    numbers = Numbering()  # contents by their bytes
    kind = np.fromiter((numbers[raw[a:b]] for a, b in zip(cut, cut[1:])), np.int64, len(size))
    order = np.lexsort((least, kind))
    lead = order[np.append(True, kind[order[1:]] != kind[order[:-1]])]  # of each content, the entry with the least id
    by_id = np.argsort(least[lead], kind="stable")
    lead, place = lead[by_id], np.empty(len(lead), np.int64)
    place[by_id] = np.arange(len(lead))
    kind = place[kind]
    segs = np.frombuffer(b"".join(x for i in lead.tolist() for x in (raw[cut[i] : cut[i + 1]], b"\n")), np.uint8)
    ends = np.cumsum(size[lead] + 1)
    values, counts = kernel(units, segs, ends, least[lead])
    begin = np.cumsum(counts) - counts
    new = np.append(True, values[1:] != values[:-1])
    new[begin] = True
    first = np.flatnonzero(new)
    length = np.diff(np.append(first, len(values)))
    owner = np.searchsorted(begin, first, side="right") - 1
    offset, value = first - begin[owner], values[first]
    lo = np.searchsorted(owner, kind)
    cnt = np.searchsorted(owner, kind, side="right") - lo
    at, entry = expand(lo, cnt), np.repeat(np.arange(len(kind)), cnt)
    keep = value[at] < least[entry]
    at, entry = at[keep], entry[keep]
    rows = []
    chunk = table.column("chunk").to_numpy()
    cut = np.searchsorted(of[entry], np.arange(len(per) + 1))
    for i in range(len(per)):
        lo_, hi_ = cut[i], cut[i + 1]
        if hi_ > lo_:
            a, e = at[lo_:hi_], entry[lo_:hi_]
            rows.append((int(chunk[i]), b"".join(x.astype("<i8").tobytes() for x in (number[e], offset[a], length[a], value[a]))))
    return pa.table({"chunk": pa.array([r[0] for r in rows], pa.int32()), "found": pa.array([r[1] for r in rows], pa.binary())})


def cover(units: Units, table: pa.Table, replies: pa.Table, found: pa.Table, n: int) -> list[np.ndarray | None]:
    """For each document (sorted by id): which units to remove, None for none."""
    ids, texts = ids_of(table), texts_of(table)
    length = [len(units.parts(t)) for t in texts]
    out: list[np.ndarray | None] = [None] * len(texts)
    raw = [np.frombuffer(x, "<i8").reshape(4, -1) for x in found.column("found").to_pylist()]
    number, offset, span, value = np.concatenate(raw, axis=1) if raw else np.zeros((4, 0), np.int64)
    order = np.argsort(number, kind="stable")
    number, offset, span, value = number[order], offset[order], span[order], value[order]
    known: list[np.ndarray] = []
    total = 0
    for r, pick, num in candidates(units, table, replies, n):
        doc, at, windows = r.doc[pick], r.at[pick], r.n[pick]
        # the chunk's own least id of each content, in order of first sight
        uniq, first = np.unique(num, return_index=True)
        fresh = uniq >= total
        known.append(ids[doc[first[fresh]]])
        total += int(fresh.sum())
        own = np.concatenate(known) if len(known) > 1 else known[0]
        known = [own]
        whole = own[num] < ids[doc]
        lo = np.searchsorted(number, num)
        cnt = np.searchsorted(number, num, side="right") - lo
        cnt[whole] = 0
        k, e = expand(lo, cnt), np.repeat(np.arange(len(num)), cnt)
        good = value[k] < ids[doc[e]]
        k, e = k[good], e[good]
        d = np.concatenate([doc[whole], doc[e]])
        s = np.concatenate([at[whole], at[e] + offset[k]])
        t = s + np.concatenate([windows[whole], span[k]]) + units.window - 1
        order = np.argsort(d, kind="stable")
        d, s, t = d[order], s[order], t[order]
        for i in np.unique(d):
            if out[i] is None:
                out[i] = np.zeros(length[i] + 1, np.int32)
            lo_, hi_ = np.searchsorted(d, [i, i + 1])
            np.add.at(out[i], s[lo_:hi_], 1)
            np.add.at(out[i], t[lo_:hi_], -1)
    return [None if x is None else np.cumsum(x[:-1]) > 0 for x in out]


def freed(table: pa.Table) -> pa.Table:
    release()
    return table


RESULT = T.StructType([T.StructField("__units", T.LongType()), T.StructField("__removed", T.LongType()), T.StructField("__spans", T.ArrayType(T.LongType())), T.StructField("__kept", T.BinaryType())])


def finish(units: Units, table: pa.Table, masks: list[np.ndarray | None], carry: list[str]) -> pa.Table:
    texts = texts_of(table)
    n, gone, spans, kept = [], [], [], []
    for text, mask in zip(texts, masks):
        part = units.parts(text)
        n.append(len(part))
        if mask is None or not mask.any():
            gone.append(0)
            spans.append([])
            kept.append(units.join(part))
            continue
        gone.append(int(mask.sum()))
        edge = np.flatnonzero(np.diff(np.concatenate([[False], mask, [False]])))
        spans.append(edge)
        keep = [part[a:b] for a, b in zip(np.append(0, edge[1::2]), np.append(edge[::2], len(part)))]
        kept.append(b" ".join(b" ".join(x) for x in keep if x) if units.words else b"".join(keep))
    cols = {c: table.column(c) for c in carry}
    return pa.table(cols | {"__units": pa.array(n, pa.int64()), "__removed": pa.array(gone, pa.int64()), "__spans": pa.array(spans, pa.list_(pa.int64())), "__kept": pa.array(kept, pa.binary())})


def remove_repeats(docs: DataFrame, units: Units, kernel: Kernel, carry: tuple[str, ...] = ("doc_id",), chunks: int | None = None, buckets: int | None = None) -> DataFrame:
    """docs(doc_id, text, ...) -> carried columns, __units, __removed, __spans (flat pairs of unit offsets), __kept.

    doc_id must be an integer (TypeError otherwise). Null text is empty; a null doc_id counts as the largest; rows with one doc_id are one document to each other
    (neither is smaller). An empty table gives an empty result.
    """
    n = chunks or chunk_count(docs)
    nb = buckets or n * (2 if units.words else 4)
    if not isinstance(docs.schema["doc_id"].dataType, T.IntegralType):
        raise TypeError("doc_id must be an integer")
    cols = list(dict.fromkeys([*carry, "doc_id", "text"]))
    parted = chunked(docs.select(*cols), n)

    def ask(key: tuple, table: pa.Table) -> pa.Table:
        rows = list(chunk_anchors(units, table, nb))
        release()
        return pa.table({"bucket": pa.array([r[0] for r in rows], pa.int32()), "chunk": pa.array([key[0].as_py()] * len(rows), pa.int32()), "ones": pa.array([r[1] for r in rows], pa.binary()), "many": pa.array([r[2] for r in rows], pa.binary())})

    def share(key: tuple, table: pa.Table) -> pa.Table:
        return freed(shared_anchors(table))

    def offer(key: tuple, table: pa.Table, replies: pa.Table) -> pa.Table:
        rows = list(chunk_runs(units, table, replies, nb)) if len(table) else []
        chunk = key[0].as_py()
        release()
        return pa.table({"bucket": pa.array([r[0] for r in rows], pa.int32()), "chunk": pa.array([chunk] * len(rows), pa.int32())} | {c: pa.array([r[i] for r in rows], pa.binary()) for i, c in enumerate(("numbers", "least", "sizes", "texts"), 1)})

    def settle(key: tuple, table: pa.Table) -> pa.Table:
        return freed(least_ids(units, kernel, table))

    def close(key: tuple, table: pa.Table, both: pa.Table) -> pa.Table:
        table = sorted_docs(table)
        is_key = both.column("found").is_null()
        return freed(finish(units, table, cover(units, table, both.filter(is_key), both.filter(pc.invert(is_key)), nb), list(carry)))

    asks = parted.groupBy("__chunk").applyInArrow(ask, "bucket int, chunk int, ones binary, many binary")
    shared = asks.repartitionById(nb, "bucket").groupBy("bucket").applyInArrow(share, "chunk int, bucket int, keys binary").withColumnRenamed("chunk", "__chunk").repartitionById(n, "__chunk")
    offers = parted.groupBy("__chunk").cogroup(shared.groupBy("__chunk")).applyInArrow(offer, "bucket int, chunk int, numbers binary, least binary, sizes binary, texts binary")
    found = offers.repartitionById(nb, "bucket").groupBy("bucket").applyInArrow(settle, "chunk int, found binary").withColumnRenamed("chunk", "__chunk")
    both = shared.withColumn("found", F.lit(None).cast("binary")).unionByName(found.withColumns({"bucket": F.lit(None).cast("int"), "keys": F.lit(None).cast("binary")})).repartitionById(n, "__chunk")
    schema = T.StructType([docs.schema[c] for c in carry] + RESULT.fields)
    return parted.groupBy("__chunk").cogroup(both.groupBy("__chunk")).applyInArrow(close, schema)
