"""Packing by cutting stock with column generation.

Documents are cut into full sequences and one remainder. The remainders' lengths, rounded up to multiples of `GRAIN`,
make a histogram of at most `capacity / GRAIN` bins, whatever the corpus, and that is all the driver sees. A linear program over patterns (how many pieces
of each length a sequence holds) is solved by the revised simplex method; an unbounded-knapsack dynamic program finds
the pattern with the best reduced cost. Pattern counts are rounded down; pieces left over are packed best-fit by
decreasing length. Pieces are ranked within their length without one task holding a length, and a rank's place in the
patterns gives its sequence; offsets are running sums of the true lengths inside a sequence.
"""

from __future__ import annotations

import warnings
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from quadlets.llm import tokens
from quadlets.llm.common import chunk_count, release, written

CAPACITY = 1024
END_ID = 0
GRAIN = 8
GAP = 0.001
MOST_STEPS = 6000


def best_pattern(lengths: np.ndarray, value: np.ndarray, capacity: int) -> tuple[float, dict[int, int]]:
    """Unbounded knapsack: the most valuable multiset of lengths within the capacity, as {index: copies}."""
    best, take = np.zeros(capacity + 1), np.full(capacity + 1, -1)
    for c in range(int(lengths[0]), capacity + 1):
        fit = np.searchsorted(lengths, c, side="right")
        got = best[c - lengths[:fit]] + value[:fit]
        j = int(got.argmax())
        if got[j] > best[c - 1] + 1e-12:
            best[c], take[c] = got[j], j
        else:
            best[c] = best[c - 1]
    pattern: dict[int, int] = {}
    c = capacity
    while c > 0:
        if take[c] < 0:
            c -= 1
            continue
        pattern[int(take[c])] = pattern.get(int(take[c]), 0) + 1
        c -= int(lengths[take[c]])
    return float(best[capacity]), pattern


def column_generation(lengths: np.ndarray, demand: np.ndarray, capacity: int, gap: float = GAP, steps: int = MOST_STEPS) -> tuple[list[dict[int, int]], np.ndarray]:
    """Patterns and their (fractional) counts for ascending lengths; stops within `gap` of the lower bound."""
    m = len(lengths)
    copies = capacity // lengths
    patterns: list[dict[int, int]] = [{i: int(copies[i])} for i in range(m)]
    inverse, x = np.diag(1.0 / copies), demand / copies
    floor = float((lengths * demand).sum() / capacity)
    for _ in range(steps):
        dual = inverse.sum(0)
        worth, pattern = best_pattern(lengths, np.maximum(dual, 0), capacity)
        total = float(x.sum())
        if worth <= 1 + 1e-9 or total <= max(floor, total / worth) * (1 + gap):
            break
        column = np.zeros(m)
        for i, k in pattern.items():
            column[i] = k
        move = inverse @ column
        rows = np.flatnonzero(move > 1e-10)
        if not len(rows):
            break
        ratio = x[rows] / move[rows]
        out = rows[int(ratio.argmin())]
        step = ratio.min()
        x -= step * move
        x[out] = step
        np.maximum(x, 0, out=x)
        pivot = inverse[out] / move[out]
        move[out] = 0
        inverse -= np.outer(move, pivot)
        inverse[out] = pivot
        patterns[out] = pattern
    else:
        warnings.warn(f"column generation ended after {steps} steps, {total / floor - 1:.2%} above the lower bound; the packing is valid", stacklevel=2)
    return patterns, x


@dataclass
class Slots:
    """For pieces of size class `size` with a rank from `first` on: their sequences and slots, `per` in each sequence."""

    size: np.ndarray
    first: np.ndarray
    sequence: np.ndarray
    per: np.ndarray
    slot: np.ndarray
    sequences: int


def plan_slots(lengths: np.ndarray, demand: np.ndarray, capacity: int) -> Slots:
    """Exact slots for every piece of the histogram of size classes. Classes of the whole capacity fill a sequence each."""
    order = np.argsort(lengths)
    lengths, demand = lengths[order].astype(np.int64), demand[order].astype(np.int64)
    rows: list[tuple[int, int, int, int, int]] = []
    used = np.zeros(len(lengths), np.int64)
    made = 0

    def place(pattern: dict[int, int], times: int) -> None:
        nonlocal made
        slot = 0
        for i in sorted(pattern, reverse=True):
            rows.append((int(lengths[i]), int(used[i]), made, pattern[i], slot))
            used[i] += pattern[i] * times
            slot += pattern[i]
        made += times

    part = np.flatnonzero(lengths < capacity)
    for i in np.flatnonzero(lengths == capacity):
        place({int(i): 1}, int(demand[i]))
    if len(part):
        patterns, x = column_generation(lengths[part], demand[part].astype(float), capacity)
        for pattern, times in zip(patterns, np.floor(x + 1e-7).astype(np.int64)):
            mine = {int(part[i]): k for i, k in pattern.items()}
            times = min([int(times), *(int(demand[i] - used[i]) // k for i, k in mine.items())])
            if times > 0:
                place(mine, times)
        left = demand - used
        room: list[tuple[int, dict[int, int]]] = []
        while left[part].sum():  # best fit: the largest piece that is left, then the largest that still fits
            free, pattern = capacity, {}
            while len(fit := part[(left[part] > 0) & (lengths[part] <= free)]):
                i = int(fit[-1])
                pattern[i] = pattern.get(i, 0) + 1
                left[i] -= 1
                free -= int(lengths[i])
            room.append((free, pattern))
        for _, pattern in room:
            place(pattern, 1)
    rows.sort()
    got = np.array(rows, np.int64).reshape(-1, 5).T
    return Slots(*got, made)


def cut_documents(docs: DataFrame, capacity: int, vocabulary: str, folder: str | None, end_id: int) -> DataFrame:
    """doc_id, start, length, ids_crc32, doc_tokens of each piece: full ones first, then the remainder."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        path, tail = tokens.vocabulary(vocabulary, folder), tokens.as_bytes([end_id])
        for batch in batches:
            row, start, length, crc, total = [], [], [], [], []
            for lo in range(0, len(batch), 500):
                for i, raw in enumerate(tokens.ids_bytes(path, [t or "" for t in batch.column("text").slice(lo, 500).to_pylist()]), lo):
                    raw += tail
                    for s in range(0, len(raw), 4 * capacity):
                        piece = raw[s : s + 4 * capacity]
                        row.append(i)
                        start.append(s // 4)
                        length.append(len(piece) // 4)
                        crc.append(zlib.crc32(piece))
                        total.append(len(raw) // 4)
            yield pa.record_batch({"doc_id": batch.column("doc_id").take(pa.array(row, pa.int64()))} | {n: pa.array(v, pa.int64()) for n, v in (("start", start), ("length", length), ("ids_crc32", crc), ("doc_tokens", total))})
        release()

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long")


def pack(docs: DataFrame, capacity: int = CAPACITY, vocabulary: str = "byte_bpe_50k.json", folder: str | None = None, end_id: int = END_ID, grain: int = GRAIN) -> DataFrame:
    """One row per piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset.

    A null or empty text is its end id. Ties (equal or null doc_ids, repeated rows) are ranked arbitrarily but each piece
    once. An empty table gives no pieces. Other columns are ignored.
    """
    salts = chunk_count(docs)
    cut = cut_documents(docs, capacity, vocabulary, folder, end_id)
    pieces = written(cut.withColumns({"salt": F.pmod(F.xxhash64("doc_id", "start"), F.lit(salts)), "size": F.ceil(F.col("length") / grain)}), "pieces")
    counts = pieces.groupBy("size", "salt").agg(F.count("*").alias("n"))
    histogram = counts.groupBy("size").agg(F.sum("n").alias("n")).toPandas()  # at most capacity / grain rows
    slots = plan_slots(histogram["size"].to_numpy(np.int64), histogram["n"].to_numpy(np.int64), capacity // grain)
    before = Window.partitionBy("size").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select("size", "salt", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    ranked = pieces.withColumn("inner", F.row_number().over(Window.partitionBy("size", "salt").orderBy("doc_id", "start")) - 1)
    ranked = ranked.join(base, ["size", "salt"]).withColumn("rank", F.col("base") + F.col("inner"))
    columns = ("doc_id", "start", "length", "ids_crc32", "doc_tokens")

    def assign(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        span = 1 << 40
        keys = slots.size * span + slots.first
        for batch in batches:
            size, rank = (batch.column(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("size", "rank"))
            at = np.searchsorted(keys, size * span + rank, side="right") - 1
            step = rank - slots.first[at]
            cols = {c: batch.column(c) for c in columns}
            yield pa.record_batch(cols | {"sequence_id": pa.array(slots.sequence[at] + step // slots.per[at]), "slot": pa.array(slots.slot[at] + step % slots.per[at])})

    kind = docs.schema["doc_id"].dataType.simpleString()
    placed = ranked.select(*columns, "size", "rank").mapInArrow(assign, f"doc_id {kind}, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, slot long")
    earlier = Window.partitionBy("sequence_id").orderBy("slot").rowsBetween(Window.unboundedPreceding, -1)
    return placed.select(*columns, "sequence_id", F.coalesce(F.sum("length").over(earlier), F.lit(0)).alias("offset"))


def op8_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(spark.read.parquet(f"{sf_dir}/documents.parquet"))
