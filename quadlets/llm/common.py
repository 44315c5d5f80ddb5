"""What the operators share: hashing of text in numpy, sizes of tables, chunked document tables.

A *chunk* is a set of documents chosen by the hash of doc_id. Chunks hold a bounded share of the text
(``CHUNK_BYTES`` each, counted), so their number grows with the input and the work inside one chunk does not. Operators that compare documents send requests from chunks to *buckets* (shares of
the hash space) and get replies back, each key once per chunk, so no key's rows meet in one task.
"""

from __future__ import annotations

import contextlib
import ctypes
import hashlib
import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

CHUNK_BYTES = 8 << 20
U64 = np.uint64
#: Bytes that end a word: space and the five ASCII controls from tab to carriage return.
IS_SPACE = np.zeros(256, bool)
IS_SPACE[[32, 9, 10, 11, 12, 13]] = True
_GOLD = U64(0x9E3779B97F4A7C15)


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (shift, multiply): every input bit reaches every output bit."""
    x = x ^ (x >> U64(30))
    x = x * U64(0xBF58476D1CE4E5B9)
    x ^= x >> U64(27)
    x *= U64(0x94D049BB133111EB)
    x ^= x >> U64(31)
    return x


_MASKS = np.array([(1 << 8 * i) - 1 for i in range(9)], U64)
#: Longer slices are hashed one by one.
_LONG = 256


def eight_bytes(buf: np.ndarray) -> np.ndarray:
    """The eight bytes from each place of a buffer as a little-endian number; bytes past the end count as 0."""
    padded = np.concatenate([buf, np.zeros(8, np.uint8)])
    return np.ndarray(len(buf) + 1, "<u8", padded, strides=(1,))


def slice_hashes(buf: np.ndarray, start: np.ndarray, end: np.ndarray, seed: int = 1) -> np.ndarray:
    """64-bit hashes of byte ranges: eight bytes at a time go through a multiply-and-shift mix, so the hash isn't linear
    in the bytes and different seeds give independent hashes. Equal hashes are only a hint: callers that remove or link
    compare the bytes themselves."""
    size = np.asarray(end - start)
    out = mix((size.astype(U64) + U64(1)) * (_GOLD + U64(2 * seed)))
    view, at, live = eight_bytes(buf), np.asarray(start), None
    done = 0
    while True:
        live = np.flatnonzero(size > done) if live is None else live[size[live] > done]
        if not len(live):
            return out
        if done >= _LONG:
            for i in live.tolist():
                raw = buf[start[i] : end[i]].tobytes()
                out[i] = int.from_bytes(hashlib.blake2b(raw, digest_size=8, salt=seed.to_bytes(8, "little")).digest(), "little")
            return out
        part = view[at[live] + done] & _MASKS[np.minimum(size[live] - done, 8)]
        out[live] = mix((out[live] ^ part) * U64(0x9FB21C651E98DF25) + U64(seed))
        done += 8


def combine(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Hash of two hashes; their order matters."""
    return mix(a * U64(0xA24BAED4963EE407) + b)


def gram_hashes(x: np.ndarray, k: int) -> np.ndarray:
    """Hash of each k consecutive values, by halves."""
    if k == 1:
        return x
    if k % 2:
        return combine(gram_hashes(x, k - 1)[:-1], x[k - 1 :])
    half = gram_hashes(x, k // 2)
    return combine(half[: -(k // 2)], half[k // 2 :])


def byte_gram_hashes(buf: np.ndarray, k: int) -> np.ndarray:
    """Hash of each k consecutive bytes."""
    n = max(len(buf) - k + 1, 0)
    view = eight_bytes(buf)
    out = np.full(n, U64(k) * _GOLD)
    for i, lo in enumerate(range(0, k, 8)):
        out += (view[lo : lo + n] & _MASKS[min(8, k - lo)]) * (U64(0x9FB21C651E98DF25) + U64(2 * i) * U64(0xA24BAED4963EE407))
    return mix(out)


class Numbering(dict):
    """Numbers keys in the order of first sight: equal numbers mean equal keys."""

    def __missing__(self, key) -> int:
        self[key] = number = len(self)
        return number


def sliding_min(x: np.ndarray, width: int) -> np.ndarray:
    """Minimum of each `width` consecutive values, by doubling."""
    size = 1
    while size * 2 <= width:
        x, size = np.minimum(x[:-size], x[size:]), size * 2
    return x if size == width else np.minimum(x[: len(x) - (width - size)], x[width - size :])


def expand(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """The integers of all ranges [start, start + length), one after the other."""
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, np.int64)
    ends = np.cumsum(lengths)
    return np.arange(total) - np.repeat(ends - lengths, lengths) + np.repeat(starts, lengths)


def text_bytes(df: DataFrame, column: str = "text") -> int:
    """Bytes of a column's texts, counted over all rows by a job that reads that column alone."""
    return int(df.agg(F.sum(F.octet_length(F.col(column)).cast("long"))).first()[0] or 0)


def chunk_count(df: DataFrame, chunk_bytes: int | None = None) -> int:
    """Chunks for the table's texts, by their counted bytes; four at least. The share of one chunk is a parameter, or the
    session's `quadlets.chunkBytes` (larger executors profit from larger chunks); results don't depend on it."""
    share = chunk_bytes or int(df.sparkSession.conf.get("quadlets.chunkBytes", str(CHUNK_BYTES)))
    return max(text_bytes(df) // share + 1, 4)


def chunked(df: DataFrame, n: int, key: str = "doc_id") -> DataFrame:
    """df with a column __chunk, each chunk a partition of its own. Rows with equal keys share a chunk."""
    return df.withColumn("__chunk", F.pmod(F.xxhash64(F.col(key)), F.lit(n)).cast("int")).repartitionById(n, "__chunk")


def release() -> None:
    """Gives freed memory of a Python worker back to the system, for workers live on between tasks."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # other C libraries have no such call
        ctypes.CDLL(None).malloc_trim(0)


def ids_of(table: pa.Table, name: str = "doc_id") -> np.ndarray:
    """doc_id as int64; a null counts as the largest id."""
    return table.column(name).cast(pa.int64()).fill_null(np.iinfo(np.int64).max).to_numpy()


def texts_of(table: pa.Table, name: str = "text") -> list[bytes]:
    """The texts' UTF-8 bytes; null is empty."""
    return [x or b"" for x in table.column(name).cast(pa.large_binary()).to_pylist()]


def shared_folder(spark) -> str:
    """The folder that all executors share: spark.checkpoint.dir. Where it is unset, a local session (tests) gets a
    temporary one; on a cluster that is an error, for other machines wouldn't see the files."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        got = spark.sparkContext._jsc.sc().getCheckpointDir()
        base = got.get() if got.isDefined() else None
    if not base:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = "file://" + tempfile.mkdtemp(prefix="quadlets-")
    return base.rstrip("/")


def safe_path(spark, kind: str) -> str:
    """A new folder below the shared one."""
    return f"{shared_folder(spark)}/{kind}-{uuid.uuid4().hex}"


def written(df: DataFrame, kind: str, **options: str) -> DataFrame:
    """df as a table in the shared folder: lineage ends there, and lost executors cost only their own tasks."""
    spark = df.sparkSession
    path = safe_path(spark, kind)
    df.write.options(**options).parquet(path)
    return spark.read.schema(df.schema).parquet(path)
