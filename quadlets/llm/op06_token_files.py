"""Token-id files: Parquet list columns with delta or dictionary encoding, small row groups and page indexes.

Documents are dealt out by ranges of doc_id and sorted inside them, so file order is id order. Each file holds
doc_id, n_tokens and the list of ids. The writer uses the second data-page version (delta packing for integers,
dictionaries where a page profits), row groups of a set size and column indexes, so a reader of a range of documents
or of n_tokens alone touches few pages.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from quadlets.llm import tokens
from quadlets.llm.common import release, safe_path

ROW_GROUP_BYTES = 16 << 20
PAGE_BYTES = 64 << 10
END_ID = 2


def writer_options(dictionary: bool) -> dict[str, str]:
    return {
        "compression": "zstd", "parquet.writer.version": "PARQUET_2_0", "parquet.block.size": str(ROW_GROUP_BYTES),
        "parquet.page.size": str(PAGE_BYTES), "parquet.enable.dictionary": str(dictionary).lower(), "parquet.page.write-checksum.enabled": "true",
    }


def write_token_files(docs: DataFrame, path: str, vocabulary: str = "word_bpe_49k.json", folder: str | None = None, end_id: int | None = END_ID, dictionary: bool = True, parts: int | None = None) -> None:
    """Writes doc_id, n_tokens and ids array<int> in ascending doc_id order, null ids last.

    `parts` files, else as many as spark.sql.shuffle.partitions and adaptive execution make of the text's size. Null text
    is empty (the end id alone); rows with one doc_id stand together in any order; other columns are not
    written; an empty table gives files without rows.
    """

    def encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place = tokens.vocabulary(vocabulary, folder)
        for batch in batches:
            for lo in range(0, len(batch), 1000):
                part = batch.slice(lo, 1000)
                ids, n = tokens.flat_ids(place, [t or "" for t in part.column("text").to_pylist()])
                if end_id is not None:
                    ids, n = np.insert(ids, np.cumsum(n), end_id), n + 1
                cut = np.append(0, np.cumsum(n)).astype(np.int32)
                yield pa.record_batch({"doc_id": part.column("doc_id"), "n_tokens": pa.array(n), "ids": pa.ListArray.from_arrays(pa.array(cut), pa.array(ids.astype(np.int32)))})
        release()

    kind = docs.schema["doc_id"].dataType.simpleString()
    dealt = docs.select("doc_id", "text").repartitionByRange(*([parts] if parts else []), F.col("doc_id").asc_nulls_last()).sortWithinPartitions(F.col("doc_id").asc_nulls_last())
    dealt.mapInArrow(encode, f"doc_id {kind}, n_tokens long, ids array<int>").write.options(**writer_options(dictionary)).parquet(path)


def read_token_files(spark: SparkSession, path: str, columns: tuple[str, ...] = ("doc_id", "n_tokens", "ids")) -> DataFrame:
    """The chosen columns; a filter on doc_id reaches row groups and pages by their indexes."""
    return spark.read.parquet(path).select(*columns)


def document_index(spark: SparkSession, path: str) -> DataFrame:
    """doc_id, start (ids of all documents before it), n_tokens, ids_crc32 of every document, from the files.

    Sums run per file first; only one row per file meets in the running total over files, which are in id order.
    """

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("ids")
            flat, cut = ids.flatten().to_numpy(zero_copy_only=False).astype("<u4"), np.append(0, np.cumsum(ids.value_lengths().to_numpy(zero_copy_only=False)))
            yield pa.record_batch({"file": batch.column("file"), "doc_id": batch.column("doc_id"), "n_tokens": pa.array(np.diff(cut), pa.int64()), "ids_crc32": pa.array([zlib.crc32(flat[a:b].tobytes()) for a, b in zip(cut[:-1], cut[1:])], pa.int64())})

    read = spark.read.parquet(path)
    kind = read.schema["doc_id"].dataType.simpleString()
    # a file's number is its writing task's, which the ranges of doc_id follow
    rows = read.select(F.regexp_extract(F.col("_metadata.file_name"), r"part-(\d+)", 1).cast("long").alias("file"), "doc_id", "ids").mapInArrow(check, f"file long, doc_id {kind}, n_tokens long, ids_crc32 long")
    total = read.select(F.regexp_extract(F.col("_metadata.file_name"), r"part-(\d+)", 1).cast("long").alias("file"), "n_tokens").groupBy("file").agg(F.sum("n_tokens").alias("total"))
    before = total.select("file", F.coalesce(F.sum("total").over(Window.orderBy("file").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    inside = Window.partitionBy("file").orderBy(F.col("doc_id").asc_nulls_last()).rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("inside", F.coalesce(F.sum("n_tokens").over(inside), F.lit(0)))
    return rows.join(before, "file").select("doc_id", (F.col("before") + F.col("inside")).alias("start"), "n_tokens", "ids_crc32")


def op6_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    path = safe_path(spark, "token-ids")
    write_token_files(spark.read.parquet(f"{sf_dir}/documents.parquet"), path)
    return document_index(spark, path)
