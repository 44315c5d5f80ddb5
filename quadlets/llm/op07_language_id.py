"""Language identification by rank-order profiles.

A text's n-grams of one to three characters (lower case, letters only, words between single blanks) are ranked by
frequency. Each language has the ranks of its most frequent n-grams over all training documents. The out-of-place
distance of a text sums, over the text's own most frequent n-grams, how far their rank is from the language's rank;
an n-gram that the language's profile lacks costs the profile's length. The least distance wins.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from quadlets.llm.common import release

PROFILE = 400
TEXT_TOP = 300
UNKNOWN = "und"
_WORDS = re.compile(r"[^\W\d_]+")
_BITS = np.uint64(21)


def words_of(text: str) -> list[str]:
    """Stretches of letters. Superscripts, fractions and Roman numerals are word characters to `re`, but no letters."""
    words = _WORDS.findall(text)
    if not all(map(str.isalpha, words)):
        words = [p for w in words for p in "".join(c if c.isalpha() else " " for c in w).split()]
    return words


def codes(text: str) -> np.ndarray:
    """All 1-, 2- and 3-grams of the text's words as numbers: 21 bits a character, so nothing clashes."""
    words = words_of(text.lower())
    if not words:
        return np.zeros(0, np.uint64)
    c = np.frombuffer((" " + " ".join(words) + " ").encode("utf-32-le", "replace"), "<u4").astype(np.uint64)
    two = (c[:-1] << _BITS) | c[1:]
    three = (two[:-1] << _BITS) | c[2:]
    return np.concatenate([c[c != 32], two, three])


def counted(text: str) -> tuple[np.ndarray, np.ndarray]:
    got = np.sort(codes(text))
    if not len(got):
        return got, np.zeros(0, np.int64)
    first = np.flatnonzero(np.append(True, got[1:] != got[:-1]))
    return got[first], np.diff(np.append(first, len(got)))


def top_ranked(grams: np.ndarray, counts: np.ndarray, k: int) -> np.ndarray:
    """The k most frequent n-grams in rank order; ties by code."""
    if len(grams) > k:
        least = np.partition(counts, len(counts) - k)[len(counts) - k]
        keep = counts >= least
        grams, counts = grams[keep], counts[keep]
    return grams[np.lexsort((grams, -counts))][:k]


def profile_counts(docs: DataFrame, training: Column, top_per_batch: int | None = None) -> DataFrame:
    """lang, gram, n over all training documents with a language: summed per task first, then over tasks."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, tuple[np.ndarray, np.ndarray]] = {}

        def flush() -> Iterator[pa.RecordBatch]:
            for lang, (g, n) in sums.items():
                yield pa.record_batch({"lang": pa.array([lang] * len(g), pa.string()), "gram": pa.array(g.astype(np.int64)), "n": pa.array(n, pa.int64())})
            sums.clear()

        for batch in batches:
            got: dict[str, list] = {}
            for text, lang in zip(batch.column("text").to_pylist(), batch.column("lang").to_pylist()):
                got.setdefault(lang, []).append(counted(text or ""))
            for lang, parts in got.items():
                g = np.concatenate([x[0] for x in parts] + ([sums[lang][0]] if lang in sums else []))
                n = np.concatenate([x[1] for x in parts] + ([sums[lang][1]] if lang in sums else []))
                order = np.argsort(g, kind="stable")
                g, n = g[order], n[order]
                first = np.flatnonzero(np.append(True, g[1:] != g[:-1])) if len(g) else np.zeros(0, np.int64)
                sums[lang] = (g[first], np.add.reduceat(n, first)) if len(g) else (g, n)
            if sum(len(x[0]) for x in sums.values()) > 2_000_000:
                yield from flush()
        yield from flush()
        release()

    rows = docs.where(training & F.col("lang").isNotNull()).select("text", F.col("lang").cast("string").alias("lang"))
    return rows.mapInArrow(run, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))


def learn(docs: DataFrame, training: Column, size: int = PROFILE) -> dict[str, np.ndarray]:
    """Ranked n-grams of each language. The driver gets `size` rows per language, chosen without a sort in one task."""
    from functools import reduce

    counts = profile_counts(docs, training)
    langs = [r[0] for r in docs.where(training & F.col("lang").isNotNull()).select(F.col("lang").cast("string")).distinct().collect()]
    if not langs:
        return {}
    counts = counts.persist()
    tops = [counts.where(F.col("lang") == lang).orderBy(F.desc("n"), "gram").limit(size) for lang in langs]
    rows = reduce(DataFrame.unionAll, tops).collect()
    counts.unpersist()
    out: dict[str, list] = {lang: [] for lang in langs}
    for r in sorted(rows, key=lambda r: (r.lang, -r.n, r.gram)):
        out[r.lang].append(r.gram)
    return {lang: np.array(g, np.uint64) for lang, g in out.items()}


class RankOrder:
    """Out-of-place distances to the profiles."""

    def __init__(self, profiles: dict[str, np.ndarray], text_top: int = TEXT_TOP) -> None:
        self.names = sorted(profiles)
        self.text_top = text_top
        self.tables = [(np.sort(profiles[x]), np.argsort(profiles[x], kind="stable"), len(profiles[x])) for x in self.names]

    def distances(self, text: str) -> np.ndarray | None:
        """Mean distance to each profile between 0 and 1; None if the text has no letter."""
        own = top_ranked(*counted(text), self.text_top)
        if not len(own) or not self.names:
            return None
        rank = np.arange(len(own))
        out = []
        for grams, ranks, size in self.tables:
            if not size:
                out.append(1.0)
                continue
            at = np.minimum(np.searchsorted(grams, own), size - 1)
            away = np.where(grams[at] == own, np.minimum(np.abs(ranks[at] - rank), size), size)
            out.append(float(away.mean()) / size)
        return np.array(out)

    def judged(self, text: str | None) -> tuple[str, float, bool]:
        """Language, a score between 0 and 1 (how much nearer the best profile is than the next), and whether the text
        has letters and shares an n-gram with a profile; letters do where nothing could be learned."""
        away = self.distances(text) if text else None
        if away is None:
            return UNKNOWN, 0.0, not self.names and bool(text) and bool(words_of(text))
        best = int(away.argmin())
        rest = np.delete(away, best)
        score = float(1 - away[best] / rest.min()) if len(rest) and rest.min() > 0 else 1.0 - float(away[best])
        return self.names[best], score, bool(away[best] < 1)

    def __call__(self, text: str | None) -> tuple[str, float]:
        """Language and score."""
        return self.judged(text)[:2]


def language_id(docs: DataFrame, training: Column, profile: int = PROFILE, text_top: int = TEXT_TOP, told: str | None = None) -> DataFrame:
    """All columns of docs, and lang_pred, lang_score (columns of these names are replaced).

    `told` names a further column: whether the profiles tell the text's language (RankOrder.judged).

    Only text and lang of the rows that `training` selects are learned from. Null texts and texts without a letter
    get "und" and 0, and so do all where no language could be learned; ties go to the first name in alphabetical order;
    rows with a null doc_id and repeated rows are rows like others; texts are read whole, whatever their length; an
    empty table gives an empty result.
    """
    model = RankOrder(learn(docs, training, profile), text_top)
    out = docs.drop("lang_pred", "lang_score", *([told] if told else []))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = batch.column(batch.schema.names.index("text")).to_pylist()
            got = [model.judged(t) for t in texts]
            more = [pa.array([x[2] for x in got], pa.bool_())] if told else []
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array([x[0] for x in got], pa.string()), pa.array([x[1] for x in got], pa.float64()), *more], [*batch.schema.names, "lang_pred", "lang_score", *([told] if told else [])])
        release()

    from pyspark.sql import types as T

    return out.mapInArrow(run, T.StructType([*out.schema.fields, T.StructField("lang_pred", T.StringType()), T.StructField("lang_score", T.DoubleType()), *([T.StructField(told, T.BooleanType())] if told else [])]))


def held_out(fold: int = 5) -> Column:
    """Documents that no model may learn from: the remainder of the id's CRC is 0."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % fold == 0, F.lit(False))


def op7_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    return language_id(docs, ~held_out()).select("doc_id", held_out().alias("held_out"), "lang_pred", F.col("lang_score").alias("score"))
