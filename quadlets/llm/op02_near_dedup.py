"""Near-dedup with HyperMinHash sketches.

A document's shingle hashes fall into `BANDS * ROWS` buckets by their leading bits. A bucket keeps of its least hash the
number of leading zeros (6 bits) and the following `MANTISSA` bits: two bytes a bucket. Empty buckets borrow from
others in a hashed order, the same for every document. Bands of compressed registers bring documents together; the
sketches' agreement, corrected for chance collisions of registers, drops pairs far below the threshold; the others are
confirmed on their full shingle sets, and a link is made only after the shingles themselves were compared. Two filters
may lose a pair: at the threshold it misses all bands with probability (1 - 0.8**6)**48 < 1e-6, and its estimate falls
`MARGIN` below the threshold with about the same (5 standard errors); a test measures the recall.

Documents with equal word sequences (by a cryptographic digest) are one class from the start. Bands meet in two steps:
*chunks* of classes send each band key once, with its least member, to *buckets* of the hash space, and buckets answer
which keys have several members and which is the least; so a key that a third of all documents share costs a bucket a
row per chunk. Everyone is compared with the least member of its bands first; who is then in another component than a
random member of its band meets a few of those; only what is still in different components after that is compared
sketch by sketch, in blocks of bounded size. So a group of thousands of near copies costs a few comparisons each and not
one per pair.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from quadlets.llm.common import U64, Numbering, combine, gram_hashes, mix, release, slice_hashes, texts_of, written
from quadlets.llm.components import components

BANDS, ROWS = 48, 6
BUCKETS = BANDS * ROWS
MANTISSA = 10
#: Pairs whose estimate is this far below the threshold aren't confirmed: 5 standard errors of 288 registers.
MARGIN = 0.12
#: Classes of a chunk.
CLASSES = 32_768
#: Members of other components that one is compared with before all of them.
MEETINGS = 6
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_LOWER_TABLE = _LOWER.tobytes()
#: The order in which each bucket asks the others, and its mark.
_ORDER = (mix(np.arange(BUCKETS * BUCKETS, dtype=U64) + U64(1)) >> U64(32)).astype(np.uint32).reshape(BUCKETS, BUCKETS)
_MARK = (mix(np.arange(BUCKETS, dtype=U64) + U64(1 << 20)) >> U64(48)).astype(np.uint16)


def shingle_sets(texts: list[bytes], size: int) -> tuple[np.ndarray, np.ndarray, list[bytes]]:
    """(document, hash) of every distinct shingle, sorted; and a digest of each document's lowered word sequence."""
    docs, hashes, digests = [np.zeros(0, np.int64)], [np.zeros(0, U64)], []
    lo = 0
    while lo < len(texts):
        hi, total = lo, 0
        while hi < len(texts) and (total < 1 << 19 or hi == lo):
            total += len(texts[hi])
            hi += 1
        words = [t.translate(_LOWER_TABLE).split() for t in texts[lo:hi]]
        joined = [b" ".join(w) for w in words]
        digests += [hashlib.blake2b(x, digest_size=16).digest() for x in joined]
        count = np.array([len(w) for w in words])
        raw = b" ".join(x for x in joined if x)
        if len(raw):
            buf = np.frombuffer(raw, np.uint8)
            gap = np.flatnonzero(buf == 32)
            word = slice_hashes(buf, np.concatenate([[0], gap + 1]), np.concatenate([gap, [len(buf)]]))
            first = np.cumsum(count) - count
            parts_d, parts_h = [], []
            for k in range(1, size + 1):  # documents of fewer words have their whole sequence as one shingle
                mine = np.flatnonzero(count >= size if k == size else count == k)
                if len(mine):
                    n = count[mine] - k + 1
                    start = np.repeat(first[mine] - (np.cumsum(n) - n), n) + np.arange(int(n.sum()))
                    parts_h.append(gram_hashes(word, k)[start])
                    parts_d.append(np.repeat(mine + lo, n))
            d, h = np.concatenate(parts_d), np.concatenate(parts_h)
            order = np.lexsort((h, d))
            d, h = d[order], h[order]
            once = np.append(True, (d[1:] != d[:-1]) | (h[1:] != h[:-1]))
            docs.append(d[once])
            hashes.append(h[once])
        lo = hi
    return np.concatenate(docs), np.concatenate(hashes), digests


def exact_sets(texts: list[bytes], size: int) -> list[set]:
    """Shingles as tuples of word numbers: equal numbers are equal words."""
    number, out = Numbering(), []
    for t in texts:
        w = [number[x] for x in t.translate(_LOWER_TABLE).split()]
        out.append(set(zip(*(w[i:] for i in range(size)))) if len(w) >= size else {tuple(w)} if w else set())
    return out


def registers(docs: np.ndarray, hashes: np.ndarray, n: int) -> np.ndarray:
    """(n, BUCKETS) compressed registers; rows of documents without shingles stay 0."""
    out, full = np.zeros((n, BUCKETS), np.uint16), np.zeros((n, BUCKETS), bool)
    bucket = ((hashes >> U64(32)) * U64(BUCKETS) >> U64(32)).astype(np.int64)
    key = docs * BUCKETS + bucket
    first = np.flatnonzero(np.append(True, key[1:] != key[:-1])) if len(key) else np.zeros(0, np.int64)
    # hashes are sorted, so the first of a bucket has the least leading part; its order below is that of other bits
    rest = mix(hashes + U64(0x2545F4914F6CDD1D))
    least = np.minimum.reduceat(rest, first) if len(first) else rest
    zeros = 63 - np.floor(np.log2(np.maximum(least, 1).astype(np.float64))).astype(np.int64)
    zeros = np.clip(zeros, 0, 63)
    tail = (least << (zeros + 1).clip(0, 63).astype(U64)) >> U64(64 - MANTISSA)
    out.reshape(-1)[key[first]] = (zeros.astype(np.uint16) << MANTISSA) | tail.astype(np.uint16)
    full.reshape(-1)[key[first]] = True
    # an empty bucket borrows from the full bucket that its own hashed order puts first; the mark makes borrowers differ
    for i in np.flatnonzero(full.any(1) & ~full.all(1)):
        give, need = np.flatnonzero(full[i]), np.flatnonzero(~full[i])
        out[i, need] = out[i, give[_ORDER[np.ix_(need, give)].argmin(1)]] ^ _MARK[need]
    return out


def band_keys(sketch: np.ndarray) -> np.ndarray:
    """(n, BANDS) hashes of each band's registers."""
    x = sketch.astype(U64).reshape(len(sketch), BANDS, ROWS)
    key = np.zeros((len(sketch), BANDS), U64) + np.arange(BANDS, dtype=U64) * U64(0xA24BAED4963EE407)
    step = np.arange(1, ROWS + 1, dtype=U64) * U64(0x9FB21C651E98DF25)
    for r in range(ROWS):
        key = mix(key ^ (x[:, :, r] + step[r]))
    return key.astype(np.int64)


def estimate(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Jaccard estimates of pairs of sketches, corrected for registers that agree by chance.

    Two different minima of one bucket agree in the number of zeros with probability about 1/3 and then in the mantissa
    with 2**-MANTISSA.
    """
    return corrected((a == b).mean(-1))


def corrected(same: np.ndarray) -> np.ndarray:
    chance = 2.0**-MANTISSA / 3
    return np.clip((same - chance) / (1 - chance), 0, 1)


def sketches(docs: DataFrame, size: int) -> DataFrame:
    """doc_id, n_shingles, text_key (16 bytes, equal for equal word sequences), sketch. Null doc_id rows are kept."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, len(batch), 500):
                part = batch.slice(lo, 500)
                texts = texts_of(part)
                d, h, digests = shingle_sets(texts, size)
                reg = registers(d, h, len(texts))
                yield pa.record_batch({"doc_id": part.column("doc_id"), "n_shingles": pa.array(np.bincount(d, minlength=len(texts)), pa.int64()), "text_key": pa.array(digests, pa.binary()), "sketch": pa.array([x.tobytes() for x in reg], pa.binary())})
        release()

    return docs.select("doc_id", "text").mapInArrow(run, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_shingles long, text_key binary, sketch binary")


def chunk_bands(table: pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Band keys, ids and set sizes of a chunk's classes, a row per class and band, by key and then id."""
    raw = table.column("sketch").to_pylist()
    keys = band_keys(np.frombuffer(b"".join(raw), np.uint16).reshape(-1, BUCKETS)).ravel().view(U64)
    ids, n = (np.repeat(table.column(c).to_numpy(), BANDS) for c in ("rep", "n_shingles"))
    order = np.lexsort((ids, keys))
    return keys[order], ids[order], n[order]


def shared_bands(reps: DataFrame, chunk: int = CLASSES) -> DataFrame:
    """band, id, n, hub of every class in a band that several classes have; the hub is the least of the band's ids.

    Memory: a chunk's rows in a task; a bucket holds a row per chunk and key, keys of about one chunk.
    """
    chunks = reps.count() // chunk + 1
    parted = reps.select("rep", "n_shingles", "sketch", F.pmod(F.xxhash64("rep"), F.lit(chunks)).cast("int").alias("__chunk")).repartitionById(chunks, "__chunk")

    def ask(key: tuple, table: pa.Table) -> pa.Table:
        keys, ids, _ = chunk_bands(table)
        first = np.flatnonzero(np.append(True, keys[1:] != keys[:-1]))
        several = np.diff(np.append(first, len(keys))) > 1
        keys, ids = keys[first], ids[first]
        cut = np.searchsorted((keys >> U64(32)) * U64(chunks) >> U64(32), np.arange(chunks + 1, dtype=U64))
        rows = [(b, keys[x:y].tobytes(), ids[x:y].astype("<i8").tobytes(), several[x:y].tobytes()) for b, (x, y) in enumerate(zip(cut[:-1], cut[1:])) if y > x]
        release()
        return pa.table({"bucket": pa.array([r[0] for r in rows], pa.int32()), "chunk": pa.array([key[0].as_py()] * len(rows), pa.int32())} | {c: pa.array([r[i] for r in rows], pa.binary()) for i, c in enumerate(("keys", "ids", "several"), 1)})

    def answer(key: tuple, table: pa.Table) -> pa.Table:
        raw = [table.column(c).to_pylist() for c in ("keys", "ids", "several")]
        keys, ids, several = (np.frombuffer(b"".join(x), d) for x, d in zip(raw, ("<u8", "<i8", np.bool_)))
        of = np.repeat(np.arange(len(raw[0])), [len(x) // 8 for x in raw[0]])
        order = np.lexsort((ids, keys))
        new = np.append(True, keys[order[1:]] != keys[order[:-1]])
        group = np.cumsum(new) - 1
        hub = ids[order[new]][group]
        shared = (np.bincount(group)[group] > 1) | (np.bincount(group, several[order])[group] > 0)
        pick = order[shared]
        hub, of_, keys = hub[shared], of[pick], keys[pick]
        back = np.argsort(of_, kind="stable")
        hub, of_, keys = hub[back], of_[back], keys[back]
        cut = np.searchsorted(of_, np.arange(len(raw[0]) + 1))
        rows = [(c, keys[x:y].tobytes(), hub[x:y].tobytes()) for c, x, y in zip(table.column("chunk").to_pylist(), cut[:-1], cut[1:]) if y > x]
        release()
        return pa.table({"__chunk": pa.array([r[0] for r in rows], pa.int32()), "keys": pa.array([r[1] for r in rows], pa.binary()), "hubs": pa.array([r[2] for r in rows], pa.binary())})

    def members(key: tuple, table: pa.Table, replies: pa.Table) -> pa.Table:
        keys, ids, n = chunk_bands(table)
        known, hub = (np.frombuffer(b"".join(replies.column(c).to_pylist()), d) for c, d in (("keys", "<u8"), ("hubs", "<i8")))
        order = np.argsort(known)
        known, hub = known[order], hub[order]
        at = np.minimum(np.searchsorted(known, keys), max(len(known) - 1, 0))
        pick = known[at] == keys if len(known) else np.zeros(len(keys), bool)
        release()
        return pa.table({"band": pa.array(keys[pick].view(np.int64)), "id": pa.array(ids[pick]), "n": pa.array(n[pick]), "hub": pa.array(hub[at[pick]] if len(known) else ids[:0])})

    asks = parted.groupBy("__chunk").applyInArrow(ask, "bucket int, chunk int, keys binary, ids binary, several binary")
    replies = asks.repartitionById(chunks, "bucket").groupBy("bucket").applyInArrow(answer, "__chunk int, keys binary, hubs binary").repartitionById(chunks, "__chunk")
    return parted.groupBy("__chunk").cogroup(replies.groupBy("__chunk")).applyInArrow(members, "band long, id long, n long, hub long")


def packed_texts(docs: DataFrame) -> DataFrame:
    """id, blob: whole texts compressed before they are shuffled."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pack = zstandard.ZstdCompressor(3)
        for batch in batches:
            for lo in range(0, len(batch), 500):
                part = batch.slice(lo, 500)
                yield pa.record_batch({"id": part.column("doc_id"), "blob": pa.array([pack.compress(t) for t in texts_of(part)], pa.binary())})
        release()

    return docs.where("doc_id is not null").select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, "id long, blob binary")


def confirm(pairs: DataFrame, known: DataFrame, size: int, percent: int, salted: int = 64) -> DataFrame:
    """Of pairs (a, b), those whose full sets have 100 * |A n B| >= percent * |A u B|; known: id, sketch, blob.

    A pair ships b's sketch and text to a's; a that is in many pairs is copied to as many salts as keep `salted` pairs
    each, so no group grows with the data.
    """
    counts = pairs.groupBy("a").agg(F.count("*").alias("c")).withColumn("salts", (F.col("c") / salted).cast("int") + 1)
    left = counts.withColumn("salt", F.explode(F.sequence(F.lit(0), F.col("salts") - 1))).join(known, F.col("a") == F.col("id")).select("a", "salt", F.lit(None).cast("long").alias("b"), "sketch", "blob")
    right = pairs.join(counts, "a").withColumn("salt", F.pmod(F.xxhash64("b"), F.col("salts")).cast("int")).join(known, F.col("b") == F.col("id")).select("a", "salt", "b", "sketch", "blob")

    def run(key: tuple, table: pa.Table) -> pa.Table:
        unpack = zstandard.ZstdDecompressor()
        ids = table.column("b").to_pylist()
        own = ids.index(None)
        others = [i for i, x in enumerate(ids) if x is not None]
        raw, blob = table.column("sketch").to_pylist(), table.column("blob").to_pylist()
        reg = np.frombuffer(b"".join(raw), np.uint16).reshape(-1, BUCKETS)
        near = estimate(reg[others], reg[own]) >= percent / 100 - MARGIN
        others = [i for i, ok in zip(others, near) if ok]
        good = []
        if others:
            text = unpack.decompress(blob[own])
            _, mine, _ = shingle_sets([text], size)
            for lo in range(0, len(others), 32):
                part = others[lo : lo + 32]
                texts = [unpack.decompress(blob[i]) for i in part]
                d, h, _ = shingle_sets(texts, size)
                at = np.minimum(np.searchsorted(mine, h), len(mine) - 1)
                inter = np.bincount(d[mine[at] == h], minlength=len(part))
                n = np.bincount(d, minlength=len(part))
                like = [k for k, (x, m) in enumerate(zip(inter, n)) if 100 * x >= percent * (m + len(mine) - x)]
                if like:  # hashes agree; the shingles themselves decide
                    first, *rest = exact_sets([text, *(texts[k] for k in like)], size)
                    good += [ids[part[k]] for k, x in zip(like, rest) if 100 * len(first & x) >= percent * len(first | x)]
        release()
        return pa.table({"a": pa.array([key[0].as_py()] * len(good), pa.int64()), "b": pa.array(good, pa.int64())})

    return left.unionByName(right).groupBy("a", "salt").applyInArrow(run, "a long, b long")


def similar_size(a: str, b: str, percent: int) -> Column:
    """Sets of such sizes can reach the similarity at all."""
    return (F.col(a) * 100 >= F.col(b) * percent) & (F.col(b) * 100 >= F.col(a) * percent)


def still_open(members: DataFrame, label: DataFrame) -> DataFrame:
    """band, id, n, component of the buckets that hold several components."""
    tagged = members.join(label.withColumnRenamed("node", "id"), "id", "left").select("band", "id", "n", F.coalesce("component", "id").alias("component"))
    mixed = tagged.groupBy("band").agg(F.min("component").alias("lo"), F.max("component").alias("hi")).where("lo < hi").select("band")
    return written(tagged.join(mixed, "band", "left_semi"), "open")


def linked_in_blocks(open_: DataFrame, known: DataFrame, size: int, percent: int, block: int = 2048) -> DataFrame:
    """Links (a, b) between members of one band in different components, by their full sets; enough of them to join
    every two components that any such pair joins within a task.

    A bucket's members are dealt to blocks, and so are the members outside its largest component, which ask. A task
    compares one block of askers with one block of members, `block` of each about, whatever the bucket's size: sketches
    first, then the sets of pairs that these and the sizes don't rule out, the likeliest first and none whose components
    the task has joined already. So a task returns fewer links than it has members, however many pairs are alike. A pair
    that shares several bands belongs to the first of them.
    """
    sizes = open_.groupBy("band", "component").agg(F.count("*").alias("c"))
    blocks = lambda c: (c / block).cast("int")
    main = sizes.groupBy("band").agg(F.max(F.struct("c", "component")).alias("m"), F.sum("c").alias("total")).select("band", F.col("m.component").alias("main"), blocks(F.col("total")).alias("last"), blocks(F.col("total") - F.col("m.c")).alias("last_ask"))
    rows = open_.join(main, "band").join(known, "id")
    minor = F.col("component") != F.col("main")
    mine = F.pmod(F.xxhash64("id"), F.col("last") + 1).cast("int")
    asking = F.pmod(F.xxhash64("id", F.lit(1)), F.col("last_ask") + 1).cast("int")
    columns = (minor.alias("minor"), "id", "n", "component", "sketch", "blob")
    whole = rows.select("band", mine.alias("salt"), F.explode(F.sequence(F.lit(0), F.col("last_ask"))).alias("part"), F.lit(False).alias("asks"), *columns)
    asks = rows.where(minor).select("band", F.explode(F.sequence(F.lit(0), F.col("last"))).alias("salt"), asking.alias("part"), F.lit(True).alias("asks"), *columns)

    def run(key: tuple, table: pa.Table) -> pa.Table:
        ask = table.column("asks").to_numpy(zero_copy_only=False)
        minor_ = table.column("minor").to_numpy(zero_copy_only=False)
        ids, n, comp = (table.column(c).to_numpy() for c in ("id", "n", "component"))
        reg = np.frombuffer(b"".join(table.column("sketch").to_pylist()), np.uint16).reshape(-1, BUCKETS)
        here = np.flatnonzero(~ask)
        own = int(np.flatnonzero(band_keys(reg[:1])[0] == key[0].as_py())[0])
        blob, unpack = table.column("blob"), zstandard.ZstdDecompressor()
        parent: dict[int, int] = {}
        sets: dict[int, np.ndarray] = {}
        left, right = [], []

        def root(c: int) -> int:
            while (up := parent.get(c, c)) != c:
                parent[c] = c = parent.get(up, up)
            return c

        def text(row: int) -> bytes:
            return unpack.decompress(blob[row].as_py())

        def hashes(row: int) -> np.ndarray:
            if row not in sets:
                sets[row] = shingle_sets([text(row)], size)[1]
            return sets[row]

        for x in np.flatnonzero(ask):
            fit = (comp[here] != comp[x]) & (100 * np.minimum(n[here], n[x]) >= percent * np.maximum(n[here], n[x])) & (~minor_[here] | (ids[here] > ids[x]))
            y = here[fit]
            if not len(y):
                continue
            same = reg[y] == reg[x]
            first = same.reshape(len(y), BANDS, ROWS).all(-1).argmax(-1) == own
            like = corrected(same.mean(-1))
            pick = np.flatnonzero(first & (like >= percent / 100 - MARGIN))
            y = y[pick[np.argsort(-like[pick], kind="stable")]]
            for row in y.tolist():
                if root(int(comp[row])) == root(int(comp[x])):
                    continue
                a, b = hashes(int(x)), hashes(row)
                common = int((b[np.minimum(np.searchsorted(b, a), len(b) - 1)] == a).sum())
                if 100 * common >= percent * (len(a) + len(b) - common):
                    one, two = exact_sets([text(int(x)), text(row)], size)  # hashes agree; the shingles themselves decide
                    if 100 * len(one & two) >= percent * len(one | two):
                        left.append(min(int(ids[x]), int(ids[row])))
                        right.append(max(int(ids[x]), int(ids[row])))
                        parent[root(int(comp[row]))] = root(int(comp[x]))
        release()
        return pa.table({"a": pa.array(left, pa.int64()), "b": pa.array(right, pa.int64())})

    return whole.unionByName(asks).groupBy("band", "salt", "part").applyInArrow(run, "a long, b long")


def near_duplicates(docs: DataFrame, shingle: int = 2, percent: int = 80) -> DataFrame:
    """doc_id, n_shingles, component_id, kept, n_links of every row of docs (integer doc_id).

    Lower-cased (A-Z) words; a set is the distinct `shingle`-word sequences, or the whole sequence of fewer words. Links:
    100 * |A n B| >= percent * |A u B|. component_id is the least doc_id that can be reached. Texts that are null or
    have no word are linked with nothing; so is a row without a doc_id. Rows with one doc_id and different texts
    join their components. An empty table gives an empty result. n_links counts confirmed comparisons of the
    document's class, not all pairs. doc_id must be an integer (TypeError otherwise); other columns are ignored.
    """
    if not isinstance(docs.schema["doc_id"].dataType, T.IntegralType):
        raise TypeError("doc_id must be an integer")
    found = written(sketches(docs, shingle), "sketches")
    some = found.where("n_shingles > 0 and doc_id is not null")
    reps = some.groupBy("text_key").agg(F.min(F.struct(F.col("doc_id").cast("long").alias("rep"), "n_shingles", "sketch")).alias("m")).select("text_key", "m.*")
    reps = written(reps, "classes")
    members = written(shared_bands(reps), "members")  # only bands that bring documents together
    wanted = members.select("id").distinct()
    sketch_of = reps.select(F.col("rep").alias("id"), "sketch")
    known = written(wanted.join(sketch_of, "id").join(packed_texts(docs).dropDuplicates(["id"]), "id"), "texts")
    first = members.where("hub < id").groupBy("id").agg(F.min("hub").alias("a")).select("a", F.col("id").alias("b"))
    linked = written(confirm(first, known, shingle, percent), "links")
    # members that are in another component than a random member of their bucket meet a few such members
    open_ = still_open(members, components(linked))
    centre = open_.groupBy("band").agg(F.min(F.struct(F.xxhash64("id", "band").alias("o"), F.col("id").alias("a"), F.col("component").alias("c"), F.col("n").alias("na"))).alias("m")).select("band", "m.a", "m.c", "m.na")
    met = open_.join(centre, "band").where(F.col("component") != F.col("c")).where(similar_size("n", "na", percent)).select(F.least("a", "id").alias("a"), F.greatest("a", "id").alias("b"), F.xxhash64("id", "a").alias("o"), "id").distinct()
    turn = F.row_number().over(Window.partitionBy("id").orderBy("o"))
    second = met.withColumn("r", turn).where(F.col("r") <= MEETINGS).select("a", "b").distinct()
    linked = written(linked.unionByName(confirm(second, known, shingle, percent)), "links")
    # what is still in different components is compared in full, sketch by sketch
    more = written(linked_in_blocks(still_open(members, components(linked)), known, shingle, percent), "links")
    links = linked.unionByName(more)
    # rows of one doc_id with different sets belong together as well
    same_id = some.join(reps, "text_key").select(F.col("rep").alias("a"), F.col("doc_id").cast("long").alias("b")).where("a != b")
    doubled = some.groupBy("doc_id").agg(F.count("*").alias("c")).where("c > 1").select(F.col("doc_id").cast("long").alias("b"))
    final = components(links.unionByName(same_id.join(doubled, "b", "left_semi").select("a", "b"))).withColumnRenamed("node", "rep")
    degree = links.select(F.explode(F.array("a", "b")).alias("rep")).groupBy("rep").agg(F.count("*").alias("n_links"))
    classes = reps.select("text_key", "rep").join(final, "rep", "left").join(degree, "rep", "left").select("text_key", F.coalesce("component", "rep").alias("component"), F.coalesce("n_links", F.lit(0)).alias("n_links"))
    out = found.select("doc_id", "n_shingles", F.when((F.col("n_shingles") > 0) & F.col("doc_id").isNotNull(), F.col("text_key")).alias("text_key")).join(classes, "text_key", "left")
    component = F.coalesce("component", F.col("doc_id").cast("long"))
    return out.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"), F.coalesce("n_links", F.lit(0)).alias("n_links"))


def op2_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet")).select("doc_id", "n_shingles", "component_id", "kept")
