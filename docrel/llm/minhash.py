"""Near-duplicate documents by min-max hashing.

Each hash function is evaluated once per shingle and gives two signature
values, its least and its greatest over the document, so 96 evaluations make a
signature of 192 values.  Bands of 4 values propose candidates; candidates are
verified on the whole signature.

How a bucket is resolved without a cap: buckets with the same members are
merged first, then a search from one member to the next compares each reached
member with all members not yet reached.  That finds exactly the connected
parts of the bucket's verified-pair graph, costs one comparison per member
when all are alike, and emits one edge per member.  A bucket beyond ``BLOCK``
members (copies of one signature count once) is cut into blocks by hash and
every pair of blocks is searched in a cell of its own: the same connected parts,
but no task holds more than two blocks and many tasks share the work.

Defined cases.  Null, empty and wordless texts have no shingle: they belong to
no group and stay.  Texts of one or two words are one shingle.  Repeated rows
are one group; of a group the row with the least doc_id stays (null ids come
last, then the least text hash).  Columns other than doc_id and text are
carried untouched, whatever their names.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docrel.llm.common import U64, checkpointed, complete_runs, connected_components, large_text, mix64, run_bounds, text_slices, tidy, utf8

EVALUATIONS = 96
ROWS_PER_BAND = 4
SHINGLE_WORDS = 3
THRESHOLD = 0.5
SEED = 20240607
BLOCK = 20_000

_BASE = U64(0x9E3779B97F4A7C15 | 1)
_BASE_INVERSE = U64(pow(int(_BASE), -1, 1 << 64))
_powers: tuple[np.ndarray, np.ndarray] = (np.ones(1, dtype=U64), np.ones(1, dtype=U64))
_WORD = np.zeros(256, dtype=bool)
_WORD[128:] = True
for _c in b"abcdefghijklmnopqrstuvwxyz0123456789_":
    _WORD[_c] = True


def _pow_tables(n: int) -> tuple[np.ndarray, np.ndarray]:
    global _powers
    if len(_powers[0]) < n + 1:
        up, down = np.full(n + 1, _BASE, dtype=U64), np.full(n + 1, _BASE_INVERSE, dtype=U64)
        up[0] = down[0] = 1
        with np.errstate(over="ignore"):
            _powers = np.multiply.accumulate(up), np.multiply.accumulate(down)
    return _powers


def word_hashes(raw: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hash of every word and the document it is in, from lower-case bytes; whole-array operations only."""
    n = len(raw)
    if not n:
        return np.zeros(0, dtype=U64), np.zeros(0, dtype=np.int64)
    word = _WORD[raw]
    before = np.empty(n, dtype=bool)
    before[0], before[1:] = False, word[:-1]
    edges = offsets[:-1]
    before[edges[edges < n]] = False
    begin = np.flatnonzero(word & ~before)
    after = np.empty(n, dtype=bool)
    after[-1], after[:-1] = False, word[1:]
    inner = edges[(edges > 0) & (edges < n)]
    after[inner - 1] = False
    end = np.flatnonzero(word & ~after) + 1
    up, down = _pow_tables(n)
    with np.errstate(over="ignore"):
        total = np.zeros(n + 1, dtype=U64)
        np.cumsum(raw.astype(U64) * up[:n], out=total[1:])
        h = mix64((total[end] - total[begin]) * down[begin] + (end - begin).astype(U64))
    return h, np.searchsorted(offsets, begin, side="right") - 1


def signatures(texts: pa.Array, evaluations: int = EVALUATIONS, shingle: int = SHINGLE_WORDS) -> tuple[np.ndarray, np.ndarray]:
    """(rows, matrix): signature [minima | maxima] as uint32 of every row that has a word."""
    multipliers = mix64(np.arange(1, evaluations + 1, dtype=U64) + U64(SEED)) | U64(1)
    rows, parts = [], []
    for a, b in text_slices(texts):
        raw, offsets = utf8(pc.utf8_lower(texts.slice(a, b - a)))
        words, doc = word_hashes(raw, offsets)
        if not len(words):
            continue
        first = run_bounds(doc)
        count = np.diff(first)
        at = np.arange(len(words)) - np.repeat(first[:-1], count)
        left = np.repeat(count, count) - at
        with np.errstate(over="ignore"):
            h = words * U64(0x9FB21C651E98DF25)
            for k in range(1, shingle):
                moved = np.zeros_like(words)
                moved[:-k] = words[k:]
                h += np.where(left > k, moved, U64(0)) * (U64(2 * k + 1) * U64(0xD6E8FEB86659FD93))
        keep = at <= np.maximum(0, np.repeat(count, count) - shingle)
        h = mix64(h[keep])
        starts = np.concatenate(([0], np.cumsum(np.maximum(1, count - shingle + 1))[:-1]))
        out = np.empty((len(count), 2 * evaluations), dtype=np.uint32)
        with np.errstate(over="ignore"):
            for p in range(evaluations):
                v = ((h * multipliers[p]) >> U64(32)).astype(np.uint32)
                out[:, p] = np.minimum.reduceat(v, starts)
                out[:, evaluations + p] = np.maximum.reduceat(v, starts)
        rows.append(doc[first[:-1]] + a)
        parts.append(out)
    if not rows:
        return np.zeros(0, dtype=np.int64), np.zeros((0, 2 * evaluations), dtype=np.uint32)
    return np.concatenate(rows), np.concatenate(parts)


def band_keys(matrix: np.ndarray, rows_per_band: int = ROWS_PER_BAND) -> np.ndarray:
    """One 64-bit key per band, different between bands."""
    n, width = matrix.shape
    bands = width // rows_per_band
    m = matrix[:, : bands * rows_per_band].reshape(n, bands, rows_per_band).astype(U64)
    with np.errstate(over="ignore"):
        k = np.broadcast_to(np.arange(1, bands + 1, dtype=U64) * U64(0x9E3779B97F4A7C15), (n, bands)).copy()
        for r in range(rows_per_band):
            k = mix64(k ^ (m[:, :, r] + U64(0x632BE59BD9B4E019)))
    return k


def sign(docs: DataFrame, evaluations: int = EVALUATIONS, rows_per_band: int = ROWS_PER_BAND) -> DataFrame:
    """doc_id, th (hash of the raw text), sh (hash of the signature), bands, sig (lowest byte of each value); narrow and map-only."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows, m = signatures(large_text(batch.column("text")), evaluations)
            if not len(rows):
                continue
            bands = band_keys(m, rows_per_band)
            with np.errstate(over="ignore"):
                sh = mix64((bands * (np.arange(bands.shape[1], dtype=U64) * U64(2) + U64(1))).sum(axis=1, dtype=U64)).view(np.int64)
            flat, width = np.ascontiguousarray(bands).view(np.int64).ravel(), bands.shape[1]
            sig = np.ascontiguousarray((m & np.uint32(255)).astype(np.uint8))
            offs = np.arange(len(rows) + 1, dtype=np.int32)
            index = pa.array(rows)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id").take(index),
                    batch.column("th").take(index),
                    pa.array(sh),
                    pa.ListArray.from_arrays(pa.array(offs * width), pa.array(flat)),
                    pa.Array.from_buffers(pa.binary(), len(rows), [None, pa.py_buffer(offs * sig.shape[1]), pa.py_buffer(sig)]),
                ],
                names=["doc_id", "th", "sh", "bands", "sig"],
            )
            tidy()

    narrow = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64("text").alias("th"), "text")
    return narrow.mapInArrow(work, "doc_id long, th long, sh long, bands array<long>, sig binary")


def _shared_buckets(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(k, sh) sorted by k, sh → members of buckets with two or more signatures, under a name made of the members."""
    for t in complete_runs(batches, "k"):
        k, sh = t.column("k").to_numpy(), t.column("sh").to_numpy()
        fresh = np.ones(len(k), dtype=bool)
        fresh[1:] = (k[1:] != k[:-1]) | (sh[1:] != sh[:-1])
        k, sh = k[fresh], sh[fresh]
        at = run_bounds(k)
        size = np.diff(at)
        with np.errstate(over="ignore"):
            name = mix64(np.add.reduceat(mix64(sh.view(U64)), at[:-1]) + size.astype(U64)).view(np.int64)
        many = np.repeat(size > 1, size)
        if many.any():
            yield pa.RecordBatch.from_arrays([pa.array(np.repeat(name, size)[many]), pa.array(sh[many]), pa.array(np.repeat(size, size)[many])], names=["bucket", "sh", "n"])


def _cells(members: DataFrame, block: int) -> DataFrame:
    """(cell, sh): a bucket is one cell, or a cell for every pair of its blocks."""
    blocks = F.ceil(F.col("n") / block)
    mine = F.pmod(F.xxhash64("sh"), blocks)
    pairs = F.transform(F.sequence(F.lit(0).cast("long"), blocks - 1), lambda k: F.xxhash64("bucket", F.least(k, mine), F.greatest(k, mine)))
    return members.select("sh", F.explode(F.when(blocks > 1, pairs).otherwise(F.array("bucket"))).alias("cell"))


def bucket_edges(ids: np.ndarray, sig: np.ndarray, threshold: float) -> list[tuple[int, int]]:
    """Edges that connect what the bucket's verified pairs connect, one per reached member."""
    chance = 1 / 256
    need = int(np.ceil(sig.shape[1] * (chance + threshold * (1 - chance)) - 1e-9))
    out: list[tuple[int, int]] = []
    rest = np.arange(len(ids))
    while len(rest) > 1:
        frontier, rest = [rest[0]], rest[1:]
        while frontier and len(rest):
            x = frontier.pop()
            hit = np.count_nonzero(sig[rest] == sig[x], axis=1) >= need
            found = rest[hit]
            out += [(int(ids[y]), int(ids[x])) for y in found]
            frontier += list(found)
            rest = rest[~hit]
    return out


def _verify(threshold: float):
    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in complete_runs(batches, "cell"):
            at, ids = run_bounds(t.column("cell").to_numpy()), t.column("sh").to_numpy()
            raw = t.column("sig").combine_chunks().cast(pa.large_binary())
            raw = raw.chunk(0) if isinstance(raw, pa.ChunkedArray) else raw
            data, offs = utf8(raw)
            sig = data.reshape(len(ids), -1)
            pairs: list[tuple[int, int]] = []
            for a, b in zip(at[:-1], at[1:]):
                pairs += bucket_edges(ids[a:b], sig[a:b], threshold)
            if pairs:
                p = np.array(pairs, dtype=np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(p[:, 0]), pa.array(p[:, 1])], names=["u", "v"])

    return work


def grouped(docs: DataFrame, threshold: float = THRESHOLD, block: int = BLOCK) -> DataFrame:
    """doc_id, th, keep_id, keep_th, n for every row whose group has two rows or more; the row to keep has (keep_id, keep_th).

    Shuffles: band keys once (16 bytes each), signatures of documents that share
    a bucket, and narrow id rows.  Texts are never shuffled.
    """
    signed = checkpointed(sign(docs))
    keys = signed.select(F.explode("bands").alias("k"), "sh")
    parts = docs.sparkSession.conf.get("spark.sql.shuffle.partitions")
    members = keys.repartition(int(parts), "k").sortWithinPartitions("k", "sh").mapInArrow(_shared_buckets, "bucket long, sh long, n long").distinct()
    members = checkpointed(members)
    wanted = signed.select("sh", "sig").join(members.select("sh").distinct(), "sh", "left_semi").groupBy("sh").agg(F.first("sig").alias("sig"))
    edges = _cells(members, block).join(wanted, "sh").repartition(int(parts), "cell").sortWithinPartitions("cell", "sh").mapInArrow(_verify(threshold), "u long, v long")
    component = connected_components(edges)
    rows = signed.select("doc_id", "th", "sh").join(component.withColumnRenamed("node", "sh"), "sh", "left").select("doc_id", "th", F.coalesce("component", "sh").alias("g"))
    best = rows.groupBy("g").agg(F.count("*").alias("n"), F.min(F.struct(F.col("doc_id").isNull().alias("x"), "doc_id", "th")).alias("b")).where("n > 1")
    return rows.join(best, "g").select("doc_id", "th", F.col("b.doc_id").alias("keep_id"), F.col("b.th").alias("keep_th"), "n")


def near_duplicates(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """Pairs (doc_id, duplicate_of): each document to drop and the one of its group that stays.

    A repeated row of the kept document itself appears as (x, x).
    """
    g = grouped(docs, threshold)
    other = g.where(~(F.col("doc_id").eqNullSafe(F.col("keep_id")) & F.col("th").eqNullSafe(F.col("keep_th"))))
    again = g.where(F.col("doc_id").eqNullSafe(F.col("keep_id")) & F.col("th").eqNullSafe(F.col("keep_th"))).groupBy("doc_id", "th", "keep_id").agg(F.count("*").alias("c")).where("c > 1").select("doc_id", "keep_id", F.explode(F.sequence(F.lit(2).cast("long"), F.col("c"))))
    return other.select("doc_id", F.col("keep_id").alias("duplicate_of")).unionAll(again.select("doc_id", "keep_id"))


def drop_near_duplicates(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` less all but one of each group; all columns as they are.

    Only ids of rows that go are joined back.  A kept row that is repeated
    whole is reduced to one by a window over just those repeats.
    """
    g = grouped(docs, threshold)
    stays = F.col("doc_id").eqNullSafe(F.col("keep_id")) & F.col("th").eqNullSafe(F.col("keep_th"))
    fate = checkpointed(g.groupBy("doc_id", "th").agg(F.max(stays).alias("stays"), F.count("*").alias("c")).where("NOT stays OR c > 1"))
    # one column of the rows as they are and two of our own: no name can clash
    rows = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("row"), F.col("doc_id").cast("long").alias("d"), F.xxhash64("text").alias("t"))
    gone = fate.where("NOT stays").select(F.col("doc_id").alias("d2"), F.col("th").alias("t2"))
    repeats = fate.where("stays").select(F.col("doc_id").alias("d2"), F.col("th").alias("t2"))
    same = F.col("d").eqNullSafe(F.col("d2")) & (F.col("t") == F.col("t2"))
    left = rows.join(gone, same, "left_anti")
    if repeats.isEmpty():
        return left.select("row.*")
    once = left.join(repeats, same, "left_anti").select("row.*")
    return once.unionByName(left.join(repeats, same, "left_semi").groupBy("d", "t").agg(F.first("row").alias("row")).select("row.*"))
