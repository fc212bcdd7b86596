"""Language identification with language-bitmask n-gram filters.

A filter is a bit-sliced Bloom filter: every slot holds one bit per language, in
as many 64-bit words as the languages need,
so that the AND of an n-gram's slots returns all languages containing it at
once.  A document's languages are decided by per-language popcounts over its
n-grams, corrected for each slice's false-positive rate.

n-grams are 4 bytes of the lower-cased text with every run of other signs as
one space.  The inventories are fitted on a bounded sample of documents with a
declared language; identification reads whole texts.

Defined cases.  Null, empty and letterless texts, and texts whose best language
covers less than the least share, get 'und' and are rejected.  Ties go to the
language first in alphabetical order.  Repeated rows are decided each.  With no
fitted language everything is 'und'.  Filtering keeps all columns untouched.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from docrel.llm.common import U64, large_text, mix64, text_slices, tidy, utf8

SLOTS_LOG2 = 20
HASHES = 2
MAX_DOCS_PER_LANGUAGE = 1000
LEAST_SHARE = 0.5
LEAST_FREQUENCY = 4e-6
SLICE = 1 << 18  # n-grams and their masks take some 60 bytes of memory for each byte of a slice

_CLASS = np.full(256, 32, dtype=np.uint8)
_CLASS[128:] = np.arange(128, 256)
for _c in b"abcdefghijklmnopqrstuvwxyz":
    _CLASS[_c] = _c


@dataclass(frozen=True)
class LanguageFilter:
    languages: tuple[str, ...]
    slots: np.ndarray  # uint64 masks, one row of words per slot
    false_positive: np.ndarray

    def masks(self, grams: np.ndarray) -> np.ndarray:
        """Bitmask, a row of words, of the languages that contain each n-gram."""
        out = None
        for at in _slots(grams):
            m = self.slots[at]
            out = m if out is None else out & m
        return out


def _slots(grams: np.ndarray) -> Iterator[np.ndarray]:
    h = mix64(grams.astype(U64) + U64(0x51ED270B))
    for k in range(HASHES):
        yield ((h >> U64(k * 24)) & U64((1 << SLOTS_LOG2) - 1)).astype(np.int64)


def grams_of(texts: pa.Array) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(first row, last row + 1, n-grams, row of each) by slices."""
    border, glue = pa.scalar(" ", pa.large_string()), pa.scalar("", pa.large_string())
    for a, b in text_slices(texts, SLICE):
        raw, offsets = utf8(pc.binary_join_element_wise(border, pc.utf8_lower(texts.slice(a, b - a)), border, glue))
        n = len(raw) - 3
        if n <= 0:
            yield a, b, np.zeros(0, dtype=np.uint32), np.zeros(0, dtype=np.int64)
            continue
        c = _CLASS[raw]
        w = c.astype(np.uint32)
        g = w[:n] | (w[1 : n + 1] << np.uint32(8)) | (w[2 : n + 2] << np.uint32(16)) | (w[3 : n + 3] << np.uint32(24))
        space = (c == 32).view(np.uint8)
        good = (space[:n] + space[1 : n + 1] + space[2 : n + 2] + space[3 : n + 3]) <= 1
        for off in offsets[1:-1]:
            good[max(0, off - 3) : off] = False
        at = np.flatnonzero(good)
        yield a, b, g[at], np.searchsorted(offsets, at, side="right") - 1


def fit(docs: DataFrame, per_language: int = MAX_DOCS_PER_LANGUAGE) -> LanguageFilter:
    """Filter from at most ``per_language`` documents of each declared language (the least in a hashed order).

    Ties in the order go by doc_id; repeated rows count once.  What reaches the driver are the sample's frequent n-grams, bounded by the sample.
    """
    from pyspark.sql import Window as W

    named = docs.where("lang IS NOT NULL AND text IS NOT NULL AND doc_id IS NOT NULL").select("doc_id", "lang", F.shiftrightunsigned(F.xxhash64(F.lit("lang"), "doc_id"), 1).alias("__h"))
    sizes = F.broadcast(named.groupBy("lang").agg(F.count("*").alias("__n")))  # one row a language
    # rows below a hash bound that twice the sample is expected to pass, so no language is gathered whole
    few = named.join(sizes, "lang").where(F.col("__h") <= F.lit(2.0**63) * 2 * (per_language + 20) / F.col("__n"))
    ids = few.withColumn("__r", F.row_number().over(W.partitionBy("lang").orderBy("__h", "doc_id"))).where(F.col("__r") <= per_language).select("doc_id", F.col("lang").alias("__l")).distinct()
    sample = docs.select("doc_id", "text", "lang").join(F.broadcast(ids), "doc_id").where("lang = __l")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            langs = np.array(batch.column("__l").to_pylist(), dtype=object)
            texts = large_text(batch.column("text"))
            for lang in sorted(set(langs)):
                grams = [g for _, _, g, _ in grams_of(texts.filter(pa.array(langs == lang)))]
                u, n = np.unique(np.concatenate(grams), return_counts=True)
                yield pa.RecordBatch.from_pydict({"lang": pa.array([lang] * len(u), pa.string()), "gram": pa.array(u.astype(np.int64)), "n": pa.array(n.astype(np.int64))})

    counted = sample.select("__l", "text").mapInArrow(count, "lang string, gram long, n long").groupBy("lang", "gram").agg(F.sum("n").alias("n"))
    total = W.partitionBy("lang")
    kept = counted.withColumn("t", F.sum("n").over(total)).where((F.col("n") >= 2) & (F.col("n") >= F.col("t") * LEAST_FREQUENCY)).select("lang", "gram").toArrow()
    names = tuple(sorted(set(kept.column("lang").to_pylist())))
    slots = np.zeros((1 << SLOTS_LOG2, max(1, -(-len(names) // 64))), dtype=U64)
    for i, name in enumerate(names):
        grams = kept.filter(pc.equal(kept.column("lang"), name)).column("gram").to_numpy()
        for at in _slots(grams):
            slots[at, i // 64] |= U64(1 << i % 64)
    fill = np.array([np.count_nonzero(slots[:, i // 64] & U64(1 << i % 64)) / len(slots) for i in range(len(names))])
    return LanguageFilter(names, slots, fill**HASHES)


def decide(model: LanguageFilter, texts: pa.Array, least_share: float = LEAST_SHARE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(index of the language or -1, corrected share, n-grams) for each row."""
    n, width = len(texts), max(1, len(model.languages))
    best, share, number = np.full(n, -1), np.zeros(n), np.zeros(n, dtype=np.int64)
    for a, b, grams, row in grams_of(texts):
        total = np.bincount(row, minlength=b - a)
        number[a:b] = total
        if not len(grams) or not model.languages:
            continue
        mask = model.masks(grams)
        f = np.zeros((b - a, width))
        for i in range(width):
            hit = np.bincount(row, weights=((mask[:, i // 64] >> U64(i % 64)) & U64(1)).astype(np.float64), minlength=b - a)
            fp = model.false_positive[i]
            f[:, i] = (hit / np.maximum(1, total) - fp) / max(1e-9, 1 - fp)
        top = f.argmax(axis=1)
        s = f[np.arange(b - a), top]
        best[a:b] = np.where((total > 0) & (s >= least_share), top, -1)
        share[a:b] = np.where(total > 0, np.clip(s, 0, 1), 0)
    return best, share, number


def _too_short(texts: pa.Array, number: np.ndarray) -> np.ndarray:
    """Rows with letters but without one n-gram: no ground to reject them."""
    return (number == 0) & pc.match_substring_regex(texts, r"\p{L}").to_numpy(zero_copy_only=False)


def identify(docs: DataFrame, model: LanguageFilter, least_share: float = LEAST_SHARE) -> DataFrame:
    """doc_id, detected, share, n_grams, keep (identified, or too short to tell); a map over whole texts."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names = np.array([*model.languages, "und"], dtype=object)
        for batch in batches:
            texts = large_text(batch.column("text"))
            best, share, number = decide(model, texts, least_share)
            keep = (best >= 0) | _too_short(texts, number)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(names[best].tolist(), pa.string()), pa.array(np.round(share, 6)), pa.array(number), pa.array(keep)], names=["doc_id", "detected", "share", "n_grams", "keep"])
            tidy()

    return docs.select("doc_id", "text").mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, detected string, share double, n_grams long, keep boolean")


def keep_identified(docs: DataFrame, model: LanguageFilter, wanted: tuple[str, ...] | None = None, least_share: float = LEAST_SHARE) -> DataFrame:
    """Rows whose language is identified and wanted (all fitted languages by default), and those with letters but too short for one n-gram, which give no ground to reject them."""

    ok = np.array([wanted is None or x in wanted for x in model.languages] + [False])

    @F.arrow_udf(T.BooleanType())
    def keep(column: pa.Array) -> pa.Array:
        texts = large_text(column)
        best, _, number = decide(model, texts, least_share)
        out = pa.array(ok[best] | _too_short(texts, number))
        tidy()
        return out

    return docs.where(keep("text"))
