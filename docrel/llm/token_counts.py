"""Token counts of documents without shuffling pre-tokens.

Tier one is a compact table of frequent pre-tokens and their numbers of tokens,
broadcast once as one blob with offsets and opened as a hash table by each
worker; tier two encodes what misses in the worker and keeps the length in the
worker's caches.

Which pre-tokens are frequent is counted over all documents: every task counts
its whole texts' pieces, keeps its most frequent ones when there are many, and
hands on at most a table's worth.  What is left out there costs speed only;
counts of tokens are exact.

Defined cases.  Null and empty texts have 0 pre-tokens and 0 tokens.  Repeated
rows are counted each.  An empty table gives an empty result.  Only doc_id and
text are read, so other columns may have any names.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docrel.llm.bpe import PATTERN, PIECE, SLICE, Encoder, Merges, default_vocabulary, pieces, read_ranks
from docrel.llm.common import large_text, text_slices, tidy

FREQUENT = 32_768
HELD = 8 * FREQUENT  # pieces that a task counts at a time


def frequent_lengths(docs: DataFrame, m: Merges, entries: int = FREQUENT, held: int = HELD) -> tuple[bytes, np.ndarray, np.ndarray]:
    """(bytes, ends, lengths) of up to ``entries`` frequent pre-tokens of all documents."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import regex

        find, seen = regex.compile(PATTERN).findall, Counter()
        for batch in batches:
            texts = large_text(batch.column("text"))
            for a, b in text_slices(texts, SLICE):
                distinct, code, _ = pieces(texts.slice(a, b - a))
                n = np.bincount(code, minlength=len(distinct))
                keep = (pc.binary_length(distinct).to_numpy(zero_copy_only=False) <= PIECE) & (n > 1)  # one in a slice of megabytes is not frequent
                seen.update(dict(zip(distinct.filter(pa.array(keep)).to_pylist(), n[keep].tolist())))
                if len(seen) > held:
                    seen = Counter(dict(seen.most_common(held // 2)))
            tidy()
        c: Counter = Counter()
        for piece, n in seen.items():
            for t in find(piece):
                c[t] += n
        top = sorted(c.items(), key=lambda x: (-x[1], x[0]))[:entries]
        yield pa.RecordBatch.from_pydict({"p": pa.array([k.encode() for k, _ in top], pa.binary()), "n": pa.array([n for _, n in top], pa.int64())})

    rows = docs.select("text").mapInArrow(count, "p binary, n long").groupBy("p").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "p").limit(entries).toArrow()
    tokens = [bytes(p).decode() for p in rows.column("p").to_pylist()]
    e = Encoder(m, max(entries, len(tokens) + 1))
    row = e.lookup(tokens)
    lengths = e.tokens.length[row]
    raw = [t.encode() for t in tokens]
    return b"".join(raw), np.cumsum([len(t) for t in raw], dtype=np.int64), lengths.astype(np.uint8)


def count_tokens(docs: DataFrame, path: str | None = None, entries: int = FREQUENT) -> DataFrame:
    """doc_id, n_pretokens, n_tokens; two maps over the whole texts."""
    m = Merges.build(read_ranks(path or default_vocabulary()))
    shared = docs.sparkSession.sparkContext.broadcast((m, frequent_lengths(docs, m, entries)))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        merges, (blob, ends, lengths) = shared.value
        starts = np.concatenate(([0], ends[:-1])).astype(np.int64)
        e = Encoder(merges, tier={blob[a:b].decode(): int(n) for a, b, n in zip(starts, ends, lengths)})
        for batch in batches:
            pre, tokens = e.count(large_text(batch.column("text")))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(pre), pa.array(tokens)], names=["doc_id", "n_pretokens", "n_tokens"])
            tidy()

    return docs.select("doc_id", "text").mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, n_pretokens long, n_tokens long")
