"""Byte-level BPE encoding and decoding with whole-array merges.

Texts are first cut where a pre-token surely begins, before a space that a
non-blank follows; equal pieces of a slice are found by Arrow's dictionary, so
the pre-token pattern runs once per distinct piece.  Pre-tokens that a worker
has not met are put into padded matrices by length.  In every round each row
merges its leftmost pair of least rank; ranks come from a hashed table of id
pairs; merged rows are compacted by one column and rows without a mergeable pair
leave.  Results are kept in caches of pieces (by two 64-bit hashes, in arrays)
and of pre-tokens, so each distinct one is merged about once per task.  Pre-tokens above ``LONG`` bytes,
where one merge a round would be quadratic, take the same merge order from a
heap; test_long_and_repetitive_pre_tokens has both beside a reference.

The vocabulary file's path is a parameter; the file is read on the driver and
never copied into the repository.

Defined cases.  A null text encodes to null with 0 tokens, an empty one to an
empty list.  Text that looks like a special token is ordinary text.  Repeated
rows are encoded each.  An empty table gives an empty result.  Only doc_id and
text are read, so other columns may have any names.
"""

from __future__ import annotations

import base64
import heapq
from collections.abc import Callable, Iterator
from dataclasses import dataclass
from itertools import chain, repeat

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame

from docrel.llm.common import U64, large_text, mix64, ragged_gather, text_slices, tidy, utf8

PATTERN = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
LONG = 256
PIECE = 64  # longer pieces are not kept
CACHE_ENTRIES = 100_000
CACHE_PIECES = 500_000  # of about 60 bytes each, in arrays
SLICE = 1 << 20
ENCODE_SLICE = 1 << 19  # encoding takes some 50 bytes of memory for each byte of a slice, decoding 25
DECODE_SLICE = 1 << 17
# a byte that starts a non-blank sign: ASCII signs, and lead bytes under which no blank stands
_SOLID = np.array([33 <= i <= 126 or (i >= 0xC3 and i not in (0xE1, 0xE2, 0xE3)) for i in range(256)])
_NONE = np.int32(2**31 - 1)


def default_vocabulary() -> str:
    from docrel import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def read_ranks(path: str) -> dict[bytes, int]:
    """Token bytes → id, from a file of base64 tokens and ranks."""
    with open(path, "rb") as f:
        return {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}


@dataclass
class Merges:
    """Hashed pair lookup (open addressing) and the bytes of every id."""

    keys: np.ndarray
    values: np.ndarray
    bits: int
    byte_ids: np.ndarray
    token_at: np.ndarray
    token_bytes: np.ndarray

    @classmethod
    def build(cls, ranks: dict[bytes, int]) -> Merges:
        left, right, out = [], [], []
        for token, i in ranks.items():
            for cut in range(1, len(token)):
                a = ranks.get(token[:cut])
                if a is not None and (b := ranks.get(token[cut:])) is not None:
                    left.append(a), right.append(b), out.append(i)
        keys = (np.array(left, dtype=U64) << U64(32)) | np.array(right, dtype=U64)
        values = np.array(out, dtype=np.int32)
        bits = max(4, int(np.ceil(np.log2(max(1, len(keys)) * 3))))
        table, held = np.full(1 << bits, 2**64 - 1, dtype=U64), np.full(1 << bits, _NONE, dtype=np.int32)
        at, todo = (mix64(keys) & U64((1 << bits) - 1)).astype(np.int64), np.arange(len(keys))
        while len(todo):
            free = table[at[todo]] == U64(2**64 - 1)
            slot, who = np.unique(at[todo[free]], return_index=True)
            placed = todo[free][who]
            table[slot], held[slot] = keys[placed], values[placed]
            todo = np.setdiff1d(todo, placed, assume_unique=True)
            at[todo] = (at[todo] + (table[at[todo]] != U64(2**64 - 1))) & ((1 << bits) - 1)
        size = max(ranks.values(), default=-1) + 1
        pieces = [b""] * size
        for token, i in ranks.items():
            pieces[i] = token
        token_at = np.concatenate(([0], np.cumsum([len(p) for p in pieces]))).astype(np.int64)
        byte_ids = np.array([ranks.get(bytes([i]), -1) for i in range(256)], dtype=np.int32)
        if (byte_ids < 0).any():
            raise ValueError("the vocabulary lacks single bytes")
        return cls(table, held, bits, byte_ids, token_at, np.frombuffer(b"".join(pieces), dtype=np.uint8))

    def lookup(self, left: np.ndarray, right: np.ndarray) -> np.ndarray:
        """Id (= rank) of the merged pair, or the greatest int32."""
        key = (left.astype(U64) << U64(32)) | right.astype(U64)
        at = (mix64(key) & U64((1 << self.bits) - 1)).astype(np.int64)
        found = self.keys[at]
        out = np.where(found == key, self.values[at], _NONE)
        todo = np.flatnonzero((found != key) & (found != U64(2**64 - 1)))
        while len(todo):
            at[todo] = (at[todo] + 1) & ((1 << self.bits) - 1)
            found = self.keys[at[todo]]
            hit = found == key[todo]
            out[todo[hit]] = self.values[at[todo[hit]]]
            todo = todo[~hit & (found != U64(2**64 - 1))]
        return out


def merge_matrix(m: Merges, ids: np.ndarray, lengths: np.ndarray) -> list[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Merge the rows of a padded matrix to the end; (row numbers, matrix, lengths) of the rows as they finish."""
    done, rows = [], np.arange(len(ids))
    rank = np.full((len(ids), max(0, ids.shape[1] - 1)), _NONE, dtype=np.int32)
    if rank.size:
        i, j = np.nonzero(np.arange(rank.shape[1]) < (lengths - 1)[:, None])
        rank[i, j] = m.lookup(ids[i, j], ids[i, j + 1])
    while len(rows):
        if not rank.shape[1]:
            done.append((rows, ids, lengths))
            break
        at = rank.argmin(axis=1)
        low = rank[np.arange(len(rows)), at]
        end = low == _NONE
        if end.any():
            done.append((rows[end], ids[end], lengths[end]))
            live = ~end
            rows, ids, rank, lengths, at, low = rows[live], ids[live], rank[live], lengths[live], at[live], low[live]
            if not len(rows):
                break
        r = np.arange(len(rows))
        ids[r, at] = low
        column = np.arange(ids.shape[1] - 1)
        ids = np.where(column <= at[:, None], ids[:, :-1], ids[:, 1:])
        lengths = lengths - 1
        column = np.arange(rank.shape[1] - 1)
        rank = np.where(column < at[:, None], rank[:, :-1], rank[:, 1:]) if rank.shape[1] > 1 else np.full((len(rows), 0), _NONE, dtype=np.int32)
        right = np.flatnonzero(at + 1 < lengths)
        rank[right, at[right]] = m.lookup(ids[right, at[right]], ids[right, at[right] + 1])
        last = np.flatnonzero((at + 1 >= lengths) & (at < rank.shape[1]))
        rank[last, at[last]] = _NONE
        left = np.flatnonzero(at > 0)
        rank[left, at[left] - 1] = m.lookup(ids[left, at[left] - 1], ids[left, at[left]])
        width = int(lengths.max())
        ids, rank = ids[:, :width], rank[:, : max(0, width - 1)]
    return done


def merge_long(m: Merges, token: bytes) -> np.ndarray:
    """One long pre-token: the same order of merges, from a heap over a linked list."""
    ids = m.byte_ids[np.frombuffer(token, dtype=np.uint8)]
    n = len(ids)
    first = m.lookup(ids[:-1], ids[1:])
    ids, nxt, prv, alive = ids.tolist(), list(range(1, n + 1)), list(range(-1, n - 1)), [True] * n
    heap = [(int(first[i]), int(i)) for i in np.flatnonzero(first != _NONE)]
    heapq.heapify(heap)
    known: dict[tuple[int, int], int] = {}

    def rank(a: int, b: int) -> int:
        if (a, b) not in known:
            known[a, b] = int(m.lookup(np.array([a]), np.array([b]))[0])
        return known[a, b]

    while heap:
        r, i = heapq.heappop(heap)
        j = nxt[i] if alive[i] else n
        if j >= n or rank(ids[i], ids[j]) != r:
            continue
        ids[i], alive[j] = r, False
        nxt[i] = nxt[j]
        if nxt[j] < n:
            prv[nxt[j]] = i
        for a, b in ((prv[i], i), (i, nxt[i])):
            if a >= 0 and b < n and (q := rank(ids[a], ids[b])) != _NONE:
                heapq.heappush(heap, (q, a))
    return np.array([x for x, ok in zip(ids, alive) if ok], dtype=np.int32)


_LETTER = np.array([chr(i).isalpha() and i < 128 for i in range(256)])


def pieces(texts: pa.Array) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """(distinct pieces, their number at every place, places in each text) of a large_string array.

    A pre-token begins before every space that a non-blank sign follows, whatever
    stands before it, so the pattern may be applied to the pieces one by one.
    """
    raw, offsets = utf8(texts)
    if not len(raw):
        return pa.array([], pa.large_string()), np.zeros(0, dtype=np.int64), np.zeros(len(texts), dtype=np.int64)
    begin = np.zeros(len(raw), dtype=bool)
    begin[:-1] = (raw[:-1] == 32) & _SOLID[raw[1:]]
    edges = offsets[1:-1]
    begin[edges[edges < len(raw)] - 1] = False  # a space at a text's end has nothing after it
    begin[offsets[:-1][np.diff(offsets) > 0]] = True
    at = np.flatnonzero(begin)
    number = np.diff(np.searchsorted(at, offsets))
    whole = pa.Array.from_buffers(pa.large_string(), len(at), [None, pa.py_buffer(np.append(at, len(raw)).astype(np.int64)), pa.py_buffer(np.ascontiguousarray(raw))])
    d = whole.dictionary_encode()
    return d.dictionary, d.indices.to_numpy().astype(np.int64), number


class _Kept:
    """Growing arrays: for every kept key its ids' place, their number and one more number."""

    def __init__(self) -> None:
        self.size = 0
        self.start, self.length, self.more = np.zeros(1024, dtype=np.int64), np.zeros(1024, dtype=np.int32), np.zeros(1024, dtype=np.int32)
        self.flat, self.used = np.zeros(4096, dtype=np.int32), 0

    def append(self, length: np.ndarray, ids: np.ndarray, more: np.ndarray | int = 0) -> int:
        """First row of new keys, whose ids follow each other."""
        base, n, used = self.size, self.size + len(length), self.used + len(ids)
        if n > len(self.start):
            self.start, self.length, self.more = (np.resize(x, 2 * n) for x in (self.start, self.length, self.more))
        if used > len(self.flat):
            self.flat = np.resize(self.flat, 2 * used)
        self.start[base:n], self.length[base:n], self.more[base:n] = self.used + np.cumsum(length) - length, length, more
        self.flat[self.used : used] = ids
        self.size, self.used = n, used
        return base


class _Tokens(_Kept):
    """Pre-tokens by their text."""

    def __init__(self) -> None:
        super().__init__()
        self.index: dict[str, int] = {}


class _Pieces(_Kept):
    """Pieces by two independent 64-bit hashes, in an open-addressing table of their rows; keys are kept by row, so that free places cost 4 bytes each."""

    def __init__(self) -> None:
        super().__init__()
        self.one, self.two, self.row = np.zeros(1024, dtype=U64), np.zeros(1024, dtype=U64), np.full(1 << 12, -1, dtype=np.int32)

    def find(self, one: np.ndarray, two: np.ndarray) -> np.ndarray:
        """Row of every key, -1 for unknown ones."""
        last = len(self.row) - 1
        at = (one & U64(last)).astype(np.int64)
        out = self.row[at].astype(np.int64)
        todo = np.flatnonzero((out >= 0) & ((self.one[out] != one) | (self.two[out] != two)))
        while len(todo):
            at[todo] = (at[todo] + 1) & last
            out[todo] = row = self.row[at[todo]]
            todo = todo[(row >= 0) & ((self.one[row] != one[todo]) | (self.two[row] != two[todo]))]
        return out

    def insert(self, one: np.ndarray, two: np.ndarray, base: int) -> None:
        """Unknown, distinct keys for the rows from ``base`` on."""
        if self.size > len(self.one):
            self.one, self.two = (np.resize(x, len(self.start)) for x in (self.one, self.two))
        self.one[base : base + len(one)], self.two[base : base + len(one)] = one, two
        if self.size * 2 > len(self.row):
            one, base = self.one[: self.size], 0
            self.row = np.full(1 << int(np.ceil(np.log2(self.size * 4))), -1, dtype=np.int32)
        last = len(self.row) - 1
        at, todo = (one & U64(last)).astype(np.int64), np.arange(len(one))
        while len(todo):
            slot, who = np.unique(at[todo], return_index=True)
            free = self.row[slot] < 0
            slot, placed = slot[free], todo[who[free]]
            self.row[slot] = base + placed
            todo = np.setdiff1d(todo, placed, assume_unique=True)
            at[todo] = (at[todo] + (self.row[at[todo]] >= 0)) & last


_POWERS = []
for _base in (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93):
    _POWERS.append(np.array([pow(_base, k + 1, 1 << 64) for k in range(PIECE)], dtype=U64))


def piece_hashes(some: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Two 64-bit hashes of every piece of 1 to ``PIECE`` bytes."""
    raw, offsets = utf8(some)
    size = np.diff(offsets)
    at = np.arange(len(raw)) - np.repeat(offsets[:-1], size)
    out, sign = [], raw.astype(U64) + U64(1)
    for powers in _POWERS:
        with np.errstate(over="ignore"):
            out.append(mix64(np.add.reduceat(sign * powers[at], offsets[:-1]) + size.astype(U64)) if len(size) else np.zeros(0, dtype=U64))
    return out[0], out[1]


class Encoder:
    """Worker-side state: merge table and the caches of pieces and pre-tokens met, which are emptied when full.

    ``tier`` gives the lengths of frequent pre-tokens; where only counts are
    wanted, those are not merged at all.
    """

    def __init__(self, m: Merges, entries: int = CACHE_ENTRIES, tier: dict[str, int] | None = None):
        import regex

        self.m, self.entries, self.tier, self.find = m, entries, tier, regex.compile(PATTERN).findall
        self.tokens, self.kept = _Tokens(), _Pieces()

    @property
    def length(self) -> np.ndarray:
        return self.tokens.length

    def _add(self, new: list[str]) -> None:
        raw = [t.encode() for t in new]
        size = np.array([len(t) for t in raw])
        start, length, parts, used = np.zeros(len(new), dtype=np.int64), np.zeros(len(new), dtype=np.int64), [], 0
        bucket = np.ceil(np.log2(np.maximum(size, 2)) * 2).astype(int)
        for b in np.unique(bucket[size <= LONG]):
            which = np.flatnonzero((bucket == b) & (size <= LONG))
            step = max(1, (1 << 20) // int(size[which].max()))
            for k in range(0, len(which), step):
                w = which[k : k + step]
                n = size[w]
                ids = np.zeros((len(w), int(n.max())), dtype=np.int32)
                ids[np.arange(ids.shape[1]) < n[:, None]] = self.m.byte_ids[np.frombuffer(b"".join(raw[i] for i in w), dtype=np.uint8)]
                for rows, out, count in merge_matrix(self.m, ids, n):
                    parts.append(out[np.arange(out.shape[1]) < count[:, None]])
                    start[w[rows]] = used + np.cumsum(count) - count
                    length[w[rows]] = count
                    used += int(count.sum())
        for i in np.flatnonzero(size > LONG):
            parts.append(merge_long(self.m, raw[i]))
            start[i], length[i] = used, len(parts[-1])
            used += len(parts[-1])
        merged = np.concatenate([np.zeros(0, dtype=np.int32), *parts])
        base = self.tokens.append(length, merged[ragged_gather(start, length)])
        self.tokens.index.update(zip(new, range(base, base + len(new))))

    def lookup(self, tokens: list[str]) -> np.ndarray:
        """Cache row of every pre-token; misses are merged together."""
        row = np.fromiter(map(self.tokens.index.get, tokens, repeat(-1)), dtype=np.int64, count=len(tokens))
        miss = np.flatnonzero(row < 0)
        if not len(miss):
            return row
        new = list({tokens[i] for i in miss})
        if len(self.tokens.index) + len(new) > self.entries:
            self.tokens = _Tokens()
            new, miss = list(set(tokens)), np.arange(len(tokens))
        self._add(new)
        row[miss] = np.fromiter((self.tokens.index[tokens[i]] for i in miss), dtype=np.int64, count=len(miss))
        return row

    def _made(self, some: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(an order of the pieces; in that order their numbers of ids and of pre-tokens, and all their ids); with a tier no ids."""
        raw, offsets = utf8(some)
        other = np.concatenate(([0], np.cumsum(~_LETTER[raw])))
        # a blank and letters alone are one pre-token; others that begin with a cut are read together
        plain = (raw[offsets[:-1]] == 32) & (np.diff(offsets) > 1) & (other[offsets[1:]] == other[np.minimum(offsets[:-1] + 1, offsets[1:])])
        rest = np.flatnonzero(~plain)
        texts = some.take(pa.array(rest)).to_pylist()
        cut = np.fromiter((t[0] == " " and len(t) > 1 and not t[1].isspace() for t in texts), dtype=bool, count=len(texts))
        together = [texts[i] for i in np.flatnonzero(cut)]
        found = self.find("".join(together))
        size = np.cumsum(np.fromiter(map(len, found), dtype=np.int64, count=len(found)))
        ends = np.cumsum(np.fromiter(map(len, together), dtype=np.int64, count=len(together)))
        alone = [self.find(texts[i]) for i in np.flatnonzero(~cut)]
        names = some.filter(pa.array(plain)).to_pylist()
        count = np.concatenate((np.ones(len(names), dtype=np.int64), np.diff(np.searchsorted(size, ends, side="right"), prepend=0), np.array([len(x) for x in alone], dtype=np.int64)))
        flat = [*names, *found, *chain.from_iterable(alone)]
        if self.tier is not None:
            n = np.fromiter(map(self.tier.get, flat, repeat(-1)), dtype=np.int64, count=len(flat))
            miss = np.flatnonzero(n < 0)
            if len(miss):
                row = self.lookup([flat[i] for i in miss])
                n[miss] = self.tokens.length[row]
            ids = np.zeros(0, dtype=np.int32)
        else:
            row = self.lookup(flat)
            n = self.tokens.length[row].astype(np.int64)
            ids = self.tokens.flat[ragged_gather(self.tokens.start[row], n)]
        return np.concatenate((np.flatnonzero(plain), rest[cut], rest[~cut])), _sums(n, count), count, ids

    def measure(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(ids' place, their number, number of pre-tokens) of the distinct pieces, the array that has the ids, the piece at every place and the places in each text."""
        distinct, code, number = pieces(texts)
        row = np.full(len(distinct), -1, dtype=np.int64)
        brief = pc.binary_length(distinct).to_numpy(zero_copy_only=False) <= PIECE
        short, long = np.flatnonzero(brief), np.flatnonzero(~brief)
        one, two = piece_hashes(distinct.filter(pa.array(brief)))
        row[short] = self.kept.find(one, two)
        new = np.flatnonzero(row[short] < 0)
        if self.kept.size + len(new) > CACHE_PIECES:
            self.kept, new = _Pieces(), np.arange(len(short))
        if len(new):
            order, length, count, ids = self._made(distinct.take(pa.array(short[new])))
            new = new[order]
            base = self.kept.append(length, ids, count)
            self.kept.insert(one[new], two[new], base)
            row[short[new]] = np.arange(base, self.kept.size)
        start, length, more = self.kept.start[row], self.kept.length[row].astype(np.int64), self.kept.more[row].astype(np.int64)
        flat = self.kept.flat
        if len(long):
            order, n, count, ids = self._made(distinct.take(pa.array(long)))
            long = long[order]
            start[long], length[long], more[long] = self.kept.used + np.cumsum(n) - n, n, count
            flat = np.concatenate([flat[: self.kept.used], ids])
        return start, length, more, flat, code, number

    def encode(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all rows, number of ids in each)."""
        ids, counts = [np.zeros(0, dtype=np.int32)], [np.zeros(0, dtype=np.int64)]
        for a, b in text_slices(texts, SLICE):
            start, length, _, flat, code, number = self.measure(texts.slice(a, b - a))
            n = length[code]
            ids.append(flat[ragged_gather(start[code], n)])
            counts.append(_sums(n, number))
            del start, length, flat, code, number, n
            tidy()
        return np.concatenate(ids), np.concatenate(counts)

    def count(self, texts: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(pre-tokens, tokens) of each row."""
        pre, tokens = [np.zeros(0, dtype=np.int64)], [np.zeros(0, dtype=np.int64)]
        for a, b in text_slices(texts, SLICE):
            _, length, more, _, code, number = self.measure(texts.slice(a, b - a))
            pre.append(_sums(more[code], number))
            tokens.append(_sums(length[code], number))
        return np.concatenate(pre), np.concatenate(tokens)


def _sums(values: np.ndarray, number: np.ndarray) -> np.ndarray:
    """Sums of runs of the given lengths."""
    total, ends = np.concatenate(([0], np.cumsum(values))), np.cumsum(number)
    return total[ends] - total[ends - number]


def decode_bytes(m: Merges, ids: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(bytes of all rows, number of bytes in each)."""
    lengths = m.token_at[ids + 1] - m.token_at[ids]
    total = np.concatenate(([0], np.cumsum(lengths)))
    ends = np.cumsum(counts)
    return m.token_bytes[ragged_gather(m.token_at[ids], lengths)], total[ends] - total[ends - counts]


def encode(docs: DataFrame, path: str | None = None, carry: tuple[str, ...] = ("doc_id",), computed: tuple[str, str, tuple[str, ...], Callable[[pa.RecordBatch], pa.Array]] | None = None) -> DataFrame:
    """``carry`` columns, n_tokens, token_ids, restored: the ids of every text, and whether decoding them gives its bytes back.

    ``computed`` (name, type, columns it needs, function of a batch) is one more column after the carried ones, made by the same workers.
    """
    name, kind, inputs, made = computed or ("", "", (), None)
    names = [*carry, *([name] if made else [])]
    shared = docs.sparkSession.sparkContext.broadcast(Merges.build(read_ranks(path or default_vocabulary())))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        try:
            yield from each(shared.value, batches)
        finally:
            tidy()  # the caches are gone by now; an idle worker would hold their memory beside the busy ones

    def each(m: Merges, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        e = Encoder(m)
        for batch in batches:
            whole = large_text(batch.column("text"))
            extra = [made(batch)] if made else []
            for a, b in text_slices(whole, ENCODE_SLICE):
                texts, null = whole.slice(a, b - a), batch.column("text").slice(a, b - a).is_null()
                ids, counts = e.encode(texts)
                raw, offsets = utf8(texts)
                same = np.ones(b - a, dtype=bool)
                ends, tokens = np.cumsum(counts), 0
                for c, d in text_slices(texts, DECODE_SLICE):
                    part = ids[tokens : ends[d - 1]]
                    tokens = ends[d - 1]
                    back, size = decode_bytes(m, part, counts[c:d])
                    if not np.array_equal(back, raw[offsets[c] : offsets[d]]) or not np.array_equal(size, np.diff(offsets[c : d + 1])):
                        at = np.concatenate(([0], np.cumsum(size)))
                        for k in range(c, d):
                            same[k] = np.array_equal(back[at[k - c] : at[k - c + 1]], raw[offsets[k] : offsets[k + 1]])
                lists = pa.ListArray.from_arrays(pa.array(np.concatenate(([0], ends)).astype(np.int32)), pa.array(ids), mask=null if null.true_count else None)
                more = [c.slice(a, b - a) for c in extra]
                yield pa.RecordBatch.from_arrays([*(batch.column(c).slice(a, b - a) for c in carry), *more, pa.array(counts), lists, pa.array(same)], names=[*names, "n_tokens", "token_ids", "restored"])

    fields = ", ".join(f"`{c}` {docs.schema[c].dataType.simpleString() if c in carry else kind}" for c in names)
    return docs.select(*dict.fromkeys([*carry, *inputs, "text"])).mapInArrow(work, f"{fields}, n_tokens long, token_ids array<int>, restored boolean")


def decode(encoded: DataFrame, path: str | None = None) -> DataFrame:
    """doc_id, text from doc_id, token_ids; invalid UTF-8 becomes the replacement sign; a null list gives a null text.  An id outside the vocabulary raises."""
    shared = encoded.sparkSession.sparkContext.broadcast(Merges.build(read_ranks(path or default_vocabulary())))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = shared.value
        for batch in batches:
            out: list[str | None] = []
            for ids in batch.column("token_ids"):
                if not ids.is_valid:
                    out.append(None)
                    continue
                k = ids.values.to_numpy(zero_copy_only=False).astype(np.int64)
                if len(k) and (k.min() < 0 or k.max() >= len(m.token_at) - 1):
                    raise ValueError("a token id is outside the vocabulary")
                out.append(decode_bytes(m, k, np.array([len(k)]))[0].tobytes().decode("utf-8", "replace"))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(out, pa.string())], names=["doc_id", "text"])

    return encoded.select("doc_id", "token_ids").mapInArrow(work, f"doc_id {encoded.schema['doc_id'].dataType.simpleString()}, text string")
