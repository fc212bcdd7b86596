"""Mixing sources to target weights by a multivariate-hypergeometric splitting tree.

1. Quotas: the total and the weights give every source an exact number of rows;
   by default every row is drawn, however unequal the sources are.  With
   ``repeat`` every row is drawn at least once and the weights hold as well: the
   source that is largest for its weight is drawn once, every other one in as
   many whole passes as its share asks for and a part of one more.
2. A source's rows in the order of a keyed hash are its permuted rows; they are
   cut into blocks, the last one possibly short.
3. A tree splits the blocks among the output shards: at every node the left
   half's share of each source is drawn from the multivariate hypergeometric
   distribution, so counts are exact at every level and shards get disjoint
   runs of permuted blocks.
4. Every shard is shuffled locally by a second keyed hash.
5. A shard is one partition, hence one file where the mix is written; ``places``
   reads a row's shard and its position there, so that what follows can keep the
   order of the mix without a column of its own in the table.
6. Where each row is to stay one row, ``with_draws`` adds to a mix of every row
   the shard and sort key of each further copy that the weights ask for.

At scale: ranks come from counts per (source, hash bucket) and windows inside a
bucket, never from a window over a whole source, so a hot source is spread over
all tasks.  Only the row that starts each (source, shard) run is brought to the
driver: sources x shards values.  Texts then cross the network once, to their
shard.

Defined cases.  A null source is a source of its own, and so are null ids and
texts, which hash as values.  Sources without a weight are dropped when weights
are given.  Rows that agree in doc_id and text share a hash and stay together,
so a quota can be exceeded by the repeats of its last row.  An empty table
gives an empty result.  Columns are passed through untouched; the shard and the
pass are added only under names that the table does not have.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from docrel.llm.common import checkpointed

BLOCK_ROWS = 64
ROWS_PER_BUCKET = 20_000
ROWS_PER_SHARD = 4_096
MOST_SHARDS = 20_000  # beyond it shards grow; the driver holds sources x shards numbers
SMOOTHING = 0.7
DRAWS = "array<struct<shard: int, sort_key: long>>"
DRAW_INPUTS = ("__s", "__whole", "__h", "__o", "__at", "__first")


def quotas(available: dict[str, int], weights: dict[str, float], total: int | None = None) -> dict[str, int]:
    """Exact rows per source, no row twice; largest remainders get the odd rows.

    With ``total`` a source short of its share gives all it has and the rest is shared out again, so that all of ``total`` is drawn if the weighted sources hold it.
    Without, the largest total at which no source is short.
    """
    w = {s: float(weights.get(s, 0.0)) for s in available}
    w = {s: x for s, x in w.items() if x > 0}
    out = {s: 0 for s in available}
    if not w:
        return out
    mass = sum(w.values())
    rest = int(min(available[s] * mass / x for s, x in w.items()) + 1e-9) if total is None else min(total, sum(available[s] for s in w))
    while short := [s for s, x in w.items() if rest * x / mass >= available[s]]:
        for s in short:
            out[s] = min(available[s], rest)
            rest -= out[s]
            del w[s]
        mass = sum(w.values())
    exact = {s: rest * x / mass for s, x in w.items()}
    out |= {s: int(x + 1e-9) for s, x in exact.items()}
    for s in sorted(exact, key=lambda s: (out[s] - exact[s], s))[: rest - sum(out[s] for s in exact)]:
        out[s] += 1
    return out


def smoothed(available: dict[str, int], power: float = SMOOTHING, total: int | None = None) -> dict[str, float]:
    """Default weights: shares by size to a power below one of ``total`` rows, by default of all rows.

    A source short of its share gives all it has (see quotas), so a small source never sizes the others.
    Of all rows every source is to give all: sizes are smoothed only where ``total`` leaves a choice.
    """
    n = sum(available.values()) if total is None else total
    return {s: float(q) for s, q in quotas(available, {s: float(a) ** power for s, a in available.items()}, n).items()}


def powered(available: dict[str, int], power: float = SMOOTHING) -> dict[str, float]:
    """Weights by size to a power below one."""
    return {s: float(a) ** power for s, a in available.items()}


def repeated(available: dict[str, int], weights: dict[str, float]) -> dict[str, int]:
    """Rows per source, in proportion to the weights, of the least mix that holds every row of every weighted source at least once."""
    w = {s: float(weights.get(s, 0.0)) for s in available}
    rate = max((a / w[s] for s, a in available.items() if w[s] > 0), default=0.0)
    return {s: max(a, int(rate * w[s] + 0.5)) if w[s] > 0 else 0 for s, a in available.items()}


def split_tree(blocks: np.ndarray, shards: int, seed: int) -> np.ndarray:
    """(shards, sources) numbers of blocks, by recursive multivariate-hypergeometric halving."""
    out = np.zeros((shards, len(blocks)), dtype=np.int64)

    def down(counts: np.ndarray, lo: int, hi: int) -> None:
        if hi - lo == 1:
            out[lo] = counts
            return
        mid = (lo + hi) // 2
        n = int(counts.sum())
        take = n * (mid - lo) // (hi - lo)
        rng = np.random.default_rng([seed, lo, hi])
        left = np.zeros_like(counts)
        rest, need = n, take
        for i, c in enumerate(counts):
            rest -= int(c)
            if need > 0 and c > 0:
                left[i] = rng.hypergeometric(int(c), rest, need) if rest else need
                need -= int(left[i])
        down(left, lo, mid)
        down(counts - left, mid, hi)

    if shards and len(blocks):
        down(np.asarray(blocks, dtype=np.int64), 0, shards)
    return out


def _keys(seed: int) -> tuple[Column, Column, Column]:
    """A row's source, the hash that orders its source and the one that orders its shard."""
    return F.coalesce(F.col("source").cast("string"), F.lit("\x00null")), F.xxhash64("doc_id", "text", F.lit(seed)), F.xxhash64("doc_id", F.lit(seed + 1))


def shards_for(n_rows: int) -> int:
    """Shards of so many rows, unless their number is given."""
    return min(MOST_SHARDS, max(1, -(-n_rows // ROWS_PER_SHARD)))


def _pools(passes: dict[str, tuple[int, int]], available: dict[str, int]) -> tuple[dict[str, int], dict[str, int]]:
    """(wanted, available) rows of the pools: "0" and a source for its whole passes, "1" and a source for the part of a pass."""
    want = {"0" + s: e * available[s] for s, (e, _) in passes.items() if e} | {"1" + s: r for s, (_, r) in passes.items() if r}
    return want, {k: max(q, available[k[1:]]) for k, q in want.items()}


def shard_finder(keyed: DataFrame, want: dict[str, int], available: dict[str, int], shards: int, block: int, seed: int) -> Callable[[pa.Array, np.ndarray], np.ndarray]:
    """The shard of rows by source and hash, or -1 for rows that are not drawn, from the rows' (s, h)."""
    spark = keyed.sparkSession
    names = sorted(s for s, q in want.items() if q)
    n_blocks = np.array([-(-want[s] // block) for s in names])
    ends = split_tree(n_blocks, shards, seed).cumsum(axis=0) * block  # rank after the last row of each shard
    cuts = {s: np.minimum(ends[:, i], want[s]) for i, s in enumerate(names)}

    # the hash at each cut, from ranks within (source, bucket)
    buckets = max(1, -(-max(available.values()) // ROWS_PER_BUCKET))
    keyed = keyed.withColumn("b", F.floor((F.shiftrightunsigned("h", 33).cast("long")) * F.lit(buckets) / F.lit(2**31)).cast("long"))
    unsigned = F.expr("h ^ (-9223372036854775807L - 1L)")  # order by the unsigned value, as the buckets do
    size = keyed.groupBy("s", "b").agg(F.count("*").alias("n"))
    before = size.withColumn("base", F.sum("n").over(W.partitionBy("s").orderBy("b").rowsBetween(W.unboundedPreceding, -1)))
    wanted = spark.createDataFrame(pd.DataFrame([(s, int(c)) for s in names for c in sorted(set(cuts[s].tolist()))], columns=["s", "cut"]))
    near = before.join(F.broadcast(wanted), "s").where("cut > coalesce(base, 0) AND cut <= coalesce(base, 0) + n").select("s", "b", F.coalesce("base", F.lit(0)).alias("base"), "cut")
    inside = keyed.join(F.broadcast(near.select("s", "b").distinct()), ["s", "b"]).withColumn("u", unsigned).withColumn("r", F.row_number().over(W.partitionBy("s", "b").orderBy("u")))
    found = {(r["s"], r["cut"]): r["u"] for r in inside.join(F.broadcast(near), ["s", "b"]).where("r + base = cut").select("s", "cut", "u").collect()}
    limits = {s: np.array([found.get((s, int(c)), -(2**63)) for c in cuts[s]], dtype=np.int64) for s in names}  # the last hash of each shard
    first = {s: int(np.argmax(cuts[s] > 0)) for s in names}

    def find(s: pa.Array, h: np.ndarray) -> np.ndarray:
        out = np.full(len(s), -1, dtype=np.int32)
        u = h ^ np.int64(-(2**63))
        d = s.dictionary_encode()
        codes = d.indices.to_numpy(zero_copy_only=False)
        for i, name in enumerate(d.dictionary.to_pylist()):
            if name in limits:
                at = np.flatnonzero(codes == i)
                k = np.searchsorted(limits[name], u[at], side="left")
                out[at] = np.where(k < len(limits[name]), np.maximum(k, first[name]), -1)
        return out

    return find


def mix(docs: DataFrame, weights: dict[str, float] | Callable[[dict[str, int]], dict[str, float]] = smoothed, total: int | None = None, shards: int | None = None, block: int = BLOCK_ROWS, seed: int = 7, shard_column: str | None = None, repeat: bool = False, pass_column: str | None = None) -> DataFrame:
    """The drawn rows, one shard after the other in shuffled order, with ``shard_column`` and ``pass_column`` (0 for a row's first copy) if they are named."""
    if repeat and total is not None:
        raise ValueError("with repeat the rows and the weights give the total")
    for c in filter(None, (shard_column, pass_column)):
        if c.lower() in (k.lower() for k in docs.columns):
            raise ValueError(f"the table already has a column {c}")
    source, key, order = _keys(seed)
    narrow = checkpointed(docs.select(source.alias("s"), key.alias("h")))
    available = {r["s"]: r["n"] for r in narrow.groupBy("s").agg(F.count("*").alias("n")).collect()}
    w = smoothed(available, total=total) if weights is smoothed else weights(available) if callable(weights) else {("\x00null" if k is None else k): v for k, v in weights.items()}
    want = repeated(available, w) if repeat else quotas(available, w, total)
    if not any(want.values()):
        return docs.limit(0).select("*", *(F.lit(0).alias(c) for c in (shard_column, pass_column) if c))
    spark = docs.sparkSession
    whole = {s: divmod(q, available[s]) for s, q in want.items() if q} if repeat else {}

    def copies(rows: DataFrame) -> DataFrame:
        """A row for each copy: the whole passes over a source are one pool, in which a row has a hash for each of its copies, the part of a pass is another."""
        if not repeat:
            return rows.withColumn("p", F.lit(0))
        passes = spark.createDataFrame([(s, e, e + (r > 0)) for s, (e, r) in whole.items()], "s string, whole int, passes int")
        each = rows.join(F.broadcast(passes), "s").withColumn("p", F.explode(F.sequence(F.lit(0), F.col("passes") - 1)))
        hashed = {c: F.when(F.col("p") == 0, F.col(c)).otherwise(F.xxhash64(c, "p")) for c in ("h", "o") if c in rows.columns}
        return each.withColumns({"s": F.concat(F.when(F.col("p") < F.col("whole"), "0").otherwise("1"), "s"), **hashed}).drop("whole", "passes")

    if repeat:
        want, available = _pools(whole, available)
    shards = shards or shards_for(sum(want.values()))
    find = shard_finder(copies(narrow), want, available, shards, block, seed)

    @F.arrow_udf(T.IntegerType())
    def shard_of(s: pa.Array, h: pa.Array) -> pa.Array:
        return pa.array(find(s, h.to_numpy(zero_copy_only=False)))

    # one row per column set: the shard is known map-side, texts move once
    columns = docs.columns
    rows = copies(docs.select(F.struct(*[F.col(f"`{c}`") for c in columns]).alias("row"), source.alias("s"), key.alias("h"), order.alias("o")))
    drawn = rows.select("row", "p", shard_of("s", "h").alias("shard"), "o").where("shard >= 0")
    out = drawn.repartitionById(shards, "shard").sortWithinPartitions("shard", "o")
    return out.select("row.*", *(F.col(c).alias(name) for c, name in (("shard", shard_column), ("p", pass_column)) if name))


def places(mixed: DataFrame) -> tuple[Column, Column]:
    """(shard, position within it) of the rows of a mix, as ``mix`` returns it or as read again from where it was written.

    Written files are named by the task, which is the shard, and keep its rows
    in order; a reader that packs or cuts files does not change either.  Where a
    writer begins a new file after so many records, positions leave a gap but
    keep the order.  A file that no task named is shard 0.
    """
    if mixed._jdf.queryExecution().analyzed().getClass().getSimpleName() != "LogicalRelation":
        return F.spark_partition_id(), F.monotonically_increasing_id().bitwiseAND(F.lit(2**33 - 1))
    file = mixed.metadataColumn("_metadata")
    number = lambda pattern: F.coalesce(F.regexp_extract(file["file_name"], pattern, 1).try_cast("long"), F.lit(0))
    return number(r"^part-(\d+)-").cast("int"), number(r"-c(\d+)[.]") * F.lit(2**33) + file["row_index"]


def with_draws(mixed: DataFrame, columns: list[str], weights: Callable[[dict[str, int]], dict[str, float]] = powered, block: int = BLOCK_ROWS, seed: int = 7) -> tuple[DataFrame, Callable[[pa.RecordBatch], pa.Array]]:
    """``columns`` of a mix of every row with its place and DRAW_INPUTS, and what makes of a batch of them the rows' draws, of type DRAWS: shard and sort key of each copy in the mix that meets the weights.

    The first draw is the row itself, where ``mix`` put it.  The further ones
    make up ``repeated`` rows of each source: a tree of their own splits them
    among the same shards, and they are known map-side, so no text moves.
    """
    source, key, order = _keys(seed)
    shard, position = places(mixed)
    narrow = checkpointed(mixed.select(source.alias("s"), key.alias("h")))
    available = {r["s"]: r["n"] for r in narrow.groupBy("s").agg(F.count("*").alias("n")).collect()}
    passes = {s: divmod(q - available[s], available[s]) for s, q in repeated(available, weights(available)).items() if q > available[s]}
    table = F.broadcast(mixed.sparkSession.createDataFrame([(s, e, e + (r > 0)) for s, (e, r) in passes.items()], "s string, whole int, passes int"))
    find = None
    if passes:
        want, most = _pools(passes, available)
        keyed = narrow.join(table, "s").withColumn("p", F.explode(F.sequence(F.lit(1), F.col("passes"))))
        keyed = keyed.select(F.concat(F.when(F.col("p") <= F.col("whole"), "0").otherwise("1"), "s").alias("s"), F.xxhash64("h", "p").alias("h"))
        find = shard_finder(keyed, want, most, shards_for(sum(available.values())), block, seed + 2)

    def draws(batch: pa.RecordBatch) -> pa.Array:
        s, whole, h, o, at, first = (batch.column(c) for c in DRAW_INPUTS)
        n = pc.list_value_length(h).to_numpy(zero_copy_only=False).astype(np.int64)
        row = np.repeat(np.arange(len(s)), n)
        part = np.arange(len(row)) - np.repeat(np.cumsum(n) - n, n) >= whole.to_numpy(zero_copy_only=False)[row]
        pool = pc.binary_join_element_wise(pa.array(np.where(part, "1", "0"), pa.string()), s.cast(pa.string()).take(pa.array(row)), "")
        found = find(pool, h.flatten().to_numpy(zero_copy_only=False)) if len(row) else np.zeros(0, dtype=np.int32)
        drawn = np.flatnonzero(found >= 0)
        whose = np.concatenate((np.arange(len(s)), row[drawn]))
        by_row = np.argsort(whose, kind="stable")  # each row's own place comes first
        shards = np.concatenate((at.to_numpy(zero_copy_only=False), found[drawn]))[by_row].astype(np.int32)
        keys = np.concatenate((first.to_numpy(zero_copy_only=False), o.flatten().to_numpy(zero_copy_only=False)[drawn]))[by_row]
        ends = np.concatenate(([0], np.cumsum(np.bincount(whose, minlength=len(s))))).astype(np.int32)
        return pa.ListArray.from_arrays(pa.array(ends), pa.StructArray.from_arrays([pa.array(shards), pa.array(keys)], names=["shard", "sort_key"]))

    rows = mixed.select(*columns, shard.alias("shard"), position.alias("position"), source.alias("s"), key.alias("__h"), order.alias("__first")).join(table, "s", "left")
    each = F.when(F.col("passes").isNull(), F.array().cast("array<int>")).otherwise(F.sequence(F.lit(1), F.col("passes")))
    hashes = lambda c: F.transform(each, lambda p: F.xxhash64(c, p))
    return rows.select(*columns, "shard", "position", F.col("s").alias("__s"), F.coalesce("whole", F.lit(0)).alias("__whole"), hashes("__h").alias("__h"), hashes("__first").alias("__o"), F.col("shard").alias("__at"), "__first"), draws
