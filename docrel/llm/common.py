"""Shared pieces of the training-data operators.

Text reaches Python as Arrow batches.  ``text_slices`` cuts a batch into row
ranges of bounded byte size so that numpy temporaries stay small whatever the
batch or document length; no text is ever shortened.
"""

from __future__ import annotations

import ctypes
import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SLICE_BYTES = 1 << 20
U64 = np.uint64


def ensure_checkpoint_dir(spark: SparkSession) -> None:
    """The cluster names a shared folder in spark.checkpoint.dir.  A folder of this machine serves local sessions only; a cluster without the setting raises."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not (sc.master == "local" or sc.master.startswith("local[")):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="docrel-ckpt-"))


def remove_folder(spark: SparkSession, folder: str) -> None:
    """Delete a folder of intermediate files, wherever it is."""
    p = spark._jvm.org.apache.hadoop.fs.Path(folder)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


def checkpointed(df: DataFrame) -> DataFrame:
    ensure_checkpoint_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def mix64(x: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every input bit over 64 output bits."""
    with np.errstate(over="ignore"):
        x = x ^ (x >> U64(33))
        x = x * U64(0xFF51AFD7ED558CCD)
        x ^= x >> U64(33)
        x *= U64(0xC4CEB9FE1A85EC53)
        x ^= x >> U64(33)
    return x


def large_text(column: pa.Array) -> pa.Array:
    """Nulls become empty strings; offsets become 64 bit."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return pc.fill_null(column.cast(pa.large_string()), "")


def utf8(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a large_string array without nulls; offsets start at 0."""
    n = len(column)
    _, off, data = column.buffers()
    offsets = np.frombuffer(off, dtype=np.int64, count=n + 1 + column.offset)[column.offset :] if off is not None and n else np.zeros(1, dtype=np.int64)
    lo, hi = int(offsets[0]), int(offsets[-1])
    raw = np.frombuffer(data, dtype=np.uint8)[lo:hi] if data is not None and hi > lo else np.zeros(0, dtype=np.uint8)
    return raw, offsets - lo


def text_slices(column: pa.Array, limit: int = SLICE_BYTES) -> Iterator[tuple[int, int]]:
    """Row ranges [a, b) of at most ``limit`` bytes, or of one row when that row alone is longer."""
    lengths = pc.binary_length(column).to_numpy(zero_copy_only=False).astype(np.int64)
    ends, a, n = np.cumsum(lengths), 0, len(lengths)
    while a < n:
        base = int(ends[a - 1]) if a else 0
        b = max(a + 1, int(np.searchsorted(ends, base + limit, side="right")))
        yield a, b
        a = b


def tidy() -> None:
    """Give memory that a batch no longer needs back to the system; workers live on between stages."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass


def ragged_gather(starts: np.ndarray, lengths: np.ndarray) -> np.ndarray:
    """Concatenated index ranges start..start+length."""
    total = int(lengths.sum())
    if not total:
        return np.zeros(0, dtype=np.int64)
    out = np.repeat(starts - (np.cumsum(lengths) - lengths), lengths)
    out += np.arange(total, dtype=np.int64)
    return out


def complete_runs(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[pa.Table]:
    """Regroup batches sorted by ``key`` into tables that never cut a run of equal keys."""
    held: list[pa.Table] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        t = pa.Table.from_batches([batch])
        k = t.column(key).to_numpy()
        cut = int(np.searchsorted(k, k[-1], side="left")) if (k[:-1] <= k[1:]).all() else int(np.flatnonzero(k != k[-1])[-1]) + 1
        if cut == 0 and held and held[-1].column(key)[-1].as_py() == k[0]:
            held.append(t)
            continue
        ready = held + ([t.slice(0, cut)] if cut else [])
        if ready:
            yield pa.concat_tables(ready).combine_chunks()
        held = [t.slice(cut)]
    if held:
        yield pa.concat_tables(held).combine_chunks()


def run_bounds(keys: np.ndarray) -> np.ndarray:
    """Start of each run of equal neighbours, then the length."""
    if not len(keys):
        return np.zeros(1, dtype=np.int64)
    return np.concatenate(([0], np.flatnonzero(keys[1:] != keys[:-1]) + 1, [len(keys)]))


def labelled_sample(docs: DataFrame, labels: DataFrame, label: str, bound: int, extra: list[str], seed: str = "fit") -> DataFrame:
    """Documents of at most ``bound`` labelled ids (the least in a hashed order), to fit a classifier on.

    Ids with contradictory labels or a null label are left out.  The id side is
    bounded by ``bound`` rows and therefore safe to broadcast.
    """
    ids = (
        labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull())
        .groupBy("doc_id")
        .agg(F.min(label).alias("__lo"), F.max(label).alias("__hi"))
        .where("__lo = __hi")
        .orderBy(F.xxhash64("doc_id", F.lit(seed)), "doc_id")
        .limit(bound)
        .select("doc_id", F.col("__lo").cast("int").alias("__label"))
    )
    return docs.select("doc_id", *extra).join(F.broadcast(ids), "doc_id")


def connected_components(edges: DataFrame) -> DataFrame:
    """(node, component) of the undirected graph in columns u, v; component = least node.

    Alternates large-star and small-star steps: the edge set never grows
    beyond the input's order and ends as stars around the least nodes.  Every
    round is written with checkpoint(), so a lost executor costs one round.
    Null ends and self loops are ignored; an empty input gives an empty result.
    """
    e = edges.where("u IS NOT NULL AND v IS NOT NULL AND u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()
    e = checkpointed(e)
    state = None
    while True:
        both = e.unionByName(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(low, "u").select(F.explode(F.array(F.struct("u", F.col("m").alias("v")), F.struct(F.col("v").alias("u"), F.col("m").alias("v")))).alias("s")).select("s.u", "s.v").where("u <> v").distinct()
        e = checkpointed(small)
        now = e.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if tuple(now) == state:
            break
        state = tuple(now)
    return e.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(e.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
