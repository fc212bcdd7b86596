"""Near-duplicate embeddings through an inverted multi-index.

Vectors are scaled to length one and cut into halves.  Independent codebooks,
fitted on all vectors by Lloyd rounds whose sums are aggregated in Spark, code
each half; the pair of codes is a cell of the product grid and the inverted
lists are the cells' vectors.

Every vector is a query.  Its cells are visited in the order of a
multi-sequence traversal: the two halves' codewords sorted by the distance from
the query to the border of their region, pairs by the sum of squares.  A
near-duplicate at the threshold is a shift of known length, and a shift never
crosses a border that is farther away than it is long, so the traversal goes on
to that length and no pair is lost, whatever the data.  Vectors met in the
visited cells are verified exactly.  A target recall below one may be asked for;
then alone does the traversal stop earlier, at a distance that is derived from
the data (see ``stop``).

The number of codewords changes the cost, never the result.  It is chosen on a
sample of vectors: where borders prune little, as in isotropic vectors of many
dimensions, few cells are cheapest, down to one, whose blocks are compared pair
by pair.

Two vectors meet in the higher of their two cells only, so no pair is found
twice.  Equal vectors are merged before the search.  Of the verified pairs of a
cell a forest is returned that connects the same vectors, so copies in thousands
cost matrix products but no quadratic output.  A cell that is home to more than
``HOT`` vectors (fewer in small tables, so that there is work for many tasks) is
cut into blocks by hash and every pair of blocks is a cell of its own; visitors
go to every block.  The verified pairs stay the same, but no task holds more than
two blocks of a cell.

Defined cases.  Null, empty, zero-length or non-finite vectors, and vectors
whose size is not the most common one, belong to no group and stay.  Repeated
rows are one group; the least vec_id stays (null ids last).  An empty table
gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator
from statistics import NormalDist

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docrel.llm.common import U64, checkpointed, complete_runs, connected_components, mix64, ragged_gather, run_bounds

THRESHOLD = 0.95
TARGET_RECALL = 1.0  # every pair
VECTORS_PER_CELL = 128  # larger cells have fewer borders near a query: 19 rows a vector cross the network, 56 at 8
MOST_CODEWORDS = 16_384  # 2 x 16384 half vectors: some MB to broadcast
LLOYD_ROUNDS = 3
BLOCK = 2048
MATRIX = 1 << 22  # entries of a block's distance matrix: fewer rows a block where there are more codewords
MOST_PARTIALS = 4_096  # tasks of a codebook round, each of which sends one sum per codeword
HOT = 50_000
TRIALS = 256  # vectors whose visits are counted to choose the number of codewords
MOST_TRIED = 2_048  # codewords of a trial
MOVE = 5_000  # comparisons that cost as much as one more cell for a vector to be sent to
ROUNDING = 1e-5  # of squared distances in single precision
PROBES = 1024  # vectors whose true neighbours set the stop of a target recall below one
BINS = 256
OWN, VISITOR, LOW, HIGH = range(4)  # sides of a cell: compared with each other, with the own ones, low ones with high ones


def _unit(column: pa.Array) -> np.ndarray:
    """Matrix of unit vectors from a list column without nulls."""
    flat = column.flatten().to_numpy(zero_copy_only=False).astype(np.float32)
    x = flat.reshape(len(column), -1)
    return x / np.linalg.norm(x.astype(np.float64), axis=1, keepdims=True).astype(np.float32)


def _squares(x: np.ndarray, c: np.ndarray) -> np.ndarray:
    return np.maximum(0, (x**2).sum(axis=1)[:, None] - 2 * x @ c.T + (c**2).sum(axis=1)[None, :])


def _block(codewords: int) -> int:
    return max(64, min(BLOCK, MATRIX // max(1, codewords)))


def _sums(slot: np.ndarray, rows: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(slot.astype(np.int64)), pa.array([r.tobytes() for r in np.ascontiguousarray(rows)], pa.binary())], names=["slot", "sums"])


def fit_codebooks(units: DataFrame, codewords: int, rounds: int = LLOYD_ROUNDS) -> tuple[np.ndarray, np.ndarray]:
    """Two codebooks over all vectors; they start from the vectors that are least in a hashed order."""
    start = units.orderBy(F.xxhash64("unit", F.lit("code")), "unit").limit(codewords).select("embedding").toArrow().column(0).combine_chunks()
    x = _unit(start)
    d = x.shape[1] // 2
    books = [x[:, :d].copy(), x[:, d:].copy()]

    def sums(current: list[np.ndarray]):
        def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            total, step = [np.zeros((len(b), b.shape[1] + 1)) for b in current], _block(len(current[0]))
            for batch in batches:
                v = _unit(batch.column("embedding"))
                for a in range(0, len(v), step):
                    for h, part in enumerate((v[a : a + step, :d], v[a : a + step, d:])):
                        near = _squares(part, current[h]).argmin(axis=1)
                        np.add.at(total[h], near, np.hstack([part, np.ones((len(part), 1), dtype=np.float32)]))
            for h, t in enumerate(total):
                rows = np.flatnonzero(t[:, -1])
                yield _sums(h * len(current[0]) + rows, t[rows])

        return work

    def merge(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in complete_runs(batches, "slot"):
            slot = t.column("slot").to_numpy()
            at = run_bounds(slot)
            x = np.frombuffer(b"".join(t.column("sums").to_pylist()), dtype=np.float64).reshape(len(slot), -1)
            yield _sums(slot[at[:-1]], np.add.reduceat(x, at[:-1], axis=0))

    parts = units.rdd.getNumPartitions()
    few = units.select("embedding").coalesce(MOST_PARTIALS) if parts > MOST_PARTIALS else units.select("embedding")
    for _ in range(rounds):
        partial = few.mapInArrow(sums(books), "slot long, sums binary")
        got = partial.repartition(int(units.sparkSession.conf.get("spark.sql.shuffle.partitions")), "slot").sortWithinPartitions("slot").mapInArrow(merge, "slot long, sums binary").toArrow()
        for k, raw in zip(got.column("slot").to_pylist(), got.column("sums").to_pylist()):
            v = np.frombuffer(raw, dtype=np.float64)
            books[k // len(start)][k % len(start)] = v[:-1] / v[-1]
    return np.unique(books[0], axis=0), np.unique(books[1], axis=0)


def border_distances(x: np.ndarray, book: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(own codeword, squared distance from each row to the border of each codeword's region; 0 for its own); rounding never makes one larger."""
    s = _squares(x, book)
    own = s.argmin(axis=1)
    apart = np.sqrt(np.maximum(1e-12, _squares(book[own], book)))
    gap = (s - s[np.arange(len(x)), own][:, None] - 2 * ROUNDING) / (2 * apart)
    gap[np.arange(len(x)), own] = 0
    return own, np.maximum(0, gap) ** 2


def traverse(a: np.ndarray, b: np.ndarray, limit: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Multi-sequence traversal of all queries at once: (query, code of half one, code of half two) of every cell with a[i] + b[j] <= limit, nearest first within a query.

    Sorting each half bounds, for every code of one half, the run of codes of
    the other that can follow; the runs are gathered without a per-query heap.
    """
    oa, ob = a.argsort(axis=1, kind="stable"), b.argsort(axis=1, kind="stable")
    sa, sb = np.take_along_axis(a, oa, 1), np.take_along_axis(b, ob, 1)
    width = int((sa <= limit).sum(axis=1).max(initial=0))
    n, k = len(a), sb.shape[1]
    q, i, run = [], [], []
    for step in range(width):
        rest = limit - sa[:, step]
        live = np.flatnonzero(rest >= 0)
        q.append(live)
        i.append(np.full(len(live), step))
        run.append((sb[live] <= rest[live][:, None]).sum(axis=1))
    if not q:
        return (np.zeros(0, dtype=np.int64),) * 3
    q, i, run = np.concatenate(q), np.concatenate(i), np.concatenate(run)
    j = ragged_gather(np.zeros(len(run), dtype=np.int64), run)
    q, i = np.repeat(q, run), np.repeat(i, run)
    order = np.lexsort((sa[q, i] + sb[q, j], q))
    q, i, j = q[order], i[order], j[order]
    return q, oa[q, i], ob[q, j]


def whole_shift(threshold: float) -> float:
    """Squared length of the longest shift between near-duplicates: no border beyond it is crossed."""
    return 2 * (1 - threshold + 1e-6) * (1 + 1e-4)


def codewords_for(units: DataFrame, n: int, threshold: float, hot: int) -> int:
    """Codewords a half at which the whole search is cheapest, by the cells that a sample of vectors has to visit; the pairs found are the same for any number."""
    most = int(min(MOST_CODEWORDS, max(1, np.ceil(np.sqrt(n / VECTORS_PER_CELL)))))
    if most == 1:
        return 1
    x = _unit(units.orderBy(F.xxhash64("unit", F.lit("trial")), "unit").limit(TRIALS + min(most, MOST_TRIED)).select("embedding").toArrow().column(0).combine_chunks())
    d, limit, cost = x.shape[1] // 2, whole_shift(threshold), {}
    queries, rest = x[:TRIALS], x[TRIALS:]
    for k in sorted({min(2**i, len(rest)) for i in range(len(rest).bit_length() + 1)} - {0}):
        a, b = border_distances(queries[:, :d], rest[:k, :d])[1], np.sort(border_distances(queries[:, d:], rest[:k, d:])[1], axis=1)
        seen = sum(int(np.searchsorted(q, limit - p, side="right").sum()) for p, q in zip(a, b)) / len(queries)
        cost[k] = (1 + seen) / 2 * max(1.0, n / k**2 / hot) * MOVE + seen / k**2 * n / 2
    best = min(cost, key=cost.get, default=1)
    return most if best == MOST_TRIED else best


def stop(units: DataFrame, books: tuple[np.ndarray, np.ndarray], threshold: float, target: float) -> float:
    """Squared border distance at which the traversal may stop: the whole shift, unless a target recall below one is asked for.

    Under a shift of random direction within the data's effective dimension a
    border at distance m is crossed with the probability of a normal tail; the
    stop leaves less than 1 - target of it, and goes further if the neighbours
    of a sample of vectors, found among all vectors, need it.  One pass over all
    vectors; each task returns a histogram of the distances at which sampled
    vectors' neighbours are met, and four sums.
    """
    if target >= 1:
        return whole_shift(threshold)
    probes = _unit(units.orderBy(F.xxhash64("unit", F.lit("probe")), "unit").limit(PROBES).select("embedding").toArrow().column(0).combine_chunks())
    shared = units.sparkSession.sparkContext.broadcast((books, probes))
    most = 2 * (1 - threshold)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (one, two), probes = shared.value
        d, mean = one.shape[1], probes.mean(axis=0)
        centred = probes - mean

        def cells(x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
            return *border_distances(x[:, :d], one), *border_distances(x[:, d:], two)

        total = np.zeros(BINS + 4)
        for batch in batches:
            everything = _unit(batch.column("embedding"))
            for at in range(0, len(everything), BLOCK):
                v = everything[at : at + BLOCK]
                near = v @ probes.T
                hit = near >= threshold
                square = ((v - mean) @ centred.T).astype(np.float64) ** 2
                total[BINS:] += square[~hit].sum(), (~hit).sum(), ((v - mean).astype(np.float64) ** 2).sum(), len(v)
                near[near > 1 - 1e-6] = 0  # the probe itself
                rows = np.flatnonzero((near >= threshold).any(axis=1))
                if not len(rows):
                    continue
                v, w = v[rows], probes[np.where(near[rows] >= threshold, near[rows], 2).argmin(axis=1)]  # the farthest neighbour
                a1, m1, a2, m2 = cells(v)
                b1, n1, b2, n2 = cells(w)
                k = np.arange(len(v))
                there, back = m1[k, b1] + m2[k, b2], n1[k, a1] + n2[k, a2]
                need = np.where(a1.astype(np.int64) * len(two) + a2 < b1.astype(np.int64) * len(two) + b2, there, back)  # the lower cell's vector visits
                total[:BINS] += np.bincount(np.clip(np.ceil(need / most * BINS).astype(np.int64) - 1, 0, BINS - 1), minlength=BINS)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_pydict({"k": pa.array(at.astype(np.int32)), "x": pa.array(total[at])})

    total = np.zeros(BINS + 4)
    for r in units.select("embedding").mapInArrow(work, "k int, x double").groupBy("k").agg(F.sum("x").alias("x")).collect():
        total[r["k"]] = r["x"]
    squares, pairs, spread, n = total[BINS:]
    dimension = max(1.0, (spread / n) ** 2 / (squares / pairs)) if squares > 0 else 1.0
    limit = NormalDist().inv_cdf(1 - (1 - target) / 16) ** 2 * most / dimension
    known = total[:BINS].cumsum()
    if known[-1]:
        limit = max(limit, (np.searchsorted(known, min(known[-1], np.ceil(target * (known[-1] + 1)))) + 1) / BINS * most)
    return float(min(limit, most) * (1 + 1e-4))


def hot_cells(units: DataFrame, books: tuple[np.ndarray, np.ndarray], hot: int) -> tuple[np.ndarray, np.ndarray]:
    """(cells that are home to more than ``hot`` vectors, sorted; their numbers of blocks): at most one in ``hot`` of the vectors."""
    shared = units.sparkSession.sparkContext.broadcast(books)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        one, two = shared.value
        d, step, seen = one.shape[1], _block(max(len(one), len(two))), {}
        for batch in batches:
            v = _unit(batch.column("embedding"))
            for at in range(0, len(v), step):
                x = v[at : at + step]
                cell, n = np.unique(_squares(x[:, :d], one).argmin(axis=1).astype(np.int64) * len(two) + _squares(x[:, d:], two).argmin(axis=1), return_counts=True)
                for c, k in zip(cell.tolist(), n.tolist()):
                    seen[c] = seen.get(c, 0) + k
        yield pa.RecordBatch.from_pydict({"cell": pa.array(list(seen), pa.int64()), "n": pa.array(list(seen.values()), pa.int64())})

    got = units.select("embedding").mapInArrow(work, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).where(F.col("n") > hot).orderBy("cell").toArrow()
    return got.column("cell").to_numpy().astype(np.int64), -(-got.column("n").to_numpy() // hot).astype(np.int64)


def sides(cell: np.ndarray, home: np.ndarray, ids: np.ndarray, hot: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, cell, side) with the rows of hot cells once per pair of blocks that they belong to."""
    cells, blocks = hot
    if not len(cells):
        return np.arange(len(cell)), cell, np.where(home, OWN, VISITOR)
    at = np.minimum(np.searchsorted(cells, cell), len(cells) - 1)
    k = np.where(cells[at] == cell, blocks[at], 1)
    row = np.repeat(np.arange(len(cell)), k)
    j = np.arange(len(row)) - np.repeat(np.cumsum(k) - k, k)
    mine = (mix64(ids.astype(np.int64).view(U64)) % k.astype(U64)).astype(np.int64)[row]
    low, high = np.where(home[row], np.minimum(mine, j), j), np.where(home[row], np.maximum(mine, j), j)
    with np.errstate(over="ignore"):
        part = mix64(mix64(cell[row].astype(np.int64).view(U64) + U64(0x9E3779B97F4A7C15)) + low.astype(U64) * U64(0x632BE59BD9B4E019) + high.astype(U64)).view(np.int64)
    return row, np.where(k[row] > 1, part, cell[row]), np.where(~home[row], VISITOR, np.where(low == high, OWN, np.where(mine == low, LOW, HIGH)))


def in_blocks(cell: np.ndarray, home: np.ndarray, ids: np.ndarray, hot: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """(row, cell) of ``sides``."""
    return sides(cell, home, ids, hot)[:2]


def visits(units: DataFrame, books: tuple[np.ndarray, np.ndarray], limit: float, hot: int = HOT) -> DataFrame:
    """(cell, unit, side, vec): each vector in its own cell and in every visited cell of a higher number."""
    spark = units.sparkSession
    shared = spark.sparkContext.broadcast((books, hot_cells(units, books, hot)))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        (one, two), large = shared.value
        for batch in batches:
            everything, ids = _unit(batch.column("embedding")), batch.column("unit").to_numpy()
            d, size, step = one.shape[1], everything.shape[1], _block(max(len(one), len(two)))
            for at in range(0, len(ids), step):
                v = everything[at : at + step]
                c1, m1 = border_distances(v[:, :d], one)
                c2, m2 = border_distances(v[:, d:], two)
                q, i, j = traverse(m1, m2, limit)
                own = c1.astype(np.int64) * len(two) + c2
                cell = i.astype(np.int64) * len(two) + j
                up = cell >= own[q]
                q, cell = q[up], cell[up]
                row, cell, side = sides(cell, cell == own[q], ids[at : at + step][q], large)
                q = q[row]
                raw = np.ascontiguousarray(v[q])
                yield pa.RecordBatch.from_arrays([pa.array(cell), pa.array(ids[at : at + step][q]), pa.array(side.astype(np.int8)), pa.Array.from_buffers(pa.binary(), len(q), [None, pa.py_buffer(np.arange(len(q) + 1, dtype=np.int32) * (size * 4)), pa.py_buffer(raw)])], names=["cell", "unit", "side", "vec"])

    return units.select("unit", "embedding").mapInArrow(work, "cell long, unit long, side byte, vec binary")


def forest(n: int, u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges to the least node of each component of n nodes: they connect what the edges u, v connect."""
    up = np.arange(n)
    while True:
        a, b = up[u], up[v]
        if (a == b).all():
            break
        np.minimum.at(up, np.maximum(a, b), np.minimum(a, b))
        while not np.array_equal(up, up[up]):
            up = up[up]
    node = np.flatnonzero(up != np.arange(n))
    return node, up[node]


def cell_edges(ids: np.ndarray, side: np.ndarray, x: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Edges that connect what the cell's verified pairs connect; pairs of two visitors are left to other cells."""
    cut, n = np.float32(threshold - 1e-6), len(ids)
    at = [np.flatnonzero(side == s) for s in (OWN, VISITOR, LOW, HIGH)]
    parts = [x[i] for i in at]
    u, v = np.zeros(0, dtype=np.int64), np.zeros(0, dtype=np.int64)
    held: list[tuple[np.ndarray, np.ndarray]] = []
    for one, two in ((OWN, OWN), (VISITOR, OWN), (LOW, HIGH)):
        for a in range(0, len(at[one]), BLOCK // 2):
            for b in range(a if one == two else 0, len(at[two]), BLOCK):
                near = parts[one][a : a + BLOCK // 2] @ parts[two][b : b + BLOCK].T >= cut
                if not near.any():
                    continue
                p, q = np.nonzero(near)
                p, q = at[one][a + p], at[two][b + q]
                other = p != q
                held.append((p[other], q[other]))
                if sum(len(p) for p, _ in held) > 4 * n:
                    u, v = forest(n, *(np.concatenate(k) for k in zip((u, v), *held)))
                    held = []
    u, v = forest(n, *(np.concatenate(k) for k in zip((u, v), *held)))
    return ids[u], ids[v]


def duplicate_groups(embeddings: DataFrame, threshold: float = THRESHOLD, target: float = TARGET_RECALL, hot: int | None = None) -> DataFrame:
    """vec_id, group_id (least vec_id of the group), kept: one row per input row."""
    spark = embeddings.sparkSession
    parts = int(spark.conf.get("spark.sql.shuffle.partitions"))
    raw = F.col("embedding").cast("array<float>")
    length = F.aggregate(raw, F.lit(0.0), lambda s, v: s + v.cast("double") * v)
    usable = F.coalesce((F.size(raw) > 1) & ~F.exists(raw, lambda v: v.isNull() | F.isnan(v)) & (length > 0) & (length < float("inf")), F.lit(False))
    rows = embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), F.when(usable, raw).alias("embedding")).withColumn("unit", F.when(F.col("embedding").isNotNull(), F.xxhash64("embedding")))
    common = rows.where("embedding IS NOT NULL").groupBy(F.size("embedding").alias("d")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "d").first()
    if common is None:
        return rows.select("vec_id", F.col("vec_id").alias("group_id"), F.lit(True).alias("kept"))
    rows = rows.withColumn("unit", F.when(F.size("embedding") == common["d"], F.col("unit")))
    units = checkpointed(rows.where("unit IS NOT NULL").groupBy("unit").agg(F.first("embedding").alias("embedding")))
    n = units.count()
    hot = hot or int(min(HOT, max(BLOCK, n // 8)))
    codewords = codewords_for(units, n, threshold, hot)
    books = fit_codebooks(units, codewords, LLOYD_ROUNDS if codewords > 1 else 0)

    def verify(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in complete_runs(batches, "cell"):
            at, ids, side = run_bounds(t.column("cell").to_numpy()), t.column("unit").to_numpy(), t.column("side").to_numpy()
            x = np.frombuffer(b"".join(t.column("vec").to_pylist()), dtype=np.float32).reshape(len(ids), -1)
            for a, b in zip(at[:-1], at[1:]):
                if b - a > 1:
                    u, v = cell_edges(ids[a:b], side[a:b], x[a:b], threshold)
                    if len(u):
                        yield pa.RecordBatch.from_arrays([pa.array(u), pa.array(v)], names=["u", "v"])

    edges = visits(units, books, stop(units, books, threshold, target), hot).repartition(parts, "cell").sortWithinPartitions("cell", "unit").mapInArrow(verify, "u long, v long")
    component = connected_components(edges)
    named = rows.select("vec_id", "unit").join(component.withColumnRenamed("node", "unit"), "unit", "left").select("vec_id", F.coalesce("component", "unit").alias("g"))
    best = named.where("g IS NOT NULL").groupBy("g").agg(F.min("vec_id").alias("group_id"))
    return named.join(best, "g", "left").select("vec_id", F.when(F.col("g").isNull(), F.col("vec_id")).otherwise(F.col("group_id")).alias("group_id")).withColumn("kept", F.col("vec_id").eqNullSafe(F.col("group_id")))
