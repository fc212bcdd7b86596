"""Quality classifier by co-training on two views of a document.

View one is the text: its words, hashed into ``BUCKETS`` counts, and shape and
repetition features.  View two is its metadata (source, language, length).  Each
view has a logistic model; in every round each model hands its most confident
calibrated judgements on unlabelled documents to the other as extra labels.  At
the end both views' calibrated log-odds are combined by a small logistic model
on held-out labels, and the combination scores all documents.

Labels are a bounded sample, the parameter ``bound``.  The unlabelled pool is
every document outside that sample.  Texts are read once: their features, about
320 bytes a document, are written to the shared folder, and every round is two
scans of them, one that ranks the judgements (each task sends its own best ones,
narrow rows) and one that fetches the features of those chosen.

Defined cases.  Null text is treated as empty.  Null source or language, and
those with fewer than ``MIN_LABELLED`` labelled documents, are categories of
their own; a null length counts as zero.  With no labels, or labels of one kind
only, no model can be fitted and every document scores 1.0 and is kept.
Repeated rows get equal scores and at most one of them is pseudo-labelled.
Labels that contradict each other or are null are left out.  Ties in confidence
go by a hash of the row.  Filtering passes all columns through untouched.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from docrel.llm.common import U64, checkpointed, labelled_sample, large_text, text_slices, tidy, utf8
from docrel.llm.minhash import word_hashes

MAX_LABELLED = 10_000
MIN_LABELLED = 20
ROUNDS = 4
CONFIDENT = 0.97
KEEP_AT = 0.5
BUCKETS = 256
CONTENT_RIDGE = 30.0
ROWS = 1024  # documents whose features are held as numbers at a time

_KIND = np.zeros(256, dtype=np.uint8)  # 0 lower or non-ASCII, 1 upper, 2 digit, 3 sentence mark, 4 other sign, 5 line end, 6 blank
for _c in range(128):
    _s = chr(_c)
    _KIND[_c] = 1 if _s.isupper() else 2 if _s.isdigit() else 3 if _s in ".,;:'\"-?()" else 5 if _s == "\n" else 6 if _s.isspace() else 0 if _s.isalpha() else 4
TEXT_FEATURES = 11


def text_view(texts: pa.Array) -> np.ndarray:
    """Feature matrix of the text view: shape features, then the square roots of the hashed words' shares in 255 steps."""
    n = len(texts)
    out = np.zeros((n, TEXT_FEATURES + BUCKETS), dtype=np.float32)
    for a, b in text_slices(texts):
        m = b - a
        raw, offsets = utf8(texts.slice(a, m))
        size = np.diff(offsets)
        doc = np.repeat(np.arange(m), size)
        kinds = np.bincount(doc * 7 + _KIND[raw], minlength=7 * m).reshape(m, 7).astype(np.float64)
        bang = np.bincount(doc[raw == 33], minlength=m)
        pipe = np.bincount(doc[raw == 124], minlength=m)
        loww, loff = utf8(pc.utf8_lower(texts.slice(a, m)))
        words, of = word_hashes(loww, loff)
        count = np.bincount(of, minlength=m).astype(np.float64)
        w = np.maximum(1, count)
        same = np.zeros(m)
        if len(words) > 1:
            same = np.bincount(of[1:][(words[1:] == words[:-1]) & (of[1:] == of[:-1])], minlength=m)
        order = np.lexsort((words, of))
        fresh = np.ones(len(words), dtype=bool)
        if len(words) > 1:
            fresh[1:] = (words[order][1:] != words[order][:-1]) | (of[order][1:] != of[order][:-1])
        distinct = np.bincount(of[order][fresh], minlength=m)
        s = np.maximum(1, size)
        f = out[a:b]
        f[:, 0] = kinds[:, 1] / np.maximum(1, kinds[:, 0] + kinds[:, 1])
        f[:, 1] = kinds[:, 2] / s
        f[:, 2] = kinds[:, 3] / w
        f[:, 3] = np.minimum(2, kinds[:, 4] / w)
        f[:, 4] = np.minimum(2, bang / w)
        f[:, 5] = np.minimum(2, pipe / w)
        f[:, 6] = same / w
        f[:, 7] = distinct / w
        f[:, 8] = np.minimum(20, (kinds[:, 0] + kinds[:, 1]) / w)
        f[:, 9] = kinds[:, 5] / w
        f[:, 10] = count == 0
        share = np.bincount(of * BUCKETS + (words & U64(BUCKETS - 1)).astype(np.int64), minlength=m * BUCKETS).reshape(m, BUCKETS) / w[:, None]
        f[:, TEXT_FEATURES:] = np.rint(np.sqrt(share) * 255) / 255
    return out


@dataclass(frozen=True)
class Slots:
    """Categories of the metadata view; 0 stands for null, 1 for those without a slot of their own."""

    sources: dict[str, int]
    langs: dict[str, int]

    @classmethod
    def of(cls, source: list[str | None], lang: list[str | None], least: int = MIN_LABELLED) -> Slots:
        def own(values: list[str | None]) -> dict[str, int]:
            names, count = np.unique(np.array([v for v in values if v is not None], dtype=object), return_counts=True)
            return {v: i + 2 for i, v in enumerate(names[count >= least])}

        return cls(own(source), own(lang))

    @staticmethod
    def index(column: pa.Array, slots: dict[str, int]) -> np.ndarray:
        d = column.cast(pa.string()).dictionary_encode()
        at = np.array([slots.get(v, 1) for v in d.dictionary.to_pylist()] + [0], dtype=np.int32)
        return at[d.indices.fill_null(len(at) - 1).to_numpy(zero_copy_only=False)]

    def codes(self, lang: pa.Array, source: pa.Array, n_chars: pa.Array) -> np.ndarray:
        """(rows, 3): source slot, language slot, length."""
        chars = np.nan_to_num(n_chars.cast(pa.float64()).fill_null(0).to_numpy(zero_copy_only=False))
        return np.stack([self.index(source, self.sources), self.index(lang, self.langs), np.maximum(0, chars)], axis=1).astype(np.float32)

    def view(self, codes: np.ndarray) -> np.ndarray:
        """Feature matrix of the metadata view."""
        size = np.log1p(codes[:, 2:3].astype(np.float64))
        return np.hstack([np.eye(len(self.sources) + 2)[codes[:, 0].astype(int)], np.eye(len(self.langs) + 2)[codes[:, 1].astype(int)], size, size**2 / 10])


def _pack(text: np.ndarray, codes: np.ndarray) -> list[bytes]:
    """One byte string a row: shape features and codes as 4-byte floats, then a byte per bucket."""
    numbers = np.hstack([text[:, :TEXT_FEATURES], codes]).astype(np.float32)
    whole = np.hstack([numbers.view(np.uint8), np.rint(text[:, TEXT_FEATURES:] * 255).astype(np.uint8)])
    flat, width = whole.tobytes(), whole.shape[1]
    return [flat[k : k + width] for k in range(0, len(flat), width)]


def _unpack(column: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """(text view, codes)."""
    whole = np.frombuffer(b"".join(column), dtype=np.uint8).reshape(len(column), -1)
    numbers = np.ascontiguousarray(whole[:, : 4 * (TEXT_FEATURES + 3)]).view(np.float32)
    return np.hstack([numbers[:, :TEXT_FEATURES], whole[:, 4 * (TEXT_FEATURES + 3) :].astype(np.float32) / np.float32(255)]), numbers[:, TEXT_FEATURES:]


@dataclass
class Logistic:
    mean: np.ndarray
    scale: np.ndarray
    weight: np.ndarray

    @classmethod
    def fit(cls, x: np.ndarray, y: np.ndarray, ridge: float | np.ndarray = 1.0, rounds: int = 30) -> Logistic:
        """Ridge logistic regression by Newton steps on standardised features."""
        x = x.astype(np.float64)
        mean, scale = x.mean(axis=0), x.std(axis=0)
        scale[scale < 1e-9] = 1.0
        z = np.hstack([(x - mean) / scale, np.ones((len(x), 1))])
        w, penalty = np.zeros(z.shape[1]), np.append(np.broadcast_to(np.asarray(ridge, dtype=np.float64), x.shape[1]), 1e-6)
        for _ in range(rounds):
            p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
            step = np.linalg.solve((z * (p * (1 - p))[:, None]).T @ z + np.diag(penalty + 1e-9), z.T @ (y - p) - penalty * w)
            w = w + step
            if np.abs(step).max() < 1e-6:
                break
        return cls(mean, scale, w)

    def logit(self, x: np.ndarray) -> np.ndarray:
        """Log-odds, in blocks of rows so that no second copy of the features is made."""
        slope = self.weight[:-1] / self.scale
        out = np.empty(len(x))
        for a in range(0, len(x), ROWS):
            out[a : a + ROWS] = x[a : a + ROWS].astype(np.float64) @ slope
        return np.clip(out + (self.weight[-1] - self.mean @ slope), -30, 30)


def _chance(logit: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-logit))


@dataclass
class CoTrained:
    text: Logistic
    meta: Logistic
    text_platt: Logistic
    meta_platt: Logistic
    combine: Logistic
    slots: Slots = field(default_factory=lambda: Slots({}, {}))

    def parts(self, text: np.ndarray, meta: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Calibrated log-odds of both views."""
        return self.text_platt.logit(self.text.logit(text)[:, None]), self.meta_platt.logit(self.meta.logit(meta)[:, None])

    def chance(self, text: np.ndarray, meta: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        a, b = self.parts(text, meta)
        return _chance(self.combine.logit(np.stack([a, b], axis=1))), _chance(a), _chance(b)


Models = list[tuple[Logistic, Logistic]]  # each view's model and its calibration
Chosen = tuple[np.ndarray, np.ndarray, np.ndarray]  # text features, metadata features and kinds of pseudo-labelled documents, without doubles
Pool = Callable[[Models, int, float], list[tuple[list, Chosen]]]  # by judging view: keys and rows of at most so many documents a kind


def _best(models: Models, views: tuple[np.ndarray, np.ndarray], tie: np.ndarray, room: int, confident: float) -> Iterator[tuple[int, int, np.ndarray, np.ndarray]]:
    """(view, kind, rows, their log-odds for the kind) of the ``room`` most confident rows, ties by ``tie``."""
    for v, (model, platt) in enumerate(models):
        z = platt.logit(model.logit(views[v])[:, None])
        for kind, c in ((1, z), (0, -z)):
            at = np.flatnonzero(_chance(c) >= confident)
            at = at[np.lexsort((tie[at], -c[at]))[:room]]
            yield v, kind, at, c[at]


def array_pool(text: np.ndarray, meta: np.ndarray) -> Pool:
    """A pool held in memory."""

    def choose(models: Models, room: int, confident: float) -> list[tuple[list, Chosen]]:
        out: list[list[tuple[np.ndarray, int]]] = [[], []]
        for v, kind, at, _ in _best(models, (text, meta), np.arange(len(text)), room, confident):
            out[v].append((at, kind))
        return [((i := np.concatenate([a for a, _ in o])).tolist(), (text[i], meta[i], np.concatenate([np.full(len(a), k, dtype=np.float64) for a, k in o]))) for o in out]

    return choose


def _text_ridge(width: int) -> np.ndarray:
    return np.where(np.arange(width) < TEXT_FEATURES, 1.0, CONTENT_RIDGE)


def co_train(text: np.ndarray, meta: np.ndarray, y: np.ndarray, pool: Pool | None = None, rounds: int = ROUNDS, confident: float = CONFIDENT) -> CoTrained | None:
    """Both views' models; None when the labels are of one kind only."""
    y = y.astype(np.float64)
    held = np.arange(len(y)) % 4 == 3
    if len(set(y[held])) < 2 or len(set(y[~held])) < 2:
        held = np.zeros(len(y), dtype=bool)
        if len(set(y)) < 2:
            return None
    views, ridge = (text, meta), (_text_ridge(text.shape[1]), 1.0)
    extra: list[dict] = [{}, {}]  # pseudo-labels for each view: key → (row of features, kind)
    check = held if held.any() else ~held
    room = max(20, len(y) // (8 * max(1, rounds)))
    models: Models = []
    for k in range(rounds + 1):
        models = []
        for v in (0, 1):
            x = np.vstack([views[v][~held], *(row[None] for row, _ in extra[v].values())])
            t = np.concatenate([y[~held], np.array([kind for _, kind in extra[v].values()], dtype=np.float64)])
            model = Logistic.fit(x, t, ridge[v])
            models.append((model, Logistic.fit(model.logit(views[v][check])[:, None], y[check])))
        if k == rounds or pool is None:
            break
        for v, (keys, (a, b, kinds)) in enumerate(pool(models, room, confident)):
            extra[1 - v].update({key: (row, kind) for key, row, kind in zip(keys, (b if v == 0 else a), kinds)})
    parts = [platt.logit(model.logit(views[v][check])[:, None]) for v, (model, platt) in enumerate(models)]
    (a, a_platt), (b, b_platt) = models
    return CoTrained(a, b, a_platt, b_platt, Logistic.fit(np.stack(parts, axis=1), y[check]))


def _blocks(b: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
    return (b.slice(a, ROWS) for a in range(0, b.num_rows, ROWS))


def featurise(docs: DataFrame, slots: Slots) -> DataFrame:
    """doc_id, h (hash of the row's read columns), x (packed features): one map over the whole texts."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for p in _blocks(b):
                x = _pack(text_view(large_text(p.column("text"))), slots.codes(*(p.column(c) for c in ("lang", "source", "n_chars"))))
                yield pa.RecordBatch.from_arrays([p.column("doc_id"), p.column("h"), pa.array(x, pa.binary())], names=["doc_id", "h", "x"])
            tidy()

    read = ["text", "lang", "source", "n_chars"]
    return docs.select("doc_id", F.xxhash64("doc_id", *read).alias("h"), *read).mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, h long, x binary")


def table_pool(features: DataFrame, slots: Slots, sampled: np.ndarray) -> Pool:
    """All rows of ``features`` but those of the sampled ids (sorted)."""
    spark = features.sparkSession

    def choose(models: Models, room: int, confident: float) -> list[tuple[list, Chosen]]:
        shared = spark.sparkContext.broadcast((models, sampled))

        def best(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            models, sampled = shared.value
            held: dict[tuple[int, int], list[tuple[np.ndarray, np.ndarray]]] = {(v, kind): [] for v in (0, 1) for kind in (0, 1)}
            for b in (p for whole in batches for p in _blocks(whole)):
                text, codes = _unpack(b.column("x").to_pylist())
                ids = b.column("doc_id").cast(pa.int64())
                free = ids.is_null().to_numpy(zero_copy_only=False) | ~np.isin(ids.fill_null(0).to_numpy(), sampled)
                h, rows = np.unique(b.column("h").to_numpy()[free], return_index=True)  # repeated rows count once
                rows = np.flatnonzero(free)[rows]
                for v, kind, at, c in _best(models, (text[rows], slots.view(codes[rows])), h, room, confident):
                    held[v, kind].append((h[at], c))
                    hs, cs = (np.concatenate(p) for p in zip(*held[v, kind]))
                    hs, first = np.unique(hs, return_index=True)
                    cs = cs[first]
                    top = np.lexsort((hs, -cs))[:room]
                    held[v, kind] = [(hs[top], cs[top])]
            tidy()
            for (v, kind), parts in held.items():
                for hs, cs in parts:
                    yield pa.RecordBatch.from_pydict({"v": pa.array(np.full(len(hs), v, np.int32)), "kind": pa.array(np.full(len(hs), kind, np.int32)), "h": pa.array(hs), "c": pa.array(cs)})

        every = features.select("doc_id", "h", "x").mapInArrow(best, "v int, kind int, h long, c double").distinct()
        rank = F.row_number().over(W.partitionBy("v", "kind").orderBy(F.desc("c"), "h"))
        picked = every.withColumn("r", rank).where(F.col("r") <= room).select("v", "kind", "h").collect()
        rows: dict[int, bytes] = {}
        if picked:
            wanted = spark.createDataFrame([(h,) for h in {r["h"] for r in picked}], "h long")
            rows = {r["h"]: bytes(r["x"]) for r in features.join(F.broadcast(wanted), "h").select("h", "x").distinct().collect()}
        out = []
        for v in (0, 1):
            mine = sorted((r["h"], r["kind"]) for r in picked if r["v"] == v)
            text, codes = _unpack([rows[h] for h, _ in mine]) if mine else (np.zeros((0, TEXT_FEATURES + BUCKETS)), np.zeros((0, 3)))
            out.append(([h for h, _ in mine], (text, slots.view(codes), np.array([k for _, k in mine], dtype=np.float64))))
        shared.unpersist()
        return out

    return choose


def train(docs: DataFrame, labels: DataFrame, bound: int = MAX_LABELLED, rounds: int = ROUNDS) -> tuple[CoTrained | None, DataFrame | None]:
    """(model, features of all documents) from at most ``bound`` labelled documents and all others as the pool; packed features of the sample are what reaches the driver."""
    columns = ["text", "lang", "source", "n_chars"]
    known = labelled_sample(docs, labels, "quality", bound, columns).withColumn("doc_id", F.col("doc_id").cast("long"))
    plain = Slots({}, {})

    def sample(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            x = _pack(text_view(large_text(b.column("text"))), plain.codes(*(b.column(c) for c in ("lang", "source", "n_chars"))))
            yield pa.RecordBatch.from_arrays([b.column("doc_id"), b.column("h"), b.column("__label"), b.column("lang"), b.column("source"), b.column("n_chars"), pa.array(x, pa.binary())], names=["id", "h", "y", "lang", "source", "n_chars", "x"])

    rows = known.select("doc_id", F.xxhash64("doc_id", *columns).alias("h"), F.col("__label").cast("int").alias("__label"), *(F.col(c).cast(t).alias(c) for c, t in (("text", "string"), ("lang", "string"), ("source", "string"), ("n_chars", "double")))).mapInArrow(sample, "id long, h long, y int, lang string, source string, n_chars double, x binary").toArrow()
    if not rows.num_rows or pc.count_distinct(rows.column("y")).as_py() < 2:
        return None, None
    rows = rows.take(pa.array(np.argsort(rows.column("h").to_numpy(), kind="stable"))).combine_chunks()
    slots = Slots.of(rows.column("source").to_pylist(), rows.column("lang").to_pylist())
    text, _ = _unpack(rows.column("x").to_pylist())
    meta = slots.view(slots.codes(*(rows.column(c).combine_chunks() for c in ("lang", "source", "n_chars"))))
    features = checkpointed(featurise(docs, slots))
    model = co_train(text, meta, rows.column("y").to_numpy() > 0, table_pool(features, slots, np.unique(rows.column("id").to_numpy())), rounds)
    if model is not None:
        model.slots = slots
    return model, features


def fit(docs: DataFrame, labels: DataFrame, bound: int = MAX_LABELLED, rounds: int = ROUNDS) -> CoTrained | None:
    return train(docs, labels, bound, rounds)[0]


def _judge(model: CoTrained | None, text: pa.Array, lang: pa.Array, source: pa.Array, n_chars: pa.Array) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    if model is None:
        one = np.ones(len(text))
        return one, one, one
    parts = [model.chance(text_view(large_text(text.slice(a, ROWS))), model.slots.view(model.slots.codes(*(c.slice(a, ROWS) for c in (lang, source, n_chars))))) for a in range(0, len(text), ROWS)]
    return tuple(np.concatenate([np.zeros(0), *p]) for p in zip(*parts)) if parts else (np.zeros(0),) * 3


_SCORES = "text_view double, meta_view double, quality double, keep boolean"


def _scored(b: pa.RecordBatch, judged: tuple[np.ndarray, np.ndarray, np.ndarray], keep_at: float) -> pa.RecordBatch:
    both, t, m = judged
    return pa.RecordBatch.from_arrays([b.column("doc_id"), *(pa.array(np.round(x, 6)) for x in (t, m, both)), pa.array(both >= keep_at)], names=["doc_id", "text_view", "meta_view", "quality", "keep"])


def score(docs: DataFrame, model: CoTrained | None, keep_at: float = KEEP_AT) -> DataFrame:
    """doc_id, text_view, meta_view, quality (chances), keep."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            yield _scored(b, _judge(model, *(b.column(c) for c in ("text", "lang", "source", "n_chars"))), keep_at)
            tidy()

    return docs.select("doc_id", "text", "lang", "source", "n_chars").mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, {_SCORES}")


def train_and_score(docs: DataFrame, labels: DataFrame, bound: int = MAX_LABELLED, keep_at: float = KEEP_AT) -> DataFrame:
    """``score`` with a model trained on the same table; the texts are read once, scores come from the features that training wrote."""
    model, features = train(docs, labels, bound)
    if model is None:
        return score(docs, None, keep_at)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in (p for whole in batches for p in _blocks(whole)):
            text, codes = _unpack(b.column("x").to_pylist())
            yield _scored(b, model.chance(text, model.slots.view(codes)), keep_at)
        tidy()

    return features.mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, {_SCORES}")


def keep_good(docs: DataFrame, model: CoTrained | None, keep_at: float = KEEP_AT) -> DataFrame:
    """Rows scoring at least ``keep_at``."""

    if model is None:
        return docs

    @F.arrow_udf(T.BooleanType())
    def keep(text: pa.Array, lang: pa.Array, source: pa.Array, n_chars: pa.Array) -> pa.Array:
        out = pa.array(_judge(model, text, lang, source, n_chars)[0] >= keep_at)
        tidy()
        return out

    return docs.where(keep("text", "lang", "source", "n_chars"))
