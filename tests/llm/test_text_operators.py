import base64
import gc
import math
import random
import re
import tracemalloc
from types import SimpleNamespace

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from pyspark.sql import types as T

from docrel.llm import bpe, langid, quality, token_counts, toxicity


# toxicity ------------------------------------------------------------------------------
@pytest.mark.parametrize(
    "text, n",
    [
        ("you are an idiot", 1), ("1d10t!", 1), ("ІDІOT", 1), ("mоrоn", 1), ("st*pid", 0), ("$tupid m0r0n", 2), ("stuuuupid", 1),
        ("a clown fish swims", 0), ("the trash can and trash", 1), ("idiotic", 0), ("preidiot", 0), ("𝐈𝐃𝐈𝐎𝐓", 1), ("i\u0323diot", 1), ("id\u00adiot", 1), ("i\u200bdiot", 1), ("trash  can", 0), ("trash\n\tcan", 0), ("trash  can  trash", 1),
        ("МОRОN", 1), ("ééédiot", 0), ("жжж moron", 1), ("", 0), ("THE!! SCUM!! IS!!", 1), ("ｓｔｕｐｉｄ", 1), ("l0ser|loser", 0), ("loser, loser", 2),
    ],
)
def test_hits(text, n):
    assert toxicity.hits(toxicity.build_automaton(toxicity.BASE_WEIGHTS), toxicity.fold(text))[0] == n


def brute_hits(weights, exceptions, folded):
    spans = []
    for e in exceptions:
        words = toxicity.fold(e).split()
        for m in re.finditer(r"(?=(" + r"\s+".join(map(re.escape, words)) + r"))", folded):
            spans.append((m.start(), m.start() + len(m[1])))
    edge = lambda i: i < 0 or i >= len(folded) or not folded[i].isalnum()
    spans = [s for s in spans if edge(s[0] - 1) and edge(s[1])]
    n = 0
    for w in {toxicity.fold(w) for w in weights}:
        at = -1
        while (at := folded.find(w, at + 1)) >= 0:
            if edge(at - 1) and edge(at + len(w)) and not any(a <= at and at + len(w) <= b for a, b in spans):
                n += 1
    return n


@settings(max_examples=200, deadline=None)
@given(st.lists(st.sampled_from(["idiot", "clown", "fish", "trash", "can", "x", "IDIOT", "!", " ", "  ", "moronic", "scum"]), max_size=12))
def test_hits_equal_brute_force(parts):
    f = toxicity.fold(" ".join(parts))
    assert toxicity.hits(toxicity.build_automaton(toxicity.BASE_WEIGHTS), f)[0] == brute_hits(toxicity.BASE_WEIGHTS, toxicity.EXCEPTIONS, f)


def test_scores_equal_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").unionByName(spark.createDataFrame([(-1, "idiot " * 3 + "fine " * 7), (-2, " trash  can \n moron"), (-3, None), (-4, "")], "doc_id long, text string"))
    want = {}
    for r in docs.collect():
        f, total = toxicity.fold(r["text"] or ""), 0.0
        for w in sorted({toxicity.fold(x) for x in toxicity.BASE_WEIGHTS}):
            total += brute_hits([w], toxicity.EXCEPTIONS, f) * max(x for k, x in toxicity.BASE_WEIGHTS.items() if toxicity.fold(k) == w)
        n = len((r["text"] or "").split())
        want[r["doc_id"]] = (n, round(100 * total / max(1, n), 4), 100 * total / max(1, n) >= toxicity.THRESHOLD)
    got = {r["doc_id"]: (r["n_words"], round(r["toxicity"], 4), r["toxic"]) for r in toxicity.score(docs).collect()}
    assert got == want and got[-1] == (10, 30.0, True) and got[-2][1] == round(100 / 3, 4)


def test_toxicity_of_messy_tables(messy, nothing):
    got = toxicity.score(messy).collect()
    assert len(got) == messy.count() and not any(r["toxic"] for r in got)
    assert toxicity.score(nothing).count() == 0
    assert toxicity.learn_lexicon(messy, messy.selectExpr("doc_id", "1 AS toxic").limit(0)) == toxicity.BASE_WEIGHTS


def test_lexicon_is_learned_and_clean_documents_stay(spark, sf):
    d, labels = (spark.read.parquet(f"{sf.replace('0.001', '0.01')}/{t}.parquet") for t in ("documents", "labels"))
    w = toxicity.learn_lexicon(d, labels)
    assert len(w) > len(toxicity.BASE_WEIGHTS)
    rows = toxicity.score(d, w).withColumnRenamed("toxic", "flag").join(labels, "doc_id").select("flag", "toxic").collect()
    assert sum(r["flag"] and not r["toxic"] for r in rows) == 0
    assert sum(r["flag"] and r["toxic"] for r in rows) >= 0.75 * sum(r["toxic"] for r in rows)


# language -------------------------------------------------------------------------------
def test_filter_returns_all_languages_and_no_false_negatives(spark):
    d = spark.createDataFrame([(i, t, lang) for lang, t in (("aa", "alpha beta gamma"), ("bb", "alpha delta omega")) for i in range(3)], "doc_id long, text string, lang string")
    d = d.withColumn("doc_id", F.monotonically_increasing_id())
    m = langid.fit(d)
    assert m.languages == ("aa", "bb")
    both = np.concatenate([g for *_, g, _ in langid.grams_of(pa.array(["alpha"], pa.large_string()))])
    assert (m.masks(both) == 3).all()
    one = np.concatenate([g for *_, g, _ in langid.grams_of(pa.array(["gamma"], pa.large_string()))])
    assert ((m.masks(one) & np.uint64(1)) == 1).all()
    assert (m.false_positive < 1e-3).all()


def brute_language(model_texts, text):
    grams = lambda t: {g for _, _, g, _ in [(0, 0, g, 0) for *_, gs, _ in langid.grams_of(pa.array([t], pa.large_string())) for g in gs]}
    mine = [g for *_, gs, _ in langid.grams_of(pa.array([text], pa.large_string())) for g in gs]
    share = {k: sum(g in v for g in mine) / max(1, len(mine)) for k, v in ((k, set().union(*map(grams, ts))) for k, ts in model_texts.items())}
    return max(sorted(share), key=share.get)


def test_language_accuracy_held_out(spark, sf):
    d = spark.read.parquet(f"{sf.replace('0.001', '0.01')}/documents.parquet")
    fit, rest = d.where("doc_id % 2 = 0"), d.where("doc_id % 2 = 1 AND n_chars > 200")
    m = langid.fit(fit)
    got = langid.identify(rest, m).join(rest.select("doc_id", "lang", "text"), "doc_id").collect()
    assert sum(r["detected"] == r["lang"] for r in got) >= 0.98 * len(got)
    texts = {}
    for r in fit.where("lang IS NOT NULL").limit(200).collect():
        texts.setdefault(r["lang"], []).append(r["text"])
    sample = got[:25]
    assert sum(brute_language(texts, r["text"]) == r["detected"] for r in sample) >= 0.9 * len(sample)


def test_memory_of_language_filters():
    model = langid.LanguageFilter(("a", "b"), np.ones((1 << langid.SLOTS_LOG2, 1), dtype=np.uint64), np.zeros(2))
    texts = pa.array(["the quick brown fox jumps over the lazy dog " * 60] * 1_200, pa.large_string())
    tracemalloc.start()
    try:
        best, share, _ = langid.decide(model, texts)
        most = tracemalloc.get_traced_memory()[1] / 1e6
    finally:
        tracemalloc.stop()
    assert (best == 0).all() and (share == 1).all()
    assert most < 30, most


def test_language_of_messy_tables(messy, nothing):
    m = langid.fit(messy)
    got = {r["doc_id"]: r["detected"] for r in langid.identify(messy, m).where("doc_id IS NOT NULL").collect()}
    assert got[3] == got[4] == got[5] == got[7] == "und" and got[6] == "en"
    kept = langid.keep_identified(messy, m)
    assert kept.columns == messy.columns and {r["doc_id"] for r in kept.collect()} >= {1, 2, 6}
    assert not {r["doc_id"] for r in kept.collect()} & {3, 4, 5, 7}
    empty = langid.fit(nothing)
    assert empty.languages == () and langid.identify(messy, empty).where("detected <> 'und'").isEmpty()
    assert langid.keep_identified(nothing, m).count() == 0


# byte-level BPE ----------------------------------------------------------------------------
@pytest.fixture(scope="module")
def merges():
    return bpe.Merges.build(bpe.read_ranks(bpe.default_vocabulary()))


@pytest.fixture(scope="module")
def reference():
    from docrel import _tokenizer_assets as P
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path("byte_bpe_50k.tiktoken"), "rb"))}
    assert P.PATTERN == bpe.PATTERN
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def encoded(e, texts):
    ids, counts = e.encode(pa.array(texts, pa.large_string()))
    ends = np.cumsum(counts)
    return [ids[b - n : b].tolist() for b, n in zip(ends, counts)]


@settings(max_examples=150, deadline=None)
@given(texts=st.lists(st.text(max_size=60), min_size=1, max_size=5))
def test_encoding_equals_reference(merges, reference, texts):
    assert encoded(bpe.Encoder(merges), texts) == [reference.encode_ordinary(t) for t in texts]


@settings(max_examples=150, deadline=None)
@given(texts=st.lists(st.lists(st.sampled_from(["a", "word", " ", "  ", "\n", "\t", "\u00a0", "\u2003", "é", "ß", "—", "'s", "12", "!", "\u3000", "\x1c", "\x85", "ж"]), max_size=14).map("".join), min_size=1, max_size=4))
def test_cutting_into_pieces_changes_no_pre_token(merges, reference, texts):
    import regex

    find = regex.compile(bpe.PATTERN).findall
    distinct, code, number = bpe.pieces(pa.array(texts, pa.large_string()))
    names, at = distinct.to_pylist(), 0
    for t, n in zip(texts, number):
        mine = [names[k] for k in code[at : at + n]]
        assert "".join(mine) == t and [x for p in mine for x in find(p)] == find(t)
        at += n
    assert encoded(bpe.Encoder(merges), texts) == [reference.encode_ordinary(t) for t in texts]
    pre, tokens = bpe.Encoder(merges, tier={}).count(pa.array(texts, pa.large_string()))
    assert pre.tolist() == [len(find(t)) for t in texts] and tokens.tolist() == [len(reference.encode_ordinary(t)) for t in texts]


def test_frequent_pre_tokens_come_from_all_documents(spark, merges):
    docs = spark.range(300).select(F.col("id").alias("doc_id"), F.concat(F.lit("the cat and the dog "), F.when(F.col("id") >= 290, F.lit("zebra zebra zebra")).otherwise(F.lit("the"))).alias("text"))
    for held in (1 << 20, 4):
        blob, ends, lengths = token_counts.frequent_lengths(docs, merges, 6, held)
        names = [blob[a:b].decode() for a, b in zip([0, *ends[:-1]], ends)]
        assert names[0] == " the" and (held == 4 or " zebra" in names) and len(lengths) == len(names) <= 6


def test_long_and_repetitive_pre_tokens(merges, reference):
    r = random.Random(1)
    texts = ["a" * 255, "a" * 257, "".join(r.choice("abcd") for _ in range(5000)), "x" * 3000 + " " * 400 + "end", "thequickbrownfox" * 40, "\n" * 300, "é" * 200]
    assert encoded(bpe.Encoder(merges), texts) == [reference.encode_ordinary(t) for t in texts]


def test_small_cache_gives_equal_results(merges, reference, spark, sf, monkeypatch):
    monkeypatch.setattr(bpe, "CACHE_PIECES", 900)
    texts = [r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").limit(60).collect()]
    e = bpe.Encoder(merges, entries=500)
    got = [ids for k in range(0, 60, 7) for ids in encoded(e, texts[k : k + 7])]
    assert got == [reference.encode_ordinary(t) for t in texts]


def test_table_of_pieces_finds_what_it_holds():
    r = np.random.default_rng(2)
    one, two = (r.integers(0, 2**63, 30_000).astype(np.uint64) for _ in range(2))
    one[1000:2000] = one[:1000]  # first hashes that collide
    kept = bpe._Pieces()
    for a in range(0, 20_000, 3_000):
        b = min(20_000, a + 3_000)
        base = kept.append(np.ones(b - a, dtype=np.int64), np.arange(b - a, dtype=np.int32))
        kept.insert(one[a:b], two[a:b], base)
        assert (kept.find(one[:b], two[:b]) == np.arange(b)).all()
    assert (kept.find(one[20_000:], two[20_000:]) == -1).all() and (kept.find(one[:10], two[10:20]) == -1).all()


def test_memory_of_an_encoding_worker(merges, monkeypatch):
    """Temporaries do not grow with the batch, and when a worker goes idle the caches have been freed and their memory given back."""
    r, held, out = random.Random(4), [], {}
    words = ["".join(r.choices("abcdefghijklmnopqrstuvwxyz", k=r.randint(4, 9))) for _ in range(20_000)]
    batch = pa.record_batch({"doc_id": list(range(2_000)), "text": [" ".join(r.choices(words, k=300)) for _ in range(2_000)]})
    docs = SimpleNamespace(schema={"doc_id": SimpleNamespace(dataType=T.LongType())}, sparkSession=SimpleNamespace(sparkContext=SimpleNamespace(broadcast=lambda m: SimpleNamespace(value=m))))
    docs.select = lambda *_: SimpleNamespace(mapInArrow=lambda work, schema: work)
    monkeypatch.setattr(bpe.Merges, "build", lambda ranks: merges)
    monkeypatch.setattr(bpe, "tidy", lambda: held.append(sum(isinstance(x, bpe.Encoder) for x in gc.get_objects())))
    gc.collect()
    before = sum(isinstance(x, bpe.Encoder) for x in gc.get_objects())
    tracemalloc.start()
    try:
        for b in bpe.encode(docs)(iter([batch])):
            out.update(zip(b.column("doc_id").to_pylist(), b.column("n_tokens").to_pylist()))
            assert all(b.column("restored").to_pylist())
        most = tracemalloc.get_traced_memory()[1] / 1e6
    finally:
        tracemalloc.stop()
    assert len(out) == 2_000 and min(out.values()) >= 300
    assert held[0] == before + 1 and held[-1] == before
    assert most < 40, most


def test_round_trip_of_messy_tables(messy, nothing):
    enc = bpe.encode(messy)
    rows = enc.collect()
    assert len(rows) == messy.count() and all(r["restored"] for r in rows)
    assert sum(r["token_ids"] is None for r in rows) == messy.where("text IS NULL").count()
    back = bpe.decode(enc).groupBy("doc_id", "text").count()
    want = messy.select("doc_id", "text").groupBy("doc_id", "text").count()
    assert back.exceptAll(want).isEmpty() and want.exceptAll(back).isEmpty()
    assert bpe.encode(nothing).count() == 0


def test_ids_outside_the_vocabulary_raise(spark):
    with pytest.raises(Exception, match="outside"):
        bpe.decode(spark.createDataFrame([(1, [50_300])], "doc_id long, token_ids array<int>")).collect()


def test_token_counts(spark, sf, messy, nothing, reference):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    got = {r["doc_id"]: r["n_tokens"] for r in token_counts.count_tokens(d, entries=50).collect()}
    assert got == {r["doc_id"]: len(reference.encode_ordinary(r["text"])) for r in d.collect()}
    m = [(r["doc_id"], r["n_tokens"]) for r in token_counts.count_tokens(messy).collect()]
    want = [(r["doc_id"], len(reference.encode_ordinary(r["text"] or ""))) for r in messy.collect()]
    assert sorted(m, key=str) == sorted(want, key=str)
    assert token_counts.count_tokens(nothing).count() == 0


# quality -------------------------------------------------------------------------------------
def test_text_view_counts():
    v = quality.text_view(pa.array(["Aa bb bb", "", "X!! | 12"], pa.large_string()))
    assert v[0, 0] == pytest.approx(1 / 6) and v[0, 6] == pytest.approx(1 / 3) and v[0, 7] == pytest.approx(2 / 3)
    assert v[1, 10] == 1 and v[1, :9].sum() == 0
    assert v[2, 4] == pytest.approx(1.0) and v[2, 5] == pytest.approx(0.5)


def test_co_training_uses_both_views():
    r = np.random.default_rng(3)
    n = 4000
    y = r.random(n) < 0.5
    t = r.normal(size=(n, 3)) + 2.2 * y[:, None]
    m = r.normal(size=(n, 2)) + 1.8 * y[:, None]
    model = quality.co_train(t[:80], m[:80], y[:80], quality.array_pool(t[80:2000], m[80:2000]))
    both, a, b = model.chance(t[2000:], m[2000:])
    acc = lambda p: ((p >= 0.5) == y[2000:]).mean()
    assert acc(both) > 0.95 and acc(both) >= max(acc(a), acc(b)) - 0.01
    assert quality.co_train(t[:80], m[:80], np.ones(80), quality.array_pool(t[80:], m[80:])) is None


def test_quality_held_out(spark, sf):
    d, labels = (spark.read.parquet(f"{sf.replace('0.001', '0.01')}/{t}.parquet") for t in ("documents", "labels"))
    m = quality.fit(d, labels.where("doc_id % 3 > 0"))
    rows = quality.score(d, m).join(labels.where("doc_id % 3 = 0").withColumnRenamed("quality", "y"), "doc_id").collect()
    assert sum(r["keep"] == (r["y"] == 1) for r in rows) >= 0.95 * len(rows)
    assert sum(r["keep"] for r in rows if r["y"] == 1) >= 0.98 * sum(r["y"] == 1 for r in rows)


def test_quality_of_messy_tables(messy, nothing, spark):
    labels = spark.createDataFrame([(1, 1), (1, 0), (2, 1), (4, 0), (7, 0), (None, 1), (8, None), (6, 1)], "doc_id long, quality int")
    m = quality.fit(messy, labels)
    assert quality.score(messy, m).count() == messy.count()
    assert quality.keep_good(messy, m).columns == messy.columns
    assert quality.fit(messy, labels.limit(0)) is None and quality.fit(nothing, labels) is None
    assert quality.keep_good(messy, None).count() == messy.count()
    assert quality.score(nothing, m).count() == 0


def test_sample_of_a_large_language_is_the_least_in_hashed_order(spark, monkeypatch):
    docs = spark.range(6000).select(F.col("id").alias("doc_id"), F.when(F.col("id") < 5800, "xx").otherwise("yy").alias("lang"))
    docs = docs.withColumn("text", F.concat(F.lit("z"), F.translate(F.format_string("%05d", "doc_id"), "0123456789", "abcdefghij")))
    model = langid.fit(docs, per_language=300)
    assert model.languages == ("xx", "yy")
    order = {k: [r["doc_id"] for r in docs.where(f"lang = '{k}'").orderBy(F.shiftrightunsigned(F.xxhash64(F.lit("lang"), "doc_id"), 1)).limit(300).collect()] for k in ("xx", "yy")}
    word = lambda i: "z" + "".join("abcdefghij"[int(c)] for c in f"{i:05d}")
    for bit, (name, ids) in enumerate(order.items()):
        grams = {}
        for i in ids:
            for g in (f" {word(i)} "[k : k + 4] for k in range(5)):
                grams[g] = grams.get(g, 0) + 1
        total = sum(grams.values())
        often = [g for g, n in grams.items() if n >= 2 and n >= total * langid.LEAST_FREQUENCY]
        codes = np.array([sum(ord(c) << 8 * k for k, c in enumerate(g)) for g in often], dtype=np.uint32)
        assert ((model.masks(codes)[:, 0] >> np.uint64(bit)) & np.uint64(1)).all() and len(often) > 20
        rare = np.array([sum(ord(c) << 8 * k for k, c in enumerate(g)) for g, n in grams.items() if n == 1], dtype=np.uint32)
        assert ((model.masks(rare)[:, 0] >> np.uint64(bit)) & np.uint64(1)).mean() < 0.05


def test_more_than_64_languages(spark):
    r = random.Random(9)
    rows = []
    for k in range(70):
        words = ["".join(r.choice("abcdefghijklmnopqrstuvwxyz") for _ in range(6)) for _ in range(12)]
        rows += [(len(rows) + i, " ".join(r.choices(words, k=40)), f"l{k:02}") for i in range(3)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    model = langid.fit(docs)
    assert len(model.languages) == 70
    got = {x["doc_id"]: x["detected"] for x in langid.identify(docs, model).collect()}
    assert got == {i: lang for i, _, lang in rows}
    assert langid.keep_identified(docs, model, wanted=("l69",)).count() == 3


def test_pool_is_every_document_outside_the_sample(spark):
    docs = spark.range(60).select(F.col("id").alias("doc_id"), F.concat(F.lit("some text "), F.col("id") % 55).alias("text"), F.lit("en").alias("lang"), F.lit("a").alias("source"), F.lit(12).cast("long").alias("n_chars"))
    docs = docs.unionByName(docs.where("doc_id > 50")).unionByName(docs.limit(1).withColumn("doc_id", F.lit(None).cast("long")))
    features = quality.featurise(docs, quality.Slots({}, {})).cache()
    sure = lambda width: quality.Logistic(np.zeros(width), np.ones(width), np.append(np.zeros(width), 9.0))
    one = [(sure(quality.TEXT_FEATURES + quality.BUCKETS), sure(1)), (sure(6), sure(1))]
    (keys, (text, meta, kinds)), (again, _) = quality.table_pool(features, quality.Slots({}, {}), np.arange(40))(one, 1000, 0.9)
    assert len(keys) == len(set(keys)) == 21 and sorted(keys) == sorted(again) and set(kinds) == {1.0} and text.shape == (21, quality.TEXT_FEATURES + quality.BUCKETS) and len(meta) == 21


def plain_logistic(x, y, ridge):
    """Ridge logistic regression by plain Newton steps, without the library."""
    x = np.asarray(x, dtype=float)
    mean, sd = x.mean(0), x.std(0)
    sd[sd < 1e-9] = 1
    z = np.c_[(x - mean) / sd, np.ones(len(x))]
    w, pen = np.zeros(z.shape[1]), np.append(np.ones(x.shape[1]) * ridge, 1e-6)
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        step = np.linalg.solve(z.T @ np.diag(p * (1 - p)) @ z + np.diag(pen + 1e-9), z.T @ (y - p) - pen * w)
        w += step
        if np.abs(step).max() < 1e-6:
            break
    return lambda v: np.clip(np.c_[(np.asarray(v, dtype=float) - mean) / sd, np.ones(len(v))] @ w, -30, 30)


def plain_features(text):
    raw, low = text.encode(), text.lower()
    words = re.findall(r"[a-z0-9_\x80-\U0010ffff]+", low)
    upper = sum(65 <= c <= 90 for c in raw)
    letters = upper + sum(97 <= c <= 122 or c >= 128 for c in raw)
    marks = sum(chr(c) in ".,;:'\"-?()" for c in raw)
    other = sum(c < 128 and not chr(c).isalnum() and not chr(c).isspace() and chr(c) not in ".,;:'\"-?()" for c in raw)
    n, w = max(1, len(raw)), max(1, len(words))
    shape = [upper / max(1, letters), sum(48 <= c <= 57 for c in raw) / n, marks / w, min(2, other / w), min(2, raw.count(b"!") / w), min(2, raw.count(b"|") / w), sum(a == b for a, b in zip(words, words[1:])) / w, len(set(words)) / w, min(20, letters / w), raw.count(b"\n") / w, float(not words)]
    from docrel.llm.minhash import word_hashes

    counts = np.zeros(quality.BUCKETS)
    for x in words:
        counts[int(word_hashes(np.frombuffer(x.encode(), dtype=np.uint8), np.array([0, len(x.encode())]))[0][0]) % quality.BUCKETS] += 1
    return np.float32(shape).tolist() + (np.rint(np.sqrt(counts / w) * 255) / 255).tolist()


def plain_co_training(docs, labels, rounds):
    """(chances of all documents) by rounds over Python lists: every document outside the labelled ones is in the pool."""
    docs = sorted(docs, key=lambda r: r["h"])
    known = [r for r in docs if labels.get(r["doc_id"]) is not None]
    y = np.array([labels[r["doc_id"]] for r in known], dtype=float)
    count = lambda c: {v for v in {r[c] for r in known} if v is not None and sum(r[c] == v for r in known) >= quality.MIN_LABELLED}
    slots = {c: sorted(count(c)) for c in ("source", "lang")}
    hot = lambda v, names: [float(v is None), float(v is not None and v not in names), *(float(v == n) for n in names)]
    size = lambda n: math.log1p(np.float32(max(0, n or 0)))
    meta = lambda r: [*hot(r["source"], slots["source"]), *hot(r["lang"], slots["lang"]), size(r["n_chars"]), size(r["n_chars"]) ** 2 / 10]
    views = {r["h"]: (plain_features(r["text"] or ""), meta(r)) for r in docs}
    pool = [r["h"] for r in docs if labels.get(r["doc_id"]) is None]
    ridge = (np.array([1.0] * quality.TEXT_FEATURES + [quality.CONTENT_RIDGE] * quality.BUCKETS), 1.0)
    train, check = [i for i in range(len(y)) if i % 4 < 3], [i for i in range(len(y)) if i % 4 == 3]
    extra, room = [{}, {}], max(20, len(y) // (8 * rounds))
    for k in range(rounds + 1):
        models = []
        for v in (0, 1):
            m = plain_logistic([views[known[i]["h"]][v] for i in train] + [views[h][v] for h in extra[v]], np.array([*y[train], *extra[v].values()]), ridge[v])
            p = plain_logistic(m([views[known[i]["h"]][v] for i in check])[:, None], y[check], 1.0)
            models.append(lambda rows, v=v, m=m, p=p: p(m([views[h][v] for h in rows])[:, None]))
        if k == rounds:
            break
        for v in (0, 1):
            z = dict(zip(pool, models[v](pool)))
            for kind, sign in ((1.0, 1), (0.0, -1)):
                sure = sorted((h for h in pool if 1 / (1 + math.exp(-sign * z[h])) >= quality.CONFIDENT), key=lambda h: (-sign * z[h], h))[:room]
                extra[1 - v].update(dict.fromkeys(sure, kind))
    both = plain_logistic(np.c_[models[0]([known[i]["h"] for i in check]), models[1]([known[i]["h"] for i in check])], y[check], 1.0)
    every = [r["h"] for r in docs]
    return {r["doc_id"]: float(1 / (1 + np.exp(-x))) for r, x in zip(docs, both(np.c_[models[0](every), models[1](every)]))}


def test_scores_equal_plain_co_training(spark, sf):
    d, labels = (spark.read.parquet(f"{sf.replace('0.001', '0.01')}/{t}.parquet") for t in ("documents", "labels"))
    d = d.where("n_chars < 1500")
    rows = [r.asDict() for r in d.select("doc_id", "text", "lang", "source", "n_chars", F.xxhash64("doc_id", "text", "lang", "source", "n_chars").alias("h")).collect()]
    known = {r["doc_id"]: r["quality"] for r in labels.collect()}
    want = plain_co_training(rows, known, quality.ROUNDS)
    got = {r["doc_id"]: r["quality"] for r in quality.train_and_score(d, labels).collect()}
    assert got.keys() == want.keys() and max(abs(got[k] - want[k]) for k in want) < 1e-3
    assert sum(v < 0.5 for v in want.values()) > 20
