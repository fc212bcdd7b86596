import random
from statistics import NormalDist

import numpy as np
import pytest
from pyspark.sql import functions as F

from docrel.llm import ann, audio, minhash, mixing, urls
from docrel.llm.common import connected_components


def components(pairs):
    up = {}

    def find(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    return {x: find(x) for x in up}


def test_connected_components(spark):
    r = random.Random(5)
    edges = [(r.randrange(400), r.randrange(400)) for _ in range(260)] + [(i, i + 1) for i in range(1000, 1100)] + [(2000, i) for i in range(2001, 2300)] + [(None, 1), (7, 7)]
    got = {x["node"]: x["component"] for x in connected_components(spark.createDataFrame(edges, "u long, v long")).collect()}
    want = components([e for e in edges if None not in e and e[0] != e[1]])
    assert got == want
    assert connected_components(spark.createDataFrame([], "u long, v long")).count() == 0


# min-max hashing ---------------------------------------------------------------------------
def shingles(text):
    import re

    w = re.findall(r"[a-z0-9_\x80-\U0010ffff]+", text.lower())
    return {tuple(w[i : i + 3]) for i in range(max(1, len(w) - 2))} if w else set()


def jaccard(a, b):
    return len(a & b) / len(a | b) if a | b else 0.0


def planted(seed=1):
    r = random.Random(seed)
    word = lambda: "".join(r.choice("abcdefghijklmnop") for _ in range(r.randint(3, 8)))
    docs, truth = [], []
    for i in range(80):
        base = [word() for _ in range(r.randint(30, 300))]
        docs.append((len(docs), " ".join(base)))
        for _ in range(r.choice([0, 0, 1, 2])):
            copy = [word() if r.random() < 0.06 else w for w in base]
            truth.append((i, len(docs)))
            docs.append((len(docs), " ".join(copy)))
    return docs


def test_signature_estimates_jaccard_with_less_variance():
    docs = planted()
    import pyarrow as pa

    rows, m = minhash.signatures(pa.array([t for _, t in docs], pa.large_string()), 96)
    assert list(rows) == list(range(len(docs)))
    sets = [shingles(t) for _, t in docs]
    err, err_min = [], []
    for i in range(len(docs) - 1):
        j = jaccard(sets[i], sets[i + 1])
        if 0.2 < j < 1:
            err.append(np.mean(m[i] == m[i + 1]) - j)
            err_min.append(np.mean(m[i, :96] == m[i + 1, :96]) - j)
    assert abs(np.mean(err)) < 0.03 and np.std(err) < 0.07 and np.std(err) <= np.std(err_min) * 1.05


def test_near_duplicates_equal_brute_force(spark):
    docs = planted(2)
    sets = {i: shingles(t) for i, t in docs}
    pairs = [(a, b) for a in sets for b in sets if a < b and jaccard(sets[a], sets[b]) >= 0.55]
    far = [(a, b) for a in sets for b in sets if a < b and jaccard(sets[a], sets[b]) < 0.35]
    got = minhash.near_duplicates(spark.createDataFrame(docs, "doc_id long, text string")).collect()
    comp = components([(r["doc_id"], r["duplicate_of"]) for r in got])
    same = lambda a, b: comp.get(a, a) == comp.get(b, b)
    assert len(pairs) > 20 and sum(same(a, b) for a, b in pairs) >= 0.95 * len(pairs)
    truth = components(pairs)
    assert not [p for p in far if same(*p) and truth.get(p[0], p[0]) != truth.get(p[1], p[1])]


def test_bucket_edges_connect_what_pairs_connect():
    r = np.random.default_rng(0)
    base = r.integers(0, 256, (6, 192), dtype=np.uint8)
    sig = np.vstack([np.where(r.random(192) < 0.12, r.integers(0, 256, 192, dtype=np.uint8), base[k % 6]) for k in range(60)])
    ids = np.arange(60)
    need = 192 * (1 / 256 + 0.5 * 255 / 256)
    brute = components([(a, b) for a in range(60) for b in range(a + 1, 60) if (sig[a] == sig[b]).sum() >= np.ceil(need - 1e-9)])
    edges = minhash.bucket_edges(ids, sig, 0.5)
    assert components(edges) == brute and len(edges) == 60 - len(set(brute.values()))


def test_dedup_of_messy_tables(messy, nothing):
    got = minhash.drop_near_duplicates(messy)
    ids = [r["doc_id"] for r in got.collect()]
    assert got.columns == messy.columns and ids.count(1) == 1 and 2 not in ids
    assert {3, 4, 5, 6, 7, 8, 9, 10} <= set(ids)
    assert ids.count(None) == 1  # the null id with the near-copy goes, the one without text stays
    pairs = {tuple(r) for r in minhash.near_duplicates(messy).collect()}
    assert pairs == {(1, 1), (2, 1), (None, 1)}
    assert minhash.drop_near_duplicates(nothing).count() == 0 and minhash.near_duplicates(nothing).count() == 0


def test_blocks_of_a_bucket_give_the_same_groups(spark):
    docs = spark.createDataFrame(planted(4), "doc_id long, text string").unionByName(spark.range(1000, 1400).select(F.col("id").alias("doc_id"), F.concat(F.lit("one passage that very many documents share word for word and number "), F.col("id")).alias("text")))
    parts = lambda d: components([(r["doc_id"], r["keep_id"]) for r in d.collect()])
    whole = parts(minhash.grouped(docs))
    assert parts(minhash.grouped(docs, block=7)) == whole and sum(v == 1000 for v in whole.values()) == 400


def test_dedup_of_clashing_and_dotted_names(spark):
    rows = [(1, "a b c d e", "x", 1), (1, "a b c d e", "x", 1), (2, "a b c d e", "y", 2), (3, "other words stand here now", None, None)]
    d = spark.createDataFrame(rows, "doc_id long, text string, `__d` string, `a.b` int").withColumns({c: F.lit(5) for c in ("__t", "th", "d", "t", "d2", "t2", "row", "keep_id", "stays", "sh", "bucket", "cell")})
    got = minhash.drop_near_duplicates(d)
    assert got.columns == d.columns and sorted(tuple(r)[:4] for r in got.collect()) == [(1, "a b c d e", "x", 1), (3, "other words stand here now", None, None)]


def test_thousands_of_copies_make_one_group(spark):
    docs = spark.range(3000).select(F.col("id").alias("doc_id"), F.concat(F.lit("some passage that is copied very often with a changing tail of words here " * 3), F.col("id") % 50).alias("text"))
    assert minhash.drop_near_duplicates(docs).count() == 1


# embeddings --------------------------------------------------------------------------------
def vectors(spark, rows):
    return spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")


def test_recall_at_the_threshold(spark):
    r = np.random.default_rng(4)
    n, d = 1500, 64
    x = r.normal(size=(n, d))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    out = list(x)
    for i in range(500):
        v = r.normal(size=d)
        v -= v @ x[i] * x[i]
        v /= np.linalg.norm(v)
        out.append(0.952 * x[i] + np.sqrt(1 - 0.952**2) * v)
    out = np.array(out, dtype=np.float32)
    got = {a["vec_id"]: a["group_id"] for a in ann.duplicate_groups(vectors(spark, [(i, v.tolist(), 0) for i, v in enumerate(out)])).collect()}
    s = (out / np.linalg.norm(out, axis=1, keepdims=True)) @ (out / np.linalg.norm(out, axis=1, keepdims=True)).T
    pairs = [(i, j) for i, j in zip(*np.nonzero(np.triu(s >= 0.95, 1)))]
    assert len(pairs) >= 500
    assert sum(got[i] == got[j] for i, j in pairs) >= 0.97 * len(pairs)
    truth = components(pairs)
    assert all(truth.get(i) == truth.get(g) for i, g in got.items() if i != g)


def test_recall_on_low_rank_vectors(spark):
    n = 4000
    r = np.random.default_rng(6)
    basis = np.linalg.qr(r.normal(size=(256, 8)))[0].T
    x, v = r.normal(size=(2, n, 8))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    v -= (v * x).sum(axis=1, keepdims=True) * x
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    out = (np.vstack([x, 0.952 * x + np.sqrt(1 - 0.952**2) * v]) @ basis).astype(np.float32)
    units = spark.createDataFrame([(i, y.tolist()) for i, y in enumerate(out)], "unit long, embedding array<float>").repartition(4).cache()
    books = ann.fit_codebooks(units, 8)
    limit = ann.stop(units, books, 0.95, 0.99)
    (c1, m1), (c2, m2) = ann.border_distances(out[:, :128], books[0]), ann.border_distances(out[:, 128:], books[1])
    home = c1 * len(books[1]) + c2
    low, high = (np.where(home[:n] < home[n:], *p) for p in ((np.arange(n), np.arange(n, 2 * n)), (np.arange(n, 2 * n), np.arange(n))))
    assert (m1[low, c1[high]] + m2[low, c2[high]] <= limit).mean() >= 0.985
    old = NormalDist().inv_cdf(1 - 0.01 / 16) ** 2 * 0.1 / 256
    assert (m1[low, c1[high]] + m2[low, c2[high]] <= old).mean() < 0.9


def test_no_link_is_lost_that_a_sample_does_not_show(spark):
    """Near-duplicates shifted within few directions beside isotropic vectors that have none: with a stop from 1 024 vectors one of 852 links was lost."""
    r = np.random.default_rng(15)
    basis = np.linalg.qr(r.normal(size=(64, 8)))[0].T
    x, v = r.normal(size=(2, 800, 8))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    v -= (v * x).sum(axis=1, keepdims=True) * x
    v /= np.linalg.norm(v, axis=1, keepdims=True)
    out = np.vstack([r.normal(size=(3000, 64)), np.vstack([x, 0.952 * x + np.sqrt(1 - 0.952**2) * v]) @ basis]).astype(np.float32)
    got = {a["vec_id"]: a["group_id"] for a in ann.duplicate_groups(vectors(spark, [(i, y.tolist(), 0) for i, y in enumerate(out)])).collect()}
    unit = out / np.linalg.norm(out, axis=1, keepdims=True)
    truth = components([(int(i), int(j)) for i, j in zip(*np.nonzero(np.triu(unit @ unit.T >= 0.95, 1)))])
    assert len(truth) >= 1600 and got == {i: truth.get(i, i) for i in range(len(out))}
    units = spark.createDataFrame([(i, y.tolist()) for i, y in enumerate(out)], "unit long, embedding array<float>").cache()
    assert ann.stop(units, ann.fit_codebooks(units, 9, 0), 0.95, ann.TARGET_RECALL) >= 0.1


def test_cells_return_forests(spark):
    r = np.random.default_rng(16)
    base = r.normal(size=(5, 8))
    x = np.vstack([base[k % 5] + 0.1 * r.normal(size=8) for k in range(400)]).astype(np.float32)
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    ids, near = np.arange(400) * 3, x @ x.T >= 0.95
    for side in (np.zeros(400, dtype=np.int8), np.arange(400) % 2, 2 + np.arange(400) % 2):
        met = {0: ((0, 0),), 1: ((0, 0), (0, 1), (1, 0)), 3: ((2, 3), (3, 2))}[int(side.max())]
        want = components([(3 * int(i), 3 * int(j)) for i, j in zip(*np.nonzero(near)) if i != j and (side[i], side[j]) in met])
        u, v = ann.cell_edges(ids, side, x, 0.95)
        assert len(u) < 400 and components(list(zip(u.tolist(), v.tolist()))) == want


def test_traversal_equals_sorting_all_cells():
    r = np.random.default_rng(1)
    a, b = r.random((7, 9)), r.random((7, 11))
    q, i, j = ann.traverse(a, b, 0.6)
    for k in range(7):
        sums = a[k][:, None] + b[k][None, :]
        want = np.sort(sums[sums <= 0.6])
        mine = sums[i[q == k], j[q == k]]
        assert np.allclose(mine, want) and len(set(zip(i[q == k], j[q == k]))) == len(want)


def test_embeddings_of_messy_tables(spark):
    v = [0.1 * k for k in range(1, 65)]
    rows = [(1, v, 0), (1, v, 0), (2, [2 * x for x in v], 0), (3, None, 0), (4, [], 0), (5, [0.0] * 64, 0), (6, [1.0, 2.0], 0), (7, [float("nan")] * 64, 0), (None, v, 0), (8, [-x for x in v], None)]
    got = sorted(map(tuple, ann.duplicate_groups(vectors(spark, rows)).collect()), key=str)
    assert [g for g in got if g[0] in (1, 2)] == [(1, 1, True), (1, 1, True), (2, 1, False)]
    assert all(g[1] == g[0] and g[2] for g in got if g[0] in (3, 4, 5, 6, 7, 8)) and (None, 1, False) in got
    assert ann.duplicate_groups(vectors(spark, [])).count() == 0
    clash = vectors(spark, rows).selectExpr("*", "'x' AS unit", "1 AS home", "'y' AS cell", "0 AS node", "2 AS component", "3 AS g", "4 AS d", "5 AS n")
    assert sorted(map(tuple, ann.duplicate_groups(clash).collect()), key=str) == got


def test_blocks_of_a_cell_give_the_same_groups(spark):
    r = np.random.default_rng(12)
    base = r.normal(size=(6, 16))
    x = np.vstack([base[k % 6] + 0.05 * r.normal(size=16) for k in range(300)] + [r.normal(size=(100, 16))])
    v = vectors(spark, [(i, y.astype(np.float32).tolist(), 0) for i, y in enumerate(x)])
    whole, cut = ({a["vec_id"]: a["group_id"] for a in ann.duplicate_groups(v, hot=h).collect()} for h in (10_000, 7))
    assert whole == cut and len(set(whole.values())) < 150
    cell, home, ids = np.array([5, 5, 9, 5]), np.array([True, True, True, False]), np.array([1, 2, 3, 4])
    row, part = ann.in_blocks(cell, home, ids, (np.array([5]), np.array([3])))
    assert row.tolist() == [0, 0, 0, 1, 1, 1, 2, 3, 3, 3] and part[6] == 9 and len(set(part[:3]) & set(part[3:6])) >= 1 and len(set(part[7:])) == 3


def test_codebooks_are_means_of_their_vectors(spark):
    r = np.random.default_rng(8)
    x = r.normal(size=(600, 6)).astype(np.float32)
    units = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "unit long, embedding array<float>").repartition(5).cache()
    start, once = ann.fit_codebooks(units, 7, 0), ann.fit_codebooks(units, 7, 1)
    x = x / np.linalg.norm(x, axis=1, keepdims=True)
    for h in (0, 1):
        part = x[:, 3 * h : 3 * h + 3]
        near = ((part[:, None] - start[h][None]) ** 2).sum(axis=2).argmin(axis=1)
        want = np.unique(np.array([part[near == k].mean(axis=0) for k in range(7)]), axis=0)
        assert np.allclose(once[h], want, atol=1e-4)


# urls --------------------------------------------------------------------------------------
@pytest.mark.parametrize(
    "url, want",
    [
        ("HTTP://WWW.Example.com:80/A/b/?utm_source=x&q=1#top", "example.com/A/b/?q=1"), ("https://m.example.com/", "example.com"), ("example.com/x?ref=1", "example.com/x"), ("  ", None), (None, None), ("https://a.b/c?x=1&ref=2&y=3", "a.b/c?x=1&y=3"),
    ],
)
def test_normal_form(spark, url, want):
    assert spark.createDataFrame([(url,)], "u string").select(urls.normal(F.col("u"))).first()[0] == want


def test_blocks_follow_aliases_and_allow_wins(spark):
    link = lambda u: f'<html><link rel="canonical" href="{u}"></html>'
    pages = spark.createDataFrame(
        [
            (1, "http://a.com/x", link("https://spam-farm.example.org/en/1")),
            (2, "http://b.com/x", link("http://a.com/x")),
            (3, "http://c.com/x", "<p>"),
            (4, "https://spam-farm.example.org/en/about", "<p>"),
            (5, "http://d.com/y", link("/z")),
            (6, "http://d.com/z", '<meta http-equiv="refresh" content="0;url=http://d.com/y">'),
            (7, None, None),
            (7, None, None),
            (8, "http://e.com/", None),
            (9, "http://sub.spam-farm.example.org/", link("")),
        ],
        "page_id long, url string, html string",
    ).withColumn("node", F.lit("clash"))
    red = spark.createDataFrame([("http://c.com/x", "http://b.com/x"), (None, "x")], "from_url string, to_url string")
    got = {r["page_id"]: (r["decision"], r["reason"]) for r in urls.decide(pages, red).collect()}
    assert got[1] == got[2] == got[3] == ("block", "alias of a blocked url")
    assert got[4] == ("allow", "allow rule") and got[7] == ("allow", "no url") and got[9] == ("block", "block rule")
    assert got[5] == got[6] == got[8] == ("allow", "no rule")
    classes = {r["page_id"]: r["url_class"] for r in urls.decide(pages, red).collect()}
    assert classes[1] == classes[2] == classes[3] == "a.com/x" and classes[5] == classes[6]
    assert urls.decide(pages.limit(0)).count() == 0
    assert {r["page_id"] for r in urls.keep_allowed(pages, redirects=red).collect()} == {4, 5, 6, 7, 8}
    bare = pages.withColumn("html", F.lit(None).cast("string"))
    assert {r["reason"] for r in urls.decide(bare).collect()} == {"allow rule", "block rule", "no rule", "no url"}
    rules = spark.createDataFrame([("block", "host", "COM "), ("block", "host", "com"), ("allow", "url", "http://www.c.com/x/"), (None, "host", "e.com"), ("block", None, "e.com"), ("block", "host", None), ("allow", "host", "b.com")], urls.RULES)
    got = {r["page_id"]: r["reason"] for r in urls.decide(pages, red, rules).collect()}
    assert got[1] == got[5] == got[8] == "block rule" and got[2] == got[3] == "allow rule" and got[9] == "no rule"
    assert {r["reason"] for r in urls.decide(pages, red, rules.limit(0)).collect()} == {"no rule", "no url"}


def test_random_links_equal_brute_force(spark):
    r = random.Random(11)
    sites = [f"{a}{k}.example.{e}" for a in ("a", "b", "c") for k in range(9) for e in ("com", "org")] + ["spam-farm.example.com", "x.casino-win.example.org", "malware.example.com"]
    node = lambda: f"{r.choice(sites)}/{r.choice('pqrs')}"
    dress = lambda n: r.choice(["http://", "https://www.", "HTTP://m."]) + n + r.choice(["", "/", "#top", "?utm_source=x", "?ref=1&fbclid=2"])
    pages, edges = [], []
    for i in range(160):
        mine, html = node(), ""
        for _ in range(r.choice([0, 0, 0, 1, 2])):
            to = node()
            edges.append((mine, to))
            html += r.choice(['<link rel="canonical" href="{}">', "<link href='{}' rel='canonical'/>", '<meta http-equiv="refresh" content="3; url={}">']).format(dress(to).replace("&", "&amp;"))
        pages.append((i, dress(mine), html or None, mine))
    near = components([e for e in edges if e[0] != e[1]])
    blocked = lambda n: any((h := n.split("/")[0]) == b or h.endswith("." + b) for b in urls.BLOCKED_HOSTS)
    bad = {c for n, c in near.items() if blocked(n)}
    want = {i: (near.get(n, n), "block rule" if blocked(n) else "alias of a blocked url" if near.get(n) in bad else "no rule") for i, _, _, n in pages}
    got = {x["page_id"]: (x["url_class"], x["reason"]) for x in urls.decide(spark.createDataFrame([p[:3] for p in pages], "page_id long, url string, html string")).collect()}
    assert got == want and {"block rule", "alias of a blocked url", "no rule"} == {w[1] for w in want.values()}


def test_every_link_of_a_page_is_an_edge(spark):
    bad = "https://spam-farm.example.org/en/1"
    pages = [
        ("http://a.com/x", f'<link rel="canonical" href="http://a.com/x"><meta http-equiv="refresh" content="0; url={bad}">'),
        ("http://b.com/x", f'<link rel="canonical" href="/y"/>\n<LINK href=\'{bad}\' rel=\'canonical\'>'),
        ("http://c.com/x", f"<meta content=\"0; URL='{bad}'\" http-equiv=refresh>"),
        ("http://d.com/p/q?z=1", '<link rel=canonical href=other.html>'),
        ("http://d.com/p/other.html", '<link rel="canonical" href="../r/">'),
        ("http://d.com/r", f'<meta http-equiv="refresh" content="9"><meta http-equiv="refresh" content="5;url={bad}?url=http://z.com/">'),
        ("http://spam-farm.example.org/en/1?url=http://z.com/", None),
        ("http://e.com/", f'<link rel="stylesheet" href="{bad}"><a rel="canonical" href="{bad}"><link rel="canonical" href="mailto:x@spam-farm.example.org"><link rel="canonical" href="http://[x"><meta name="refresh" content="url={bad}">'),
        (None, f'<link rel="canonical" href="{bad}">'),
    ]
    got = urls.decide(spark.createDataFrame([(k, *p) for k, p in enumerate(pages)], "page_id long, url string, html string")).collect()
    reasons = [r["reason"] for r in sorted(got)]
    assert reasons == ["alias of a blocked url"] * 6 + ["block rule", "no rule", "no url"]


# mixing ------------------------------------------------------------------------------------
def test_quotas():
    assert mixing.quotas({"a": 100, "b": 10}, {"a": 1, "b": 1}) == {"a": 10, "b": 10}
    assert mixing.quotas({"a": 100, "b": 10}, {"a": 2, "b": 1}, 10) == {"a": 7, "b": 3}
    assert mixing.quotas({"a": 5}, {"z": 1}) == {"a": 0} and mixing.quotas({}, {"z": 1}) == {}


def test_quotas_do_not_hang_on_the_smallest_source():
    n = {"hot": 1_000_000, "stray": 1}
    assert mixing.quotas(n, mixing.smoothed(n)) == n
    n = {str(k): 500_000 for k in range(20)} | {"stray": 1}
    assert mixing.quotas(n, mixing.smoothed(n)) == n
    assert mixing.quotas({"a": 100, "b": 10, "c": 50}, {"a": 1, "b": 1, "c": 1}, 100) == {"a": 45, "b": 10, "c": 45}
    assert mixing.quotas({"a": 100, "b": 10}, {"a": 1, "b": 1}, 1000) == {"a": 100, "b": 10}
    n = {"a": 10_000, "b": 100, "c": 1}
    q = mixing.smoothed(n, total=1000)
    assert sum(q.values()) == 1000 and q["c"] <= 1 and q["b"] > 1000 * 100 / 10_101
    r = random.Random(3)
    for _ in range(300):
        n = {str(k): r.choice([0, 1, r.randrange(1000)]) for k in range(r.randrange(1, 9))}
        w, total = {s: r.choice([0.0, r.random()]) for s in n}, r.randrange(3000)
        q = mixing.quotas(n, w, total)
        assert sum(q.values()) == min(total, sum(n[s] for s in n if w[s])) and all(0 <= q[s] <= n[s] for s in n)


def test_mix_keeps_a_hot_source_beside_one_row(spark):
    d = spark.range(20_000).select(F.col("id").alias("doc_id"), F.concat(F.lit("t"), "id").alias("text"), F.when(F.col("id") != 7, "hot").alias("source"))
    rows = mixing.mix(d, shard_column="s").collect()
    assert sorted(r["doc_id"] for r in rows) == list(range(20_000)) and len({r["s"] for r in rows}) == 5
    part = mixing.mix(d, total=500).collect()
    assert len({r["doc_id"] for r in part}) == len(part) == 500


def test_split_tree_is_exact_and_hypergeometric():
    b = np.array([40, 7, 0, 3])
    t = mixing.split_tree(b, 5, 1)
    assert (t.sum(axis=0) == b).all() and (t.sum(axis=1) == 10).all()
    first = np.array([mixing.split_tree(b, 2, s)[0] for s in range(3000)])
    mean, var = 25 * b / 50, 25 * b / 50 * (1 - b / 50) * 25 / 49
    assert np.allclose(first.mean(axis=0), mean, atol=0.1) and np.allclose(first.var(axis=0), var, rtol=0.15, atol=0.05)


def test_mix_is_exact_disjoint_and_shuffled(spark):
    d = spark.range(5000).select(F.col("id").alias("doc_id"), F.concat(F.lit("t"), "id").alias("text"), F.when(F.col("id") % 10 < 7, "hot").when(F.col("id") % 10 < 9, "mid").otherwise("low").alias("source"))
    rows = mixing.mix(d, {"hot": 2, "mid": 1, "low": 1}, shards=6, block=16, shard_column="s").collect()
    by = {}
    for r in rows:
        by[r["source"]] = by.get(r["source"], 0) + 1
    assert by == {"hot": 1000, "mid": 500, "low": 500} and len({r["doc_id"] for r in rows}) == 2000
    sizes = [sum(r["s"] == k for r in rows) for k in range(6)]
    assert max(sizes) - min(sizes) <= 2 * 16 + 16
    ids = [r["doc_id"] for r in rows if r["s"] == 0]
    assert ids != sorted(ids)
    again = mixing.mix(d.repartition(7), {"hot": 2, "mid": 1, "low": 1}, shards=6, block=16, shard_column="s").collect()
    assert {(r["doc_id"], r["s"]) for r in rows} == {(r["doc_id"], r["s"]) for r in again}


def test_mix_ranks_equal_brute_force(spark, monkeypatch):
    monkeypatch.setattr(mixing, "ROWS_PER_BUCKET", 50)
    d = spark.range(1000).select(F.col("id").alias("doc_id"), F.lit("t").alias("text"), (F.col("id") % 2).cast("string").alias("source"))
    rows = mixing.mix(d, {"0": 1, "1": 1}, total=300, shards=4, block=8, shard_column="s").collect()
    keyed = d.select("doc_id", "source", F.xxhash64("doc_id", "text", F.lit(7)).alias("h")).collect()
    cuts = (mixing.split_tree(np.array([19, 19]), 4, 7).cumsum(axis=0) * 8).clip(max=150)
    want = {}
    for i, s in enumerate("01"):
        order = sorted((r["h"] % 2**64, r["doc_id"]) for r in keyed if r["source"] == s)
        for rank, (_, doc) in enumerate(order[:150]):
            want[doc] = int(np.searchsorted(cuts[:, i], rank, side="right"))
    assert {r["doc_id"]: r["s"] for r in rows} == want


def test_mix_of_messy_tables(messy, nothing):
    got = mixing.mix(messy, lambda n: {s: float(c) for s, c in n.items()})
    assert got.columns == messy.columns and got.count() == messy.count()
    assert mixing.mix(nothing).count() == 0 and mixing.mix(nothing, shard_column="s").columns[-1] == "s"
    assert mixing.mix(messy, {"nowhere": 1.0}).count() == 0
    with pytest.raises(ValueError):
        mixing.mix(messy, shard_column="SHARD")


def test_repeats_meet_the_weights_and_keep_every_row(spark, monkeypatch):
    assert mixing.repeated({"a": 100, "b": 10}, {"a": 1, "b": 1}) == {"a": 100, "b": 100}
    assert mixing.repeated({"a": 100, "b": 10, "c": 5}, {"a": 4, "b": 1}) == {"a": 100, "b": 25, "c": 0} and mixing.repeated({}, {}) == {}
    monkeypatch.setattr(mixing, "ROWS_PER_BUCKET", 300)
    n = {"hot": 6000, "mid": 900, "low": 40, None: 1}
    d = spark.createDataFrame([(k, f"t{k}", s) for k, s in enumerate(s for s, c in n.items() for _ in range(c))], "doc_id long, text string, source string")
    rows = mixing.mix(d, mixing.powered, shards=5, block=8, shard_column="s", repeat=True, pass_column="p").collect()
    assert len({(r["doc_id"], r["p"]) for r in rows}) == len(rows)
    for s, c in n.items():
        times = {}
        for r in rows:
            if r["source"] == s:
                times[r["doc_id"]] = times.get(r["doc_id"], 0) + 1
        share = 6000**0.3 * c**0.7
        assert len(times) == c and abs(sum(times.values()) - share) <= 0.51 and set(times.values()) <= {int(share + 0.5) // c, int(share + 0.5) // c + 1}
    mid = [sum(r["source"] == "mid" and r["s"] == k for r in rows) for k in range(5)]
    assert all(0.6 < m / (sum(mid) / 5) < 1.4 for m in mid)
    again = mixing.mix(d.repartition(7), mixing.powered, shards=5, block=8, shard_column="s", repeat=True, pass_column="p").collect()
    assert set(map(tuple, again)) == set(map(tuple, rows))
    with pytest.raises(ValueError):
        mixing.mix(d, total=5, repeat=True)


def test_repeats_of_messy_tables(messy, nothing):
    got = mixing.mix(messy, mixing.powered, repeat=True, pass_column="pass")
    assert got.columns == [*messy.columns, "pass"] and got.where("pass = 0").drop("pass").exceptAll(messy).isEmpty() and messy.exceptAll(got.drop("pass")).isEmpty()
    assert mixing.mix(nothing, mixing.powered, repeat=True, pass_column="pass").columns[-1] == "pass"


def test_registered_mix_acts_on_unequal_sources(spark, tmp_path):
    from docrel.llm.queries import QUERIES

    spark.range(2100).selectExpr("id AS doc_id", "concat('t', id) AS text", "if(id < 2000, 'hot', 'low') AS source").write.parquet(str(tmp_path / "documents.parquet"))
    rows = QUERIES["op3_mix_sources"](spark, str(tmp_path)).collect()
    by = {s: sum(r["source"] == s for r in rows) for s in ("hot", "low")}
    assert by == {"hot": 2000, "low": round(2000**0.3 * 100**0.7)} and len({r["doc_id"] for r in rows}) == 2100


# audio -------------------------------------------------------------------------------------
def brute_peaks(s):
    top = s.max()
    return [(t, f) for t in range(s.shape[0]) for f in range(s.shape[1]) if s[t, f] > audio.FLOOR * top and s[t, f] >= s[max(0, t - 3) : t + 4, max(0, f - 4) : f + 5].max()]


def test_fingerprints_equal_brute_force():
    x = audio.render(np.sin(np.arange(20)))
    s = audio.spectrogram(x)
    t, f = audio.peaks(s)
    assert list(zip(t.tolist(), f.tolist())) == brute_peaks(s) and len(t) > 3
    times, codes = audio.landmarks(t, f)
    want = sorted((int(t[i]), int(f[i]) << 18 | int(f[i + k]) << 6 | int(t[i + k] - t[i])) for k in range(1, audio.FAN_OUT + 1) for i in range(len(t) - k) if t[i + k] - t[i] <= audio.REACH)
    assert list(zip(times.tolist(), codes.tolist())) == want
    k = np.abs(np.sum((x[:256] * np.hanning(256))[:, None] * np.exp(-2j * np.pi * np.outer(np.arange(256), np.arange(129)) / 256), axis=0))
    assert np.allclose(s[0], k, atol=1e-3)


def test_shifted_clip_keeps_landmarks():
    x = audio.render(np.random.default_rng(2).normal(size=40) / 8)
    y = np.concatenate([np.zeros(audio.HOP * 4, dtype=np.float32), x])
    a, b = (set(zip(*map(np.ndarray.tolist, audio.landmarks(*audio.peaks(audio.spectrogram(v)))))) for v in (x, y))
    assert len({(t + 4, c) for t, c in a} & b) > 0.8 * len(a)


@pytest.mark.parametrize("width", [1, 2, 3, 4])
@pytest.mark.parametrize("channels", [1, 2])
def test_wav_forms(width, channels):
    import io
    import wave

    x = 0.5 * np.sin(np.arange(400) / 9)
    scale = 2 ** (8 * width - 1) - 1
    v = np.repeat(np.round(x * scale).astype(np.int64), channels)
    raw = (v + 128).astype(np.uint8).tobytes() if width == 1 else b"".join(int(i).to_bytes(width, "little", signed=True) for i in v)
    out = io.BytesIO()
    with wave.open(out, "wb") as w:
        w.setnchannels(channels), w.setsampwidth(width), w.setframerate(8000)
        w.writeframes(raw)
    rate, y = audio.read_wav(out.getvalue())
    assert rate == 8000 and len(y) == 400 and np.abs(x - y).max() < 0.02


def test_media_of_messy_tables(spark):
    ok = audio.write_wav(audio.render(np.ones(8)))
    rows = [(1, ok, "x"), (1, ok, "x"), (2, None, "x"), (3, b"", "x"), (4, b"RIFFxxxx", "x"), (5, ok[:60], "x"), (6, audio.write_wav(np.zeros(0)), "x"), (7, audio.write_wav(np.zeros(9)), None), (None, ok, "x")]
    got = {r["vec_id"]: r for r in audio.fingerprint(spark.createDataFrame(rows, "vec_id long, wav binary, status string")).collect()}
    assert [got[k]["status"] for k in (1, 2, 3, 4, 6, 7)] == ["ok", "null", "unreadable", "unreadable", "empty", "ok"]
    assert got[7]["landmark_time"] == [] and len(got[1]["landmark_time"]) == len(got[1]["landmark_code"])
    m = audio.media_from_vectors(spark.createDataFrame([(1, None), (2, []), (3, [0.5])], "vec_id long, embedding array<float>"))
    assert [r["status"] for r in audio.fingerprint(m).orderBy("vec_id").collect()] == ["null", "empty", "ok"]
    assert audio.fingerprint(m.limit(0)).count() == 0
