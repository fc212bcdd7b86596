import pytest

from docrel.construct.complex import rebuild
from docrel.dtd.parser import parse_dtd
from docrel.dtd.simplify import simplify
from docrel.load.shred import conforms, relation_frame, rejected, shred, shred_nodes
from docrel.load.store import load, load_lazily
from docrel.mapping.nested import load_nested
from docrel.mapping.plans import EXTENDED, PLANNERS
from docrel.workloads import families as fam
from docrel.workloads.corpus import TWIN

TW = simplify(parse_dtd(TWIN))


def docs(spark, *xml):
    return spark.createDataFrame(list(enumerate(xml)), "doc_id long, xml string")


VENDOR = '<vendor id="{}"><ident>{}<legalname>L&amp;M</legalname></ident><locale><nation x="1&quot;">N</nation></locale></vendor>'


def test_rooted_at_an_inlined_element(spark):
    t = shred(docs(spark, "<ident><alias></alias><legalname>q</legalname></ident>", VENDOR.format("s1", "")), PLANNERS["shared"](TW))
    rows = {r["doc_id"]: r for r in relation_frame(t, PLANNERS["shared"](TW), "vendor").collect()}
    assert rows[0]["ident__root"] is True and rows[0]["row_root"] > 0 and rows[0]["parent"] is None and rows[0]["ident__alias"] == ""
    assert rows[1]["row_root"] == 0 and rows[1]["ident__alias"] is None and rows[1]["ident__root"] is False
    assert rows[1]["locale"] == '<nation x="1&quot;">N</nation>' and rows[1]["ident__legalname"] == "L&M"


BAD = {
    "unclosed": "<label>x",
    "unknown element": "<nothing/>",
    "not allowed": "<offer><label>x</label></offer>",
    "child lacking": '<offer><offername>x</offername></offer>',
    "attribute lacking": '<workshop></workshop>',
    "single child twice": f"<offer><offername>x</offername>{VENDOR.format('s1', '')}{VENDOR.format('s2', '')}</offer>",
    "twice": "<ident><legalname>a</legalname><legalname>b</legalname></ident>",
    "unknown attribute": '<label z="1">x</label>',
    "text": "<ident>hello</ident>",
    "entity": '<!DOCTYPE label [<!ENTITY e "boom">]><label>&e;</label>',
    "external": '<!DOCTYPE label [<!ENTITY e SYSTEM "file:///etc/passwd">]><label>&e;</label>',
    "empty": "",
}


@pytest.mark.parametrize("kind", sorted(BAD))
def test_bad_documents_are_quarantined(spark, kind):
    t = shred(docs(spark, BAD[kind], "<label>fine</label>"), PLANNERS["shared"](TW))
    assert [r["doc_id"] for r in rejected(t).collect()] == [0]
    assert relation_frame(t, PLANNERS["shared"](TW), "label").count() == 1


def test_repeated_ids_and_null_documents(spark):
    two = f"<tender><label>t</label>{VENDOR.format('s1', '')}{VENDOR.format('s1', '')}<contactvendor/></tender>"
    m = PLANNERS["shared"](TW)
    assert rejected(shred(docs(spark, two), m, check_ids=True)).count() == 1
    assert rejected(shred(docs(spark, two, None), m)).count() == 0
    with pytest.raises(Exception, match="not allowed"):
        shred(docs(spark, BAD["not allowed"]), m, bad="raise").collect()


@pytest.mark.parametrize("method", ["fragmented", "shared", "hybrid", "nested"])
def test_deep_and_wide_documents(spark, method):
    chain = "<assembly><label>a</label>" + VENDOR.format("s1", "") + '<workshop code="c">'
    deep = chain * 300 + "</workshop></assembly>" * 300
    wide = "<tender><label>t</label>" + VENDOR.format("s1", "<alias>x</alias>") * 3000 + "<contactvendor></contactvendor></tender>"
    d = docs(spark, deep, wide)
    s = load_lazily(d, EXTENDED[method](TW))
    assert s.frame("assembly").count() == 300
    again = {r["doc_id"]: r["xml"] for r in rebuild(s).collect()}
    assert again == {0: deep, 1: wide}


@pytest.mark.parametrize("method", ["fragmented", "basic", "shared", "hybrid", "nested"])
def test_twin_documents_come_back(spark, sf, method):
    d = fam.twin_docs(spark, sf)
    s = fam.store(spark, sf, "twin", method)
    assert s.bad.isEmpty()
    assert d.select("doc_id", "xml").exceptAll(rebuild(s)).isEmpty()


@pytest.mark.parametrize("method", ["hybrid", "nested"])
@pytest.mark.parametrize("family", ["commerce", "thread", "session", "nations", "docs", "pages", "vectors"])
def test_families_come_back(spark, sf, family, method):
    s = fam.store(spark, sf, family, method)
    assert s.bad.isEmpty()
    assert fam.MAKERS[family](spark, sf).select("doc_id", "xml").exceptAll(rebuild(s)).isEmpty()


def test_native_reader_equals_event_reader(spark, sf):
    n = load_nested(fam.commerce_docs(spark, sf), fam.simple_dtd("commerce"), "customer").selectExpr("explode(order) AS o").selectExpr("o._id AS at_id", "o.total AS total")
    assert n.exceptAll(fam.store(spark, sf, "commerce", "hybrid").frame("order").select("at_id", "total")).isEmpty()


def test_conformance(spark):
    m = PLANNERS["shared"](TW)
    d = docs(spark, "<offer><offername>x</offername></offer>", "<ident><alias>a</alias><alias>b</alias><legalname>l</legalname></ident>")
    got = {(r["doc_id"], r["label"]): r["n"] for r in conforms(shred_nodes(d), m).collect()}
    assert got == {(0, "vendor"): 0, (1, "alias"): 2}


def test_parent_child_join_has_no_exchange(spark, sf):
    from docrel.query.ast import path
    from docrel.query.emit import run

    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        df = run(path("tender").child("vendor").get("title", "label", var=0).get("name", "ident", "legalname").query, fam.store(spark, sf, "twin", "shared"))
        plan = df._jdf.queryExecution().executedPlan().toString()
    finally:
        spark.conf.unset("spark.sql.autoBroadcastJoinThreshold")
    assert "SortMergeJoin" in plan and "Exchange hash" not in plan


def test_basic_that_did_not_finish_is_not_loaded(spark):
    from docrel.mapping.plans import plan_basic

    with pytest.raises(ValueError):
        load(docs(spark, "<label>x</label>"), plan_basic(TW, budget=3))


def test_typed_columns(spark):
    d = simplify(parse_dtd("<!ELEMENT o (total, day)> <!ELEMENT total (#PCDATA)> <!ELEMENT day (#PCDATA)>", hints={"total": "decimal(18,2)", "day": "date"}))
    m = PLANNERS["shared"](d, typed=True)
    f = load_lazily(docs(spark, "<o><total>12.50</total><day>2020-01-02</day></o>", "<o><total>junk</total><day>x</day></o>"), m).frame("o")
    assert dict(f.dtypes)["total"] == "decimal(18,2)" and [str(r["total"]) for r in f.orderBy("doc_id").collect()] == ["12.50", "None"]


def test_shadow_columns_let_files_be_skipped(spark):
    from docrel.ext import textindex

    d = simplify(parse_dtd("<!ELEMENT o (line*)> <!ELEMENT line (price, note?)> <!ELEMENT price (#PCDATA)> <!ELEMENT note (#PCDATA)>"))
    m = PLANNERS["hybrid"](d, shadows=frozenset({"line.price"}))
    s = load(docs(spark, "<o><line><price>9</price></line><line><price>10.5</price><note>3</note></line><line><price>junk</price></line></o>"), m)
    f = textindex.flex_where(s.frame("line"), "price", ">", 9.5)
    assert [r["price"] for r in f.collect()] == ["10.5"] and "GreaterThan(double0,9.5)" in f._jdf.queryExecution().executedPlan().toString()
    assert "note__num" not in s.frame("line").columns and textindex.flex_where(s.frame("line"), "note", ">", 2).count() == 1
    assert textindex.flex_where(s.frame("line"), "price", "=", "junk").count() == 1


def test_clusters_need_a_shared_folder(spark, monkeypatch):
    from types import SimpleNamespace

    from docrel.load.store import shared_folder

    bare = SimpleNamespace(sparkContext=SimpleNamespace(getCheckpointDir=lambda: None, master="local-cluster[3,2,1024]"), conf=SimpleNamespace(get=lambda k, d: d))
    with pytest.raises(RuntimeError, match="spark.checkpoint.dir"):
        shared_folder(bare)


def test_stores_can_be_dropped(spark):
    import os

    from docrel.load.store import drop

    s = load(docs(spark, "<label>x</label>"), PLANNERS["shared"](TW))
    folder = s.folder.removeprefix("file:")
    assert os.path.isdir(folder)
    drop(s)
    assert not os.path.isdir(folder) and not any(t.name in s.tables.values() for t in spark.catalog.listTables())


def test_packed_keys_and_bytes(spark, sf):
    from docrel.load.store import packed_keys
    from docrel.metrics.audit import storage_bytes

    s = fam.store(spark, sf, "twin", "shared")
    k = packed_keys(s.frame("vendor"))
    assert k.select("key").distinct().count() == k.count()
    offers = packed_keys(s.frame("offer")).select("key").withColumnRenamed("key", "o")
    assert k.where("code = 0").join(offers, k["parent_key"] == offers["o"]).count() == offers.count()
    with pytest.raises(Exception, match="too many nodes"):
        packed_keys(s.frame("offer").withColumn("id", s.frame("offer")["id"] + (1 << 20))).collect()
    assert all(v > 0 for v in storage_bytes(s).values())
