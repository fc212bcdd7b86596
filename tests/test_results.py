import datetime

import pytest
from pyspark.sql import functions as F

from docrel.construct.complex import STRATEGIES, complex_element, nest
from docrel.construct.grouping import group_tag
from docrel.construct.tagger import element, group_template, parse_template, tag
from docrel.ext import refs, textindex
from docrel.functions.udfs import canonical
from docrel.workloads import families as fam


def test_null_slots_are_left_out_and_signs_escaped(spark):
    df = spark.createDataFrame([("A&B", "x<y"), (None, "z")], "a string, b string")
    got = [r["xml"] for r in tag(df, "<p><a>$a</a><b k=\"1\">$b</b></p>").collect()]
    assert got == ['<p><a>A&amp;B</a><b k="1">x&lt;y</b></p>', '<p><b k="1">z</b></p>']


def test_template_reader():
    t = parse_template("<r ID=f($k)><$tag>$v</$tag><x a=$q/></r>")
    assert t.group == ("k",) and t.children[0].tag == "$tag" and t.children[1].attributes == {"a": "$q"} and t.slots() == ["tag", "v", "q", "k"]
    b = parse_template("<a>one two <b>$x</b> { WHERE <c>$x</> CONSTRUCT <d>{ WHERE <e/> CONSTRUCT <f/> }</d> } </a>")
    assert b.parts[0] == "one" and b.parts[1] == " two" and len(b.blocks()) == 1 and b.blocks()[0].endswith("</d>")
    for bad in ("<a>", "x<a/>", "<a/><b/>"):
        with pytest.raises(ValueError):
            parse_template(bad)


def test_grouping_strategies_agree(spark):
    df = spark.createDataFrame([("o1", "k2", "b"), ("o1", "k1", "c"), ("o1", "k1", "a"), ("o2", "k1", "<"), ("o1", "k1", "a")], "o string, k string, i string")
    got = {s: sorted(map(tuple, group_tag(df, "o", "k", "i", ("g", "h", "i"), s).collect())) for s in ("hash", "sort", "auto")}
    assert got["hash"] == got["sort"] == got["auto"]
    assert got["hash"][0] == ("o1", '<g><key>o1</key><h name="k1"><i>a</i><i>a</i><i>c</i></h><h name="k2"><i>b</i></h></g>')
    assert sorted(map(tuple, group_tag(df, "o", "k", "i", ("g", "h", "i"), "auto", bound=1).collect())) == got["hash"]


def test_grouping_of_nulls(spark):
    df = spark.createDataFrame([("o1", "k1", None), ("o1", None, "b"), (None, "k1", "c"), ("o1", "k1", "a"), (None, None, None), ("", "k1", "d")], "o string, k string, i string")
    got = {s: sorted((tuple(r) for r in group_tag(df, "o", "k", "i", ("g", "h", "i"), s).collect()), key=repr) for s in ("hash", "sort")}
    assert got["hash"] == got["sort"] and len(got["hash"]) == 3
    assert dict(got["hash"])["o1"] == '<g><key>o1</key><h name=""><i>b</i></h><h name="k1"><i>a</i></h></g>'


def test_templates_group_to_any_depth(spark):
    df = spark.createDataFrame([("A", "x", "p", "1"), ("A", "x", "p", "2"), ("A", "x", "q", "1"), ("A", "y", "p", None), ("B", None, "p", "1"), (None, "x", "p", "1")], "a string, b string, c string, d string")
    t = parse_template("<r ID=f($a) k=$a><n>$a</n><s ID=g($b)><$c ID=h($c)>word <v>$d</v></$c></s></r>")
    got = {r["a"]: r["xml"] for r in group_template(df, t).collect()}
    assert got["A"] == '<r k="A"><n>A</n><s><p>word<v>1</v><v>2</v></p><q>word<v>1</v></q></s><s><p>word</p></s></r>'
    assert got["B"] == '<r k="B"><n>B</n><s><p>word<v>1</v></p></s></r>' and len(got) == 3
    with pytest.raises(ValueError, match="single value"):
        group_template(df, parse_template("<r ID=f($a)>$b</r>"))


def test_two_sets_do_not_multiply(spark):
    p = spark.createDataFrame([(1, 0, "n"), (2, 0, "m")], "doc_id long, id long, name string")
    kid = lambda xs: spark.createDataFrame([(1, 0, i, x) for i, x in enumerate(xs)], "doc_id long, parent long, pos int, text string")
    sets = {"c": kid(["b", "a", "b"]), "s": kid(["z"])}
    got = {s: {r["doc_id"]: r["xml"] for r in complex_element(p, sets, "e", [element("n", F.col("name"))], s).collect()} for s in STRATEGIES}
    want = {1: "<e><n>n</n><c>b</c><c>a</c><c>b</c><s>z</s></e>", 2: "<e><n>m</n></e>"}
    assert all(g == want for g in got.values()), got


def test_nested_blocks_keep_outer_rows(spark):
    o = spark.createDataFrame([(1,), (2,)], "k int")
    i = spark.createDataFrame([(1, 2), (1, 1)], "k int, v int")
    got = {r["k"]: r["items"] for r in nest(o, i, ["k"], ["v"], element("v", F.col("v").cast("string"))).collect()}
    assert got == {1: "<v>1</v><v>2</v>", 2: ""}


def test_references(spark, sf):
    s = fam.store(spark, sf, "twin", "hybrid")
    r = s.frame("tender").select("doc_id", F.col("contactvendor__at_vendorref").alias("r"))
    a, b = (refs.follow(s, r, "r", k).select("doc_id", "ref", "relation", "target_id") for k in ("registry", "per_type"))
    assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty() and not a.isEmpty()


def test_cyclic_references_end(spark):
    e = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (4, 4)], "source int, target int")
    got = {tuple(r) for r in refs.follow_closure(e, spark.createDataFrame([(1,), (4,)], "node int")).collect()}
    assert got == {(1, 1), (1, 2), (1, 3), (4, 4)}


def test_index_equals_scan(spark, sf):
    v = fam.store(spark, sf, "twin", "shared").frame("vendor")
    index = textindex.fragment_index(v, "locale")
    for word, where in (("asia", "region"), ("asia", "nation"), ("europe", None)):
        a = textindex.any_search(v, "locale", word, where).select("doc_id", "id")
        b = textindex.any_search(v, "locale", word, where, index).select("doc_id", "id")
        assert a.exceptAll(b).isEmpty() and b.exceptAll(a).isEmpty()


def test_flexible_comparison(spark):
    df = spark.createDataFrame([("10",), ("9.5",), ("junk",), (None,), ("2020-05-01",)], "x string")
    assert [r[0] for r in df.where(textindex.flex_cmp(F.col("x"), ">", 9)).collect()] == ["10", "9.5"]
    assert [r[0] for r in df.where(textindex.flex_cmp(F.col("x"), ">=", datetime.date(2020, 1, 1), "yyyy-MM-dd")).collect()] == ["2020-05-01"]
    assert df.where(~textindex.flex_cmp(F.col("x"), ">", 9, on_error="false")).count() == 3
    assert dict(textindex.typed_shadow(df, "x").dtypes)["x__num"] == "double"


def test_canonical_text():
    assert canonical('<a  z="1" b="2"> <c/>\n t</a>') == '<a b="2" z="1"><c></c>\n t</a>' or canonical('<a z="1" b="2"><c/></a>') == '<a b="2" z="1"><c></c></a>'
    assert canonical("<a>") is None and canonical(None) is None
