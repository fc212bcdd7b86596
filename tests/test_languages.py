"""Query texts: what they may hold, what they are refused for, and equal answers from both back ends, all mappings and both ways of running closures."""

import datetime
import decimal

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from docrel.construct.answer import answer
from docrel.dtd.parser import parse_dtd
from docrel.dtd.simplify import simplify
from docrel.load.store import load, load_lazily
from docrel.mapping.plans import EXTENDED, plan_hybrid
from docrel.query import fixpoint
from docrel.query.ast import Regular, path
from docrel.query.emit import plan_counts, run
from docrel.query.parse import QueryError, parse_dotted, parse_pattern
from docrel.query.regular import automaton, route_automata, words
from docrel.query.resolve import PathError, compare, literal, resolve
from docrel.workloads import families as fam
from docrel.workloads.corpus import THREAD, TWIN

TW = simplify(parse_dtd(TWIN))
TH = simplify(parse_dtd(THREAD))
METHODS = ["fragmented", "basic", "shared", "hybrid", "nested"]


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


VENDOR = '<vendor id="{0}"><ident>{1}<legalname>{2}</legalname></ident><locale><nation>N{0}</nation></locale></vendor>'


def nest(depth, leaf=""):
    inner = leaf
    for k in reversed(range(depth)):
        inner = f'<assembly><label>a{k}</label>{VENDOR.format(f"v{k}", "", f"L{k}")}<workshop code="c{k}">{inner}</workshop></assembly>'
    return inner


@pytest.fixture(scope="module")
def stores(spark):
    docs = [
        f"<offer><offername>bolt t9.5</offername>{VENDOR.format('s1', '<alias>A&amp;B</alias>', 'nuts AND bolts')}</offer>",
        f"<offer><offername>t0.doc_id = 1, x</offername>{VENDOR.format('s2', '', 'it&apos;s \"q\"')}</offer>",
        f"<offer><offername>plain</offername>{VENDOR.format('s3', '<alias>C</alias>', 'plain')}</offer>",
        f"<tender><label>T1</label>{VENDOR.format('s4', '<alias>C</alias>', 'x')}{VENDOR.format('s5', '', 'y')}<contactvendor vendorref=\"s4\"></contactvendor></tender>",
        "<tender><label>T2</label><contactvendor></contactvendor></tender>",
        nest(4, nest(2)),
        f'<workshop code="w">{nest(1)}{nest(2)}</workshop>',
    ]
    d = spark.createDataFrame(list(enumerate(docs)), "doc_id long, xml string").cache()
    return {m: load(d, EXTENDED[m](TW), buckets=1) for m in METHODS}


def everywhere(stores, query, **options):
    """Rows under every mapping, which must agree."""
    want = None
    for m, s in stores.items():
        got = rows(run(query, s, **options))
        assert want is None or got == want, m
        want = got
    return want


@pytest.mark.parametrize("value, n", [("bolt t9.5", 1), ("t0.doc_id = 1, x", 1), ("t0.`offername`", 0), ("nuts AND bolts", 0)])
@pytest.mark.parametrize("backend", ["df", "sql"])
def test_literals_that_look_like_columns(stores, value, n, backend):
    q = parse_dotted(f"SELECT V.ident.legalname AS l FROM offer O, O.vendor V WHERE O.offername = '{value}'")
    assert len(everywhere(stores, q, backend=backend)) == n
    assert len(everywhere(stores, q, backend=backend, rewrite=False)) == n


def test_separators_inside_quotes(stores):
    q = parse_dotted("SELECT O.offername AS o, O.vendor.@id AS i FROM offer O WHERE O.vendor.ident.legalname = 'nuts AND bolts' AND O.offername <> 'a, b'")
    assert everywhere(stores, q) == [("bolt t9.5", "s1")]
    p = parse_pattern('WHERE <offer><offername>$o</><vendor><ident><legalname>"it\'s "</legalname></></></> CONSTRUCT <x/>')
    assert p.tests[0].value == "it's "


@settings(max_examples=25, deadline=None)
@given(st.text(alphabet="t01.`' ,ANDx=\\\"<>", max_size=14))
def test_any_literal_is_compared_as_it_is(spark, value):
    df = spark.createDataFrame([(value,), ("other",)], "x string").alias("t0")
    assert [r[0] for r in df.where(compare("t0.`x`", "=", value)).collect()] == ([value] if value != "other" else [value, value])


def test_literals_of_all_kinds(spark):
    df = spark.createDataFrame([("12.5", "2020-05-01", "2020-05-01 10:00:00")], "n string, d string, t string")
    assert df.where(compare("n", "=", decimal.Decimal("12.50"))).where(compare("n", ">", 12)).where(compare("n", "<", 12.6)).where(compare("d", ">=", datetime.date(2020, 5, 1))).where(compare("t", "=", datetime.datetime(2020, 5, 1, 10))).count() == 1
    assert literal(True) == "TRUE" and literal(None) == "NULL"
    with pytest.raises(PathError):
        literal(object())


CLOSURES = [
    ("SELECT W.@code AS c FROM *.assembly A, A.workshop.(assembly.workshop)* W WHERE A.label = 'a1'", "workshop.(assembly.workshop)*", "c"),
    ("SELECT I.legalname AS l FROM *.assembly A, A.(#)*.ident I WHERE A.label = 'a0'", "(#)*.ident", "l"),
    ("SELECT X.@code AS c FROM *.assembly A, A.(workshop.assembly)+.workshop X WHERE A.label = 'a0'", "(workshop.assembly)+.workshop", "c"),
    ("SELECT X.label AS c FROM *.assembly A, A.workshop.assembly.(workshop.assembly)? X WHERE A.label = 'a0'", "workshop.assembly.(workshop.assembly)?", "c"),
]


def brute(documents, start_label, regular, leaf):
    from xml.etree import ElementTree as E

    a, out = automaton(regular, list(TW.elements)), []
    for xml in documents:
        for top in E.fromstring(xml).iter("assembly"):
            if top.findtext("label") != start_label:
                continue
            todo = [(top, 0)]
            while todo:
                node, s = todo.pop()
                if s in a.accept:
                    out.append((leaf(node),))
                todo += [(c, t) for c in node if (t := a.step.get((s, c.tag))) is not None]
    return sorted(out, key=repr)


@pytest.mark.parametrize("k", range(len(CLOSURES)))
def test_closures_equal_a_walk_over_the_trees(stores, spark, k):
    text, regular, _ = CLOSURES[k]
    documents = [nest(4, nest(2)), f'<workshop code="w">{nest(1)}{nest(2)}</workshop>']
    leaf = (lambda n: n.findtext("legalname")) if "legalname" in text else (lambda n: n.findtext("label")) if "X.label" in text else (lambda n: n.get("code"))
    want = brute(documents, "a1" if "'a1'" in text else "a0", regular, leaf)
    q = parse_dotted(text)
    assert want and everywhere(stores, q) == want
    for options in ({"recursion": "split"}, {"recursion": "fixpoint"}, {"fixpoint": "loop"}, {"fixpoint": "cte"}):
        assert rows(run(q, stores["hybrid"], **options)) == rows(run(q, stores["shared"], **options)) == want, options


def test_closures_in_patterns(stores):
    q = parse_pattern('WHERE <*.assembly><label>"a0"</><workshop.(assembly.workshop)* code=$c><*.legalname>$l</></></> IN * CONFORMING TO twin.dtd CONSTRUCT <r>$c $l</r>')
    got = everywhere(stores, q)
    assert ("c0", "L1") in got and ("c1", "L2") in got and ("c3", "L0") in got
    xml = rows(answer('WHERE <*.assembly><label>"a3"</><workshop.(assembly.workshop)* code=$c/></> IN twin CONSTRUCT <r k=$c>$c</r>', {"twin": stores["nested"]}))
    assert xml == [('<r k="c0">c0</r>',), ('<r k="c1">c1</r>',), ('<r k="c3">c3</r>',)]


def test_tests_and_outputs_along_closures(stores):
    q = parse_dotted("SELECT A.label AS l FROM *.assembly A WHERE A.#*.assembly.label = 'a3'")
    assert everywhere(stores, q) == [("a0",), ("a1",), ("a2",)]
    q = parse_dotted("SELECT A.label AS l, A.(workshop.assembly)+.@code AS c FROM *.assembly A")
    assert everywhere(stores, q) == []  # assemblies have no code


def test_finite_closures_run_as_simple_plans(stores):
    q = parse_dotted("SELECT T.(#)*.legalname AS l FROM tender T")
    assert len(resolve(q, stores["shared"].mapping)) == 1 and everywhere(stores, q) == [("x",), ("y",)]
    assert everywhere(stores, q, backend="sql") == [("x",), ("y",)]
    assert words("#*.code", TW, "tender") == [] and words("(#)*", TW, "workshop") is None and ("vendor", "ident") in words("#.#?", TW, "offer")


def test_element_variables(stores):
    q = parse_dotted("SELECT X FROM *.assembly A, A.(#)*.vendor X WHERE A.label = 'a3'")
    got = everywhere({m: s for m, s in stores.items() if m != "nested"}, q)
    assert got == [(VENDOR.format("v0", "", "L0"),), (VENDOR.format("v1", "", "L1"),), (VENDOR.format("v3", "", "L3"),)]
    from xml.etree import ElementTree as E

    documents = [nest(4, nest(2)), f'<workshop code="w">{nest(1)}{nest(2)}</workshop>']
    want = [E.tostring(w, encoding="unicode", short_empty_elements=False) for d in documents for w in E.fromstring(d).iter("workshop") for a in w.findall("assembly") if a.findtext("label") == "a1"]
    assert everywhere(stores, parse_dotted("SELECT W AS w FROM workshop W, W.assembly A WHERE A.label = 'a1'")) == sorted((w,) for w in want) and len(want) == 3
    with pytest.raises(PathError, match="array"):
        run(parse_dotted("SELECT V FROM tender T, T.vendor V"), stores["nested"])


def test_equal_variables_join(stores):
    q = parse_pattern("WHERE <tender><vendor id=$v/><contactvendor vendorref=$v/><label>$l</></> CONSTRUCT <r/>")
    assert everywhere(stores, q) == [("s4", "T1")] and everywhere(stores, q, backend="sql") == [("s4", "T1")]


def test_heterogeneous_and_nested_answers(stores):
    one = {"twin": stores["hybrid"]}
    got = [r["xml"] for r in answer("WHERE <tender><$p>$y</></tender> IN * CONFORMING TO twin.dtd CONSTRUCT <$p>$y</>", one).collect()]
    assert sorted(got)[:2] == ["<contactvendor></contactvendor>"] * 2 and "<label>T2</label>" in got and sum(x.startswith("<vendor><ident>") for x in got) == 2
    block = 'WHERE <tender><label>$t</></> IN twin CONSTRUCT <t><n>$t</n>{ WHERE <tender><label>$t</><vendor id=$v/></> IN twin CONSTRUCT <v>$v</v> }</t>'
    assert rows(answer(block, one)) == [("<t><n>T1</n><v>s4</v><v>s5</v></t>",), ("<t><n>T2</n></t>",)]
    for bad in (block.replace("$t</><vendor", "$u</><vendor"), block.replace("<n>$t</n>", "<n>$z</n>")):
        with pytest.raises(QueryError):
            answer(bad, one)


def test_sources_are_looked_up(stores):
    q = parse_pattern("WHERE <label>$l</label> IN other CONSTRUCT <r/>")
    with pytest.raises(PathError, match="other"):
        run(q, {"twin": stores["hybrid"]})
    assert run(parse_pattern("WHERE <label>$l</label> IN twin.dtd CONSTRUCT <r/>"), {"twin": stores["hybrid"], "x": stores["shared"]}).count() > 0


@pytest.mark.parametrize(
    "bad",
    [
        "SELECT A.x FROM assembly A, A.(b C", "SELECT A.x FROM (a)* A", "SELECT A.x AS y, A.z AS y FROM assembly A", "SELECT A.x FROM assembly A WHERE A.x ~ 'y'", "SELECT A.x FROM assembly A, assembly A", "SELECT A.x FROM assembly A, A.@code C",
        "SELECT A.x FROM assembly A WHERE A.x = y", "SELECT A.x FROM assembly A WHERE A.x = 'y", "WHERE <a b>$x</> CONSTRUCT <c/>", "WHERE <a(b>$x</> CONSTRUCT <c/>", "WHERE <a.*b>$x</> CONSTRUCT <c/>", "WHERE <a>$x y</> CONSTRUCT <c/>", "WHERE <a/><b/> CONSTRUCT <c/>",
        "WHERE <a>$x</b> CONSTRUCT <c/>", "WHERE <a>$x</> GROUP BY x CONSTRUCT <c/>",
    ],
)
def test_what_cannot_be_read_raises(bad):
    with pytest.raises(QueryError):
        (parse_pattern if bad.startswith("WHERE <") else parse_dotted)(bad)


def test_a_range_join_of_two_roots_is_refused(stores):
    with pytest.raises(PathError, match="one root"):
        run(parse_dotted("SELECT A.label FROM assembly A, tender T"), stores["hybrid"])


@pytest.mark.parametrize("text, start, dtd", [("((reply.message)+)*.reply.message", "message", TH), ("#*.(alias|legalname)", "assembly", TW), ("(workshop.assembly)*.(vendor|label)?", "assembly", TW)])
def test_routes_share_the_language_out(text, start, dtd):
    a, parts = automaton(text, list(dtd.elements)), route_automata(text, dtd, start)
    level = [(start, [])]
    for _ in range(8):
        for _, word in level:
            assert sum(p.run(word) for _, p in parts) == a.run(word)
        level = [(c, [*w, c]) for e, w in level for c in dtd.elements[e].children]


def test_shared_execution(stores):
    for q in (path(("offer", "tender", "assembly")).tagged("kind").child("vendor").get("l", "ident", "legalname").get("a", "ident", "alias").query, path("vendor").get("l", "ident", "legalname").get("a", "ident", "alias").query, path("tender").child("vendor").get("l", "ident", "legalname").where("label", value="T1").query):
        for m in METHODS:
            assert rows(run(q, stores[m], shared=True)) == rows(run(q, stores[m])), m
    optional = [path("offer").get("o", "offername").query, path("vendor").get("l", "ident", "alias").query]
    for q in optional:
        assert rows(run(q, stores["fragmented"], shared=True)) == rows(run(q, stores["fragmented"]))


def test_opaque_elements_keep_what_is_not_only_inside_them(spark):
    m = plan_hybrid(TW, opaque=frozenset({"vendor"}))
    assert "ident" not in m.dtd.elements and {"label", "offername", "locale"} - set(m.dtd.elements) == {"locale"} and m.dtd.elements["vendor"].kind == "any"
    d = simplify(parse_dtd("<!ELEMENT r (a, memo)> <!ELEMENT a (b)> <!ELEMENT b (c)> <!ELEMENT c (#PCDATA)> <!ELEMENT memo (#PCDATA)> <!ELEMENT lone (#PCDATA)>"))
    p = plan_hybrid(d, opaque=frozenset({"a"}))
    assert set(p.dtd.elements) == {"r", "a", "memo", "lone"} and set(p.relations) == {"r", "lone"}
    s = load_lazily(spark.createDataFrame([(0, "<r><a><b><c>1</c></b></a><memo>m</memo></r>"), (1, "<lone>x</lone>")], "doc_id long, xml string"), p)
    assert rows(run(path("r").get("a", "a").get("m", "memo").query, s)) == [("<b><c>1</c></b>", "m")]


def test_large_documents_go_to_the_loop(stores, spark, monkeypatch):
    q = parse_dotted(CLOSURES[0][0])
    want = rows(run(q, stores["hybrid"]))
    monkeypatch.setattr(fixpoint, "MOST_NODES", 20)
    assert stores["hybrid"].most_nodes() > 20 and rows(run(q, stores["hybrid"])) == want


def test_nested_sets_unfold_and_count(stores):
    s = stores["nested"]
    assert [r.name for r in s.mapping.relations.values() if r.nested] == ["tender.vendor"]
    assert s.rows("tender.vendor").select("at_id", "ident__legalname").orderBy("at_id").collect() == [("s4", "x"), ("s5", "y")]
    q = path("tender").child("vendor").get("t", "label", var=0).where("ident", "alias", value="C", var=1).query
    plan = run(q, s)
    assert rows(plan) == [("T1",)] and "Generate" not in plan._jdf.queryExecution().optimizedPlan().toString()
    assert plan_counts(path("tender").child("vendor").get("l", "ident", "legalname").query, s.mapping) == (1, 0)


def test_regular_steps_are_kept_apart():
    q = parse_dotted("SELECT X.b.(c)*.@d AS d, X.e AS e FROM a.(b)*.c X")
    assert [type(s) for v in q.vars for s in v.steps] == [str, Regular, Regular] and q.outputs[0].steps == ("@d",)
    assert fam.simple_dtd("thread").elements.keys() == TH.elements.keys()
