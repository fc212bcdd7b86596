import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from docrel.dtd.graph import BudgetExceeded, StructureGraph
from docrel.dtd.model import DtdError
from docrel.dtd.parser import parse_dtd, parse_model
from docrel.dtd.simplify import collapse, flatten, fold, group, simplify, trace
from docrel.workloads.corpus import TWIN, corpus, scc

LEAF = st.sampled_from("wxyz").map(lambda n: ("name", n))
MODELS = st.recursive(
    LEAF,
    lambda m: st.one_of(
        st.lists(m, min_size=2, max_size=3).map(lambda p: ("seq", tuple(p))),
        st.lists(m, min_size=2, max_size=3).map(lambda p: ("alt", tuple(p))),
        m.map(lambda x: ("opt", x)),
        m.map(lambda x: ("star", x)),
        m.map(lambda x: ("plus", x)),
    ),
    max_leaves=8,
)


def instances(m, budget=3):
    """Some words of a content model."""
    kind = m[0]
    if kind == "name":
        return [[m[1]]]
    if kind == "seq":
        out = [[]]
        for p in m[1]:
            out = [a + b for a in out for b in instances(p, budget)][:30]
        return out
    if kind == "alt":
        return [w for p in m[1] for w in instances(p, budget)][:30]
    inner = instances(m[1], budget)
    if kind == "opt":
        return [[], *inner]
    twice = [a + b for a in inner[:4] for b in inner[:4]]
    return ([] if kind == "plus" else [[]]) + inner + twice


@settings(max_examples=200, deadline=None)
@given(MODELS)
def test_rewriting_equals_fold(m):
    assert group(collapse(flatten(m))) == fold(m)


@settings(max_examples=200, deadline=None)
@given(MODELS)
def test_simplified_model_accepts_every_instance(m):
    cards = fold(m)
    for word in instances(m):
        for c, card in cards.items():
            n = word.count(c)
            assert card == "many" or n <= 1
            assert card != "one" or n == 1
        assert set(word) <= set(cards)


@settings(max_examples=100, deadline=None)
@given(MODELS)
def test_simplification_is_idempotent(m):
    once = fold(m)
    sign = {"one": lambda x: x, "opt": lambda x: ("opt", x), "many": lambda x: ("star", x)}
    again = fold(("seq", tuple(sign[k](("name", c)) for c, k in once.items())))
    assert again == once


def test_worked_example():
    m = parse_model("((w|x|y)?,(y?|(z?,(w,w)*))*)")
    assert fold(m) == {"w": "many", "x": "opt", "y": "many", "z": "many"}
    assert [s for s, _ in trace(m)] == ["flatten", "collapse", "group"]


def test_lenient_and_strict_reading():
    broken = "<!ELEMENT a (b, c)\n<!ELEMENT d EMPTY>\n<!ATTLIST d r IDREF IMPLIED>\n<!ELEMENT c (#PCDATA)>"
    d = parse_dtd(broken)
    assert len(d.warnings) == 3 and d.elements["b"].kind == "text"
    with pytest.raises(DtdError):
        parse_dtd(broken, strict=True)
    with pytest.raises(DtdError):
        parse_model("(a,b|c)")
    assert "twice" in parse_dtd("<!ELEMENT a (#PCDATA)> <!ELEMENT a EMPTY>").warnings[0]


def test_kinds_and_attributes():
    d = parse_dtd('<!ELEMENT m (#PCDATA|b)*> <!ELEMENT b ANY> <!ATTLIST b k (x|y) "x" i ID #REQUIRED n NMTOKEN #IMPLIED>')
    assert d.elements["m"].kind == "mixed" and d.elements["b"].kind == "any"
    assert [(a.name, a.kind, a.required, a.default) for a in d.elements["b"].attributes] == [("k", "ENUM", False, "x"), ("i", "ID", True, None), ("n", "NMTOKEN", False, None)]


def test_twin_graph():
    g = StructureGraph(simplify(parse_dtd(TWIN)))
    assert {e: g.in_degree(e) for e in g.dtd.elements} == dict(offer=0, offername=1, tender=0, contactvendor=1, label=2, assembly=1, workshop=1, vendor=3, ident=1, alias=1, legalname=1, locale=1)
    assert [p for p in g.sccs if len(p) > 1] == [["assembly", "workshop"]]
    assert g.set_children == {"vendor", "assembly"}
    top = g.element_graph("workshop")
    (child,) = top.children
    assert child.element == "assembly" and child.many and [b[0] is top for b in child.back] == [True] and top.target


def test_element_graph_budget():
    with pytest.raises(BudgetExceeded):
        StructureGraph(simplify(parse_dtd(scc(6)))).element_graph("e0", 100)


def test_corpus_size():
    assert len(corpus()) == 37 + 8 + 4
