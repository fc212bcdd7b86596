import random

import pytest

from docrel.dtd.parser import parse_dtd
from docrel.dtd.simplify import simplify
from docrel.mapping.plans import EXTENDED, PLANNERS
from docrel.query import fixpoint
from docrel.query.ast import path
from docrel.query.emit import plan_counts, run
from docrel.query.parse import QueryError, parse_dotted, parse_pattern, parse_steps
from docrel.query.regular import automaton, split
from docrel.query.resolve import PathError
from docrel.workloads import families as fam
from docrel.workloads.corpus import TWIN, synthetic

TW = simplify(parse_dtd(TWIN))
METHODS = ["fragmented", "basic", "shared", "hybrid", "nested"]


def rows(df):
    return sorted(map(tuple, df.collect()), key=repr)


PATHS = {
    "offer": path("offer").child("vendor").get("a", "ident", "alias").get("l", "ident", "legalname"),
    "tender": path("tender").child("vendor").get("t", "label", var=0).get("l", "ident", "legalname").get("id", "@id"),
    "any": path("vendor").get("l", "ident", "legalname").get("loc", "locale"),
    "two steps": path("workshop").child("assembly").get("x", "label").get("c", "code", var=0),
    "test": path("assembly").child("vendor").get("t", "label", var=0).where("ident", "legalname", op="in", value=("Supplier#000000001", "Supplier#000000002"), var=1),
    "exists": path("tender").child("vendor").get("t", "label", var=0).where("ident", "alias", op="exists", var=1),
    "tags": path(("offer", "tender", "assembly")).tagged("kind").child("vendor").get("l", "ident", "legalname"),
    "ident": path("ident").get("l", "legalname"),
}


@pytest.mark.parametrize("name", sorted(PATHS))
@pytest.mark.parametrize("rewrite", [True, False])
def test_all_mappings_and_back_ends_agree(spark, sf, name, rewrite):
    q = PATHS[name].query
    semi = name in ("test", "exists")
    want = None
    for m in METHODS:
        s = fam.store(spark, sf, "twin", m)
        for back in ("df", "sql"):
            got = rows(run(q, s, backend=back, rewrite=rewrite))
            if semi:
                got = sorted(set(got))
            want = want or got
            assert got == want, (m, back)
    assert want


def test_plan_counts():
    v = path("vendor").get("l", "ident", "legalname").query
    o = path("offer").child("vendor").get("a", "ident", "alias").get("l", "ident", "legalname").query
    assert {m: plan_counts(v, EXTENDED[m](TW))[0] for m in METHODS} == {"fragmented": 1, "basic": 5, "shared": 1, "hybrid": 3, "nested": 4}
    assert {m: plan_counts(o, PLANNERS[m](TW))[1] for m in ("basic", "shared", "hybrid")} == {"basic": 0, "shared": 1, "hybrid": 0}
    assert all(plan_counts(v, EXTENDED[m](TW), anchored="document")[0] == 1 for m in METHODS)


def test_anchored_excludes_nested_instances(spark, sf):
    q = path("vendor").get("l", "ident", "legalname").query
    n = {len(rows(run(q, fam.store(spark, sf, "twin", m), anchored="document"))) for m in METHODS}
    assert n == {10}


def test_no_match_runs_no_job(spark, sf):
    df = run(path("offer").child("label").get("x").query, fam.store(spark, sf, "twin", "shared"))
    assert df.columns == ["x"] and df.count() == 0


def test_elided_paths():
    m = PLANNERS["hybrid"](TW)
    q = path("offer").child("vendor").get("l", "legalname").query
    assert plan_counts(q, m) == (0, 0) and plan_counts(q, m, mode="elided")[0] == 1
    d = simplify(parse_dtd("<!ELEMENT r (a, b)> <!ELEMENT a (x)> <!ELEMENT b (x)> <!ELEMENT x (#PCDATA)>"))
    with pytest.raises(PathError):
        plan_counts(path("r").get("x", "x").query, PLANNERS["hybrid"](d), mode="elided")


def test_parsers():
    q = parse_dotted("SELECT V.ident.legalname, O.vendor.@id AS i FROM offer O, O.vendor V WHERE O.offername = 'a' AND V.n > 3")
    assert [v.name for v in q.vars] == ["O", "V"] and q.outputs[1].name == "i" and q.tests[1].value == 3
    assert parse_steps("a.(b|c).@d") == ("a", ("b", "c"), "@d")
    p = parse_pattern('WHERE <offer><(label|offername)>$t</><vendor id=$i><ident><legalname>"x"</></></></> CONFORMING TO twin CONSTRUCT <r>$t</r>')
    assert {o.name for o in p.outputs} == {"t", "i"} and p.tests[0].value == "x" and p.source == "twin"
    for bad in ("SELECT x", "SELECT V.a FROM offer O", "WHERE <a><b></> CONSTRUCT <c/>"):
        with pytest.raises(QueryError):
            (parse_pattern if bad.startswith("WHERE") else parse_dotted)(bad)


def words(dtd, start, n):
    level = [(start, [])]
    for _ in range(n):
        level = [(c, [*w, c]) for e, w in level for c in dtd.elements[e].children]
        yield from (w for _, w in level)


@pytest.mark.parametrize("seed", range(6))
def test_split_has_the_language_of_the_expression(seed):
    d = simplify(parse_dtd(synthetic(seed + 1)))
    r = random.Random(seed)
    names = list(d.elements)
    expr = r.choice(["#*.{}", "#.#*.{}", "(#.#)*.{}", "#?.{}"]).format(r.choice(names[3:]))
    a = automaton(expr, names)
    accepted = [w for w in words(d, "e0", 5) if a.run(w)]
    routes = split(expr, d, "e0")
    assert bool(accepted) <= bool(routes)
    if routes == []:
        assert not accepted
    for w in accepted:
        assert any(fits(w, p.parts) for p in routes)


def fits(word, parts):
    """The word can be read along a route, closures absorbing any number of their labels."""
    at = {0}
    for p in parts:
        if p[0] == "step":
            at = {i + 1 for i in at if i < len(word) and word[i] == p[1]}
        else:
            more = set(at)
            for i in at:
                while i < len(word) and word[i] in p[1]:
                    i += 1
                    more.add(i)
            at = more
    return len(word) in at


def test_nested_recursion_is_marked():
    d = simplify(parse_dtd("<!ELEMENT a (b*, c?)> <!ELEMENT b (a?, b*)> <!ELEMENT c (#PCDATA)>"))
    assert any(r.nested for r in split("#*.c", d, "a"))
    assert split("nothing", d, "a") == []
    assert not any(r.nested for r in split("workshop.(assembly.workshop)*", TW, "assembly"))


@pytest.mark.parametrize("method", METHODS)
def test_fixpoint_modes_agree(spark, sf, method):
    s = fam.store(spark, sf, "twin", method)
    name = spark.read.parquet(f"{sf}/part.parquet").where("p_partkey = 3").first()["p_name"] + "#3"
    want = None
    for mode in fixpoint.MODES:
        starts, occs = fixpoint.label_tests(s, "assembly", ("label",), name)
        got = rows(fixpoint.run_regular(s, starts, occs, "workshop.(assembly.workshop)*", attribute="code", mode=mode).select("value"))
        want = want or got
        assert got == want
    native = fixpoint.native_values(fam.twin_docs(spark, sf), "assembly", (("label",), name), "workshop.(assembly.workshop)*", attribute="code", alphabet=list(TW.elements))
    assert rows(native.select("value")) == want and len(want) > 1


def test_chain_deeper_than_the_default_limit(spark, sf):
    from docrel.load.store import load_lazily

    s = load_lazily(fam.twin_docs(spark, sf, "chain"), PLANNERS["hybrid"](TW))
    name = spark.read.parquet(f"{sf}/part.parquet").where("p_partkey = 0").first()["p_name"] + "#0"
    starts, occs = fixpoint.label_tests(s, "assembly", ("label",), name)
    n = spark.read.parquet(f"{sf}/part.parquet").where("p_partkey < 256").count()
    got = fixpoint.run_regular(s, starts, occs, "workshop.(assembly.workshop)*", attribute="code", mode="per_document")
    assert n > 100 and got.count() == n


def test_shared_execution_gives_equal_rows(spark, sf):
    q = path("tender").get("x", ("label", "label")).query
    s = fam.store(spark, sf, "twin", "hybrid")
    assert rows(run(q, s, shared=True)) == rows(run(q, s))
