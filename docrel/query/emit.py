"""Two back ends with equal results, DataFrames and SQL text, and the rewrites before them.

``run`` takes any query.  One without closures, or whose closures the DTD makes
finite, is a union of simple plans; otherwise the regular parts run as fix-points
over the rows that the simple part binds.
"""

from __future__ import annotations

from copy import deepcopy
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from docrel.load.store import Store
from docrel.mapping.base import Mapping
from docrel.query.ast import PathQuery, Regular
from docrel.query.regular import route_automata
from docrel.query.resolve import Expr, NotFinite, PathError, SimplePlan, compare, resolve


def drop_parent_scans(plan: SimplePlan, mapping: Mapping) -> SimplePlan:
    """Drop a parent whose only use is to exist: the child's parent code already says which kind of parent it has.

    Holds when the parent relation is the first scan, is not read otherwise and
    every row of it that owns such a child is an instance of the occurrence the
    code stands for (its own element or an element inlined above the child).
    """
    plan = deepcopy(plan)
    while plan.joins and len(plan.joins) == len(plan.scans) - 1:
        parent, child, code = plan.joins[0]
        others = [j for j in plan.joins[1:] if parent in j[:2]] + [n for n in plan.nests.values() if n[0] == parent] + [v for v, (a, _) in plan.bound.items() if a == parent and f"__id_{v}" in plan.outputs]
        read = [x for x in [*plan.filters, *(o for k, o in plan.outputs.items() if k != "__doc")] if parent in x.aliases and not x.presence]
        if others or read or parent != next(iter(plan.scans)) or child in plan.outer:
            break
        source = next(e.source for e in mapping.edges.values() if e.join and e.code == code and mapping.occurrences[e.target].relation == plan.scans[child])
        if mapping.occurrences[source].path:
            break
        plan.filters = [f for f in plan.filters if parent not in f.aliases] + [Expr.of(child, f"{child}.parent IS NOT NULL"), Expr.of(child, f"{child}.code = {code}")]
        if "__doc" in plan.outputs:
            plan.outputs["__doc"] = Expr.of(child, f"{child}.doc_id")
        del plan.scans[parent]
        plan.joins.pop(0)
    return plan


def prune_semi(plan: SimplePlan) -> SimplePlan:
    """Mark leaves of the join tree that give no output as existence tests."""
    plan = deepcopy(plan)
    links = [(p, c) for p, c, _ in plan.joins] + [(p, c) for c, (p, _) in plan.nests.items()]
    needed = {a for o in plan.outputs.values() for a in o.aliases} | {a for f in plan.filters if len(f.aliases) > 1 for a in f.aliases}
    while True:
        parents = {p for p, c in links if c not in plan.semi}
        more = {c for _, c in links if c not in parents and c not in plan.semi and c not in needed}
        if not more:
            return plan
        plan.semi |= more


def _code(child: str, code: int | tuple[int, ...]) -> str:
    return f"{child}.code IN ({', '.join(map(str, code))})" if isinstance(code, tuple) else f"{child}.code = {code}"


def _own(plan: SimplePlan, alias: str) -> list[Expr]:
    return [f for f in plan.filters if f.aliases == {alias}]


def _check(plan: SimplePlan) -> None:
    known = plan.scans.keys() | plan.nests.keys()
    for x in [*plan.filters, *plan.outputs.values()]:
        if not x.aliases <= known or (len(x.aliases) > 1 and x.aliases & plan.semi):
            raise PathError(f"the plan cannot place {x.sql}")


def _exists_sql(plan: SimplePlan, alias: str) -> str:
    """Condition on the row that holds the array: some element fits (array elements only)."""
    parent, column = plan.nests[alias]
    tests = [f.sql for f in _own(plan, alias)] + [_exists_sql(plan, c) for c, (p, _) in plan.nests.items() if p == alias and c in plan.semi]
    return f"coalesce(exists({parent}.`{column}`, {alias} -> {' AND '.join(tests) or 'TRUE'}), FALSE)"


def _nested_tests(plan: SimplePlan, alias: str) -> list[str]:
    return [_exists_sql(plan, c) for c, (p, _) in plan.nests.items() if p == alias and c in plan.semi]


def to_df(plan: SimplePlan, store: Store) -> DataFrame:
    """Every filter is used once: on its scan, on an array element, or after the joins when it compares two of them."""
    _check(plan)
    if any(p in plan.nests and c in plan.semi for p, c, _ in plan.joins):
        plan = replace(plan, semi=plan.semi - {c for p, c, _ in plan.joins if p in plan.nests})

    def filtered(alias: str) -> DataFrame:
        return reduce(lambda d, f: d.where(f), [*(f.sql for f in _own(plan, alias)), *_nested_tests(plan, alias)], store.frame(plan.scans[alias]).alias(alias))

    def on(parent: str, child: str, code):
        return F.expr(f"{child}.doc_id = {plan.top(parent)}.doc_id AND {child}.parent = {parent}.id AND {_code(child, code)}")

    def semi_side(alias: str) -> DataFrame:
        d = filtered(alias)
        for p, c, code in plan.joins:
            if p == alias and c in plan.semi:
                d = d.join(semi_side(c), on(p, c, code), "left_semi")
        return d

    df = None
    for alias in sorted([*plan.scans, *plan.nests], key=lambda a: int(a[1:])):
        if alias in plan.semi:
            continue
        if alias in plan.nests:
            parent, column = plan.nests[alias]
            df = df.select("*", (F.explode_outer if alias in plan.outer else F.explode)(F.expr(f"{parent}.`{column}`")).alias(alias))
            for test in [*(f.sql for f in _own(plan, alias)), *_nested_tests(plan, alias)]:
                df = df.where(test)
            continue
        link = next(((p, c, code) for p, c, code in plan.joins if c == alias), None)
        df = filtered(alias) if df is None else df.join(filtered(alias), on(*link), "left" if alias in plan.outer else "inner")
    for p, c, code in plan.joins:
        if c in plan.semi and p not in plan.semi:
            df = df.join(semi_side(c), on(p, c, code), "left_semi")
    for f in plan.filters:
        if len(f.aliases) != 1:
            df = df.where(f.sql)
    return df.select(*[F.expr(o.sql).alias(name) for name, o in plan.outputs.items()])


def to_sql(plan: SimplePlan, names: dict[str, str]) -> str:
    """SELECT text over the named tables."""
    _check(plan)
    parts = []

    def cond(p: str, c: str, code: int | tuple[int, ...]) -> str:
        return f"{c}.doc_id = {plan.top(p)}.doc_id AND {c}.parent = {p}.id AND {_code(c, code)}"

    tests = [f.sql for f in plan.filters if not f.aliases & plan.semi]
    for a in sorted([*plan.scans, *plan.nests], key=lambda a: int(a[1:])):
        if a in plan.semi:
            continue
        if a in plan.nests:
            parent, column = plan.nests[a]
            parts.append(f", LATERAL (SELECT explode{'_outer' * (a in plan.outer)}({parent}.`{column}`) AS {a}) AS x_{a}")
        else:
            link = next((j for j in plan.joins if j[1] == a), None)
            # a test on an optional side belongs to the join, as in the other back end
            inner = "".join(f" AND {f.sql}" for f in _own(plan, a)) if a in plan.outer else ""
            parts.append(f"{names[plan.scans[a]]} {a}" if not parts else f"{'LEFT ' * (a in plan.outer)}JOIN {names[plan.scans[a]]} {a} ON {cond(*link)}{inner}")
        tests += _nested_tests(plan, a)
    tests = [t for t in tests if not any(t == f.sql for a in plan.outer & plan.scans.keys() for f in _own(plan, a))]

    def exists(p: str, c: str, code: int | tuple[int, ...]) -> str:
        mine = [f.sql for f in _own(plan, c)] + _nested_tests(plan, c)
        mine += [exists(*j) for j in plan.joins if j[0] == c and j[1] in plan.semi]
        return f"EXISTS (SELECT 1 FROM {names[plan.scans[c]]} {c} WHERE {' AND '.join([cond(p, c, code), *mine])})"

    tests += [exists(*j) for j in plan.joins if j[1] in plan.semi and j[0] not in plan.semi]
    outs = ", ".join(f"{o.sql} AS `{name}`" for name, o in plan.outputs.items())
    return f"SELECT {outs} FROM {' '.join(parts)}" + (f" WHERE {' AND '.join(tests)}" if tests else "")


def share(plans: list[SimplePlan]) -> list[list[SimplePlan]]:
    """Plans that scan and join alike, whatever their parent codes, tests on what is scanned and outputs are: one pass serves a group."""
    out: dict[tuple, list[SimplePlan]] = {}
    for p in plans:
        semi = tuple(sorted(f.sql for f in p.filters if f.aliases & p.semi)) + tuple(j for j in p.joins if j[1] in p.semi)
        key = (tuple(p.scans.items()), tuple(j[:2] for j in p.joins), tuple(sorted(p.semi)), semi, tuple(sorted(p.outer)), tuple(p.nests.items()), tuple(p.outputs))
        out.setdefault(key, []).append(p)
    return list(out.values())


def _together(plans: list[SimplePlan], store: Store) -> DataFrame:
    """One scan and join for several plans: codes in a list, common tests before, the others choose each row's outputs."""
    if len(plans) == 1:
        return to_df(plans[0], store)
    first = plans[0]
    common = [f for f in first.filters if all(f in p.filters for p in plans)]
    codes = {c: tuple(sorted({j[2] for p in plans for j in p.joins if j[1] == c})) for _, c, _ in first.joins}
    cols: dict[str, Expr] = {}

    def column(x: Expr) -> str:
        name = next((k for k, v in cols.items() if v == x), f"s{len(cols)}")
        cols[name] = x
        return name

    rows = []
    for p in plans:
        own = [column(Expr(f"coalesce({f.sql}, FALSE)", f.aliases)) for f in p.filters if f not in common]
        own += [column(Expr(f"coalesce({c}.code = {code}, {'TRUE' if c in p.outer else 'FALSE'})", frozenset({c}))) for _, c, code in p.joins if len(codes[c]) > 1]
        got = F.struct(*[F.col(column(o)).alias(name) for name, o in p.outputs.items()])
        rows.append(F.when(reduce(lambda a, b: a & b, [F.col(c) for c in own], F.lit(True)), got))
    # scans keep what any plan needs of them, so that files are still skipped
    either = []
    for a in first.scans.keys() - first.semi:
        mine = [[f.sql for f in p.filters if f.aliases == {a} and f not in common] for p in plans]
        if all(mine):
            either.append(Expr.of(a, " OR ".join(f"({' AND '.join(m)})" for m in mine)))
    wide = replace(first, filters=[*common, *either], outputs=cols, joins=[(p, c, codes[c] if len(codes[c]) > 1 else codes[c][0]) for p, c, _ in first.joins])
    return to_df(wide, store).select(F.explode(F.filter(F.array(*rows), lambda r: r.isNotNull())).alias("r")).select("r.*")


def _union(plans: list[SimplePlan], store: Store, shared: bool) -> DataFrame:
    return reduce(DataFrame.unionByName, [_together(g, store) for g in (share(plans) if shared else [[p] for p in plans])])


def pick(query: PathQuery, stores: Store | dict[str, Store]) -> Store:
    """The store that the query's source clause names; a query without one may be asked of a single store only."""
    if isinstance(stores, Store):
        return stores
    name = (query.source or "").removesuffix(".dtd")
    if name in stores:
        return stores[name]
    if query.source in (None, "*") and len(stores) == 1:
        return next(iter(stores.values()))
    raise PathError(f"no source {query.source!r} among {sorted(stores)}")


def run(
    query: PathQuery, store: Store | dict[str, Store], anchored: str | None = None, mode: str = "strict", backend: str = "df", rewrite: bool = True, shared: bool = False, recursion: str = "auto", fixpoint: str = "per_document", markup: bool = False
) -> DataFrame:
    """Rows of a query.  One that fits nowhere gives an empty frame and runs no job.

    ``recursion`` says how regular paths run: 'auto' as simple plans where the DTD
    makes them finite and as one fix-point otherwise, 'fixpoint' always so, 'split'
    as one fix-point per simple recursive path.  ``fixpoint`` is its mode.
    With ``markup`` texts are escaped and elements given as markup, ready for a
    template.
    """
    spark = SparkSession.getActiveSession()
    store = pick(query, store)
    try:
        if recursion != "auto" and query.regular:
            raise NotFinite(recursion)
        plans = resolve(query, store.mapping, anchored, mode)
    except NotFinite:
        return _recursive(query, store, anchored, mode, recursion, fixpoint, rewrite, markup)
    if not plans:
        return spark.createDataFrame([], ", ".join(f"`{c}` string" for c in query.columns()))
    elements = any(p.elements for p in plans)
    if rewrite:
        plans = [prune_semi(drop_parent_scans(p, store.mapping)) for p in plans]
    if elements or markup:
        return reduce(DataFrame.unionByName, [_marked(to_df(p, store), p, store, query.columns(), markup) for p in plans])
    if backend == "sql":
        return spark.sql(" UNION ALL ".join(to_sql(p, store.views()) for p in plans))
    return _union(plans, store, shared)


def _marked(df: DataFrame, plan: SimplePlan, store: Store, columns: list[str], markup: bool) -> DataFrame:
    """Outputs that are elements become their XML, built per document; with ``markup`` the other texts are escaped."""
    from docrel.construct.complex import elements_xml
    from docrel.construct.tagger import escape

    for name, (occ, whole) in plan.elements.items():
        bound = df.select(F.col("__doc").alias("doc_id"), F.col(name).alias("id"), F.lit(occ).alias("occ")).where("id IS NOT NULL").distinct()
        xml = elements_xml(store, bound, whole).select(F.col("doc_id").alias("__doc"), F.col("id").alias(name), F.col("xml").alias("__xml"))
        df = df.join(xml, ["__doc", name], "left").withColumn(name, F.col("__xml")).drop("__xml")
    if markup:
        tags = {c for c, x in plan.outputs.items() if not x.aliases}
        df = df.select(*[escape(F.col(c).cast("string")).alias(c) if c in columns and not c.startswith("__") and c not in plan.elements and c not in tags else F.col(c) for c in df.columns])
    return df.select(*columns)


def _recursive(query: PathQuery, store: Store, anchored: str | None, mode: str, recursion: str, fixpoint: str, rewrite: bool, markup: bool) -> DataFrame:
    """The simple part binds variables to rows; every regular variable is one fix-point (or one per route) from its parent's rows; outputs and tests below follow."""
    from docrel.construct.complex import elements_xml
    from docrel.construct.tagger import escape
    from docrel.query import fixpoint as fp

    m, spark = store.mapping, SparkSession.getActiveSession()
    late: dict[str, str] = {}  # variable at or below a regular one → its path
    for v in query.vars:
        if v.parent is not None and (v.parent in late or any(isinstance(s, Regular) for s in v.steps)):
            late[v.name] = ".".join(s.text if isinstance(s, Regular) else f"({'|'.join(s)})" if isinstance(s, tuple) else s for s in v.steps)
    if any(v.parent is None and any(isinstance(s, Regular) for s in v.steps) for v in query.vars):
        raise PathError("a root variable starts at a label")
    needed = tuple(dict.fromkeys(v.parent for v in query.vars if v.name in late and v.parent not in late))
    early = PathQuery([v for v in query.vars if v.name not in late], [o for o in query.outputs if o.var not in late], [t for t in query.tests if t.var not in late])
    if any(t.op == "same" for t in query.tests if t.var in late):
        raise PathError("a variable below a closure cannot be compared with another one")
    plans = resolve(early, m, anchored, mode, needed)
    columns = query.columns()
    if not plans:
        return spark.createDataFrame([], ", ".join(f"`{c}` string" for c in columns))
    occs = {v: sorted({p.bound[v][1] for p in plans}) for v in needed}
    if rewrite:
        plans = [prune_semi(drop_parent_scans(p, m)) for p in plans]
    frames = [to_df(p, store) for p in plans]
    if markup or any(p.elements for p in plans):
        keep = ["__doc", *(f"__{k}_{v}" for v in needed for k in ("id", "occ"))]
        frames = [_marked(f, p, store, [*early.columns(), *keep], markup) for f, p in zip(frames, plans)]
    rows = reduce(DataFrame.unionByName, frames)

    def values(df: DataFrame, var: str, steps: tuple, name: str, whole: bool | None) -> DataFrame:
        """``df`` with the value at the end of plain steps below a late variable; the element itself where it has no text."""
        attribute = steps[-1][1:] if steps and isinstance(steps[-1], str) and steps[-1].startswith("@") else None
        leaf = steps[:-1] if attribute else steps
        at = df.withColumnsRenamed({"__doc": "doc_id", f"__id_{var}": "id", f"__occ_{var}": "occ"})
        text = [o for o in occs[var] if attribute or leaf or m.text_column(o)]
        got = fp.values_of(store, at, text, tuple(leaf), attribute, name, keep=True)
        if markup:
            got = got.withColumn(name, escape(F.col(name)))
        rest = [o for o in occs[var] if o not in text]
        if rest and whole is not None:
            mine = at.where(F.col("occ").isin(rest))
            got = got.unionByName(mine.join(elements_xml(store, mine.select("doc_id", "id", "occ").distinct(), whole).withColumnRenamed("xml", name), ["doc_id", "id", "occ"]))
        return got.withColumnsRenamed({"doc_id": "__doc", "id": f"__id_{var}", "occ": f"__occ_{var}"})

    for v in query.vars:
        if v.name not in late:
            continue
        starts = rows.withColumns({"doc_id": F.col("__doc"), "id": F.col(f"__id_{v.parent}"), "occ": F.col(f"__occ_{v.parent}")})
        if v.exists:
            starts = starts.select("__doc", f"__id_{v.parent}", f"__occ_{v.parent}", "doc_id", "id", "occ").distinct()
        paths: list = [late[v.name]]
        if recursion == "split":
            tops = sorted({m.occurrences[o].element for o in occs[v.parent]})
            routes = [(e, a) for e in tops for _, a in route_automata(late[v.name], m.dtd, e) or []]
            paths = [a for _, a in routes]
            tops_of = [e for e, _ in routes]
        parts, hits = [], set()
        for i, p in enumerate(paths):
            first = occs[v.parent] if recursion != "split" else [o for o in occs[v.parent] if m.occurrences[o].element == tops_of[i]]
            program = fp.Program(m, p, first)
            hits |= {h for _, _, h in program.accepts}
            mine = starts if recursion != "split" else starts.where(F.col("occ").isin(first))
            parts.append(fp.closure(store, p, mine, first, fixpoint))
        occs[v.name] = sorted(hits)
        reached = reduce(DataFrame.unionByName, parts) if parts else starts.limit(0)
        reached = reached.withColumnsRenamed({"id": f"__id_{v.name}", "occ": f"__occ_{v.name}"}).drop("doc_id")
        if v.tag:
            names = F.create_map(*[x for o in occs[v.name] for x in (F.lit(o), F.lit(m.occurrences[o].element))]) if hits else F.lit(None).cast("map<int,string>")
            reached = reached.withColumn(v.tag, names[F.col(f"__occ_{v.name}")])
        for t in query.tests:
            if t.var == v.name:
                if t.op == "exists" and not t.steps:
                    continue
                ok = values(reached, v.name, t.steps, "__t", None)
                ok = ok.where("__t IS NOT NULL" if t.op == "exists" else compare("__t", t.op, t.value))
                key = ["__doc", f"__id_{v.name}", f"__occ_{v.name}"]
                reached = reached.join(ok.select(*key).distinct(), key, "left_semi")
        if v.exists or not any(o.var == v.name for o in query.outputs):
            reached = fp.present(store, reached.withColumnsRenamed({"__doc": "doc_id", f"__id_{v.name}": "id", f"__occ_{v.name}": "occ"}), occs[v.name]).withColumnsRenamed({"doc_id": "__doc", "id": f"__id_{v.name}", "occ": f"__occ_{v.name}"})
        if v.exists:
            key = ["__doc", f"__id_{v.parent}", f"__occ_{v.parent}"]
            rows = rows.join(reached.select(*key).distinct(), key, "left_semi")
            continue
        for o in query.outputs:
            if o.var == v.name:
                reached = values(reached, v.name, o.steps, o.name, o.whole)
                if o.tag:
                    reached = reached.withColumn(o.tag, F.lit(o.steps[-1] if o.steps else None).cast("string"))
        rows = reached
    return rows.select(*columns)


def plan_counts(query: PathQuery, mapping: Mapping, anchored: str | None = None, mode: str = "strict") -> tuple[int, int]:
    """(queries, joins) before rewrites; a query with closures that stay counts its simple recursive paths, each of them one SQL query, and the joins of their rounds."""
    try:
        plans = resolve(query, mapping, anchored, mode)
    except NotFinite:
        from docrel.query.fixpoint import Program

        queries = joins = 0
        for v in query.vars:
            for s in (s for s in v.steps if isinstance(s, Regular)):
                up = next(x for x in query.vars if x.name == v.parent)
                for start in [up.steps[-1]] if isinstance(up.steps[-1], str) else up.steps[-1]:
                    for _, a in route_automata(s.text, mapping.dtd, start) or []:
                        queries += 1
                        joins += Program(mapping, a, mapping.starts(start)).joins_per_round
        return queries, joins
    return len(plans), sum(len(p.joins) for p in plans)
