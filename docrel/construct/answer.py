"""Tag-pattern queries answered as XML: the pattern runs, its rows fill the template.

A template without identity terms gives one element per row; with them, rows are
grouped at every node that has one.  Variables bound to elements put in their
markup, tag variables name tags, so heterogeneous results need no splitting.  A
nested block is a query of its own that shares variables with the outer one: its
results are gathered by the shared values and joined to the outer rows, which
stay even where the block finds nothing.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docrel.construct.tagger import Template, group_template, parse_template
from docrel.load.store import Store
from docrel.query.emit import run
from docrel.query.parse import QueryError, parse_pattern


def answer(text: str, stores: Store | dict[str, Store], **options) -> DataFrame:
    """(xml) of the query; ``options`` go to ``run``."""
    return _answer(text, stores, (), options).select("xml")


def _answer(text: str, stores: Store | dict[str, Store], outer: tuple[str, ...], options: dict) -> DataFrame:
    """(shared variables, xml)."""
    query = parse_pattern(text)
    try:
        template = parse_template(query.template)
    except ValueError as e:
        raise QueryError(str(e)) from None
    names = query.columns()
    unknown = [s for s in template.slots() if s not in names]
    if unknown:
        raise QueryError(f"the template uses ${unknown[0]}, which the pattern does not bind")
    rows = run(query, stores, markup=True, **options)
    if template.blocks() and template.grouped():
        raise QueryError("a template with identity terms cannot hold blocks")
    rows, template = _blocks(rows, template, names, stores, options)
    shared = tuple(c for c in outer if c in names)
    if template.grouped():
        if shared and not set(shared) <= set(template.group):
            raise QueryError("a grouped block names the shared variables in its outermost identity term")
        return group_template(rows, template)
    return rows.select(*shared, template.column(raw=True).alias("xml"), *[F.concat_ws("\u0000", *[F.coalesce(F.col(c), F.lit("")) for c in names]).alias("__o")] * bool(outer))


def _blocks(rows: DataFrame, node: Template, names: list[str], stores: Store | dict[str, Store], options: dict) -> tuple[DataFrame, Template]:
    """The rows with a column per block, and the template with slots in the blocks' places."""
    parts = []
    for p in node.parts:
        if isinstance(p, Template):
            rows, p = _blocks(rows, p, names, stores, options)
        elif isinstance(p, tuple) and p[0] == "{":
            inner = _answer(p[1], stores, tuple(names), options)
            keys = [c for c in inner.columns if c in names]
            if not keys:
                raise QueryError("a block shares a variable with the query around it")
            slot = f"__block{sum(c.startswith('__block') for c in rows.columns)}"
            order = F.col("__o") if "__o" in inner.columns else F.col("xml")
            found = inner.where("xml IS NOT NULL").groupBy(*keys).agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.struct(order.alias("o"), F.col("xml")))), lambda x: x["xml"]), "").alias(slot))
            rows = rows.join(found, keys, "left").withColumn(slot, F.coalesce(slot, F.lit("")))
            p = ("$", slot)
        parts.append(p)
    return rows, Template(node.tag, node.attributes, parts, node.group)
