"""User functions: nodes of a document as a table function, canonical XML, ordered concatenation."""

from __future__ import annotations

from xml.parsers import expat

import pandas as pd
from pyspark.sql import functions as F
from pyspark.sql import types as T

from docrel.load.shred import escape


@F.udtf(returnType=T.StructType([T.StructField("nid", T.IntegerType()), T.StructField("parent_nid", T.IntegerType()), T.StructField("label", T.StringType()), T.StructField("text", T.StringType())]))
class DocumentNodes:
    """Rows of a document's nodes, for LATERAL joins."""

    def eval(self, xml: str):
        if xml is None:
            return
        rows, stack = [], []

        def begin(name, _):
            rows.append([len(rows), stack[-1][0] if stack else None, name, ""])
            stack.append(rows[-1])

        def data(text):
            if stack:
                stack[-1][3] += text

        p = expat.ParserCreate()
        p.StartElementHandler, p.CharacterDataHandler, p.EndElementHandler = begin, data, lambda _: stack.pop()
        try:
            p.Parse(xml, True)
        except expat.ExpatError:
            return
        for r in rows:
            yield tuple(r)


def canonical(xml: str | None) -> str | None:
    """Attributes sorted, blanks between elements dropped, no self-closing tags; null for malformed text."""
    if xml is None:
        return None
    out: list[str] = []
    p = expat.ParserCreate()
    p.StartElementHandler = lambda n, a: out.append(f"<{n}" + "".join(f' {k}="{escape(v, True)}"' for k, v in sorted(a.items())) + ">")
    p.EndElementHandler = lambda n: out.append(f"</{n}>")
    p.CharacterDataHandler = lambda t: out.append(escape(t)) if t.strip() else None
    try:
        p.Parse(xml, True)
    except expat.ExpatError:
        return None
    return "".join(out)


@F.pandas_udf(T.StringType())
def canonical_udf(xml: pd.Series) -> pd.Series:
    return xml.map(canonical)


@F.pandas_udf(T.StringType())
def xml_agg(pieces: pd.Series) -> str:
    """Fragments of a group concatenated in text order; ``listagg`` is the built-in way."""
    return "".join(sorted(pieces.dropna()))
