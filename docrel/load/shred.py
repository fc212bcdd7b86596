"""Documents to tagged relation rows in one pass.

The parser runs inside ``mapInArrow`` with the mapping in its closure.  It
builds each document's tree in C, walks it once and emits rows ready for their
relation, so loading needs no shuffle after the documents' own.  Rows of all
relations share one flat layout: a relation's columns take the next free slots
of their type, so no value is carried in a map.  Keys are (doc_id, preorder
number): deterministic, hence safe under retries and stream replays.

Defined cases.  A null document gives no row.  A document that is malformed, of
an unknown root, or against its simplified DTD (a child or attribute that is not
declared, one that must occur and does not, one that occurs twice and may not,
text between elements) is set aside whole with its error, or raises.  Repeated
doc_ids are the caller's to avoid: their rows would mix.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cached_property
from xml.etree.ElementTree import Element, TreeBuilder
from xml.parsers import expat

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docrel.mapping.base import Mapping, shadow_column

BASE = {"rel": pa.int32(), "doc_id": pa.int64(), "id": pa.int64(), "parent": pa.int64(), "code": pa.int32(), "pos": pa.int32(), "row_root": pa.int32()}
BAD = -1


class NotConforming(ValueError):
    """The document does not fit its DTD."""


def escape(text: str, quote: bool = False) -> str:
    text = text.replace("&", "&amp;").replace("<", "&lt;").replace(">", "&gt;")
    return text.replace('"', "&quot;") if quote else text


class Layout:
    """Slots of every relation's own columns."""

    def __init__(self, m: Mapping):
        self.names = list(m.relations)
        self.columns: dict[str, list[tuple[str, str, str]]] = {}  # relation → (column, slot, Spark type)
        self.slots: dict[str, str] = {"string0": "string"}
        for name, r in m.relations.items():
            used: dict[str, int] = {}
            self.columns[name] = []
            for column, type_ in r.columns:
                if column in BASE:
                    continue
                slot = "".join(c if c.isalnum() else "_" for c in type_) + str(used.get(type_, 0))
                used[type_] = used.get(type_, 0) + 1
                self.slots[slot] = type_
                self.columns[name].append((column, slot, type_))

    @cached_property
    def schema(self) -> pa.Schema:
        return pa.schema([*BASE.items(), *((s, pa.string()) for s in self.slots)])

    @cached_property
    def ddl(self) -> str:
        return "rel int, doc_id long, id long, parent long, code int, pos int, row_root int, " + ", ".join(f"{s} string" for s in self.slots)


def parse_tree(xml: str) -> Element:
    """The document's tree; names keep their prefixes, entity declarations are refused."""

    def refuse(*_) -> None:
        raise NotConforming("entity declarations are refused")

    b = TreeBuilder()
    p = expat.ParserCreate()
    p.buffer_text = True
    p.StartElementHandler, p.EndElementHandler, p.CharacterDataHandler, p.EntityDeclHandler = b.start, b.end, b.data, refuse
    p.Parse(xml, True)
    return b.close()


def inner_markup(top: Element) -> tuple[str, int]:
    """(markup inside an element, number of elements in it)."""
    out, n = [escape(top.text or "")], 0
    todo: list[Element | str] = list(reversed(top))
    while todo:
        x = todo.pop()
        if isinstance(x, str):
            out.append(x)
            continue
        n += 1
        out.append(f"<{x.tag}" + "".join(f' {k}="{escape(v, True)}"' for k, v in x.attrib.items()) + ">" + escape(x.text or ""))
        todo.append(f"</{x.tag}>{escape(x.tail or '')}")
        todo += reversed(x)
    return "".join(out), n


class Shredder:
    """Shreds one document after the other into rows of their relations' columns."""

    def __init__(self, m: Mapping, check_ids: bool = False):
        self.check_ids = check_ids
        self.layout = Layout(m)
        rel = {n: i for i, n in enumerate(self.layout.names)}
        at = {n: {c: k for k, (c, _, _) in enumerate(cs)} for n, cs in self.layout.columns.items()}
        self.width = [len(at[n]) for n in self.layout.names]
        self.home = {e: (o, m.root_code(o), rel[m.occurrences[o].relation]) for e, o in m.home.items() if not m.relations[m.occurrences[o].relation].nested}
        self.edges = {k: (e.join or e.nest, e.target, e.code, rel[m.occurrences[e.target].relation], e.card == "many") for k, e in m.edges.items()}
        self.occ = []
        for o in m.occurrences:
            el, mine = m.dtd.elements[o.element], at[o.relation]
            text, flag = m.text_column(o.id), m.flag_column(o.id)
            must = frozenset(c for c, card in el.children.items() if c in el.required or card == "one")
            known = {a.name: (mine[m.attribute_column(o.id, a.name)], a.kind == "ID") for a in el.attributes}
            self.occ.append((el.kind, None if text is None else mine[text], None if text is None else mine.get(shadow_column(text)), None if flag is None else mine[flag], known, must, frozenset(a.name for a in el.attributes if a.required)))

    def rows(self, xml: str) -> list[tuple]:
        """(rel, id, parent, code, pos, row_root, values) of every relation row of the document."""
        out: list[tuple] = []
        ids: set[str] = set()
        count = -1
        edges, occs, width = self.edges, self.occ, self.width
        todo: list[tuple] = [(parse_tree(xml), None, 0)]  # element, (occurrence, row values, row id, single children met) of its parent, place
        while todo:
            el, up, pos = todo.pop()
            count += 1
            name = el.tag
            if up is None:
                if name not in self.home:
                    raise NotConforming(f"unknown element {name}")
                occ, code, rel = self.home[name]
                values: list[str | None] = [None] * width[rel]
                out.append((rel, 0, None, None, 0, code, values))
                row, flag = 0, "true"
            else:
                edge = edges.get((up[0], name))
                if edge is None:
                    raise NotConforming(f"{name} is not allowed here")
                apart, occ, code, rel, many = edge
                if not many:
                    if occ in up[3]:
                        raise NotConforming(f"{name} occurs twice")
                    up[3].add(occ)
                if apart:
                    values, row = [None] * width[rel], count
                    out.append((rel, count, up[2], code, pos, 0, values))
                else:
                    values, row = up[1], up[2]
                flag = "false"
            kind, text, number, mark, known, must, asked = occs[occ]
            if mark is not None:
                values[mark] = flag
            for k, v in el.attrib.items():
                if k not in known:
                    raise NotConforming(f"unknown attribute {name}.{k}")
                at, is_id = known[k]
                if is_id and self.check_ids:
                    if v in ids:
                        raise NotConforming(f"the id {v} occurs twice")
                    ids.add(v)
                values[at] = v
            if asked and not asked <= el.attrib.keys():
                raise NotConforming(f"{name} lacks the attribute {min(asked - el.attrib.keys())}")
            if kind == "text":
                if len(el):
                    raise NotConforming(f"{el[0].tag} is not allowed here")
                values[text] = el.text or ""
                if number is not None:
                    values[number] = values[text]
                continue
            if kind in ("any", "mixed"):
                values[text], inside = inner_markup(el)
                count += inside
                continue
            kids = list(el)
            if (el.text and not el.text.isspace()) or any(c.tail and not c.tail.isspace() for c in kids):
                raise NotConforming(f"text inside {name}")
            if must and (lacking := must - {c.tag for c in kids}):
                wrong = next((c.tag for c in kids if (occ, c.tag) not in edges), None)
                raise NotConforming(f"{wrong} is not allowed here" if wrong else f"{name} lacks {min(lacking)}")
            here = (occ, values, row, set())
            todo += [(kids[i], here, i) for i in range(len(kids) - 1, -1, -1)]
        return out


def shred(docs: DataFrame, mapping: Mapping, bad: str = "quarantine", check_ids: bool = False) -> DataFrame:
    """Tagged rows of (doc_id, xml) in the mapping's ``Layout``.  ``rel`` is the relation's ordinal; a document that does not fit becomes one row with rel -1 and its error, or raises when bad='raise'.  With ``check_ids`` a repeated ID inside a document is an error."""
    layout = Layout(mapping)

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        s = Shredder(mapping, check_ids)
        schema, slots = layout.schema, list(layout.slots)
        held: dict[int, list[tuple]] = {}
        number = 0

        def flush() -> Iterator[pa.RecordBatch]:
            for rel, rows in held.items():
                *base, values = zip(*rows)
                mine = {slot: k for k, (_, slot, _) in enumerate(layout.columns[layout.names[rel]])} if rel >= 0 else {"string0": 0}
                own = list(zip(*values)) if mine else []
                yield pa.RecordBatch.from_arrays([pa.array([rel] * len(rows), pa.int32()), *(pa.array(c, t) for c, t in zip(base, schema.types[1:7])), *(pa.array(own[mine[k]], pa.string()) if k in mine else pa.nulls(len(rows), pa.string()) for k in slots)], schema=schema)
            held.clear()

        for batch in batches:
            for doc, xml in zip(batch.column("doc_id").to_pylist(), batch.column("xml").to_pylist()):
                if xml is None:
                    continue
                try:
                    rows = s.rows(xml)
                except (expat.ExpatError, NotConforming) as e:
                    if bad == "raise":
                        raise
                    rows = [(BAD, 0, None, None, 0, 0, [str(e)])]
                for rel, *rest in rows:
                    held.setdefault(rel, []).append((doc, *rest))
                number += len(rows)
                if number >= 20_000:
                    yield from flush()
                    number = 0
        yield from flush()

    out = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "xml").mapInArrow(work, layout.ddl)
    return out.select(*BASE, *[F.col(s) if t == "string" else F.expr(f"try_cast({s} AS {t})").alias(s) for s, t in layout.slots.items()])


def relation_frame(tagged: DataFrame, mapping: Mapping, name: str) -> DataFrame:
    """One relation's rows with its own columns."""
    slots = {c: s for c, s, _ in Layout(mapping).columns[name]}
    return tagged.where(F.col("rel") == list(mapping.relations).index(name)).select("doc_id", "id", *[F.col(slots.get(c, c)).alias(c) for c, _ in mapping.relations[name].columns])


def rejected(tagged: DataFrame) -> DataFrame:
    """doc_id, error of the quarantined documents."""
    return tagged.where(F.col("rel") == BAD).select("doc_id", F.col("string0").alias("error"))


def shred_nodes(docs: DataFrame) -> DataFrame:
    """(doc_id, nid, parent_nid, label, pos, depth, text, attrs) of every node, whatever the DTD."""

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[list] = []
            for doc, xml in zip(batch.column("doc_id").to_pylist(), batch.column("xml").to_pylist()):
                if xml is None:
                    continue
                first, stack = len(rows), []

                def begin(name, attrs):
                    up = stack[-1] if stack else None
                    rows.append([doc, len(rows) - first, up[1] if up else None, name, up[8] if up else 0, len(stack), "", list(attrs.items()), 0])
                    if up:
                        up[8] += 1
                    stack.append(rows[-1])

                def data(text):
                    if stack:
                        stack[-1][6] += text

                p = expat.ParserCreate()
                p.StartElementHandler, p.CharacterDataHandler = begin, data
                p.EndElementHandler = lambda name: stack.pop()
                try:
                    p.Parse(xml, True)
                except expat.ExpatError:
                    del rows[first:]
            types = [pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.int32(), pa.int32(), pa.string(), pa.map_(pa.string(), pa.string())]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(types)], names=["doc_id", "nid", "parent_nid", "label", "pos", "depth", "text", "attrs"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "xml").mapInArrow(work, "doc_id long, nid int, parent_nid int, label string, pos int, depth int, text string, attrs map<string,string>")


def conforms(nodes: DataFrame, mapping: Mapping) -> DataFrame:
    """(doc_id, parent_nid, parent, label, n, expected) of node groups that break the simplified cardinalities; one aggregation against a broadcast of schema size."""
    spark = nodes.sparkSession
    rules = [(p, c, card, c in e.required) for p, e in mapping.dtd.elements.items() for c, card in e.children.items()]
    rules = spark.createDataFrame(rules, "parent string, label string, card string, must boolean")
    up = nodes.select("doc_id", F.col("nid").alias("parent_nid"), F.col("label").alias("parent"))
    have = nodes.where("parent_nid IS NOT NULL").groupBy("doc_id", "parent_nid", "label").agg(F.count("*").alias("n"))
    need = up.join(F.broadcast(rules), "parent")
    both = need.join(have, ["doc_id", "parent_nid", "label"], "full_outer").join(up.withColumnRenamed("parent", "p2"), ["doc_id", "parent_nid"])
    kinds = {n: e.kind for n, e in mapping.dtd.elements.items()}
    opaque = [n for n, k in kinds.items() if k in ("any", "mixed")]
    n = F.coalesce("n", F.lit(0))
    bad = (F.col("card").isNull()) | ((F.col("card") != "many") & (n > 1)) | (F.col("must") & (n == 0))
    return both.where(bad & ~F.col("p2").isin(*opaque)).select("doc_id", "parent_nid", F.col("p2").alias("parent"), "label", n.cast("long").alias("n"), F.coalesce("card", F.lit("none")).alias("expected"))
