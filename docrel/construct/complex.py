"""Elements with several set-valued children, heterogeneous results, nested blocks, and rebuilding of documents."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from docrel.construct.tagger import element
from docrel.load.shred import escape
from docrel.load.store import Store
from docrel.mapping.base import Mapping

STRATEGIES = ("flatten", "per_set", "outer_union", "nested")


def flatten_sets(parent: DataFrame, sets: dict[str, DataFrame]) -> DataFrame:
    """Baseline: all sets of one parent joined, which multiplies their sizes."""
    df = parent
    for name, s in sets.items():
        df = df.join(s.select("doc_id", F.col("parent").alias("id"), F.col("pos").alias(f"{name}_pos"), F.col("text").alias(name)), ["doc_id", "id"], "left")
    return df


def complex_element(parent: DataFrame, sets: dict[str, DataFrame], tag: str, head: list[Column], strategy: str = "per_set") -> DataFrame:
    """(doc_id, id, xml) of parents with ``head`` expressions followed by each set's items in document order.

    ``parent`` has doc_id, id and head columns; a set has doc_id, parent, pos, text.
    """
    if strategy not in STRATEGIES:
        raise ValueError(f"strategy must be one of {STRATEGIES}")
    item = {n: element(n, F.col("text")) for n in sets}
    top = parent.withColumn("__head", F.concat_ws("", *head)).select("doc_id", "id", "__head")
    if strategy == "flatten":
        flat = flatten_sets(top, sets)
        lists = [F.expr(f"array_join(transform(array_sort(collect_set(if({n} IS NULL, NULL, struct({n}_pos, {n})))), x -> concat('<{n}>', replace(replace(replace(x.{n}, '&', '&amp;'), '<', '&lt;'), '>', '&gt;'), '</{n}>')), '')").alias(f"__{n}") for n in sets]
        got = flat.groupBy("doc_id", "id", "__head").agg(*lists)
    elif strategy == "per_set":
        got = top
        for n, s in sets.items():
            one = s.select("doc_id", F.col("parent").alias("id"), "pos", item[n].alias("x")).groupBy("doc_id", "id").agg(F.expr("array_join(transform(array_sort(collect_list(struct(pos, x))), y -> y.x), '')").alias(f"__{n}"))
            got = got.join(one, ["doc_id", "id"], "left")
    else:
        # one union of all sets
        rows = reduce(DataFrame.unionByName, [s.select("doc_id", F.col("parent").alias("id"), F.lit(i).alias("s"), "pos", "text") for i, s in enumerate(sets.values())])
        if strategy == "outer_union":
            rows = top.select("doc_id", "id", F.lit(-1).alias("s"), F.lit(0).alias("pos"), F.col("__head").alias("text")).unionByName(rows)
            names = F.element_at(F.array(*[F.lit(n) for n in sets]), F.greatest(F.col("s"), F.lit(0)) + 1)
            piece = F.when(F.col("s") < 0, F.col("text")).otherwise(element(names, F.col("text")))
            return _streamed(rows.select("doc_id", "id", "s", "pos", piece.alias("x")), tag)
        arrays = rows.groupBy("doc_id", "id").agg(*[F.expr(f"array_sort(collect_list(if(s = {i}, struct(pos, text), NULL)))").alias(f"__a{i}") for i in range(len(sets))])
        got = top.join(arrays, ["doc_id", "id"], "left")
        for i, n in enumerate(sets):
            got = got.withColumn(f"__{n}", F.array_join(F.transform(f"__a{i}", _item(n)), ""))
    body = F.concat_ws("", "__head", *[f"__{n}" for n in sets])
    return got.select("doc_id", "id", element(tag, body, raw=True).alias("xml"))


def _streamed(rows: DataFrame, tag: str) -> DataFrame:
    """(doc_id, id, xml) from pieces in document order: partitions are sorted and read once, and one element is open at a time, however large its sets are."""
    parts = int(rows.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, held, made = None, [], []

        def batch() -> pa.RecordBatch:
            out = pa.RecordBatch.from_arrays([pa.array([m[0] for m in made], pa.int64()), pa.array([m[1] for m in made], pa.int64()), pa.array([m[2] for m in made], pa.string())], names=["doc_id", "id", "xml"])
            made.clear()
            return out

        for b in batches:
            for doc, id_, s, x in zip(*(b.column(c).to_pylist() for c in ("doc_id", "id", "s", "x"))):
                if (doc, id_) != key:
                    if held:
                        made.append((*key, f"<{tag}>{''.join(held)}</{tag}>"))
                    key, held = (doc, id_), []
                    if s >= 0:
                        key = None  # a set without its parent row
                if key is not None and x is not None:
                    held.append(x)
            if made:
                yield batch()
        if held:
            made.append((*key, f"<{tag}>{''.join(held)}</{tag}>"))
        yield batch()

    return rows.repartition(parts, "doc_id", "id").sortWithinPartitions("doc_id", "id", "s", "pos").select("doc_id", "id", "s", "x").mapInArrow(work, "doc_id long, id long, xml string")


def array_items(items: Column, tag: str, field: str = "text") -> Column:
    """Markup of a stored set: the elements of an array column in order, nothing for an absent one."""
    return F.coalesce(F.array_join(F.transform(items, lambda x: element(tag, x[field])), ""), F.lit(""))


def _item(name: str):
    return lambda x: element(name, x["text"])


def heterogeneous(parts: list[tuple[DataFrame, Column]]) -> DataFrame:
    """Split by bound tag, construct each, merge: (doc_id, xml)."""
    return reduce(DataFrame.unionByName, [df.select("doc_id", x.alias("xml")) for df, x in parts])


def nest(outer: DataFrame, inner: DataFrame, on: list[str], order: list[str], item: Column, name: str = "items") -> DataFrame:
    """Nested block: every outer row once, with the inner rows' XML in order; no inner row gives empty content, not a lost outer row.

    The real keys join; ``block_id`` is a display id made of them.
    """
    blocks = inner.withColumn("__x", item).groupBy(*on).agg(F.expr(f"array_join(transform(array_sort(collect_list(struct({', '.join(order)}, __x))), y -> y.__x), '')").alias(name))
    return outer.join(blocks, on, "left").withColumn(name, F.coalesce(F.col(name), F.lit(""))).withColumn("block_id", F.xxhash64(*on))


def _node_rows(store: Store, only: DataFrame | None = None) -> DataFrame:
    """Rows of all relations in one form (doc_id, id, rel, parent, code, pos, row_root, vals), of the documents in ``only``."""
    m = store.mapping
    rows = []
    for i, (name, r) in enumerate(m.relations.items()):
        f = store.rows(name)
        if only is not None:
            f = f.join(only, "doc_id", "left_semi")
        values = [c for c, _ in r.columns if c not in ("parent", "code", "pos", "row_root")]
        vals = F.map_filter(F.map_from_arrays(F.array(*[F.lit(v) for v in values]), F.array(*[F.col(f"`{v}`").cast("string") for v in values])), lambda k, v: v.isNotNull()) if values else F.lit(None).cast("map<string,string>")
        pick = lambda c, t: F.col(c).cast(t) if c in f.columns else F.lit(None).cast(t)  # noqa: B023, E731
        rows.append(f.select("doc_id", "id", F.lit(i).alias("rel"), pick("parent", "long").alias("parent"), pick("code", "int").alias("code"), pick("pos", "int").alias("pos"), F.col("row_root"), vals.alias("vals")))
    return reduce(DataFrame.unionByName, rows)


def elements_xml(store: Store, wanted: DataFrame, whole: bool = True) -> DataFrame:
    """(doc_id, id, occ, xml) of the elements in ``wanted``, of any kind, recursive ones included; with ``whole`` inside their own tag, else the content only.

    Only the wanted documents' rows move; a document's elements are built in one pass.
    """
    m = store.mapping
    ask = wanted.select("doc_id", "id", F.lit(-1).alias("rel"), F.lit(None).cast("long").alias("parent"), F.col("occ").cast("int").alias("code"), F.lit(None).cast("int").alias("pos"), F.lit(0).alias("row_root"), F.lit(None).cast("map<string,string>").alias("vals"))
    every = _node_rows(store, wanted.select("doc_id").distinct()).unionByName(ask)
    parts = int(every.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        b = _Rebuilder(m)
        for doc, rows in _documents(batches):
            asked = [(r["id"], r["code"]) for r in rows if r["rel"] < 0]
            rows = [r for r in rows if r["rel"] >= 0]
            _, kids = b.tree(rows)
            by_id = {r["id"]: r for r in rows}
            xml = [b.element(occ, by_id[id_], kids, whole) for id_, occ in asked]
            yield pa.RecordBatch.from_arrays([pa.array([doc] * len(asked), pa.int64()), pa.array([a for a, _ in asked], pa.int64()), pa.array([o for _, o in asked], pa.int32()), pa.array(xml, pa.string())], names=["doc_id", "id", "occ", "xml"])

    return every.repartition(parts, "doc_id").sortWithinPartitions("doc_id", "rel", "id").mapInArrow(work, "doc_id long, id long, occ int, xml string")


def _documents(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[int, list[dict]]]:
    """Rows of one document after the other, from batches sorted by document."""
    doc, held = None, []
    for batch in batches:
        for row in batch.to_pylist():
            if held and row["doc_id"] != doc:
                yield doc, held
                held = []
            doc = row["doc_id"]
            held.append(row)
    if held:
        yield doc, held


def rebuild(store: Store) -> DataFrame:
    """(doc_id, xml) of whole documents from their relations: one shuffle by document, then a bottom-up pass per document.

    Positions give the order of relation rows among their siblings; inlined
    children take the remaining places in declaration order.
    """
    m = store.mapping
    every = _node_rows(store)
    parts = int(every.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        b = _Rebuilder(m)
        docs, xmls = [], []
        for doc, rows in _documents(batches):
            docs.append(doc)
            xmls.append(b.document(rows))
            if len(docs) == 1_000:
                yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(xmls, pa.string())], names=["doc_id", "xml"])
                docs, xmls = [], []
        yield pa.RecordBatch.from_arrays([pa.array(docs, pa.int64()), pa.array(xmls, pa.string())], names=["doc_id", "xml"])

    return every.repartition(parts, "doc_id").sortWithinPartitions("doc_id", "id").mapInArrow(work, "doc_id long, xml string")


class _Rebuilder:
    def __init__(self, m: Mapping):
        self.m = m
        self.rel = list(m.relations)
        self.by_code = {}
        for e in m.edges.values():
            if e.join or e.nest:
                self.by_code[m.occurrences[e.target].relation, e.code] = e

    def tree(self, rows: list[dict]) -> tuple[dict | None, dict]:
        """(row that the document starts in, rows by parent row and occurrence)."""
        kids: dict[tuple[int, int], list[tuple[int, dict]]] = {}
        top = None
        for r in rows:
            r["vals"] = dict(r["vals"] or [])
            if r["parent"] is None:
                top = r
                continue
            e = self.by_code[self.rel[r["rel"]], r["code"]]
            kids.setdefault((r["parent"], e.source), []).append((r["pos"] or 0, r))
        return top, kids

    def document(self, rows: list[dict]) -> str:
        m = self.m
        top, kids = self.tree(rows)
        relation = m.relations[self.rel[top["rel"]]]
        return self.element(relation.occurrences[top["row_root"]], top, kids)

    def element(self, occ: int, row: dict, kids: dict, whole: bool = True) -> str:
        out: list[str] = []
        work: list = [("open", occ, row)]
        m = self.m
        while work:
            step = work.pop()
            if step[0] == "text":
                out.append(step[1])
                continue
            _, occ, row = step
            o, values = m.occurrences[occ], row["vals"]
            el = m.dtd.elements[o.element]
            attrs = "".join(f' {a.name}="{escape(values[c], True)}"' for a in el.attributes if (c := m.attribute_column(occ, a.name)) in values)
            out.append(f"<{o.element}{attrs}>")
            text = m.text_column(occ)
            if text and text in values:
                out.append(values[text] if el.kind in ("any", "mixed") else escape(values[text]))
            placed = sorted(kids.get((row["id"], occ), []), key=lambda x: (x[0], x[1]["id"]))
            fixed = {p: r for p, r in placed}
            inline = [e for e in m.out_edges(occ) if not e.join and not e.nest and self.present(e.target, row)]
            todo: list = []
            at = 0
            inline_at = iter(inline)
            total = len(placed) + len(inline)
            spare = [r for p, r in placed if fixed[p] is not r]
            for at in range(total + len(placed)):
                if at in fixed:
                    r = fixed.pop(at)
                    todo.append(("open", m.relations[self.rel[r["rel"]]].own, r))
                elif (e := next(inline_at, None)) is not None:
                    todo.append(("open", e.target, row))
            for r in [*fixed.values(), *spare]:
                todo.append(("open", m.relations[self.rel[r["rel"]]].own, r))
            work.append(("text", f"</{o.element}>"))
            work += reversed(todo)
        return "".join(out if whole else out[1:-1])

    def present(self, occ: int, row: dict) -> bool:
        m, values = self.m, row["vals"]
        if f := m.flag_column(occ):
            return f in values
        if t := m.text_column(occ):
            return t in values
        return any(self.present(e.target, row) for e in m.out_edges(occ) if not e.join and not e.nest) or any(m.attribute_column(occ, a.name) in values for a in m.dtd.elements[m.occurrences[occ].element].attributes) or m.occurrences[occ].card == "one"
