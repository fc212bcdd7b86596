"""Recursive and regular paths as one least fix-point over (row, occurrence, automaton state).

Moves inside a row are closed beforehand into a transition table of schema
size, so each round is one equi-join with the edge rows and one broadcast join
with the transitions.  On trees a deterministic automaton reaches every node at
most once from a start, so bag union terminates and gives no duplicates.

Modes: 'cte' is a recursive common table expression; 'loop' is a semi-naive
driver loop that checkpoints every round; 'per_document' gathers a document's
edges once and closes them locally, with no rounds at all, and hands documents
of more than ``MOST_NODES`` nodes to the loop.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from docrel.load.store import Store, shared_folder
from docrel.mapping.base import Mapping
from docrel.query.regular import Automaton, automaton

MODES = ("cte", "loop", "per_document")
MOST_NODES = 5_000_000  # of a document that one task closes


class Program:
    """Transition tables of a regular path under a mapping, from given start occurrences."""

    def __init__(self, m: Mapping, regular: str | Automaton, starts: list[int]):
        self.m = m
        self.edge_ids = {(e.source, e.label): i for i, e in enumerate(x for x in m.edges.values() if x.join)}
        a = regular if isinstance(regular, Automaton) else automaton(regular, list(m.dtd.elements))
        self.transitions: list[tuple[int, int, int, int, int]] = []  # state, occ, edge id, next state, next occ
        self.accepts: list[tuple[int, int, int]] = []  # state, occ, accepted occ in the same row
        self.edges: set[tuple[int, str]] = set()
        seen, todo = set(), [(0, o) for o in starts]
        while todo:
            v = todo.pop()
            if v in seen:
                continue
            seen.add(v)
            for state, occ in self._inside(a, v):
                if state in a.accept:
                    self.accepts.append((*v, occ))
                for e in m.out_edges(occ):
                    t = a.step.get((state, e.label))
                    if t is not None and e.join:
                        self.transitions.append((*v, self.edge_ids[e.source, e.label], t, e.target))
                        self.edges.add((e.source, e.label))
                        todo.append((t, e.target))

    def _inside(self, a: Automaton, v: tuple[int, int]) -> list[tuple[int, int]]:
        out, todo = [], [v]
        while todo:
            state, occ = todo.pop()
            out.append((state, occ))
            for e in self.m.out_edges(occ):
                t = a.step.get((state, e.label))
                if t is not None and not e.join:
                    todo.append((t, e.target))
        return out

    @property
    def joins_per_round(self) -> int:
        return len(self.edges)


def edge_rows(store: Store, program: Program) -> DataFrame | None:
    """(doc_id, parent, edge, id) of all rows that the program's join edges lead to."""
    m, parts = store.mapping, []
    for source, label in sorted(program.edges):
        e = m.edges[source, label]
        parts.append(store.frame(m.occurrences[e.target].relation).where(F.col("code") == e.code).where("parent IS NOT NULL").select("doc_id", "parent", F.lit(program.edge_ids[source, label]).alias("edge"), "id"))
    return reduce(DataFrame.unionByName, parts) if parts else None


def closure(store: Store, regular: str | Automaton, starts: DataFrame, start_occs: list[int], mode: str = "per_document", max_depth: int = 10_000) -> DataFrame:
    """(start columns, doc_id, id, occ) of everything the regular path reaches.

    ``starts`` has doc_id, id, occ and any further columns to carry along.
    """
    if mode not in MODES:
        raise ValueError(f"mode must be one of {MODES}")
    spark = starts.sparkSession
    p = Program(store.mapping, regular, start_occs)
    carried = [c for c in starts.columns if c not in ("doc_id", "id", "occ")]
    first = starts.select(*carried, "doc_id", F.col("id").cast("long").alias("id"), F.col("occ").cast("int").alias("occ"), F.lit(0).alias("state"))
    edges = edge_rows(store, p)
    if edges is None or not p.transitions:
        reached = first
    elif mode == "cte":
        reached = _cte(spark, first, edges, p, carried, max_depth)
    elif mode == "loop":
        reached = _loop(spark, first, edges, p, carried)
    else:
        reached = _by_size(store, first, edges, p, carried)
    accepts = F.broadcast(spark.createDataFrame(p.accepts, "state int, occ int, hit int"))
    return reached.join(accepts, ["state", "occ"]).select(*carried, "doc_id", "id", F.col("hit").alias("occ"))


def _transitions(spark: SparkSession, p: Program) -> DataFrame:
    return spark.createDataFrame(p.transitions, "state int, occ int, edge int, state2 int, occ2 int")


def _cte(spark: SparkSession, first: DataFrame, edges: DataFrame, p: Program, carried: list[str], depth: int) -> DataFrame:
    spark.conf.set("spark.sql.cteRecursionRowLimit", "-1")  # the session's default stops at a million rows
    fp_first, fp_edges, fp_moves = (f"fp_{uuid.uuid4().hex}" for _ in range(3))
    first.createOrReplaceTempView(fp_first)
    edges.createOrReplaceTempView(fp_edges)
    _transitions(spark, p).createOrReplaceTempView(fp_moves)
    c = "".join(f"`{x}`, " for x in carried)
    rc = "".join(f"r.`{x}`, " for x in carried)
    return spark.sql(
        f"WITH RECURSIVE reach MAX RECURSION LEVEL {depth} AS (SELECT {c}doc_id, id, occ, state FROM {fp_first} UNION ALL "
        f"SELECT {rc}e.doc_id, e.id, m.occ2, m.state2 FROM reach r JOIN {fp_moves} m ON r.state = m.state AND r.occ = m.occ JOIN {fp_edges} e ON e.doc_id = r.doc_id AND e.parent = r.id AND e.edge = m.edge) SELECT * FROM reach"
    )


def _loop(spark: SparkSession, first: DataFrame, edges: DataFrame, p: Program, carried: list[str]) -> DataFrame:
    shared_folder(spark)
    moves = F.broadcast(_transitions(spark, p))
    frontier = first.checkpoint()
    levels = [frontier]
    while not frontier.isEmpty():
        step = frontier.join(moves, ["state", "occ"]).withColumnRenamed("id", "parent")
        frontier = step.join(edges, ["doc_id", "parent", "edge"]).select(*carried, "doc_id", "id", F.col("occ2").alias("occ"), F.col("state2").alias("state")).checkpoint()
        levels.append(frontier)
    return reduce(DataFrame.unionByName, levels)


def _by_size(store: Store, first: DataFrame, edges: DataFrame, p: Program, carried: list[str]) -> DataFrame:
    if store.most_nodes() <= MOST_NODES:
        return _per_document(first, edges, p, carried)
    large = store.documents_above(MOST_NODES)
    small = _per_document(first.join(large, "doc_id", "left_anti"), edges.join(large, "doc_id", "left_anti"), p, carried)
    return small.unionByName(_loop(first.sparkSession, first.join(large, "doc_id", "left_semi"), edges, p, carried))


def _per_document(first: DataFrame, edges: DataFrame, p: Program, carried: list[str]) -> DataFrame:
    moves: dict[tuple[int, int], list[tuple[int, int, int]]] = {}
    for state, occ, edge, s2, o2 in p.transitions:
        moves.setdefault((state, occ), []).append((edge, s2, o2))
    schema = first.schema

    def close(mine: pd.DataFrame, theirs: pd.DataFrame) -> pd.DataFrame:
        kids: dict[tuple[int, int], list[int]] = {}
        for parent, edge, child in zip(theirs["parent"], theirs["edge"], theirs["id"]):
            kids.setdefault((parent, edge), []).append(child)
        out = []
        for doc, id_, occ, state, *rest in zip(*(mine[c] for c in ("doc_id", "id", "occ", "state", *carried))):
            todo = [(id_, occ, state)]
            while todo:
                at = todo.pop()
                out.append([*rest, doc, *at])
                for edge, s2, o2 in moves.get((at[2], at[1]), ()):
                    todo += [(k, o2, s2) for k in kids.get((at[0], edge), ())]
        return pd.DataFrame(out, columns=[*carried, "doc_id", "id", "occ", "state"])[[f.name for f in schema.fields]]

    wanted = edges.join(first.select("doc_id").distinct(), "doc_id", "left_semi")
    return first.groupBy("doc_id").cogroup(wanted.groupBy("doc_id")).applyInPandas(close, schema)


def values_of(store: Store, reached: DataFrame, occs: list[int], leaf: tuple[str, ...] = (), attribute: str | None = None, name: str = "value", keep: bool = False) -> DataFrame:
    """Adds the text (or an attribute) below each reached occurrence; ``leaf`` labels are followed by the mapping, joins and arrays included.  With ``keep`` the row keys stay."""
    from docrel.query.emit import to_df
    from docrel.query.resolve import Expr, PathError, SimplePlan, _Walk

    m, parts = store.mapping, []
    keys = ["doc_id", "id", "occ"]
    carried = [c for c in reached.columns if c not in keys]
    shown = [*carried, *(keys if keep else keys[:1])]
    for occ in occs:
        plan = SimplePlan()
        w = _Walk(m, plan)
        here = w.start(occ)
        w.require(here)
        try:
            for label in leaf:
                here = w.follow(here, label, True)
        except KeyError:
            continue
        if attribute and all(a.name != attribute for a in m.dtd.elements[m.occurrences[here[0]].element].attributes):
            continue
        column = m.attribute_column(here[0], attribute) if attribute else m.text_column(here[0])
        if column is None:
            raise PathError(f"{m.occurrences[here[0]].element} has no text")
        plan.outputs = {"__d": Expr.of("t0", "t0.doc_id"), "__i": Expr.of("t0", "t0.id"), "__v": Expr.of(here[1], f"{here[1]}.`{column}`")}
        got = reached.where(F.col("occ") == occ).join(to_df(plan, store), F.expr("doc_id = __d AND id = __i"))
        parts.append(got.select(*[F.col(f"`{c}`") for c in shown], F.col("__v").cast("string").alias(name)))
    spark = reached.sparkSession
    if not parts:
        return spark.createDataFrame([], ", ".join([*(f"`{c}` {reached.schema[c].dataType.simpleString()}" for c in shown), f"`{name}` string"]))
    return reduce(DataFrame.unionByName, parts)


def present(store: Store, reached: DataFrame, occs: list[int]) -> DataFrame:
    """Rows whose occurrence is really there: one inlined in a reached row may be absent."""
    m, parts = store.mapping, []
    own = [o for o in occs if not m.occurrences[o].path and not m.hosts(o)]
    if own or not occs:
        parts.append(reached.where(F.col("occ").isin(own)))
    for o in set(occs) - set(own):
        trail = m.hosts(o)
        frame = store.frame(m.occurrences[trail[0].source if trail else o].relation)
        there = frame.where(f"size(`{m.nest_column(trail[0])}`) > 0") if trail else frame.where(m.presence(o))
        parts.append(reached.where(F.col("occ") == o).join(there.select("doc_id", "id"), ["doc_id", "id"], "left_semi"))
    return reduce(DataFrame.unionByName, parts)


def run_regular(store: Store, starts: DataFrame, start_occs: list[int], regular: str, leaf: tuple[str, ...] = (), attribute: str | None = None, mode: str = "per_document", max_depth: int = 10_000) -> DataFrame:
    """Start rows → value at the end of a regular path; a path that fits nowhere runs no job."""
    p = Program(store.mapping, regular, start_occs)
    reached = closure(store, regular, starts, start_occs, mode, max_depth)
    return values_of(store, reached, sorted({h for _, _, h in p.accepts}), leaf, attribute)


def label_tests(store: Store, start: str, leaf: tuple[str, ...], value: str | None) -> tuple[DataFrame, list[int]]:
    """Start rows (doc_id, id, occ) of an element whose leaf has a value."""
    from docrel.query.ast import path
    from docrel.query.emit import prune_semi, to_df
    from docrel.query.resolve import resolve

    q = path(start).where(*leaf, value=value).query if value is not None else path(start).query
    plans = [prune_semi(p) for p in resolve(q, store.mapping, identify=("v0",))]
    rows = reduce(DataFrame.unionByName, [to_df(p, store) for p in plans])
    return rows.toDF(*[{"__doc": "doc_id", "__id_v0": "id", "__occ_v0": "occ"}[c] for c in rows.columns]), [p.bound["v0"][1] for p in plans]


def native_values(docs: DataFrame, start: str, test: tuple[tuple[str, ...], str] | None, regular: str, leaf: tuple[str, ...] = (), attribute: str | None = None, alphabet: list[str] | None = None) -> DataFrame:
    """The tree evaluator that walks the automaton over each parsed document, without relations: (doc_id, value)."""
    import pyarrow as pa

    names = alphabet or []

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xml.etree import ElementTree

        a = automaton(regular, names)
        for batch in batches:
            docs_, values = [], []
            for doc, xml in zip(batch.column("doc_id").to_pylist(), batch.column("xml").to_pylist()):
                if xml is None:
                    continue
                try:
                    root = ElementTree.fromstring(xml)
                except ElementTree.ParseError:
                    continue
                for top in root.iter(start):
                    if test and not any((x.text or "") == test[1] for x in top.iterfind("/".join(test[0]))):
                        continue
                    todo = [(top, 0)]
                    while todo:
                        node, state = todo.pop()
                        if state in a.accept:
                            for end in node.iterfind("/".join(leaf)) if leaf else [node]:
                                v = end.get(attribute) if attribute else end.text or ""
                                docs_.append(doc)
                                values.append(v)
                        todo += [(c, t) for c in node if (t := a.step.get((state, c.tag))) is not None]
            yield pa.RecordBatch.from_arrays([pa.array(docs_, pa.int64()), pa.array(values, pa.string())], names=["doc_id", "value"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "xml").mapInArrow(work, "doc_id long, value string")
