"""What a schema generator returns.

An *occurrence* says that an element lives at a column prefix of a relation.
Edges lead from an occurrence by a child label to the child's occurrence,
either inside the row (inline) or to another relation (join).  Loading, query
translation and the cost measures read only this object, so they work for
every generator alike.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from docrel.dtd.model import OPT, SimpleDtd


def shadow_column(text: str) -> str:
    """The number column beside a text column."""
    return f"{text}__num"


@dataclass(frozen=True)
class Occurrence:
    id: int
    element: str
    relation: str
    path: tuple[str, ...]  # labels below the relation's own element
    card: str = "one"


@dataclass(frozen=True)
class Edge:
    source: int
    label: str
    target: int
    join: bool
    card: str
    code: int = 0
    nest: bool = False  # the child is an element of an array column of the row


@dataclass
class Relation:
    name: str
    element: str
    own: int
    has_parent: bool = False
    occurrences: list[int] = field(default_factory=list)
    columns: list[tuple[str, str]] = field(default_factory=list)  # (name, Spark type) beyond doc_id, id
    nested: bool = False  # its rows are elements of an array in another relation's rows


@dataclass
class Mapping:
    method: str
    dtd: SimpleDtd
    relations: dict[str, Relation]
    occurrences: list[Occurrence]
    edges: dict[tuple[int, str], Edge]
    home: dict[str, int]
    status: str = "finished"

    def starts(self, element: str) -> list[int]:
        """Occurrences from which a path that begins with ``element`` has to be asked."""
        return [o.id for o in self.occurrences if o.element == element]

    def out_edges(self, occ: int) -> list[Edge]:
        return [e for c in self.dtd.elements[self.occurrences[occ].element].children if (e := self.edges.get((occ, c)))]

    def hosts(self, occ: int) -> list[Edge]:
        """Array edges from a stored relation down to the relation of an occurrence; empty when it is stored itself."""
        out: list[Edge] = []
        relation = self.occurrences[occ].relation
        while self.relations[relation].nested:
            e = next(e for e in self.edges.values() if e.nest and self.occurrences[e.target].relation == relation)
            out.append(e)
            relation = self.occurrences[e.source].relation
        return out[::-1]

    def nest_column(self, e: Edge) -> str:
        """Array column of the edge's parent relation."""
        return "__".join((*self.occurrences[e.source].path, f"set_{e.label}"))

    # column names -----------------------------------------------------------
    def text_column(self, occ: int) -> str | None:
        o = self.occurrences[occ]
        if self.dtd.elements[o.element].kind not in ("text", "any", "mixed"):
            return None
        return "__".join(o.path) or "text"

    def attribute_column(self, occ: int, attribute: str) -> str:
        return "__".join((*self.occurrences[occ].path, f"at_{attribute}"))

    def flag_column(self, occ: int) -> str | None:
        """Root flag (null absent, false nested, true root): at an inlined element's home, and where presence could not be seen otherwise."""
        o = self.occurrences[occ]
        if not o.path:
            return None
        shown = self.dtd.elements[o.element].kind in ("text", "any", "mixed")
        if self.home.get(o.element) == occ or (o.card == OPT and not shown):
            return "__".join(o.path) + "__root"
        return None

    def parent_occurrence(self, occ: int) -> int | None:
        """The occurrence that inlines this one."""
        o = self.occurrences[occ]
        if not o.path:
            return None
        return next(p for p in self.relations[o.relation].occurrences if self.occurrences[p].path == o.path[:-1])

    def presence(self, occ: int) -> str:
        """SQL condition: the row holds an instance of this occurrence (not just the row's other parts)."""
        o = self.occurrences[occ]
        if not o.path:
            return "row_root = 0"
        if flag := self.flag_column(occ):
            return f"`{flag}` IS NOT NULL"
        if self.text_column(occ):
            return f"`{self.text_column(occ)}` IS NOT NULL"
        return self.presence(self.parent_occurrence(occ))

    def root_code(self, occ: int) -> int:
        """Value of row_root in a row that a document rooted at this occurrence starts."""
        o = self.occurrences[occ]
        return self.relations[o.relation].occurrences.index(occ)

    def sets_of(self, relation: str) -> list[Edge]:
        """Array columns of a relation."""
        return [e for e in self.edges.values() if e.nest and self.occurrences[e.source].relation == relation]

    def describe(self) -> dict[str, list[str]]:
        """Relation → names of its columns, without document and position columns."""
        return {r.name: [c for c, _ in r.columns if c != "pos"] for r in self.relations.values()}


class Builder:
    """Collects occurrences and edges; ``finish`` numbers parent codes, finds homes and lays out columns."""

    def __init__(self, method: str, dtd: SimpleDtd, keep_positions: bool = True, typed: bool = False, shadows: frozenset[str] = frozenset()):
        """``shadows`` are dotted paths ('line.price', or any of its ends) whose texts also get a number column, which readers can skip files by."""
        self.m = Mapping(method, dtd, {}, [], {}, {})
        self.keep_positions, self.typed, self.shadows = keep_positions, typed, shadows

    def relation(self, name: str, element: str) -> int:
        own = self.occurrence(element, name, ())
        self.m.relations[name] = Relation(name, element, own, occurrences=[own])
        return own

    def occurrence(self, element: str, relation: str, path: tuple[str, ...], card: str = "one") -> int:
        o = Occurrence(len(self.m.occurrences), element, relation, path, card)
        self.m.occurrences.append(o)
        if path:
            self.m.relations[relation].occurrences.append(o.id)
        return o.id

    def edge(self, source: int, target: int, join: bool, card: str, nest: bool = False) -> None:
        label = self.m.occurrences[target].element
        self.m.edges[source, label] = Edge(source, label, target, join, card, nest=nest)

    def finish(self, home: dict[str, int]) -> Mapping:
        m = self.m
        m.home = home
        order, rel_order = m.dtd.order, {r: i for i, r in enumerate(m.relations)}
        owners: dict[int, list[Edge]] = {}
        for e in m.edges.values():
            if e.join:
                owners.setdefault(e.target, []).append(e)
        for target, into in owners.items():
            into.sort(key=lambda e: (order[m.occurrences[e.source].element], rel_order[m.occurrences[e.source].relation], m.occurrences[e.source].path))
            for code, e in enumerate(into):
                m.edges[e.source, e.label] = Edge(e.source, e.label, e.target, True, e.card, code)
            m.relations[m.occurrences[target].relation].has_parent = True
        for r in m.relations.values():
            r.columns = [("parent", "long"), ("code", "int")] if r.has_parent else []
            if self.keep_positions:
                r.columns.append(("pos", "int"))
            r.columns.append(("row_root", "int"))
            for occ in r.occurrences:
                if f := m.flag_column(occ):
                    r.columns.append((f, "boolean"))
                o = m.occurrences[occ]
                if t := m.text_column(occ):
                    trail = ".".join((r.element, *o.path))
                    r.columns.append((t, self._type(trail)))
                    if any(trail == x or trail.endswith("." + x) for x in self.shadows):
                        r.columns.append((shadow_column(t), "double"))
                for a in m.dtd.elements[o.element].attributes:
                    r.columns.append((m.attribute_column(occ, a.name), self._type(".".join((r.element, *o.path, "@" + a.name)))))
        return m

    def _type(self, path: str) -> str:
        if not self.typed:
            return "string"
        hints = self.m.dtd.hints
        return next((hints[path.split(".", k)[-1]] for k in range(path.count(".") + 1) if path.split(".", k)[-1] in hints), "string")
