"""Declarations of a DTD as immutable values.

A content model is a nested tuple: ("name", n), ("seq", parts), ("alt", parts),
("opt", x), ("star", x), ("plus", x), ("text",), ("empty",) or ("any",).
"""

from __future__ import annotations

from dataclasses import dataclass, field

Model = tuple
ONE, OPT, MANY = "one", "opt", "many"


class DtdError(ValueError):
    """A declaration that cannot be read, or is not allowed in strict mode."""


@dataclass(frozen=True)
class Attribute:
    name: str
    kind: str = "CDATA"  # CDATA, ID, IDREF, IDREFS, NMTOKEN, NMTOKENS or ENUM
    required: bool = False
    default: str | None = None
    values: tuple[str, ...] = ()


@dataclass(frozen=True)
class Element:
    name: str
    model: Model
    attributes: tuple[Attribute, ...] = ()

    @property
    def kind(self) -> str:
        """text, empty, any, mixed or children."""
        if self.model[0] in ("text", "empty", "any"):
            return self.model[0]
        return "mixed" if _has_text(self.model) else "children"


def _has_text(m: Model) -> bool:
    if m[0] in ("seq", "alt"):
        return any(map(_has_text, m[1]))
    return _has_text(m[1]) if m[0] in ("opt", "star", "plus") else m[0] == "text"


@dataclass
class Dtd:
    elements: dict[str, Element]
    warnings: list[str] = field(default_factory=list)
    hints: dict[str, str] = field(default_factory=dict)  # dotted path → Spark type, from a typed schema language


@dataclass(frozen=True)
class SimpleElement:
    name: str
    kind: str
    children: dict[str, str]  # child → one, opt or many, in order of first appearance
    attributes: tuple[Attribute, ...] = ()
    required: frozenset[str] = frozenset()  # many, but at least one


@dataclass
class SimpleDtd:
    elements: dict[str, SimpleElement]
    hints: dict[str, str] = field(default_factory=dict)

    @property
    def order(self) -> dict[str, int]:
        return {n: i for i, n in enumerate(self.elements)}
