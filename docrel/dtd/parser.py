"""Reader of element and attribute declarations.

Lenient by default: a missing closing bracket, a default keyword without its
sign and a child without a declaration are repaired and listed in
``Dtd.warnings``; strict mode raises on them.
"""

from __future__ import annotations

import re

from docrel.dtd.model import Attribute, Dtd, DtdError, Element, Model

_NAME = r"[A-Za-z_:][\w:.\-]*"
_TOKEN = re.compile(rf"\s*(#PCDATA|{_NAME}|[(),|?*+])")
_KINDS = ("CDATA", "IDREFS", "IDREF", "ID", "NMTOKENS", "NMTOKEN")


def parse_model(text: str) -> Model:
    """Content model from its text."""
    tokens, at = [], 0
    text = text.strip()
    while at < len(text):
        m = _TOKEN.match(text, at)
        if not m:
            raise DtdError(f"cannot read the content model {text!r}")
        tokens.append(m[1])
        at = m.end()
        while at < len(text) and text[at].isspace():
            at += 1
    pos = 0

    def peek() -> str | None:
        return tokens[pos] if pos < len(tokens) else None

    def unit() -> Model:
        nonlocal pos
        t = peek()
        if t is None or t in ",|)?*+":
            raise DtdError(f"cannot read the content model {text!r}")
        pos += 1
        if t == "(":
            node = group()
        else:
            node = ("text",) if t == "#PCDATA" else ("name", t)
        while peek() in ("?", "*", "+"):
            node = ({"?": "opt", "*": "star", "+": "plus"}[tokens[pos]], node)
            pos += 1
        return node

    def group() -> Model:
        nonlocal pos
        parts, sign = [unit()], None
        while peek() in (",", "|"):
            if sign not in (None, peek()):
                raise DtdError(f"',' and '|' are mixed in {text!r}")
            sign = tokens[pos]
            pos += 1
            parts.append(unit())
        if peek() != ")":
            raise DtdError(f"a bracket is open in {text!r}")
        pos += 1
        return parts[0] if len(parts) == 1 else ("seq" if sign == "," else "alt", tuple(parts))

    if text in ("EMPTY", "ANY"):
        return (text.lower(),)
    out = unit()
    if pos != len(tokens):
        raise DtdError(f"unexpected {tokens[pos]!r} in {text!r}")
    return out


def parse_dtd(text: str, strict: bool = False, hints: dict[str, str] | None = None) -> Dtd:
    """All declarations of a DTD text, in order."""
    warnings: list[str] = []

    def repair(what: str) -> None:
        if strict:
            raise DtdError(what)
        warnings.append(what)

    text = re.sub(r"<!--.*?-->", "", text, flags=re.S)
    models: dict[str, Model] = {}
    attributes: dict[str, list[Attribute]] = {}
    for piece in re.split(r"(?=<!(?:ELEMENT|ATTLIST)\b)", text):
        m = re.match(rf"<!(ELEMENT|ATTLIST)\s+({_NAME})\s*(.*)", piece, flags=re.S)
        if not m:
            if piece.strip():
                repair(f"ignored: {piece.strip()[:60]!r}")
            continue
        kind, name, body = m[1], m[2], m[3].rstrip()
        if body.endswith(">"):
            body = body[:-1].rstrip()
        else:
            repair(f"the declaration of {name} is not closed")
        if kind == "ELEMENT":
            if name in models:
                repair(f"{name} is declared twice; the first declaration counts")
                continue
            if body.count("(") > body.count(")"):
                repair(f"a bracket is open in the declaration of {name}")
                body += ")" * (body.count("(") - body.count(")"))
            models[name] = parse_model(body)
            continue
        while body:
            a = re.match(rf"({_NAME})\s+(\([^)]*\)|{'|'.join(_KINDS)})\s*(?:(#?)(REQUIRED|IMPLIED|FIXED)\b\s*)?(\"[^\"]*\"|'[^']*')?\s*", body)
            if not a:
                raise DtdError(f"cannot read the attributes of {name}: {body[:60]!r}")
            if a[4] and not a[3]:
                repair(f"the default of {name}.{a[1]} lacks its sign")
            enum = a[2].startswith("(")
            known = attributes.setdefault(name, [])
            if all(k.name != a[1] for k in known):
                known.append(Attribute(a[1], "ENUM" if enum else a[2], a[4] == "REQUIRED", a[5][1:-1] if a[5] else None, tuple(v.strip() for v in a[2].strip("()").split("|")) if enum else ()))
            body = body[a.end() :]
    for name in list(models):
        for child in _names(models[name]):
            if child not in models:
                repair(f"{child} is used but not declared; taken as text")
                models[child] = ("text",)
    for name in attributes:
        if name not in models:
            repair(f"{name} has attributes but no declaration; taken as empty")
            models[name] = ("empty",)
        if sum(a.kind == "ID" for a in attributes[name]) > 1:
            raise DtdError(f"{name} has two ID attributes")
    return Dtd({n: Element(n, m, tuple(attributes.get(n, ()))) for n, m in models.items()}, warnings, dict(hints or {}))


def _names(m: Model) -> list[str]:
    if m[0] == "name":
        return [m[1]]
    if m[0] in ("seq", "alt"):
        return [n for part in m[1] for n in _names(part)]
    return _names(m[1]) if m[0] in ("opt", "star", "plus") else []
