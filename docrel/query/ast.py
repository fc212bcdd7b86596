"""Path queries as data: range variables, outputs and value tests.

A step is a child label, a tuple of alternative labels, '@name' for an
attribute, '#' for any label, or a ``Regular`` path with closures.  A root
variable's first step is where it starts; a leading '*' in the text forms means
"wherever that element occurs", which is what a start occurrence already is.
"""

from __future__ import annotations

from dataclasses import dataclass, field


@dataclass(frozen=True)
class Regular:
    """A path expression with '*', '+', '?' or nested alternatives; the only step of its variable."""

    text: str


Step = str | tuple[str, ...] | Regular


@dataclass(frozen=True)
class Var:
    name: str
    parent: str | None
    steps: tuple[Step, ...]
    tag: str | None = None  # output column for the label the variable was bound to
    exists: bool = False  # only asked for existence: it multiplies no rows


@dataclass(frozen=True)
class Output:
    name: str
    var: str
    steps: tuple[Step, ...] = ()
    tag: str | None = None  # output column for the label of the last step
    whole: bool = True  # an element without text of its own is given with its tag, or as its content only


@dataclass(frozen=True)
class Test:
    var: str
    steps: tuple[Step, ...]
    op: str  # =, <>, <, <=, >, >=, like, in, exists, same (as another output)
    value: object = None


@dataclass
class PathQuery:
    vars: list[Var] = field(default_factory=list)
    outputs: list[Output] = field(default_factory=list)
    tests: list[Test] = field(default_factory=list)
    template: str | None = None
    source: str | None = None

    @property
    def regular(self) -> bool:
        return any(isinstance(s, Regular) for v in self.vars for s in v.steps)

    def columns(self) -> list[str]:
        """Names of the result's columns."""
        return list(dict.fromkeys([*(v.tag for v in self.vars if v.tag), *(c for o in self.outputs for c in (o.name, o.tag) if c)]))


class path:  # noqa: N801 - reads as a word in queries
    """Builder: path('offer').child('vendor').get('legalname', 'ident', 'legalname').where(...)."""

    def __init__(self, start: Step):
        self.query = PathQuery([Var("v0", None, (start,))])

    def child(self, *steps: Step, tag: str | None = None) -> path:
        last = self.query.vars[-1].name
        self.query.vars.append(Var(f"v{len(self.query.vars)}", last, steps, tag))
        return self

    def along(self, regular: str, tag: str | None = None) -> path:
        """A child variable at the end of a regular path."""
        return self.child(Regular(regular), tag=tag)

    def get(self, name: str, *steps: Step, var: int = -1, tag: str | None = None) -> path:
        self.query.outputs.append(Output(name, self.query.vars[var].name, steps, tag))
        return self

    def where(self, *steps: Step, op: str = "=", value: object = None, var: int = 0) -> path:
        self.query.tests.append(Test(self.query.vars[var].name, steps, op, value))
        return self

    def tagged(self, name: str) -> path:
        v = self.query.vars[0]
        self.query.vars[0] = Var(v.name, None, v.steps, name)
        return self
