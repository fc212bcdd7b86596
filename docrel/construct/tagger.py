"""Result tuples to XML text by column expressions: everything stays inside code generation."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def escape(c: Column) -> Column:
    return F.replace(F.replace(F.replace(c, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;"))


def unescape(c: Column) -> Column:
    return F.replace(F.replace(F.replace(c, F.lit("&lt;"), F.lit("<")), F.lit("&gt;"), F.lit(">")), F.lit("&amp;"), F.lit("&"))


def element(tag: str | Column, content: Column, raw: bool = False) -> Column:
    """<tag>content</tag>, null when the content is null."""
    t = F.lit(tag) if isinstance(tag, str) else tag
    return F.concat(F.lit("<"), t, F.lit(">"), content if raw else escape(content), F.lit("</"), t, F.lit(">"))


def join(parts: list[Column]) -> Column:
    """Concatenation that leaves nulls out."""
    return F.concat_ws("", *parts) if parts else F.lit("")


@dataclass
class Template:
    """Node of a constructor: a fixed tag or a tag variable ($column), attributes, parts in order (texts, slots as ('$', column), nodes, and blocks as ('{', text)), and the columns whose values identify an instance when rows are grouped."""

    tag: str
    attributes: dict[str, str] = field(default_factory=dict)
    parts: list = field(default_factory=list)
    group: tuple[str, ...] = ()

    @property
    def children(self) -> list[Template]:
        return [p for p in self.parts if isinstance(p, Template)]

    def slots(self) -> list[str]:
        """Columns that stand in the node or below, in order; a block's are its own."""
        own = [x[1:] for x in (self.tag, *self.attributes.values()) if x.startswith("$")]
        for p in self.parts:
            own += p.slots() if isinstance(p, Template) else [p[1]] if isinstance(p, tuple) and p[0] == "$" else []
        return list(dict.fromkeys([*own, *self.group]))

    def grouped(self) -> bool:
        return bool(self.group) or any(c.grouped() for c in self.children)

    def blocks(self) -> list[str]:
        return [t for p in self.parts for t in (p.blocks() if isinstance(p, Template) else [p[1]] if isinstance(p, tuple) and p[0] == "{" else [])]

    def wrap(self, inside: Column) -> Column:
        """The node's tags around given content; null where the content or the tag is null."""
        t = F.col(self.tag[1:]) if self.tag.startswith("$") else F.lit(self.tag)
        attrs = [F.concat(F.lit(f' {k}="'), F.replace(escape(F.col(v[1:])), F.lit('"'), F.lit("&quot;")), F.lit('"')) if v.startswith("$") else F.lit(f' {k}="{v}"') for k, v in self.attributes.items()]
        return F.concat(F.lit("<"), t, join(attrs), F.lit(">"), inside, F.lit("</"), t, F.lit(">"))

    def column(self, raw: bool = False) -> Column:
        """Expression of the node for one row; a node whose only content is a null slot is left out.  With ``raw`` the columns are markup already."""
        made = []
        for p in self.parts:
            if isinstance(p, Template):
                made.append(p.column(raw))
            elif isinstance(p, str):
                made.append(F.lit(p))
            else:
                made.append(F.col(p[1]) if raw else escape(F.col(p[1]).cast("string")))
        return self.wrap(made[0] if len(made) == 1 and not isinstance(self.parts[0], Template) else join(made))


def parse_template(text: str) -> Template:
    """Constructor text: <tag a="$x"> $slots, words and children </tag>; a tag may be <$var>, ID=f($x, $y) names the grouping columns, { WHERE ... CONSTRUCT ... } is a nested block."""
    import re

    name, i = r"[\w:\-]+", 0
    stack: list[Template] = []
    top: Template | None = None
    tag = re.compile(rf"<\s*(\$?{name})((?:\s+{name}\s*=\s*(?:\w+\([^()]*\)|\$\w+|\"[^\"]*\"))*)\s*(/?)>")
    while i < len(text):
        if text[i] == "{":
            depth, end = 0, i
            for end in range(i, len(text)):
                depth += (text[end] == "{") - (text[end] == "}")
                if not depth:
                    break
            if depth or not stack:
                raise ValueError("a block is not closed, or outside the template")
            stack[-1].parts.append(("{", text[i + 1 : end].strip()))
            i = end + 1
        elif m := re.compile(rf"<\s*/\s*(\$?{name})?\s*>").match(text, i):
            if not stack or (m[1] and m[1] != stack[-1].tag):
                raise ValueError(f"an end tag {m[1] or ''} has no start")
            stack.pop()
            i = m.end()
        elif m := tag.match(text, i):
            node = Template(m[1])
            for k, v in re.findall(rf"({name})\s*=\s*(\w+\([^()]*\)|\$\w+|\"[^\"]*\")", m[2]):
                if k.upper() == "ID" and "(" in v:
                    node.group = tuple(x.strip().lstrip("$") for x in v[v.index("(") + 1 : -1].split(",") if x.strip())
                else:
                    node.attributes[k] = v.strip('"')
            if stack:
                stack[-1].parts.append(node)
            elif top is None:
                top = node
            else:
                raise ValueError("a template has one outer element")
            if not m[3]:
                stack.append(node)
            i = m.end()
        elif text[i] == "<":
            raise ValueError(f"cannot read the tag at {text[i : i + 40]!r}")
        else:
            m = re.compile(r"[^<{]+").match(text, i)
            words = m[0].split()
            if words and not stack:
                raise ValueError("text outside the template")
            for k, word in enumerate(words):
                if re.fullmatch(r"\$\w+", word):
                    stack[-1].parts.append(("$", word[1:]))
                else:
                    after_word = k and not words[k - 1].startswith("$")
                    stack[-1].parts.append((" " if after_word else "") + word)
            i = m.end()
    if top is None or stack:
        raise ValueError("the template is not closed")
    return top


def tag(df: DataFrame, template: Template | str, name: str = "xml", keep: tuple[str, ...] = (), raw: bool = False) -> DataFrame:
    """Simple structuring: one XML text per row."""
    t = parse_template(template) if isinstance(template, str) else template
    return df.select(*keep, t.column(raw).alias(name))


def group_template(df: DataFrame, template: Template, raw: bool = True) -> DataFrame:
    """(grouping columns of the outermost node, xml): instances of every node by its identity columns, to any depth.

    One aggregation a level, of ready texts: a node's rows are keyed by its own
    and its ancestors' identity columns.  Parts that hang on those keys alone
    occur once; the others are the node's sets, in the order of their columns.
    Null slots leave their element out, null keys are a group of their own.
    """
    from functools import reduce

    def build(node: Template, keys: list[str]) -> tuple[DataFrame, list[str]]:
        keys = list(dict.fromkeys([*keys, *node.group]))
        once: dict[int, Column] = {}
        many: list[DataFrame] = []
        for i, p in enumerate(node.parts):
            if isinstance(p, str):
                once[i] = F.lit(p)
            elif isinstance(p, tuple):
                if p[1] not in keys:
                    raise ValueError(f"${p[1]} has no single value per {node.tag}; put it inside an element of its own")
                once[i] = F.col(p[1]) if raw else escape(F.col(p[1]).cast("string"))
            elif not p.grouped() and set(p.slots()) <= set(keys):
                once[i] = p.column(raw)
            elif p.grouped():
                part, inner = build(p, keys)
                order = [c for c in inner if c not in keys]
                many.append(part.select(*keys, F.lit(i).alias("__i"), F.concat_ws("\u0000", *[F.coalesce(F.col(c).cast("string"), F.lit("")) for c in order]).alias("__o"), F.col("__x")))
            else:
                order = [F.coalesce(F.col(c).cast("string"), F.lit("")) for c in p.slots() if c not in keys]
                many.append(df.select(*keys, F.lit(i).alias("__i"), F.concat_ws("\u0000", *order).alias("__o"), p.column(raw).alias("__x")))
        if many:
            rows = reduce(DataFrame.unionByName, many)
            base = rows.groupBy(*keys).agg(F.sort_array(F.collect_list(F.when(F.col("__x").isNotNull(), F.struct("__i", "__o", "__x")))).alias("__l"))
            sets = lambda i: F.array_join(F.transform(F.filter("__l", lambda x: x["__i"] == i), lambda x: x["__x"]), "")
        else:
            base, sets = df.select(*keys).distinct(), None
        inside = [once[i] if i in once else sets(i) for i in range(len(node.parts))]
        return base.select(*keys, node.wrap(join(inside)).alias("__x")), keys

    out, keys = build(template, [])
    return out.select(*keys, F.col("__x").alias("xml"))
