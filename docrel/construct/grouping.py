"""Grouped results: an outer element per key, inner ones in order.

'hash' aggregates inside out; 'sort' partitions by the outer key, sorts inside
partitions and streams tags at key changes with memory for one open element;
'auto' takes the sort path when the greatest group exceeds a bound.  Both leave
a null item out, write a null key as an empty one apart from the empty text's
own, and give the same rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docrel.construct.tagger import element, escape
from docrel.load.shred import escape as escape_text

GROUP_BOUND = 1_000_000


def group_tag(df: DataFrame, outer: str, inner: str, item: str, tags: tuple[str, str, str], strategy: str = "hash", item_tag: str | None = None, bound: int = GROUP_BOUND) -> DataFrame:
    """(outer, xml): <t0><key/>...<t1 kind=...>items</t1>...</t0> with inner groups and items sorted.

    ``tags`` are the outer element, the inner element and the item element;
    ``item_tag`` names a column that gives the item's tag instead.
    """
    if strategy == "auto":
        top = df.groupBy(outer).count().agg(F.max("count")).first()[0] or 0
        strategy = "sort" if top > bound else "hash"
    if strategy == "hash":
        one = element(F.col(item_tag) if item_tag else tags[2], F.col(item))
        parts = df.select(outer, inner, F.col(item).alias("__i"), one.alias("__x"))
        level = parts.groupBy(outer, inner).agg(F.expr("array_join(transform(sort_array(collect_list(struct(__i, __x))), s -> s.__x), '')").alias("__xs"))
        level = level.select(outer, inner, F.concat(F.lit(f"<{tags[1]} name=\""), F.replace(escape(F.coalesce(inner, F.lit(""))), F.lit('"'), F.lit("&quot;")), F.lit('">'), F.col("__xs"), F.lit(f"</{tags[1]}>")).alias("__g"))
        out = level.groupBy(outer).agg(F.expr(f"array_join(transform(sort_array(collect_list(struct({inner}, __g))), s -> s.__g), '')").alias("__gs"))
        return out.select(outer, F.concat(F.lit(f"<{tags[0]}><key>"), escape(F.coalesce(outer, F.lit(""))), F.lit("</key>"), F.col("__gs"), F.lit(f"</{tags[0]}>")).alias("xml"))
    t0, t1, t2 = tags
    columns = [outer, inner, item, *([item_tag] if item_tag else [])]
    parts = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    tail = [item_tag] if item_tag else []

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key = kind = None
        open_ = False
        buf: list[str] = []
        keys: list[str] = []
        texts: list[str] = []

        def close() -> None:
            nonlocal open_
            if open_:
                buf.append(f"</{t1}></{t0}>")
                keys.append(key)
                texts.append("".join(buf))
                buf.clear()
            open_ = False

        for batch in batches:
            cols = [c.to_pylist() for c in batch.columns]
            for k, i, v, *t in zip(*cols):
                if not open_ or k != key:
                    close()
                    key, kind, open_ = k, i, True
                    buf.append(f'<{t0}><key>{escape_text(k or '')}</key><{t1} name="{escape_text(i or '', True)}">')
                elif i != kind:
                    buf.append(f'</{t1}><{t1} name="{escape_text(i or '', True)}">')
                    kind = i
                name = t[0] if t else t2
                if v is not None and name is not None:
                    buf.append(f"<{name}>{escape_text(v)}</{name}>")
            if keys:
                yield pa.RecordBatch.from_arrays([pa.array(keys, pa.string()), pa.array(texts, pa.string())], names=[outer, "xml"])
                keys.clear(), texts.clear()
        close()
        yield pa.RecordBatch.from_arrays([pa.array(keys, pa.string()), pa.array(texts, pa.string())], names=[outer, "xml"])

    return df.select(*columns).repartition(parts, outer).sortWithinPartitions(outer, inner, item, *tail).mapInArrow(scan, f"`{outer}` string, xml string")
