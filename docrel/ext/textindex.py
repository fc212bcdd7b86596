"""Structure and word index over uninterpreted fragments, and flexible comparison."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from docrel.mapping.base import shadow_column
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fragment_index(rel: DataFrame, column: str) -> DataFrame:
    """(tag_path, token, doc_id, id) of every distinct word of a fragment column, '' as path for text outside tags."""
    import re

    piece = re.compile(r"<(/?)([\w:\-]+)[^>]*?(/?)>|([^<]+)")
    word = re.compile(r"\w+")

    def work(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows: list[tuple] = []
            for doc, id_, text in zip(*(batch.column(i).to_pylist() for i in range(3))):
                found, trail = set(), []
                for close, tag, empty, body in piece.findall(text or ""):
                    if body:
                        p = "/".join(trail)
                        found |= {(p, w) for w in word.findall(body.lower())}
                    elif close:
                        if trail:
                            trail.pop()
                    elif not empty:
                        trail.append(tag)
                rows += [(p, w, doc, id_) for p, w in sorted(found)]
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate((pa.string(), pa.string(), pa.int64(), pa.int64()))], names=["tag_path", "token", "doc_id", "id"])

    return rel.select("doc_id", "id", F.col(f"`{column}`")).mapInArrow(work, "tag_path string, token string, doc_id long, id long")


def any_search(rel: DataFrame, column: str, word: str, tag: str | None = None, index: DataFrame | None = None) -> DataFrame:
    """Rows whose fragment has a word (below a tag): by a semi-join with the index, or by a scan without one."""
    if index is not None:
        hit = index.where(F.col("token") == word.lower())
        if tag:
            hit = hit.where((F.col("tag_path") == tag) | F.col("tag_path").endswith("/" + tag))
        return rel.join(hit.select("doc_id", "id").distinct(), ["doc_id", "id"], "left_semi")
    w = r"(?i)(?<!\w)" + word + r"(?!\w)"
    if tag:
        return rel.where(F.col(f"`{column}`").rlike(f"(?i)<{tag}(?:\\s[^>]*)?>[^<]*(?<!\\w){word}(?!\\w)"))
    return rel.where(F.regexp_replace(F.col(f"`{column}`"), "<[^>]*>", " ").rlike(w))


def flex_cmp(column: Column, op: str, literal, fmt: str | None = None, on_error: str = "null") -> Column:
    """Compare text by the literal's type: numbers as decimals, dates as timestamps, else as text; junk gives null (or false)."""
    import datetime

    if isinstance(literal, (datetime.date, datetime.datetime)):
        left = F.try_to_timestamp(column, F.lit(fmt)) if fmt else F.try_to_timestamp(column)
        right = F.lit(literal).cast("timestamp")
    elif isinstance(literal, (int, float)):
        left, right = column.try_cast("double"), F.lit(float(literal))
    else:
        left, right = column, F.lit(literal)
    out = {"=": left == right, "<>": left != right, "<": left < right, "<=": left <= right, ">": left > right, ">=": left >= right}[op]
    return F.coalesce(out, F.lit(False)) if on_error == "false" else out


def flex_where(rel: DataFrame, column: str, op: str, literal, fmt: str | None = None) -> DataFrame:
    """Rows of a relation whose text compares with a literal; a number is compared with the shadow column where loading made one, so that files are skipped by its statistics."""
    if isinstance(literal, (int, float)) and shadow_column(column) in rel.columns:
        return rel.where(flex_cmp(F.col(f"`{shadow_column(column)}`"), op, literal))
    return rel.where(flex_cmp(F.col(f"`{column}`"), op, literal, fmt))


def typed_shadow(rel: DataFrame, column: str) -> DataFrame:
    """Adds the number column to a relation that was loaded without one."""
    return rel.withColumn(shadow_column(column), F.col(f"`{column}`").try_cast("double"))
