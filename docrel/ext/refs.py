"""Untyped references: the id registry, its two ways of being followed, and closures over cyclic references."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docrel.load.store import Store, shared_folder


def id_registry(store: Store) -> DataFrame:
    """(doc_id, ref, relation, occ, id) of every ID attribute value."""
    m, parts = store.mapping, []
    for o in m.occurrences:
        for a in m.dtd.elements[o.element].attributes:
            if a.kind == "ID":
                c = m.attribute_column(o.id, a.name)
                parts.append(store.rows(o.relation).where(F.col(f"`{c}`").isNotNull()).select("doc_id", F.col(f"`{c}`").alias("ref"), F.lit(o.relation).alias("relation"), F.lit(o.id).alias("occ"), "id"))
    return reduce(DataFrame.unionByName, parts)


def follow(store: Store, refs: DataFrame, column: str, strategy: str = "registry", scope: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``refs`` joined to what ``column`` points at: adds relation, occ and target_id.

    'registry' is one join; 'per_type' is a union of one join per possible
    target type, the cost that the registry removes.
    """
    left = refs.withColumn("ref", F.col(column)).where("ref IS NOT NULL")
    keys = [*scope, "ref"]
    if strategy == "registry":
        return left.join(id_registry(store).withColumnRenamed("id", "target_id").drop(*({"doc_id"} - set(scope))), keys)
    m, parts = store.mapping, []
    for o in m.occurrences:
        for a in m.dtd.elements[o.element].attributes:
            if a.kind == "ID":
                c = m.attribute_column(o.id, a.name)
                right = store.rows(o.relation).where(F.col(f"`{c}`").isNotNull()).select(*scope, F.col(f"`{c}`").alias("ref"), F.lit(o.relation).alias("relation"), F.lit(o.id).alias("occ"), F.col("id").alias("target_id"))
                parts.append(left.join(right, keys))
    return reduce(DataFrame.unionByName, parts)


def follow_closure(edges: DataFrame, starts: DataFrame) -> DataFrame:
    """(start, node) reachable over (source, target) references that may be cyclic: semi-naive rounds with set semantics, a checkpoint per round."""
    shared_folder(edges.sparkSession)
    seen = starts.select(F.col("node").alias("start"), "node").distinct().checkpoint()
    frontier = seen
    while True:
        new = frontier.join(edges, F.col("node") == F.col("source")).select("start", F.col("target").alias("node")).distinct().join(seen, ["start", "node"], "left_anti").checkpoint()
        if new.isEmpty():
            return seen
        seen = seen.unionByName(new).checkpoint()
        frontier = new
