"""Physical audit, storage, replication, and advice on mappings."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from docrel.dtd.model import SimpleDtd
from docrel.load.store import Store
from docrel.mapping.plans import NODE_BUDGET, PLANNERS
from docrel.metrics.joincost import cost
from docrel.query.ast import PathQuery
from docrel.query.resolve import resolve


def audit(df: DataFrame) -> dict[str, int]:
    """Joins of the optimised plan, exchanges and codegen spans of the physical one."""
    q = df._jdf.queryExecution()
    logical, physical = q.optimizedPlan().toString(), q.executedPlan().toString()
    return {
        "joins": len(re.findall(r"^\W*Join\b", logical, flags=re.M)),
        "scans": len(re.findall(r"\bFileScan\b", physical)),
        "exchanges": len(re.findall(r"\bExchange (?:hash|range|Round|Single)", physical)),
        "broadcasts": len(re.findall(r"BroadcastExchange", physical)),
        "python": len(re.findall(r"MapInArrow|ArrowEvalPython|MapInPandas|FlatMapGroupsIn", physical)),
    }


def storage(store: Store) -> DataFrame:
    """relation, columns, rows, nulls (share of null values): one aggregation per relation."""
    from functools import reduce

    parts = []
    for name, f in store.frames.items():
        cols = [c for c in f.columns if c not in ("doc_id", "id")]
        nulls = sum((F.sum(F.col(f"`{c}`").isNull().cast("long")) for c in cols), F.lit(0))
        parts.append(f.agg(F.count("*").alias("n"), nulls.alias("x")).select(F.lit(store.mapping.method).alias("mapping"), F.lit(name).alias("relation"), F.lit(len(cols)).alias("columns"), F.col("n").alias("rows"), F.round(F.coalesce(F.col("x") / (F.col("n") * len(cols)), F.lit(0.0)), 6).alias("null_share")))
    return reduce(DataFrame.unionByName, parts)


def storage_bytes(store: Store) -> dict[str, int]:
    """Relation → bytes of its files."""
    spark, out = next(iter(store.frames.values())).sparkSession, {}
    for name, frame in store.frames.items():
        out[name] = 0
        for f in frame.inputFiles():
            p = spark._jvm.org.apache.hadoop.fs.Path(f)
            if f"/rel={list(store.mapping.relations).index(name)}/" in f or "/rel=" not in f:
                out[name] += p.getFileSystem(spark._jsc.hadoopConfiguration()).getFileStatus(p).getLen()
    return out


def replication(store: Store, element: str, attribute: str) -> DataFrame:
    """mapping, copies, distinct: stored instances of an element against distinct ids."""
    from functools import reduce

    m = store.mapping
    parts = []
    for o in m.starts(element):
        c = m.attribute_column(o, attribute)
        parts.append(store.rows(m.occurrences[o].relation).where(F.col(f"`{c}`").isNotNull()).select(F.lit(m.occurrences[o].relation).alias("host"), F.col(f"`{c}`").alias("v")))
    every = reduce(DataFrame.unionByName, parts)
    return every.agg(F.count("*").alias("copies"), F.countDistinct("v").alias("distinct_ids"), F.countDistinct("host").alias("hosts")).select(F.lit(m.method).alias("mapping"), "copies", "distinct_ids", "hosts")


def advise(dtd: SimpleDtd, workload: list[tuple[PathQuery, float]] | None = None, budget: int = NODE_BUDGET) -> list[tuple[str, float]]:
    """Mappings by weighted total joins of a workload, or of paths of length 3 without one; least first."""
    out = []
    for name, plan in PLANNERS.items():
        m = plan(dtd, budget=budget) if name == "basic" else plan(dtd)
        if m.status != "finished":
            continue
        joins = sum(w * sum(len(p.joins) for p in resolve(q, m)) for q, w in workload) if workload else cost(m, 3).total_joins or 0.0
        out.append((name, float(joins)))
    return sorted(out, key=lambda x: x[1])
