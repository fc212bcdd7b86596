"""Relations on disk: one Parquet table, partitioned by relation, bucketed and sorted by document.

Every edge and every reference of the data model stays inside a document, so
equal buckets on doc_id make all parent-child joins free of shuffles.  Documents
move once, to their bucket, and are parsed and written by the same tasks: the
rows of all relations need no shuffle and no second write.  A relation is a
partition of the table; its columns are read alone.
"""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from docrel.load.shred import rejected, relation_frame, shred
from docrel.mapping.base import Mapping

_loaded: dict[tuple, Store] = {}


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir of the session.  A folder of this machine serves local sessions only; a cluster without the setting raises."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = spark.conf.get("spark.checkpoint.dir", None)
        if named is None and not (sc.master == "local" or sc.master.startswith("local[")):
            raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="docrel-"))
    return sc.getCheckpointDir()


def remove_folder(spark: SparkSession, folder: str) -> None:
    """Delete a folder of intermediate files, wherever it is."""
    p = spark._jvm.org.apache.hadoop.fs.Path(folder)
    p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)


@dataclass
class Store:
    """Loaded relations of one mapping.  Relations that are arrays in another one's rows have no frame of their own; ``rows`` shows them as if."""

    mapping: Mapping
    frames: dict[str, DataFrame]
    tables: dict[str, str]
    bad: DataFrame
    folder: str | None = None
    _most: list[int] = field(default_factory=list)

    def frame(self, relation: str) -> DataFrame:
        return self.frames[relation]

    def rows(self, relation: str) -> DataFrame:
        """The relation's rows with parent and code, arrays unfolded."""
        if not self.mapping.relations[relation].nested:
            return self.frames[relation]
        e = next(e for e in self.mapping.edges.values() if e.nest and self.mapping.occurrences[e.target].relation == relation)
        host = self.rows(self.mapping.occurrences[e.source].relation)
        items = host.select("doc_id", F.col("id").alias("parent"), F.explode(F.col(f"`{self.mapping.nest_column(e)}`")).alias("x"))
        return items.select("doc_id", "x.id", "parent", F.lit(0).alias("code"), *[F.col(f"x.`{c}`") for c in items.schema["x"].dataType.names if c != "id"])

    def views(self) -> dict[str, str]:
        """Relation → name usable in SQL text."""
        return {r: f"`{t}`" for r, t in self.tables.items()}

    def most_nodes(self) -> int:
        """Upper bound of a document's nodes: keys are preorder numbers.  One pass over narrow columns, once."""
        if not self._most:
            tops = [f.agg(F.max("id").alias("m")) for f in self.frames.values()]
            every = tops[0]
            for t in tops[1:]:
                every = every.unionByName(t)
            self._most.append((every.agg(F.max("m")).first()[0] or 0) + 1)
        return self._most[0]

    def documents_above(self, nodes: int) -> DataFrame:
        """doc_id of documents with more nodes than that."""
        out = None
        for f in self.frames.values():
            mine = f.where(F.col("id") >= nodes).select("doc_id")
            out = mine if out is None else out.unionByName(mine)
        return out.distinct()


def load(docs: DataFrame, mapping: Mapping, buckets: int | None = None) -> Store:
    """Shred and save; returns frames over the bucketed table."""
    if mapping.status != "finished":
        raise ValueError("the schema generator did not finish")
    spark = docs.sparkSession
    # joins are on (doc_id, key): buckets on doc_id alone may serve them
    spark.conf.set("spark.sql.requireAllClusterKeysForCoPartition", "false")
    # a union of bucketed relations must not claim their buckets: grouped maps over it would meet unequal numbers of partitions
    spark.conf.set("spark.sql.unionOutputPartitioning", "false")
    name = uuid.uuid4().hex
    folder = f"{shared_folder(spark)}/relations-{name}"
    n = buckets or max(1, min(20_000, int(spark.conf.get("spark.sql.shuffle.partitions"))))
    flat = f"rel_{name[:12]}"
    tagged = shred(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "xml").repartition(n, "doc_id"), mapping)
    tagged.write.partitionBy("rel").bucketBy(n, "doc_id").sortBy("doc_id", "id").option("path", f"{folder}/flat").format("parquet").saveAsTable(flat)
    stored = spark.table(flat)
    if not any(r.nested for r in mapping.relations.values()):
        return _store(stored, mapping, flat, folder)
    frames, tables = {}, {}
    for i, (r, rel) in enumerate(mapping.relations.items()):
        if not rel.nested:
            tables[r] = f"{flat}_{i}"
            with_arrays(stored, mapping, r).write.bucketBy(n, "doc_id").sortBy("doc_id", "id").option("path", f"{folder}/{i}").format("parquet").saveAsTable(tables[r])
            frames[r] = spark.table(tables[r])
    return Store(mapping, frames, tables, rejected(stored), folder)


def with_arrays(tagged: DataFrame, mapping: Mapping, relation: str) -> DataFrame:
    """A relation's rows with its sets as arrays in document order: each set is one aggregation by the rows' own buckets."""
    out = relation_frame(tagged, mapping, relation)
    for e in mapping.sets_of(relation):
        child = with_arrays(tagged, mapping, mapping.occurrences[e.target].relation)
        inner = [c for c in child.columns if c not in ("doc_id", "parent", "code")]
        item = F.struct(F.col("id"), *[F.col(f"`{c}`") for c in inner if c != "id"])
        sets = child.groupBy("doc_id", F.col("parent").alias("id")).agg(F.sort_array(F.collect_list(item)).alias(mapping.nest_column(e)))
        out = out.join(sets, ["doc_id", "id"], "left")
    return out


def _store(tagged: DataFrame, mapping: Mapping, name: str, folder: str | None) -> Store:
    frames = {r: with_arrays(tagged, mapping, r) for r, rel in mapping.relations.items() if not rel.nested}
    tables = {}
    for i, (r, f) in enumerate(frames.items()):
        tables[r] = f"{name}_{i}"
        f.createOrReplaceTempView(tables[r])
    return Store(mapping, frames, tables, rejected(tagged), folder)


PACK_BITS = 20


def packed_keys(rel: DataFrame) -> DataFrame:
    """Single-column keys: doc_id * 2^20 + preorder number as ``key`` and ``parent_key``; a document with more nodes raises."""
    pack = lambda c: F.expr(f"CASE WHEN {c} IS NULL THEN NULL WHEN {c} < {1 << PACK_BITS} THEN doc_id * {1 << PACK_BITS} + {c} ELSE raise_error('the document has too many nodes for packed keys') END")
    out = rel.withColumn("key", pack("id"))
    return out.withColumn("parent_key", pack("parent")) if "parent" in rel.columns else out


def load_lazily(docs: DataFrame, mapping: Mapping) -> Store:
    """The same relations as views over the shredder, for one-off use and streams' batches."""
    return _store(shred(docs, mapping), mapping, f"lazy_{uuid.uuid4().hex[:12]}", None)


def drop(store: Store) -> None:
    """Forget a store's tables and views and delete its files."""
    spark = next(iter(store.frames.values())).sparkSession
    for t in {*store.tables.values(), *(t.rsplit("_", 1)[0] for t in store.tables.values())}:
        if not spark.catalog.dropTempView(t):
            spark.sql(f"DROP TABLE IF EXISTS `{t}`")
    if store.folder:
        remove_folder(spark, store.folder)
    for k in [k for k, v in _loaded.items() if v is store]:
        del _loaded[k]


def cached(spark: SparkSession, key: tuple, make) -> Store:
    """One load per application and key."""
    k = (spark.sparkContext.applicationId, *key)
    if k not in _loaded:
        _loaded[k] = make()
    return _loaded[k]
