"""Queries over sources, sinks, user functions and streams."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from docrel.functions.udfs import DocumentNodes, canonical_udf, xml_agg
from docrel.load.store import shared_folder
from docrel.mapping.nested import load_nested
from docrel.query.ast import path
from docrel.query.emit import to_sql
from docrel.query.resolve import resolve
from docrel.sources import formats
from docrel.streaming import streams
from docrel.workloads import families as fam

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return add


def _folder(spark: SparkSession) -> str:
    return f"{shared_folder(spark)}/io-{uuid.uuid4().hex}"


def _t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


_OFFERS = "SELECT p_partkey * 10 + 1 AS doc_id, p_name || '#' || p_partkey AS offername FROM part"


@query("scan_xml_rowtag", "SELECT p_name || '#' || p_partkey AS offername FROM part")
def scan_xml_rowtag(spark, d):
    f = _folder(spark)
    formats.write_document_files(fam.twin_docs(spark, d), f, "documents")
    return formats.read_xml_rows(spark, f, "offer", "offername string")


@query("scan_text_docs", "SELECT count(DISTINCT conv_id) AS docs, count(*) AS messages FROM conversations")
def scan_text_docs(spark, d):
    """One document per line of text files."""
    f = _folder(spark)
    formats.write_document_files(fam.thread_docs(spark, d), f)
    docs = formats.read_document_lines(spark, f)
    return docs.agg(F.count("*").alias("docs"), F.sum(F.regexp_count("xml", F.lit("<message>"))).alias("messages"))


@query("scan_json_csv_orc", "SELECT fmt, n_nationkey, n_name, n_regionkey FROM nation, (VALUES ('json'), ('csv'), ('orc')) v(fmt)")
def scan_json_csv_orc(spark, d):
    f, n = _folder(spark), _t(spark, d, "nation")
    out = None
    for fmt in ("json", "csv", "orc"):
        n.write.format(fmt).save(f"{f}/{fmt}")
        got = spark.read.format(fmt).schema(n.schema).load(f"{f}/{fmt}").withColumn("fmt", F.lit(fmt))
        out = got if out is None else out.unionByName(got)
    return out


@query("scan_docs_source", "SELECT p_partkey * 10 + 1 AS doc_id FROM part")
def scan_docs_source(spark, d):
    f = _folder(spark)
    fam.twin_docs(spark, d).where("root = 'offer'").select("doc_id", "xml").write.parquet(f)
    spark.dataSource.register(formats.DocumentSource)
    return spark.read.format("docrel_docs").load(f).select("doc_id")


@query("sink_xml_roundtrip", "SELECT r_regionkey, r_name FROM region")
def sink_xml_roundtrip(spark, d):
    f, r = _folder(spark), _t(spark, d, "region")
    formats.write_xml(r, f, "regions", "region")
    return spark.read.format("xml").option("rowTag", "region").schema(r.schema).load(f)


@query("sink_bucketed")
def sink_bucketed(spark, d):
    """Exchanges of the parent-child join over bucketed relations: none beyond the read."""
    from docrel.metrics.audit import audit
    from docrel.query.emit import run

    s = fam.store(spark, d, "twin", "shared")
    a = audit(run(path("tender").child("vendor").get("title", "label", var=0).get("name", "ident", "legalname").query, s))
    return spark.createDataFrame([(a["joins"], a["exchanges"], a["broadcasts"])], "joins int, exchanges int, broadcasts int")


query("project_prune", f"WITH o AS ({_OFFERS}) SELECT offername FROM o")(lambda spark, d: fam.store(spark, d, "twin", "hybrid").frame("offer").select("offername"))
query("filter_inlined", "SELECT p_partkey * 10 + 1 AS doc_id FROM part, (SELECT count(*) AS k FROM supplier) WHERE p_partkey % k = 4")(lambda spark, d: fam.store(spark, d, "twin", "hybrid").frame("offer").where("vendor__ident__legalname = 'Supplier#000000004'").select("doc_id"))
query("filter_null_absent", "SELECT count(*) FILTER (p_partkey % k % 3 = 0) AS absent, 0::BIGINT AS empty FROM part, (SELECT count(*) AS k FROM supplier)")(lambda spark, d: fam.store(spark, d, "twin", "hybrid").frame("offer").agg(F.count_if(F.col("vendor__ident__alias").isNull()).alias("absent"), F.count_if(F.col("vendor__ident__alias") == "").alias("empty")))
query("project_nested", "SELECT 'o' || o_orderkey AS order_id, strftime(o_orderdate, '%Y-%m-%d') AS d FROM orders")(lambda spark, d: load_nested(fam.commerce_docs(spark, d), fam.simple_dtd("commerce"), "customer").select(F.explode(F.transform("order", lambda o: F.struct(o["_id"].alias("order_id"), o["date"].alias("d")))).alias("x")).select("x.*"))
query("join_code_filtered", "SELECT p_partkey * 10 + 1 AS doc_id FROM part")(lambda spark, d: (lambda s: s.frame("offer").alias("o").join(s.frame("vendor").alias("v"), F.expr("v.doc_id = o.doc_id AND v.parent = o.id AND v.code = 0")).select("o.doc_id"))(fam.store(spark, d, "twin", "shared")))


@query("udtf_nodes", "SELECT 'message' AS label, count(*) AS n FROM conversations UNION ALL SELECT 'reply', count(*) - count(DISTINCT conv_id) FROM conversations")
def udtf_nodes(spark, d):
    spark.udtf.register("document_nodes", DocumentNodes)
    fam.thread_docs(spark, d).createOrReplaceTempView("thread_documents")
    return spark.sql("SELECT n.label, count(*) AS n FROM thread_documents t, LATERAL document_nodes(t.xml) n WHERE n.label IN ('message', 'reply') GROUP BY n.label")


@query("udf_canonical", "SELECT count(*) AS docs, count(*) AS same FROM supplier")
def udf_canonical(spark, d):
    v = fam.vendors(spark, d)
    return v.agg(F.count("*").alias("docs")).crossJoin(v.where(canonical_udf(F.concat(F.lit(" "), F.replace("vendor", F.lit("<ident>"), F.lit("\n <ident>")))) == F.col("vendor")).agg(F.count("*").alias("same")))


@query("udaf_xml_agg", "SELECT n_regionkey, string_agg('<n>' || n_name || '</n>', '' ORDER BY '<n>' || n_name || '</n>') AS xml FROM nation GROUP BY n_regionkey")
def udaf_xml_agg(spark, d):
    return _t(spark, d, "nation").withColumn("x", F.expr("concat('<n>', n_name, '</n>')")).groupBy("n_regionkey").agg(xml_agg("x").alias("xml"))


@query("udaf_listagg", "SELECT n_regionkey, string_agg('<n>' || n_name || '</n>', '' ORDER BY '<n>' || n_name || '</n>') AS xml FROM nation GROUP BY n_regionkey")
def udaf_listagg(spark, d):
    _t(spark, d, "nation").createOrReplaceTempView("nation")
    return spark.sql("SELECT n_regionkey, listagg(concat('<n>', n_name, '</n>')) WITHIN GROUP (ORDER BY concat('<n>', n_name, '</n>')) AS xml FROM nation GROUP BY n_regionkey")


@query("sql_path_function", f"WITH o AS ({_OFFERS}) SELECT count(*) AS n FROM o")
def sql_path_function(spark, d):
    """A path query named as a view and used in SQL text."""
    s = fam.store(spark, d, "twin", "shared")
    (plan,) = resolve(path("offer").child("vendor").get("name", "ident", "legalname").query, s.mapping)
    spark.sql(f"CREATE OR REPLACE TEMP VIEW offer_vendors AS {to_sql(plan, s.views())}")
    return spark.sql("SELECT count(*) AS n FROM offer_vendors")


# batch counterparts of the streams; tests compare them with the streams themselves
_WIN = "SELECT time_bucket(INTERVAL {w}, ts) AS start, time_bucket(INTERVAL {w}, ts) + INTERVAL {w} AS \"end\", event_type, count(*) AS n, sum(value::DECIMAL(18,2))::DOUBLE AS total FROM events GROUP BY ALL"
query("stream_tumbling", _WIN.format(w="1 HOUR"))(lambda spark, d: streams.windowed(_t(spark, d, "events")))
query("stream_sliding", "SELECT s AS start, s + INTERVAL 1 HOUR AS \"end\", event_type, count(*) AS n, sum(value::DECIMAL(18,2))::DOUBLE AS total FROM (SELECT *, unnest([time_bucket(INTERVAL 15 MINUTE, ts) - INTERVAL 15 MINUTE * i for i in range(4)]) AS s FROM events) GROUP BY ALL")(lambda spark, d: streams.windowed(_t(spark, d, "events"), "1 hour", "15 minutes"))
_GAP = "WITH a AS (SELECT *, ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE AS fresh FROM events), b AS (SELECT *, count(*) FILTER (coalesce(fresh, TRUE)) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS g FROM a)"
query("stream_session", f"{_GAP} SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS \"end\", count(*) AS n FROM b GROUP BY user_id, g")(lambda spark, d: streams.sessions(_t(spark, d, "events")))
query("stream_late", "WITH x AS (SELECT *, max(ts) OVER (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS seen FROM events) SELECT user_id, count(*) FILTER (ts < seen - INTERVAL 120 MINUTE) AS late, count(*) AS n FROM x GROUP BY user_id")(lambda spark, d: streams.late_split(_t(spark, d, "events"), 120))
query("stream_dedup", "SELECT count(DISTINCT text) AS texts FROM documents")(lambda spark, d: _t(spark, d, "documents").dropDuplicates(["text"]).agg(F.count("*").alias("texts")))
