"""Relational operators around the document methods: joins, aggregates, windows, set operations, functions.

Each is a registered query with DuckDB SQL.  They are declared with the
DataFrame API and left to the optimiser; hints name a strategy only where the
query is about that strategy.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


class Tables:
    """Attribute access to the given tables."""

    def __init__(self, spark: SparkSession, sf_dir: str):
        self.spark, self.sf_dir = spark, sf_dir

    def __getattr__(self, name: str) -> DataFrame:
        return self.spark.read.parquet(f"{self.sf_dir}/{name}.parquet")


def op(name: str, sql: str | None, f: Callable[[Tables], DataFrame]) -> None:
    QUERIES[name] = lambda spark, sf_dir: f(Tables(spark, sf_dir))
    if sql:
        ORACLES[name] = sql


# projection and filter
op("scan_parquet", "SELECT p_partkey, p_name FROM part", lambda t: t.part.select("p_partkey", "p_name"))
op(
    "filter_pred_mix",
    "SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' ELSE 'large' END AS bin FROM part WHERE p_size BETWEEN 5 AND 40 AND p_brand IN ('Brand#1', 'Brand#2') AND p_name LIKE '%ring%' OR regexp_matches(p_type, '^ECO') AND p_size IS NOT DISTINCT FROM 7",
    lambda t: t.part.where((F.col("p_size").between(5, 40) & F.col("p_brand").isin("Brand#1", "Brand#2") & F.col("p_name").like("%ring%")) | (F.col("p_type").rlike("^ECO") & F.col("p_size").eqNullSafe(7))).select("p_partkey", F.when(F.col("p_size") < 10, "small").otherwise("large").alias("bin")),
)
# joins
_OL = lambda t, how=None, hint=None: t.orders.join(t.lineitem.hint(hint) if hint else t.lineitem, F.expr("o_orderkey = l_orderkey"), how or "inner")
_OL_SQL = "SELECT o_orderkey, l_linenumber, l_partkey FROM orders JOIN lineitem ON o_orderkey = l_orderkey"
for _n, _h in (("join_smj", "merge"), ("join_shuffle_hash", "shuffle_hash")):
    op(_n, _OL_SQL, lambda t, h=_h: _OL(t, hint=h).select("o_orderkey", "l_linenumber", "l_partkey"))
op("join_broadcast", "SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey", lambda t: t.customer.join(F.broadcast(t.nation), F.expr("c_nationkey = n_nationkey")).join(F.broadcast(t.region), F.expr("n_regionkey = r_regionkey")).select("c_custkey", "n_name", "r_name"))
op("join_left", "SELECT o_orderkey, l_partkey FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey", lambda t: _OL(t, "left").select("o_orderkey", "l_partkey"))
op("join_right", "SELECT o_orderkey, l_partkey FROM lineitem RIGHT JOIN orders ON o_orderkey = l_orderkey", lambda t: t.lineitem.join(t.orders, F.expr("o_orderkey = l_orderkey"), "right").select("o_orderkey", "l_partkey"))
op("join_full", "SELECT s_suppkey, n_name FROM supplier FULL JOIN nation ON s_nationkey = n_nationkey", lambda t: t.supplier.join(t.nation, F.expr("s_nationkey = n_nationkey"), "full").select("s_suppkey", "n_name"))
op("join_semi", "SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 49)", lambda t: t.orders.join(t.lineitem.where("l_quantity > 49"), F.expr("o_orderkey = l_orderkey"), "left_semi").select("o_orderkey"))
op("join_anti", "SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)", lambda t: t.orders.join(t.lineitem, F.expr("o_orderkey = l_orderkey"), "left_anti").select("o_orderkey"))
op("join_cross_mvd", "SELECT n_nationkey, c_custkey, s_suppkey FROM nation JOIN customer ON c_nationkey = n_nationkey JOIN supplier ON s_nationkey = n_nationkey", lambda t: t.nation.join(t.customer, F.expr("c_nationkey = n_nationkey")).join(t.supplier, F.expr("s_nationkey = n_nationkey")).select("n_nationkey", "c_custkey", "s_suppkey"))
op(
    "join_theta",
    "SELECT p_partkey FROM part JOIN (SELECT p_type AS ty, avg(p_retailprice) AS m FROM part GROUP BY p_type) a ON p_type = ty AND p_retailprice < m",
    lambda t: t.part.join(F.broadcast(t.part.groupBy(F.col("p_type").alias("ty")).agg(F.avg("p_retailprice").alias("m"))), (F.col("p_type") == F.col("ty")) & (F.col("p_retailprice") < F.col("m"))).select("p_partkey"),
)


def _range(t: Tables) -> DataFrame:
    """Range join on day buckets: each span is exploded to the days it touches, so the join is an equi-join plus a residual test."""
    e = t.events
    span = e.groupBy("user_id", F.to_date("ts").alias("d")).agg(F.min("ts").alias("a"), F.max("ts").alias("b")).withColumn("day", F.explode(F.sequence(F.to_date("a"), F.to_date("b"))))
    hit = e.select("event_id", "ts", F.col("user_id").alias("other"), F.to_date("ts").alias("day")).join(span, "day").where("ts BETWEEN a AND b AND other <> user_id")
    return hit.select("event_id", "user_id")


op("join_range", "SELECT event_id, s.user_id FROM (SELECT user_id, ts::DATE AS d, min(ts) AS a, max(ts) AS b FROM events GROUP BY user_id, ts::DATE) s JOIN events e ON e.ts BETWEEN a AND b AND e.user_id <> s.user_id", _range)


def _asof(t: Tables) -> DataFrame:
    """As-of join in one shuffle: one pass over both kinds of rows, last non-null so far."""
    w = W.partitionBy("user_id").orderBy("ts", F.expr("event_type = 'purchase'")).rowsBetween(W.unboundedPreceding, 0)
    e = t.events.where(F.col("event_type").isin("view", "purchase"))
    return e.withColumn("view_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)).where("event_type = 'purchase'").select("event_id", "view_id")


op("join_asof", "SELECT p.event_id, v.event_id AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') v ON p.user_id = v.user_id AND p.ts >= v.ts", _asof)
op(
    "join_self_parent",
    "SELECT a.p_partkey, ((a.j - 1) // 4 - 1) // 4 AS grand FROM (SELECT p_partkey, p_partkey % 256 AS j FROM part) a WHERE j > 4",
    lambda t: (lambda p: p.alias("a").join(p.alias("b"), F.expr("a.block = b.block AND b.j = (a.j - 1) div 4 AND a.j > 0")).join(p.alias("c"), F.expr("b.block = c.block AND c.j = (b.j - 1) div 4 AND b.j > 0")).select("a.p_partkey", F.col("c.j").alias("grand")))(t.part.selectExpr("p_partkey", "p_partkey div 256 AS block", "p_partkey % 256 AS j")),
)
# aggregation
op("agg_children_per_parent", "SELECT l_orderkey, count(*) AS n, min(l_suppkey) AS lo, max(l_suppkey) AS hi FROM lineitem GROUP BY l_orderkey", lambda t: t.lineitem.groupBy("l_orderkey").agg(F.count("*").alias("n"), F.min("l_suppkey").alias("lo"), F.max("l_suppkey").alias("hi")))
op("agg_sort_strings", "SELECT p_partkey // 256 AS block, max(p_name || '#' || p_partkey) AS label FROM part GROUP BY ALL", lambda t: t.part.groupBy(F.expr("p_partkey div 256").alias("block")).agg(F.max(F.expr("concat(p_name, '#', p_partkey)")).alias("label")))
op("agg_max_by", "SELECT c_nationkey, arg_max(c_name, c_custkey) AS last_name FROM customer GROUP BY c_nationkey", lambda t: t.customer.groupBy("c_nationkey").agg(F.max_by("c_name", "c_custkey").alias("last_name")))
op("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS n FROM lineitem GROUP BY l_returnflag", lambda t: t.lineitem.groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("n")))
op("agg_approx_distinct", None, lambda t: t.lineitem.groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("n")))
op("agg_filter", "SELECT l_returnflag, count(*) FILTER (l_quantity > 25) AS many, sum(l_quantity) FILTER (l_linenumber = 1) AS first_q FROM lineitem GROUP BY l_returnflag", lambda t: t.lineitem.groupBy("l_returnflag").agg(F.count_if(F.col("l_quantity") > 25).alias("many"), F.sum(F.when(F.col("l_linenumber") == 1, F.col("l_quantity"))).alias("first_q")))
op("agg_collect", "SELECT o_custkey, string_agg(o_orderkey::VARCHAR, ',' ORDER BY o_orderkey) AS orders FROM orders GROUP BY o_custkey", lambda t: t.orders.groupBy("o_custkey").agg(F.expr("array_join(array_sort(collect_list(o_orderkey)), ',')").alias("orders")))
_BAL = "FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
_bal = lambda t: t.customer.join(F.broadcast(t.nation), F.expr("c_nationkey = n_nationkey")).join(F.broadcast(t.region), F.expr("n_regionkey = r_regionkey")).withColumn("bal", F.col("c_acctbal").cast("decimal(18,2)"))
_S = "sum(c_acctbal::DECIMAL(18,2))::DECIMAL(28,2)::DOUBLE AS total"
_s = lambda: F.sum("bal").cast("double").alias("total")
op("agg_rollup", f"SELECT r_name, n_name, {_S} {_BAL} GROUP BY ROLLUP (r_name, n_name)", lambda t: _bal(t).rollup("r_name", "n_name").agg(_s()))
op("agg_cube", f"SELECT r_name, c_mktsegment, {_S} {_BAL} GROUP BY CUBE (r_name, c_mktsegment)", lambda t: _bal(t).cube("r_name", "c_mktsegment").agg(_s()))
op("agg_grouping_sets", f"SELECT r_name, c_mktsegment, grouping_id(r_name, c_mktsegment)::BIGINT AS g, {_S} {_BAL} GROUP BY GROUPING SETS ((r_name), (c_mktsegment), ())", lambda t: _bal(t).groupingSets([["r_name"], ["c_mktsegment"], []], "r_name", "c_mktsegment").agg(F.grouping_id("r_name", "c_mktsegment").alias("g"), _s()))
op(
    "agg_pivot",
    "SELECT conv_id, " + ", ".join(f"max(text) FILTER (turn = {k}) AS t{k}" for k in range(8)) + " FROM conversations GROUP BY conv_id",
    lambda t: t.conversations.groupBy("conv_id").pivot("turn", list(range(8))).agg(F.max("text")).select("conv_id", *[F.col(str(k)).alias(f"t{k}") for k in range(8)]),
)
op("agg_percentile", "SELECT l_linestatus, quantile_cont(l_extendedprice, 0.5) AS median_price FROM lineitem GROUP BY l_linestatus", lambda t: t.lineitem.groupBy("l_linestatus").agg(F.percentile("l_extendedprice", 0.5).alias("median_price")))
op("agg_having", "SELECT l_orderkey, count(*) AS n FROM lineitem GROUP BY l_orderkey HAVING count(*) > 5", lambda t: t.lineitem.groupBy("l_orderkey").agg(F.count("*").alias("n")).where("n > 5"))
# windows
_FULL = ["l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate"]
_LW = lambda: W.partitionBy("l_orderkey").orderBy(*_FULL)
_LO = "PARTITION BY l_orderkey ORDER BY " + ", ".join(_FULL)
op("win_sibling_pos", f"SELECT l_orderkey, l_partkey, row_number() OVER ({_LO}) AS pos FROM lineitem", lambda t: t.lineitem.select("l_orderkey", "l_partkey", F.row_number().over(_LW()).cast("long").alias("pos")))
_PW = lambda: W.partitionBy("p_type").orderBy("p_retailprice")
op(
    "win_rank",
    "SELECT p_partkey, rank() OVER w AS r, dense_rank() OVER w AS d, ntile(4) OVER (PARTITION BY p_type ORDER BY p_retailprice, p_partkey) AS q, round(percent_rank() OVER w, 9) AS p FROM part WINDOW w AS (PARTITION BY p_type ORDER BY p_retailprice)",
    lambda t: t.part.select("p_partkey", F.rank().over(_PW()).cast("long").alias("r"), F.dense_rank().over(_PW()).cast("long").alias("d"), F.ntile(4).over(_PW().orderBy("p_retailprice", "p_partkey")).cast("long").alias("q"), F.round(F.percent_rank().over(_PW()), 9).alias("p")),
)
op("win_lag", "SELECT conv_id, turn, lag(turn) OVER w AS before, lead(role) OVER w AS after FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn)", lambda t: t.conversations.select("conv_id", "turn", F.lag("turn").over(W.partitionBy("conv_id").orderBy("turn")).alias("before"), F.lead("role").over(W.partitionBy("conv_id").orderBy("turn")).alias("after")))
op("win_running", f"SELECT l_orderkey, l_partkey, sum(l_quantity) OVER ({_LO} ROWS UNBOUNDED PRECEDING) AS q FROM lineitem", lambda t: t.lineitem.select("l_orderkey", "l_partkey", F.sum("l_quantity").over(_LW().rowsBetween(W.unboundedPreceding, 0)).alias("q")))
op("win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 604800 PRECEDING AND CURRENT ROW) AS n FROM (SELECT event_id, user_id, date_trunc('second', ts) AS ts FROM events)", lambda t: t.events.select("event_id", F.count("*").over(W.partitionBy("user_id").orderBy(F.unix_timestamp(F.date_trunc("second", "ts"))).rangeBetween(-604800, 0)).alias("n")))
op("win_first_last", "SELECT DISTINCT conv_id, first_value(text) OVER w AS a, last_value(text) OVER w AS b FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)", lambda t: t.conversations.groupBy("conv_id").agg(F.min_by("text", "turn").alias("a"), F.max_by("text", "turn").alias("b")))
# sort and top-k
op("topk_global", "SELECT p_partkey, p_retailprice FROM part ORDER BY p_retailprice DESC, p_partkey LIMIT 10", lambda t: t.part.select("p_partkey", "p_retailprice").orderBy(F.desc("p_retailprice"), "p_partkey").limit(10))
op("topk_group", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 2", lambda t: t.orders.withColumn("r", F.row_number().over(W.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey"))).where("r <= 2").select("o_custkey", "o_orderkey"))
op("sort_document_order", "SELECT conv_id, turn FROM conversations ORDER BY conv_id, turn", lambda t: t.conversations.select("conv_id", "turn").orderBy("conv_id", "turn"))
# set operations
_S1 = "SELECT p_size::BIGINT AS s FROM part"
_S2 = "SELECT l_suppkey AS s FROM lineitem"
_s1 = lambda t: t.part.selectExpr("cast(p_size AS bigint) AS s")
_s2 = lambda t: t.lineitem.selectExpr("l_suppkey AS s")
op("set_union_all", f"{_S1} UNION ALL {_S2}", lambda t: _s1(t).unionByName(_s2(t)))
op("set_union", f"{_S1} UNION {_S2}", lambda t: _s1(t).unionByName(_s2(t)).distinct())
op("set_intersect", f"{_S1} INTERSECT {_S2}", lambda t: _s1(t).intersect(_s2(t)))
op("set_intersect_all", f"{_S1} INTERSECT ALL {_S2}", lambda t: _s1(t).intersectAll(_s2(t)))
op("set_except", f"{_S2} EXCEPT {_S1}", lambda t: _s2(t).subtract(_s1(t)))
op("set_except_all", f"{_S2} EXCEPT ALL {_S1}", lambda t: _s2(t).exceptAll(_s1(t)))
# functions
op("fn_string", "SELECT p_partkey, upper(trim(p_name)) AS u, substr(p_brand, 7) AS b, split_part(p_name, ' ', 2) AS w, regexp_replace(p_type, '[AEIOU]', '', 'g') AS c FROM part", lambda t: t.part.select("p_partkey", F.upper(F.trim("p_name")).alias("u"), F.expr("substr(p_brand, 7)").alias("b"), F.expr("split_part(p_name, ' ', 2)").alias("w"), F.regexp_replace("p_type", "[AEIOU]", "").alias("c")))
op("fn_date", "SELECT o_orderkey, strftime(o_orderdate, '%Y-%m') AS m, date_diff('day', DATE '1995-01-01', o_orderdate::DATE)::INT AS d, (o_orderdate::DATE + INTERVAL 1 MONTH)::DATE AS nxt FROM orders", lambda t: t.orders.select("o_orderkey", F.date_format("o_orderdate", "yyyy-MM").alias("m"), F.datediff("o_orderdate", F.lit("1995-01-01")).alias("d"), F.add_months(F.to_date("o_orderdate"), 1).alias("nxt")))
op("fn_math", "SELECT p_partkey, floor(p_retailprice / 7)::BIGINT AS f, p_partkey % 13 AS m, greatest(p_size, 20) AS g, (p_size * p_size)::DOUBLE AS sq FROM part", lambda t: t.part.select("p_partkey", F.floor(F.col("p_retailprice") / 7).alias("f"), (F.col("p_partkey") % 13).alias("m"), F.greatest("p_size", F.lit(20)).alias("g"), F.pow("p_size", 2).alias("sq")))
op("fn_array", "SELECT vec_id, len(list_filter(embedding, lambda x: x > 0))::BIGINT AS pos, embedding[1:3] AS head, embedding[64] > 0.1 AS big FROM embeddings", lambda t: t.embeddings.select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("pos"), F.slice("embedding", 1, 3).alias("head"), (F.element_at("embedding", 64) > F.lit(0.1)).alias("big")))
op("fn_map", "SELECT event_id, event_type || ':' || user_id AS v FROM events WHERE event_type = 'click'", lambda t: t.events.select("event_id", F.create_map(F.col("event_type"), F.col("user_id")).alias("m")).where(F.map_contains_key("m", "click")).select("event_id", F.concat(F.map_keys("m")[0], F.lit(":"), F.element_at("m", "click")).alias("v")))
op("fn_json", "SELECT event_id, json_extract_string(props, '$.k')::INT AS k FROM events", lambda t: t.events.select("event_id", F.from_json("props", "k int")["k"].alias("k")))
op("fn_xml", "SELECT s_suppkey, s_name, s_nationkey FROM supplier", lambda t: t.supplier.select("s_suppkey", F.expr("from_xml(to_xml(struct(s_name, s_nationkey)), 's_name string, s_nationkey int')").alias("x")).select("s_suppkey", "x.s_name", "x.s_nationkey"))
op("fn_xpath", "SELECT s_suppkey, s_name AS n FROM supplier", lambda t: t.supplier.select("s_suppkey", F.expr("xpath_string(concat('<s><n>', s_name, '</n></s>'), '/s/n')").alias("n")))
op("fn_decimal", "SELECT l_returnflag, sum(cast(l_extendedprice AS DECIMAL(18,2)) * cast(l_discount AS DECIMAL(18,2)))::DECIMAL(38,4)::VARCHAR AS cut FROM lineitem GROUP BY l_returnflag", lambda t: t.lineitem.groupBy("l_returnflag").agg(F.sum(F.col("l_extendedprice").cast("decimal(18,2)") * F.col("l_discount").cast("decimal(18,2)")).cast("decimal(38,4)").cast("string").alias("cut")))


# SQL text: subqueries and recursion
def sql(name: str, spark_text: str, duck: str | None = None) -> None:
    def run(t: Tables) -> DataFrame:
        for n in ("part", "orders", "lineitem", "customer", "supplier", "nation"):
            if n in spark_text:
                getattr(t, n).createOrReplaceTempView(n)
        if "RECURSIVE" in spark_text:
            t.spark.conf.set("spark.sql.cteRecursionRowLimit", "-1")  # the session's default stops at a million rows
        return t.spark.sql(spark_text)

    op(name, duck or spark_text, run)


sql("subq_scalar", "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) * 1.5 FROM orders i WHERE i.o_custkey = o.o_custkey)")
sql("subq_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')")
sql("subq_in", "SELECT s_suppkey FROM supplier WHERE s_suppkey NOT IN (SELECT l_suppkey FROM lineitem GROUP BY l_suppkey HAVING count(*) * (SELECT count(*) FROM supplier) > (SELECT count(*) FROM lineitem))")
sql("subq_lateral", "SELECT c_custkey, top FROM customer, LATERAL (SELECT max(o_totalprice) AS top FROM orders WHERE o_custkey = c_custkey) x")
sql("cte_plain", "WITH n AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) SELECT a.n, count(*) AS customers FROM n a GROUP BY a.n")
sql(
    "cte_recursive",
    "WITH RECURSIVE tree AS (SELECT p_partkey, p_partkey % 256 AS j, p_partkey div 256 AS block, 0 AS depth FROM part WHERE p_partkey % 256 = 0 UNION ALL SELECT c.p_partkey, c.p_partkey % 256, c.p_partkey div 256, depth + 1 FROM tree JOIN part c ON c.p_partkey div 256 = tree.block AND c.p_partkey % 256 > 0 AND (c.p_partkey % 256 - 1) div 4 = tree.j) SELECT p_partkey, depth FROM tree",
    "WITH RECURSIVE tree AS (SELECT p_partkey, p_partkey % 256 AS j, p_partkey // 256 AS block, 0 AS depth FROM part WHERE p_partkey % 256 = 0 UNION ALL SELECT c.p_partkey, c.p_partkey % 256, c.p_partkey // 256, depth + 1 FROM tree JOIN part c ON c.p_partkey // 256 = tree.block AND c.p_partkey % 256 > 0 AND (c.p_partkey % 256 - 1) // 4 = tree.j) SELECT p_partkey, depth FROM tree",
)
op("sample_docs", None, lambda t: t.documents.sampleBy("lang", {"en": 0.1, "de": 0.2, "fr": 0.2, "es": 0.2}, seed=5).select("doc_id", "lang"))
