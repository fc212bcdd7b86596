"""Document families built from the given tables with expressions only (the part tree takes one grouped map)."""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from docrel.dtd.parser import parse_dtd
from docrel.dtd.simplify import simplify
from docrel.load.store import Store, cached, load
from docrel.mapping.plans import EXTENDED
from docrel.workloads.corpus import FAMILIES

DOC = "doc_id long, root string, xml string"


def escaped(c: str) -> str:
    return f"replace(replace(replace({c}, '&', '&amp;'), '<', '&lt;'), '>', '&gt;')"


def _views(spark: SparkSession, sf_dir: str, *names: str) -> dict[str, DataFrame]:
    return {n: spark.read.parquet(f"{sf_dir}/{n}.parquet") for n in names}


def vendors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """s, ident xml, vendor xml."""
    t = _views(spark, sf_dir, "supplier", "nation", "region")
    v = t["supplier"].join(F.broadcast(t["nation"]), F.expr("s_nationkey = n_nationkey")).join(F.broadcast(t["region"]), F.expr("n_regionkey = r_regionkey"))
    ident = F.expr(f"concat('<ident>', if(s_suppkey % 3 <> 0, concat('<alias>', {escaped('n_name')}, '</alias>'), ''), '<legalname>', {escaped('s_name')}, '</legalname></ident>')")
    v = v.withColumn("ident", ident).withColumn("vendor", F.expr(f"concat('<vendor id=\"s', s_suppkey, '\">', ident, '<locale><nation>', {escaped('n_name')}, '</nation><region>', {escaped('r_name')}, '</region></locale></vendor>')"))
    return v.select(F.col("s_suppkey").alias("s"), "ident", "vendor")


def _assembly_xml(shape: str):
    @F.pandas_udf("string")
    def build(blocks: pd.Series) -> pd.Series:
        out = []
        for nodes in blocks:
            kids: dict[int, list[int]] = {}
            for j, _, _ in (tuple(n.values()) if isinstance(n, dict) else tuple(n) for n in nodes):
                if j:
                    kids.setdefault(j - 1 if shape == "chain" else (j - 1) // 4, []).append(j)
            text: dict[int, str] = {}
            for j, head, code in reversed([tuple(n.values()) if isinstance(n, dict) else tuple(n) for n in nodes]):
                text[j] = f'<assembly>{head}<workshop code="{code}">' + "".join(text[k] for k in kids.get(j, [])) + "</workshop></assembly>"
            out.append(text[0])
        return pd.Series(out)

    return build


def twin_docs(spark: SparkSession, sf_dir: str, shape: str = "tree") -> DataFrame:
    t = _views(spark, sf_dir, "part", "orders", "lineitem", "region", "supplier")
    v = vendors(spark, sf_dir)
    n = t["supplier"].agg(F.count("*").alias("n_sup"))
    part = t["part"].crossJoin(n)
    name = f"concat({escaped('p_name')}, '#', p_partkey)"
    offers = part.join(v, F.expr("p_partkey % n_sup = s")).select(F.expr("p_partkey * 10 + 1").alias("doc_id"), F.lit("offer").alias("root"), F.expr(f"concat('<offer><offername>', {name}, '</offername>', vendor, '</offer>')").alias("xml"))
    order = "l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_shipdate"
    lines = t["lineitem"].join(v, F.expr("l_suppkey = s")).groupBy("l_orderkey").agg(F.expr(f"array_sort(collect_list(struct({order}, vendor, s)))").alias("l"))
    lines = lines.select("l_orderkey", F.expr("array_min(transform(l, x -> x.s))").alias("low"), F.expr("array_join(transform(l, x -> x.vendor), '')").alias("vs"))
    tenders = t["orders"].join(lines, F.expr("o_orderkey = l_orderkey"), "left").select(F.expr("o_orderkey * 10 + 2").alias("doc_id"), F.lit("tender").alias("root"), F.expr("concat('<tender><label>T', o_orderkey, '</label>', coalesce(vs, ''), '<contactvendor', if(low IS NULL, '', concat(' vendorref=\"s', low, '\"')), '></contactvendor></tender>')").alias("xml"))
    nodes = part.join(v, F.expr("(7 * p_partkey + 3) % n_sup = s")).select(F.expr("p_partkey div 256").alias("block"), F.expr(f"struct(cast(p_partkey % 256 as int) as j, concat('<label>', {name}, '</label>', vendor) as head, {escaped('p_brand')} as code)").alias("node"))
    assemblies = nodes.groupBy("block").agg(F.array_sort(F.collect_list("node")).alias("nodes")).select(F.expr("block * 10 + 3").alias("doc_id"), F.lit("assembly").alias("root"), _assembly_xml(shape)("nodes").alias("xml"))
    if shape == "chain":
        return assemblies
    vend = v.select(F.expr("s * 10 + 4").alias("doc_id"), F.lit("vendor").alias("root"), F.col("vendor").alias("xml"))
    ident = v.select(F.expr("s * 10 + 5").alias("doc_id"), F.lit("ident").alias("root"), F.col("ident").alias("xml"))
    label = t["region"].select(F.expr("cast(r_regionkey as long) * 10 + 6").alias("doc_id"), F.lit("label").alias("root"), F.expr(f"concat('<label>', {escaped('r_name')}, '</label>')").alias("xml"))
    shop = t["region"].join(part, F.expr("r_regionkey = p_partkey")).join(v, F.expr("(7 * p_partkey + 3) % n_sup = s")).select(F.expr("cast(r_regionkey as long) * 10 + 7").alias("doc_id"), F.lit("workshop").alias("root"), F.expr(f"concat('<workshop code=\"R', r_regionkey, '\"><assembly><label>', {name}, '</label>', vendor, '<workshop code=\"', {escaped('p_brand')}, '\"></workshop></assembly></workshop>')").alias("xml"))
    return reduce(DataFrame.unionByName, [offers, tenders, assemblies, vend, ident, label, shop])


def commerce_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = _views(spark, sf_dir, "customer", "orders", "lineitem", "nation", "region")
    money = lambda c: f"cast(cast(round({c}, 2) as decimal(18,2)) as string)"
    line = f"concat('<line no=\"', l_linenumber, '\" partref=\"p', l_partkey, '\" suppref=\"s', l_suppkey, '\"><quantity>', {money('l_quantity')}, '</quantity><price>', {money('l_extendedprice')}, '</price><discount>', {money('l_discount')}, '</discount><tax>', {money('l_tax')}, '</tax><shipdate>', date_format(l_shipdate, 'yyyy-MM-dd'), '</shipdate></line>')"
    key = "l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax, l_shipdate"
    lines = t["lineitem"].groupBy("l_orderkey").agg(F.expr(f"array_join(transform(array_sort(collect_list(struct({key}, {line} as x))), y -> y.x), '')").alias("ls"))
    order = f"concat('<order id=\"o', o_orderkey, '\"><status>', o_orderstatus, '</status><total>', {money('o_totalprice')}, '</total><date>', date_format(o_orderdate, 'yyyy-MM-dd'), '</date><priority>', o_orderpriority, '</priority>', coalesce(ls, ''), '</order>')"
    orders = t["orders"].join(lines, F.expr("o_orderkey = l_orderkey"), "left").groupBy("o_custkey").agg(F.expr(f"array_join(transform(array_sort(collect_list(struct(o_orderkey, {order} as x))), y -> y.x), '')").alias("os"))
    nation = t["nation"].join(t["region"], F.expr("n_regionkey = r_regionkey"))
    c = t["customer"].join(F.broadcast(nation), F.expr("c_nationkey = n_nationkey")).join(orders, F.expr("c_custkey = o_custkey"), "left")
    return c.select(F.expr("c_custkey").alias("doc_id"), F.lit("customer").alias("root"), F.expr(f"concat('<customer id=\"c', c_custkey, '\"><name>', {escaped('c_name')}, '</name><nation><nname>', n_name, '</nname><region><rname>', r_name, '</rname></region></nation><acctbal>', {money('c_acctbal')}, '</acctbal><segment>', c_mktsegment, '</segment>', coalesce(os, ''), '</customer>')").alias("xml"))


def thread_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turn t+1 is the only message in the reply of turn t: built from the inside with one fold over the turns."""
    c = spark.read.parquet(f"{sf_dir}/conversations.parquet")
    g = c.groupBy("conv_id").agg(F.expr(f"reverse(array_sort(collect_list(struct(turn, {escaped('role')} as role, {escaped('text')} as text))))").alias("turns"))
    fold = "aggregate(turns, '', (inner, m) -> concat('<message><role>', m.role, '</role><text>', m.text, '</text>', if(inner = '', '', concat('<reply>', inner, '</reply>')), '</message>'))"
    return g.select(F.col("conv_id").alias("doc_id"), F.lit("conversation").alias("root"), F.expr(f"concat('<conversation>', {fold}, '</conversation>')").alias("xml"))


def session_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One document per user and visit; a gap of 30 minutes ends a visit."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet")
    visits = e.groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.expr("array_sort(collect_list(struct(ts, event_id, event_type, value, get_json_object(props, '$.k') as k)))").alias("ev"))
    event = "concat('<event id=\"e', x.event_id, '\"><type>', x.event_type, '</type><value>', cast(cast(round(x.value, 2) as decimal(18,2)) as string), '</value><ts>', date_format(x.ts, 'yyyy-MM-dd HH:mm:ss'), '</ts><props><k>', coalesce(x.k, ''), '</k></props></event>')"
    return visits.select(F.expr("ev[0].event_id").alias("doc_id"), F.lit("visit").alias("root"), F.expr(f"concat('<visit user=\"', user_id, '\">', array_join(transform(ev, x -> {event}), ''), '</visit>')").alias("xml"))


def nation_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    t = _views(spark, sf_dir, "region", "nation", "customer", "supplier")
    many = lambda df, key, name, tag: df.groupBy(key).agg(F.expr(f"array_join(transform(array_sort(collect_list({name})), x -> concat('<{tag}>', {escaped('x')}, '</{tag}>')), '')").alias(tag))
    n = t["nation"].join(many(t["customer"], "c_nationkey", "c_name", "customer"), F.expr("n_nationkey = c_nationkey"), "left").join(many(t["supplier"], "s_nationkey", "s_name", "supplier"), F.expr("n_nationkey = s_nationkey"), "left")
    n = n.groupBy("n_regionkey").agg(F.expr("array_join(transform(array_sort(collect_list(struct(n_nationkey, concat('<nation><nname>', n_name, '</nname>', coalesce(customer, ''), coalesce(supplier, ''), '</nation>') as x))), y -> y.x), '')").alias("ns"))
    return t["region"].join(n, F.expr("r_regionkey = n_regionkey"), "left").select(F.expr("cast(r_regionkey as long)").alias("doc_id"), F.lit("region").alias("root"), F.expr("concat('<region><rname>', r_name, '</rname>', coalesce(ns, ''), '</region>')").alias("xml"))


def doc_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Signs that XML cannot hold are left out of the body."""
    t = _views(spark, sf_dir, "documents", "labels", "benchmark")
    body = escaped("regexp_replace({}, '[\\\\x00-\\\\x08\\\\x0b\\\\x0c\\\\x0e-\\\\x1f\\\\x0d]', '')")
    d = t["documents"].join(t["labels"], "doc_id", "left")
    docs = d.select(F.expr("doc_id * 10 + 1").alias("doc_id"), F.lit("doc").alias("root"), F.expr(f"concat('<doc id=\"d', doc_id, '\"><lang>', lang, '</lang><source>', source, '</source><body>', {body.format('text')}, '</body>', if(quality IS NULL, '', concat('<label><quality>', quality, '</quality><toxic>', toxic, '</toxic></label>')), '</doc>')").alias("xml"))
    items = t["benchmark"].select(F.expr("item_id * 10 + 2").alias("doc_id"), F.lit("item").alias("root"), F.expr(f"concat('<item id=\"i', item_id, '\"><body>', {body.format('text')}, '</body></item>')").alias("xml"))
    return docs.unionByName(items)


def page_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The page's html is one escaped text, never parsed."""
    p = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return p.select(F.col("page_id").alias("doc_id"), F.lit("page").alias("root"), F.expr(f"concat('<page id=\"g', page_id, '\"><url>', {escaped('url')}, '</url><content>', {escaped('html')}, '</content></page>')").alias("xml"))


def vector_docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    v = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    return v.select(F.col("vec_id").alias("doc_id"), F.lit("vector").alias("root"), F.expr("concat('<vector id=\"v', vec_id, '\" class=\"', label, '\">', array_join(transform(embedding, x -> concat('<dim>', cast(cast(round(cast(x as double), 6) as decimal(18,6)) as string), '</dim>')), ''), '</vector>')").alias("xml"))


MAKERS = {"twin": twin_docs, "commerce": commerce_docs, "thread": thread_docs, "session": session_docs, "nations": nation_docs, "docs": doc_docs, "pages": page_docs, "vectors": vector_docs}


def simple_dtd(family: str):
    return simplify(parse_dtd(FAMILIES[family]))


def store(spark: SparkSession, sf_dir: str, family: str, method: str) -> Store:
    """Relations of a family under a mapping, loaded once per application."""
    return cached(spark, (sf_dir, family, method), lambda: load(MAKERS[family](spark, sf_dir), EXTENDED[method](simple_dtd(family))))
