"""The registered queries of the training-data operators, with production parameters, over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from docrel.llm import ann, audio, bpe, langid, minhash, mixing, quality, token_counts, toxicity, urls


def _t(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.duplicate_groups(_t(spark, sf_dir, "embeddings"))


def embedding_planted_copies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Near-dedup of all embeddings beside two derived copies of each (one longer, one turned by about 5 degrees), since the given vectors are all apart."""
    e = _t(spark, sf_dir, "embeddings").select("vec_id", "embedding")
    turned = F.transform("embedding", lambda x, i: (x * (1 + 0.1 * ((i % 3) - 1).cast("double"))).cast("float"))
    longer = F.transform("embedding", lambda x: x * F.lit(2).cast("float"))
    return ann.duplicate_groups(e.select(F.expr("vec_id * 3"), "embedding").toDF("vec_id", "embedding").unionByName(e.select(F.expr("vec_id * 3 + 1").alias("vec_id"), longer.alias("embedding"))).unionByName(e.select(F.expr("vec_id * 3 + 2").alias("vec_id"), turned.alias("embedding"))))


def op2_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return urls.decide(_t(spark, sf_dir, "pages"))


def url_mirror_redirects(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The filter with a redirect log made of the table itself, since its pages link nowhere.

    Pages of equal path on any host redirect to the least of them, and one large
    site's pages come from its last one, so that classes, cycles with both kinds
    of hops, blocked aliases and allowed members occur.
    """
    pages = _t(spark, sf_dir, "pages")
    n = pages.select(urls.normal(F.col("url")).alias("node"))
    site = F.split_part("node", F.lit("/"), F.lit(1))
    path = F.regexp_replace(F.regexp_extract("node", r"/[^?]*", 0), r"[.]html$", "")
    log = n.groupBy(path.alias("p")).agg(F.min("node").alias("to_url"), F.collect_set("node").alias("all")).select(F.explode("all").alias("from_url"), "to_url")
    log = log.unionByName(n.where(site.contains("tionsh")).groupBy(site.alias("s")).agg(F.max("node").alias("from_url"), F.collect_set("node").alias("all")).select("from_url", F.explode("all").alias("to_url")))
    return urls.decide(pages, log, urls.rule_table(spark, allowed_hosts=("example.org",), allowed_urls=()))


def op3_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sources at shares of their sizes to the power 0.7, every row at least once, small sources in several passes."""
    return mixing.mix(_t(spark, sf_dir, "documents"), mixing.powered, shard_column="shard", repeat=True, pass_column="pass")


def op4_media_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return audio.fingerprint(audio.media_from_vectors(_t(spark, sf_dir, "embeddings")))


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _t(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.learn_lexicon(docs, _t(spark, sf_dir, "labels")))


def op6_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _t(spark, sf_dir, "documents")
    return langid.identify(docs, langid.fit(docs))


def op7_bpe_encode_decode(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.encode(_t(spark, sf_dir, "documents"))


def op8_quality_cotraining(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.train_and_score(_t(spark, sf_dir, "documents"), _t(spark, sf_dir, "labels"))


def op9_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(_t(spark, sf_dir, "documents"))


def op10_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(_t(spark, sf_dir, "documents"))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in (op1_embedding_near_dedup, embedding_planted_copies, op2_url_filter, url_mirror_redirects, op3_mix_sources, op4_media_fingerprints, op5_toxicity, op6_language_id, op7_bpe_encode_decode, op8_quality_cotraining, op9_token_counts, op10_minhash_near_dedup, pipeline)}

_UNIT = """
  ok AS (SELECT vec_id, CASE WHEN len(embedding) = (SELECT mode(len(embedding)) FROM vectors) AND list_sum(list_transform(embedding, lambda x: x::DOUBLE * x)) > 0 THEN embedding END AS e FROM vectors),
  near AS (SELECT a.vec_id AS u, b.vec_id AS v FROM ok a JOIN ok b ON a.vec_id <> b.vec_id AND list_cosine_similarity(a.e, b.e) >= 0.95)"""


def _op1_sql(vectors: str) -> str:
    return f"""
WITH RECURSIVE vectors AS ({vectors}), {_UNIT.strip()},
  reach AS (SELECT u AS start, v AS x FROM near UNION SELECT r.start, n.v FROM reach r JOIN near n ON r.x = n.u)
SELECT o.vec_id, least(o.vec_id, coalesce(min(r.x), o.vec_id)) AS group_id, o.vec_id = least(o.vec_id, coalesce(min(r.x), o.vec_id)) AS kept
FROM ok o LEFT JOIN reach r ON r.start = o.vec_id GROUP BY o.vec_id"""


# written by hand, not from the operator's patterns: its own way of cutting a URL
_SITES = "('adult-x', 'casino-win', 'cheap-pills', 'free-bets', 'spam-farm')"


def _node_sql(table: str, column: str, key: str) -> str:
    """(key, node) of a table's URLs by string functions."""
    return f"""SELECT {key}, nullif(rtrim(CASE WHEN starts_with(host, 'www.') THEN substr(host, 5) WHEN starts_with(host, 'm.') THEN substr(host, 3) ELSE host END || path || CASE WHEN query = '' THEN '' ELSE '?' || query END, '/'), '') AS node FROM (
    SELECT {key}, lower(regexp_replace(split_part(split_part(bare, '?', 1), '/', 1), ':(80|443)$', '')) AS host, rtrim(substr(split_part(bare, '?', 1), length(split_part(split_part(bare, '?', 1), '/', 1)) + 1), '/') AS path,
      array_to_string(list_filter(string_split(CASE WHEN contains(bare, '?') THEN substr(bare, instr(bare, '?') + 1) ELSE '' END, '&'), lambda p: p <> '' AND NOT regexp_matches(p, '^(utm_[a-z]+|ref|fbclid|gclid)=')), '&') AS query
    FROM (SELECT {key}, split_part(CASE WHEN contains({column}, '://') THEN substr({column}, instr({column}, '://') + 3) ELSE {column} END, '#', 1) AS bare FROM {table}))"""


def _blocked_sql(node: str) -> str:
    """The host is a listed site of example.com, .net or .org, or the malware or phishing host, or below one."""
    host = f"string_split(split_part(split_part({node}, '?', 1), '/', 1), '.')"
    last = f"list_reverse({host})"
    return f"coalesce({last}[2] = 'example' AND (({last}[3] IN {_SITES} AND {last}[1] IN ('com', 'net', 'org')) OR ({last}[3] = 'malware' AND {last}[1] = 'com') OR ({last}[3] = 'phish' AND {last}[1] = 'net')), FALSE)"


_LINKED = """(SELECT page_id AS id, unnest(regexp_extract_all(html, '<link rel="canonical" href="(https?://[^"]+)"', 1)) AS target FROM pages)"""


def _op2_sql(edges: str, allowed: str) -> str:
    return f"""
WITH RECURSIVE n AS ({_node_sql("pages", "trim(url)", "page_id, url")}), e0 AS ({edges}),
  e AS (SELECT u, v FROM e0 WHERE u <> v UNION SELECT v, u FROM e0 WHERE u <> v),
  reach AS (SELECT u AS start, v AS x FROM e UNION SELECT r.start, e.v FROM reach r JOIN e ON r.x = e.u),
  cls AS (SELECT start AS node, least(start, min(x)) AS component, bool_or({_blocked_sql("x")}) OR {_blocked_sql("start")} AS bad FROM reach GROUP BY start),
  d AS (SELECT page_id, url, n.node, coalesce(component, n.node) AS url_class, CASE WHEN n.node IS NULL THEN 'no url' WHEN {allowed} THEN 'allow rule' WHEN {_blocked_sql("n.node")} THEN 'block rule' WHEN bad THEN 'alias of a blocked url' ELSE 'no rule' END AS reason FROM n LEFT JOIN cls ON n.node = cls.node)
SELECT page_id, url, url_class, CASE WHEN reason IN ('block rule', 'alias of a blocked url') THEN 'block' ELSE 'allow' END AS decision, reason FROM d"""


ORACLES: dict[str, str] = {
    "op1_embedding_near_dedup": _op1_sql("SELECT vec_id, embedding FROM embeddings"),
    "embedding_planted_copies": _op1_sql("SELECT vec_id * 3 AS vec_id, embedding FROM embeddings UNION ALL SELECT vec_id * 3 + 1, list_transform(embedding, lambda x: x * 2::FLOAT) FROM embeddings UNION ALL SELECT vec_id * 3 + 2, list_transform(embedding, lambda x, i: (x * (1 + 0.1 * ((i - 1) % 3 - 1)::DOUBLE))::FLOAT) FROM embeddings"),
    # absolute canonical links in double quotes; the given tables hold none of any kind, tests/llm has the rest
    "op2_url_filter": _op2_sql(
        f"SELECT n.node AS u, g.node AS v FROM n JOIN ({_node_sql(_LINKED, 'target', 'id')}) g ON n.page_id = g.id",
        "n.node = 'spam-farm.example.org/en/about'",
    ),
    "url_mirror_redirects": _op2_sql(
        "SELECT node AS u, min(node) OVER (PARTITION BY rtrim(regexp_replace(regexp_replace(substr(node, instr(node, '/')), '[?].*$', ''), '[.]html$', ''), '/')) AS v FROM n UNION ALL SELECT max(node) OVER (PARTITION BY split_part(node, '/', 1)), node FROM n WHERE split_part(node, '/', 1) LIKE '%tionsh%'",
        "split_part(n.node, '/', 1) = 'example.org' OR split_part(n.node, '/', 1) LIKE '%.example.org'",
    ),
}
