"""URL block lists that follow redirects and canonical links.

URLs are normalised first (scheme, 'www.' and 'm.', port, fragment, tracking
parameters, closing slash), which makes spelling variants one node without a
join.  Redirect and canonical-link edges between different nodes are closed by
distributed connected components.  A block rule that fits any member of a class
blocks the class; a member with an allow rule of its own stays allowed.

Edges come from every ``<link rel=canonical>`` and every refresh redirect in the
page, and from a table of redirects (from_url, to_url) if one is given.

Rules are tables (kind 'block' or 'allow', scope 'host' or 'url', value), so a
list of millions of hosts is data and no part of the plan: every host is cut into
its domain suffixes and joined by equality.  A host rule holds for the host and
all below it; a url rule for one normalised URL.

Defined cases.  A null or blank url has no class: decision 'allow' with reason
'no url'.  Relative links are resolved against the page's url and character
references in them are read; links that name no host even so (mailto:,
javascript:) are ignored.  Null html has no links.  Repeated rows are decided
each; repeated or null rules count once or not at all; cycles of redirects are
one class.  An empty table gives an empty result.  Only page_id, url and html
are read, so other columns may have any names.
"""

from __future__ import annotations

import re
from html import unescape
from urllib.parse import urljoin

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from docrel.llm.common import checkpointed, connected_components

BLOCKED_HOSTS = ("malware.example.com", "phish.example.net", *(f"{site}.example.{end}" for site in ("adult-x", "casino-win", "cheap-pills", "free-bets", "spam-farm") for end in ("com", "net", "org")))
ALLOWED_URLS = ("spam-farm.example.org/en/about",)
ALLOWED_HOSTS = ()
RULES = "kind string, scope string, value string"
# (tag, what it must hold, its target in one of three groups)
_LINKS = (
    (r"(?i)<link\s[^>]*", r"""(?i)(?<![\w-])rel\s*=\s*(?:"[^"]*(?<![\w-])canonical(?![\w-])|'[^']*(?<![\w-])canonical(?![\w-])|canonical(?![\w-]))""", r"""(?i)(?<![\w-])href\s*=\s*(?:"([^"]*)|'([^']*)|([^"'\s]+))"""),
    (r"(?i)<meta\s[^>]*", r"""(?i)(?<![\w-])http-equiv\s*=\s*["']?\s*refresh(?![\w-])""", r"""(?i)(?<![\w-])url\s*=\s*(?:"([^"]*)|'([^']*)|([^"'\s]+))"""),
)
_STEPS = (
    (r"^[a-zA-Z][a-zA-Z0-9+.-]*://", ""),
    (r"#.*$", ""),
    (r"([?&])(?:utm_[a-z]+|ref|fbclid|gclid)=[^&]*", r"\1"),
    (r"[?&]+$", ""),
    (r"([?&])&+", r"\1"),
    (r":(?:80|443)(/|$)", r"\1"),
    (r"^(?:www|m)\.", ""),
    (r"/+$", ""),
)


def normal(url: Column) -> Column:
    """Normalised URL; null for a blank one.  The host is lower-cased, the path is not."""
    out = F.trim(url)
    for pattern, to in _STEPS:
        out = F.regexp_replace(out, pattern, to.replace("\\1", "$1"))
    host = F.regexp_extract(out, r"^[^/?]*", 0)
    out = F.concat(F.lower(host), F.substr(out, F.length(host) + 1))
    return F.when(out != "", F.regexp_replace(out, r"^(?:www|m)\.", ""))


def _links(html: Column) -> Column:
    """All canonical and refresh targets of a page as they are written."""
    found = []
    for tag, kind, target in _LINKS:
        tags = F.filter(F.regexp_extract_all(html, F.lit(tag), F.lit(0)), lambda x: x.rlike(kind))
        found.append(F.transform(tags, lambda x: F.trim(F.concat(*[F.regexp_extract(x, target, k) for k in (1, 2, 3)]))))
    return F.array_distinct(F.concat(*found))


@F.arrow_udf(T.StringType())
def _resolved(page: pa.Array, link: pa.Array) -> pa.Array:
    """Links with a host, relative ones resolved; null for others."""
    out = []
    for base, to in zip(page.to_pylist(), link.to_pylist()):
        try:
            full = urljoin("http://" + re.sub(r"^[a-zA-Z][a-zA-Z0-9+.-]*://", "", (base or "").strip()), unescape(to).strip())
        except ValueError:  # brackets that hold no address
            full = ""
        out.append(full if re.match(r"[a-zA-Z][a-zA-Z0-9+.-]*://[^/]", full) else None)
    return pa.array(out, pa.string())


def rule_table(spark: SparkSession, blocked_hosts: tuple[str, ...] = BLOCKED_HOSTS, blocked_urls: tuple[str, ...] = (), allowed_hosts: tuple[str, ...] = ALLOWED_HOSTS, allowed_urls: tuple[str, ...] = ALLOWED_URLS) -> DataFrame:
    """Rules from short lists."""
    rows = [("block", "host", h) for h in blocked_hosts] + [("block", "url", u) for u in blocked_urls] + [("allow", "host", h) for h in allowed_hosts] + [("allow", "url", u) for u in allowed_urls]
    return spark.createDataFrame(rows, RULES)


def matched(nodes: DataFrame, rules: DataFrame) -> DataFrame:
    """(node, blocked, allowed) of the distinct ``node`` values that some rule fits.

    One row per domain suffix of a node, joined by equality; whether the rules
    are broadcast is left to their size.
    """
    value = F.when(F.col("scope") == "url", normal(F.col("value"))).otherwise(F.lower(F.trim("value")))
    known = rules.where("kind IN ('block', 'allow') AND scope IN ('host', 'url')").select("kind", "scope", value.alias("value")).where("value IS NOT NULL AND value <> ''").groupBy("scope", "value").agg(F.max(F.col("kind") == "block").alias("b"), F.max(F.col("kind") == "allow").alias("a"))
    host = F.split(F.regexp_extract("node", r"^[^/?]*", 0), r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(host)), lambda i: F.struct(F.lit("host").alias("scope"), F.array_join(F.slice(host, i, F.size(host)), ".").alias("value")))
    keys = nodes.select("node").where("node IS NOT NULL").distinct().select("node", F.explode(F.concat(suffixes, F.array(F.struct(F.lit("url").alias("scope"), F.col("node").alias("value"))))).alias("k")).select("node", "k.*")
    return keys.join(known, ["scope", "value"]).groupBy("node").agg(F.max("b").alias("blocked"), F.max("a").alias("allowed"))


def decide(pages: DataFrame, redirects: DataFrame | None = None, rules: DataFrame | None = None) -> DataFrame:
    """page_id, url, url_class (least normalised URL of the class), decision, reason.

    html is scanned once by expressions and never shuffled; only URLs move.
    """
    n = checkpointed(pages.select("page_id", "url", normal(F.col("url")).alias("node"), _links(F.col("html")).alias("links")))
    linked = n.where("node IS NOT NULL").select("node", "url", F.explode("links").alias("link")).where("link <> ''")
    edges = linked.select(F.col("node").alias("u"), normal(_resolved("url", "link")).alias("v"))
    if redirects is not None:
        edges = edges.unionByName(redirects.select(normal(F.col("from_url")).alias("u"), normal(F.col("to_url")).alias("v")))
    component = connected_components(edges)
    fits = matched(n.select("node").unionByName(component.select("node")), rule_table(pages.sparkSession) if rules is None else rules)
    bad = component.join(fits.where("blocked").select("node"), "node", "left_semi").select(F.col("component").alias("b")).distinct()
    classed = n.join(component, "node", "left").join(fits, "node", "left").join(bad, F.col("component") == F.col("b"), "left")
    reason = F.when(F.col("node").isNull(), "no url").when(F.col("allowed"), "allow rule").when(F.col("blocked"), "block rule").when(F.col("b").isNotNull(), "alias of a blocked url").otherwise("no rule")
    return classed.select("page_id", "url", F.coalesce("component", "node").alias("url_class"), F.when(reason.isin("block rule", "alias of a blocked url"), "block").otherwise("allow").alias("decision"), reason.alias("reason"))


def keep_allowed(pages: DataFrame, redirects: DataFrame | None = None, rules: DataFrame | None = None) -> DataFrame:
    """Rows of ``pages`` whose url is allowed; all columns untouched."""
    bad = decide(pages, redirects, rules).where("decision = 'block'").select(F.col("url").alias("u")).distinct()
    return pages.join(bad, pages["url"] == bad["u"], "left_anti")
