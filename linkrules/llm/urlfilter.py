"""URL filters with redirect equivalence.

Host rules fit a host and its subdomains when the url's path begins with the rule's path; the longest rule wins.
Urls that redirects and canonical links declare to be one resource form connected components; a block decision on
any member reaches the aliases that no rule fits, unless a member is explicitly allowed. A rule that fits a url
itself always decides it. Edges come from canonical links and refreshes in the pages, from a table of known redirects
and from the urls' own forms: scheme, www. and m. hosts, tracking parameters, .html and index pages, and slashes at the
end lead to one canonical url.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from linkrules.operators.clusters import connected_components
from linkrules.plans.scratch import Scratch

#: Rules (verdict, host, path) of the registered query.
RULES = (
    ("block", "com", "/en/"),
    ("allow", "example.com", "/en/7"),
    ("allow", "net", "/de/"),
    ("block", "example.net", "/de/8"),
    ("block", "org", "/es/"),
)
BROADCAST_RULES = 20_000
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    """Between the first :// and the next / ? # or the end, A-Z in lower case; empty without :// or url."""
    rest = F.substring(url, F.instr(url, "://") + 3, F.length(url))
    found = F.translate(F.regexp_extract(rest, r"^[^/?#]*", 0), _UPPER, _LOWER)
    return F.when(F.instr(url, "://") > 0, found).otherwise(F.lit(""))


def path_of(url: Column) -> Column:
    """After the host up to ? # or the end; empty without :// or url."""
    rest = F.substring(url, F.instr(url, "://") + 3, F.length(url))
    return F.when(F.instr(url, "://") > 0, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)).otherwise(F.lit(""))


def rule_table(spark: SparkSession, rules=RULES) -> DataFrame:
    return spark.createDataFrame([(v, h, p) for v, h, p in rules], "verdict string, rule_host string, rule_path string")


def with_rules(urls: DataFrame, rules: DataFrame) -> DataFrame:
    """Adds rule and rule_verdict of the longest fitting rule (allow before block, then the lesser text, on ties).

    urls needs the columns host and path and must not hold rule or rule_verdict. Only the distinct (host, path)
    meet the rules, by equality of a host suffix, so no url is compared with all rules. The rules are broadcast
    while they are at most BROADCAST_RULES; a larger list is joined by its hosts.
    """
    where = urls.select("host", "path").distinct()
    parts = F.split("host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(parts)), lambda i: F.array_join(F.slice(parts, i, F.size(parts)), "."))
    few = rules.limit(BROADCAST_RULES + 1).count() <= BROADCAST_RULES
    at = where.select("host", "path", F.explode(suffixes).alias("rule_host"))
    hits = (
        at.join(F.broadcast(rules) if few else rules, "rule_host")
        .where(F.startswith("path", "rule_path"))
        .select("host", "path", "verdict", F.concat("rule_host", "rule_path").alias("rule"))
    )
    best = hits.groupBy("host", "path").agg(
        F.min(F.struct((-F.length("rule")).alias("n"), "verdict", "rule")).alias("best")
    )
    picked = best.select("host", "path", F.col("best.rule").alias("rule"), F.col("best.verdict").alias("rule_verdict"))
    return urls.join(picked, ["host", "path"], "left")


def links_in(html: Column) -> Column:
    """Targets of canonical links and of immediate refreshes in a page, as written."""
    tags = F.regexp_extract_all(html, F.lit(r"(?is)<(?:link|meta)\b[^>]*\b(?:canonical|refresh)\b[^>]*>"), 0)
    canonical = F.transform(
        F.filter(tags, lambda t: t.rlike(r"(?is)^<link\b.*\brel\s*=\s*[\"']?\s*canonical\b")),
        lambda t: F.regexp_extract(t, r"(?is)\bhref\s*=\s*[\"']?\s*([^\"'\s>]+)", 1),
    )
    refresh = F.transform(
        F.filter(tags, lambda t: t.rlike(r"(?is)^<meta\b.*\bhttp-equiv\s*=\s*[\"']?\s*refresh\b")),
        lambda t: F.regexp_extract(t, r"(?is)\burl\s*=\s*[\"']?\s*([^\"'\s>]+)", 1),
    )
    return F.filter(F.concat(canonical, refresh), lambda x: x != "")


def absolute(target: Column, url: Column) -> Column:
    """The target as an absolute url, read against the url of the page."""
    scheme, origin = F.substring_index(url, "://", 1), F.regexp_extract(url, r"^[^/?#]*://[^/?#]*", 0)
    base = F.regexp_replace(F.concat(origin, path_of(url)), r"(?<![/:])/[^/]*$", "")
    return (
        F.when(target.rlike(r"^[A-Za-z][A-Za-z0-9+.-]*://"), target)
        .when(target.startswith("//"), F.concat(scheme, F.lit(":"), target))
        .when(target.startswith("/"), F.concat(origin, target))
        .when(target.startswith("?"), F.concat(origin, path_of(url), target))
        .otherwise(F.concat(base, F.lit("/"), target))
    )


def identity(url: Column) -> Column:
    """A url without its scheme and fragment and with a lower-case host: what makes two urls one node."""
    rest = F.regexp_extract(url, r"^[^?#]*(\?[^#]*)?", 1)
    return F.concat(host_of(url), path_of(url), F.coalesce(rest, F.lit("")))


#: Host prefixes that serve the same pages, parameters that only track, and endings that name the same page.
_HOSTS, _ENDINGS = r"^(?:www|m)\.", r"(?:/index)?\.html?$|/+$"
_TRACKING = r"(?i)^(?:utm_[a-z]+|gclid|fbclid|ref)="


def canonical(url: Column) -> Column:
    """The identity of the canonical form of a url."""
    query_ = F.regexp_extract(url, r"^[^?#]*\?([^#]*)", 1)
    left = F.filter(F.split(query_, "&"), lambda x: (x != "") & ~x.rlike(_TRACKING))
    asked = F.when(F.size(left) > 0, F.concat(F.lit("?"), F.array_join(left, "&"))).otherwise(F.lit(""))
    return F.concat(F.regexp_replace(host_of(url), _HOSTS, ""), F.regexp_replace(path_of(url), _ENDINGS, ""), asked)


def judge(
    spark: SparkSession,
    pages: DataFrame,
    rules: DataFrame,
    redirects: DataFrame | None = None,
    default: str = "allow",
    forms: bool = True,
    scratch: Scratch | None = None,
) -> DataFrame:
    """page_id, host, path, rule, verdict for every row of pages (page_id, url, html; other columns are not read).

    redirects (source, target) adds known redirects to those found in the pages; `forms` adds the edges from urls to
    their canonical forms. A null or malformed url has an empty host and path, fits no rule and no alias and gets the
    default. Of rules that fit equally long, allow goes before block. Repeated pages give repeated rows, urls and pages
    of any length are read whole, an empty table gives no rows. Pages without edges never enter the component search.
    """
    scratch = scratch or Scratch(spark, "urls")
    own = pages.select("page_id", "url", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    judged = with_rules(own, rules)
    found = pages.where(F.instr("url", "://") > 0).select("url", F.explode(links_in(F.col("html"))).alias("to"))
    edges = found.select(F.col("url").alias("from"), absolute(F.col("to"), F.col("url")).alias("to"))
    if redirects is not None:
        edges = edges.unionByName(redirects.select(F.col("source").alias("from"), F.col("target").alias("to")))
    if forms:
        plain = F.concat(F.lit("http://"), canonical(F.col("from")))
        urls = pages.select(F.col("url").alias("from")).unionAll(edges.select("to")).where(F.instr("from", "://") > 0)
        urls = urls.select("from", plain.alias("to")).where(identity(F.col("from")) != identity(F.col("to")))
        edges = edges.unionByName(urls)
    edges = edges.where((F.instr("from", "://") > 0) & (F.instr("to", "://") > 0))
    edges = scratch.keep(edges.distinct(), "edges")
    if edges.isEmpty():
        spread = judged.withColumn("spread", F.lit(None).cast("string"))
    else:
        nodes = connected_components(
            spark, edges.select(identity(F.col("from")).alias("u"), identity(F.col("to")).alias("v")), scratch=scratch
        )
        ends = edges.select(F.explode(F.array("from", "to")).alias("url"))
        ends = ends.select(identity(F.col("url")).alias("node"), host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
        verdicts = with_rules(ends.distinct(), rules).where(F.col("rule_verdict").isNotNull())
        # min: allow comes before block
        said = verdicts.join(nodes, "node").groupBy("component").agg(F.min("rule_verdict").alias("spread"))
        aliases = nodes.join(said, "component").select("node", "spread")
        spread = judged.withColumn("node", identity(F.col("url"))).join(aliases, "node", "left")
    verdict = F.coalesce("rule_verdict", "spread", F.lit(default))
    return spread.select("page_id", "host", "path", "rule", verdict.alias("verdict"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    return judge(spark, pages, rule_table(spark))


#: The given pages hold no canonical links or refreshes, so the edges are those of the urls' forms.
ORACLE = r"""
WITH t AS (SELECT page_id, url, instr(url, '://') > 0 AS ok, substr(url, instr(url, '://') + 3) AS rest FROM pages),
u AS (
  SELECT page_id, url, coalesce(ok, false) AS ok,
    CASE WHEN ok THEN translate(regexp_extract(rest, '^[^/?#]*', 0), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') ELSE '' END AS host,
    CASE WHEN ok THEN regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) ELSE '' END AS path,
    CASE WHEN ok THEN regexp_extract(url, '^[^?#]*(\?[^#]*)', 1) ELSE '' END AS q,
    list_filter(string_split(CASE WHEN ok THEN regexp_extract(url, '^[^?#]*\?([^#]*)', 1) ELSE '' END, '&'), lambda x: x <> '' AND NOT regexp_matches(x, '(?i)^(?:utm_[a-z]+|gclid|fbclid|ref)=')) AS asked
  FROM t),
c AS (
  SELECT *, host || path || q AS node, regexp_replace(host, '^(?:www|m)\.', '') AS ch, regexp_replace(path, '(?:/index)?\.html?$|/+$', '') AS cp,
    CASE WHEN len(asked) > 0 THEN '?' || array_to_string(asked, '&') ELSE '' END AS cq
  FROM u),
r(verdict, rh, rp) AS (VALUES ('block', 'com', '/en/'), ('allow', 'example.com', '/en/7'), ('allow', 'net', '/de/'),
  ('block', 'example.net', '/de/8'), ('block', 'org', '/es/')),
n AS (SELECT node, host, path FROM c WHERE ok UNION SELECT ch || cp || cq, ch, cp FROM c WHERE ok),
e AS (SELECT DISTINCT node AS a, ch || cp || cq AS b FROM c WHERE ok AND node <> ch || cp || cq),
b AS (SELECT a, b FROM e UNION SELECT b, a FROM e),
w AS (
  WITH RECURSIVE k(node, root) AS (SELECT a, a FROM b UNION SELECT b.b, k.root FROM k JOIN b ON b.a = k.node)
  SELECT node, min(root) AS root FROM k GROUP BY node),
j AS (
  SELECT node, (SELECT arg_max(verdict, length(rh || rp)) FROM r WHERE (n.host = rh OR ends_with(n.host, '.' || rh)) AND starts_with(n.path, rp)) AS verdict FROM n),
s AS (SELECT w.root, min(j.verdict) AS spread FROM w JOIN j USING (node) WHERE j.verdict IS NOT NULL GROUP BY w.root)
SELECT c.page_id, c.host, c.path,
  (SELECT arg_max(rh || rp, length(rh || rp)) FROM r WHERE (c.host = rh OR ends_with(c.host, '.' || rh)) AND starts_with(c.path, rp)) AS rule,
  coalesce((SELECT arg_max(verdict, length(rh || rp)) FROM r WHERE (c.host = rh OR ends_with(c.host, '.' || rh)) AND starts_with(c.path, rp)), s.spread, 'allow') AS verdict
FROM c LEFT JOIN w ON c.ok AND w.node = c.node LEFT JOIN s USING (root)
"""
