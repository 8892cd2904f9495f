"""URL filters with redirect equivalence, with DataFrame functions only.

Addresses without scheme and fragment are the nodes; canonical links and redirects (a refresh header in the page, or
a given log) are edges. Other hosts or parameters are one page only where such an edge says so. Targets are resolved
against the page's address: absolute, without scheme, from the root, a query, or relative with ``.`` and ``..``.
Connected components of these edges carry decisions to aliases: a page that no rule fits is blocked if a member of
its component is blocked by rule, unless a member is allowed by rule, which takes precedence. All else is allowed.

Rules: (verdict, host, path). A rule fits its host and all subdomains if the path starts with its own; the longest
(host and path together) wins, and allow wins over block at equal length.

Defined results: a null address, or one without ``://``, has empty host and path and no rule; a null page
has no edges; repeated rows are judged each; an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from sgmatch.llm.components import components

RULES = (("block", "com", "/en/"), ("allow", "example.com", "/en/7"), ("allow", "net", "/de/"), ("block", "example.net", "/de/8"), ("block", "org", "/es/"))
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host(url: Column) -> Column:
    """After the first ``://`` up to ``/``, ``?``, ``#`` or the end; A-Z in lower case."""
    return F.translate(F.regexp_extract(F.coalesce(url, F.lit("")), r"^(?s:.*?)://([^/?#]*)", 1), UPPER, LOWER)


def path(url: Column) -> Column:
    """After the host up to ``?``, ``#`` or the end."""
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"^(?s:.*?)://[^/?#]*([^?#]*)", 1)


def rule(host: Column, path: Column, rules=RULES) -> tuple[Column, Column]:
    """(rule, verdict) of the longest fitting rule; nulls where none fits."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for kind, h, p in sorted(rules, key=lambda r: (len(r[1] + r[2]), r[0] == "allow")):  # the last to fit wins
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        name, verdict = F.when(fits, h + p).otherwise(name), F.when(fits, kind).otherwise(verdict)
    return name, verdict


def node(url: Column) -> Column:
    """Digest of the address without scheme and fragment; null without a host."""
    h, p = host(url), path(url)
    query = F.regexp_extract(url, r"^[^?#]*\?([^#]*)", 1)
    return F.when(h != "", F.md5(F.concat_ws("\n", h, F.when(p == "", "/").otherwise(p), query)))


def resolve(base: Column, target: Column) -> Column:
    """The address that ``target`` means on the page ``base``; null where it isn't one of a page, or the page itself."""
    scheme, root = F.regexp_extract(base, r"^([^:/?#]+):", 1), F.regexp_extract(base, r"^((?s:.*?)://[^/?#]*)", 1)
    bare = F.regexp_extract(target, r"^([^?#]*)", 1)
    after = F.regexp_extract(target, r"^[^?#]*(\?[^#]*)?", 1)
    folder = F.regexp_extract(path(base), r"^(.*/)", 1)
    whole = F.when(bare.startswith("/"), bare).otherwise(F.concat(F.when(folder == "", "/").otherwise(folder), bare))
    parts = F.split(whole, "/")
    up = lambda seen: F.when(F.size(seen) > 1, F.slice(seen, 1, F.size(seen) - 1)).otherwise(seen)
    step = lambda seen, x: F.when(x == "..", up(seen)).when(x == ".", seen).otherwise(F.concat(seen, F.array(x)))
    kept = F.aggregate(parts, F.expr("cast(array() as array<string>)"), step)
    ends = F.element_at(parts, -1).isin(".", "..")
    walked = F.concat(F.array_join(kept, "/"), F.when(ends, "/").otherwise(""))
    out = F.when(target.rlike(r"^[A-Za-z][A-Za-z0-9+.-]*:"), F.when(target.contains("://"), target))
    out = out.when(target.startswith("//"), F.concat(scheme, F.lit(":"), target))
    out = out.when((bare == "") & (after != ""), F.concat(root, path(base), after))
    return F.when(root != "", out.when(bare != "", F.concat(root, walked, after)))


def links(pages: DataFrame) -> DataFrame:
    """(url, target) of canonical links and refresh redirects, resolved."""
    html = F.col("html")
    tag = r"(?is)<link\b[^>]*>"
    meta = r"(?is)<meta\b[^>]*>"
    of = lambda name: rf"(?is)\b{name}\s*=\s*(?:\"\s*([^\">]*?)\s*\"|'\s*([^'>]*?)\s*'|([^\"'\s>]+))"
    pick = lambda t, pattern: F.concat(*(F.regexp_extract(t, pattern, i) for i in (1, 2, 3)))
    canonical = F.transform(F.filter(F.regexp_extract_all(html, F.lit(tag), F.lit(0)), lambda t: t.rlike(r"(?is)\brel\s*=\s*[\"']?\s*canonical\b")), lambda t: pick(t, of("href")))
    moved = r"(?is)\bcontent\s*=\s*[\"']?[^>]*?\burl\s*=\s*[\"']?\s*([^\"'\s>]+)"
    refresh = F.transform(F.filter(F.regexp_extract_all(html, F.lit(meta), F.lit(0)), lambda t: t.rlike(r"(?is)\bhttp-equiv\s*=\s*[\"']?\s*refresh\b")), lambda t: F.regexp_extract(t, moved, 1))
    some = pages.where(F.col("html").isNotNull() & F.col("url").isNotNull() & F.col("html").rlike("(?i)canonical|refresh"))
    target = some.select("url", F.explode(F.concat(canonical, refresh)).alias("t")).select("url", F.replace(F.col("t"), F.lit("&amp;"), F.lit("&")).alias("t")).where("t <> ''")
    return target.select("url", resolve(F.col("url"), F.col("t")).alias("target")).where("target is not null")


def judge(pages: DataFrame, rules=RULES, extra_links: DataFrame | None = None) -> DataFrame:
    """page_id, host, path, rule, verdict and component of every page. ``extra_links``: (url, target) of a redirect log."""
    pages = pages.select("page_id", F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    edges = links(pages)
    if extra_links is not None:
        edges = edges.unionByName(extra_links.select("url", "target"))
    found = components(edges.select(node(F.col("url")).alias("a"), node(F.col("target")).alias("b")))
    named, verdict = rule(host(F.col("url")), path(F.col("url")), rules)
    urls = pages.select("url").unionByName(edges.select(F.col("target").alias("url"))).where("url is not null")
    judged = urls.select(node(F.col("url")).alias("node"), verdict.alias("v")).where("v is not null and node is not null").groupBy("node").agg(F.max(F.col("v") == "allow").alias("allow"))
    spread = judged.join(found, judged["node"] == found["id"], "left").groupBy(F.coalesce("component", "node").alias("whole")).agg(F.max("allow").alias("allow"))
    mine = pages.select("page_id", host(F.col("url")).alias("host"), path(F.col("url")).alias("path"), named.alias("rule"), verdict.alias("own"), node(F.col("url")).alias("node"))
    mine = mine.join(found, mine["node"] == found["id"], "left").withColumn("component", F.coalesce("component", "node")).drop("id", "node")
    out = mine.join(spread, mine["component"] == spread["whole"], "left")
    final = F.coalesce("own", F.when(~F.col("allow"), "block").otherwise("allow"))
    return out.select("page_id", "host", "path", "rule", final.alias("verdict"), "component")


def op10_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(spark.read.parquet(f"{sf_dir}/pages.parquet"))




def _rule_sql(what: str, rules=RULES) -> str:
    order = sorted(rules, key=lambda r: (len(r[1] + r[2]), r[0] == "allow"), reverse=True)
    return "CASE " + " ".join(f"WHEN (host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}') THEN '{h + p if what == 'rule' else k}'" for k, h, p in order) + " END"


OP10_SQL = rf"""
WITH RECURSIVE tags AS (
  SELECT url, unnest(regexp_extract_all(html, '(?is)<(?:link|meta)\b[^>]*>')) AS tag FROM pages WHERE url IS NOT NULL),
raw AS (
  SELECT url, replace(CASE
    WHEN regexp_matches(tag, '(?is)^<link') AND regexp_matches(tag, '(?is)\brel\s*=\s*["'']?\s*canonical\b')
      THEN trim(regexp_extract(tag, '(?is)\bhref\s*=\s*("[^">]*"|''[^''>]*''|[^"''\s>]+)', 1), '"'' ')
    WHEN regexp_matches(tag, '(?is)^<meta') AND regexp_matches(tag, '(?is)\bhttp-equiv\s*=\s*["'']?\s*refresh\b')
      THEN regexp_extract(tag, '(?is)\bcontent\s*=\s*["'']?[^>]*?\burl\s*=\s*["'']?\s*([^"''\s>]+)', 1) END, '&amp;', '&') AS t FROM tags),
cut AS (
  SELECT url, t, regexp_extract(url, '^([^:/?#]+):', 1) AS scheme, regexp_extract(url, '^((?s:.*?)://[^/?#]*)', 1) AS root,
    regexp_extract(url, '^(?s:.*?)://[^/?#]*([^?#]*)', 1) AS own, regexp_extract(t, '^([^?#]*)', 1) AS bare, regexp_extract(t, '^[^?#]*(\?[^#]*)?', 1) AS more
  FROM raw WHERE t <> ''),
walk AS (
  SELECT *, string_split(CASE WHEN starts_with(bare, '/') THEN bare ELSE coalesce(nullif(regexp_extract(own, '^(.*/)', 1), ''), '/') || bare END, '/') AS parts FROM cut),
steps AS (
  SELECT DISTINCT url, t, parts, 0 AS i, CAST([] AS VARCHAR[]) AS seen FROM walk
  UNION ALL SELECT url, t, parts, i + 1, CASE parts[i + 1] WHEN '.' THEN seen WHEN '..' THEN CASE WHEN len(seen) > 1 THEN seen[:-2] ELSE seen END ELSE list_append(seen, parts[i + 1]) END
  FROM steps WHERE i < len(parts)),
walked AS (SELECT url, t, array_to_string(seen, '/') || CASE WHEN parts[-1] IN ('.', '..') THEN '/' ELSE '' END AS gone FROM steps WHERE i = len(parts)),
link AS (
  SELECT * FROM (
    SELECT url, CASE WHEN root = '' THEN NULL WHEN regexp_matches(t, '^[A-Za-z][A-Za-z0-9+.-]*:') THEN CASE WHEN contains(t, '://') THEN t END
      WHEN starts_with(t, '//') THEN scheme || ':' || t WHEN bare = '' AND more <> '' THEN root || own || more WHEN bare <> '' THEN root || gone || more END AS target
    FROM walk JOIN walked USING (url, t))
  WHERE target IS NOT NULL),
adr AS (SELECT DISTINCT url FROM (SELECT url FROM pages UNION ALL SELECT target FROM link) WHERE url IS NOT NULL),
split AS (
  SELECT url, translate(regexp_extract(url, '^(?s:.*?)://([^/?#]*)', 1), '{UPPER}', '{LOWER}') AS host, regexp_extract(url, '^(?s:.*?)://[^/?#]*([^?#]*)', 1) AS path,
    regexp_extract(url, '^[^?#]*\?([^#]*)', 1) AS query FROM adr),
named AS (
  SELECT url, host, path, {_rule_sql('rule')} AS rule, {_rule_sql('verdict')} AS own,
    CASE WHEN host <> '' THEN md5(concat_ws(chr(10), host, CASE path WHEN '' THEN '/' ELSE path END, query)) END AS node FROM split),
edge AS (
  SELECT a.node AS a, b.node AS b FROM link JOIN named a ON a.url = link.url JOIN named b ON b.url = link.target WHERE a.node <> b.node
  UNION SELECT b.node, a.node FROM link JOIN named a ON a.url = link.url JOIN named b ON b.url = link.target WHERE a.node <> b.node),
reach AS (SELECT DISTINCT node AS a, node AS b FROM named WHERE node IS NOT NULL UNION SELECT reach.a, edge.b FROM reach JOIN edge ON edge.a = reach.b),
verdicts AS (SELECT reach.a AS node, min(reach.b) AS component, bool_or(named.own = 'allow') AS allowed, bool_or(named.own = 'block') AS blocked FROM reach JOIN named ON named.node = reach.b GROUP BY 1)
SELECT p.page_id, coalesce(n.host, '') AS host, coalesce(n.path, '') AS path, n.rule,
  coalesce(n.own, CASE WHEN v.blocked AND NOT v.allowed THEN 'block' ELSE 'allow' END) AS verdict, v.component
FROM pages p LEFT JOIN named n ON n.url = p.url LEFT JOIN verdicts v ON v.node = n.node
"""
