"""URL filters with redirect equivalence.

Pages are judged by allow and block rules on host and path; the longest fitting rule wins. Redirects (meta refresh) and
canonical links of the pages, and spelling variants of one address (scheme, ``www.``, trailing slash, index file,
fragment, tracking parameters), are edges of an alias graph. Its connected components carry decisions to pages that
no rule fits: an allowed alias outweighs blocked ones, a blocked alias outweighs silence, and silence allows.

Link targets may be absolute, relative to the scheme, host or path of their page, or to its first ``<base href>``; they
are resolved against it, with dot segments removed and character references decoded as the parser of a page would.

Edge cases. A null url, or one without ``://``, has empty host and path, fits no rule and has no alias: allow. Repeated
rows get the same verdict each. Null html has no links. Extra columns pass through; output names that clash are
lengthened by underscores. Empty tables give empty results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from haloframe.llm.components import connected_components
from haloframe.llm.native import fresh, let
from haloframe.llm.scratch import materialize

#: Fixed values: (verdict, rule) of the production list; a rule is host, then path.
RULES = (("allow", "org/"), ("block", "example.org/es/"), ("block", "example.org/en/1"), ("allow", "com/fr/"), ("block", "com/de/"))

#: Query parameters that do not change what an address shows.
TRACKING = "utm_[a-z]+|ref|fbclid|gclid"

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def host_of(url: Column) -> Column:
    host = F.regexp_extract(F.coalesce(url, F.lit("")), "(?s)^.*?://([^/?#]*)", 1)
    return F.translate(host, _UPPER, _LOWER)


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), "(?s)^.*?://[^/?#]*([^?#]*)", 1)


def fitting_rule(host: Column, path: Column, rules=RULES) -> Column:
    """Struct (rule, verdict) of the longest rule that fits, else null. The table is compiled into one expression."""
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, rule in sorted(rules, key=lambda r: (len(r[1]), r[1])):
        cut = rule.index("/")
        fits = ((host == rule[:cut]) | host.endswith("." + rule[:cut])) & path.startswith(rule[cut:])
        out = F.when(fits, F.struct(F.lit(rule).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def address(url: Column) -> Column:
    """One spelling for the variants of an address; null without ``://``."""
    query = F.regexp_extract(url, "(?s)^[^?#]*\\?([^#]*)", 1)
    kept = F.array_sort(F.filter(F.split(query, "&"), lambda p: (p != "") & ~p.rlike(f"^(?:{TRACKING})(?:=|$)")))
    path = F.regexp_replace(path_of(url), "(?:/index\\.html?|/)$", "")
    host = F.regexp_replace(host_of(url), "^www\\.", "")
    return F.when(url.contains("://") & (host != ""), F.concat(host, path, F.lit("?"), F.array_join(kept, "&")))


def decoded(value: Column) -> Column:
    """An attribute value without its character references: the named ones that addresses hold, and ASCII by number."""
    out = value
    for name, char in (("quot", '"'), ("apos", "'"), ("lt", "<"), ("gt", ">"), ("sol", "/"), ("colon", ":"), ("quest", "?"), ("equals", "="), ("num", "#")):
        out = F.regexp_replace(out, f"&{name};", char)
    numbers = F.array_distinct(F.regexp_extract_all(out, F.lit("(?i)&#(?:x0*[2-7][0-9a-f]|0*(?:3[2-9]|[4-9][0-9]|1[01][0-9]|12[0-7]))(?![0-9a-f]);?"), 0))
    digits = lambda r: F.regexp_extract(r, "(?i)&#x?0*([0-9a-f]+)", 1)
    char = lambda r: F.char(F.when(r.rlike("(?i)^&#x"), F.conv(digits(r), 16, 10)).otherwise(digits(r)).cast("int"))
    out = F.aggregate(numbers, out, lambda text, r: F.replace(text, r, F.when(char(r) == "&", F.lit("&amp;")).otherwise(char(r))))
    return F.regexp_replace(out, "(?i)&amp;", "&")  # last, so that nothing is decoded twice


def without_dots(path: Column) -> Column:
    """A path without its ``.`` and ``..`` segments."""
    parts = F.split(path, "/", -1)
    last = F.element_at(parts, -1)
    start = F.array().cast("array<string>")
    back = lambda done: F.slice(done, F.lit(1), F.greatest(F.size(done) - 1, F.lit(1)))
    step = lambda done, x: F.when(x == ".", done).when(x == "..", back(done)).otherwise(F.array_append(done, x))
    kept = F.aggregate(parts, start, step)
    return F.concat(F.array_join(kept, "/"), F.when(last.isin(".", ".."), F.lit("/")).otherwise(F.lit("")))


def resolved(target: Column, base: Column) -> Column:
    """The absolute form of a link target on a page of the address ``base``; null where there is none."""
    at = F.regexp_extract(base, "(?s)^([^/?#]*?:)//", 1)
    top = F.regexp_extract(base, "(?s)^(.*?://[^/?#]*)", 1)
    path = path_of(base)
    folder = F.when(path == "", F.lit("/")).otherwise(F.regexp_extract(path, "(?s)^(.*/)[^/]*$", 1))
    query = F.regexp_extract(base, "(?s)^[^?#]*(\\?[^#]*)", 1)
    own, rest = F.regexp_extract(target, "(?s)^([^?#]*)", 1), F.regexp_extract(target, "(?s)^[^?#]*(.*)$", 1)
    full = (
        F.when(target.rlike("(?i)^[a-z][a-z0-9+.-]*://"), target)
        .when(target.rlike("(?i)^[a-z][a-z0-9+.-]*:"), F.lit(None))
        .when(target.startswith("//"), F.concat(at, target))
        .when(own.startswith("/"), F.concat(top, without_dots(own), rest))
        .when(own != "", F.concat(top, without_dots(F.concat(folder, own)), rest))
        .when(target.startswith("?"), F.concat(top, path, target))
        .otherwise(F.concat(top, path, query))
    )
    return F.when(base.contains("://") | target.contains("://"), full)


def links(html: Column, url: Column) -> Column:
    """Absolute forms of the addresses that a page names as its canonical form or forwards to."""
    tags = F.regexp_extract_all(F.coalesce(html, F.lit("")), F.lit("(?is)<(?:link|meta|base)\\b(?:[^>\"']|\"[^\"]*\"|'[^']*')*>"), 0)

    def value(tag: Column, name: str) -> Column:
        found = F.regexp_extract(tag, f"(?is)[\\s\"'/]{name}\\s*=\\s*(\"[^\"]*\"|'[^']*'|[^\\s>\"']+)", 1)
        return F.trim(F.regexp_replace(decoded(F.regexp_replace(found, "(?s)^[\"']|[\"']$", "")), "[\\t\\n\\r]", " "))

    def target(tag: Column) -> Column:
        forward = F.regexp_extract(value(tag, "content"), "(?is)^[\\s\\d.]*[;,\\s]\\s*url\\s*=\\s*[\"']?\\s*([^\"'\\s]+)", 1)
        canonical = tag.rlike("(?i)^<link") & value(tag, "rel").rlike("(?i)(?:^|\\s)canonical(?:$|\\s)")
        refresh = tag.rlike("(?i)^<meta") & value(tag, "http-equiv").rlike("(?i)^refresh$")
        return F.when(canonical, value(tag, "href")).when(refresh, forward).otherwise(F.lit(""))

    def of_page(t: Column) -> Column:
        bases = F.filter(F.transform(F.filter(t, lambda x: x.rlike("(?i)^<base")), lambda x: value(x, "href")), lambda x: x != "")
        base = F.when(F.size(bases) > 0, F.coalesce(resolved(F.get(bases, F.lit(0)), url), url)).otherwise(url)
        named = F.filter(F.transform(t, target), lambda x: x != "")
        return F.array_distinct(F.filter(F.transform(named, lambda x: resolved(x, base)), lambda x: x.isNotNull()))

    return let(tags, of_page)


def key_of(addr: Column) -> Column:
    """128 bits for an address, so that long addresses need not travel."""
    return F.md5(addr)


def judge_pages(pages: DataFrame, url: str = "url", html: str | None = "html", rules=RULES) -> DataFrame:
    """``pages`` with host, path, rule (null if none fits) and verdict (the rule's, else the aliases')."""
    host, path, rule, verdict, hit, node = fresh(pages, "host", "path", "rule", "verdict", "_hit", "_node")
    judged = pages.withColumns({host: host_of(F.col(url)), path: path_of(F.col(url)), node: key_of(address(F.col(url)))})
    judged = judged.withColumn(hit, fitting_rule(F.col(host), F.col(path), rules))
    seen = judged.select(F.col(node).alias("node"), F.col(hit)["verdict"].alias("verdict"), (links(F.col(html), F.col(url)) if html else F.array().cast("array<string>")).alias("to"))
    seen = materialize(seen.where(F.col("node").isNotNull()), "url-nodes")
    edges = seen.select(F.col("node").alias("a"), F.explode("to").alias("to")).select("a", key_of(address(F.col("to"))).alias("b"))
    component = connected_components(edges.where(F.col("b").isNotNull()), "url-cc")
    named = seen.where(F.col("verdict").isNotNull()).groupBy("node").agg(F.min("verdict").alias("verdict"))
    named = named.join(component, "node", "left").select(F.coalesce("component", "node").alias("component"), "verdict")
    # "allow" sorts before "block": the smallest verdict of a component gives allow its precedence
    decided = named.groupBy("component").agg(F.min("verdict").alias("verdict")).withColumnRenamed("component", "c")
    by_node = component.join(decided, F.col("component") == F.col("c")).select(F.col("node").alias("n"), F.col("verdict").alias("v"))
    alone = decided.join(component, F.col("c") == F.col("node"), "left_anti").select(F.col("c").alias("n"), F.col("verdict").alias("v"))
    out = judged.join(by_node.unionByName(alone), F.col(node) == F.col("n"), "left")
    return out.select(
        *[out[c] for c in pages.columns], host, path, F.col(hit)["rule"].alias(rule), F.coalesce(F.col(hit)["verdict"], F.col("v"), F.lit("allow")).alias(verdict)
    )


def op2_url_filter(spark, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url", "html")
    return judge_pages(pages).select("page_id", "host", "path", "rule", "verdict")


def _sql() -> str:
    def parts(u: str) -> str:
        return f"regexp_extract(coalesce({u}, ''), '(?s)^.*?://([^/?#]*)', 1)", f"regexp_extract(coalesce({u}, ''), '(?s)^.*?://[^/?#]*([^?#]*)', 1)"

    def addr(u: str) -> str:
        host, path = parts(u)
        host = f"regexp_replace(translate({host}, '{_UPPER}', '{_LOWER}'), '^www\\.', '')"
        kept = f"list_sort(list_filter(string_split(regexp_extract({u}, '(?s)^[^?#]*\\?([^#]*)', 1), '&'), lambda p: p <> '' AND NOT regexp_matches(p, '^(?:{TRACKING})(?:=|$)')))"
        return f"CASE WHEN contains({u}, '://') AND {host} <> '' THEN {host} || regexp_replace({path}, '(?:/index\\.html?|/)$', '') || '?' || coalesce(array_to_string({kept}, '&'), '') END"

    values = ", ".join(f"('{v}', '{r}', '{r[: r.index('/')]}', '{r[r.index('/'):]}')" for v, r in RULES)
    host, path = parts("url")
    return f"""
WITH RECURSIVE rules(verdict, rule, rhost, rpath) AS (VALUES {values}),
p AS (SELECT row_number() OVER () AS rid, page_id, translate({host}, '{_UPPER}', '{_LOWER}') AS host, {path} AS path, {addr('url')} AS node,
  list_filter(list_transform(list_filter(regexp_extract_all(coalesce(html, ''), '(?is)<(?:link|meta)\\b[^>]*>'),
    lambda t: regexp_matches(t, '(?is)rel\\s*=\\s*["'']?canonical|http-equiv\\s*=\\s*["'']?refresh')),
    lambda t: regexp_extract(t, '(?is)(?:href\\s*=\\s*["'']?|url\\s*=\\s*["'']?)\\s*([a-z]+://[^"''\\s>]+)', 1)), lambda x: x <> '') AS links FROM pages),
h AS (SELECT rid, arg_max(rule, length(rule)) AS rule, arg_max(verdict, length(rule)) AS verdict
  FROM p JOIN rules ON (host = rhost OR ends_with(host, '.' || rhost)) AND starts_with(path, rpath) GROUP BY rid),
t AS (SELECT node AS a, unnest(links) AS url FROM p WHERE node IS NOT NULL),
e AS (SELECT a, {addr('url')} AS b FROM t),
s AS (SELECT a, b FROM e WHERE b IS NOT NULL UNION SELECT b, a FROM e WHERE b IS NOT NULL),
c(n, r) AS (SELECT DISTINCT node, node FROM p WHERE node IS NOT NULL UNION SELECT DISTINCT b, b FROM s UNION SELECT s.b, c.r FROM c JOIN s ON c.n = s.a),
k AS (SELECT n, min(r) AS comp FROM c GROUP BY n),
v AS (SELECT comp, min(verdict) AS verdict FROM p JOIN h USING (rid) JOIN k ON p.node = k.n GROUP BY comp)
SELECT p.page_id, p.host, p.path, h.rule, coalesce(h.verdict, v.verdict, 'allow') AS verdict
FROM p LEFT JOIN h USING (rid) LEFT JOIN k ON p.node = k.n LEFT JOIN v USING (comp)"""


SQL = {"op2_url_filter": _sql()}
