"""URL filters with redirect equivalence.

A rule is a host and a path; it fits the host and all its subdomains where the
url's path starts with the rule's, and the longest fitting rule decides. Pages that
no rule decides inherit from their aliases: redirects (``meta refresh``) and canonical
links are the edges between urls, and nothing else makes two urls equal but the case of
scheme and host and a fragment. Targets may be relative to the page, and all of a page's
count. Rules decide on every url of a component, whether or not a page of it is held;
within a component an explicit allow beats a block, and without either the page is allowed.

Only DataFrame and SQL functions are used. Only urls that a link names enter the
components; what a component passes on is one flag, and undecided pages meet the blocked
urls in a join that is broadcast up to a counted size and may be split beyond it.

Edge cases: a null url, or one without ``://``, has an empty host and path, no rule
and no aliases, and is allowed; null html has no links; repeated rows each get a row.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from dedupcap.llm.components import connected_components
from dedupcap.llm.listing import lookup
from dedupcap.llm.runtime import saved

# Verdict, host and path of the standing rules.
RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
SPLIT = r"(?s)^(.*?)://([^/?#]*)([^?#]*)(\??[^#]*)"
CANONICAL = r"(?is)<link\b[^>]*\srel\s*=\s*[\"']?\s*canonical[^>]*>"
HREF = r"(?is)\shref\s*=\s*[\"']?\s*([^\"'\s>]+)"
REFRESH = r"(?is)<meta\b[^>]*\shttp-equiv\s*=\s*[\"']?\s*refresh[^>]*>"
GOAL = r"(?is)\burl\s*=\s*[\"']?([^\"'\s>]+)"
AMPERSAND = r"(?i)&(amp|#38|#x26);"
BROADCAST_URLS = 1 << 17
SCHEME = r"^[A-Za-z][A-Za-z0-9+.\-]*:"


def _part(url: Column, k: int) -> Column:
    return F.coalesce(F.regexp_extract(url, SPLIT, k), F.lit(""))


def host(url: Column) -> Column:
    return F.translate(_part(url, 2), _UPPER, _LOWER)


def path(url: Column) -> Column:
    return _part(url, 3)


def fitting(host: Column, path: Column, rules: Sequence[tuple[str, str, str]] = RULES) -> Column:
    """Struct (rule, verdict) of the longest rule that fits, or null."""
    out = F.lit(None)
    for verdict, h, p in sorted(rules, key=lambda r: (len(r[1] + r[2]), r[1], r[2])):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        out = F.when(fits, F.struct(F.lit(h + p).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def node(url: Column) -> Column:
    """A url without its fragment, scheme and host in lower case; null where there is none."""
    form = F.concat(F.translate(_part(url, 1), _UPPER, _LOWER), F.lit("://"), host(url), path(url), _part(url, 4))
    return F.when(url.contains("://"), form)


def without_dots(path: Column) -> Column:
    """A path that begins with a slash, its ``.`` and ``..`` segments followed; one at the end leaves a slash."""
    none = F.array().cast("array<string>")
    step = lambda got, x: F.when(x == ".", got).when(x == "..", F.slice(got, F.lit(1), F.greatest(F.size(got) - 1, F.lit(0)))).otherwise(F.concat(got, F.array(x)))
    ended = F.regexp_replace(path, r"/(\.\.?)$", "/$1/")
    return F.concat(F.lit("/"), F.array_join(F.aggregate(F.split(F.substr(ended, F.lit(2)), "/"), none, step), "/"))


def resolved(to: Column, url: Column) -> Column:
    """The absolute url of a link on the page ``url``; null where it leads to no page or to a place on the same one."""
    root = F.regexp_extract(url, "(?s)^.*?://[^/?#]*", 0)
    own, rest = F.regexp_extract(to, r"(?s)^[^?#]*", 0), F.regexp_extract(to, r"(?s)^[^?#]*(.*)$", 1)
    folder = F.concat(F.lit("/"), F.regexp_extract(path(url), r"(?s)^/(.*/)", 1))
    return (
        F.when(to.rlike(SCHEME + "//"), to)
        .when(to.rlike(SCHEME) | to.startswith("#"), None)
        .when(to.startswith("//"), F.concat(F.regexp_extract(url, "(?s)^(.*?:)//", 1), to))
        .when(to.startswith("/"), F.concat(root, without_dots(own), rest))
        .when(to.startswith("?"), F.concat(root, path(url), rest))
        .otherwise(F.concat(root, without_dots(F.concat(folder, own)), rest))
    )


def links(pages: DataFrame, url_col: str, html_col: str) -> DataFrame:
    """(a, b): urls that a redirect or a canonical link joins."""
    each = lambda tag, goal: F.transform(F.regexp_extract_all(html_col, F.lit(tag), F.lit(0)), lambda t: F.regexp_extract(t, goal, 1))
    found = pages.select(F.col(url_col).alias("url"), F.explode(F.concat(each(CANONICAL, HREF), each(REFRESH, GOAL))).alias("to")).where("to != '' and contains(url, '://')")
    to = F.regexp_replace("to", AMPERSAND, "&")
    return found.select(node(F.col("url")).alias("a"), node(resolved(to, F.col("url"))).alias("b")).where("a != b").distinct()


def filter_urls(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", rules: Sequence[tuple[str, str, str]] = RULES) -> DataFrame:
    """id, host, path, rule and verdict of every row."""
    url = F.col(url_col)
    base = pages.select(F.col(id_col), host(url).alias("host"), path(url).alias("path"), node(url).alias("node"))
    base = base.withColumn("fit", fitting(F.col("host"), F.col("path"), rules)).select(id_col, "host", "path", "node", "fit.rule", "fit.verdict")
    aliases = connected_components(links(pages, url_col, html_col), most=BROADCAST_URLS)
    says = fitting(host(F.col("node")), path(F.col("node")), rules)["verdict"]
    votes = aliases.withColumn("says", says).groupBy("component").agg(F.max(F.coalesce(F.col("says") == "allow", F.lit(False))).alias("allow"), F.max(F.coalesce(F.col("says") == "block", F.lit(False))).alias("block"))
    blocked = saved(aliases.join(votes.where("block and not allow"), "component").select("node", F.lit("block").alias("inherited")), "blocked")
    open_ = lookup(base.where("verdict is null and node is not null"), blocked, ["node"], "left", BROADCAST_URLS).withColumn("verdict", F.coalesce("inherited", F.lit("allow")))
    rest = base.where("verdict is not null or node is null").withColumn("verdict", F.coalesce("verdict", F.lit("allow")))
    columns = [id_col, "host", "path", "rule", "verdict"]
    return rest.select(*columns).unionByName(open_.select(*columns))
