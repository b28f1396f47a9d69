"""URL decisions with redirect equivalence, in DataFrame operations only.

Rules are (host, path prefix) with a decision; a rule fits its host and all subdomains when the URL's path starts with
the rule's path, and the longest fitting rule wins.  A URL that no rule fits is blocked when an alias of it is blocked by
a rule: aliases are the connected components over shared addresses, canonical links, refresh redirects found in the
page (both resolved against the page's URL), and redirects given as a table.  A URL that a rule allows explicitly stays allowed whatever its aliases are, and
does not unblock them.

Pages meet in addresses, not in pairs: every page touches its own address and those it points to, and each address is
replaced by a link to the smallest page that touches it, so an address that a third of all pages share gives one link a
page.  Addresses are compared without fragment and with the host in lower case.

Cases: a null url, or one without ``://``, has an empty host and path, fits no rule and touches no address of its own;
null html has no links; pages with a null page_id are judged by their rule alone; rows that repeat a page_id are one
node with all their addresses and each get their row; an empty table gives no rows; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import connected_components, cut_lineage

# The rules of the contract, (decision, host, path prefix).
RULES = (
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
)

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


def _after_scheme(url: Column) -> Column:
    """What follows the first ``://``; empty if there is none."""
    at = F.coalesce(F.locate("://", url), F.lit(0))
    return F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise("")


def host_of(url: Column) -> Column:
    return F.translate(F.regexp_extract(_after_scheme(url), "^[^/?#]*", 0), _UPPER, _LOWER)


def path_of(url: Column) -> Column:
    return F.regexp_extract(_after_scheme(url), "^[^/?#]*([^?#]*)", 1)


def address(url: Column) -> Column:
    """Host, path and query; null where there is no host."""
    rest = F.regexp_extract(_after_scheme(url), "^[^/?#]*([^#]*)", 1)
    host = host_of(url)
    return F.when(host != "", F.concat(host, F.when(rest == "", "/").otherwise(rest)))


def longest_rule(host: Column, path: Column, rules: Sequence[tuple[str, str, str]] = RULES) -> tuple[Column, Column]:
    """(rule as text, decision) of the longest rule that fits, both null if none does."""
    ordered = sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1], r[2]))
    name, decision = F.lit(None).cast("string"), F.lit(None).cast("string")
    for verdict, h, p in reversed(ordered):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        name, decision = F.when(fits, h + p).otherwise(name), F.when(fits, verdict).otherwise(decision)
    return name, decision


def _attribute(tag: Column, name: str) -> Column:
    """The value of an attribute inside one tag, entities for & resolved; empty if it is absent."""
    raw = F.regexp_extract(tag, rf"(?i)\s{name}\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))", 0)
    value = F.regexp_replace(raw, rf"(?i)^\s*{name}\s*=\s*[\"']?|[\"']$", "")
    return F.replace(F.trim(value), F.lit("&amp;"), F.lit("&"))


def _without_dots(path: Column) -> Column:
    """A path from the root with its ``.`` and ``..`` segments carried out."""
    parts = F.split(path, "/")
    kept = F.aggregate(
        F.slice(parts, 2, 1 << 30),
        F.array().cast("array<string>"),
        lambda done, x: F.when(x == "..", F.slice(done, F.lit(1), F.greatest(F.size(done) - 1, F.lit(0)))).when(x == ".", done).otherwise(F.array_append(done, x)),
    )
    folder = F.element_at(parts, -1).isin(".", "..") & (F.size(kept) > 0)
    return F.concat(F.lit("/"), F.array_join(kept, "/"), F.when(folder, "/").otherwise(""))


def _resolve(base: Column, link: Column) -> Column:
    """An absolute form of a link, by the page's own url; null for an empty link and one of a scheme without ``//``.  A
    markup's ``base`` tag is not read."""
    root = F.concat(F.coalesce(F.substring_index(base, "://", 1), F.lit("http")), F.lit("://"), host_of(base))
    own = F.when(path_of(base) == "", "/").otherwise(path_of(base))
    path, rest = F.regexp_extract(link, "^[^?#]*", 0), F.regexp_extract(link, "(?s)^[^?#]*(.*)$", 1)
    return (
        F.when(link.rlike("^[A-Za-z][A-Za-z0-9+.-]*://"), link)
        .when(link.rlike("^[A-Za-z][A-Za-z0-9+.-]*:") | (link == ""), F.lit(None).cast("string"))
        .when(link.startswith("//"), F.concat(F.substring_index(root, "//", 1), link))
        .when(link.startswith("/"), F.concat(root, _without_dots(path), rest))
        .when(link.startswith("#"), base)
        .when(link.startswith("?"), F.concat(root, own, rest))
        .otherwise(F.concat(root, _without_dots(F.concat(F.regexp_extract(own, "(?s)^.*/", 0), path)), rest))
    )


def page_links(pages: DataFrame) -> DataFrame:
    """(page_id, target url): canonical links and refresh redirects of the pages' markup."""
    tags = F.filter(
        F.regexp_extract_all(F.col("html"), F.lit(r"(?i)<(?:link|meta)\s[^>]*>"), F.lit(0)),
        lambda t: t.rlike(r"(?i)\srel\s*=\s*[\"']?canonical\b") | t.rlike(r"(?i)\shttp-equiv\s*=\s*[\"']?refresh\b"),
    )
    tag = pages.where(F.col("html").rlike(r"(?i)canonical|refresh")).select("page_id", "url", F.explode(tags).alias("tag"))
    to = F.when(tag.tag.rlike("(?i)^<link"), _attribute(tag.tag, "href")).otherwise(
        F.regexp_extract(_attribute(tag.tag, "content"), r"(?i)^\s*[0-9.]*\s*[;,]\s*url\s*=\s*['\"]?([^'\"]*)", 1)
    )
    return tag.select("page_id", _resolve(F.col("url"), to).alias("target")).where("target is not null and target != ''")


def aliases(pages: DataFrame, redirects: DataFrame | None = None) -> DataFrame:
    """(id, component) of the pages that share an address with another page.  ``redirects`` is (source, target) urls."""
    own = pages.select("page_id", address(F.col("url")).alias("a"))
    touch = own.union(page_links(pages).select("page_id", address(F.col("target")).alias("a")))
    if redirects is not None:
        pair = redirects.select(address(F.col("source")).alias("s"), address(F.col("target")).alias("t")).where("s is not null and t is not null").distinct()
        touch = touch.union(own.join(pair, F.col("a") == F.col("s")).select("page_id", F.col("t").alias("a")))
    touch = touch.where("page_id is not null and a is not null").distinct()
    shared = touch.groupBy("a").agg(F.min("page_id").alias("v"), F.max("page_id").alias("w")).where("v < w").select("a", "v")
    return connected_components(touch.join(shared, "a").select(F.col("page_id").alias("u"), "v"))


def judge(pages: DataFrame, rules: Sequence[tuple[str, str, str]] = RULES, redirects: DataFrame | None = None) -> DataFrame:
    """page_id, host, path, rule, verdict of every row."""
    p = pages.select(F.col("page_id").cast("bigint").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    groups = cut_lineage(aliases(p, redirects))
    host, path = host_of(F.col("url")), path_of(F.col("url"))
    seen = p.select("page_id", host.alias("host"), path.alias("path"))
    rule, decision = longest_rule(F.col("host"), F.col("path"), rules)
    ruled = seen.select("*", rule.alias("rule"), decision.alias("decision"))
    hit = ruled.where("decision = 'block'").select(F.col("page_id").alias("id")).distinct().join(groups, "id").select("component").distinct()
    tainted = groups.join(hit, "component").select("id", F.lit(True).alias("tainted"))
    met = ruled.join(tainted, F.col("page_id") == F.col("id"), "left")
    verdict = F.coalesce("decision", F.when(F.col("tainted"), "block").otherwise("allow"))
    return met.select("page_id", "host", "path", "rule", verdict.alias("verdict"))
