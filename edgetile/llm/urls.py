"""URL filters over redirect equivalence.

URLs that lead to one page are one node by normal form (lower-case host without www., m. and default port; no scheme, query, fragment, .html and
final slash). Nodes are linked by canonical links and by redirects (meta refresh) found in the pages' HTML. Connected components of
these edges are the alias classes. Block rules and allow rules match single URLs; a class with an allowed member is allowed, else a
class with a blocked member is blocked, else it stays undecided, which is not blocked. Targets that are no page themselves count too: a page
whose canonical link names a blocked URL is blocked.

Result: page_id, url, component (the smallest md5 of a normal form in it), own_rule (allow, block or null), blocked, reason (allow, block
or alias of one, or null). By default the tables BLOCKED_DOMAINS, BLOCKED_HOST_WORDS, BLOCKED_PATH_WORDS and
ALLOWED_DOMAINS block and allow; the query string takes no part there. Defined results: null and blank URLs are alone in a component of null and never blocked; null or empty HTML has no
link; equal rows are each decided; an empty table gives an empty one; extra columns are not read.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import written
from .components import components

#: A domain stands for itself and its subdomains, gov and edu for all below them.
BLOCKED_DOMAINS = tuple(f"{name}.example.{top}" for name in ("ads-track", "adult-x", "casino-win", "cheap-pills", "free-bets", "spam-farm") for top in ("com", "net", "org"))
#: Whole words of the host or path, between any other characters than letters and digits.
BLOCKED_PATH_WORDS = ("casino", "casinos", "cialis", "porn", "porno", "viagra", "warez", "xxx")
BLOCKED_HOST_WORDS = (*BLOCKED_PATH_WORDS, "betting", "escorts", "gambling", "jackpot", "poker", "roulette")
#: Reference works and public bodies, which write on blocked words.
ALLOWED_DOMAINS = ("ac.uk", "archive.org", "edu", "europa.eu", "gov", "gov.uk", "who.int", "wikimedia.org", "wikipedia.org", "wiktionary.org")

_CANONICAL = r"(?i)<link[^>]*rel=[\"']?canonical[\"']?[^>]*href=[\"']?([^\"'\s>]+)"
_CANONICAL_2 = r"(?i)<link[^>]*href=[\"']?([^\"'\s>]+)[^>]*rel=[\"']?canonical"
_REFRESH = r"(?i)<meta[^>]*http-equiv=[\"']?refresh[^>]*url=[\"']?([^\"'\s>]+)"


def host(url: Column) -> Column:
    return F.regexp_replace(F.lower(F.regexp_extract(url, r"^[a-zA-Z]+://([^/?#]*)", 1)), r"^(www\.|m\.)|:(80|443)$", "")


def normal(url: Column) -> Column:
    path = F.regexp_replace(url, r"^[a-zA-Z]+://[^/?#]*|[?#].*$", "")
    return F.concat(host(url), F.regexp_replace(F.regexp_replace(path, r"/$", ""), r"\.html$", ""))


def absolute(link: Column, base: Column) -> Column:
    """A link resolved on the URL of its page: absolute, //host, /path or relative to the folder."""
    return (
        F.when(link.rlike(r"^[a-zA-Z]+://"), link)
        .when(link.startswith("//"), F.concat(F.lit("http:"), link))
        .when(link.startswith("/"), F.concat(F.regexp_extract(base, r"^([a-zA-Z]+://[^/?#]*)", 1), link))
        .otherwise(F.concat(F.regexp_extract(base, r"^([a-zA-Z]+://[^?#]*/|[a-zA-Z]+://[^/?#]*)", 1), F.when(base.rlike(r"^[a-zA-Z]+://[^/?#]*$"), F.lit("/")).otherwise(F.lit("")), link))
    )


def listed(domains: tuple[str, ...] = (), host_words: tuple[str, ...] = (), path_words: tuple[str, ...] = ()) -> str:
    """A pattern (of Java and RE2) for the URLs on the domains or with one of the words; without any it matches nothing."""
    any_of = lambda x: "(?:" + "|".join(re.escape(v.lower()) for v in x) + ")"
    parts = []
    if domains:
        parts.append(rf"(?:[^/?#@]*@)?(?:[^/?#@]*\.)?{any_of(domains)}\.?(?::[0-9]*)?(?:[/?#]|$)")
    if host_words:
        parts.append(rf"(?:[^/?#@]*@)?(?:[^/?#@]*[^a-z0-9/?#@])?{any_of(host_words)}(?:[^a-z0-9/?#@][^/?#@]*)?(?:[/?#]|$)")
    if path_words:
        parts.append(rf"[^/?#]*/(?:[^?#]*[^a-z0-9?#])?{any_of(path_words)}(?:[^a-z0-9]|$)")
    return rf"(?i)^\s*(?:[a-z][a-z0-9+.-]*:)?//(?:{'|'.join(parts)})" if parts else r"[^\s\S]"


def rule(url: Column, block: str, allow: str) -> Column:
    return F.when(url.rlike(allow), F.lit("allow")).when(url.rlike(block), F.lit("block"))


#: The defaults of decide().
BLOCK = listed(BLOCKED_DOMAINS, BLOCKED_HOST_WORDS, BLOCKED_PATH_WORDS)
ALLOW = listed(ALLOWED_DOMAINS)


def decide(pages: DataFrame, block: str = BLOCK, allow: str = ALLOW) -> DataFrame:
    known = F.length(F.trim("url")) > 0
    rows = pages.select("page_id", "url", F.when(known, F.md5(normal(F.col("url")))).alias("node"), F.when(known, rule(F.col("url"), block, allow)).alias("own_rule"))
    links = F.filter(F.array(*(F.regexp_extract("html", x, 1) for x in (_CANONICAL, _CANONICAL_2, _REFRESH))), lambda x: x != "")
    targets = pages.where(known & F.col("html").isNotNull()).select(F.md5(normal(F.col("url"))).alias("node"), F.col("url").alias("base"), F.explode(links).alias("link"))
    targets = written(targets.select("node", absolute(F.col("link"), F.col("base")).alias("to")).select("node", F.md5(normal(F.col("to"))).alias("target"), rule(F.col("to"), block, allow).alias("rule")))
    linked = components(targets.select(F.col("node").alias("a"), F.col("target").alias("b")))
    marks = rows.where("node is not null").select("node", F.col("own_rule").alias("rule")).union(targets.select("target", "rule")).where("rule is not null").distinct()
    by_class = marks.join(linked, "node", "left").groupBy(F.coalesce("component", "node").alias("component")).agg(F.bool_or(F.col("rule") == "allow").alias("yes"), F.bool_or(F.col("rule") == "block").alias("no"))
    placed = rows.join(linked, "node", "left").withColumn("component", F.coalesce("component", "node"))
    joined = placed.join(by_class, "component", "left")
    decision = F.when(F.col("yes"), "allow").when(F.col("no"), "block")
    reason = F.when(decision.isNull(), None).when(F.col("own_rule") == decision, decision).otherwise(F.concat(F.lit("alias of "), decision))
    return joined.select("page_id", "url", "component", "own_rule", F.coalesce(decision == "block", F.lit(False)).alias("blocked"), reason.alias("reason"))
