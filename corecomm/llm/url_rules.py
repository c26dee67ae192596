"""URL filters with redirect equivalence, in DataFrame operations only.

A url is judged first by the longest rule that fits it. Urls that no rule fits take the decision of
their aliases: urls joined by redirect or canonical-link edges form components, found over the
whole edge table, and a block anywhere in a component reaches every alias without a rule of its
own. An explicit allow always stands before what aliases say. Without a blocked alias a url passes. Urls are
compared as aliases in canonical form: scheme and host in lower case, without default port and fragment, with ``/`` for an
empty path.

Defined results: a null url, or one without ``://``, has an empty host and path, no rule and no
aliases, and passes. Rows are judged one by one; repeated urls get equal verdicts. Rules that fit
with equal length: the longer host wins. Output columns replace input columns of the same name.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from corecomm.operators.components import connected_components
from corecomm.plans.scratch import is_small

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Most blocked aliases that are broadcast.
BROADCAST_ALIASES = 1_000_000
Rule = tuple[str, str, str]
#: (verdict, host, path)
RULES: tuple[Rule, ...] = (
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
)


def host_of(url: Column) -> Column:
    rest = F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)
    return F.coalesce(F.translate(rest, UPPER, LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def canonical(url: Column) -> Column:
    """The form in which urls are compared as aliases; null for null and for what has no ``://``."""
    scheme = F.translate(F.regexp_extract(url, r"(?s)^(.*?)://", 1), UPPER, LOWER)
    host = host_of(url)
    port = F.when(scheme == "http", F.regexp_replace(host, r":(80)?$", "")).when(scheme == "https", F.regexp_replace(host, r":(443)?$", "")).otherwise(host)
    rest = F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^#]*)", 1)
    rest = F.when(F.startswith(rest, F.lit("/")), rest).otherwise(F.concat(F.lit("/"), rest))
    return F.when(url.contains("://"), F.concat(scheme, F.lit("://"), port, rest))


def matching_rule(host: Column, path: Column, rules: tuple[Rule, ...]) -> Column:
    """The longest fitting rule as struct(rule, verdict); null if none fits."""
    pick = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, rule_host, rule_path in sorted(rules, key=lambda r: (len(r[1]) + len(r[2]), len(r[1]))):
        fits = ((host == rule_host) | F.endswith(host, F.lit("." + rule_host))) & F.startswith(path, F.lit(rule_path))
        pick = F.when(fits, F.struct(F.lit(rule_host + rule_path).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(pick)
    return pick


def html_links(pages: DataFrame, url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(src, dst): canonical links and immediate refreshes that point to absolute urls."""
    tag = F.explode(F.regexp_extract_all(F.col(html_col), F.lit(r"(?is)(<(?:link|meta)\b[^>]*>)"), 1))
    tags = pages.where(F.col(html_col).rlike("(?i)canonical|refresh")).select(F.col(url_col).alias("src"), tag.alias("tag"))
    canonical = F.when(F.col("tag").rlike(r"""(?is)rel\s*=\s*["']?canonical"""), F.regexp_extract("tag", r"""(?is)href\s*=\s*["']?([^"'\s>]+)""", 1))
    refresh = F.when(F.col("tag").rlike(r"""(?is)http-equiv\s*=\s*["']?refresh"""), F.regexp_extract("tag", r"""(?is)url\s*=\s*["']?([^"'\s>;]+)""", 1))
    return tags.select("src", F.coalesce(canonical, refresh).alias("dst")).where(F.col("dst").contains("://"))


def judge_urls(pages: DataFrame, links: DataFrame, rules: tuple[Rule, ...] = RULES, url_col: str = "url") -> DataFrame:
    """``pages`` with host, path, rule and verdict; ``links`` holds (src, dst) redirect and canonical edges."""
    made = ("host", "path", "rule", "verdict")
    url = F.col(url_col)
    rest = [c for c in pages.columns if c not in made]
    judged = pages.select(*rest, host_of(url).alias("host"), path_of(url).alias("path")).withColumn("__cc_pick", matching_rule(F.col("host"), F.col("path"), rules))
    member = connected_components(links.select(canonical(F.col("src")).alias("src"), canonical(F.col("dst")).alias("dst")), "src", "dst")
    node = F.col("node")
    blocked = (
        member.withColumn("pick", matching_rule(host_of(node), path_of(node), rules))
        .groupBy("component")
        .agg(F.max(F.when(F.col("pick.verdict") == "block", True)).alias("any"))
        .where("any")
    )
    reached = member.join(blocked, "component").select(F.col("node").alias("__cc_url"), F.lit("block").alias("__cc_alias"))
    reached = F.broadcast(reached) if is_small(reached, BROADCAST_ALIASES) else reached
    out = judged.join(reached, canonical(judged[url_col]) == reached["__cc_url"], "left")
    verdict = F.coalesce(F.col("__cc_pick.verdict"), F.col("__cc_alias"), F.lit("allow"))
    return out.select(*rest, "host", "path", F.col("__cc_pick.rule").alias("rule"), verdict.alias("verdict"))
