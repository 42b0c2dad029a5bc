"""URL verdicts: host and path rules, and block decisions that follow redirects and canonical links to all aliases.

URLs that redirect to each other or name one another as canonical are aliases: one component of the link graph. A URL
that a rule fits has that rule's verdict. Otherwise, if any alias is explicitly allowed the verdict is allow, else if any
is blocked it is block, else allow. DataFrame and SQL functions only.

Defined results: a null URL or one without `://` has an empty host and path, fits no rule and has no aliases; a page
whose html is null has no links; the scheme and fragment don't tell aliases apart; repeated pages are judged alike.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import written
from .components import components

_AZ, _az = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


class Rule(NamedTuple):
    verdict: str
    host: str
    path: str


#: The rules of the query, fixed values.
RULES = (
    Rule("block", "com", "/en/"),
    Rule("allow", "example.com", "/en/7"),
    Rule("allow", "net", "/de/"),
    Rule("block", "example.net", "/de/8"),
    Rule("block", "org", "/es/"),
)
#: Rules given as a list become literals; a longer table would be joined by host suffix.
MOST_RULES = 2000

_AFTER = r"(?s)^.*?://([^/?#]*)([^?#]*)(\??[^#]*)"


def host_of(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, _AFTER, 1), F.lit("")), _AZ, _az)


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, _AFTER, 2), F.lit(""))


def node_of(url: Column) -> Column:
    """128 bits that name the URL without scheme and fragment; null where there is no host."""
    host = host_of(url)
    return F.when(host != "", F.md5(F.concat_ws("\n", host, path_of(url), F.regexp_extract(url, _AFTER, 3)).cast("binary")))


def rule_of(host: Column, path: Column, rules: tuple[Rule, ...] = RULES) -> Column:
    """struct(length, rule, verdict) of the longest rule that fits, or null."""
    if len(rules) > MOST_RULES:
        raise ValueError(f"more than {MOST_RULES} rules")
    fits = [
        F.when(((host == r.host) | host.endswith("." + r.host)) & path.startswith(r.path), F.struct(F.lit(len(r.host) + len(r.path)).alias("length"), F.lit(r.host + r.path).alias("rule"), F.lit(r.verdict).alias("verdict")))
        for r in rules
    ]
    return F.array_max(F.array(*fits)) if fits else F.lit(None).cast("struct<length:int,rule:string,verdict:string>")


_CANONICAL = r"""(?i)<link\b[^>]*\brel\s*=\s*["']?canonical\b[^>]*>"""
_HREF = r"""(?i)\bhref\s*=\s*["']?([^"'>\s]+)"""
_REFRESH = r"""(?i)<meta\b[^>]*\bhttp-equiv\s*=\s*["']?refresh\b[^>]*>"""
_REFRESH_URL = r"""(?i)\burl\s*=\s*["']?([^"'>\s;]+)"""


def resolved(base: Column, target: Column) -> Column:
    """The target of a link on the page `base`."""
    root = F.regexp_extract(base, r"(?s)^(.*?://[^/?#]*)", 1)
    folder = F.regexp_extract(base, r"(?s)^(.*?://[^/?#]*(?:/[^?#]*/|/)?)", 1)
    folder = F.when(folder.endswith("/"), folder).otherwise(F.concat(folder, F.lit("/")))
    return (
        F.when(target.rlike(r"^[A-Za-z][A-Za-z0-9+.-]*://"), target)
        .when(target.startswith("//"), F.concat(F.regexp_extract(base, r"(?s)^(.*?:)//", 1), target))
        .when(target.startswith("/"), F.concat(root, target))
        .otherwise(F.concat(folder, target))
    )


def page_links(pages: DataFrame) -> DataFrame:
    """url, target: canonical links and refresh redirects that the html of the pages names."""
    tags = F.concat(
        F.transform(F.regexp_extract_all("html", F.lit(_CANONICAL), 0), lambda t: F.regexp_extract(t, _HREF, 1)),
        F.transform(F.regexp_extract_all("html", F.lit(_REFRESH), 0), lambda t: F.regexp_extract(t, _REFRESH_URL, 1)),
    )
    lower = F.lower("html")
    some = pages.where(lower.contains("canonical") | lower.contains("refresh")).where(F.col("url").contains("://"))
    found = some.select("url", F.explode(tags).alias("target")).where(F.col("target") != "")
    return found.select("url", resolved(F.col("url"), F.col("target")).alias("target"))


def judged(pages: DataFrame, rules: tuple[Rule, ...] = RULES, redirects: DataFrame | None = None) -> DataFrame:
    """page_id, host, path, rule, verdict, component (null without aliases); redirects (url, target) are further edges."""
    links = page_links(pages)
    if redirects is not None:
        links = links.unionByName(redirects.select("url", "target"))
    links = written(links)
    verdict = lambda url: rule_of(host_of(url), path_of(url), rules)["verdict"]
    found = components(links.select(node_of(F.col("url")).alias("u"), node_of(F.col("target")).alias("v")))
    ends = links.select(F.explode(F.array("url", "target")).alias("url"))
    said = ends.select(node_of(F.col("url")).alias("node"), verdict(F.col("url")).alias("said")).groupBy("node").agg(F.min("said").alias("least"), F.max("said").alias("most"))
    aliases = written(found.join(said, "node").groupBy("component").agg(F.min("least").alias("inherited")))  # allow sorts before block
    named = found.join(aliases, "component")
    rows = pages.select("page_id", "url").select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"), node_of(F.col("url")).alias("node"))
    rows = rows.withColumn("fit", rule_of(F.col("host"), F.col("path"), rules)).join(named, "node", "left")
    return rows.select("page_id", "host", "path", F.col("fit.rule").alias("rule"), F.coalesce("fit.verdict", "inherited", F.lit("allow")).alias("verdict"), "component")
