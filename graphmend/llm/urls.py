"""URL block and allow rules, with block decisions carried over redirect and canonical-link edges."""

from __future__ import annotations

import re
from contextlib import suppress
from html.parser import HTMLParser
from urllib.parse import urljoin

from pyspark.sql import Column, DataFrame, functions as F

from . import common


def host_of(url: Column) -> Column:
    """Between the first :// and the next /, ? or #; ASCII letters lower-cased; empty without ://."""
    rest = F.expr("substring(url, locate('://', url) + 3)") if url is None else _after_scheme(url)
    host = F.regexp_extract(rest, r"^([^/?#]*)", 1)
    return F.coalesce(F.translate(host, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path_of(url: Column) -> Column:
    """After the host up to ? or # or the end."""
    return F.coalesce(F.regexp_extract(_after_scheme(url), r"^[^/?#]*([^?#]*)", 1), F.lit(""))


def _after_scheme(url: Column) -> Column:
    at = F.locate("://", url)
    return F.when(at > 0, F.substr(url, at + 3)).otherwise(F.lit(""))


def matching_rule(host: Column, path: Column, rules: list[tuple[str, str, str]]) -> tuple[Column, Column]:
    """Text and verdict of the longest rule (host, path, verdict) that fits, else null.

    A rule fits its host and all subdomains when the path starts with the rule's.  Longest
    counts the characters of host and path together; of equally long rules that fit, allow wins.
    """
    ordered = sorted(rules, key=lambda r: (-len(r[0] + r[1]), r[2] != "allow", r[0] + r[1]))
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for rule_host, rule_path, what in reversed(ordered):
        fits = ((host == rule_host) | host.endswith("." + rule_host)) & path.startswith(rule_path)
        name = F.when(fits, F.lit(rule_host + rule_path)).otherwise(name)
        verdict = F.when(fits, F.lit(what)).otherwise(verdict)
    return name, verdict


class _Links(HTMLParser):
    """Targets that a page declares by meta refresh and rel=canonical, and its first base; entities are decoded by the parser."""

    def __init__(self) -> None:
        super().__init__()
        self.targets: list[str] = []
        self.base = ""

    def handle_starttag(self, tag, attrs) -> None:
        at = {}
        for name, value in attrs:
            at.setdefault(name, value or "")
        if tag == "base":
            self.base = self.base or at.get("href", "")
        elif tag == "link" and "canonical" in at.get("rel", "").lower().split():
            self.targets.append(at.get("href", ""))
        elif tag == "meta" and at.get("http-equiv", "").strip().lower() == "refresh":
            found = re.search(r"(?i)[;,\s]\s*url\s*=\s*(?:\"([^\"]*)|'([^']*)|([^\"'].*))", ";" + at.get("content", ""), re.S)
            if found:
                self.targets.append(next(g for g in found.groups() if g is not None))


def declared(url: str, html: str) -> list[str]:
    """Absolute http(s) targets of a page, resolved against its url (or its base element)."""
    links = _Links()
    links.feed(html)
    links.close()
    out = []
    for target in links.targets:
        with suppress(ValueError):
            whole = urljoin(urljoin(url, links.base.strip()), target.strip()) if target.strip() else ""
            whole.encode()
            if re.match("(?i)https?://", whole) and whole != url:
                out.append(whole)
    return list(dict.fromkeys(out))


def page_edges(pages: DataFrame) -> DataFrame:
    """Edges (source, target) that pages declare: every meta refresh and rel=canonical, targets resolved against the page's url."""
    # entities may spell either word, so a page with neither word but with both a tag and an entity is read too
    likely = pages.where("url is not null and html is not null").where(F.col("html").rlike(r"(?i)canonical|refresh|<(?:link|meta)\b[^>]*&"))
    return likely.select(F.col("url").alias("source"), F.explode(F.udf(declared, "array<string>")("url", "html")).alias("target")).distinct()


def judge(pages: DataFrame, rules: list[tuple[str, str, str]], edges: DataFrame | None = None) -> DataFrame:
    """One row per row of pages: page_id, host, path, rule, verdict.

    A url that a rule fits has that rule's verdict, so an explicit allow holds whatever its
    aliases are.  Any other url is blocked when some url of its component (over the given
    edges and those that pages declare; a redirect's source and target both count as urls) is
    blocked by a rule; else it is allowed.  Null urls and urls without :// have empty host and
    path, fit no rule and are allowed.  Repeated urls share their component.  Only 64-bit ids
    of urls that have an edge travel through the component rounds.
    """
    spark = pages.sparkSession
    url = F.col("url")
    named = pages.select("page_id", "url", host_of(url).alias("host"), path_of(url).alias("path"))
    rule, verdict = matching_rule(F.col("host"), F.col("path"), rules)
    judged = named.withColumn("rule", rule).withColumn("own", verdict)
    links = page_edges(pages)
    if edges is not None:
        links = links.unionByName(edges.select("source", "target").where("source is not null and target is not null"))
    folder = common.scratch(spark)
    links = common.staged(links, f"{folder}/edges")
    if links.isEmpty():
        return judged.select("page_id", "host", "path", "rule", F.coalesce("own", F.lit("allow")).alias("verdict"))
    ends = links.select(F.explode(F.array("source", "target")).alias("url")).distinct()
    _, end_verdict = matching_rule(host_of(F.col("url")), path_of(F.col("url")), rules)
    nodes = ends.select(F.xxhash64("url").alias("node"), end_verdict.alias("own"))
    roots = common.components(links.select(F.xxhash64("source").alias("a"), F.xxhash64("target").alias("b")), folder)
    bad = nodes.where("own = 'block'").join(roots, "node").select("root").distinct()
    tainted = roots.join(bad, "root", "left_semi").select(F.col("node").alias("tainted")).distinct()
    found = judged.withColumn("node", F.xxhash64("url")).join(tainted, F.col("node") == F.col("tainted"), "left")
    blocked = F.when(F.col("tainted").isNotNull() & F.col("url").isNotNull(), F.lit("block")).otherwise(F.lit("allow"))
    return found.select("page_id", "host", "path", "rule", F.coalesce("own", blocked).alias("verdict"))
