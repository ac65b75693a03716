"""URL filter with redirect equivalence, DataFrame operations only."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import connected_components

#: (action, host, path): the longest rule wins, allow or block.
Rule = tuple[str, str, str]

#: More rules than this are joined by shuffle, not broadcast.
BROADCAST_RULES = 100_000

_REFRESH = r"(?i)<meta\b[^>]*http-equiv\s*=\s*[\"']?refresh[\"']?[^>]*content\s*=\s*[\"'][^\"'>]*?url\s*=\s*([^\"'>\s]+)"
_CANONICAL = r"(?i)<link\b[^>]*\brel\s*=\s*[\"']?canonical[\"']?[^>]*\bhref\s*=\s*[\"']?([^\"'>\s]+)"
_CANONICAL_LAST = r"(?i)<link\b[^>]*\bhref\s*=\s*[\"']?([^\"'>\s]+)[\"']?[^>]*\brel\s*=\s*[\"']?canonical\b"

#: Tags whose links are aliases, and the attributes read from them: double-quoted, single-quoted or bare.
_TAGS = r"(?is)<(?:meta|link)(?=[\s/\"'])(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+>"
_ATTRIBUTE = r"(?is)[\s/\"']{0}\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))"
_TARGET = r"(?is)^[^;,]*[;,]?\s*url\s*=\s*(?:\"([^\"]*)|'([^']*)|([^\s\"'>]+))"


def host_of(url: Column) -> Column:
    """After the first :// up to /, ?, # or the end, A-Z lower-cased; empty without ://."""
    rest = F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1)
    return F.coalesce(F.translate(rest, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"), F.lit(""))


def path_of(url: Column) -> Column:
    """What follows the host up to ?, # or the end."""
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def node_of(url: Column) -> Column:
    """Identity of a URL in the alias graph: host, path and query; scheme and fragment do not matter. Null without host."""
    query = F.regexp_extract(url, r"(?s)^.*?://[^?#]*(\?[^#]*)", 1)
    return F.when(host_of(url) != "", F.concat(host_of(url), path_of(url), F.coalesce(query, F.lit(""))))


def _one_of(column: Column, pattern: str) -> Column:
    """The group that matched, of a pattern's three; empty without a match."""
    return F.trim(F.concat(*(F.regexp_extract(column, pattern, k) for k in (1, 2, 3))))


def resolved(base: Column, target: Column) -> Column:
    """The absolute form of a link's target on a page: by scheme, host, root, query or the page's folder, dot segments removed."""
    root, path = F.concat(F.lit("x://"), host_of(base)), path_of(base)
    folder = F.when(path.contains("/"), F.regexp_extract(path, r"(?s)^(.*/)", 1)).otherwise(F.lit("/"))
    full = (
        F.when(target.rlike(r"^[A-Za-z][A-Za-z0-9+.-]*:"), target)
        .when(target.startswith("//"), F.concat(F.lit("x:"), target))
        .when(target.startswith("/"), F.concat(root, target))
        .when(target.startswith("?"), F.concat(root, path, target))
        .otherwise(F.concat(root, folder, target))
    )
    way = F.slice(F.split(path_of(full), "/"), 2, 1_000_000)
    last = F.element_at(way, -1)
    none = F.array().cast("array<string>")
    step = lambda kept, x: F.when(x == "..", F.slice(kept, 1, F.greatest(F.size(kept) - 1, F.lit(0)))).when(x == ".", kept).otherwise(F.concat(kept, F.array(x)))
    # A last segment of dots names a folder.
    kept = F.concat(F.aggregate(way, none, step), F.when(last.isin(".", ".."), F.array(F.lit(""))).otherwise(none))
    query = F.regexp_extract(full, r"(?s)^.*?://[^?#]*(\?[^#]*)", 1)
    flat = F.concat(F.lit("x://"), host_of(full), F.lit("/"), F.array_join(kept, "/"), query)
    return F.when(path_of(full).rlike(r"(^|/)\.\.?(/|$)"), flat).otherwise(full)


def alias_edges(pages: DataFrame, url: str = "url", html: str = "html") -> DataFrame:
    """(a, b): the page's node and the node of every redirect (refresh) or canonical-link target.

    Attributes may come in any order, quoted in either way or bare; targets may be absolute or relative to the
    scheme, the host's root or the page's folder. Fragments alone and other schemes (mailto:) lead nowhere."""
    tags = pages.select(F.col(url).alias("from"), F.explode(F.regexp_extract_all(F.col(html), F.lit(_TAGS), 0)).alias("tag"))
    read = lambda name: _one_of(F.col("tag"), _ATTRIBUTE.format(name))
    content = _one_of(read("content"), _TARGET)
    refresh = F.when(F.lower(F.substring("tag", 2, 4)) == "meta", F.when(F.lower(read("http-equiv")) == "refresh", content))
    canonical = F.when(F.array_contains(F.split(F.lower(read("rel")), r"\s+"), "canonical"), read("href"))
    is_link = F.lower(F.substring("tag", 2, 4)) == "link"
    found = tags.select("from", F.coalesce(refresh, F.when(is_link, canonical)).alias("to"))
    # What the whole-page patterns find in tags of broken form counts as before.
    loose = F.array(*(F.regexp_extract(F.col(html), p, 1) for p in (_REFRESH, _CANONICAL, _CANONICAL_LAST)))
    loose = pages.select(F.col(url).alias("from"), F.explode(loose).alias("to")).where("startswith(`to`, '/') or contains(`to`, '://')")
    found = found.unionByName(loose)
    found = found.where("`to` <> '' and not startswith(`to`, '#')").distinct()
    rows = found.select(node_of(F.col("from")).alias("a"), node_of(resolved(F.col("from"), F.col("to"))).alias("b"))
    return rows.where("a is not null and b is not null and a <> b").distinct()


def rule_table(spark, rules: Sequence[Rule]) -> DataFrame:
    return spark.createDataFrame([(a, h, p, h + p) for a, h, p in rules], "action string, rule_host string, rule_path string, rule string")


def decide(keyed: DataFrame, rules: DataFrame) -> DataFrame:
    """keyed: (key, host, path). The longest fitting rule of each key that has one: (key, rule, action)."""
    labels = F.split("host", r"\.")
    ends = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    tried = keyed.where("host <> ''").select("key", "path", F.explode(ends).alias("rule_host"))
    side = F.broadcast(rules) if rules.count() <= BROADCAST_RULES else rules
    fits = tried.join(side, "rule_host").where(F.col("path").startswith(F.col("rule_path")))
    order = F.struct(F.length("rule"), F.length("rule_host"), F.col("action"), F.col("rule"))
    return fits.groupBy("key").agg(F.max(order).alias("best")).select("key", F.col("best.rule").alias("rule"), F.col("best.action").alias("action"))


def judge_urls(pages: DataFrame, rules: Sequence[Rule], page_id: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """page_id, host, path, rule, verdict (allow or block), component_blocked, for every row.

    A page's own rule decides, the longest fitting one. Pages without one take the decision of
    their alias component: URLs joined by redirects and canonical links are one class, found by
    distributed connected components; if any URL in the class, crawled or only linked to, is
    blocked by a rule, its aliases without a rule of their own are blocked. An explicit allow rule
    is never overridden. All others are allowed.

    A null URL, or one without ://, has empty host and path, fits no rule and has no aliases. Null
    html has no links. Repeated rows get one row each. Extra columns are ignored."""
    base = pages.select(
        F.col(page_id).alias("page_id"), host_of(F.col(url)).alias("host"), path_of(F.col(url)).alias("path"), node_of(F.col(url)).alias("node")
    )
    listed = rule_table(pages.sparkSession, rules)
    place = base.where("host <> ''").select("host", "path").distinct().select(F.struct("host", "path").alias("key"), "host", "path")
    own = decide(place, listed).select(F.col("key.host").alias("host"), F.col("key.path").alias("path"), "rule", "action")
    edges = alias_edges(pages, url, html)
    classes = connected_components(edges, tag="alias")
    spot = classes.select(F.col("node").alias("key"), F.regexp_extract("node", r"(?s)^([^/?#]*)", 1).alias("host"), F.regexp_extract("node", r"(?s)^[^/?#]*([^?#]*)", 1).alias("path"))
    struck = decide(spot, listed).where("action = 'block'").select(F.col("key").alias("node"))
    bad = classes.join(struck, "node", "left_semi").select("component").distinct()
    blocked = classes.join(bad, "component", "left_semi").select("node", F.lit(True).alias("component_blocked"))
    out = base.join(own, ["host", "path"], "left").join(blocked, "node", "left")
    far = F.coalesce("component_blocked", F.lit(False))
    return out.select("page_id", "host", "path", "rule", F.coalesce("action", F.when(far, "block").otherwise("allow")).alias("verdict"), far.alias("component_blocked"))
