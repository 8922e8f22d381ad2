"""URL rules with redirect equivalence (DataFrame operations only).

A url's own rule (longest fitting) decides it. Urls without a rule take the decision of the class of urls that
redirects and canonical links join: an allow rule on any member wins over block rules on others, a block rule
otherwise blocks all, and a class without rules is allowed. Classes are connected components computed by
DataFrame rounds; they only involve pages that declare a link.

Cases: null urls, and urls without ``://``, have an empty host and path and the verdict allow; null html has no
links; relative targets are resolved against their page, targets of other schemes and fragments are no links; repeated
rows give repeated results; other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower
from .components import components

RULES = [("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/")]


def host_of(url: Column) -> Column:
    return ascii_lower(F.regexp_extract(F.coalesce(url, F.lit("")), r"^(?s).*?://([^/?#]*)", 1))


def path_of(url: Column) -> Column:
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"^(?s).*?://[^/?#]*([^?#]*)", 1)


def fits(rule: str, host: Column, path: Column) -> Column:
    name, _, rest = rule.partition("/")
    return ((host == name) | host.endswith(f".{name}")) & path.startswith(f"/{rest}")


def rule_of(rules: list[tuple[str, str]], host: Column, path: Column) -> Column:
    """The longest fitting rule's text, allow before block among equals, else null."""
    ranked = sorted(rules, key=lambda r: (-len(r[1]), r[0] != "allow"))
    return F.coalesce(*[F.when(fits(r, host, path), F.lit(r)) for _, r in ranked], F.lit(None).cast("string"))


def verdict_of(rules: list[tuple[str, str]], rule: Column) -> Column:
    verdicts = {r: v for v, r in sorted(rules, reverse=True)}
    return F.coalesce(*[F.when(rule == r, F.lit(v)) for r, v in verdicts.items()], F.lit(None).cast("string"))


def node_of(url: Column) -> Column:
    """What identifies a resource: host, path and query, without scheme and fragment."""
    return F.when(F.contains(url, F.lit("://")), F.concat(host_of(url), F.regexp_extract(url, r"^(?s).*?://[^/?#]*([^#]*)", 1)))


#: tags that declare an equivalent url: canonical links, og:url and refresh redirects
LINK_TAGS = r"(?is)<(?:link|meta)\b[^>]*(?:canonical|og:url|refresh)[^>]*>"


def link_targets(html: Column) -> Column:
    tags = F.when(F.coalesce(html, F.lit("")).rlike("(?i)canonical|og:url|http-equiv"), F.regexp_extract_all(F.coalesce(html, F.lit("")), F.lit(LINK_TAGS), F.lit(0))).otherwise(F.array().cast("array<string>"))
    address = lambda t: F.regexp_extract(t, r"(?is)(?:href\s*=\s*|content\s*=\s*[\"']?\s*(?:[0-9.]+\s*;\s*url\s*=)?\s*)[\"']?\s*([^\"'\s>]+)", 1)
    return F.transform(tags, address)


def without_dots(path: Column) -> Column:
    """A path with its ``.`` and ``..`` segments resolved."""
    last = F.element_at(F.split(path, "/"), -1)
    kept = F.aggregate(F.split(path, "/"), F.array().cast("array<string>"), lambda acc, x: F.when(x == "..", F.slice(acc, 1, F.greatest(F.size(acc) - 1, F.lit(1)))).when(x == ".", acc).otherwise(F.concat(acc, F.array(x))))
    return F.concat(F.concat_ws("/", kept), F.when(last.isin(".", ".."), "/").otherwise(""))


def resolved(target: Column, url: Column) -> Column:
    """The address that ``target`` means on the page ``url``; null for fragments, other schemes and empty targets."""
    t = F.trim(F.regexp_replace(target, "(?i)&(?:amp|#38|#x26);", "&"))
    base = F.regexp_extract(url, r"^((?s).*?://[^/?#]*)", 1)
    path = path_of(url)
    folder = F.regexp_replace(F.when(path == "", "/").otherwise(path), "[^/]*$", "")
    place, query = F.regexp_extract(t, r"^([^?#]*)", 1), F.regexp_extract(t, r"^[^?]*(\?[^#]*)", 1)
    return (F.when(F.contains(t, F.lit("://")), t).when(F.startswith(t, F.lit("//")), F.concat(F.lit("x:"), t))
            .when((t == "") | F.startswith(t, F.lit("#")) | t.rlike("^[A-Za-z][A-Za-z0-9+.-]*:"), F.lit(None))
            .when(F.startswith(t, F.lit("/")), F.concat(base, without_dots(place), query))
            .when(F.startswith(t, F.lit("?")), F.concat(base, path, query))
            .otherwise(F.concat(base, without_dots(F.concat(folder, place)), query)))


def alias_edges(pages: DataFrame) -> DataFrame:
    """(a, b): the url of a page and each url that it declares itself equal to or moves to."""
    links = pages.select(F.col("url").alias("u"), F.explode(link_targets(F.col("html"))).alias("t"))
    return links.select(node_of(F.col("u")).alias("a"), node_of(resolved(F.col("t"), F.col("u"))).alias("b")).where("a is not null and b is not null")


def judge(pages: DataFrame, rules: list[tuple[str, str]] = RULES) -> DataFrame:
    """page_id, host, path, rule, verdict, reason for every page."""
    own = pages.select("page_id", F.col("url"), host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    own = own.withColumn("rule", rule_of(rules, F.col("host"), F.col("path"))).withColumn("own", verdict_of(rules, F.col("rule")))
    classes = components(alias_edges(pages))
    # A node's text is host, path and query; its rule is read from it as from a url.
    url = F.concat(F.lit("x://"), F.col("node"))
    ruled = classes.withColumn("v", verdict_of(rules, rule_of(rules, host_of(url), path_of(url))))
    decided = ruled.groupBy("component").agg(F.max(F.col("v") == "allow").alias("any_allow"), F.max(F.col("v") == "block").alias("any_block"))
    decided = decided.select("component", F.when(F.col("any_allow"), "allow").when(F.col("any_block"), "block").alias("class_verdict")).where("class_verdict is not null")
    aliases = classes.join(decided, "component").select("node", "class_verdict")
    out = own.withColumn("node", node_of(F.col("url"))).join(aliases, "node", "left")
    return out.select("page_id", "host", "path", "rule", F.coalesce("own", "class_verdict", F.lit("allow")).alias("verdict"), F.when(F.col("own").isNotNull(), "rule").when(F.col("class_verdict").isNotNull(), "alias").otherwise("default").alias("reason"))
