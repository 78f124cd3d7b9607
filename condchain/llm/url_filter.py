"""URL filtering with redirect equivalence.

Rules allow or block a host, with its subdomains, under a path. Redirects and canonical links
say that addresses are one page; connected components over them carry a block to all its
aliases. A rule that fits an address itself comes first, and an explicit allow beats a block
among aliases.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from condchain.llm.common import written
from condchain.llm.components import connected_components

Rule = tuple[str, str, str]  # verdict, host, path


def host_of(url: Column) -> Column:
    """What stands between the first :// and the next / ? # or the end, with A-Z as a-z; else empty."""
    rest = _rest(url)
    return F.translate(F.regexp_extract(rest, "^[^/?#]*", 0), "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def path_of(url: Column) -> Column:
    """What follows the host up to ? # or the end; else empty."""
    return F.regexp_extract(_rest(url), "^[^/?#]*([^?#]*)", 1)


def _rest(url: Column) -> Column:
    return F.when(F.instr(url, "://") > 0, F.substring(url, F.instr(url, "://") + 3, F.lit(1 << 30))).otherwise("")


def rule_of(host: Column, path: Column, rules: list[Rule]) -> Column:
    """Struct (rule, verdict) of the longest rule that fits; null if none does. An allow wins among equals."""
    if len(rules) > 10_000:
        raise ValueError("rules are held in the plan; at most 10,000")
    order = sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[0] != "allow", r[1]))
    fits = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, name, start in reversed(order):
        here = ((host == name) | host.endswith("." + name)) & path.startswith(start)
        fits = F.when(here, F.struct(F.lit(name + start).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(fits)
    return fits


#: Of a page's HTML: where it says it really is, and where it sends its reader.
CANONICAL = r"""(?is)<link\b(?=[^>]*\brel\s*=\s*["']?canonical\b)[^>]*\bhref\s*=\s*["']?([^"'\s>]+)"""
REFRESH = r"""(?is)<meta\b(?=[^>]*\bhttp-equiv\s*=\s*["']?refresh\b)[^>]*\bcontent\s*=\s*["']?[\d.\s]*[;,]\s*url\s*=\s*["']?([^"'\s>]+)"""


def links_of(pages: DataFrame) -> DataFrame:
    """Edges (a, b) between addresses, host and path, from canonical links and refresh redirects."""
    host, path = host_of(F.col("url")), path_of(F.col("url"))
    made = pages.where("url is not null and html is not null").select(host.alias("host"), path.alias("path"), F.explode(F.array(F.regexp_extract("html", CANONICAL, 1), F.regexp_extract("html", REFRESH, 1))).alias("to"))
    to = F.col("to")
    folder = F.regexp_replace(F.when(F.col("path") == "", "/").otherwise(F.col("path")), "[^/]*$", "")
    plain = F.regexp_extract(to, "^[^?#]*", 0)
    target = (
        F.when(to.contains("://"), F.concat(host_of(to), path_of(to)))
        .when(to.startswith("//"), F.concat(host_of(F.concat(F.lit("x:"), to)), path_of(F.concat(F.lit("x:"), to))))
        .when(to.startswith("/"), F.concat("host", plain)).otherwise(F.concat(F.col("host"), folder, plain)))
    return made.where("host != '' and to != ''").select(F.concat("host", "path").alias("a"), target.alias("b")).where("a != b")


def judge(pages: DataFrame, rules: list[Rule], default: str = "allow", more_links: DataFrame | None = None) -> DataFrame:
    """One row per page: page_id, host, path, rule, verdict.

    The verdict is that of the rule that fits; else allow if an alias is allowed by a rule, else
    block if an alias is blocked by one, else ``default``. ``more_links``: edges (a, b) of a redirect log,
    between addresses (host and path). Null urls and those without :// have an empty host
    and path, no rule and no alias. Repeated rows get a row each.
    """
    found = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html"))
    links = links_of(found)
    if more_links is not None:
        links = links.union(more_links.select("a", "b"))
    groups = connected_components(links)
    name = F.regexp_extract("node", "^[^/]*", 0)
    fit = rule_of(name, F.regexp_replace("node", "^[^/]*", ""), rules)["verdict"]
    said = groups.withColumn("v", fit).groupBy("component").agg(F.min("v").alias("alias"))  # allow sorts before block
    aliases = written(groups.join(said.where("alias is not null"), "component").select(F.col("node").alias("address"), "alias"))
    parts = found.select("page_id", F.coalesce(host_of(F.col("url")), F.lit("")).alias("host"), F.coalesce(path_of(F.col("url")), F.lit("")).alias("path"))
    parts = parts.withColumn("fit", rule_of(F.col("host"), F.col("path"), rules)).withColumn("address", F.concat("host", "path"))
    return parts.join(aliases, "address", "left").select("page_id", "host", "path", F.col("fit.rule").alias("rule"), F.coalesce("fit.verdict", "alias", F.lit(default)).alias("verdict"))
