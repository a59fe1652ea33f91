"""URL filter: host and path rules, carried over to aliases.

A rule names a host, which stands for its subdomains too, and a path prefix; the
longest rule that fits a url decides; of rules equally long, the one that sorts last, and
of one rule given both verdicts, allow. A rule without a slash is a host alone. Pages that redirect to each other or name a
canonical address are one resource: connected components over those links carry a
block to every alias without a rule of its own, unless some member of the class is
explicitly allowed. Link ends that are no rows of the pages count as members.

Addresses are compared without fragment, by a 64-bit hash. Links are read from
canonical link and refresh tags of the page, and from a table of redirects if there
is one. Everything is DataFrame operations; the sizes of classes do not matter.

Results for odd input: a null url, or one without "://", has an empty host and path,
fits no rule and is no node; null or huge html has the links that it has; rows that
repeat are judged each; an empty table gives no rows.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..components import components
from ..storage import materialise

#: (verdict, host and path) as the contract states them.
RULES = [("block", "com/en/"), ("allow", "example.com/en/7"), ("allow", "net/de/"), ("block", "example.net/de/8"), ("block", "org/es/")]
#: Rules up to this number are put into the expression itself; a longer list is joined.
INLINE_RULES = 500

_URL = r"(?s)^.*?://([^/?#]*)([^?#]*)"
_TAG = r"""(?is)<(?:link\b[^>]*\brel\s*=\s*["']?canonical\b|meta\b[^>]*\bhttp-equiv\s*=\s*["']?refresh\b)[^>]*>"""
_TARGET = r"""(?is)(?:\bhref\s*=\s*["']?|\burl\s*=\s*["']?)([^"'\s>]+)"""


def _lower(c: Column) -> Column:
    return F.translate(c, string.ascii_uppercase, string.ascii_lowercase)


def host_of(url: Column) -> Column:
    return F.coalesce(_lower(F.regexp_extract(url, _URL, 1)), F.lit(""))


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, _URL, 2), F.lit(""))


def split_rule(rule: str) -> tuple[str, str]:
    host, slash, path = rule.partition("/")
    return host.translate(str.maketrans(string.ascii_uppercase, string.ascii_lowercase)), slash + path


def inline_match(host: Column, path: Column, rules: list[tuple[str, str]]) -> Column:
    """Struct (rule, verdict) of the longest fitting rule, or null."""
    best = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, rule in sorted(rules, key=lambda r: (len(r[1]), r[1], r[0] == "allow")):  # longer ones last, so on top
        h, p = split_rule(rule)
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        best = F.when(fits, F.struct(F.lit(rule).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(best)
    return best


def joined_match(places: DataFrame, rules: DataFrame) -> DataFrame:
    """(host, path, _best) for distinct hosts and paths and any number of rules
    (verdict, rule): each host's suffixes meet the rules' hosts."""
    slash = F.instr("rule", "/")
    host = F.when(slash > 0, F.substring_index("rule", "/", 1)).otherwise(F.col("rule"))
    prefix = F.when(slash > 0, F.expr("substring(rule, instr(rule, '/'))")).otherwise(F.lit(""))
    r = rules.where("rule is not null and verdict is not null").select(_lower(host).alias("_suffix"), prefix.alias("_prefix"), "rule", "verdict")
    labels = F.split("host", r"\.")
    suffixes = F.transform(F.sequence(F.lit(1), F.size(labels)), lambda i: F.array_join(F.slice(labels, i, F.size(labels)), "."))
    met = places.distinct().withColumn("_suffix", F.explode(suffixes)).join(r, "_suffix").where(F.col("path").startswith(F.col("_prefix")))
    rank = F.struct(F.length("rule").alias("n"), "rule", (F.col("verdict") == "allow").alias("allowed"), "verdict")
    return met.groupBy("host", "path").agg(F.max(rank).alias("_m")).select("host", "path", F.struct("_m.rule", "_m.verdict").alias("_best"))


def node_of(url: Column) -> Column:
    """Hash of an address without its fragment; null for what is no address."""
    bare = F.regexp_replace(url, r"(?s)#.*$", "")
    parts = lambda k: F.regexp_extract(bare, r"(?s)^(.*?)://([^/?]*)(.*)$", k)
    return F.when(url.contains("://"), F.xxhash64(_lower(parts(1)), _lower(parts(2)), F.when(parts(3) == "", "/").otherwise(parts(3))))


def link_targets(url: Column, html: Column) -> Column:
    """Absolute targets of the page's canonical and refresh tags."""
    tags = F.regexp_extract_all(F.coalesce(html, F.lit("")), F.lit(_TAG), F.lit(0))
    raw = F.filter(F.transform(tags, lambda t: F.replace(F.regexp_extract(t, _TARGET, 1), F.lit("&amp;"), F.lit("&"))), lambda t: t != "")
    origin = F.regexp_extract(url, r"(?s)^(.*?://[^/?#]*)", 1)
    scheme = F.regexp_extract(url, r"(?s)^(.*?:)//", 1)
    folder = F.regexp_extract(url, r"(?s)^(.*?://[^?#]*/)", 1)
    return F.transform(raw, lambda t: F.when(t.contains("://"), t).when(t.startswith("//"), F.concat(scheme, t)).when(t.startswith("/"), F.concat(origin, t)).otherwise(F.concat(F.when(folder != "", folder).otherwise(F.concat(origin, F.lit("/"))), t)))


def judge_urls(pages: DataFrame, rules: list[tuple[str, str]] | DataFrame = RULES, redirects: DataFrame | None = None, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """(id, host, path, rule, verdict, class_id) for each row; `redirects` has
    columns source and target. class_id is null for pages without aliases."""
    url = F.col(url_col)
    base = pages.select(F.col(id_col).alias("_id"), url.alias("_url"), host_of(url).alias("host"), path_of(url).alias("path"), node_of(url).alias("_node"))
    linked = pages.select(node_of(url).alias("a"), F.explode(link_targets(url, F.col(html_col))).alias("_t"))
    links, ends = linked.select("a", node_of(F.col("_t")).alias("b")), linked.select("_t")
    if redirects is not None:
        links = links.union(redirects.select(node_of(F.col("source")), node_of(F.col("target"))))
        ends = ends.union(redirects.select("source")).union(redirects.select("target"))
    ends = ends.select(node_of(F.col("_t")).alias("_node"), host_of(F.col("_t")).alias("host"), path_of(F.col("_t")).alias("path")).where("_node is not null")
    if isinstance(rules, DataFrame) or len(rules) > INLINE_RULES:
        table = rules if isinstance(rules, DataFrame) else pages.sparkSession.createDataFrame(rules, "verdict string, rule string")
        best = materialise(joined_match(base.select("host", "path").union(ends.select("host", "path")), table), "rules")
        ruled, ends = base.join(best, ["host", "path"], "left"), ends.join(best, ["host", "path"])
    else:
        fit = inline_match(F.col("host"), F.col("path"), rules)
        ruled, ends = base.withColumn("_best", fit), ends.withColumn("_best", fit)
    ruled = ruled.select("_id", "host", "path", "_node", F.col("_best.rule").alias("rule"), F.col("_best.verdict").alias("_own"))

    classes = materialise(components(links), "alias-classes")
    verdicts = ruled.select("_node", "_own").union(ends.select("_node", "_best.verdict"))
    own = verdicts.where("_own is not null and _node is not null").distinct()
    decided = classes.join(own, classes["node"] == own["_node"]).groupBy("component").agg(F.max((F.col("_own") == "block").cast("int")).alias("_b"), F.max((F.col("_own") == "allow").cast("int")).alias("_a"))
    spread = materialise(classes.join(decided, "component", "left").select(F.col("node").alias("_node"), F.col("component").alias("class_id"), F.expr("_b = 1 and _a = 0").alias("_blocked")), "aliases")
    out = ruled.join(spread, "_node", "left")
    verdict = F.coalesce("_own", F.when(F.col("_blocked"), "block").otherwise("allow"))
    return out.select(F.col("_id").alias(id_col), "host", "path", "rule", verdict.alias("verdict"), "class_id")
