"""URL verdicts by prefix rules, propagated over redirect and canonical-link equivalence.

Longest-matching rules decide a url by themselves.  Urls that redirects or canonical
links tie together are aliases; a block reaches all aliases of a blocked url, except
those that an allow rule names, which stay allowed.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from .skew import join_hot
from .storage import written

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_TAG = r"(?i)<(?:link|meta)\b[^>]*>"
_CANONICAL = r"(?i)\brel\s*=\s*[\"']?canonical\b"
_REFRESH = r"(?i)\bhttp-equiv\s*=\s*[\"']?refresh\b"
_HREF = r"(?i)\bhref\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>]+))"
_TARGET = r"(?i)\burl\s*=\s*['\"]?([^'\">\s]+)"


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str

    @property
    def text(self) -> str:
        return self.host + self.path


def parse_rule(verdict: str, text: str) -> Rule:
    """``com/en/`` is host ``com`` with path ``/en/``."""
    host, slash, path = text.partition("/")
    return Rule(verdict, host, slash + path)


def host_of(url: Column) -> Column:
    """After the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z lower-cased; empty where there is none."""
    return F.coalesce(F.translate(F.regexp_extract(url, r"^(?s:.*?)://([^/?#]*)", 1), _UPPER, _LOWER), F.lit(""))


def path_of(url: Column) -> Column:
    """After the host up to ``?``, ``#`` or the end; empty where there is no ``://``."""
    return F.coalesce(F.regexp_extract(url, r"^(?s:.*?)://[^/?#]*([^?#]*)", 1), F.lit(""))


def _fits(rule: Rule, host: Column, path: Column) -> Column:
    return ((host == rule.host) | host.endswith("." + rule.host)) & path.startswith(rule.path)


def rule_of(rules: list[Rule], host: Column, path: Column) -> Column:
    """Struct (rule, verdict) of the longest rule that fits, else null; rules are a short list held by the caller."""
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for rule in sorted(rules, key=lambda r: (len(r.text), r.verdict == "allow")):
        out = F.when(_fits(rule, host, path), F.struct(F.lit(rule.text).alias("rule"), F.lit(rule.verdict).alias("verdict"))).otherwise(out)
    return out


def _without_dots(path: Column) -> Column:
    """A path without its ``.`` and ``..`` segments; what climbs over the top is left out."""
    up = lambda acc: F.slice(acc, 1, F.greatest(F.size(acc) - 1, F.lit(1)))
    step = lambda acc, x: F.when(x == "..", up(acc)).when(x == ".", acc).otherwise(F.concat(acc, F.array(x)))
    parts = F.split(path, "/")
    kept = F.aggregate(parts, F.array().cast("array<string>"), step)
    return F.concat(F.array_join(kept, "/"), F.when(F.element_at(parts, -1).isin(".", ".."), F.lit("/")).otherwise(F.lit("")))


def _resolved(base: Column, ref: Column) -> Column:
    """The absolute target of a reference: whole, by scheme, from the host's top, from the page's directory or its query only.

    Other schemes (``mailto:``) and pages without a host tie nothing.
    """
    origin = F.regexp_extract(base, r"^((?s:.*?)://[^/?#]*)", 1)
    scheme = F.regexp_extract(base, r"^((?s:.*?):)//", 1)
    path = F.when(path_of(base) == "", F.lit("/")).otherwise(path_of(base))
    ref = F.trim(ref)
    own, tail = F.regexp_extract(ref, r"^([^?#]*)", 1), F.regexp_extract(ref, r"^[^?#]*((?s:.*))$", 1)
    placed = F.when(own.startswith("/"), own).otherwise(F.concat(F.regexp_extract(path, r"^((?s:.*)/)[^/]*$", 1), own))
    inside = F.when(own == "", path).otherwise(_without_dots(placed))
    local = (origin != "") & (ref != "") & ~ref.rlike(r"^[A-Za-z][A-Za-z0-9+.\-]*:")
    return F.when(ref.rlike(r"^[^/?#]*://"), ref).when(ref.startswith("//") & (scheme != ""), F.concat(scheme, ref)).when(local, F.concat(origin, inside, tail))


def alias_edges(pages: DataFrame, url: str, html: str) -> DataFrame:
    """Edges (src, dst) of canonical links, meta redirects and fragments in ``pages``.

    A fragment never reaches the server, so a url is an alias of itself without one.
    Relative targets are resolved against the page's url.  Pages with null url or html,
    and targets of other schemes, give no link edge.
    """
    tags = pages.select(F.col(url).alias("src"), F.explode(F.regexp_extract_all(F.col(html), F.lit(_TAG), F.lit(0))).alias("tag"))
    href = F.concat(*[F.regexp_extract("tag", _HREF, i) for i in (1, 2, 3)])
    ref = F.when(F.col("tag").rlike(_CANONICAL), href).when(F.col("tag").rlike(_REFRESH), F.regexp_extract("tag", _TARGET, 1))
    linked = tags.filter(F.col("tag").rlike(_CANONICAL) | F.col("tag").rlike(_REFRESH)).select("src", _resolved(F.col("src"), ref).alias("dst"))
    bare = pages.filter(F.col(url).contains("#")).select(F.col(url).alias("src"), F.substring_index(F.col(url), "#", 1).alias("dst"))
    return linked.unionByName(bare).filter("src is not null and dst is not null and dst <> '' and src <> dst").distinct()


def judge_urls(pages: DataFrame, key: str, url: str, rules: list[Rule], edges: DataFrame) -> DataFrame:
    """Rows (key, host, path, rule, verdict) for every row of ``pages``.

    verdict: the longest fitting rule's; without one, block if any alias is blocked by a
    rule, else allow.  An allow rule holds for the urls it names, whatever their aliases;
    it does not lift a block from other aliases.  Null urls are allowed unless the empty
    host and path fit a rule.  Targets that are no page of their own carry blocks too.
    """
    def judged(df: DataFrame) -> DataFrame:
        return df.withColumns({"host": host_of(F.col("_url")), "path": path_of(F.col("_url"))}).withColumn("_hit", rule_of(rules, F.col("host"), F.col("path")))

    aliases = connected_components(edges, "src", "dst")
    named = judged(aliases.withColumnRenamed("node", "_url"))
    blocked = named.filter(F.col("_hit.verdict") == "block").select("component").distinct().withColumn("_bad", F.lit(True))
    tainted = aliases.join(blocked, "component").select(F.col("node").alias("_alias"), "_bad")
    base = judged(pages.select(F.col(key).alias("_key"), F.col(url).alias("_url")))
    named = base.filter(F.col("_url").isNotNull())
    # a url with very many pages is judged once, and its verdict is broadcast to them
    sizes = named.groupBy("_url").agg(F.count(F.lit(1)).alias("_size"))
    values = written(sizes.join(tainted, F.col("_url") == F.col("_alias"), "left").select("_url", "_size", "_bad"), "urls")
    out = join_hot(named, values, "_url", "_size", pages.count()).drop("_size").unionByName(base.filter(F.col("_url").isNull()).withColumn("_bad", F.lit(None).cast("boolean")))
    other = F.when(F.col("_bad"), F.lit("block")).otherwise(F.lit("allow"))
    return out.select(F.col("_key").alias(key), "host", "path", F.col("_hit.rule").alias("rule"), F.coalesce(F.col("_hit.verdict"), other).alias("verdict"))


def filter_pages(pages: DataFrame, key: str, url: str, html: str, rules: list[Rule], redirects: DataFrame | None = None) -> DataFrame:
    """``judge_urls`` with the edges of the pages themselves and of an optional table ``redirects`` (src, dst)."""
    edges = alias_edges(pages, url, html)
    if redirects is not None:
        edges = edges.unionByName(redirects.select("src", "dst"))
    return judge_urls(pages, key, url, rules, written(edges, "aliases"))
