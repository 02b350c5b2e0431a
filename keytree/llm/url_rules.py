"""Block and allow rules for URLs, carried to aliases along redirects and canonical links.

A rule is a host with a path prefix; it fits the host and its subdomains, and
the longest fitting rule speaks for a URL.  URLs that a page declares to be the
same (canonical link, refresh redirect) or that a redirect table joins form
components; a URL without a rule of its own takes its component's decision,
where one allowed member outweighs any blocked one.

Edge cases: a null URL, or one without ``://``, has empty host and path, fits no
rule and is judged by default; null html declares nothing, nor does a tag in a
comment, script or other inert element; relative references are resolved against
the page's URL; repeated rows are judged alike; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keytree.llm.components import connected_components
from keytree.llm.state import cut

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: (action, host, path)
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
#: Rules are held in the plan itself; longer lists would need a join.
MOST_RULES = 2000


def host_of(url: Column) -> Column:
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")), _UPPER, _LOWER)


def path_of(url: Column) -> Column:
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def fitting_rule(host: Column, path: Column, rules: Sequence[tuple[str, str, str]]) -> Column:
    """struct(size, rule, action) of the longest rule that fits; among equally long ones, block comes last and wins."""
    if len(rules) > MOST_RULES:
        raise ValueError(f"at most {MOST_RULES} rules")
    given = F.array(*[F.struct(F.lit(len(h + p)).alias("size"), F.lit(h + p).alias("rule"), F.lit(a).alias("action"), F.lit(h).alias("host"), F.lit(p).alias("path")) for a, h, p in rules])
    fits = F.filter(given, lambda r: ((host == r["host"]) | host.endswith(F.concat(F.lit("."), r["host"]))) & path.startswith(r["path"]))
    return F.array_max(F.transform(fits, lambda r: F.struct(r["size"].alias("size"), r["action"].alias("action"), r["rule"].alias("rule"))))


#: What holds no tag of the page's own: comments, and elements whose content is text or inert.
_MASKED = r"(?is)<!--.*?(?:-->|\z)|" + "|".join(rf"<{t}\b.*?(?:</{t}\b|\z)" for t in ("script", "style", "textarea", "template", "title"))
_LINK = r"""(?is)^<link\b[^>]*\brel\s*=\s*["']?[^"'>]*\bcanonical\b|^<meta\b[^>]*\bhttp-equiv\s*=\s*["']?refresh\b"""


def _without_dots(path: Column) -> Column:
    """An absolute path with its ``.`` and ``..`` segments resolved."""
    segments = F.split(F.substr(path, F.lit(2)), "/")
    kept = F.aggregate(segments, F.array().cast("array<string>"), lambda a, s: F.when(s == "..", F.slice(a, 1, F.greatest(F.size(a) - 1, F.lit(0)))).when(s == ".", a).otherwise(F.array_append(a, s)))
    last = F.element_at(segments, -1)
    return F.concat(F.lit("/"), F.array_join(F.when(last.isin(".", ".."), F.array_append(kept, F.lit(""))).otherwise(kept), "/"))


def resolved(url: Column, target: Column) -> Column:
    """The absolute URL that a reference names on the page at ``url``; null for the page itself and for schemes without a host."""
    origin, path = F.regexp_extract(url, r"(?s)^(.*?://[^/?#]*)", 1), path_of(url)
    named, query = F.regexp_extract(target, r"(?s)^([^?#]*)", 1), F.regexp_extract(target, r"(?s)^[^?#]*(\?[^#]*)", 1)
    folder = F.regexp_extract(path, r"(?s)^(.*/)", 1)
    whole = F.when(named.startswith("/"), named).otherwise(F.concat(F.when(folder == "", "/").otherwise(folder), named))
    return (
        F.when(target.rlike(r"^[A-Za-z][A-Za-z0-9+.-]*://"), target)
        .when(target.startswith("//"), F.concat(F.regexp_extract(url, r"(?s)^(.*?)://", 1), F.lit(":"), target))
        .when(target.rlike(r"^[A-Za-z][A-Za-z0-9+.-]*:") | (named == "") & (query == ""), None)
        .when(named == "", F.concat(origin, path, query))
        .otherwise(F.concat(origin, _without_dots(whole), query))
    )


def declared_edges(pages: DataFrame) -> DataFrame:
    """(u, v): a page's URL and the absolute URL that its canonical link or refresh redirect names, without fragments."""
    told = pages.select("url", "html").where(F.col("url").contains("://") & F.col("html").rlike(r"(?i)canonical|http-equiv"))
    shown = F.regexp_replace("html", _MASKED, " ")
    tags = told.select("url", F.explode(F.regexp_extract_all(shown, F.lit(r"(?is)(<(?:link|meta)\b[^>]*>)"))).alias("tag")).where(F.col("tag").rlike(_LINK))
    # few pages name another one; written out, so that resolving them is a small plan of its own
    found = cut(tags.select("url", F.regexp_extract("tag", r"""(?is)[\s"';](?:href|url)\s*=\s*["']?\s*([^"'\s>]+)""", 1).alias("named")))
    target = F.replace("named", F.lit("&amp;"), F.lit("&"))
    return found.select(_node(F.col("url")).alias("u"), _node(resolved(F.col("url"), target)).alias("v")).where("v is not null and v != '' and u != v").distinct()


def _node(url: Column) -> Column:
    """A URL without its fragment, host in lower case."""
    bare = F.regexp_replace(url, r"(?s)#.*$", "")
    head = F.regexp_extract(bare, r"(?s)^(.*?://[^/?#]*)", 1)
    return F.concat(F.translate(head, _UPPER, _LOWER), F.substr(bare, F.length(head) + 1))


def judge(pages: DataFrame, rules: Sequence[tuple[str, str, str]] = RULES, redirects: DataFrame | None = None, default: str = "allow") -> DataFrame:
    """page_id, host, path, rule, verdict and ``via`` (rule, alias or default) per page; redirects: optional (source, target) URLs."""
    ruled = pages.select("page_id", "url", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path"))
    ruled = ruled.withColumn("own", fitting_rule(F.col("host"), F.col("path"), rules))
    edges = declared_edges(pages)
    if redirects is not None:
        edges = edges.unionByName(redirects.select(_node(F.col("source")).alias("u"), _node(F.col("target")).alias("v")))
    edges = cut(edges)
    if edges.isEmpty():
        ruled = ruled.withColumn("shared", F.lit(None).cast("string"))
    else:
        parts = cut(connected_components(edges, "u", "v"))
        member = parts.withColumn("own", fitting_rule(host_of(F.col("node")), path_of(F.col("node")), rules)["action"])
        decided = member.groupBy("component").agg(F.when(F.count_if(F.col("own") == "allow") > 0, "allow").when(F.count_if(F.col("own") == "block") > 0, "block").alias("shared"))
        alias = parts.join(decided.where("shared is not null"), "component").select("node", "shared")
        ruled = ruled.withColumn("node", _node(F.col("url"))).join(alias, "node", "left")
    return ruled.select(
        "page_id", "host", "path", F.col("own.rule").alias("rule"), F.coalesce("own.action", "shared", F.lit(default)).alias("verdict"),
        F.when(F.col("own").isNotNull(), "rule").when(F.col("shared").isNotNull(), "alias").otherwise("default").alias("via"),
    )
