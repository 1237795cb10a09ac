"""URL filters by rules and by propagation over the link graph.

Rules name a host and a path prefix; a rule fits its host and all subdomains, and the longest that
fits decides. Pages without a fitting rule are judged by their host. Hosts seed the graph with the
share of their pages that rules allow (trust) and block (distrust). Trust flows along links by
personalised PageRank, distrust against them: a host takes the mean distrust of the hosts at its own
links, so who links to a blocked host is suspect however many others do, whom a trusted host links to
is not. Ranks are kept per seed (teleport is the share itself, not divided by the number of seeds), and
a host's distrust depends on where its links lead only, so one threshold serves graphs of any size.
A host is blocked if distrust minus trust reaches the threshold.

Edges are distinct host pairs with link counts, so a page-rich host is one row; every round joins
edges with ranks and sums per host with map-side combining, and is written to the shared folder.
Rounds end when no rank moves by ``tolerance``.

Defined results: a null url, or one without ``://``, has an empty host and path, fits no rule and is
allowed unless the empty host's rank says otherwise; null html has no links; links to the own host
are not edges; repeated rows count as pages each; an empty table gives an empty table.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, cut

Rule = tuple[str, str, str]  # host, path, allow or block


def host_of(url: Column) -> Column:
    """After the first :// up to /, ?, # or the end, A-Z lower-cased; else empty."""
    rest = F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://([^/?#]*)", 1)
    return ascii_lower(rest)


def path_of(url: Column) -> Column:
    """After the host up to ?, # or the end; else empty."""
    return F.regexp_extract(F.coalesce(url, F.lit("")), r"(?s)^.*?://[^/?#]*([^?#]*)", 1)


def fitting(host: Column, path: Column, rules: Sequence[Rule]) -> tuple[Column, Column]:
    """The longest fitting rule and its verdict; null if none fits. The list is a parameter, not data."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for h, p, v in sorted(rules, key=lambda r: (len(r[0] + r[1]), r)):
        fits = ((host == h) | host.endswith("." + h)) & path.startswith(p)
        name, verdict = F.when(fits, F.lit(h + p)).otherwise(name), F.when(fits, F.lit(v)).otherwise(verdict)
    return name, verdict


def host_edges(pages: DataFrame, html_col: str = "html") -> DataFrame:
    """__src, __dst, __links: links between different hosts. Reads __host and the html."""
    urls = F.regexp_extract_all(F.coalesce(F.col(html_col), F.lit("")), F.lit(r"""(?i)<a\s[^>]*?href\s*=\s*["']?\s*((?:https?:)?//[^\s"'>]+)"""), F.lit(1))
    links = pages.select(F.col("__host").alias("__src"), F.explode_outer(urls).alias("__url"))
    dst = ascii_lower(F.regexp_extract("__url", r"//([^/?#]*)", 1))
    return links.select("__src", dst.alias("__dst")).where("__src <> __dst and __dst <> '' and __src <> ''").groupBy("__src", "__dst").agg(F.count(F.lit(1)).alias("__links"))


def propagate(edges: DataFrame, seeds: DataFrame, damping: float = 0.85, rounds: int = 50, tolerance: float = 1e-4, average: bool = False) -> DataFrame:
    """edges __src, __dst, __links; seeds __host, __trust0, __distrust0 -> __host, __trust, __distrust.

    Distrust of a host is split over the links to it, or with ``average`` a linking host takes the mean over its own links."""
    stay = 1 - damping
    nodes = seeds.unionByName(edges.select(F.col("__dst").alias("__host"), F.lit(0.0).alias("__trust0"), F.lit(0.0).alias("__distrust0")))
    nodes = cut(nodes.groupBy("__host").agg(F.sum("__trust0").alias("__trust0"), F.sum("__distrust0").alias("__distrust0")), "hosts")
    ranks = nodes.select("*", (F.col("__trust0") * stay).alias("__trust"), (F.col("__distrust0") * stay).alias("__distrust"))
    out = edges.groupBy("__src").agg(F.sum("__links").alias("__out"))
    into = edges.groupBy("__dst").agg(F.sum("__links").alias("__in"))
    weighted = cut(edges.join(out, "__src").join(into, "__dst").select("__src", "__dst", (F.col("__links") / F.col("__out")).alias("__fwd"), (F.col("__links") / F.col("__out" if average else "__in")).alias("__back")), "edges")
    if weighted.isEmpty():
        return ranks.select("__host", "__trust", "__distrust")
    for _ in range(rounds):
        old = ranks.select("__host", "__trust", "__distrust")
        fwd = weighted.join(old, F.col("__src") == F.col("__host")).select(F.col("__dst").alias("__h"), (F.col("__fwd") * F.col("__trust")).alias("__t"), F.lit(0.0).alias("__d"))
        back = weighted.join(old, F.col("__dst") == F.col("__host")).select(F.col("__src").alias("__h"), F.lit(0.0).alias("__t"), (F.col("__back") * F.col("__distrust")).alias("__d"))
        flow = fwd.unionByName(back).groupBy("__h").agg(F.sum("__t").alias("__t"), F.sum("__d").alias("__d"))
        t, d = F.coalesce("__t", F.lit(0.0)) * damping + F.col("__trust0") * stay, F.coalesce("__d", F.lit(0.0)) * damping + F.col("__distrust0") * stay
        moved = F.greatest(F.abs(t - F.col("__trust")), F.abs(d - F.col("__distrust")))
        new = ranks.join(flow, F.col("__host") == F.col("__h"), "left").select("__host", "__trust0", "__distrust0", moved.alias("__moved"), t.alias("__trust"), d.alias("__distrust"))
        ranks = cut(new, "ranks")
        if (ranks.agg(F.max("__moved")).first()[0] or 0.0) < tolerance:
            break
    return ranks.select("__host", "__trust", "__distrust")


def judge(pages: DataFrame, rules: Sequence[Rule], id_col: str = "page_id", url_col: str = "url", html_col: str = "html", threshold: float = 0.075, damping: float = 0.85) -> DataFrame:
    """One row per page: page_id, host, path, rule, verdict, trust, distrust (the host's ranks)."""
    rows = pages.select(F.col(id_col).alias("__id"), host_of(F.col(url_col)).alias("__host"), path_of(F.col(url_col)).alias("__path"))
    name, verdict = fitting(F.col("__host"), F.col("__path"), rules)
    ruled = rows.select("__id", "__host", "__path", name.alias("__rule"), verdict.alias("__says"))
    seeds = ruled.groupBy("__host").agg(F.avg((F.coalesce("__says", F.lit("")) == "allow").cast("double")).alias("__trust0"), F.avg((F.coalesce("__says", F.lit("")) == "block").cast("double")).alias("__distrust0"))
    edges = cut(host_edges(pages.select(host_of(F.col(url_col)).alias("__host"), F.col(html_col).alias("html"))), "links")
    ranks = propagate(edges, seeds, damping, average=True).select(F.col("__host").alias("__h"), "__trust", "__distrust")
    bad = F.coalesce(F.col("__distrust") - F.col("__trust"), F.lit(0.0)) >= threshold
    return ruled.join(ranks, F.col("__host") == F.col("__h"), "left").select(
        F.col("__id").alias(id_col), F.col("__host").alias("host"), F.col("__path").alias("path"), F.col("__rule").alias("rule"),
        F.coalesce("__says", F.when(bad, "block").otherwise("allow")).alias("verdict"), F.coalesce("__trust", F.lit(0.0)).alias("trust"), F.coalesce("__distrust", F.lit(0.0)).alias("distrust"),
    )
