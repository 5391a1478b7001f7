"""Sites as graphs of pages: resolution of links, classes of edges, levels, members, paths."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segseek.sources.readers import stored


def canonical_url(url: Column) -> Column:
    """Without fragment and trailing slash, with a lower-case host."""
    bare = F.regexp_replace(F.regexp_replace(url, "#.*$", ""), "/+$", "")
    host = F.regexp_extract(bare, "^([A-Za-z][A-Za-z0-9+.-]*://[^/?]*)", 1)
    return F.concat(F.lower(host), F.substring(bare, F.length(host) + 1, F.length(bare)))


def site_of(url: Column, key: str = "host") -> Column:
    host = F.lower(F.regexp_extract(url, "^[a-z]+://([^/?#]+)", 1))
    if key == "registrable":
        return F.regexp_extract(host, "([^.]+[.][^.]+)$", 1)
    if key == "directory":
        return F.concat(host, F.regexp_extract(url, "^[a-z]+://[^/?#]+(/[^?#]*/)?", 1))
    return host


def resolve(links: DataFrame, pages: DataFrame) -> DataFrame:
    """links (site, src_page, url, link_id, href) plus dst_page, by canonical absolute url; null where nothing is crawled."""
    base = F.regexp_extract("url", "^([a-z]+://[^/?#]+)", 1)
    folder = F.regexp_extract("url", "^([a-z]+://[^?#]*/)", 1)
    absolute = (
        F.when(F.col("href").rlike("^[a-z]+:"), F.col("href")).when(F.col("href").startswith("//"), F.concat(F.regexp_extract("url", "^([a-z]+:)", 1), "href"))
        .when(F.col("href").startswith("/"), F.concat(base, "href")).when(F.col("href").startswith("#"), F.concat(F.col("url"), "href")).otherwise(F.concat(folder, "href"))
    )
    target = pages.groupBy(canonical_url(F.col("url")).alias("_u")).agg(F.min("page_id").alias("dst_page"))
    return links.withColumn("_u", canonical_url(absolute)).join(target, "_u", "left").drop("_u")


def levels(edges: DataFrame, roots: DataFrame, max_level: int | None = None) -> DataFrame:
    """(site, page_id, level): least number of pages on a path from the root, for all sites at once. max_level: pages that lie
    deeper are left out; None goes on until no page is new."""
    frontier = stored(roots.select("site", "page_id", F.lit(1).alias("level")).distinct())
    out, level = frontier, 1
    live = edges.filter("dst_page is not null and dst_page <> src_page").select("site", F.col("src_page").alias("page_id"), "dst_page")
    while max_level is None or level < max_level:
        level += 1
        step = frontier.join(live, ["site", "page_id"]).select("site", F.col("dst_page").alias("page_id")).distinct()
        frontier = stored(step.join(out, ["site", "page_id"], "left_anti").withColumn("level", F.lit(level)))
        if frontier.isEmpty():
            break
        out = out.unionByName(frontier)
    return out


BACKWARD = ("level", "path")


def edge_classes(edges: DataFrame, at: DataFrame, backward: str = "level") -> DataFrame:
    """edges plus edge_class: off_site, dangling, self (same page, with or without a fragment), backward or in_site.

    at: (site, page_id, level). backward 'level': the target has a lower level. 'path': the target is an ancestor of the source
    on its shortest path from the root. edges may hold dst_site, where links leave a site; unreachable sources are left out.
    """
    if backward not in BACKWARD:
        raise ValueError(f"no rule {backward!r}: {BACKWARD}")
    src = at.select("site", F.col("page_id").alias("src_page"), F.col("level").alias("src_level"))
    dst = at.select("site", F.col("page_id").alias("dst_page"), F.col("level").alias("dst_level"))
    away = (F.col("dst_site") != F.col("site")) if "dst_site" in edges.columns else F.lit(False)
    joined = edges.withColumn("_away", F.coalesce(away, F.lit(False))).join(src, ["site", "src_page"]).join(dst, ["site", "dst_page"], "left")
    if backward == "path":
        up = ancestors(edges, at).select("site", F.col("page_id").alias("src_page"), F.col("ancestor").alias("dst_page"), F.lit(True).alias("_up"))
        joined = joined.join(up, ["site", "src_page", "dst_page"], "left")
        back = F.col("_up")
    else:
        back = F.col("dst_level") < F.col("src_level")
    kind = (
        F.when(F.col("_away"), "off_site").when(F.col("dst_page").isNull(), "dangling").when(F.col("dst_page") == F.col("src_page"), "self")
        .when(back, "backward").otherwise("in_site")
    )
    return joined.select("site", "src_page", "link_id", "dst_page", kind.alias("edge_class"))


def ancestors(edges: DataFrame, at: DataFrame) -> DataFrame:
    """(site, page_id, ancestor): the pages above each page on its shortest path from the root; of several parents the least id."""
    live = edges.filter("dst_page is not null").select("site", F.col("src_page").alias("parent"), F.col("dst_page").alias("page_id")).distinct()
    up = at.select("site", F.col("page_id").alias("parent"), F.col("level").alias("_above"))
    tree = live.join(up, ["site", "parent"]).join(at, ["site", "page_id"]).filter(F.col("_above") + 1 == F.col("level"))
    tree = stored(tree.groupBy("site", "page_id").agg(F.min("parent").alias("parent")))
    step = tree.select("site", "page_id", F.col("parent").alias("ancestor"))
    above = tree.select("site", F.col("page_id").alias("ancestor"), F.col("parent").alias("_next"))
    out = step
    while True:
        step = stored(step.join(above, ["site", "ancestor"]).select("site", "page_id", F.col("_next").alias("ancestor")))
        if step.isEmpty():
            return out
        out = out.unionByName(step)


def prune(edges: DataFrame, at: DataFrame, backward: str = "level") -> DataFrame:
    """The links that a walk may follow: backward, same-page, off-site and dangling ones are left out."""
    return edge_classes(edges, at, backward).filter("edge_class = 'in_site'").drop("edge_class")


def paths(edges: DataFrame, roots: DataFrame, max_depth: int = 4) -> DataFrame:
    """(site, page_id, depth, trail): every simple path of pages from the root, up to a depth; depth counts its pages."""
    at = roots.select("site", "page_id", F.array("page_id").alias("trail"))
    out = at
    live = edges.filter("dst_page is not null").select("site", F.col("src_page").alias("page_id"), "dst_page").distinct()
    for _ in range(max_depth - 1):
        at = at.join(live, ["site", "page_id"]).filter(~F.array_contains("trail", F.col("dst_page"))).select(
            "site", F.col("dst_page").alias("page_id"), F.concat("trail", F.array("dst_page")).alias("trail")
        )
        out = out.unionByName(at)
    return out.select("site", "page_id", F.size("trail").alias("depth"), "trail")
