"""User actions, navigational paths, and their extension with enclosing segments."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def sessions(actions: DataFrame, gap: str = "30 minutes") -> DataFrame:
    """(user_id, start, end, n, marks, rejects): sessions by inactivity."""
    by = actions.groupBy("user_id", F.session_window("ts", gap).alias("s"))
    made = by.agg(F.count(F.lit(1)).alias("n"), F.sum((F.col("action") == "mark").cast("long")).alias("marks"), F.sum((F.col("action") == "reject").cast("long")).alias("rejects"))
    return made.select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n", "marks", "rejects")


def nav_paths(actions: DataFrame) -> DataFrame:
    """(user_id, mark_id, i, element): the follows since the last mark or reject, then the mark; rejected ones yield none."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    ended = F.sum(F.when(F.col("action").isin("mark", "reject"), 1).otherwise(0)).over(w.rowsBetween(Window.unboundedPreceding, -1))
    rows = actions.filter("action in ('follow', 'mark', 'reject')").withColumn("path", F.coalesce(ended, F.lit(0)))
    whole = Window.partitionBy("user_id", "path")
    rows = rows.withColumn("mark_id", F.max(F.when(F.col("action") == "mark", F.col("event_id"))).over(whole)).filter("mark_id is not null")
    return rows.select("user_id", "mark_id", F.row_number().over(whole.orderBy("ts", "event_id")).alias("i"), "element")


def browse(elements: DataFrame, truth: DataFrame) -> DataFrame:
    """The simulated user's shortest path to the nearest true segment (then the first): (site, i, d, page_id, element_id)."""
    w = Window.partitionBy("site").orderBy("level", "k", "page_id", "element_id")
    goal = truth.withColumn("_r", F.row_number().over(w)).filter("_r = 1")
    last = goal.select("site", F.col("level").alias("i"), F.col("level").alias("d"), "page_id", "element_id")
    deep = goal.filter("level > 1").select("site", "level", F.col("page_id").alias("dst_page"))
    links = elements.filter("kind = 'link'").select("site", "page_id", "element_id", "dst_page")
    steps, at = last, deep
    # one join for each level of the nearest true segments; paths are as short as users' are
    for back in range(1, (goal.agg(F.max("level")).first()[0] or 1)):
        found = at.join(links, ["site", "dst_page"]).groupBy("site", "level").agg(F.min(F.struct("page_id", "element_id")).alias("b"))
        steps = steps.unionByName(found.select("site", (F.col("level") - back).alias("i"), F.col("level").alias("d"), F.col("b.page_id").alias("page_id"), F.col("b.element_id").alias("element_id")))
        at = found.filter(F.col("level") - back > 1).select("site", "level", F.col("b.page_id").alias("dst_page"))
    return steps


def extend(steps: DataFrame, elements: DataFrame) -> DataFrame:
    """Each step with the segments around it, outermost first: (site, i, j, n_i, d, page_id, element_id, description)."""
    keys = ["site", "page_id"]
    own = elements.select(*keys, "element_id", F.col("lft").alias("sl"), F.col("rgt").alias("sr"))
    located = steps.join(own, [*keys, "element_id"]).drop("element_id")
    around = located.join(elements.select(*keys, "element_id", "lft", "rgt", "description", "kind"), keys)
    around = around.filter("lft <= sl and rgt >= sr and (kind = 'segment' or (lft = sl and rgt = sr))")
    w = Window.partitionBy("site", "i").orderBy("lft", F.desc("rgt"))
    return around.select(
        "site", "i", F.row_number().over(w).alias("j"), F.count(F.lit(1)).over(Window.partitionBy("site", "i")).alias("n_i"), "d", "page_id", "element_id", "description"
    )


def user_script(elements: DataFrame, truth: DataFrame) -> DataFrame:
    """Extended paths of the simulated user over the sites of truth; sites without a true segment are rejected."""
    return extend(browse(elements, truth), elements)
