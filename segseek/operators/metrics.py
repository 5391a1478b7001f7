"""Verdicts on results, and the measures of effectiveness and efficiency over the processed sites."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def verdicts(results: DataFrame, truth: DataFrame) -> DataFrame:
    """results plus level (of the nearest true segment, null where the site has none) and verdict RF, WF, RN or WN."""
    goal = truth.groupBy("site").agg(F.min("level").alias("level"))
    hit = truth.select("site", "page_id", "element_id").distinct().withColumn("hit", F.lit(True))
    rows = results.join(goal, "site", "left").join(hit, ["site", "page_id", "element_id"], "left")
    verdict = (
        F.when((F.col("outcome") == "Found") & F.col("hit"), "RF").when(F.col("outcome") == "Found", "WF")
        .when(F.col("level").isNull(), "RN").otherwise("WN")
    )
    return rows.withColumn("verdict", verdict).drop("hit")


def n_of(*names: str):
    return F.sum(F.col("verdict").isin(*names).cast("long"))


def effectiveness(judged: DataFrame, *by: str) -> DataFrame:
    """RF, WF, RN, WN, correctness, precision and recall, for each group of `by`."""
    made = judged.groupBy(*by).agg(*[n_of(v).alias(v.lower()) for v in ("RF", "WF", "RN", "WN")], F.count(F.lit(1)).alias("n"), F.sum(F.col("level").isNotNull().cast("long")).alias("relevant"))
    ratio = lambda a, b: F.round(F.try_divide(a, b), 6)
    return made.select(
        *by, "rf", "wf", "rn", "wn", ratio(F.col("rf") + F.col("rn"), F.col("n")).alias("correctness"),
        ratio(F.col("rf"), F.col("rf") + F.col("wf")).alias("precision"), ratio(F.col("rf"), F.col("relevant")).alias("recall"),
    )


def efficiency(judged: DataFrame, *by: str) -> DataFrame:
    """Mean visited pages over the level for right Found, and mean visited pages for right Not Found."""
    relative = F.avg(F.when(F.col("verdict") == "RF", F.col("visited") / F.col("level")))
    absolute = F.avg(F.when(F.col("verdict") == "RN", F.col("visited").cast("double")))
    return judged.groupBy(*by).agg(F.round(relative, 6).alias("rel_path_found"), F.round(absolute, 6).alias("abs_path_not_found"), F.sum("visited").cast("long").alias("pages"))


def by_level(judged: DataFrame, *by: str) -> DataFrame:
    """Sites and correctness for each level of the nearest true segment; level 0 stands for irrelevant sites."""
    rows = judged.withColumn("level", F.coalesce("level", F.lit(0)))
    right = F.avg(F.col("verdict").isin("RF", "RN").cast("double"))
    return rows.groupBy(*by, "level").agg(F.count(F.lit(1)).alias("n"), F.round(right, 6).alias("correctness"))


def wrong(judged: DataFrame, *by: str) -> DataFrame:
    return judged.groupBy(*by).agg(n_of("WF", "WN").alias("wrong"))


def url_usage(hits: DataFrame, selected: DataFrame, training: DataFrame, truth: DataFrame) -> DataFrame:
    """returned, selected, training, testing, irrelevant and relevant sites of each query. hits: (query_id, site)."""
    rows = hits.select("query_id", "site").distinct()
    mark = lambda df, name: df.select("site").distinct().withColumn(name, F.lit(1))
    for df, name in ((selected, "s"), (training, "t"), (truth, "g")):
        rows = rows.join(mark(df, name), "site", "left")
    test = F.col("s").isNotNull() & F.col("t").isNull()
    count = lambda c: F.sum(c.cast("long"))
    return rows.groupBy("query_id").agg(
        F.count(F.lit(1)).alias("returned"), count(F.col("s").isNotNull()).alias("selected"), count(F.col("s").isNotNull() & F.col("t").isNotNull()).alias("training"), count(test).alias("testing"),
        count(test & F.col("g").isNull()).alias("irrelevant"), count(test & F.col("g").isNotNull()).alias("relevant"),
    )


def failure_reasons(judged: DataFrame, truth: DataFrame, weights: DataFrame, odds: DataFrame, page_cap: int, threshold_odds: float = 0.0) -> DataFrame:
    """(verdict, reason, n) of wrong results: cap reached, a true page that no surviving link leads to, a true segment of low
    confidence, or a look-alike."""
    link = weights.filter("kind = 'link' and w > 0").select("site", F.col("dst_page").alias("page_id")).distinct().withColumn("linked", F.lit(True))
    goals = truth.join(link, ["site", "page_id"], "left").join(odds.select("site", "page_id", "element_id", "odds"), ["site", "page_id", "element_id"], "left")
    best = goals.groupBy("site").agg(F.max("odds").alias("best"), F.max((F.coalesce("linked", F.lit(False)) | (F.col("level") == 1)).cast("int")).alias("led"))
    rows = judged.filter("verdict in ('WF', 'WN')").join(best, "site", "left")
    reason = (
        F.when(F.col("verdict") == "WF", "look-alike").when(F.col("visited") >= page_cap, "page cap").when(F.col("led") == 0, "no described link")
        .when(F.coalesce(F.col("best") <= threshold_odds, F.lit(True)), "low confidence").otherwise("other")
    )
    return rows.groupBy("verdict", reason.alias("reason")).agg(F.count(F.lit(1)).alias("n"))
