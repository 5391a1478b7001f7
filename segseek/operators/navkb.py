"""Navigation knowledge: from path components to weighted terms, and from terms to element weights."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from segseek.functions import lexer
from segseek.sources.readers import stored


def component_weights(path: DataFrame) -> DataFrame:
    """path (i, j, n_i, d, ...) plus w: pages before it, then its place among its page's components, over the depth."""
    return path.withColumn("w", (F.col("i") - 1) / F.col("d") + F.col("j") / (F.col("d") * F.col("n_i")))


def term_weights(components: DataFrame, term_count: str = "tokens", stem: str = "suffix", stop: bool = True) -> DataFrame:
    """A row (term, w) for each term of each component's description: the component's weight over its number of terms."""
    terms = lexer.nav_terms(F.col("description"), stem, stop)
    rows = components.withColumn("terms", F.array_distinct(terms) if term_count == "distinct" else terms)
    return rows.withColumn("term", F.explode("terms")).withColumn("w", F.col("w") / F.size("terms")).drop("terms")


def path_terms(paths: DataFrame, descriptions: DataFrame) -> DataFrame:
    """Weighted terms of marked paths (user_id, mark_id, i, element), an element a page, described by descriptions (element,
    description); elements without one teach nothing but count as steps."""
    whole = Window.partitionBy("user_id", "mark_id")
    steps = paths.withColumn("d", F.max("i").over(whole)).withColumns({"j": F.lit(1), "n_i": F.lit(1)})
    return term_weights(component_weights(steps.join(descriptions, "element")))


def accumulate(script: DataFrame, prior: DataFrame | None = None, by: tuple[str, ...] = ()) -> DataFrame:
    """(by, term, weight, n_obs): sums over all browsing, added to an earlier base; `by` tells bases apart that share a table."""
    rows = script.select(*by, "term", F.col("w").alias("weight"), F.lit(1).cast("long").alias("n_obs"))
    if prior is not None:
        rows = rows.unionByName(prior.select(*by, "term", "weight", "n_obs"))
    return rows.groupBy(*by, "term").agg(F.sum("weight").alias("weight"), F.sum("n_obs").alias("n_obs"))


def top_share(kb: DataFrame, j: float, ties: str = "rank", by: tuple[str, ...] = ()) -> DataFrame:
    """The terms in the top share j of the base, or of each base of `by`. ties: rank (all that tie at the cut), row_number, percent_rank, or approx
    (a percentile sketch, for a base that is too large for one sort; ties at the cut stay)."""
    if j >= 1:
        return kb
    if ties == "approx" and by:
        raise ValueError("a sketch takes one base")
    if ties == "approx":
        cut = kb.agg(F.percentile_approx("weight", 1 - j, 10_000).alias("cut"))
        return kb.join(F.broadcast(cut), F.col("weight") >= F.col("cut")).drop("cut")  # one row
    w = Window.partitionBy(*by).orderBy(F.desc(F.round("weight", 9)), *([] if ties != "row_number" else ["term"]))  # a user's base is small
    if ties == "percent_rank":
        return kb.withColumn("_r", F.percent_rank().over(w)).filter(F.col("_r") < j).drop("_r")
    place = F.row_number().over(w) if ties == "row_number" else F.rank().over(w)
    n = F.count(F.lit(1)).over(Window.partitionBy(*by))
    return kb.withColumn("_r", place).withColumn("_n", n).filter(F.col("_r") <= F.ceil(F.lit(j) * F.col("_n"))).drop("_r", "_n")


def element_weights(elements: DataFrame, kb: DataFrame, agg: str = "max", stem: str = "suffix", surviving: bool = False, by: tuple[str, ...] = ()) -> DataFrame:
    """(site, page_id, element_id, kind, lft, rgt, dst_page, by, w), by only with surviving: the greatest (or avg, sum) weight of the base's terms in the
    description; 0 without any, or no row if surviving. Rows that repeat count once; a null description has no terms.

    Each distinct word is stemmed and met with the base once; words that it knows go back to the elements, and one shuffle
    by element sums them up. kb is a user's base after top_share(): what it knows is bounded by what users browsed, and
    Spark broadcasts it if it fits.
    """
    if by and not surviving:
        raise ValueError("several bases give surviving elements only")
    kept = ["site", "page_id", "element_id", "kind", "lft", "rgt", "dst_page"]
    words = lambda explode: explode(F.array_distinct(lexer.raw_terms(F.col("description"), stop=False))).alias("word")
    distinct = elements.select(words(F.explode)).distinct().filter(~F.col("word").isin(*lexer.STOP_WORDS))
    known = stored(distinct.select("word", lexer.stemmed(F.col("word"), stem).alias("term")).join(kb.select("term", "weight", *by), "term"))
    found = elements.select(*kept, words(F.explode if surviving else F.explode_outer)).join(known, "word", "inner" if surviving else "left")
    if agg != "max":
        found = found.select(*kept, *by, "term", "weight").distinct()
    function = {"max": F.max, "avg": F.avg, "sum": F.sum}[agg]
    return found.groupBy(*kept, *by).agg(F.coalesce(function("weight"), F.lit(0.0)).alias("w"))


def ordered(weights: DataFrame) -> DataFrame:
    """Surviving elements (w > 0) with their places among the page's segments or links."""
    w = Window.partitionBy("site", "page_id", "kind").orderBy(F.desc(F.round("w", 9)), "element_id")
    return weights.filter("w > 0").withColumn("place", F.row_number().over(w))


def prefix(kb: DataFrame, start: str, column: str = "term") -> DataFrame:
    """Entries that start with a text; pushed down to sorted files."""
    return kb.filter(F.col(column).startswith(start))


def log_sum_exp(values: Column) -> Column:
    """log of the sum of exponentials of an array."""
    top = F.array_max(values)
    return top + F.log(F.aggregate(values, F.lit(0.0), lambda s, x: s + F.exp(x - top)))
