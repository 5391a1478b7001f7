"""Classification knowledge and the multinomial classifier over features, with the Bernoulli alternative."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from segseek.functions import lexer


def samples(elements: DataFrame, marks: DataFrame, negative_scope: str = "all_other") -> DataFrame:
    """Segments of pages with a mark, with label 1 for marked ones. negative_scope 'disjoint' leaves out the segments that
    contain a marked one or lie in it."""
    keys = ["site", "page_id"]
    page = elements.filter("kind = 'segment'").join(marks.select(*keys).distinct(), keys, "left_semi")
    marked = marks.select(*keys, "element_id").distinct().withColumn("label", F.lit(1))
    page = page.join(marked, [*keys, "element_id"], "left").withColumn("label", F.coalesce("label", F.lit(0)))
    if negative_scope == "disjoint":
        good = page.filter("label = 1").select(*keys, F.col("lft").alias("ml"), F.col("rgt").alias("mr"))
        near = page.join(good, keys).filter("label = 0 and ((lft < ml and rgt > mr) or (lft > ml and rgt < mr))")
        page = page.join(near.select(*keys, "element_id").distinct(), [*keys, "element_id"], "left_anti")
    return page


def counts(rows: DataFrame, text: str = "content", label: str = "label", types: tuple[str, ...] = tuple(lexer.TYPES), value_mode: str = "typed", alphabet: str = "ascii") -> DataFrame:
    """(feature, class, n): occurrences of each feature in each class. Lexemes are counted first, so each distinct one is
    typed once; a null text has none, and rows that repeat count each time."""
    found = rows.select(F.col(label).alias("class"), F.explode(lexer.lexemes(F.col(text), alphabet, types)).alias("x"))
    found = found.groupBy("x", "class").agg(F.count(F.lit(1)).alias("n"))
    return found.groupBy(lexer.typed(F.col("x"), value_mode, alphabet)[1].alias("feature"), "class").agg(F.sum("n").alias("n"))


def triples(counted: DataFrame) -> DataFrame:
    """(feature, n_pos, n_neg) of a base with the classes 1 and 0."""
    pick = lambda c: F.coalesce(F.sum(F.when(F.col("class") == c, F.col("n"))), F.lit(0)).alias("n_pos" if c else "n_neg")
    return counted.groupBy("feature").agg(pick(1), pick(0))


def merged(base: DataFrame, more: DataFrame) -> DataFrame:
    """The sum of two bases (feature, class, n)."""
    return base.unionByName(more).groupBy("feature", "class").agg(F.sum("n").alias("n"))


def masses(counted: DataFrame) -> DataFrame:
    """(class, mass, vocabulary): a row for each class."""
    size = counted.agg(F.countDistinct("feature").alias("vocabulary"))
    return counted.groupBy("class").agg(F.sum("n").alias("mass")).crossJoin(F.broadcast(size))  # one row


def likelihoods(counted: DataFrame) -> DataFrame:
    """(feature, class, p): add-one estimates for every feature of the vocabulary and every class."""
    every = counted.select("feature").distinct().crossJoin(F.broadcast(masses(counted)))  # a row for each class
    joined = every.join(counted, ["feature", "class"], "left")
    return joined.select("feature", "class", ((1 + F.coalesce("n", F.lit(0))) / (F.col("vocabulary") + F.col("mass"))).alias("p"))


def priors(counted: DataFrame, kind: str = "mass", labelled: DataFrame | None = None) -> DataFrame:
    """(class, prior): shares of feature mass, of samples (from labelled, with a column label), or equal."""
    if kind == "segments":
        groups = labelled.groupBy(F.col("label").alias("class")).agg(F.count(F.lit(1)).alias("mass"))
    else:
        groups = counted.groupBy("class").agg(F.sum("n").alias("mass"))
    share = F.lit(1.0) if kind == "uniform" else F.col("mass")
    total = F.sum(share).over(Window.partitionBy())  # a row for each class
    return groups.select("class", (share / total).alias("prior"))


def _lexed(rows: DataFrame, keys: list[str], text: str, types: tuple[str, ...], value_mode: str, alphabet: str) -> DataFrame:
    """(keys, feature): a row for each lexeme, and one with a null for a text without any."""
    f = rows.select(*keys, F.explode_outer(lexer.lexemes(F.col(text), alphabet, types)).alias("_x"))
    return f.select(*keys, lexer.typed(F.col("_x"), value_mode, alphabet)[1].alias("feature"))


def scores(rows: DataFrame, counted: DataFrame, keys: list[str], prior: DataFrame | None = None, text: str = "content", oov: str = "smooth", types: tuple[str, ...] = tuple(lexer.TYPES), value_mode: str = "typed", alphabet: str = "ascii") -> DataFrame:
    """(keys, class, score): log of prior times likelihoods. oov: 'smooth' counts unseen features once in no class, 'drop' leaves them out.

    Sums of logs never underflow. Lexemes meet the base where they are scanned and are summed for each class before the one
    shuffle, by keys; the base is bounded by what users browsed or labelled, and Spark broadcasts it if it fits. A null or
    empty text scores the prior; rows that repeat with their keys are summed as one text.
    """
    side = masses(counted).join(prior if prior is not None else priors(counted), "class")
    side = side.select("class", F.log("prior").alias("lp"), F.log(1 / (F.col("vocabulary") + F.col("mass"))).alias("miss"), (F.col("vocabulary") + F.col("mass")).alias("total"))
    every = counted.select("feature").distinct().crossJoin(F.broadcast(side)).join(counted, ["feature", "class"], "left")  # a row for each class
    base = every.select("feature", "class", F.log((1 + F.coalesce("n", F.lit(0))) / F.col("total")).alias("part"))
    if oov == "drop":
        side = side.withColumn("miss", F.lit(0.0))
    wide = _lexed(rows, keys, text, types, value_mode, alphabet).crossJoin(F.broadcast(side)).join(base, ["feature", "class"], "left")  # a row for each class
    part = F.when(F.col("feature").isNotNull(), F.coalesce("part", "miss")).otherwise(0.0)
    return wide.groupBy(*keys, "class").agg((F.first("lp") + F.sum(part)).alias("score"))


def odds(rows: DataFrame, counted: DataFrame, keys: list[str], text: str = "content", oov: str = "smooth", types: tuple[str, ...] = tuple(lexer.TYPES), value_mode: str = "typed", alphabet: str = "ascii", positive: int | str = 1) -> DataFrame:
    """(keys, odds): log_odds(scores()) for two classes, with one sum for each text."""
    n = lambda yes: F.coalesce(F.sum(F.when((F.col("class") == positive) == F.lit(yes), F.col("n"))), F.lit(0))
    side = counted.agg(F.countDistinct("feature").alias("v"), n(True).alias("m1"), n(False).alias("m0"))  # one row
    side = side.select(F.log("m1") - F.log("m0").alias("p"), (F.log(F.col("v") + F.col("m1")) - F.log(F.col("v") + F.col("m0"))).alias("d")).toDF("p", "d")
    ratio = F.log((1 + F.col("n1")) / (1 + F.col("n0"))).alias("ratio")
    base = counted.groupBy("feature").agg(n(True).alias("n1"), n(False).alias("n0")).select("feature", ratio)
    bag = _lexed(rows, keys, text, types, value_mode, alphabet).join(base, "feature", "left")
    seen = F.col("feature").isNotNull() & (F.col("ratio").isNotNull() if oov == "drop" else F.lit(True))
    summed = bag.groupBy(*keys).agg(F.sum(F.when(seen, F.coalesce("ratio", F.lit(0.0))).otherwise(0.0)).alias("s"), F.sum(seen.cast("int")).alias("n"))
    return summed.crossJoin(F.broadcast(side)).select(*keys, (F.col("p") + F.col("s") - F.col("n") * F.col("d")).alias("odds"))


def odds_of(rows: DataFrame, counted: DataFrame, keys: list[str], wanted: list[tuple[int, str]], text: str = "content", types: tuple[str, ...] = tuple(lexer.TYPES), value_mode: str = "typed", alphabet: str = "ascii") -> DataFrame:
    """(keys, odds array<double>): odds() under several bases at once, each text scanned once. counted: (base, feature, class, n)
    with the classes 1 and 0; wanted: (base, oov) of each place of the array. A base that holds one class only gives null."""
    bases = sorted({b for b, _ in wanted})
    n = lambda yes: F.coalesce(F.sum(F.when((F.col("class") == 1) == F.lit(yes), F.col("n"))), F.lit(0))
    side = counted.groupBy("base").agg(F.countDistinct("feature").alias("v"), n(True).alias("m1"), n(False).alias("m0"))
    side = side.select("base", (F.log("m1") - F.log("m0")).alias("p"), (F.log(F.col("v") + F.col("m1")) - F.log(F.col("v") + F.col("m0"))).alias("d"))
    sides = {r["base"]: (r["p"], r["d"]) for r in side.collect()}  # a row for each base
    ratio = counted.groupBy("feature", "base").agg(n(True).alias("n1"), n(False).alias("n0")).select("feature", "base", F.log((1 + F.col("n1")) / (1 + F.col("n0"))).alias("ratio"))
    wide = ratio.groupBy("feature").agg(*[F.max(F.when(F.col("base") == b, F.col("ratio"))).alias(f"r{b}") for b in bases])
    bag = _lexed(rows, keys, text, types, value_mode, alphabet).join(wide, "feature", "left")
    sums = [F.sum(F.coalesce(f"r{b}", F.lit(0.0))).alias(f"s{b}") for b in bases] + [F.count(f"r{b}").alias(f"n{b}") for b in bases]
    summed = bag.groupBy(*keys).agg(F.count("feature").alias("n"), *sums)

    def total(base: int, oov: str) -> Column:
        p, d = (F.lit(x).cast("double") for x in sides.get(base, (None, None)))
        return p + F.col(f"s{base}") - F.col(f"n{base}" if oov == "drop" else "n") * d

    return summed.select(*keys, F.array(*[total(b, oov) for b, oov in wanted]).alias("odds"))


def bernoulli(rows: DataFrame, train: DataFrame, keys: list[str], text: str = "content") -> DataFrame:
    """(keys, class, score) of the presence model: the score with every feature absent, plus a correction for each present one."""
    names = F.array_distinct(F.transform(F.array_distinct(lexer.lexemes(F.col(text))), lambda x: lexer.typed(x)[1]))
    present = lambda r, cols: r.select(*cols, F.explode(names).alias("feature"))
    n = train.groupBy(F.col("label").alias("class")).agg(F.count(F.lit(1)).alias("docs"))
    total = n.withColumn("prior", F.col("docs") / F.sum("docs").over(Window.partitionBy()))  # a row for each class
    df = present(train, ["label"]).groupBy("feature", F.col("label").alias("class")).agg(F.count(F.lit(1)).alias("df"))
    every = df.select("feature").distinct().crossJoin(F.broadcast(total)).join(df, ["feature", "class"], "left")  # a row for each class
    p = every.select("feature", "class", ((1 + F.coalesce("df", F.lit(0))) / (2 + F.col("docs"))).alias("p"))
    empty = p.groupBy("class").agg(F.sum(F.log(1 - F.col("p"))).alias("none")).join(total, "class")
    base = rows.select(*keys).crossJoin(F.broadcast(empty.select("class", (F.col("none") + F.log("prior")).alias("start"))))  # a row for each class
    found = present(rows, keys).join(p, "feature").groupBy(*keys, "class").agg(F.sum(F.log(F.col("p") / (1 - F.col("p")))).alias("s"))
    return base.join(found, [*keys, "class"], "left").select(*keys, "class", (F.col("start") + F.coalesce("s", F.lit(0.0))).alias("score"))


def labels(scored: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, class): the class of the greatest score; ties go to the least class."""
    best = F.min(F.struct((-F.round("score", 9)).alias("s"), F.col("class"))).alias("b")
    return scored.groupBy(*keys).agg(best).select(*keys, F.col("b.class").alias("class"))


def confidences(scored: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, class, confidence): scores normalised to sum to 1 over the classes."""
    w = Window.partitionBy(*keys)
    part = F.exp(F.col("score") - F.col("_top"))
    return scored.withColumn("_top", F.max("score").over(w)).withColumn("confidence", part / F.sum(part).over(w)).drop("_top")


def log_odds(scored: DataFrame, keys: list[str], positive: int | str = 1) -> DataFrame:
    """(keys, odds): log of confidence over its complement, for two classes; it does not saturate as confidence does."""
    is_pos = F.col("class") == positive
    return scored.groupBy(*keys).agg((F.max(F.when(is_pos, F.col("score"))) - F.max(F.when(~is_pos, F.col("score")))).alias("odds"))


def page_answers(odds: DataFrame, threshold: float) -> DataFrame:
    """(site, page_id, el, odds): the page's segment of greatest confidence strictly over the threshold.

    odds: (site, page_id, element_id, lft, rgt, odds). Ties go to the smaller scope, then the first in page order.
    """
    import math

    best = F.min(F.struct((-F.round("odds", 9)).alias("s"), (F.col("rgt") - F.col("lft")).alias("scope"), "lft", "element_id", "odds")).alias("b")
    kept = odds.filter(F.col("odds") > math.log(threshold / (1 - threshold)))
    return kept.groupBy("site", "page_id").agg(best).select("site", "page_id", F.col("b.element_id").alias("el"), F.col("b.odds").alias("odds"))


def sigmoid(odds: Column) -> Column:
    return 1 / (1 + F.exp(-odds))
