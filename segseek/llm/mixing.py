"""Temperature mixing of sources, with DataFrame functions only.

Weights are the sources' token shares raised to an exponent a in [0, 1] and normalised. Two bisections find a: the
largest a whose weights have the entropy asked for, and the least a with which no source is repeated more often than
the limit; the larger of both holds. Each source then has a budget of tokens. It gives whole epochs and a last, partial
one: its documents are permuted by a hash, dealt to blocks of neighbouring hashes, and whole blocks are taken until the
block that the budget ends in, which alone is cut document by document. A document's number of copies follows from one
row a source, so a source that holds a third of all rows costs no more than others. The mixture itself is realised by
one shuffle: each copy has a block of the mixture and a place in it, and rows come out in that order.

Defined results: a null source is the source ''; a null text has no tokens; a source without tokens has weight 0 and
its rows 0 copies; rows that share an id are kept or left together; the partial epoch exceeds its budget by the last
document (with the rows that share its id) at most. A budget of more tokens than the repetition limit allows leaves
a = 1. Empty tables give empty results.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from segseek.llm.common import small, staged, text_of

#: Values of the 60-bit hash that permutes documents.
HASHES = float(2**60)
#: Blocks that are summed up together where a budget's end is looked for.
GROUP = 4096


@dataclass(frozen=True)
class MixConfig:
    """entropy_gain: share of the way from the natural entropy to that of equal weights. budget: tokens, or None for
    as many as there are. max_repeat: epochs of a source at most. block_rows: documents of a block, about."""

    entropy_gain: float = 0.5
    max_repeat: float = 4.0
    budget: float | None = None
    block_rows: int = 128
    steps: int = 50
    seed: str = "mix"


def tokens_of(text: Column) -> Column:
    return F.regexp_count(text, F.lit(r"[^ \t\n\r]+")).cast("long")


def hash_of(doc_id: Column, seed: str) -> Column:
    name = F.concat(F.lit(seed + ":"), F.coalesce(doc_id.cast("string"), F.lit("")))
    return F.conv(F.substring(F.md5(name), 1, 15), 16, 10).cast("long")


def rows_of(docs: DataFrame, cfg: MixConfig) -> DataFrame:
    return docs.select(
        "doc_id", F.coalesce("source", F.lit("")).alias("source"), tokens_of(text_of()).alias("n_tokens"),
        hash_of(F.col("doc_id"), cfg.seed).alias("h"),
    )


def exponent(totals: DataFrame, cfg: MixConfig) -> DataFrame:
    """One row (a, z, total): the exponent, the sum of share ** a and the tokens of all sources."""
    sizes = totals.filter("tokens > 0").groupBy("tokens").agg(F.count(F.lit(1)).cast("double").alias("n"))
    one = sizes.agg(
        F.sort_array(F.collect_list(F.struct(F.col("tokens").cast("double").alias("t"), "n"))).alias("sizes"),
        F.sum(F.col("tokens") * F.col("n")).alias("total"), F.sum("n").alias("sources"),
    )
    budget = F.col("total") if cfg.budget is None else F.lit(float(cfg.budget))
    one = one.withColumn(
        "shares", F.transform("sizes", lambda x: F.struct((x.t / F.col("total")).alias("p"), x.n.alias("n")))
    )

    def z(a: Column) -> Column:
        return F.nullif(F.aggregate("shares", F.lit(0.0), lambda s, x: s + x.n * F.pow(x.p, a)), F.lit(0.0))  # null without sources

    def entropy(a: Column) -> Column:
        return F.log(z(a)) - a / z(a) * F.aggregate(
            "shares", F.lit(0.0), lambda s, x: s + x.n * F.pow(x.p, a) * F.log(x.p)
        )

    def repeats(a: Column) -> Column:
        """Epochs of the smallest source, which is repeated most."""
        least = F.try_element_at("shares", F.lit(1)).p
        return F.pow(least, a) / z(a) * budget / (least * F.col("total"))

    def bisect(holds, upper: bool) -> Column:
        """The end of the feasible part of [0, 1]: its upper end if small exponents are feasible, else its lower."""
        start = F.struct(F.lit(0.0).alias("lo"), F.lit(1.0).alias("hi"))

        def halve(s: Column, _: Column) -> Column:
            mid = (s.lo + s.hi) / 2
            right = holds(mid) if upper else ~holds(mid)
            return F.struct(F.when(right, mid).otherwise(s.lo).alias("lo"), F.when(right, s.hi).otherwise(mid).alias("hi"))

        end = F.aggregate(F.sequence(F.lit(1), F.lit(cfg.steps)), start, halve)
        return end.lo if upper else end.hi

    natural = entropy(F.lit(1.0))
    one = one.withColumn("target", natural + cfg.entropy_gain * (F.log("sources") - natural))
    one = one.withColumn(
        "a", F.greatest(
            F.when(natural >= F.col("target"), 1.0).otherwise(bisect(lambda a: entropy(a) >= F.col("target"), True)),
            F.when(repeats(F.lit(0.0)) <= cfg.max_repeat, 0.0)
            .otherwise(bisect(lambda a: repeats(a) <= cfg.max_repeat, False)),
        ),
    )
    return one.select("a", z(F.col("a")).alias("z"), F.col("total").cast("double").alias("total"))


def weights(totals: DataFrame, cfg: MixConfig = MixConfig()) -> DataFrame:
    """totals (source, tokens, n_rows) plus weight, epochs (budget over tokens) and n_blocks."""
    one = F.broadcast(exponent(totals, cfg))  # a single row
    joined = totals.join(one, F.lit(True))
    share = F.col("tokens") / F.col("total")
    weight = F.when(F.col("tokens") > 0, F.pow(share, F.col("a")) / F.col("z")).otherwise(0.0)
    budget = F.col("total") if cfg.budget is None else F.lit(float(cfg.budget))
    epochs = F.when(F.col("tokens") > 0, F.col("weight") * budget / F.col("tokens")).otherwise(0.0)
    return joined.withColumn("weight", weight).select(
        "source", "tokens", "n_rows", "weight", epochs.alias("epochs"),
        F.ceil(F.col("n_rows") / cfg.block_rows).alias("n_blocks"),
    )


def plan(rows: DataFrame, cfg: MixConfig = MixConfig()) -> DataFrame:
    """A row for each source: weight, epochs, whole epochs, and where the partial epoch ends (cut_h, cut_id).

    The block that a budget ends in is looked for in two steps, first among groups of GROUP blocks, so that no task lists the
    blocks of a large source.
    """
    totals = rows.groupBy("source").agg(F.sum("n_tokens").alias("tokens"), F.count(F.lit(1)).alias("n_rows"))
    totals = staged(totals, "mix-totals")
    per = staged(weights(totals, cfg), "mix-weights").withColumn("full", F.floor("epochs"))
    per = staged(per.withColumn("rest", (F.col("epochs") - F.col("full")) * F.col("tokens")), "mix-budgets")
    dealt = rows.join(small(per.select("source", "n_blocks", "rest")), "source").withColumn("block", block_of())
    blocks = dealt.groupBy("source", "block").agg(F.sum("n_tokens").alias("held"), F.first("rest").alias("rest"))
    blocks = staged(blocks.withColumn("group", F.floor(F.col("block") / GROUP)), "mix-blocks")

    def ending(parts: DataFrame, place: str, start: Column) -> DataFrame:
        """(source, place, before): the part of each source in which its budget ends; a source has few parts."""
        w = Window.partitionBy("source").orderBy(place).rowsBetween(Window.unboundedPreceding, -1)
        before = start + F.coalesce(F.sum("held").over(w), F.lit(0))
        inside = parts.withColumn("_before", before).filter("rest > 0 and _before < rest and rest <= _before + held")
        end = inside.groupBy("source").agg(F.min(F.struct(place, "_before")).alias("end"))
        return staged(end.select("source", F.col(f"end.{place}").alias(place), F.col("end._before").alias("before")), "mix-ends")

    groups = ending(blocks.groupBy("source", "group").agg(F.sum("held").alias("held"), F.first("rest").alias("rest")), "group", F.lit(0))
    ends = ending(blocks.join(small(groups), ["source", "group"]), "block", F.col("before"))
    v = Window.partitionBy("source").orderBy("h", "doc_id").rowsBetween(Window.unboundedPreceding, -1)
    inside = dealt.join(small(ends), ["source", "block"]).withColumn(
        "cum", F.col("before") + F.coalesce(F.sum("n_tokens").over(v), F.lit(0))
    )
    cut = inside.filter("cum < rest").groupBy("source").agg(F.max(F.struct("h", F.coalesce("doc_id", F.lit(-1)).alias("i"))).alias("cut"))
    return per.join(cut, "source", "left").select(
        "source", "tokens", "n_rows", "weight", "epochs", "full", "n_blocks",
        F.col("cut.h").alias("cut_h"), F.col("cut.i").alias("cut_id"),
    )


def block_of() -> Column:
    return F.floor(F.col("h") / HASHES * F.col("n_blocks"))


def copies_of() -> Column:
    """Copies of a row (doc_id, h) beside its source's plan."""
    partial = (F.col("h") < F.col("cut_h")) | ((F.col("h") == F.col("cut_h")) & (F.coalesce("doc_id", F.lit(-1)) <= F.col("cut_id")))
    return (F.col("full") + F.when(partial, 1).otherwise(0)).cast("long")


def mix_block(epoch: Column, h: Column, n_blocks: int) -> Column:
    """The block of the mixture that a copy lies in: a source's epochs follow one another over all blocks, each permuted."""
    place = F.floor((epoch + h / HASHES) / F.col("epochs") * float(n_blocks))
    return F.least(place, F.lit(max(0, n_blocks - 1))).cast("long")


def decided(rows: DataFrame, counted: DataFrame, cfg: MixConfig) -> tuple[DataFrame, int]:
    """rows (doc_id, source, h, ...) with the plan that the counted ones give, and the number of the mixture's blocks."""
    per = staged(plan(counted, cfg), "mix-plan")
    n_blocks = per.agg(F.sum("n_blocks")).first()[0] or 0
    return rows.join(small(per.select("source", "weight", "epochs", "full", "cut_h", "cut_id")), "source").withColumn("copies", copies_of()), n_blocks


def decisions(docs: DataFrame, cfg: MixConfig = MixConfig()) -> DataFrame:
    """(doc_id, source, n_tokens, weight, copies, mix_block) of every row of docs.

    mix_block: the block of the mixture that the row's first copy lies in. The mixture has as many blocks as the sources
    together, and every block holds the sources in about their weights; within a block, the hash orders.
    """
    rows = staged(rows_of(docs, cfg), "mix-rows")  # texts are counted once
    made, n_blocks = decided(rows, rows, cfg)
    return made.select("doc_id", "source", "n_tokens", "weight", "copies", F.when(F.col("copies") > 0, mix_block(F.lit(0), F.col("h"), n_blocks)).alias("mix_block"))


def mixed(docs: DataFrame, cfg: MixConfig = MixConfig(), numbered: bool = False) -> DataFrame:
    """The rows of docs, each as often as its number of copies says, with all their columns as they were, in the order of the
    mixture: by blocks, and by a hash in each. Every epoch of a source has a permutation of its own, so copies of a row lie
    in unlike places. numbered: also the columns _block, _place and _copy.

    One shuffle, by ranges of blocks and places; every output partition and file holds a run of the mixture.
    """
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row")
    rows = docs.select(whole, "doc_id", F.coalesce("source", F.lit("")).alias("source"), hash_of(F.col("doc_id"), cfg.seed).alias("h"))
    made, n_blocks = decided(rows, staged(rows_of(docs, cfg), "mix-rows"), cfg)
    copies = made.filter("copies > 0").select("*", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies"))).alias("_copy"))
    name = F.concat(F.lit(f"{cfg.seed}:"), (F.col("_copy") - 1).cast("string"), F.lit(":"))
    own = F.conv(F.substring(F.md5(F.concat(name, F.coalesce(F.col("doc_id").cast("string"), F.lit("")))), 1, 15), 16, 10).cast("long")
    h = F.when((F.col("_copy") == 1) | (F.col("_copy") > F.col("full")), F.col("h")).otherwise(own)
    placed = copies.withColumn("_place", h).withColumn("_block", mix_block(F.col("_copy") - 1, F.col("_place"), n_blocks))
    order = ["_block", "_place", "doc_id", "_copy"]
    return placed.repartitionByRange(*order).sortWithinPartitions(*order).select("_row.*", *(["_block", "_place", "_copy"] if numbered else []))


def oracle(cfg: MixConfig = MixConfig()) -> str:
    """DuckDB SQL for the rows that op1 returns."""
    budget = "total" if cfg.budget is None else repr(float(cfg.budget))
    return f"""
WITH RECURSIVE d AS (
  SELECT doc_id, coalesce(source, '') AS source,
    CAST(len(regexp_extract_all(coalesce(text, ''), '[^ \\t\\n\\r]+')) AS BIGINT) AS n_tokens,
    CAST('0x' || substr(md5('{cfg.seed}:' || coalesce(CAST(doc_id AS VARCHAR), '')), 1, 15) AS BIGINT) AS h
  FROM documents),
t AS (SELECT source, CAST(sum(n_tokens) AS DOUBLE) AS tokens, count(*) AS n_rows FROM d GROUP BY source),
g AS (SELECT sum(tokens) AS total, CAST(count(*) AS DOUBLE) AS sources FROM t WHERE tokens > 0),
p AS (SELECT tokens / total AS p FROM t, g WHERE tokens > 0),
one AS (SELECT -sum(p * ln(p)) AS h1, min(p) AS least FROM p),
aim AS (SELECT h1, least, h1 + {cfg.entropy_gain} * (ln(sources) - h1) AS target, {budget} AS budget, total FROM one, g),
h(i, lo, hi) AS (
  SELECT 0, CAST(0 AS DOUBLE), CAST(1 AS DOUBLE)
  UNION ALL
  SELECT i + 1, CASE WHEN e >= target THEN mid ELSE lo END, CASE WHEN e >= target THEN hi ELSE mid END
  FROM (SELECT i, lo, hi, mid, target, ln(sum(pow(p, mid))) - mid / sum(pow(p, mid)) * sum(pow(p, mid) * ln(p)) AS e
        FROM (SELECT i, lo, hi, (lo + hi) / 2 AS mid FROM h WHERE i < {cfg.steps}), p, aim GROUP BY i, lo, hi, mid, target)),
r(i, lo, hi) AS (
  SELECT 0, CAST(0 AS DOUBLE), CAST(1 AS DOUBLE)
  UNION ALL
  SELECT i + 1, CASE WHEN e <= {cfg.max_repeat} THEN lo ELSE mid END, CASE WHEN e <= {cfg.max_repeat} THEN mid ELSE hi END
  FROM (SELECT i, lo, hi, mid, pow(least, mid) / sum(pow(p, mid)) * budget / (least * total) AS e
        FROM (SELECT i, lo, hi, (lo + hi) / 2 AS mid FROM r WHERE i < {cfg.steps}), p, aim GROUP BY i, lo, hi, mid, least, budget, total)),
a AS (SELECT greatest(
    CASE WHEN h1 >= target THEN 1.0 ELSE (SELECT lo FROM h WHERE i = {cfg.steps}) END,
    CASE WHEN 1.0 / (SELECT count(*) FROM p) * budget / (least * total) <= {cfg.max_repeat} THEN 0.0
         ELSE (SELECT hi FROM r WHERE i = {cfg.steps}) END) AS a FROM aim),
z AS (SELECT a, sum(pow(p, a)) AS z FROM p, a GROUP BY a),
w AS (SELECT source, tokens, n_rows, CASE WHEN tokens > 0 THEN pow(tokens / total, a) / z ELSE 0 END AS weight FROM t, g, z),
s AS (SELECT source, weight, CASE WHEN tokens > 0 THEN weight * budget / tokens ELSE 0 END AS epochs, tokens,
    CAST(ceil(n_rows / {float(cfg.block_rows)}) AS BIGINT) AS n_blocks FROM w, aim),
n AS (SELECT sum(n_blocks) AS n FROM s),
c AS (SELECT d.*, weight, epochs, floor(epochs) AS whole, (epochs - floor(epochs)) * tokens AS rest,
    coalesce(sum(n_tokens) OVER (PARTITION BY d.source ORDER BY h, doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS cum
  FROM d JOIN s ON d.source = s.source)
SELECT doc_id, source, n_tokens, round(weight, 9) AS weight,
  CAST(whole + CASE WHEN cum < rest THEN 1 ELSE 0 END AS BIGINT) AS copies,
  CASE WHEN whole + CASE WHEN cum < rest THEN 1 ELSE 0 END > 0
    THEN CAST(least(floor(h / {HASHES} / epochs * n), n - 1) AS BIGINT) END AS mix_block
FROM c, n"""
