"""Quality classifier: document evidence combined with host and path posteriors by hierarchical empirical Bayes.

Evidence is the log-odds of boosted trees over the bytes and lines of the whole text, fitted on a bounded sample of
labelled rows. Every document's probability then counts softly for its host and its path (grouped sums, combined before
the shuffle). Host means are shrunk toward the global mean and path means toward their host's, with strengths estimated
from the spread between groups, so a sparse site says little. A document's posterior odds are its evidence without the
sample's prior, times the odds of its path.

Defined results: a null or empty text has the features of an empty text; a null host or path is the group '';
rows that repeat count each time; labels other than 0 and 1 and null ids are left out of the fit; without labels of
both classes the evidence is 0 and every document stays; other columns are kept as they are by accepted().
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segseek.llm.boosting import Boosted
from segseek.llm.common import small, small_batches, staged, text_of


@dataclass(frozen=True)
class QualityConfig:
    """sample: labelled rows that the trees are fitted on, at most. cut: a lower posterior probability is rejected.
    clip: bound of the evidence, in log-odds."""

    sample: int = 20_000
    cut: float = 0.5
    clip: float = 6.0
    host: str = "source"
    path: str = "lang"


MARKS = np.zeros(256, bool)
MARKS[list(b"#$%&*+/<=>@[\\]^_`{|}~")] = True


def features(text: str) -> list[float]:
    b = np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)
    h = np.bincount(b, minlength=256)
    n = max(1, len(b))
    upper, lower = int(h[65:91].sum()), int(h[97:123].sum())
    lines = text.split("\n")
    gaps = int(h[32] + h[10] + h[9])
    p = h[h > 0] / n
    return [
        float(np.log1p(len(b))), upper / max(1, upper + lower), (upper + lower) / n, float(h[MARKS].sum()) / n, h[33] / n,
        h[124] / n, float(h[48:58].sum()) / n, float(h[128:].sum()) / n, n / (gaps + 1), float(np.log1p(len(lines))),
        len(set(lines)) / len(lines), n / len(lines), (h[44] + h[46]) / n, float(-(p * np.log(p)).sum()) if len(b) else 0.0,
    ]


def table_of(texts) -> np.ndarray:
    return np.array([features(t) for t in texts]).reshape(-1, 14)


def fit(docs: DataFrame, labels: DataFrame, cfg: QualityConfig) -> Boosted | None:
    """The trees, fitted on the labelled rows with the least hashes of their ids; None without both classes."""
    marks = labels.filter("quality in (0, 1) and doc_id is not null").groupBy("doc_id").agg(F.max("quality").alias("_y"))
    marks = staged(marks.orderBy(F.xxhash64("doc_id"), "doc_id").limit(cfg.sample), "quality-sample")
    rows = docs.select("doc_id", text_of().alias("text")).join(small(marks, cfg.sample), "doc_id")

    def describe(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "x": pd.Series(list(table_of(pdf["text"])), dtype=object), "y": pdf["_y"]})

    found = rows.mapInPandas(describe, "doc_id long, x array<double>, y int").orderBy("doc_id").limit(2 * cfg.sample).toPandas()
    if found["y"].nunique() < 2:
        return None
    return Boosted(trees=50, depth=3).fit(np.stack(found["x"]), found["y"].to_numpy(float))


def evidence(model: Boosted | None, text: Column, clip: float) -> Column:
    """Log-odds of good quality without the sample's prior."""

    @F.pandas_udf("double")
    def score(texts: pd.Series) -> pd.Series:
        if model is None or not len(texts):
            return pd.Series(np.zeros(len(texts)))
        return pd.Series(np.clip(model.log_odds(table_of(texts)) - model.base, -clip, clip))

    return score(text)


def strength(groups: DataFrame, parent_mean: Column) -> DataFrame:
    """One row (kappa): how many documents the parent's mean weighs in a group, by the method of moments."""
    m = F.col("p") / F.col("n")
    spread = F.sum(F.col("n") * F.pow(m - parent_mean, 2)) / F.sum("n")
    noise = F.sum(parent_mean * (1 - parent_mean)) / F.sum("n")
    inner = F.avg(parent_mean * (1 - parent_mean))
    extra = F.greatest(spread - noise, F.lit(1e-6))
    return groups.agg(F.least(F.greatest(inner / extra - 1, F.lit(1.0)), F.lit(1e6)).alias("kappa"))


def site_odds(scored: DataFrame, prior: float) -> DataFrame:
    """(host, path, site): log-odds of a good document on each path. scored: host, path, evidence of every document."""
    p = 1 / (1 + F.exp(-(F.col("evidence") + float(prior))))
    paths = staged(scored.groupBy("host", "path").agg(F.sum(p).alias("p"), F.count(F.lit(1)).cast("double").alias("n")), "paths")
    hosts = paths.groupBy("host").agg(F.sum("p").alias("p"), F.sum("n").alias("n"))
    total = hosts.agg((F.sum("p") / F.sum("n")).alias("mean"))
    hosts = hosts.join(F.broadcast(total), F.lit(True))  # one row
    hosts = hosts.join(F.broadcast(strength(hosts, F.col("mean"))), F.lit(True)).select(  # one row
        "host", ((F.col("p") + F.col("kappa") * F.col("mean")) / (F.col("n") + F.col("kappa"))).alias("host_mean")
    )
    joined = staged(paths.join(hosts, "host"), "hosts")
    joined = joined.join(F.broadcast(strength(joined, F.col("host_mean"))), F.lit(True))  # one row
    mean = (F.col("p") + F.col("kappa") * F.col("host_mean")) / (F.col("n") + F.col("kappa"))
    mean = F.least(F.greatest(mean, F.lit(1e-4)), F.lit(1 - 1e-4))
    return staged(joined.select("host", "path", F.log(mean / (1 - mean)).alias("site")), "sites")


def judged(docs: DataFrame, labels: DataFrame, cfg: QualityConfig = QualityConfig(), keep: tuple[str, ...] = ()) -> DataFrame:
    """(doc_id, host, path, evidence, site, posterior, kept) of every row of docs, with the columns `keep`."""
    model = fit(small_batches(docs), labels, cfg)
    named = docs.select(
        "doc_id", *keep, F.coalesce(F.col(cfg.host).cast("string"), F.lit("")).alias("host"),
        F.coalesce(F.col(cfg.path).cast("string"), F.lit("")).alias("path"), evidence(model, text_of(), cfg.clip).alias("evidence"),
    )
    rows = named if keep else staged(named, "evidence")
    sites = site_odds(rows.select("host", "path", "evidence"), model.base if model else 0.0)
    posterior = 1 / (1 + F.exp(-(F.col("evidence") + F.col("site"))))
    judged = rows.join(small(sites), ["host", "path"]).withColumn("posterior", posterior)
    return judged.select("doc_id", "host", "path", "evidence", "site", "posterior", ((F.col("posterior") >= cfg.cut) | F.lit(model is None)).alias("kept"), *keep)


def accepted(docs: DataFrame, labels: DataFrame, cfg: QualityConfig = QualityConfig()) -> DataFrame:
    """The rows of docs that are not rejected, with all their columns as they were."""
    whole = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row")
    return judged(docs.withColumn("_row", whole), labels, cfg, keep=("_row",)).filter("kept").select("_row.*")
