"""Toxicity by class-conditional Kneser-Ney models of the letters of words.

Words are spelled in an alphabet of 32 symbols (plain letters, digits as one, three kinds of other letters), and the models predict each symbol from the four before it. The toxic and the ordinary model have their own counts at
that order; below it both back off to shared continuation counts, which smooth rare expressions. There are at most
32 ** 5 distinct five-grams, whatever the corpus holds: that bounds what the driver gathers and what is broadcast,
while the counts come from all labelled rows outside the held-out fifth.

A text's length-normalised log-likelihood ratio, and that of its most telling words (an expression's ratio stands out
where a long text's mean does not), go through a logistic calibration. It is fitted on a bounded sample of labelled
rows, each scored by models that were counted on the other half of the rows.

Defined results: a null or empty text, or one without words, gets the score of an empty text; a label that is null or
not 0 or 1 is left out; several labels of one id count as their maximum; rows without an id are scored and not held
out; rows that repeat are scored each; without labels of both classes every score is the share of toxic labels (0
without labels); other columns are not read.
"""

from __future__ import annotations

import unicodedata
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from segseek.llm.boosting import logistic
from segseek.llm.common import small, small_batches, staged, text_of

ORDER, BITS = 5, 5
#: Word ratios that a scorer remembers, at most; all are forgotten when there are more.
MEMORY = 500_000


@dataclass(frozen=True)
class ToxicityConfig:
    """sample: labelled rows that the calibration is fitted on, at most."""

    sample: int = 20_000


class Spelling(dict):
    """For str.translate: each character as one of 31 symbols or a blank; accented letters go by their plain ones."""

    SYMBOLS = [chr(i) for i in range(0x40, 0x60)]

    def __missing__(self, code: int) -> str:
        whole = unicodedata.normalize("NFKD", chr(code)).lower()
        c = whole[0]
        if "a" <= c <= "z" and len(whole) > 1:
            s = self.SYMBOLS[29 + (0 if c == "e" else 1 if c in "aiou" else 2)]
        elif "a" <= c <= "z":
            s = self.SYMBOLS[ord(c) - 96]
        elif c.isdigit():
            s = self.SYMBOLS[27]
        elif c in "'’-":
            s = self.SYMBOLS[28]
        elif c.isalpha():
            s = self.SYMBOLS[29 + ord(c) % 3]
        else:
            s = " "
        self[code] = s
        return s


def five_grams(words: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """The keys of every symbol and the end of each word, with the four symbols before, and the place of its word."""
    lengths = np.fromiter(map(len, words), np.int64, len(words))
    pad = "@" * (ORDER - 1)  # the boundary symbol
    flat = np.frombuffer((pad + pad.join(words) + pad).encode("ascii"), np.uint8).astype(np.int64) - 0x40
    keys = np.zeros(len(flat) - ORDER + 1, np.int64)
    for i in range(ORDER):
        keys = keys << BITS | flat[i : len(flat) - ORDER + 1 + i]
    # keys[j] predicts flat[j + 4]; a word of n letters at s has its predictions at s - 4 .. s - 4 + n
    start = np.concatenate([[0], np.cumsum(lengths + ORDER - 1)])[:-1]
    take = lengths + 1
    at = np.repeat(start - np.concatenate([[0], np.cumsum(take)])[:-1], take) + np.arange(take.sum())
    return keys[at], np.repeat(np.arange(len(words)), take)


def counted(words: Counter) -> pd.Series:
    """Five-gram counts of word counts."""
    if not words:
        return pd.Series(np.empty(0, np.int64), index=np.empty(0, np.int64))
    names = list(words)
    keys, owner = five_grams(names)
    times = np.fromiter(words.values(), np.int64, len(names))[owner]
    distinct, inverse = np.unique(keys, return_inverse=True)
    return pd.Series(np.bincount(inverse, times).astype(np.int64), index=distinct)


class Ratio:
    """log P(word | toxic) - log P(word | ordinary). counts: toxic and ordinary counts of the sorted keys."""

    def __init__(self, keys: np.ndarray, toxic: np.ndarray, ordinary: np.ndarray) -> None:
        seen = toxic + ordinary > 0
        self.keys = keys[seen]
        self.counts = [toxic[seen].astype(float), ordinary[seen].astype(float)]
        size = 1 << BITS * (ORDER - 1)
        context = self.keys >> BITS
        self.discounts, self.totals, self.types = [], [], []
        for c in self.counts:
            once, twice = (c == 1).sum(), (c == 2).sum()
            self.discounts.append(float(np.clip(once / max(1, once + 2 * twice), 0.1, 0.95)))
            self.totals.append(np.bincount(context, c, size))
            self.types.append(np.bincount(context, c > 0, size))
        self.shared = self.continuation()

    def continuation(self) -> np.ndarray:
        """The shared lower orders: P(symbol | three symbols before), from the numbers of distinct extensions."""
        prob = np.full(1 << BITS, 1.0 / (1 << BITS))
        kinds = self.keys
        levels = []
        for n in range(ORDER - 1, 0, -1):  # distinct grams of n + 1 symbols, counted by their last n
            shorter = kinds & ((1 << BITS * n) - 1)
            levels.append((n, np.bincount(shorter, minlength=1 << BITS * n).astype(float)))
            kinds = np.unique(shorter)
        for n, c in reversed(levels):
            by = c.reshape(-1, 1 << BITS)
            total, types = by.sum(axis=1, keepdims=True), (by > 0).sum(axis=1, keepdims=True)
            lower = np.tile(prob, by.shape[0] * by.shape[1] // len(prob)).reshape(by.shape) if n > 1 else prob[None, :]
            smooth = (np.maximum(by - 0.75, 0) + 0.75 * types * lower) / np.maximum(total, 1)
            prob = np.where(total > 0, smooth, lower).ravel()
        return prob

    def words(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ratio, number of symbols) of each word."""
        keys, owner = five_grams(words)
        at = np.minimum(np.searchsorted(self.keys, keys), max(0, len(self.keys) - 1))
        hit = self.keys[at] == keys if len(self.keys) else np.zeros(len(keys), bool)
        context, lower = keys >> BITS, self.shared[keys & ((1 << BITS * (ORDER - 1)) - 1)]
        logs = []
        for c, d, total, types in zip(self.counts, self.discounts, self.totals, self.types, strict=True):
            n = np.where(hit, c[at], 0.0) if len(c) else np.zeros(len(keys))
            t = total[context]
            logs.append(np.log(np.where(t > 0, (np.maximum(n - d, 0) + d * types[context] * lower) / np.maximum(t, 1), lower)))
        return np.bincount(owner, logs[0] - logs[1], len(words)), np.bincount(owner, minlength=len(words))


class Scorer:
    """Features of texts under a Ratio."""

    SIZE = 7

    def __init__(self, ratio: Ratio) -> None:
        self.ratio, self.spelling = ratio, Spelling()
        self.memory: dict[str, tuple[float, int]] = {}

    def features(self, text: str) -> list[float]:
        words = Counter(text.translate(self.spelling).split())
        if not words:
            return [0.0] * self.SIZE
        new = [w for w in words if w not in self.memory]
        if new:
            if len(self.memory) + len(new) > MEMORY:
                self.memory.clear()
                new = list(words)
            r, n = self.ratio.words(new)
            self.memory.update(zip(new, zip(r.tolist(), n.tolist(), strict=True), strict=True))
        pairs = np.array([self.memory[w] for w in words])
        r, times = pairs[:, 0], np.fromiter(words.values(), float, len(words))
        top = np.sort(r)[::-1][:3]
        over = np.maximum(r - 3, 0) * (r > 3)
        return [
            float((r * times).sum() / (pairs[:, 1] * times).sum()), float(top[0]), float(top[1]) if len(top) > 1 else 0.0,
            float(top[2]) if len(top) > 2 else 0.0, float(np.log1p((over * times).sum())), float((r > 5).sum() / len(r) ** 0.5),
            float(np.log(times.sum())),
        ]


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def learnable(labels: DataFrame) -> DataFrame:
    """(doc_id, toxic, half) of the labels that may be learned from."""
    marks = labels.filter("toxic in (0, 1) and doc_id is not null").filter(~held_out(F.col("doc_id")))
    marks = marks.groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    return staged(marks.withColumn("half", F.pmod(F.xxhash64("doc_id"), F.lit(2)).cast("int")), "toxic-labels")


def counts(docs: DataFrame, marks: DataFrame) -> pd.DataFrame:
    """key and the counts t0, t1, o0, o1 (toxic and ordinary, by half) over every labelled row; at most 32 ** 5 rows."""
    rows = docs.select("doc_id", text_of().alias("text")).join(small(marks), "doc_id").select("text", "toxic", "half")

    def count(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        spelling = Spelling()
        columns = {"t0": Counter(), "t1": Counter(), "o0": Counter(), "o1": Counter()}
        for pdf in batches:
            for text, toxic, half in zip(pdf["text"], pdf["toxic"], pdf["half"], strict=True):
                columns[f"{'ot'[toxic]}{half}"].update(text.translate(spelling).split())
        made = pd.DataFrame({k: counted(c) for k, c in columns.items()}).fillna(0).astype("int64")
        if len(made):
            yield made.rename_axis("key").reset_index()

    parts = rows.mapInPandas(count, "key long, t0 long, t1 long, o0 long, o1 long")
    sums = parts.groupBy("key").agg(*[F.sum(c).alias(c) for c in ("t0", "t1", "o0", "o1")])
    return sums.toPandas().sort_values("key")


def calibrated(docs: DataFrame, marks: DataFrame, found: pd.DataFrame, cfg: ToxicityConfig) -> np.ndarray:
    """Weights over the features, from rows that the counts of their own half don't know."""
    spark = docs.sparkSession
    key, t, o = found["key"].to_numpy(), [found[f"t{h}"].to_numpy() for h in (0, 1)], [found[f"o{h}"].to_numpy() for h in (0, 1)]
    ratios = spark.sparkContext.broadcast([(key, t[1], o[1]), (key, t[0], o[0])])
    chosen = staged(marks.orderBy(F.xxhash64("doc_id", F.lit(1)), "doc_id").limit(cfg.sample), "toxic-sample")
    rows = docs.select("doc_id", text_of().alias("text")).join(small(chosen, cfg.sample), "doc_id")

    def describe(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        scorers = None
        for pdf in batches:
            scorers = scorers or [Scorer(Ratio(*x)) for x in ratios.value]
            x = [scorers[h].features(s) for s, h in zip(pdf["text"], pdf["half"], strict=True)]
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "x": pd.Series(x, dtype=object), "y": pdf["toxic"]})

    made = rows.mapInPandas(describe, "doc_id long, x array<double>, y int").orderBy("doc_id").limit(2 * cfg.sample).toPandas()
    if not len(made):
        return np.zeros(Scorer.SIZE + 1)
    return logistic(np.stack(made["x"]), made["y"].to_numpy(float))


def scores(docs: DataFrame, labels: DataFrame, cfg: ToxicityConfig = ToxicityConfig()) -> DataFrame:
    """(doc_id, held_out, score, predicted) of every row of docs."""
    marks = learnable(labels)
    share = {r["toxic"]: r["count"] for r in marks.groupBy("toxic").count().collect()}
    rows = small_batches(docs).select(F.col("doc_id").cast("long"), text_of().alias("text"))
    found = counts(docs, marks) if len(share) == 2 else pd.DataFrame()
    if not len(found):  # nothing to learn from
        score = float(share.get(1, 0) / max(1, sum(share.values())))
        return rows.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), F.lit(score).alias("score"), F.lit(int(score >= 0.5)).alias("predicted"))
    weights = calibrated(docs, marks, found, cfg)
    model = docs.sparkSession.sparkContext.broadcast(
        (found["key"].to_numpy(), (found["t0"] + found["t1"]).to_numpy(), (found["o0"] + found["o1"]).to_numpy(), weights)
    )

    def score(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        scorer = None
        for pdf in batches:
            key, t, o, w = model.value
            scorer = scorer or Scorer(Ratio(key, t, o))
            x = np.array([scorer.features(s) for s in pdf["text"]]).reshape(-1, Scorer.SIZE)
            yield pd.DataFrame({"doc_id": pdf["doc_id"], "score": 1 / (1 + np.exp(-np.clip(x @ w[:-1] + w[-1], -30, 30)))})

    made = rows.mapInPandas(score, "doc_id long, score double")
    return made.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
