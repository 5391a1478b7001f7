"""Exact top-k search by integer inner product.

Vectors are packed into tiles: shards of the candidates and blocks of the queries. Shards and blocks are dealt to the rows
and columns of a grid, whose cells hold about CELL of each, so a cell's size is bounded and no key is hot however few
lengths the vectors have. A cell streams its shards past its blocks (a stated query set against all rows, in blocks): each
tile's product is one matrix product, a partial selection keeps k candidates a query, and the cell keeps a running list
for each query. A tree with a fan of FAN merges the cells' lists.

Defined results: components become floor(scale * x); vectors that are null or hold a null or non-finite component take
no part; only vectors of equal length are compared; ties go to the smaller id; a query with fewer candidates than k
gets all; rows without an id take no part; repeated rows with one id are one candidate each, and a query never meets
a candidate with its own id; query rows that repeat with one id and vector are one query, those with one id and unlike
vectors one each.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from segseek.llm.common import staged

SHARD_ROWS, BLOCK_ROWS, FAN, CELL = 4096, 2048, 8, 8


def usable(vectors: DataFrame) -> DataFrame:
    """(vec_id, v) with v in double."""
    v = F.col("embedding").cast("array<double>")
    finite = F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf")))
    return vectors.select(F.col("vec_id").cast("long"), v.alias("v")).filter(
        F.col("vec_id").isNotNull() & F.col("v").isNotNull() & finite
    )


def tiles(vectors: DataFrame, rows: int, scale: float) -> DataFrame:
    """(dim, n, ids, m, peak): packed matrices of floor(scale * x), at most `rows` rows each, rows by ascending id."""

    def pack(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        waiting: dict[int, list[tuple[int, np.ndarray]]] = {}

        def tile(dim: int) -> pd.DataFrame:
            held = sorted(waiting.pop(dim), key=lambda x: x[0])
            m = np.floor(scale * np.array([x[1] for x in held], np.float64).reshape(len(held), dim))
            ids = np.array([x[0] for x in held], np.int64)
            peak = float(np.abs(m).max(initial=0.0))
            return pd.DataFrame([{"dim": dim, "n": len(held), "ids": ids.tobytes(), "m": m.tobytes(), "peak": peak}])

        for pdf in batches:
            for i, v in zip(pdf["vec_id"], pdf["v"], strict=True):
                waiting.setdefault(len(v), []).append((i, v))
                if len(waiting[len(v)]) == rows:
                    yield tile(len(v))
        for dim in list(waiting):
            yield tile(dim)

    return vectors.mapInPandas(pack, "dim int, n int, ids binary, m binary, peak double")


def best(scores: np.ndarray, ids: np.ndarray, k: int) -> np.ndarray:
    """Places of the k best by score, then smaller id; ids ascend."""
    if len(scores) <= k:
        return np.argsort(-scores, kind="stable")
    edge = np.partition(scores, len(scores) - k)[len(scores) - k]
    over = np.flatnonzero(scores > edge)
    level = np.flatnonzero(scores == edge)[: k - len(over)]
    places = np.sort(np.concatenate([over, level]))
    return places[np.argsort(-scores[places], kind="stable")]


def products(x: np.ndarray, y: np.ndarray, peak: float) -> np.ndarray:
    """Exact inner products of rows; values beyond the integers that doubles hold go through Python's."""
    if peak * max(x.shape[1], 1) < 2**53:
        return y @ x.T
    x, y = (np.array([[int(c) for c in r] for r in m], object).reshape(m.shape) for m in (x, y))
    return y @ x.T


class Block:
    """Queries of a cell and the best of the shards that went past them."""

    def __init__(self, name: int, dim: int, n: int, ids: bytes, m: bytes, peak: float) -> None:
        self.name, self.dim, self.peak, self.ids = name, dim, peak, np.frombuffer(ids, np.int64)
        self.m = np.frombuffer(m, np.float64).reshape(n, dim)
        self.best: list[list[tuple]] = [[] for _ in range(n)]

    def meet(self, ids: np.ndarray, x: np.ndarray, peak: float, k: int) -> None:
        for at in range(0, len(self.ids), 256):
            part = products(x, self.m[at : at + 256], peak * self.peak)
            for i, row in enumerate(part, at):
                others = ids != self.ids[i]
                row, own = (row[others], ids[others]) if not others.all() else (row, ids)
                if row.dtype == object:
                    new = sorted((-int(s), int(j)) for s, j in zip(row, own, strict=True))[:k]
                else:
                    new = [(-int(row[j]), int(own[j])) for j in best(row, own, k)]
                self.best[i] = sorted(self.best[i] + new)[:k]


def top_k(vectors: DataFrame, queries: DataFrame, k: int = 20, scale: float = 64.0, cell: int = CELL) -> DataFrame:
    """(query_id, rank, vec_id, score): for each row of queries the k best rows of vectors with another id."""
    shards = staged(tiles(usable(vectors), SHARD_ROWS, scale), "shards")
    blocks = staged(tiles(usable(queries).distinct(), BLOCK_ROWS, scale), "blocks")
    across, down = (max(1, -(-df.count() // cell)) for df in (shards, blocks))
    at = lambda n: F.pmod(F.xxhash64("ids", "dim"), F.lit(n))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("long"), F.lit(n - 1).cast("long")))
    tile = ["dim", "n", "ids", "m", "peak"]
    left = shards.select(at(across).cast("long").alias("gs"), every(down).alias("gb"), F.lit(1).alias("side"), *tile)
    right = blocks.select(every(across).alias("gs"), at(down).cast("long").alias("gb"), F.lit(0).alias("side"), *tile)
    n = min(across * down, max(10_000, 4 * vectors.sparkSession.sparkContext.defaultParallelism))
    cells = left.unionByName(right).repartition(n, "gs", "gb").sortWithinPartitions("gs", "gb", "side")

    def multiply(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        here, held = None, []

        def lists() -> pd.DataFrame:
            rows = [(int(q), b.name, i, here[0], [{"s": s, "i": j} for s, j in found]) for b in held for i, (q, found) in enumerate(zip(b.ids, b.best, strict=True)) if found]
            return pd.DataFrame(rows, columns=["query_id", "block", "row", "place", "list"])

        for pdf in batches:
            for t in pdf.itertuples(index=False):
                if here != (t.gs, t.gb):
                    if held:
                        yield lists()
                    here, held = (t.gs, t.gb), []
                if t.side == 0:
                    held.append(Block(zlib.crc32(t.m, zlib.crc32(t.ids)), t.dim, t.n, t.ids, t.m, t.peak))
                    continue
                ids, x = np.frombuffer(t.ids, np.int64), np.frombuffer(t.m, np.float64).reshape(t.n, t.dim)
                for b in held:
                    if b.dim == t.dim:
                        b.meet(ids, x, t.peak, k)
        if held:
            yield lists()

    schema = "query_id long, block long, row int, place long, list array<struct<s:long,i:long>>"
    lists, n = staged(cells.mapInPandas(multiply, schema), "lists"), across
    keys = ["query_id", "block", "row"]
    while n > 1:
        merged = lists.groupBy(*keys, F.floor(F.col("place") / FAN).alias("place")).agg(F.slice(F.array_sort(F.flatten(F.collect_list("list"))), 1, k).alias("list"))
        lists, n = merged, -(-n // FAN)
    return lists.select("query_id", F.posexplode("list").alias("p", "e")).select(
        "query_id", (F.col("p") + 1).cast("int").alias("rank"), F.col("e.i").alias("vec_id"), (-F.col("e.s")).alias("score")
    )


def oracle(k: int = 20) -> str:
    return f"""
WITH v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(64 * CAST(x AS DOUBLE)) AS BIGINT)) AS e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT q.vec_id AS query_id, c.vec_id,
    CAST(list_sum(list_transform(generate_series(1, len(q.e)), lambda i: q.e[i] * c.e[i])) AS BIGINT) AS score
  FROM v q JOIN v c ON q.vec_id <> c.vec_id WHERE q.vec_id % 20 = 0)
SELECT query_id, CAST(rank AS INTEGER) AS rank, vec_id, score
FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM s)
WHERE rank <= {k}"""
