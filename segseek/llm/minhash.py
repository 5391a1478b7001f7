"""Near-duplicate detection: MinHash with banding, signature verification, exact confirmation, connected components.

A document's set are its distinct shingles of `words` words (with fewer words, the whole sequence as one). Words are the
runs between ASCII white space after A-Z are lower-cased. Shingles are hashed to 64 bits, and multiply-shift functions of
a universal family give the minima: 40 bands of 6, which miss a pair at similarity 0.8 with probability 5e-6. Documents
with equal sets are one class from the start, so exact copies cost one row each.

No bucket's members are paired, and joins deal the rows of a heavy bucket or node to several tasks. Each member is tied to its bucket's least one, and the components of these ties are
clusters, outside of which no two documents share a bucket. A cluster is cut into tiles of bounded size by the
sizes of their sets (sets whose sizes differ by more than the threshold allows never meet) and by a hash, however large
it is. Two tiles that have members of one bucket meet in one task: signatures are compared first, all at once, and pairs that agree in at least
SIGNATURE_SHARE of the minima (five standard deviations under the threshold) are confirmed on their whole shingle sets.
A task emits only the links that join what it has not joined yet, so a group of many near copies gives about as many
rows as it has members, and every link between different texts is looked at. Components of classes come from the
confirmed links. All components are found by alternating large-star and small-star steps.

Defined results: a null or empty text, or one without words, has no shingles and no links; a row without an id is
linked with nothing and has itself as its component (null); rows that share an id are one document, which is linked with
whatever any of its texts is linked with, each row with the size of its own set; other columns are not read; an empty
table gives an empty result. Sets are compared as sets of 64-bit hashes of shingles, equal ones by 128 bits of theirs.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from segseek.llm.common import small, small_batches, staged, text_of

SIGNATURE_SHARE = 0.64
#: Documents, and shingles, of a tile, about.
TILE, TILE_SHINGLES = 512, 65_536
#: Rows of a key that one task takes in a join, at least, and keys that may have more, at most.
HEAVY, MOST_HEAVY = 1024, 50_000


@dataclass(frozen=True)
class MinHashConfig:
    words: int = 5
    percent: int = 80
    bands: int = 40
    rows: int = 6
    seed: int = 11


def mixed_bits(x: np.ndarray) -> np.ndarray:
    """A bijection of 64-bit values that spreads every bit."""
    x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


class Shingler:
    """Shingle hashes of a text, by prefix sums of a polynomial over its bytes."""

    def __init__(self, words: int, seed: int = 1) -> None:
        rng = np.random.default_rng(seed)
        draw = lambda n: rng.integers(1, 2**63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
        self.words, self.letters, self.places = words, draw(256), draw(max(words, 1))
        self.base = int(draw(1)[0])
        self.powers = self.inverse = np.ones(1, np.uint64)

    def grow(self, n: int) -> None:
        if n > len(self.powers):
            n = max(2 * len(self.powers), n)
            run = lambda b: np.cumprod(np.concatenate([np.ones(1, np.uint64), np.full(n - 1, b, np.uint64)]), dtype=np.uint64)
            self.powers, self.inverse = run(self.base), run(pow(self.base, -1, 2**64))

    def word_hashes(self, text: str) -> np.ndarray:
        b = np.frombuffer(text.encode("utf-8", "surrogatepass").lower(), np.uint8)
        if not len(b):
            return np.empty(0, np.uint64)
        self.grow(len(b))
        inside = np.concatenate([[False], ~((b == 32) | ((b >= 9) & (b <= 13))), [False]])
        edges = np.flatnonzero(inside[1:] != inside[:-1])
        start, end = edges[::2], edges[1::2]
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(self.letters[b] * self.powers[: len(b)], dtype=np.uint64)])
        return mixed_bits((sums[end] - sums[start]) * self.inverse[start] + (end - start).astype(np.uint64))

    def shingles(self, text: str) -> np.ndarray:
        """Sorted distinct hashes."""
        w = self.word_hashes(text)
        if not len(w):
            return w
        k = min(self.words, len(w))
        total = np.full(len(w) - k + 1, k, np.uint64)
        for i in range(k):
            total += w[i : len(w) - k + 1 + i] * self.places[i]
        return np.unique(mixed_bits(total))


def set_hash(x: np.ndarray) -> tuple[int, int] | tuple[None, None]:
    """128 bits of a set of shingle hashes, by its sum and by the exclusive or of its mixed members."""
    return (int(x.sum(dtype=np.uint64).view(np.int64)), int(np.bitwise_xor.reduce(mixed_bits(x)).view(np.int64))) if len(x) else (None, None)


def signer(cfg: MinHashConfig):
    """A function from shingles to minima (uint32)."""
    n = cfg.bands * cfg.rows
    rng = np.random.default_rng(cfg.seed)
    a = (rng.integers(0, 2**63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1))[:, None]
    b = rng.integers(0, 2**63, n, dtype=np.uint64)[:, None]

    def minima(x: np.ndarray) -> np.ndarray:
        out = np.full(n, 2**32 - 1, np.uint64)
        for i in range(0, len(x), 1024):
            out = np.minimum(out, ((a * x[None, i : i + 1024] + b) >> np.uint64(32)).min(axis=1))
        return out

    return minima


def sketches(docs: DataFrame, cfg: MinHashConfig) -> DataFrame:
    """(doc_id, n_shingles, s1, s2, bands, sig): size and 128-bit hash of the set, band keys, a byte of each minimum."""

    def sketch(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shingler, minima = Shingler(cfg.words), signer(cfg)
        place = mixed_bits(np.arange(1, cfg.bands + 1, dtype=np.uint64))
        factors = mixed_bits(np.arange(100, 100 + cfg.rows, dtype=np.uint64)) | np.uint64(1)
        for pdf in batches:
            n, s1, s2, bands, sigs = [], [], [], [], []
            for text in pdf["text"]:
                x = shingler.shingles(text)
                n.append(len(x))
                if not len(x):
                    s1.append(None), s2.append(None), bands.append(None), sigs.append(None)
                    continue
                m = minima(x)
                keys = mixed_bits((m.reshape(cfg.bands, cfg.rows) * factors).sum(axis=1, dtype=np.uint64) + place)
                a, b = set_hash(x)
                s1.append(a), s2.append(b)
                bands.append(keys.view(np.int64))
                sigs.append(m.astype(np.uint8).tobytes())
            yield pd.DataFrame({
                "doc_id": pdf["doc_id"], "n_shingles": n, "s1": pd.array(s1, "Int64"), "s2": pd.array(s2, "Int64"),
                "bands": pd.Series(bands, dtype=object), "sig": pd.Series(sigs, dtype=object),
            })

    schema = "doc_id long, n_shingles long, s1 long, s2 long, bands array<long>, sig binary"
    return docs.select(F.col("doc_id").cast("long"), text_of().alias("text")).mapInPandas(sketch, schema)


def spread_join(rows: DataFrame, side: DataFrame, key: str, n: str) -> DataFrame:
    """rows.join(side, key), where side has a row for each key and in column n how many rows have it. The rows of a key that has
    many are dealt to several tasks, each with a copy of the key's row of side."""
    total = side.agg(F.sum(n)).first()[0] or 0
    limit = max(HEAVY, total // MOST_HEAVY)
    heavy = F.broadcast(side.filter(F.col(n) > limit).select(key, F.ceil(F.col(n) / limit).cast("int").alias("_parts")))  # at most MOST_HEAVY rows
    others = [c for c in rows.columns if c != key]
    part = F.coalesce(F.pmod(F.xxhash64(*others), F.col("_parts")).cast("int"), F.lit(0))
    dealt = rows.join(heavy, key, "left").withColumn("_part", part).drop("_parts")
    copies = side.withColumn("_part", F.explode(F.sequence(F.lit(0), F.greatest(F.ceil(F.col(n) / limit).cast("int"), F.lit(1)) - 1)))
    return dealt.join(copies.drop(n), [key, "_part"]).drop("_part")


def components(edges: DataFrame) -> DataFrame:
    """(node, component) of every node of the undirected edges (a, b); the component is named by its least node."""
    edges = staged(edges.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).filter("u <> v").distinct(), "star")
    before = None
    while True:
        both = edges.union(edges.select("v", "u").toDF("u", "v"))
        mins = staged(both.groupBy("u").agg(F.least(F.min("v"), F.first("u")).alias("m"), F.count(F.lit(1)).alias("n")), "star-mins")
        large = staged(spread_join(both, mins, "u", "n").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct(), "star-large")
        mins = staged(large.groupBy("u").agg(F.min("v").alias("m"), F.count(F.lit(1)).alias("n")), "star-mins")
        linked = spread_join(large, mins, "u", "n").filter("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v"))
        edges = staged(linked.union(mins.select("u", F.col("m").alias("v"))).distinct(), "star")
        now = edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        if now == before:
            break
        before = now
    nodes = edges.select(F.col("u").alias("node"), F.col("v").alias("component"))
    return nodes.union(edges.select("v", "v").distinct()).distinct()


def buckets(reps: DataFrame) -> DataFrame:
    """(rep, key, least) of the classes in each bucket that holds more than one, staged."""
    rows = reps.select("rep", F.explode("bands").alias("key"))
    held = rows.groupBy("key").agg(F.min("rep").alias("least"), F.max("rep").alias("most"), F.count(F.lit(1)).alias("n"))
    held = staged(held.filter("least <> most").drop("most"), "buckets")
    return staged(spread_join(rows, held, "key", "n"), "bucket-members")


def clusters(members: DataFrame) -> DataFrame:
    """(node, component) of the classes that share a bucket with another, by ties to the least member of each bucket."""
    return components(members.filter("rep <> least").select(F.col("rep").alias("a"), F.col("least").alias("b")).distinct())


NAMES = ["cluster", "band", "part"]


def dealt(reps: DataFrame, members: DataFrame, cfg: MinHashConfig, tile: int) -> DataFrame:
    """(rep, s1, s2, sig, cluster, band, part): the classes that share a bucket, dealt to tiles; band tells the sizes' order."""
    step = float(np.log(100 / cfg.percent) + 1e-9)
    held = reps.join(clusters(members), reps.rep == F.col("node")).select(
        "rep", "s1", "s2", "sig", F.col("component").alias("cluster"), "n_shingles",
        F.floor(F.log(F.col("n_shingles").cast("double")) / step).alias("band"),
    )
    held = staged(held, "clustered")
    sizes = held.groupBy("cluster", "band").agg(
        F.ceil(F.greatest(F.count(F.lit(1)) / tile, F.sum("n_shingles") / TILE_SHINGLES)).alias("parts")
    )
    held = held.join(small(staged(sizes, "tile-counts")), ["cluster", "band"]).withColumn("part", F.pmod(F.xxhash64("rep", "s1"), F.col("parts")))
    return staged(held.drop("parts", "n_shingles"), "tiled")


def meetings(held: DataFrame, members: DataFrame) -> DataFrame:
    """(cluster, band, part, o_band, o_part) of the tiles to compare: those with members of one bucket, of like sizes."""
    seats = members.select("rep", "key").join(held.select("rep", *NAMES), "rep").select("key", *NAMES).distinct()
    other = seats.select("key", "cluster", F.col("band").alias("o_band"), F.col("part").alias("o_part"))
    near = (F.col("band") == F.col("o_band")) & (F.col("part") <= F.col("o_part")) | (F.col("band") + 1 == F.col("o_band"))
    return seats.join(other, ["key", "cluster"]).filter(near).select(*NAMES, "o_band", "o_part").distinct()


def tiles(docs: DataFrame, held: DataFrame, cfg: MinHashConfig) -> DataFrame:
    """(cluster, band, part, ids, sizes, sigs, sets): the classes of a tile, packed, with their whole sets.

    Sets are made from the texts anew. Where rows that share an id have unlike texts, a class takes the one it stands for.
    """
    texts = docs.select(F.col("doc_id").cast("long").alias("rep"), text_of().alias("text")).join(small(held.select("rep")), "rep", "left_semi")
    rows = held.join(texts, "rep").repartition(*NAMES).sortWithinPartitions(*NAMES, "rep")

    def pack(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shingler, key, ids, sigs, sets, seen = Shingler(cfg.words), None, [], [], [], set()

        def packed() -> pd.DataFrame:
            return pd.DataFrame([{
                **dict(zip(NAMES, key, strict=True)), "ids": np.array(ids, np.int64).tobytes(), "sigs": b"".join(sigs),
                "sizes": np.array([len(x) for x in sets], np.int64).tobytes(), "sets": b"".join(x.tobytes() for x in sets),
            }])

        for pdf in batches:
            for c, b, p, i, s1, s2, sig, text in zip(*(pdf[x] for x in (*NAMES, "rep", "s1", "s2", "sig", "text")), strict=True):
                if key is not None and key != (c, b, p):
                    yield packed()
                    ids, sigs, sets, seen = [], [], [], set()
                key = c, b, p
                made = shingler.shingles(text)
                if (i, s1, s2) not in seen and set_hash(made) == (s1, s2):
                    seen.add((i, s1, s2))
                    ids.append(i), sigs.append(sig), sets.append(made)
        if key is not None:
            yield packed()

    schema = "cluster long, band long, part long, ids binary, sizes binary, sigs binary, sets binary"
    return rows.select(*NAMES, "rep", "s1", "s2", "sig", "text").mapInPandas(pack, schema)


class Tile:
    """A packed tile, opened."""

    def __init__(self, ids: bytes, sizes: bytes, sigs: bytes, sets: bytes) -> None:
        self.ids, self.sizes = np.frombuffer(ids, np.int64), np.frombuffer(sizes, np.int64)
        self.sigs = np.frombuffer(sigs, np.uint8).reshape(len(self.ids), -1)
        self.sets = np.split(np.frombuffer(sets, np.uint64), np.cumsum(self.sizes)[:-1])


def common(x: Tile, y: Tile, like: np.ndarray) -> np.ndarray:
    """Sizes of the intersections of the pairs at like (pairs of places in x and y)."""
    if len(like) <= 24:
        return np.array([len(np.intersect1d(x.sets[i], y.sets[j], assume_unique=True)) for i, j in like], np.int64)
    a, b = np.unique(like[:, 0]), np.unique(like[:, 1])
    left, right = [x.sets[i] for i in a], [y.sets[j] for j in b]
    _, inverse = np.unique(np.concatenate(left + right), return_inverse=True)
    cut = sum(map(len, left))
    total = np.zeros((len(a), len(b)))
    rows = [np.repeat(np.arange(len(s)), [len(v) for v in s]) for s in (left, right)]
    for at in range(0, int(inverse.max(initial=-1)) + 1, 8192):  # products of slices of the incidence matrices
        parts = []
        for codes, row, n in ((inverse[:cut], rows[0], len(a)), (inverse[cut:], rows[1], len(b))):
            inside = (codes >= at) & (codes < at + 8192)
            m = np.zeros((n, 8192), np.float32)
            m[row[inside], codes[inside] - at] = 1
            parts.append(m)
        total += parts[0] @ parts[1].T
    return total[np.searchsorted(a, like[:, 0]), np.searchsorted(b, like[:, 1])].astype(np.int64)


def spanning(x: Tile, y: Tile, same: bool, percent: int) -> list[tuple[int, int]]:
    """Confirmed links between x and y (within x if they are the same), as few as join what the confirmed links join."""
    like = []
    for i in range(len(x.ids)):
        at = i + 1 if same else 0
        j = at + np.flatnonzero((y.sigs[at:] == x.sigs[i]).mean(axis=1) >= SIGNATURE_SHARE)
        like.append(np.column_stack([np.full(len(j), i), j]))
    like = np.concatenate(like) if like else np.empty((0, 2), np.int64)
    if not len(like):
        return []
    n = common(x, y, like)
    good = like[100 * n >= percent * (x.sizes[like[:, 0]] + y.sizes[like[:, 1]] - n)]
    parent: dict[int, int] = {}

    def top(k: int) -> int:
        while (up := parent.setdefault(k, k)) != k:
            parent[k] = k = parent[up]
        return k

    out = []
    for i, j in zip(x.ids[good[:, 0]].tolist(), y.ids[good[:, 1]].tolist(), strict=True):
        a, b = top(i), top(j)
        if a != b:
            parent[a] = b
            out.append((i, j))
    return out


def links(docs: DataFrame, reps: DataFrame, cfg: MinHashConfig, tile: int = TILE) -> DataFrame:
    """Confirmed links (a, b) between classes that join all classes which confirmed links of any kind would join."""
    members = buckets(reps)
    held = dealt(reps, members, cfg, tile)
    packed = staged(tiles(docs, held, cfg), "tiles")
    other = packed.select("cluster", *[F.col(c).alias(f"o_{c}") for c in packed.columns[1:]])
    pairs = staged(meetings(held, members), "meetings")
    met = pairs.join(packed, NAMES).join(other, ["cluster", "o_band", "o_part"]).repartition(*NAMES, "o_band", "o_part")

    def meet(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            out = []
            for t in pdf.itertuples(index=False):
                same = (t.band, t.part) == (t.o_band, t.o_part)
                x = Tile(t.ids, t.sizes, t.sigs, t.sets)
                y = x if same else Tile(t.o_ids, t.o_sizes, t.o_sigs, t.o_sets)
                out += spanning(x, y, same, cfg.percent)
            yield pd.DataFrame(out, columns=["a", "b"], dtype="int64")

    return staged(met.mapInPandas(meet, "a long, b long"), "links")


def near_duplicates(docs: DataFrame, cfg: MinHashConfig = MinHashConfig()) -> DataFrame:
    """(doc_id, n_shingles, component_id, kept) of every row of docs (doc_id, text)."""
    rows = staged(sketches(small_batches(docs), cfg), "sketches")
    reps = rows.filter("n_shingles > 0 and doc_id is not null").groupBy("s1", "s2").agg(
        F.min("doc_id").alias("rep"), F.first("n_shingles").alias("n_shingles"), F.first("bands").alias("bands"), F.first("sig").alias("sig"),
    )
    reps = staged(reps, "classes")
    named = reps.select("s1", "s2", "rep")
    shared = rows.filter("n_shingles > 0 and doc_id is not null").select("doc_id", "s1", "s2").groupBy("doc_id").agg((F.min(F.struct("s1", "s2")) != F.max(F.struct("s1", "s2"))).alias("unlike"))
    shared = staged(rows.join(small(staged(shared.filter("unlike").select("doc_id"), "shared-ids")), "doc_id", "left_semi").select("doc_id", "s1", "s2").distinct(), "shared-rows")
    one = shared.join(named, ["s1", "s2"]).select(F.col("doc_id").alias("a"), F.col("rep").alias("b")).filter("a <> b")  # a row's id and its class are one
    labels = staged(components(links(docs, reps, cfg).unionByName(one)), "labels")
    classes = reps.join(labels, reps.rep == labels.node, "left").select("s1", "s2", F.coalesce("component", "rep").alias("component_id"))
    joined = rows.select("doc_id", "n_shingles", "s1", "s2").join(staged(classes, "class-components"), ["s1", "s2"], "left")
    linked = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    return joined.select("doc_id", "n_shingles", linked.alias("component_id")).withColumn(
        "kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True))
    )


def deduplicated(docs: DataFrame, cfg: MinHashConfig = MinHashConfig()) -> DataFrame:
    """docs without the rows that are near-duplicates of a kept document. Of rows that repeat with one id and text one stays;
    rows without an id all stay."""
    gone = near_duplicates(docs, cfg).filter(~F.col("kept")).select("doc_id").distinct()
    kept = docs.join(small(staged(gone, "duplicates")), "doc_id", "left_anti").select(*[f"`{c}`" for c in docs.columns])
    again = staged(docs.filter("doc_id is not null").groupBy("doc_id").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("doc_id"), "repeated-ids")
    if again.isEmpty():
        return kept
    again = small(again)
    once = kept.join(again, "doc_id", "left_semi").dropDuplicates(["doc_id", "text"]).select(*[f"`{c}`" for c in docs.columns])
    return kept.join(again, "doc_id", "left_anti").select(*[f"`{c}`" for c in docs.columns]).unionByName(once)
