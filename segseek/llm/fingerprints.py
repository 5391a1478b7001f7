"""Canonical exact digests of documents, with DataFrame functions only.

A text is brought to a canonical form (Unicode NFKC, full case folding, every run of white space one blank,
trimmed) and hashed to 128 bits by two xxhash64 runs with unlike seeds. Digests that more than one row has are
checked byte by byte: inside each bucket the least and the greatest canonical text are compared after map-side
pre-aggregation, so a bucket that holds a third of all rows sends one row per task. A bucket with unlike texts
(a collision) gives each text a number of its own.

Defined results: a null text counts as the empty text; empty texts share one fingerprint; rows whose texts are equal
have equal fingerprints, whatever their ids; extra columns are ignored or kept as said below; empty tables give empty
results. The Unicode forms come from the ICU classes that Spark ships, called through SQL's reflect().
"""

from __future__ import annotations

import json
import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from segseek.llm.common import small, staged, text_of

#: Hashed before the text for the second half of a digest, which makes its seed another.
SECOND_SEED = "second half"
#: Bytes of text that a bucket of neighbouring ids has, about, and buckets there are at most; a larger corpus has larger ones.
BUCKET_BYTES, MOST_BUCKETS = 2**24, 10_000


def canonical(text: Column) -> Column:
    """NFKC, case folding and white-space folding; never null."""
    icu = "com.ibm.icu"
    composed = F.reflect(F.lit(f"{icu}.text.Normalizer"), F.lit("compose"), text, F.lit(True))
    folded = F.reflect(F.lit(f"{icu}.lang.UCharacter"), F.lit("foldCase"), composed, F.lit(True))
    # texts of printable ASCII and line ends only need no Unicode tables
    folded = F.when(text.rlike(r"^[\x00-\x7f]*+$"), F.lower(text)).otherwise(folded)
    return F.trim(F.regexp_replace(folded, r"[\s\p{Z}]+", " "))


def digest(canon: Column) -> Column:
    """32 hexadecimal digits: xxhash64 of the text under two seeds."""
    half = lambda h: F.lpad(F.lower(F.hex(h)), 16, "0")
    return F.concat(half(F.xxhash64(canon)), half(F.xxhash64(F.lit(SECOND_SEED), canon)))


def collisions(rows: DataFrame, hashed: Callable[[Column], Column] = digest, text_col: str = "text") -> DataFrame:
    """(digest, canon, ordinal) of every text whose digest another, unlike text has as well; almost always empty."""
    rows = rows.select(canonical(text_of(text_col)).alias("canon")).withColumn("digest", hashed(F.col("canon")))
    again = rows.groupBy("digest").agg(F.count(F.lit(1)).alias("n")).filter("n > 1").select("digest")
    suspects = rows.join(small(staged(again, "equal-digests")), "digest")
    unlike = (
        suspects.groupBy("digest").agg(F.min("canon").alias("least"), F.max("canon").alias("greatest"))
        .filter("least <> greatest").select("digest")
    )
    unlike = staged(unlike, "unlike-digests")
    texts = rows.join(small(unlike), "digest").distinct()
    w = Window.partitionBy("digest").orderBy("canon")
    return staged(texts.withColumn("ordinal", F.row_number().over(w) - 1), "collisions")


def numbered(rows: DataFrame, collided: DataFrame, digest_col: str, canon_col: str, out: str) -> DataFrame:
    """Add `out`: the digest, and after a collision also the number of the text in its bucket."""
    c = small(collided.select(F.col("digest").alias("_d"), F.col("canon").alias("_c"), "ordinal"))
    joined = rows.join(c, (F.col(digest_col) == F.col("_d")) & (F.col(canon_col) == F.col("_c")), "left")
    suffix = F.when(F.col("ordinal") > 0, F.concat(F.lit("-"), F.col("ordinal").cast("string"))).otherwise("")
    return joined.withColumn(out, F.concat(F.col(digest_col), suffix)).drop("_d", "_c", "ordinal")


def fingerprints(docs: DataFrame, hashed: Callable[[Column], Column] = digest) -> DataFrame:
    """docs (with a column text) plus a column fingerprint; a column of that name is replaced."""
    collided = collisions(docs, hashed)
    rows = docs.drop("fingerprint").withColumn("_canon", canonical(text_of()))
    rows = rows.withColumn("_digest", hashed(F.col("_canon")))
    if collided.isEmpty():
        return rows.withColumnRenamed("_digest", "fingerprint").drop("_canon")
    return numbered(rows, collided, "_digest", "_canon", "fingerprint").drop("_digest", "_canon")


def exact_groups(docs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(fingerprint, n_rows, first_id) of every group of rows with one canonical text."""
    return fingerprints(docs.select(id_col, "text")).groupBy("fingerprint").agg(
        F.count(F.lit(1)).alias("n_rows"), F.min(id_col).alias("first_id")
    )


def place(row: Column, bounds: list[tuple[int, int]]) -> Column:
    """How many of the ascending bounds (id, hash) are at most row, a struct of both: counted among groups of them, then in one."""
    m = max(1, math.isqrt(len(bounds)))
    groups = [[{"d": d, "h": h} for d, h in bounds[i : i + m]] for i in range(0, len(bounds), m)]
    held = F.from_json(F.lit(json.dumps(groups)), "array<array<struct<d:bigint,h:bigint>>>")  # folded to a constant
    heads = F.from_json(F.lit(json.dumps([g[0] for g in groups])), "array<struct<d:bigint,h:bigint>>")
    n = F.size(F.filter(heads, lambda b: b <= row))
    return F.when(n == 0, 0).otherwise((n - 1) * m + F.size(F.filter(F.element_at(held, F.greatest(n, F.lit(1))), lambda b: b <= row)))


def with_next(docs: DataFrame, bucket_bytes: int = BUCKET_BYTES) -> DataFrame:
    """(doc_id, text, next_text): the text of the row that follows by ascending doc_id; after the last comes the first.

    Ids alone are dealt to ranges of like numbers of rows; the ranges' first rows, at most MOST_BUCKETS, are the bounds by
    which the texts then go to buckets, in one shuffle. Each bucket looks up the head of the next one, so no task sees more
    than a bucket at a time, however the ids lie. Null ids come first; rows that share an id are ordered by a hash of
    their texts, then the texts, and may go to several buckets.
    """
    rows = docs.select("doc_id", text_of().alias("text"))
    row = F.struct(F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))).alias("d"), F.xxhash64("text").alias("h"))
    size = rows.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = max(1, min(MOST_BUCKETS, -(-size // bucket_bytes)))
    ranges = rows.select(row.alias("row")).repartitionByRange(n, "row")
    firsts = ranges.groupBy(F.spark_partition_id().alias("p")).agg(F.min("row").alias("row")).collect() if n > 1 else []
    bounds = sorted((r["row"]["d"], r["row"]["h"]) for r in firsts)
    w = Window.partitionBy("bucket").orderBy("row", "text")
    rows = rows.withColumn("row", row).withColumn("bucket", place(F.col("row"), bounds) if bounds else F.lit(0))
    led = rows.select("bucket", "doc_id", "text", F.lead("text").over(w).alias("following"))
    heads = rows.groupBy("bucket").agg(F.min(F.struct("row", "text")).alias("head"))
    heads = staged(heads.select("bucket", F.col("head.text").alias("head_text")), "bucket-heads")
    order = Window.orderBy("bucket")  # one narrow row for each bucket
    whole = order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    after = F.coalesce(F.lead("bucket").over(order), F.min("bucket").over(whole))
    follower = heads.select("bucket", after.alias("after"))
    heads = follower.join(heads.withColumnRenamed("bucket", "after"), "after").select("bucket", "head_text")
    joined = led.join(heads.hint("merge"), "bucket")
    return joined.select("doc_id", "text", F.coalesce("following", "head_text").alias("next_text"))


def edited_fingerprints(docs: DataFrame) -> DataFrame:
    """Fingerprints of each text and of its edited text, and how alike they are (an exact digest knows 0 and 1).

    Equal digests count as alike only if their canonical bytes, which are at hand in the row, are equal too; an edited text
    that collides with its own document's gets a fingerprint that tells them apart.
    """
    collided = collisions(docs)
    n = F.char_length("text")
    half = F.floor(n / 2).cast("int")
    rows = with_next(docs).withColumn(
        "edited", F.concat(F.substring("text", F.lit(1), n - half), F.substring("next_text", F.lit(1), half))
    )
    rows = rows.select(
        "doc_id", n.cast("long").alias("n_chars"), F.sha2("edited", 256).alias("edited_sha256"),
        canonical(F.col("text")).alias("canon"), canonical(F.col("edited")).alias("edited_canon"),
        canonical(F.col("next_text")).alias("next_canon"),
    )
    rows = rows.withColumns({"d": digest(F.col("canon")), "e": digest(F.col("edited_canon")), "x": digest(F.col("next_canon"))})
    if collided.isEmpty():
        rows = rows.withColumnsRenamed({"d": "fingerprint", "e": "edited_fingerprint", "x": "next_fingerprint"})
    else:
        for one, canon, out in (("d", "canon", "fingerprint"), ("e", "edited_canon", "edited_fingerprint"), ("x", "next_canon", "next_fingerprint")):
            rows = numbered(rows, collided, one, canon, out)
    same = lambda other, canon: (F.col("fingerprint") == F.col(other)) & (F.col("canon") == F.col(canon))
    clash = (F.col("fingerprint") == F.col("edited_fingerprint")) & (F.col("canon") != F.col("edited_canon"))
    return rows.select(
        "doc_id", "n_chars", "edited_sha256", "fingerprint", F.when(clash, F.concat("edited_fingerprint", F.lit("-edited"))).otherwise(F.col("edited_fingerprint")).alias("edited_fingerprint"),
        same("edited_fingerprint", "edited_canon").cast("double").alias("near_edited"), same("next_fingerprint", "next_canon").cast("double").alias("near_next"),
    )
