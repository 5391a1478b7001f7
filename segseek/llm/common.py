"""Helpers shared by the training-data operators."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: Texts that one Arrow batch carries to a Python worker, at most; bounds the memory of workers, which keep what they once took.
BATCH_ROWS = 512
#: Rows and bytes that a side may have, at most, to be broadcast; a larger side is joined by shuffle.
BROADCAST_ROWS, BROADCAST_BYTES = 1_000_000, 2**25


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that the cluster shares (spark.checkpoint.dir); a local one only where none is set, as in tests."""
    sc = spark.sparkContext
    found = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not found:
        if not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir is not set")
        found = "file://" + tempfile.mkdtemp(prefix="segseek-")
        sc.setCheckpointDir(found)
        found = sc.getCheckpointDir() or found
    return found.rstrip("/")


def staged(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it back, which cuts the lineage and survives lost executors."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def small(df: DataFrame, rows: int = BROADCAST_ROWS, size: int = BROADCAST_BYTES) -> DataFrame:
    """df with a broadcast hint if it has at most `rows` rows and `size` bytes, else df as it is (its join then shuffles).

    Looks at rows + 1 rows at most, so give it something that is cheap to compute or staged.
    """
    width = F.lit(16)
    for f in df.schema.fields:
        kind = f.dataType.typeName()
        here = F.octet_length(f"`{f.name}`") if kind in ("string", "binary") else 16 * F.size(f"`{f.name}`") if kind in ("array", "map") else F.lit(8)
        width = width + F.coalesce(here, F.lit(0))
    n, held = df.limit(rows + 1).agg(F.count(F.lit(1)), F.coalesce(F.sum(width.cast("long")), F.lit(0))).first()
    return F.broadcast(df) if n <= rows and held <= size else df


def text_of(col: str = "text"):
    """A text column in which null is the empty text."""
    return F.coalesce(F.col(col), F.lit(""))


def small_batches(df: DataFrame) -> DataFrame:
    """df, in a session whose Arrow batches have at most BATCH_ROWS rows (a setting of running sessions, not of their start)."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    if int(df.sparkSession.conf.get(key)) > BATCH_ROWS:
        df.sparkSession.conf.set(key, BATCH_ROWS)
    return df
