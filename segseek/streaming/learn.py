"""The background learner on a stream of user actions."""

from __future__ import annotations

from collections.abc import Iterator
from typing import Any

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from segseek.operators import navkb
from segseek.plans import kb
from segseek.sources import readers


def action_stream(spark: SparkSession, folder: str, delay: str = "10 minutes", files_per_trigger: int = 1) -> DataFrame:
    """Actions from a folder of event files, watermarked, with re-delivered events removed."""
    schema = spark.read.parquet(folder).schema
    events = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    return readers.actions(events).withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def sessions(actions: DataFrame, gap: str = "30 minutes") -> DataFrame:
    made = actions.groupBy("user_id", F.session_window("ts", gap).alias("s")).agg(F.count(F.lit(1)).alias("n"))
    return made.select("user_id", F.col("s.start").alias("start"), F.col("s.end").alias("end"), "n")


def profiles(actions: DataFrame, size: str, slide: str | None = None) -> DataFrame:
    """Actions of each kind in tumbling or sliding windows."""
    made = actions.groupBy(F.window("ts", size, slide or size).alias("w"), "action").agg(F.count(F.lit(1)).alias("n"))
    return made.select(F.col("w.start").alias("start"), "action", "n")


class PathMachine(StatefulProcessor):
    """Holds a user's follows; a mark emits the path, a reject drops it, a timer clears abandoned ones."""

    TIMEOUT_MS = 24 * 3600 * 1000

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.follows = handle.getListState("follows", "ts long, event_id long, element long")

    def handleInputRows(self, key: Any, rows: Iterator[pd.DataFrame], timerValues: Any) -> Iterator[pd.DataFrame]:
        held = list(self.follows.get()) if self.follows.exists() else []
        out = []
        new = pd.concat(list(rows)).sort_values(["ts", "event_id"])
        for r in new.itertuples(index=False):
            if r.action == "follow":
                held.append((int(r.ts.value), int(r.event_id), None if pd.isna(r.element) else int(r.element)))
            elif r.action in ("mark", "reject"):
                if r.action == "mark":
                    steps = [h[2] for h in held] + [None if pd.isna(r.element) else int(r.element)]
                    out += [(key[0], int(r.event_id), i, e) for i, e in enumerate(steps, 1)]
                held = []
        self.follows.put(held) if held else self.follows.clear()
        for t in self.handle.listTimers():
            self.handle.deleteTimer(t)
        self.handle.registerTimer(timerValues.getCurrentWatermarkInMs() + self.TIMEOUT_MS)
        yield pd.DataFrame(out, columns=["user_id", "mark_id", "i", "element"])

    def handleExpiredTimer(self, key: Any, timerValues: Any, expiredTimerInfo: Any) -> Iterator[pd.DataFrame]:
        self.follows.clear()
        yield pd.DataFrame([], columns=["user_id", "mark_id", "i", "element"])

    def close(self) -> None:
        pass


def paths(actions: DataFrame) -> DataFrame:
    """(user_id, mark_id, i, element) of every marked path. The session must use the RocksDB state store."""
    return actions.groupBy("user_id").transformWithStateInPandas(
        statefulProcessor=PathMachine(), outputStructType="user_id long, mark_id long, i int, element long", outputMode="Append", timeMode="EventTime"
    )


def learn(path_rows: DataFrame, descriptions: DataFrame, folder: str, checkpoint: str):
    """A query that adds what each batch of marked paths teaches to a versioned base; a batch that runs twice rewrites its
    version. A path is marked at once, so it lies in one batch whole."""

    def merge(batch: DataFrame, batch_id: int) -> None:
        navkb.accumulate(navkb.path_terms(batch, descriptions)).write.mode("overwrite").parquet(f"{folder}/batch={batch_id}")

    return path_rows.writeStream.foreachBatch(merge).option("checkpointLocation", checkpoint)


def learnt(spark: SparkSession, folder: str) -> DataFrame:
    """The navigation knowledge (term, weight, n_obs) in force: the sum of all versions."""
    versions = spark.read.parquet(folder)
    return kb.merge(versions.drop("batch").limit(0), versions.drop("batch"), ["term"])


def score(hits: DataFrame, kb: DataFrame, key: str = "element") -> DataFrame:
    """Stream-static scoring of arriving hits with the base in force."""
    return hits.join(kb, key, "left").withColumn("n", F.coalesce("n", F.lit(0)))


def feedback(results: DataFrame, confirms: DataFrame, bound: str = "1 hour") -> DataFrame:
    """Results with the confirmations that follow them within a bound; both sides watermarked (user_id, ts)."""
    r, c = results.alias("r"), confirms.alias("c")
    on = F.expr(f"r.user_id = c.user_id AND c.ts >= r.ts AND c.ts <= r.ts + INTERVAL {bound}")
    return r.join(c, on).select("r.user_id", F.col("r.ts").alias("shown"), F.col("c.ts").alias("confirmed"))


def drained(df: DataFrame, name: str, checkpoint: str, mode: str = "append") -> DataFrame:
    """Run a stream over all there is, into a memory table."""
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)
