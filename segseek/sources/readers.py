"""Sources: the given tables, and the page, path and action views on them."""

from __future__ import annotations

import hashlib
import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.types import StructType


def ready(spark: SparkSession) -> SparkSession:
    """The session with a checkpoint folder: that of spark.checkpoint.dir, and one of our own only on a local master where none is set, as in tests."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        folder = sc.getConf().get("spark.checkpoint.dir")
        if not folder and not sc.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="segseek-"))
    return spark


RUN = uuid.uuid4().hex
SCHEMAS: dict[str, StructType] = {}


def stored(df: DataFrame | Callable[[], DataFrame], name: str | None = None, spark: SparkSession | None = None) -> DataFrame:
    """The rows as Parquet in the shared folder, read back: lineage ends and sizes are known. With a name (and then a function
    that makes the rows, and a session), what this process stored under it before is read again and nothing is made."""
    spark = ready(spark or df.sparkSession)
    sc = spark.sparkContext
    key = hashlib.md5(f"{sc.applicationId}:{name}".encode()).hexdigest() if name else uuid.uuid4().hex
    path = f"{sc.getCheckpointDir()}/segseek-{RUN}/{key}"
    if name and path in SCHEMAS:
        return spark.read.schema(SCHEMAS[path]).parquet(path)
    df = df() if callable(df) else df
    df.write.mode("overwrite").parquet(path)
    if name:
        SCHEMAS[path] = df.schema
    return spark.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return ready(spark).read.parquet(f"{sf_dir}/{name}.parquet")


def raw(spark: SparkSession, path: str, kind: str, schema: str | None = None, **options: str) -> DataFrame:
    """A raw crawl: parquet, json, csv, text, orc, xml or binaryFile."""
    reader = spark.read.format(kind).options(**options)
    return (reader.schema(schema) if schema else reader).load(path)


def conversation_components(spark: SparkSession, sf_dir: str) -> DataFrame:
    """F-conv: a conversation is a path, a turn a page, a line a component."""
    turns = table(spark, sf_dir, "conversations").filter("text is not null")
    turns = turns.withColumn("i", F.dense_rank().over(Window.partitionBy("conv_id").orderBy("turn")))
    turns = turns.withColumn("d", F.max("i").over(Window.partitionBy("conv_id")))
    lines = turns.withColumn("lines", F.split("text", "\n"))
    return lines.select(
        F.col("conv_id").alias("site"), "i", "d", F.size("lines").alias("n_i"), F.posexplode("lines").alias("p", "description")
    ).select("site", "i", (F.col("p") + 1).alias("j"), "n_i", "d", "description")


CONVERSATION_SQL = """
turns AS (SELECT conv_id AS site, text, dense_rank() OVER (PARTITION BY conv_id ORDER BY turn) AS i FROM conversations WHERE text IS NOT NULL),
parts AS (SELECT site, i, max(i) OVER (PARTITION BY site) AS d, string_split(text, chr(10)) AS lines FROM turns),
path AS (SELECT site, i, d, len(lines) AS n_i, unnest(lines) AS description, generate_subscripts(lines, 1) AS j FROM parts),
weighted AS (SELECT *, (i - 1.0) / d + j * 1.0 / (d * n_i) AS w FROM path)"""


def actions(events: DataFrame) -> DataFrame:
    """F-event: user actions (session key, time, action, element)."""
    action = F.create_map(*[F.lit(x) for x in ("signup", "enter", "view", "page", "click", "follow", "purchase", "mark", "error", "reject")])
    return events.select(
        "event_id", "user_id", F.col("ts").cast("timestamp").alias("ts"), action[F.col("event_type")].alias("action"),
        F.get_json_object("props", "$.k").cast("long").alias("element"),
    )


def host_pages(spark: SparkSession, sf_dir: str) -> DataFrame:
    """F-host: pages by host, ranked by id; rank 0 is the root."""
    pages = table(spark, sf_dir, "pages").filter("url is not null")
    host = F.lower(F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1))
    named = pages.select(host.alias("site"), "page_id", "url", "html")
    return named.withColumn("r", F.row_number().over(Window.partitionBy("site").orderBy("page_id")) - 1)


def host_edges(pages: DataFrame) -> DataFrame:
    """The overlay link graph of F-host: (site, src_page, link_id, dst_page); dst_page is null where a link dangles."""
    r = F.col("r")
    n_links = F.size(F.regexp_extract_all("html", F.lit("<a href"), 0))
    target = (
        F.when(F.col("k") <= 3, 3 * r + F.col("k")).when(F.col("k") == 4, F.greatest(r - 1, F.lit(0)))
        .when(F.col("k") == 5, F.floor((r - 1) / 3)).otherwise(-1)
    )
    links = pages.select("site", F.col("page_id").alias("src_page"), "r", F.explode(F.sequence(F.lit(1), F.greatest(n_links, F.lit(1)))).alias("k"))
    links = links.withColumn("to", target)
    at = pages.select("site", F.col("r").alias("to"), F.col("page_id").alias("dst_page"))
    return links.join(at, ["site", "to"], "left").select("site", "src_page", F.col("k").alias("link_id"), "dst_page")


HOST_SQL = """
hp AS (SELECT lower(regexp_extract(url, '^[a-z]+://([^/?#]+)', 1)) AS site, page_id, url, html FROM pages WHERE url IS NOT NULL),
ranked AS (SELECT *, row_number() OVER (PARTITION BY site ORDER BY page_id) - 1 AS r FROM hp),
hl AS (SELECT site, page_id AS src_page, r, unnest(generate_series(1, greatest(len(regexp_extract_all(html, '<a href')), 1))) AS k FROM ranked),
ht AS (SELECT *, CASE WHEN k <= 3 THEN 3 * r + k WHEN k = 4 THEN greatest(r - 1, 0) WHEN k = 5 THEN CAST(floor((r - 1) / 3.0) AS BIGINT) ELSE -1 END AS t FROM hl),
edges AS (SELECT a.site, src_page, CAST(k AS INTEGER) AS link_id, b.page_id AS dst_page FROM ht a LEFT JOIN ranked b ON b.site = a.site AND b.r = a.t),
roots AS (SELECT site, page_id FROM ranked WHERE r = 0),
reach(site, page_id, level) AS (
  SELECT site, page_id, 1 FROM roots UNION
  SELECT e.site, e.dst_page, level + 1 FROM reach r JOIN edges e ON e.site = r.site AND e.src_page = r.page_id WHERE e.dst_page IS NOT NULL AND level < 12),
levels AS (SELECT site, page_id, CAST(min(level) AS INTEGER) AS level FROM reach GROUP BY site, page_id)"""
