"""Relational operators around the methods, each a thin function with a SQL twin on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from segseek.sources.readers import table


def asof(actions: DataFrame, versions: DataFrame, key: str, time: str, since: str) -> DataFrame:
    """Each action with the latest version at its time: one sort of both sides by key and time."""
    a = actions.withColumn("_t", F.col(time)).withColumn("_side", F.lit(1))
    v = versions.select(F.col(key), F.col(since).alias("_t"), F.struct(*[F.col(c) for c in versions.columns]).alias("_v")).withColumn("_side", F.lit(0))
    both = a.unionByName(v, allowMissingColumns=True)
    w = Window.partitionBy(key).orderBy("_t", "_side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("version", F.last("_v", ignorenulls=True).over(w)).filter("_side = 1").drop("_t", "_side", "_v")


def q_asof_kb(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    versions = e.filter("event_type = 'purchase'").select("user_id", F.col("ts").alias("since"), F.col("event_id").alias("version_id"))
    made = asof(e.filter("event_type = 'click'"), versions.groupBy("user_id", "since").agg(F.max("version_id").alias("version_id")), "user_id", "ts", "since")
    return made.select("event_id", F.col("version.version_id").alias("version_id"))


def q_join_kinds(spark, sf_dir):
    o, c = table(spark, sf_dir, "orders"), table(spark, sf_dir, "customer")
    late = o.filter("o_orderstatus = 'F'").select(F.col("o_custkey").alias("c_custkey"))
    semi = c.join(late, "c_custkey", "left_semi").agg(F.count(F.lit(1)).alias("n")).select(F.lit("semi").alias("kind"), "n")
    anti = c.join(late, "c_custkey", "left_anti").agg(F.count(F.lit(1)).alias("n")).select(F.lit("anti").alias("kind"), "n")
    outer = c.join(late.hint("merge"), "c_custkey", "left").agg(F.count(F.lit(1)).alias("n")).select(F.lit("outer").alias("kind"), "n")
    inner = c.join(late.hint("shuffle_hash"), "c_custkey").agg(F.count(F.lit(1)).alias("n")).select(F.lit("inner").alias("kind"), "n")
    return semi.unionByName(anti).unionByName(outer).unionByName(inner)


def q_rollup(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem")
    return li.rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


def q_cube(spark, sf_dir):
    return table(spark, sf_dir, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


def q_pivot(spark, sf_dir):
    made = table(spark, sf_dir, "orders").groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1)))
    return made.select("o_orderpriority", *[F.coalesce(c, F.lit(0)).alias(c.lower()) for c in "FOP"])


def q_set_operations(spark, sf_dir):
    o = table(spark, sf_dir, "orders")
    a, b = o.filter("o_orderstatus = 'F'").select("o_custkey"), o.filter("o_orderpriority = '1-URGENT'").select("o_custkey")
    out = None
    for name, df in (("intersect", a.intersect(b)), ("except", a.subtract(b)), ("union", a.union(b).distinct()), ("intersect_all", a.intersectAll(b)), ("except_all", a.exceptAll(b))):
        part = df.agg(F.count(F.lit(1)).alias("n")).select(F.lit(name).alias("kind"), "n")
        out = part if out is None else out.unionByName(part)
    return out


def q_windows(spark, sf_dir):
    o = table(spark, sf_dir, "orders")
    w = Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return o.select(
        "o_orderkey", F.dense_rank().over(w).alias("dr"), F.ntile(4).over(w).alias("quarter"), F.lag("o_orderkey").over(w).alias("before"), F.lead("o_orderkey").over(w).alias("after"),
        F.round(F.sum("o_totalprice").over(w.rowsBetween(Window.unboundedPreceding, 0)), 2).alias("running"),
    )


def q_topk_per_group(spark, sf_dir):
    o = table(spark, sf_dir, "orders")
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return o.withColumn("r", F.row_number().over(w)).filter("r <= 3").select("o_custkey", "o_orderkey", "r")


def q_json(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"), F.from_json("props", "k bigint").k.alias("k2"))


def q_range_join(spark, sf_dir):
    """Shipments inside 30 days after the order, by an equi-join and a range condition."""
    o = table(spark, sf_dir, "orders").select("o_orderkey", F.to_date("o_orderdate").alias("d"))
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", F.to_date("l_shipdate").alias("s"))
    made = o.join(li, (F.col("o_orderkey") == F.col("l_orderkey")) & F.col("s").between(F.col("d"), F.date_add("d", 30)))
    return made.groupBy("o_orderkey").agg(F.count(F.lit(1)).alias("n"))


QUERIES = {
    "q_asof_kb": (q_asof_kb, "SELECT a.event_id, v.version_id FROM (SELECT * FROM events WHERE event_type = 'click') a ASOF LEFT JOIN (SELECT user_id, ts AS since, max(event_id) AS version_id FROM events WHERE event_type = 'purchase' GROUP BY ALL) v ON v.user_id = a.user_id AND v.since <= a.ts"),
    "q_join_kinds": (q_join_kinds, "WITH l AS (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F') SELECT 'semi' AS kind, count(*) AS n FROM customer WHERE c_custkey IN (SELECT o_custkey FROM l) UNION ALL SELECT 'anti', count(*) FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM l) UNION ALL SELECT 'outer', count(*) FROM customer LEFT JOIN l ON c_custkey = o_custkey UNION ALL SELECT 'inner', count(*) FROM customer JOIN l ON c_custkey = o_custkey"),
    "q_rollup": (q_rollup, "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)"),
    "q_cube": (q_cube, "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)"),
    "q_pivot": (q_pivot, "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS f, count(*) FILTER (o_orderstatus = 'O') AS o, count(*) FILTER (o_orderstatus = 'P') AS p FROM orders GROUP BY 1"),
    "q_set_operations": (q_set_operations, "WITH a AS (SELECT o_custkey FROM orders WHERE o_orderstatus = 'F'), b AS (SELECT o_custkey FROM orders WHERE o_orderpriority = '1-URGENT') SELECT 'intersect' AS kind, count(*) AS n FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'except', count(*) FROM (SELECT * FROM a EXCEPT SELECT * FROM b) UNION ALL SELECT 'union', count(*) FROM (SELECT * FROM a UNION SELECT * FROM b) UNION ALL SELECT 'intersect_all', count(*) FROM (SELECT * FROM a INTERSECT ALL SELECT * FROM b) UNION ALL SELECT 'except_all', count(*) FROM (SELECT * FROM a EXCEPT ALL SELECT * FROM b)"),
    "q_windows": (q_windows, "SELECT o_orderkey, CAST(dense_rank() OVER w AS INT) AS dr, CAST(ntile(4) OVER w AS INT) AS quarter, lag(o_orderkey) OVER w AS before, lead(o_orderkey) OVER w AS after, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS running FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderkey)"),
    "q_topk_per_group": (q_topk_per_group, "SELECT o_custkey, o_orderkey, CAST(r AS INT) AS r FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3"),
    "q_json": (q_json, "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k2 FROM events"),
    "q_range_join": (q_range_join, "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON o_orderkey = l_orderkey AND CAST(l_shipdate AS DATE) BETWEEN CAST(o_orderdate AS DATE) AND CAST(o_orderdate AS DATE) + 30 GROUP BY 1"),
}
