"""The stand-in for a search engine: index, ranked retrieval, cleaning of hits, entrances of sites."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from segseek.functions import lexer
from segseek.operators import sitegraph


def analysed(spark: SparkSession, queries: dict[int, str], stem: str = "suffix") -> DataFrame:
    """(query_id, term) of keyword queries."""
    rows = spark.createDataFrame(list(queries.items()), "query_id int, text string")
    return rows.select("query_id", F.explode(F.array_distinct(lexer.nav_terms(F.col("text"), stem))).alias("term"))


def index(docs: DataFrame, key: str = "doc_id", text: str = "text", stem: str = "suffix") -> DataFrame:
    """(term, doc, tf, length): postings."""
    terms = lexer.nav_terms(F.coalesce(F.col(text), F.lit("")), stem)
    rows = docs.select(F.col(key).alias("doc"), terms.alias("terms")).withColumn("length", F.size("terms"))
    return rows.select("doc", "length", F.explode("terms").alias("term")).groupBy("term", "doc", "length").agg(F.count(F.lit(1)).alias("tf"))


def collected(rows: DataFrame, key: str, text: str = "description", stem: str = "none") -> DataFrame:
    """(term, doc, tf, length): postings of documents that several rows make up, such as the elements of a site. A row without
    terms adds none."""
    found = rows.select(F.col(key).alias("doc"), F.explode(lexer.nav_terms(F.coalesce(F.col(text), F.lit("")), stem)).alias("term"))
    tf = found.groupBy("term", "doc").agg(F.count(F.lit(1)).alias("tf"))
    return tf.join(tf.groupBy("doc").agg(F.sum("tf").alias("length")), "doc")


def sizes(postings: DataFrame) -> tuple[int, float]:
    """Documents and their mean length."""
    row = postings.select("doc", "length").distinct().agg(F.count(F.lit(1)).alias("n"), F.avg("length").alias("mean")).first()
    return row["n"], row["mean"] or 1.0


def search(postings: DataFrame, queries: DataFrame, n_docs: int, mean_length: float, k: int = 100, model: str = "bm25", mode: str = "or") -> DataFrame:
    """(query_id, rank, doc, score): the k best of each query. mode 'and' asks for all terms."""
    df = postings.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
    wanted = queries.join(df, "term")
    rows = postings.join(wanted, "term")
    if model == "bm25":
        idf = F.log(1 + (n_docs - F.col("df") + 0.5) / (F.col("df") + 0.5))
        score = idf * F.col("tf") * 2.2 / (F.col("tf") + 1.2 * (0.25 + 0.75 * F.col("length") / mean_length))
    else:
        score = (1 + F.log("tf")) * F.log(n_docs / F.col("df"))
    summed = rows.groupBy("query_id", "doc").agg(F.round(F.sum(score), 6).alias("score"), F.count(F.lit(1)).alias("terms"))
    if mode == "and":
        summed = summed.join(queries.groupBy("query_id").agg(F.count(F.lit(1)).alias("terms")), ["query_id", "terms"])
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "doc")
    return summed.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k).select("query_id", "rank", "doc", "score")


def phrase(docs: DataFrame, text: str, key: str = "doc_id") -> DataFrame:
    """Documents that hold a text word for word, ignoring case."""
    return docs.filter(F.contains(F.lower("text"), F.lit(text.lower()))).select(F.col(key).alias("doc"))


def clean(hits: DataFrame, docs: DataFrame, lang: str = "en") -> DataFrame:
    """hits (query_id, rank, doc) without inaccessible, foreign, empty and duplicate ones; of equal texts the best rank stays."""
    rows = hits.join(docs.select(F.col("doc_id").alias("doc"), "lang", F.md5("text").alias("h"), F.length("text").alias("n")), "doc")
    rows = rows.filter((F.col("lang") == lang) & (F.col("n") > 0))
    w = Window.partitionBy("query_id", "h").orderBy("rank")
    return rows.withColumn("_r", F.row_number().over(w)).filter("_r = 1").select("query_id", "rank", "doc")


def clean_pages(hits: DataFrame, pages: DataFrame) -> DataFrame:
    """hits (query_id, rank, page_id) without pages that are inaccessible (no body), not markup, or the same address again; of
    equal addresses, after case, fragment and trailing slash, the best rank stays."""
    body = pages.select("page_id", sitegraph.canonical_url(F.col("url")).alias("_u"), F.coalesce(F.col("html"), F.lit("")).rlike("<[A-Za-z!/]").alias("_ok"))
    rows = hits.join(body, "page_id").filter("_ok and _u is not null")
    w = Window.partitionBy("query_id", "_u").orderBy("rank", "page_id")
    return rows.withColumn("_r", F.row_number().over(w)).filter("_r = 1").select("query_id", "rank", "page_id")


def entrances(hits: DataFrame, pages: DataFrame, key: str = "host") -> DataFrame:
    """(query_id, rank, site, page_id): each hit's site is entered at its best-ranked page; sites are ranked anew from 1."""
    rows = hits.join(pages.select("page_id", sitegraph.site_of(F.col("url"), key).alias("site")), "page_id").filter("site is not null and site <> ''")
    best = rows.groupBy("query_id", "site").agg(F.min(F.struct("rank", "page_id")).alias("b"))
    w = Window.partitionBy("query_id").orderBy("b")  # a hit list is as long as the search's k
    return best.select("query_id", F.row_number().over(w).alias("rank"), "site", F.col("b.page_id").alias("page_id"))
