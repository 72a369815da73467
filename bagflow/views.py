"""The inputs of the workloads: views of the given tables, as relations and as SQL for the oracles."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .functions import text as T
from .relation import Relation, from_frame


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _k(props) -> object:
    return F.regexp_extract(props, '"k": *([0-9]+)', 1)


def urls(spark, sf_dir) -> Relation:
    p = table(spark, sf_dir, "part")
    return from_frame(p.select(F.col("p_partkey").alias("part_key"), F.concat_ws("#", "p_name", F.col("p_partkey").cast("string")).alias("url"), F.col("p_brand").alias("category"), (F.col("p_size") / F.lit(50.0)).alias("pagerank")), "urls")


def query_log(spark, sf_dir) -> Relation:
    e = table(spark, sf_dir, "events")
    return from_frame(e.select("user_id", F.concat_ws(":", "event_type", _k(F.col("props"))).alias("term"), F.col("ts").alias("at")), "queries")


def results(spark, sf_dir) -> Relation:
    e = table(spark, sf_dir, "events")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return from_frame(e.select(F.col("user_id").alias("query_key"), F.col("event_id").alias("url"), F.row_number().over(w).alias("position")), "results")


def revenue(spark, sf_dir) -> Relation:
    o = table(spark, sf_dir, "orders")
    slot = F.when(F.col("o_orderpriority") == "1-URGENT", "top").otherwise("side")
    return from_frame(o.select(F.col("o_custkey").alias("query_key"), slot.alias("ad_slot"), F.col("o_totalprice").alias("amount"), F.round(F.col("o_totalprice") * 100).cast("long").alias("cents")), "revenue")


def visits(spark, sf_dir) -> Relation:
    e = table(spark, sf_dir, "events").select("user_id", "ts", _k(F.col("props")).cast("long").alias("page_id"))
    p = table(spark, sf_dir, "pages").select("page_id", "url")
    return from_frame(e.join(p, "page_id").select(F.col("user_id").alias("user"), "url", "page_id", F.col("ts").alias("time")), "visits")


def page_rank(spark, sf_dir) -> Relation:
    p = table(spark, sf_dir, "pages")
    return from_frame(p.select("page_id", T.canonical_url(F.col("url")).alias("url"), (F.col("page_id") % 10).alias("rank_tenths")), "pages")


def spam_docs(spark, sf_dir) -> Relation:
    d = table(spark, sf_dir, "documents").select("doc_id", "n_chars")
    labels = table(spark, sf_dir, "labels").select("doc_id", "toxic")
    return from_frame(d.join(labels, "doc_id").select("doc_id", (F.col("toxic") == 1).alias("is_spam"), "n_chars"), "docs")


def geo(spark, sf_dir) -> DataFrame:
    c, n, r = (table(spark, sf_dir, t) for t in ("customer", "nation", "region"))
    small = n.join(r, n.n_regionkey == r.r_regionkey)  # 25 rows by the benchmark's definition
    return c.join(small, c.c_nationkey == small.n_nationkey).select(F.col("c_custkey").alias("user_id"), "n_name", "r_name")


#: SQL of the same views, to be put before the oracles that use them.
SQL = {
    "urls": "urls AS (SELECT p_partkey AS part_key, p_name || '#' || CAST(p_partkey AS VARCHAR) AS url, p_brand AS category, p_size / CAST(50 AS DOUBLE) AS pagerank FROM part)",
    "query_log": "query_log AS (SELECT user_id, event_type || ':' || regexp_extract(props, '\"k\": *([0-9]+)', 1) AS term, ts AS tm FROM events)",
    "results": "results AS (SELECT user_id AS query_key, event_id AS url, CAST(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS INTEGER) AS position FROM events)",
    "revenue": "revenue AS (SELECT o_custkey AS query_key, CASE WHEN o_orderpriority = '1-URGENT' THEN 'top' ELSE 'side' END AS ad_slot, o_totalprice AS amount, CAST(round(o_totalprice * 100) AS BIGINT) AS cents FROM orders)",
    "visits": "visits AS (SELECT user_id AS user_key, p.url, p.page_id, ts AS time FROM events e JOIN pages p ON p.page_id = CAST(regexp_extract(props, '\"k\": *([0-9]+)', 1) AS BIGINT))",
    "geo": "geo AS (SELECT c_custkey AS user_id, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)",
    "tokens": "tokens AS (SELECT doc_id, unnest(list_filter(regexp_split_to_array(lower(text), '[^\\p{L}]+'), lambda w: w <> '')) AS term, unnest(range(1, len(list_filter(regexp_split_to_array(lower(text), '[^\\p{L}]+'), lambda w: w <> '')) + 1)) AS pos FROM documents)",
    "sessions": """gaps AS (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) > 21600000000 THEN 1 ELSE 0 END AS fresh FROM events),
numbered AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS session FROM gaps),
sessions AS (SELECT user_id, session, count(*) AS n_events, max(epoch_us(ts)) - min(epoch_us(ts)) AS micros, count(*) FILTER (event_type = 'click') AS clicks FROM numbered GROUP BY ALL)""",
}


def with_views(names: str, select: str) -> str:
    return "WITH " + ",\n".join(SQL[n] for n in names.split()) + "\n" + select
