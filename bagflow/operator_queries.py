"""Queries of the operators that users need around the steps, each with its SQL oracle."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .exprs import call, spread
from .functions import Algebraic, fn
from .functions import text as T
from .operators.groups import cogroup_apply, group_apply
from .operators.joins import as_of_join, interval_join, range_join
from .relation import equi, from_frame
from .views import revenue, results, table, with_views

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def operator(sql: str | None = None):
    def keep(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return keep


def _ol(spark, d):
    return table(spark, d, "orders").select("o_orderkey", "o_custkey"), table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey")


@operator("SELECT o_orderkey, l_linenumber, l_partkey FROM orders LEFT JOIN lineitem ON o_orderkey = l_orderkey")
def op_left_join(spark, d):
    o, li = _ol(spark, d)
    return o.join(li, o.o_orderkey == li.l_orderkey, "left").select("o_orderkey", "l_linenumber", "l_partkey")


@operator("SELECT s_nationkey, n_nationkey, n_name FROM (SELECT DISTINCT s_nationkey FROM supplier) FULL JOIN nation ON s_nationkey = n_nationkey AND n_nationkey > 5")
def op_full_join(spark, d):
    s = table(spark, d, "supplier").select("s_nationkey").distinct()
    n = table(spark, d, "nation")
    return s.join(n, (s.s_nationkey == n.n_nationkey) & (n.n_nationkey > 5), "full").select("s_nationkey", "n_nationkey", "n_name")


@operator("SELECT o_orderkey FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)")
def op_semi_join(spark, d):
    o, li = _ol(spark, d)
    return o.join(li, o.o_orderkey == li.l_orderkey, "left_semi").select("o_orderkey")


@operator("SELECT o_orderkey FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem)")
def op_anti_join(spark, d):
    o, li = _ol(spark, d)
    return o.join(li, o.o_orderkey == li.l_orderkey, "left_anti").select("o_orderkey")


@operator("WITH e AS (SELECT nullif(user_id % 5, 0) AS k, count(*) AS n FROM events GROUP BY 1), c AS (SELECT nullif(c_custkey % 5, 0) AS k, count(*) AS m FROM customer GROUP BY 1) SELECT e.k, n, m FROM e JOIN c ON e.k IS NOT DISTINCT FROM c.k")
def op_null_safe_join(spark, d):
    key = lambda c: F.when(F.col(c) % 5 != 0, F.col(c) % 5)
    e = table(spark, d, "events").groupBy(key("user_id").alias("k")).agg(F.count("*").alias("n"))
    c = table(spark, d, "customer").groupBy(key("c_custkey").alias("k2")).agg(F.count("*").alias("m"))
    return e.join(c, e.k.eqNullSafe(c.k2)).select("k", "n", "m")


@operator("SELECT r_name, n_name FROM region JOIN nation ON r_regionkey < n_regionkey")
def op_theta_join(spark, d):
    r, n = table(spark, d, "region"), table(spark, d, "nation")
    return r.join(n, r.r_regionkey < n.n_regionkey).select("r_name", "n_name")


@operator("SELECT p_partkey, p_size, band FROM part JOIN (SELECT range AS band, range * 5 AS low, range * 5 + 5 AS high FROM range(0, 11)) ON p_size >= low AND p_size < high")
def op_range_join(spark, d):
    bands = spark.range(0, 11).select(F.col("id").alias("band"), (F.col("id") * 5).alias("low"), (F.col("id") * 5 + 5).alias("high"))
    return range_join(table(spark, d, "part").select("p_partkey", "p_size"), bands, "p_size", "low", "high", 5).select("p_partkey", "p_size", "band")


@operator("SELECT a.event_id AS click_id, b.event_id AS purchase_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000")
def op_interval_join(spark, d):
    e = table(spark, d, "events")
    of = lambda kind, name: e.where(F.col("event_type") == kind).select("user_id", F.col("ts").alias(f"{name}_ts"), F.col("event_id").alias(f"{name}_id"))
    return interval_join(of("click", "click"), of("purchase", "purchase"), "user_id", "click_ts", "purchase_ts", 3600).select("click_id", "purchase_id")


@operator("""SELECT p.event_id, (SELECT v.event_id FROM events v WHERE v.user_id = p.user_id AND v.event_type = 'view' AND (v.ts < p.ts OR (v.ts = p.ts AND v.event_id < p.event_id)) ORDER BY v.ts DESC, v.event_id DESC LIMIT 1) AS view_id
FROM events p WHERE p.event_type = 'purchase'""")
def op_asof_join(spark, d):
    e = table(spark, d, "events").select("user_id", "ts", "event_id", "event_type")
    views = e.where("event_type = 'view'").withColumn("seen", F.col("event_id"))
    return as_of_join(e.where("event_type = 'purchase'").drop("event_type"), views, "user_id", "ts", "event_id", "seen", "view_id").select("event_id", "view_id")


_PART_JOIN = "SELECT l_orderkey, l_linenumber, p_brand, count(*) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY ALL"


def _part_join(spark, d, hint):
    li = from_frame(table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey"), "lines")
    p = from_frame(table(spark, d, "part").select("p_partkey", "p_brand"), "parts")
    out = equi(li.by("l_partkey"), p.by("p_partkey"), hint=hint).to_frame()
    return out.groupBy("l_orderkey", "l_linenumber", "p_brand").agg(F.count("*").alias("n"))


@operator(_PART_JOIN)
def op_broadcast_join(spark, d):
    return _part_join(spark, d, "broadcast" if table(spark, d, "part").count() <= 1_000_000 else None)


@operator(_PART_JOIN)
def op_merge_join(spark, d):
    return _part_join(spark, d, "merge")


@operator(_PART_JOIN)
def op_hash_join(spark, d):
    return _part_join(spark, d, "shuffle_hash")


_FACT = "orders JOIN customer ON o_custkey = c_custkey"


def _fact(spark, d):
    o, c = table(spark, d, "orders"), table(spark, d, "customer")
    return o.join(c, o.o_custkey == c.c_custkey).select("c_mktsegment", "o_orderpriority", "o_orderstatus", F.col("o_totalprice").cast("decimal(18,2)").alias("p"))


def _multi(kind: str) -> str:
    return f"SELECT c_mktsegment, o_orderpriority, count(*) AS n, CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS DOUBLE) AS total FROM {_FACT} GROUP BY {kind}"


def _totals(grouped):
    return grouped.agg(F.count("*").alias("n"), F.sum("p").cast("double").alias("total"))


@operator(_multi("ROLLUP(c_mktsegment, o_orderpriority)"))
def op_rollup(spark, d):
    return _totals(_fact(spark, d).rollup("c_mktsegment", "o_orderpriority"))


@operator(_multi("CUBE(c_mktsegment, o_orderpriority)"))
def op_cube(spark, d):
    return _totals(_fact(spark, d).cube("c_mktsegment", "o_orderpriority"))


@operator(_multi("GROUPING SETS ((c_mktsegment), (o_orderpriority), ())"))
def op_grouping_sets(spark, d):
    return _totals(_fact(spark, d).groupingSets([("c_mktsegment",), ("o_orderpriority",), ()], "c_mktsegment", "o_orderpriority"))


@operator("SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY l_suppkey")
def op_count_distinct(spark, d):
    return table(spark, d, "lineitem").groupBy("l_suppkey").agg(F.count_distinct("l_partkey").alias("parts"))


@operator("SELECT true AS within FROM (SELECT count(*) FROM lineitem)")
def op_approx_distinct(spark, d):
    """A sketch of distinct parts, merged over partitions; its error against the exact count is at most five times its standard error."""
    li = table(spark, d, "lineitem")
    r = li.agg(F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", 14)).alias("a"), F.count_distinct("l_partkey").alias("n"))
    return r.select((F.abs(F.col("a") - F.col("n")) <= F.col("n") * 0.05 + 1).alias("within"))


@operator("SELECT o_orderpriority, round(median(o_totalprice), 4) AS med, round(quantile_cont(o_totalprice, 0.9), 4) AS p90 FROM orders GROUP BY 1")
def op_percentile(spark, d):
    return table(spark, d, "orders").groupBy("o_orderpriority").agg(F.round(F.median("o_totalprice"), 4).alias("med"), F.round(F.percentile("o_totalprice", 0.9), 4).alias("p90"))


@operator("SELECT o_orderpriority, round(var_pop(o_totalprice), -4) AS vp, round(var_samp(o_totalprice), -4) AS vs FROM orders GROUP BY 1")
def op_variance(spark, d):
    return table(spark, d, "orders").groupBy("o_orderpriority").agg(F.round(F.var_pop("o_totalprice"), -4).alias("vp"), F.round(F.var_samp("o_totalprice"), -4).alias("vs"))


_W = "(PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey)"


def _ow():
    return Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey")


@operator("SELECT o_orderkey, row_number() OVER w AS rn, rank() OVER w2 AS rk, dense_rank() OVER w2 AS dr FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), w2 AS (PARTITION BY o_custkey ORDER BY o_orderpriority)".replace("row_number() OVER w ", "CAST(row_number() OVER w AS INTEGER) ").replace("rank() OVER w2 AS rk", "CAST(rank() OVER w2 AS INTEGER) AS rk", 1).replace("dense_rank() OVER w2 AS dr", "CAST(dense_rank() OVER w2 AS INTEGER) AS dr"))
def op_rank_family(spark, d):
    o = table(spark, d, "orders")
    w2 = Window.partitionBy("o_custkey").orderBy("o_orderpriority")
    return o.select("o_orderkey", F.row_number().over(_ow()).alias("rn"), F.rank().over(w2).alias("rk"), F.dense_rank().over(w2).alias("dr"))


@operator(f"SELECT o_orderkey, lag(o_orderkey) OVER {_W} AS before, lead(o_orderkey) OVER {_W} AS after FROM orders")
def op_lag_lead(spark, d):
    return table(spark, d, "orders").select("o_orderkey", F.lag("o_orderkey").over(_ow()).alias("before"), F.lead("o_orderkey").over(_ow()).alias("after"))


@operator("SELECT o_orderkey, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS 2 PRECEDING) AS BIGINT) AS cents FROM orders")
def op_moving_sum(spark, d):
    return table(spark, d, "orders").select("o_orderkey", F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).over(_ow().rowsBetween(-2, 0)).alias("cents"))


@operator("SELECT o_orderkey, count(*) OVER (PARTITION BY o_custkey ORDER BY datediff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) RANGE BETWEEN 30 PRECEDING AND CURRENT ROW) AS n FROM orders")
def op_range_frame(spark, d):
    w = Window.partitionBy("o_custkey").orderBy(F.unix_date(F.col("o_orderdate").cast("date"))).rangeBetween(-30, 0)
    return table(spark, d, "orders").select("o_orderkey", F.count("*").over(w).alias("n"))


@operator("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def op_top_global(spark, d):
    return from_frame(table(spark, d, "orders").select("o_orderkey", "o_totalprice")).top(20, "o_totalprice", "o_orderkey", desc=(True, False)).to_frame()


@operator("SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 5")
def op_limit_offset(spark, d):
    return table(spark, d, "orders").select("o_orderkey").orderBy("o_orderkey").offset(5).limit(10)


def _nations(spark, d):
    return table(spark, d, "customer").select(F.col("c_nationkey").alias("k")), table(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))


def _set(op: str) -> str:
    return f"SELECT c_nationkey AS k FROM customer {op} SELECT s_nationkey FROM supplier"


@operator(_set("UNION"))
def op_union_distinct(spark, d):
    a, b = _nations(spark, d)
    return a.union(b).distinct()


@operator(_set("INTERSECT"))
def op_intersect(spark, d):
    a, b = _nations(spark, d)
    return a.intersect(b)


@operator(_set("INTERSECT ALL"))
def op_intersect_all(spark, d):
    a, b = _nations(spark, d)
    return a.intersectAll(b)


@operator("SELECT c_nationkey AS k FROM customer EXCEPT SELECT s_nationkey FROM supplier WHERE s_nationkey > 10")
def op_except(spark, d):
    a, b = _nations(spark, d)
    return a.subtract(b.where("k > 10"))


@operator(_set("EXCEPT ALL"))
def op_except_all(spark, d):
    a, b = _nations(spark, d)
    return a.exceptAll(b)


@operator("SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view, count(*) FILTER (event_type = 'purchase') AS purchase FROM events GROUP BY user_id")
def op_pivot(spark, d):
    e = table(spark, d, "events").where(F.col("event_type").isin("click", "view", "purchase"))
    return table(spark, d, "events").select("user_id").distinct().join(e.groupBy("user_id").pivot("event_type", ["click", "view", "purchase"]).count().na.fill(0), "user_id", "left").na.fill(0)


@operator("SELECT o_orderkey, 'status' AS what, o_orderstatus AS value FROM orders UNION ALL SELECT o_orderkey, 'priority', o_orderpriority FROM orders")
def op_unpivot(spark, d):
    o = table(spark, d, "orders").select("o_orderkey", F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"))
    return o.unpivot("o_orderkey", ["status", "priority"], "what", "value")


@operator(r"SELECT page_id, lower(url) AS low, upper(substr(url, 1, 4)) AS head, length(url) AS len, replace(url, '/', '|') AS bars, split_part(url, '/', 3) AS host, regexp_replace(url, '[0-9]+', '#', 'g') AS masked, levenshtein(url, lower(url)) AS lev FROM pages".replace("length(url) AS len", "CAST(length(url) AS INTEGER) AS len").replace("levenshtein(url, lower(url))", "CAST(levenshtein(url, lower(url)) AS INTEGER)"))
def op_string_suite(spark, d):
    u = F.col("url")
    return table(spark, d, "pages").select("page_id", F.lower(u).alias("low"), F.upper(F.substring(u, 1, 4)).alias("head"), F.length(u).alias("len"), F.replace(u, F.lit("/"), F.lit("|")).alias("bars"), F.split_part(u, F.lit("/"), F.lit(3)).alias("host"), F.regexp_replace(u, "[0-9]+", "#").alias("masked"), F.levenshtein(u, F.lower(u)).alias("lev"))


@operator("SELECT o_orderkey, CAST(extract('year' FROM o_orderdate) AS INTEGER) AS y, CAST(extract('quarter' FROM o_orderdate) AS INTEGER) AS q, CAST(isodow(o_orderdate) AS INTEGER) AS dow, CAST(CAST(date_trunc('month', o_orderdate) AS DATE) AS VARCHAR) AS month, CAST(CAST(CAST(o_orderdate AS DATE) + INTERVAL 10 DAY AS DATE) AS VARCHAR) AS later FROM orders")
def op_date_suite(spark, d):
    t = F.col("o_orderdate")
    return table(spark, d, "orders").select("o_orderkey", F.year(t).alias("y"), F.quarter(t).alias("q"), (F.weekday(t) + 1).alias("dow"), F.date_trunc("month", t).cast("date").cast("string").alias("month"), F.date_add(t.cast("date"), 10).cast("string").alias("later"))


@operator("SELECT l_orderkey, l_linenumber, l_partkey, CAST(floor(l_extendedprice) AS BIGINT) AS fl, CAST(round(l_extendedprice * 100) AS BIGINT) * CAST(round(l_discount * 100) AS BIGINT) AS off, l_partkey % 7 AS m, CASE WHEN l_tax = 0 THEN NULL ELSE round(l_discount / l_tax, 6) END AS ratio FROM lineitem")
def op_math_suite(spark, d):
    p = F.col("l_extendedprice")
    return table(spark, d, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", F.floor(p).alias("fl"), (F.round(p * 100).cast("long") * F.round(F.col("l_discount") * 100).cast("long")).alias("off"), F.pmod("l_partkey", F.lit(7)).alias("m"), F.round(F.try_divide("l_discount", "l_tax"), 6).alias("ratio"))


@operator("SELECT vec_id, CAST(len(embedding) AS INTEGER) AS n, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS positive, list_max(embedding) AS most, embedding[1] AS first FROM embeddings")
def op_array_suite(spark, d):
    v = F.col("embedding")
    return table(spark, d, "embeddings").select("vec_id", F.size(v).alias("n"), F.size(F.filter(v, lambda x: x > 0)).alias("positive"), F.array_max(v).alias("most"), F.element_at(v, 1).alias("first"))


@operator("SELECT user_id, event_type, count(*) AS n FROM events GROUP BY ALL")
def op_map_suite(spark, d):
    counts = table(spark, d, "events").groupBy("user_id", "event_type").agg(F.count("*").alias("n"))
    maps = counts.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "n"))).alias("m"))
    return from_frame(maps).each("user_id", spread("m")).to_frame().toDF("user_id", "event_type", "n")


@operator("SELECT event_id, CAST(regexp_extract(props, '\"k\": *([0-9]+)', 1) AS BIGINT) AS k FROM events")
def op_json_suite(spark, d):
    return table(spark, d, "events").select("event_id", F.try_variant_get(F.parse_json("props"), "$.k", "bigint").alias("k"))


@operator("SELECT doc_id, CAST(len(text) AS INTEGER) AS n FROM documents")
def op_udf_scalar(spark, d):
    size = fn("int", cost="row")(lambda t: None if t is None else len(t))
    return from_frame(table(spark, d, "documents").select("doc_id", "text")).each("doc_id", n=call(size, "text")).to_frame()


@operator("SELECT event_id, round(value * 2, 6) AS twice FROM events")
def op_udf_vector(spark, d):
    twice = fn("double", cost="vector")(lambda v: (v * 2).round(6))
    out = from_frame(table(spark, d, "events").select("event_id", "value")).each("event_id", twice=call(twice, "value")).to_frame()
    return out.withColumn("twice", F.round("twice", 6))


@operator("SELECT item_id, unnest(list_filter(regexp_split_to_array(lower(text), '[^\\p{L}]+'), lambda w: w <> '')) AS term FROM benchmark")
def op_udtf_tokens(spark, d):
    """A table function, joined laterally."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="item_id long, term string")
    class Tokens:
        def eval(self, item, words):
            for w in words:
                yield item, w

    b = table(spark, d, "benchmark").select("item_id", T.tokens(F.col("text")).alias("words"))
    return b.select(F.col("item_id").alias("own"), "words").lateralJoin(Tokens(F.col("own").outer(), F.col("words").outer())).select("item_id", "term")


@operator("SELECT o_custkey, CAST(max(o_orderkey) - min(o_orderkey) AS BIGINT) AS span FROM orders GROUP BY 1")
def op_udaf_algebraic(spark, d):
    span = Algebraic(lambda: None, lambda v: [v, v], lambda a, b: b if a is None else a if b is None else [min(a[0], b[0]), max(a[1], b[1])], lambda s: s[1] - s[0], "array<long>", "long")
    return span.over(table(spark, d, "orders"), "o_custkey", "o_orderkey", "span")


@operator("SELECT user_id, count(*) AS n, max(event_id) AS last_id FROM events GROUP BY 1")
def op_grouped_arrow(spark, d):
    """A group as a stream of batches: nothing of it is held but the running result."""
    import pyarrow as pa

    def run(key, batches):
        n, last = 0, None
        for b in batches:
            n += b.num_rows
            m = max(b.column("event_id").to_pylist(), default=None)
            last = m if last is None else max(last, m)
        yield pa.RecordBatch.from_pydict({"user_id": [key[0].as_py()], "n": [n], "last_id": [last]})

    return group_apply(table(spark, d, "events").select("user_id", "event_id"), ["user_id"], run, "user_id long, n long, last_id long")


@operator(with_views("results revenue", "SELECT coalesce(a.k, b.k) AS k, coalesce(n, 0) AS n, coalesce(c, 0) AS cents FROM (SELECT query_key k, count(*) n FROM results GROUP BY 1) a FULL JOIN (SELECT query_key k, CAST(sum(cents) AS BIGINT) c FROM revenue GROUP BY 1) b ON a.k = b.k"))
def op_cogrouped_arrow(spark, d):
    keyed = [results(spark, d).by("query_key"), revenue(spark, d).by("query_key")]
    return cogroup_apply(keyed, lambda key, bags: [(key[0], len(bags[0]), sum(r["cents"] for r in bags[1]))], "k long, n long, cents long").to_frame()


@operator("SELECT epoch_us(time_bucket(INTERVAL '1 day', ts)) AS start_us, event_type, count(*) AS n FROM events GROUP BY ALL")
def op_tumbling(spark, d):
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count("*").alias("n")).select(F.unix_micros("window.start").alias("start_us"), "event_type", "n")


@operator("SELECT start_us, count(*) AS n FROM (SELECT unnest([epoch_us(time_bucket(INTERVAL '1 day', ts)), epoch_us(time_bucket(INTERVAL '1 day', ts)) - 86400000000]) AS start_us FROM events) GROUP BY 1")
def op_sliding(spark, d):
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.window("ts", "2 days", "1 day")).agg(F.count("*").alias("n")).select(F.unix_micros("window.start").alias("start_us"), "n")


@operator("""WITH g AS (SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= 21600000000 THEN 1 ELSE 0 END AS fresh FROM events),
n AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS s FROM g) SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS n FROM n GROUP BY user_id, s""")
def op_session(spark, d):
    e = table(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    return e.groupBy(F.session_window("ts", "6 hours"), "user_id").agg(F.count("*").alias("n")).select("user_id", F.unix_micros("session_window.start").alias("start_us"), "n")


@operator("SELECT c_mktsegment, count(*) AS n FROM customer WHERE c_acctbal > 0 GROUP BY c_mktsegment")
def op_pipe_text(spark, d):
    """A program as text, in pipe syntax, over a relation handed in."""
    from .textual import from_pipe_sql

    text = "FROM {customer} |> WHERE c_acctbal > 0 |> AGGREGATE count(*) AS n GROUP BY c_mktsegment"
    return from_pipe_sql(spark, text, {"customer": from_frame(table(spark, d, "customer"))}).to_frame().select("c_mktsegment", "n")


@operator("SELECT c_custkey FROM customer WHERE c_nationkey = 3")
def op_external_process(spark, d):
    """Rows through a process of another language, here awk over JSON lines."""
    from .functions import external_fn

    return external_fn(["awk", '/"c_nationkey": 3}/'], table(spark, d, "customer").select("c_custkey", "c_nationkey"), "c_custkey long, c_nationkey int").select("c_custkey")


@operator("SELECT o_orderpriority, CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS DOUBLE) AS total FROM orders GROUP BY 1")
def op_salted_sum(spark, d):
    from .operators.groups import salted_sum

    o = table(spark, d, "orders").select("o_orderpriority", F.col("o_totalprice").cast("decimal(18,2)").alias("p"))
    return salted_sum(o, "o_orderpriority", "p").withColumn("total", F.col("total").cast("double"))
