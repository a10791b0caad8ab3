"""Relational operators around the methods, on the star tables, events, embeddings and pages."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..sources.tables import page_text, table

QUERIES: dict = {}
SQL: dict[str, str] = {}
_DEC = "decimal(18,2)"


def query(sql: str):
    def add(f):
        QUERIES[f.__name__], SQL[f.__name__] = f, sql
        return f

    return add


def _money(c: str):
    """Prices as decimals, so that sums do not depend on their order."""
    return F.col(c).cast(_DEC)


@query("SELECT l_returnflag, l_linestatus, sum(l_quantity::DECIMAL(18,2))::DOUBLE AS sum_qty, sum(l_extendedprice::DECIMAL(18,2))::DOUBLE AS sum_price, count(*)::BIGINT AS n FROM lineitem WHERE l_shipdate <= TIMESTAMP '1998-09-02' GROUP BY ALL")
def pricing_summary(spark: SparkSession, d: str) -> DataFrame:
    t = table(spark, d, "lineitem").filter(F.col("l_shipdate") <= F.expr("timestamp_ntz '1998-09-02 00:00:00'"))
    return t.groupBy("l_returnflag", "l_linestatus").agg(F.sum(_money("l_quantity")).cast("double").alias("sum_qty"), F.sum(_money("l_extendedprice")).cast("double").alias("sum_price"), F.count("*").alias("n"))


@query("SELECT o_orderkey, sum(l_extendedprice::DECIMAL(18,2))::DOUBLE AS revenue FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey WHERE c_mktsegment = 'BUILDING' GROUP BY o_orderkey ORDER BY revenue DESC, o_orderkey LIMIT 10")
def shipping_priority(spark: SparkSession, d: str) -> DataFrame:
    o, li, c = (table(spark, d, x) for x in ("orders", "lineitem", "customer"))
    j = c.filter("c_mktsegment = 'BUILDING'").join(o, F.col("c_custkey") == F.col("o_custkey")).join(li, F.col("o_orderkey") == F.col("l_orderkey"))
    return j.groupBy("o_orderkey").agg(F.sum(_money("l_extendedprice")).cast("double").alias("revenue")).orderBy(F.col("revenue").desc(), "o_orderkey").limit(10)


@query("SELECT r_name, n_name, count(*)::BIGINT AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (r_name, n_name)")
def nation_rollup(spark: SparkSession, d: str) -> DataFrame:
    c, n, r = (table(spark, d, x) for x in ("customer", "nation", "region"))
    j = c.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.rollup("r_name", "n_name").agg(F.count("*").alias("n"))


@query("SELECT l_returnflag, l_linestatus, count(*)::BIGINT AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def cube_flags(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query("SELECT o_custkey, o_orderkey, r::INT AS r FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 3")
def rank_orders(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("o_custkey").orderBy(F.col("o_totalprice").desc(), "o_orderkey")
    return table(spark, d, "orders").select("o_custkey", "o_orderkey", F.row_number().over(w).alias("r")).filter("r <= 3")


@query("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW)::BIGINT AS n, coalesce(lag(event_type) OVER (PARTITION BY user_id ORDER BY event_id), '') AS before FROM events")
def moving_rows(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("event_id")
    return table(spark, d, "events").select("event_id", F.count("*").over(w.rowsBetween(-2, 0)).alias("n"), F.coalesce(F.lag("event_type").over(w), F.lit("")).alias("before"))


@query("SELECT user_id, g::BIGINT AS session, count(*)::BIGINT AS n FROM (SELECT user_id, sum(f) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS f FROM events)) GROUP BY ALL")
def gaps_islands_events(spark: SparkSession, d: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    e = table(spark, d, "events").withColumn("f", F.when(F.col("ts") - F.lag("ts").over(w) <= F.expr("interval 6 hours"), 0).otherwise(1))
    return e.withColumn("session", F.sum("f").over(w)).groupBy("user_id", "session").agg(F.count("*").alias("n"))


@query("SELECT a.event_id, max(b.event_id)::BIGINT AS last_view FROM events a LEFT JOIN events b ON a.user_id = b.user_id AND b.event_type = 'view' AND b.ts < a.ts AND b.ts >= a.ts - INTERVAL 1 DAY WHERE a.event_type = 'purchase' GROUP BY a.event_id")
def interval_join_events(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events")
    a = e.filter("event_type = 'purchase'").alias("a")
    b = e.filter("event_type = 'view'").alias("b")
    on = F.expr("a.user_id = b.user_id AND b.ts < a.ts AND b.ts >= a.ts - interval 1 day")
    return a.join(b, on, "left").groupBy(F.col("a.event_id").alias("event_id")).agg(F.max("b.event_id").alias("last_view"))


@query("SELECT a.event_id, max(b.ts) AS before FROM events a ASOF LEFT JOIN (SELECT user_id, ts FROM events WHERE event_type = 'view') b ON a.user_id = b.user_id AND a.ts > b.ts WHERE a.event_type = 'purchase' GROUP BY a.event_id")
def asof_event_before(spark: SparkSession, d: str) -> DataFrame:
    """As-of join by one window over both kinds of events: no range join."""
    e = table(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(Window.unboundedPreceding, -1)
    return e.withColumn("before", F.max(F.when(F.col("event_type") == "view", F.col("ts"))).over(w)).filter("event_type = 'purchase'").select("event_id", "before")


@query("SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def anti_customers(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "customer").join(table(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti").select("c_custkey")


@query("SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_quantity > 45)")
def semi_orders(spark: SparkSession, d: str) -> DataFrame:
    big = table(spark, d, "lineitem").filter("l_quantity > 45").select(F.col("l_orderkey").alias("o_orderkey"))
    return table(spark, d, "orders").join(big, "o_orderkey", "left_semi").select("o_orderkey")


@query("SELECT n_name, s.n::BIGINT AS n_sup, c.n::BIGINT AS n_cust FROM nation LEFT JOIN (SELECT s_nationkey AS k, count(*) AS n FROM supplier GROUP BY 1) s ON s.k = n_nationkey LEFT JOIN (SELECT c_nationkey AS k, count(*) AS n FROM customer GROUP BY 1) c ON c.k = n_nationkey")
def outer_nations(spark: SparkSession, d: str) -> DataFrame:
    s = table(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("n_nationkey")).agg(F.count("*").alias("n_sup"))
    c = table(spark, d, "customer").groupBy(F.col("c_nationkey").alias("n_nationkey")).agg(F.count("*").alias("n_cust"))
    return table(spark, d, "nation").join(s, "n_nationkey", "left").join(c, "n_nationkey", "left").select("n_name", "n_sup", "n_cust")


@query("(SELECT l_partkey AS k FROM lineitem INTERSECT SELECT p_partkey FROM part) EXCEPT SELECT l_partkey FROM lineitem WHERE l_quantity < 3")
def set_ops_keys(spark: SparkSession, d: str) -> DataFrame:
    li = table(spark, d, "lineitem")
    k = li.select(F.col("l_partkey").alias("k")).intersect(table(spark, d, "part").select("p_partkey"))
    return k.exceptAll(li.filter("l_quantity < 3").select("l_partkey").distinct())


@query("SELECT event_type, count(*) FILTER (value > 50)::BIGINT AS high, count(DISTINCT user_id)::BIGINT AS users, min_by(event_id, ts)::BIGINT AS first FROM (SELECT * FROM events ORDER BY ts, event_id) GROUP BY event_type")
def filtered_aggregates(spark: SparkSession, d: str) -> DataFrame:
    e = table(spark, d, "events")
    first = F.min(F.struct("ts", "event_id")).getField("event_id")
    return e.groupBy("event_type").agg(F.count_if(F.col("value") > 50).alias("high"), F.countDistinct("user_id").alias("users"), first.alias("first"))


@query("SELECT l_returnflag, quantile_disc(l_quantity, 0.5)::DOUBLE AS median FROM lineitem GROUP BY l_returnflag")
def exact_percentile(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.expr("percentile_disc(0.5) WITHIN GROUP (ORDER BY l_quantity)").cast("double").alias("median"))


@query("SELECT event_id, length(props)::INT AS n, len(json_keys(props))::INT AS keys FROM events")
def json_props(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").select("event_id", F.char_length("props").alias("n"), F.size(F.json_object_keys("props")).alias("keys"))


@query("SELECT o_orderkey, year(o_orderdate)::INT AS y, date_trunc('month', o_orderdate)::DATE AS m, datediff('day', o_orderdate, TIMESTAMP '1999-01-01')::INT AS days FROM orders")
def date_functions(spark: SparkSession, d: str) -> DataFrame:
    o = F.col("o_orderdate")
    return table(spark, d, "orders").select("o_orderkey", F.year(o).alias("y"), F.trunc(o, "month").alias("m"), F.datediff(F.lit("1999-01-01").cast("date"), o).alias("days"))


@query("SELECT event_type, date_trunc('hour', ts) AS h, count(*)::BIGINT AS n FROM events GROUP BY ALL")
def hourly_events(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "events").groupBy("event_type", F.date_trunc("hour", "ts").cast("timestamp_ntz").alias("h")).agg(F.count("*").alias("n"))


@query("SELECT r_name, c_custkey FROM (SELECT r_name, c_custkey, row_number() OVER (PARTITION BY r_name ORDER BY c_acctbal DESC, c_custkey) AS r FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey) WHERE r <= 5")
def top_customers(spark: SparkSession, d: str) -> DataFrame:
    c, n, r = (table(spark, d, x) for x in ("customer", "nation", "region"))
    j = c.join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(r), F.col("n_regionkey") == F.col("r_regionkey"))
    w = Window.partitionBy("r_name").orderBy(F.col("c_acctbal").desc(), "c_custkey")
    return j.withColumn("r", F.row_number().over(w)).filter("r <= 5").select("r_name", "c_custkey")


@query("SELECT page_id, length(t)::INT AS n FROM (SELECT page_id, regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>|<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g') AS t FROM pages)")
def html_text_length(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "pages").select("page_id", F.char_length(page_text(F.col("html"))).alias("n"))


@query("SELECT conv_id, count(*)::INT AS turns, string_agg(role, ',' ORDER BY turn) AS roles FROM conversations GROUP BY conv_id")
def conversation_arrays(spark: SparkSession, d: str) -> DataFrame:
    c = table(spark, d, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "role"))).alias("t"))
    return c.select("conv_id", F.size("t").alias("turns"), F.array_join(F.transform("t", lambda x: x["role"]), ",").alias("roles"))


@query("SELECT doc_id FROM documents WHERE (doc_id * 7919) % 100 < 10")
def hash_sample(spark: SparkSession, d: str) -> DataFrame:
    return table(spark, d, "documents").filter((F.col("doc_id") * 7919) % 100 < 10).select("doc_id")



@query(
    "WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS v FROM embeddings), n AS (SELECT vec_id, v, list_inner_product(v, v) AS s FROM v WHERE list_inner_product(v, v) > 0) "
    "SELECT query_id, vec_id, r::INT AS r, round(cos, 6) AS cos FROM (SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.v, c.v) / sqrt(q.s * c.s) AS cos, row_number() OVER (PARTITION BY q.vec_id ORDER BY list_inner_product(q.v, c.v) / sqrt(q.s * c.s) DESC, c.vec_id) AS r FROM n q JOIN n c ON q.vec_id % 100 = 0 AND c.vec_id <> q.vec_id) WHERE r <= 3"
)
def cosine_top_k(spark: SparkSession, d: str) -> DataFrame:
    """The three nearest by cosine of every hundredth vector, a stated query set that meets all rows in blocks of the broadcast side."""
    v = table(spark, d, "embeddings").select("vec_id", F.transform("embedding", lambda x: F.floor(x.cast("double") * 256).cast("double")).alias("v"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda acc, x: acc + x)
    n = v.withColumn("s", dot(F.col("v"), F.col("v"))).filter("s > 0").withColumn("block", F.lit(0))
    q = n.filter("vec_id % 100 = 0").select("block", F.col("vec_id").alias("query_id"), F.col("v").alias("qv"), F.col("s").alias("qs"))
    met = n.join(q.hint("broadcast"), "block").filter("vec_id <> query_id").select("query_id", "vec_id", (dot(F.col("qv"), F.col("v")) / F.sqrt(F.col("qs") * F.col("s"))).alias("cos"))
    w = Window.partitionBy("query_id").orderBy(F.col("cos").desc(), "vec_id")
    return met.withColumn("r", F.row_number().over(w)).filter("r <= 3").select("query_id", "vec_id", "r", F.round("cos", 6).alias("cos"))


@query("SELECT n_name, sum(CASE WHEN c_mktsegment = 'BUILDING' THEN 1 ELSE 0 END)::BIGINT AS building, sum(CASE WHEN c_mktsegment = 'MACHINERY' THEN 1 ELSE 0 END)::BIGINT AS machinery FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
def pivot_segments(spark: SparkSession, d: str) -> DataFrame:
    j = table(spark, d, "customer").join(F.broadcast(table(spark, d, "nation")), F.col("c_nationkey") == F.col("n_nationkey"))
    p = j.groupBy("n_name").pivot("c_mktsegment", ["BUILDING", "MACHINERY"]).agg(F.count(F.lit(1)))
    return p.select("n_name", F.coalesce("BUILDING", F.lit(0).cast("long")).alias("building"), F.coalesce("MACHINERY", F.lit(0).cast("long")).alias("machinery"))


@query("SELECT c_custkey, o_orderkey FROM customer, LATERAL (SELECT o_orderkey FROM orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2)")
def lateral_top_orders(spark: SparkSession, d: str) -> DataFrame:
    table(spark, d, "customer").createOrReplaceTempView("lateral_customer")
    table(spark, d, "orders").createOrReplaceTempView("lateral_orders")
    return spark.sql("SELECT c_custkey, o_orderkey FROM lateral_customer, LATERAL (SELECT o_orderkey FROM lateral_orders WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2)")


@query("SELECT 'broadcast' AS how, count(*)::BIGINT AS n, sum(l_orderkey)::BIGINT AS s FROM lineitem JOIN orders ON l_orderkey = o_orderkey UNION ALL SELECT 'merge', count(*), sum(l_orderkey) FROM lineitem JOIN orders ON l_orderkey = o_orderkey UNION ALL SELECT 'shuffle_hash', count(*), sum(l_orderkey) FROM lineitem JOIN orders ON l_orderkey = o_orderkey")
def hinted_joins(spark: SparkSession, d: str) -> DataFrame:
    """One join by three physical ways."""
    li, o, out = table(spark, d, "lineitem").select("l_orderkey"), table(spark, d, "orders").select("o_orderkey"), None
    for how in ("broadcast", "merge", "shuffle_hash"):
        one = li.join(o.hint(how), F.col("l_orderkey") == F.col("o_orderkey")).agg(F.count("*").alias("n"), F.sum("l_orderkey").cast("long").alias("s")).withColumn("how", F.lit(how))
        out = one if out is None else out.unionByName(one)
    return out


@query("SELECT event_type, true AS users_near, true AS median_near FROM events GROUP BY event_type")
def sketches_near_exact(spark: SparkSession, d: str) -> DataFrame:
    """Whether sketched distinct counts and medians come within their errors of the exact ones."""
    e = table(spark, d, "events").groupBy("event_type").agg(
        F.countDistinct("user_id").alias("u"), F.approx_count_distinct("user_id", 0.02).alias("ua"), F.hll_sketch_estimate(F.hll_sketch_agg("user_id", F.lit(14))).alias("uh"),
        F.percentile("value", F.lit(0.5)).alias("m"), F.percentile_approx("value", F.lit(0.5), F.lit(10000)).alias("ma"), F.stddev("value").alias("sd"),
    )
    near = lambda c: F.abs(F.col(c) - F.col("u")) <= F.greatest(F.lit(3.0), 0.1 * F.col("u"))
    return e.select("event_type", (near("ua") & near("uh")).alias("users_near"), (F.abs(F.col("ma") - F.col("m")) <= 0.05 * F.col("sd") + 1e-9).alias("median_near"))


@query("SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R') AND o_totalprice > (SELECT avg(o_totalprice) FROM orders) AND o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0) AND o_orderstatus IS NOT DISTINCT FROM 'F'")
def subqueries(spark: SparkSession, d: str) -> DataFrame:
    """EXISTS, a scalar subquery, IN and null-safe equality."""
    for t in ("orders", "lineitem", "customer"):
        table(spark, d, t).createOrReplaceTempView(f"sub_{t}")
    return spark.sql("SELECT o_orderkey FROM sub_orders WHERE EXISTS (SELECT 1 FROM sub_lineitem WHERE l_orderkey = o_orderkey AND l_returnflag = 'R') AND o_totalprice > (SELECT avg(o_totalprice) FROM sub_orders) AND o_custkey IN (SELECT c_custkey FROM sub_customer WHERE c_acctbal > 0) AND o_orderstatus <=> 'F'")


@query("SELECT doc_id, (b + 1)::INT AS b, (b + 3)::INT AS e FROM documents, range(0, 3) t(b) WHERE length(text) >= 5")
def segments_of_udtf(spark: SparkSession, d: str) -> DataFrame:
    """A table function in Python, joined laterally."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="b int, e int")
    class Segments:
        def eval(self, n: int, size: int):
            for b in range(1, n - size + 2):
                yield b, b + size - 1

    spark.udtf.register("segments_of", Segments)
    table(spark, d, "documents").select("doc_id", "text").createOrReplaceTempView("udtf_documents")
    return spark.sql("SELECT doc_id, b, e FROM udtf_documents, LATERAL segments_of(5, 3) WHERE length(text) >= 5")


@query("SELECT item_id, levenshtein(substr(t, 1, 30), substr(t, 11, 30))::INT AS dist FROM (SELECT item_id, regexp_replace(lower(text), '[^a-z]', '', 'g') AS t FROM benchmark)")
def registered_distance(spark: SparkSession, d: str) -> DataFrame:
    """A function registered for SQL: the distance of two parts of a passage."""

    @F.pandas_udf("int")
    def edits(a: pd.Series, b: pd.Series) -> pd.Series:
        def one(x: str, y: str) -> int:
            row = list(range(len(y) + 1))
            for i, p in enumerate(x, 1):
                last, row[0] = row[0], i
                for j, q in enumerate(y, 1):
                    last, row[j] = row[j], min(last + (p != q), row[j] + 1, row[j - 1] + 1)
            return row[-1]

        return pd.Series([one(x, y) for x, y in zip(a, b)], dtype="int32")

    spark.udf.register("edits_of", edits)
    table(spark, d, "benchmark").select("item_id", F.regexp_replace(F.lower("text"), "[^a-z]", "").alias("t")).createOrReplaceTempView("udf_passages")
    return spark.sql("SELECT item_id, edits_of(substr(t, 1, 30), substr(t, 11, 30)) AS dist FROM udf_passages")


@query("SELECT c_custkey, coalesce(n, 0)::BIGINT AS orders, coalesce(v, 0)::BIGINT AS events FROM customer LEFT JOIN (SELECT o_custkey, count(*) AS n FROM orders GROUP BY 1) ON o_custkey = c_custkey LEFT JOIN (SELECT user_id, count(*) AS v FROM events GROUP BY 1) ON user_id = c_custkey WHERE n IS NOT NULL OR v IS NOT NULL")
def cogrouped_counts(spark: SparkSession, d: str) -> DataFrame:
    """Orders and events of each customer, met by a cogroup of counts that were summed before."""
    import pyarrow as pa

    known = table(spark, d, "customer").select("c_custkey")
    o = table(spark, d, "orders").groupBy(F.col("o_custkey").alias("k")).agg(F.count("*").alias("n")).join(known, F.col("k") == F.col("c_custkey"), "left_semi")
    e = table(spark, d, "events").groupBy(F.col("user_id").alias("k")).agg(F.count("*").alias("n")).join(known, F.col("k") == F.col("c_custkey"), "left_semi")

    def both(key, a: pa.Table, b: pa.Table) -> pa.Table:
        total = lambda t: sum(t.column("n").to_pylist())
        return pa.table({"c_custkey": pa.array([key[0].as_py()], pa.int64()), "orders": pa.array([total(a)], pa.int64()), "events": pa.array([total(b)], pa.int64())})

    return o.groupBy("k").cogroup(e.groupBy("k")).applyInArrow(both, "c_custkey long, orders long, events long")
