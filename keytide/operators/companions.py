"""What users of the methods need around them: joins, windows, set operations and functions, as queries with their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import Window as W


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shipped_within(spark, d):
    """Range join: lines that ship within 30 days of their order."""
    o, l = read(spark, d, "orders").select("o_orderkey", "o_orderdate", "o_orderpriority"), read(spark, d, "lineitem").select("l_orderkey", "l_shipdate")
    hit = l.join(o, (F.col("l_orderkey") == F.col("o_orderkey")) & (F.col("l_shipdate") >= F.col("o_orderdate")) & (F.col("l_shipdate") < F.col("o_orderdate") + F.expr("INTERVAL 30 DAYS")))
    return hit.groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


def last_event_before(spark, d):
    """As-of join through one union and one window: each purchase with the user's last other event."""
    e = read(spark, d, "events").select("event_id", "ts", "user_id", "event_type")
    kinds = e.select("event_type").agg(F.min("event_type").alias("k"))
    marked = e.crossJoin(F.broadcast(kinds)).withColumn("ask", F.col("event_type") == F.col("k"))  # one row
    before = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    return marked.withColumn("prior_id", F.last(F.when(~F.col("ask"), F.col("event_id")), ignorenulls=True).over(before)).filter("ask").select("event_id", F.coalesce("prior_id", F.lit(-1)).cast("long").alias("prior_id"))


def interval_profile(spark, d):
    """Day, hour and JSON parts of events."""
    e = read(spark, d, "events")
    k = F.get_json_object("props", "$.k").cast("long")
    return e.groupBy(F.date_format(F.date_trunc("day", "ts"), "yyyy-MM-dd").alias("day"), F.hour("ts").alias("hour")).agg(F.count(F.lit(1)).alias("n"), F.count_distinct("user_id").alias("users"), F.sum(k).alias("sum_k"))


def ranks(spark, d):
    o = read(spark, d, "orders")
    own = W.partitionBy("o_orderpriority").orderBy(F.desc("o_totalprice"), "o_orderkey")
    out = o.select("o_orderkey", "o_orderpriority", F.row_number().over(own).alias("rn"), F.lag("o_orderkey", 1, -1).over(own).alias("above"), F.ntile(4).over(own).alias("quarter"))
    return out.filter("rn <= 20")


def set_operations(spark, d):
    """Nations of customers and suppliers: common, only customers', only suppliers'."""
    c, s = read(spark, d, "customer").select(F.col("c_nationkey").alias("k")), read(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))
    tag = lambda df, name: df.select(F.lit(name).alias("part"), "k")
    return tag(c.intersect(s), "both").unionByName(tag(c.subtract(s), "customers")).unionByName(tag(s.subtract(c), "suppliers"))


def rollup_revenue(spark, d):
    l = read(spark, d, "lineitem")
    return l.rollup("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("quantity"), F.grouping_id().alias("gid")).select("l_returnflag", "l_linestatus", "n", "quantity", F.col("gid").cast("long").alias("gid"))


def semi_anti(spark, d):
    o, l = read(spark, d, "orders").select("o_orderkey", "o_orderstatus"), read(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"))
    with_, without = o.join(l, "o_orderkey", "left_semi"), o.join(l, "o_orderkey", "left_anti")
    tag = lambda df, name: df.groupBy("o_orderstatus").agg(F.count(F.lit(1)).alias("n")).withColumn("lines", F.lit(name))
    return tag(with_, "some").unionByName(tag(without, "none"))


def text_profile(spark, d):
    p = read(spark, d, "part")
    return p.select("p_partkey", F.upper("p_name").alias("name"), F.length("p_name").alias("len"), F.split("p_name", " ")[0].alias("first"), F.levenshtein("p_name", "p_type").alias("lev"), F.md5("p_brand").alias("digest"), F.regexp_replace("p_brand", "[0-9]+", "#").alias("shape"))


def price_bins(spark, d):
    p = read(spark, d, "part")
    return p.groupBy(F.floor(F.col("p_retailprice") / 100).cast("long").alias("bin")).agg(F.count(F.lit(1)).alias("n"), F.min("p_size").alias("lo"), F.max("p_size").alias("hi"))


def pivoted(spark, d):
    o = read(spark, d, "orders")
    return o.groupBy("o_orderpriority").pivot("o_orderstatus", ["F", "O", "P"]).agg(F.count(F.lit(1))).na.fill(0).select("o_orderpriority", *(F.col(k).alias(f"n_{k.lower()}") for k in "FOP"))


def embedding_profile(spark, d):
    v = read(spark, d, "embeddings")
    return v.select("vec_id", F.size("embedding").cast("long").alias("dims"), F.size(F.filter("embedding", lambda x: x > 0)).cast("long").alias("positive"))


def sessions(spark, d):
    """Runs of a user's events with gaps of at most six hours."""
    e = read(spark, d, "events").select("user_id", "ts", "event_id")
    own = W.partitionBy("user_id").orderBy("ts", "event_id")
    at = F.unix_micros(F.col("ts").cast("timestamp"))
    gap = at - F.lag(at).over(own) > 6 * 3600 * 1_000_000
    cut = e.withColumn("cut", F.coalesce(gap, F.lit(True)).cast("int"))
    runs = cut.withColumn("run", F.sum("cut").over(own)).groupBy("user_id", "run").agg(F.count(F.lit(1)).alias("n"))
    return runs.groupBy("n").agg(F.count(F.lit(1)).alias("sessions"))


def json_and_arrays(spark, d):
    """Event properties through a schema, maps and arrays."""
    e = read(spark, d, "events").withColumn("m", F.from_json("props", "map<string,bigint>"))
    return e.select("event_id", F.element_at("m", "k").alias("k"), F.size(F.map_keys("m")).cast("long").alias("n_keys"), F.array_join(F.array_sort(F.array("event_type", F.concat(F.lit("u"), F.col("user_id").cast("string")))), "|").alias("pair"))


def top_customers(spark, d):
    """Top three orders of each customer segment by price, with the customer's name."""
    o, c = read(spark, d, "orders"), read(spark, d, "customer")
    own = W.partitionBy("c_mktsegment").orderBy(F.desc("o_totalprice"), "o_orderkey")
    j = o.join(c, o.o_custkey == c.c_custkey).select("c_mktsegment", "c_name", "o_orderkey", "o_totalprice")
    return j.withColumn("place", F.row_number().over(own)).filter("place <= 3").select("c_mktsegment", "c_name", "o_orderkey", "place")


def cube_counts(spark, d):
    l = read(spark, d, "lineitem")
    return l.cube("l_returnflag", "l_linestatus", "l_linenumber").agg(F.count(F.lit(1)).alias("n"), F.grouping_id().cast("long").alias("gid")).groupBy("gid").agg(F.count(F.lit(1)).alias("groups"), F.sum("n").alias("n_rows"))


def running_totals(spark, d):
    """Orders per month, and the running number since the first."""
    m = read(spark, d, "orders").groupBy(F.date_format(F.date_trunc("month", "o_orderdate"), "yyyy-MM").alias("month")).agg(F.count(F.lit(1)).alias("n"))
    return m.withColumn("so_far", F.sum("n").over(W.orderBy("month").rowsBetween(W.unboundedPreceding, 0)))


def star_profile(spark, d):
    """A star join with pushed filters and broadcast of the two fixed-size tables."""
    l, s = read(spark, d, "lineitem").filter("l_quantity < 10").select("l_suppkey", "l_quantity"), read(spark, d, "supplier").select("s_suppkey", "s_nationkey")
    n, r = read(spark, d, "nation"), read(spark, d, "region")
    j = l.join(s, l.l_suppkey == s.s_suppkey).join(F.broadcast(n), F.col("s_nationkey") == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey)
    return j.groupBy("r_name").agg(F.count(F.lit(1)).alias("n"), F.sum(F.col("l_quantity").cast("long")).alias("quantity"))


QUERIES = {
    "range_join_orders": (shipped_within, "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey AND l_shipdate >= o_orderdate AND l_shipdate < o_orderdate + INTERVAL 30 DAYS GROUP BY 1"),
    "asof_join_events": (last_event_before, "SELECT event_id, coalesce(prior_id, -1) AS prior_id FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type <> (SELECT min(event_type) FROM events) THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS prior_id FROM events) WHERE event_type = (SELECT min(event_type) FROM events)"),
    "event_profile": (interval_profile, "SELECT strftime(date_trunc('day', ts), '%Y-%m-%d') AS day, CAST(hour(ts) AS INTEGER) AS hour, count(*) AS n, count(DISTINCT user_id) AS users, CAST(sum(CAST(json_extract_string(props, '$.k') AS BIGINT)) AS BIGINT) AS sum_k FROM events GROUP BY 1, 2"),
    "window_ranks_orders": (ranks, "SELECT * FROM (SELECT o_orderkey, o_orderpriority, CAST(row_number() OVER w AS INTEGER) AS rn, lag(o_orderkey, 1, -1) OVER w AS above, CAST(ntile(4) OVER w AS INTEGER) AS quarter FROM orders WINDOW w AS (PARTITION BY o_orderpriority ORDER BY o_totalprice DESC, o_orderkey)) WHERE rn <= 20"),
    "set_operations_nations": (set_operations, "SELECT 'both' AS part, k FROM (SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL SELECT 'customers', k FROM (SELECT c_nationkey AS k FROM customer EXCEPT SELECT s_nationkey FROM supplier) UNION ALL SELECT 'suppliers', k FROM (SELECT s_nationkey AS k FROM supplier EXCEPT SELECT c_nationkey FROM customer)"),
    "rollup_lineitem": (rollup_revenue, "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity, CAST(GROUPING_ID(l_returnflag, l_linestatus) AS BIGINT) AS gid FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)"),
    "semi_anti_orders": (semi_anti, "SELECT o_orderstatus, count(*) AS n, 'some' AS lines FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem) GROUP BY 1 UNION ALL SELECT o_orderstatus, count(*), 'none' FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem) GROUP BY 1"),
    "text_profile_part": (text_profile, "SELECT p_partkey, upper(p_name) AS name, CAST(length(p_name) AS INTEGER) AS len, string_split(p_name, ' ')[1] AS first, CAST(levenshtein(p_name, p_type) AS INTEGER) AS lev, md5(p_brand) AS digest, regexp_replace(p_brand, '[0-9]+', '#', 'g') AS shape FROM part"),
    "price_bins_part": (price_bins, "SELECT CAST(floor(p_retailprice / 100) AS BIGINT) AS bin, count(*) AS n, min(p_size) AS lo, max(p_size) AS hi FROM part GROUP BY 1"),
    "pivot_orders": (pivoted, "SELECT o_orderpriority, count(*) FILTER (o_orderstatus = 'F') AS n_f, count(*) FILTER (o_orderstatus = 'O') AS n_o, count(*) FILTER (o_orderstatus = 'P') AS n_p FROM orders GROUP BY 1"),
    "embedding_profile": (embedding_profile, "SELECT vec_id, CAST(len(embedding) AS BIGINT) AS dims, CAST(len(list_filter(embedding, lambda x: x > 0)) AS BIGINT) AS positive FROM embeddings"),
    "sessions_events": (sessions, "WITH c AS (SELECT user_id, ts, event_id, CASE WHEN lag(ts) OVER w IS NULL OR epoch_us(ts) - epoch_us(lag(ts) OVER w) > 21600000000 THEN 1 ELSE 0 END AS cut FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), r AS (SELECT user_id, sum(cut) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS run FROM c), n AS (SELECT user_id, run, count(*) AS n FROM r GROUP BY 1, 2) SELECT n, count(*) AS sessions FROM n GROUP BY 1"),
    "json_arrays_events": (json_and_arrays, "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(len(json_keys(props)) AS BIGINT) AS n_keys, CASE WHEN event_type < 'u' || user_id THEN event_type || '|u' || user_id ELSE 'u' || user_id || '|' || event_type END AS pair FROM events"),
    "top_orders_by_segment": (top_customers, "SELECT c_mktsegment, c_name, o_orderkey, CAST(place AS INTEGER) AS place FROM (SELECT c_mktsegment, c_name, o_orderkey, row_number() OVER (PARTITION BY c_mktsegment ORDER BY o_totalprice DESC, o_orderkey) AS place FROM orders JOIN customer ON o_custkey = c_custkey) WHERE place <= 3"),
    "cube_counts_lineitem": (cube_counts, "SELECT gid, count(*) AS groups, CAST(sum(n) AS BIGINT) AS n_rows FROM (SELECT CAST(GROUPING_ID(l_returnflag, l_linestatus, l_linenumber) AS BIGINT) AS gid, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus, l_linenumber)) GROUP BY gid"),
    "running_totals_orders": (running_totals, "SELECT month, n, CAST(sum(n) OVER (ORDER BY month) AS BIGINT) AS so_far FROM (SELECT strftime(o_orderdate, '%Y-%m') AS month, count(*) AS n FROM orders GROUP BY 1)"),
    "star_profile": (star_profile, "SELECT r_name, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey WHERE l_quantity < 10 GROUP BY 1"),
}
