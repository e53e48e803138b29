"""Relational operators around the join, on the given tables: each a thin DataFrame plan with its SQL twin."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

Q = dict[str, tuple[Callable[[SparkSession, str], DataFrame], str]]
REGISTRY: Q = {}


def query(sql: str):
    def add(f):
        REGISTRY[f.__name__] = (f, sql)
        return f

    return add


def _t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


@query("SELECT p_partkey, p_name, p_size FROM part WHERE p_size BETWEEN 10 AND 20 AND p_name LIKE '%bolt' AND p_brand IS NOT NULL")
def q_rel_scan_filter(spark, d):
    return _t(spark, d, "part").where(F.col("p_size").between(10, 20) & F.col("p_name").endswith("bolt") & F.col("p_brand").isNotNull()).select("p_partkey", "p_name", "p_size")


@query("SELECT o_orderkey, count(*) AS lines, round(sum(l_extendedprice * (1 - l_discount)), 6) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE o_orderstatus = 'F' GROUP BY o_orderkey")
def q_rel_join_merge(spark, d):
    o = _t(spark, d, "orders").where("o_orderstatus = 'F'").select("o_orderkey")
    j = _t(spark, d, "lineitem").join(o.hint("merge"), F.col("l_orderkey") == F.col("o_orderkey"))
    return j.groupBy("o_orderkey").agg(F.count("*").alias("lines"), F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 6).alias("revenue"))


@query("SELECT c_mktsegment, count(*) AS orders FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def q_rel_join_hash(spark, d):
    return _t(spark, d, "orders").join(_t(spark, d, "customer").hint("shuffle_hash"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("orders"))


@query("SELECT n_name, r_name, count(*) AS suppliers FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY n_name, r_name")
def q_rel_join_broadcast(spark, d):
    # nation and region have a fixed number of rows
    places = F.broadcast(_t(spark, d, "nation").join(F.broadcast(_t(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey")))
    return _t(spark, d, "supplier").join(places, F.col("s_nationkey") == F.col("n_nationkey")).groupBy("n_name", "r_name").agg(F.count("*").alias("suppliers"))


@query("SELECT a.p_name AS a, b.p_name AS b FROM (SELECT DISTINCT p_name FROM part) a JOIN (SELECT DISTINCT p_name FROM part) b ON length(b.p_name) BETWEEN length(a.p_name) AND length(a.p_name) + 1 AND a.p_name < b.p_name")
def q_rel_band_join(spark, d):
    p = _t(spark, d, "part").select("p_name").distinct()
    a = p.select(F.col("p_name").alias("a"), F.explode(F.sequence(F.char_length("p_name"), F.char_length("p_name") + 1)).alias("n"))
    return a.join(p.select(F.col("p_name").alias("b"), F.char_length("p_name").alias("n")), "n").where("a < b").select("a", "b")


@query("SELECT a.event_id AS purchase, count(*) AS clicks FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 1 DAY AND a.ts WHERE a.event_type = 'purchase' AND b.event_type = 'click' GROUP BY a.event_id")
def q_rel_interval_join(spark, d):
    e = _t(spark, d, "events")
    day = lambda ts: F.floor(F.unix_timestamp(ts) / 86400)  # noqa: E731  an equal key: the day itself and the one before
    a = e.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", F.col("ts").alias("at"), F.explode(F.sequence(day(F.col("ts")) - 1, day(F.col("ts")))).alias("day"))
    b = e.where("event_type = 'click'").select("user_id", "ts", day(F.col("ts")).alias("day"))
    met = a.join(b, ["user_id", "day"]).where(F.col("ts").between(F.col("at") - F.expr("INTERVAL 1 DAY"), F.col("at")))
    return met.groupBy("purchase").agg(F.count("*").alias("clicks"))


@query("SELECT a.event_id, b.event_id AS before_id FROM events a ASOF LEFT JOIN (SELECT event_id, user_id, ts FROM events WHERE event_type = 'view') b ON a.user_id = b.user_id AND a.ts >= b.ts WHERE a.event_type = 'error'")
def q_rel_asof(spark, d):
    e = _t(spark, d, "events")
    both = e.where("event_type in ('view', 'error')").select("user_id", "ts", "event_id", (F.col("event_type") == "view").alias("is_view"))
    last = F.last(F.when(F.col("is_view"), F.col("event_id")), ignorenulls=True).over(Window.partitionBy("user_id").orderBy("ts", F.desc("is_view")))
    return both.withColumn("before_id", last).where(~F.col("is_view")).select("event_id", "before_id")


@query("SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 100000)")
def q_rel_semi(spark, d):
    return _t(spark, d, "customer").join(_t(spark, d, "orders").where("o_totalprice > 100000"), F.col("c_custkey") == F.col("o_custkey"), "left_semi").select("c_custkey")


@query("SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def q_rel_anti(spark, d):
    return _t(spark, d, "customer").join(_t(spark, d, "orders").where("o_totalprice > 300000"), F.col("c_custkey") == F.col("o_custkey"), "left_anti").select("c_custkey")


@query("SELECT c_custkey, s_suppkey FROM customer FULL OUTER JOIN supplier ON c_custkey = 2 * s_suppkey + 7 AND c_nationkey <> s_nationkey")
def q_rel_outer(spark, d):
    met = (F.col("c_custkey") == 2 * F.col("s_suppkey") + 7) & (F.col("c_nationkey") != F.col("s_nationkey"))
    return _t(spark, d, "customer").join(_t(spark, d, "supplier"), met, "full").select("c_custkey", "s_suppkey")


@query("SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS qty, round(avg(l_discount), 6) AS disc, min(l_tax) AS low, max(l_tax) AS high, count(DISTINCT l_suppkey) AS supps FROM lineitem GROUP BY l_returnflag, l_linestatus")
def q_rel_aggregate(spark, d):
    return _t(spark, d, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("qty"), F.round(F.avg("l_discount"), 6).alias("disc"), F.min("l_tax").alias("low"), F.max("l_tax").alias("high"), F.countDistinct("l_suppkey").alias("supps"))


_G = "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY "


@query(_G + "ROLLUP (l_returnflag, l_linestatus)")
def q_rel_rollup(spark, d):
    return _t(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query(_G + "CUBE (l_returnflag, l_linestatus)")
def q_rel_cube(spark, d):
    return _t(spark, d, "lineitem").cube("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"))


@query(_G + "GROUPING SETS ((l_returnflag), (l_linestatus), ())")
def q_rel_grouping_sets(spark, d):
    flag, status = F.col("l_returnflag"), F.col("l_linestatus")
    return _t(spark, d, "lineitem").groupingSets([[flag], [status], []], flag, status).agg(F.count("*").alias("n"))


@query("SELECT o_orderstatus, count(*) FILTER (o_orderpriority LIKE '1%') AS urgent, count(*) FILTER (o_orderpriority NOT LIKE '1%') AS other FROM orders GROUP BY o_orderstatus")
def q_rel_pivot(spark, d):
    kind = F.when(F.col("o_orderpriority").startswith("1"), "urgent").otherwise("other")
    return _t(spark, d, "orders").withColumn("kind", kind).groupBy("o_orderstatus").pivot("kind", ["urgent", "other"]).count().na.fill(0, ["urgent", "other"])


@query("SELECT event_id, row_number() OVER w AS nth, ts - lag(ts) OVER w > INTERVAL 1 DAY AS rested, round(sum(value) OVER (w ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS last3 FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def q_rel_windows(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return _t(spark, d, "events").select("event_id", F.row_number().over(w).cast("long").alias("nth"), (F.col("ts") - F.lag("ts").over(w) > F.expr("INTERVAL 1 DAY")).alias("rested"), F.round(F.sum("value").over(w.rowsBetween(-2, 0)), 4).alias("last3"))


@query("SELECT s_suppkey, rank() OVER (PARTITION BY s_nationkey ORDER BY s_acctbal DESC, s_suppkey) AS r, dense_rank() OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) AS dr, ntile(2) OVER (PARTITION BY s_nationkey ORDER BY s_suppkey) AS half FROM supplier")
def q_rel_ranks(spark, d):
    by = Window.partitionBy("s_nationkey")
    return _t(spark, d, "supplier").select("s_suppkey", F.rank().over(by.orderBy(F.desc("s_acctbal"), "s_suppkey")).cast("long").alias("r"), F.dense_rank().over(by.orderBy("s_suppkey")).cast("long").alias("dr"), F.ntile(2).over(by.orderBy("s_suppkey")).cast("long").alias("half"))


@query("SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10")
def q_rel_topk(spark, d):
    return _t(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(10)


@query("SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier")
def q_rel_intersect(spark, d):
    return _t(spark, d, "customer").select(F.col("c_nationkey").alias("k")).intersect(_t(spark, d, "supplier").select("s_nationkey"))


@query("SELECT c_nationkey AS k FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier")
def q_rel_except_all(spark, d):
    return _t(spark, d, "customer").select(F.col("c_nationkey").alias("k")).exceptAll(_t(spark, d, "supplier").select("s_nationkey"))


@query("SELECT n_name AS name FROM nation UNION ALL SELECT r_name FROM region")
def q_rel_union(spark, d):
    return _t(spark, d, "nation").select(F.col("n_name").alias("name")).unionByName(_t(spark, d, "region").select(F.col("r_name").alias("name")))


@query("SELECT p_partkey, upper(p_name) AS u, length(p_name) AS n, translate(p_name, 'aeiou', '12345') AS t, substr(p_name, 2, 3) AS s, levenshtein(p_name, 'blue bolt') AS ed, split_part(p_name, ' ', 1) AS first_word FROM part")
def q_rel_strings(spark, d):
    n = F.col("p_name")
    return _t(spark, d, "part").select("p_partkey", F.upper(n).alias("u"), F.char_length(n).cast("long").alias("n"), F.translate(n, "aeiou", "12345").alias("t"), F.substring(n, 2, 3).alias("s"), F.levenshtein(n, F.lit("blue bolt")).cast("long").alias("ed"), F.split_part(n, F.lit(" "), F.lit(1)).alias("first_word"))


@query("SELECT date_trunc('month', o_orderdate) AS month, count(*) AS n, min(date_diff('day', TIMESTAMP '1992-01-01', o_orderdate)) AS first_day FROM orders GROUP BY 1")
def q_rel_dates(spark, d):
    return _t(spark, d, "orders").groupBy(F.date_trunc("month", "o_orderdate").alias("month")).agg(F.count("*").alias("n"), F.min(F.date_diff("o_orderdate", F.lit("1992-01-01").cast("date"))).cast("long").alias("first_day"))


@query("SELECT l_returnflag, round(exp(sum(ln(1 - l_discount)) / count(*)), 9) AS geo, round(max(pow(l_tax, 2)), 9) AS sq, round(max(greatest(l_tax, l_discount)), 9) AS g FROM lineitem GROUP BY l_returnflag")
def q_rel_math(spark, d):
    return _t(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.exp(F.sum(F.log(1 - F.col("l_discount"))) / F.count("*")), 9).alias("geo"), F.round(F.max(F.pow("l_tax", F.lit(2))), 9).alias("sq"), F.round(F.max(F.greatest("l_tax", "l_discount")), 9).alias("g"))


@query("SELECT vec_id, len(embedding) AS n, round(list_sum(list_transform(embedding, lambda x: CAST(x AS DOUBLE) * CAST(x AS DOUBLE))), 6) AS sq, len(list_filter(embedding, lambda x: x > 0)) AS positive FROM embeddings")
def q_rel_arrays(spark, d):
    e = F.col("embedding")
    return _t(spark, d, "embeddings").select("vec_id", F.size(e).cast("long").alias("n"), F.round(F.aggregate(F.transform(e, lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda t, x: t + x), 6).alias("sq"), F.size(F.filter(e, lambda x: x > 0)).cast("long").alias("positive"))


@query("SELECT c, count(*) AS n FROM (SELECT unnest(string_split(p_name, '')) AS c FROM part) GROUP BY c")
def q_rel_explode(spark, d):
    return _t(spark, d, "part").select(F.explode(F.filter(F.split("p_name", ""), lambda c: c != "")).alias("c")).groupBy("c").agg(F.count("*").alias("n"))


@query("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def q_rel_json(spark, d):
    return _t(spark, d, "events").select("event_id", F.from_json("props", "k long")["k"].alias("k"))


@query("SELECT event_type, count(DISTINCT user_id) AS n, true AS near FROM events GROUP BY event_type")
def q_rel_approx_distinct(spark, d):
    """The exact number, and whether the sketch comes within a tenth of it."""
    g = _t(spark, d, "events").groupBy("event_type").agg(F.countDistinct("user_id").alias("n"), F.approx_count_distinct("user_id", 0.02).alias("approx"))
    return g.select("event_type", "n", ((F.col("approx") > 0.9 * F.col("n")) & (F.col("approx") < 1.1 * F.col("n"))).alias("near"))


@query("SELECT event_type, quantile_disc(value, 0.5) AS mid, quantile_disc(value, 0.9) AS high FROM events GROUP BY event_type")
def q_rel_percentiles(spark, d):
    """Percentiles by the sketch at an accuracy beyond the number of rows, where it is exact."""
    return _t(spark, d, "events").groupBy("event_type").agg(F.percentile_approx("value", 0.5, 1_000_000).alias("mid"), F.percentile_approx("value", 0.9, 1_000_000).alias("high"))
