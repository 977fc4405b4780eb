"""Queries: the surrounding relational operators on the given tables."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from ..sources.builders import table
from .base import query, r6


@query("rel_filter_project", "SELECT l_orderkey, l_partkey, l_quantity FROM lineitem WHERE l_returnflag = 'R' AND l_discount >= 0.08 AND l_shipdate >= TIMESTAMP '1995-01-01'")
def rel_filter_project(spark, d):
    return table(spark, d, "lineitem").where("l_returnflag = 'R' AND l_discount >= 0.08 AND l_shipdate >= TIMESTAMP '1995-01-01'").select("l_orderkey", "l_partkey", "l_quantity")


@query("rel_broadcast_join", "SELECT n_name, count(*) AS customers, round(sum(c_acctbal), 2) AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def rel_broadcast_join(spark, d):
    nation = F.broadcast(table(spark, d, "nation"))  # 25 rows by definition
    rows = table(spark, d, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
    return rows.groupBy("n_name").agg(F.count(F.lit(1)).alias("customers"), F.round(F.sum("c_acctbal"), 2).alias("balance"))


@query("rel_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderpriority = '1-URGENT')")
def rel_semi(spark, d):
    urgent = table(spark, d, "orders").where("o_orderpriority = '1-URGENT'").select(F.col("o_custkey").alias("c_custkey"))
    return table(spark, d, "customer").select("c_custkey").join(urgent, "c_custkey", "left_semi")


@query("rel_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
def rel_anti(spark, d):
    return table(spark, d, "customer").select("c_custkey").join(table(spark, d, "orders").select(F.col("o_custkey").alias("c_custkey")), "c_custkey", "left_anti")


@query("rel_range_join", "SELECT k AS eps, count(*) AS admitted FROM range(1, 9) t(k) JOIN customer ON 1 + floor(abs(c_acctbal))::BIGINT % 8 >= k GROUP BY 1")
def rel_range_join(spark, d):
    eps = F.broadcast(spark.range(1, 9).withColumnRenamed("id", "eps"))  # eight rows
    limit = table(spark, d, "customer").select((F.floor(F.abs("c_acctbal")) % 8 + 1).alias("limit")).groupBy("limit").agg(F.count(F.lit(1)).alias("c"))
    return limit.join(eps, F.col("limit") >= F.col("eps")).groupBy("eps").agg(F.sum("c").alias("admitted"))


_CUT = "TIMESTAMP '2024-01-15 00:00:00'"


@query("rel_asof", f"SELECT user_id, max(ts) AS last_ts, count(*) AS events FROM events WHERE ts < {_CUT} GROUP BY 1")
def rel_asof(spark, d):
    """The latest report of each user before a time."""
    return table(spark, d, "events").where(f"ts < {_CUT}").groupBy("user_id").agg(F.max("ts").alias("last_ts"), F.count(F.lit(1)).alias("events"))


@query("rel_interval_join", "SELECT x.event_id AS a, y.event_id AS b FROM events x JOIN events y ON x.user_id = y.user_id AND x.event_type = y.event_type AND y.ts > x.ts AND y.ts <= x.ts + INTERVAL 10 MINUTE")
def rel_interval_join(spark, d):
    e = table(spark, d, "events").select("event_id", "user_id", "event_type", "ts")
    x, y = e.alias("x"), e.alias("y")
    near = (F.col("y.ts") > F.col("x.ts")) & (F.col("y.ts") <= F.col("x.ts") + F.expr("INTERVAL 10 MINUTE"))
    return x.join(y, (F.col("x.user_id") == F.col("y.user_id")) & (F.col("x.event_type") == F.col("y.event_type")) & near).select(F.col("x.event_id").alias("a"), F.col("y.event_id").alias("b"))


_SETS = "SELECT l_returnflag, l_linestatus, count(*) AS lines, round(sum(l_quantity), 2) AS quantity FROM lineitem GROUP BY "


def _grouped(df):
    return df.agg(F.count(F.lit(1)).alias("lines"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@query("rel_cube", _SETS + "CUBE (l_returnflag, l_linestatus)")
def rel_cube(spark, d):
    return _grouped(table(spark, d, "lineitem").cube("l_returnflag", "l_linestatus"))


@query("rel_rollup", _SETS + "ROLLUP (l_returnflag, l_linestatus)")
def rel_rollup(spark, d):
    return _grouped(table(spark, d, "lineitem").rollup("l_returnflag", "l_linestatus"))


@query("rel_grouping_sets", _SETS + "GROUPING SETS ((l_returnflag), (l_linestatus))")
def rel_grouping_sets(spark, d):
    flag, status = F.col("l_returnflag"), F.col("l_linestatus")
    return _grouped(table(spark, d, "lineitem").groupingSets([[flag], [status]], flag, status))


@query("rel_distinct_agg", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY 1")
def rel_distinct_agg(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_partkey").alias("parts"), F.countDistinct("l_suppkey").alias("suppliers"))


@query("rel_rank_window", "SELECT c_custkey, c_nationkey, place::INTEGER AS place FROM (SELECT c_custkey, c_nationkey, rank() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS place FROM customer) WHERE place <= 3")
def rel_rank_window(spark, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return table(spark, d, "customer").select("c_custkey", "c_nationkey", F.rank().over(w).alias("place")).where("place <= 3")


@query("rel_running_window", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS UNBOUNDED PRECEDING), 2) AS running FROM orders")
def rel_running_window(spark, d):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, d, "orders").select("o_orderkey", F.round(F.sum("o_totalprice").over(w), 2).alias("running"))


@query("rel_lag", "SELECT event_id, (epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)))::BIGINT AS gap FROM events")
def rel_lag(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, d, "events").select("event_id", (F.unix_micros(F.col("ts").cast("timestamp")) - F.unix_micros(F.lag("ts").over(w).cast("timestamp"))).alias("gap"))


@query("rel_topk", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def rel_topk(spark, d):
    return table(spark, d, "orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20)


_KEYS = ("SELECT DISTINCT c_nationkey AS k FROM customer", "SELECT DISTINCT s_nationkey AS k FROM supplier")


def _nations(spark, d):
    return table(spark, d, "customer").select(F.col("c_nationkey").alias("k")).distinct(), table(spark, d, "supplier").select(F.col("s_nationkey").alias("k")).distinct()


@query("rel_union", f"{_KEYS[0]} UNION {_KEYS[1]}")
def rel_union(spark, d):
    a, b = _nations(spark, d)
    return a.union(b).distinct()


@query("rel_intersect", f"{_KEYS[0]} INTERSECT {_KEYS[1]}")
def rel_intersect(spark, d):
    a, b = _nations(spark, d)
    return a.intersect(b)


@query("rel_except", f"{_KEYS[0]} EXCEPT {_KEYS[1]}")
def rel_except(spark, d):
    a, b = _nations(spark, d)
    return a.subtract(b)


@query("rel_pivot", "SELECT o_orderstatus, count(*) FILTER (o_orderpriority = '1-URGENT') AS urgent, count(*) FILTER (o_orderpriority = '5-LOW') AS low FROM orders GROUP BY 1")
def rel_pivot(spark, d):
    rows = table(spark, d, "orders").groupBy("o_orderstatus").pivot("o_orderpriority", ["1-URGENT", "5-LOW"]).count()
    return rows.select("o_orderstatus", F.coalesce("1-URGENT", F.lit(0)).alias("urgent"), F.coalesce("5-LOW", F.lit(0)).alias("low"))


@query("rel_array_fn", "SELECT vec_id, len(embedding) AS size, round(list_aggregate(embedding::DOUBLE[], 'max'), 6) AS top FROM embeddings")
def rel_array_fn(spark, d):
    e = F.col("embedding").cast("array<double>")
    return table(spark, d, "embeddings").select("vec_id", F.size(e).cast("long").alias("size"), r6(F.array_max(e), "top"))


@query("rel_date_fn", "SELECT year(o_orderdate)::INTEGER AS y, month(o_orderdate)::INTEGER AS m, count(*) AS orders FROM orders GROUP BY 1, 2")
def rel_date_fn(spark, d):
    return table(spark, d, "orders").groupBy(F.year("o_orderdate").alias("y"), F.month("o_orderdate").alias("m")).agg(F.count(F.lit(1)).alias("orders"))


@query("rel_string_fn", "SELECT p_partkey, upper(p_brand) AS brand, length(p_name) AS chars, md5(p_type) AS kind FROM part")
def rel_string_fn(spark, d):
    return table(spark, d, "part").select("p_partkey", F.upper("p_brand").alias("brand"), F.length("p_name").cast("long").alias("chars"), F.md5("p_type").alias("kind"))


@query("rel_tumbling", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS events FROM events GROUP BY 1, 2")
def rel_tumbling(spark, d):
    rows = table(spark, d, "events").groupBy(F.window("ts", "1 hour").alias("w"), "event_type").agg(F.count(F.lit(1)).alias("events"))
    return rows.select(F.col("w.start").alias("start"), "event_type", "events")


@query("rel_sliding", "SELECT start, count(*) AS events FROM (SELECT unnest([time_bucket(INTERVAL 1 HOUR, ts), time_bucket(INTERVAL 1 HOUR, ts) - INTERVAL 1 HOUR]) AS start FROM events) GROUP BY 1")
def rel_sliding(spark, d):
    return table(spark, d, "events").groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("events")).select(F.col("w.start").alias("start"), "events")


@query("rel_session", "SELECT user_id, min(ts) AS start, count(*) AS events FROM (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN ts < lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s")
def rel_session(spark, d):
    rows = table(spark, d, "events").groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("events"))
    return rows.select("user_id", F.col("w.start").alias("start"), "events")


@query("rel_json_props", "SELECT event_type, count(json_extract_string(props, '$.k')) AS keyed, count(*) AS events FROM events GROUP BY 1")
def rel_json_props(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.count(F.get_json_object("props", "$.k")).alias("keyed"), F.count(F.lit(1)).alias("events"))
