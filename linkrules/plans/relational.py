"""Surrounding relational operators, stated once in SQL that both engines read.

Money is summed in whole cents, so that the order of a sum cannot change it.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from linkrules.operators.temporal import asof_join, interval_join
from linkrules.sources.tables import table

CENTS = "CAST(round({0} * 100) AS BIGINT)"
STATEMENTS = {
    "join_hash": "SELECT n_name, count(*) AS customers FROM {customer} JOIN {nation} ON c_nationkey = n_nationkey GROUP BY n_name",
    "join_semi": "SELECT c_custkey FROM {customer} WHERE EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey)",
    "join_anti": "SELECT c_custkey FROM {customer} WHERE NOT EXISTS (SELECT 1 FROM {orders} WHERE o_custkey = c_custkey)",
    "join_full": "SELECT c.k AS ck, s.k AS sk FROM (SELECT c_nationkey AS k FROM {customer} WHERE c_custkey % 7 = 0 GROUP BY c_nationkey) c FULL JOIN (SELECT s_nationkey AS k FROM {supplier} GROUP BY s_nationkey) s ON c.k = s.k",
    "join_theta": "SELECT a.s_suppkey AS u, b.s_suppkey AS v FROM {supplier} a JOIN {supplier} b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey",
    "join_lateral": "SELECT c_custkey, o_orderkey FROM {customer}, LATERAL (SELECT o_orderkey FROM {orders} WHERE o_custkey = c_custkey ORDER BY o_totalprice DESC, o_orderkey LIMIT 2) t",
    "agg_distinct": "SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers FROM {orders} GROUP BY o_orderpriority",
    "agg_conditional": f"SELECT l_shipmode_, sum(CASE WHEN l_discount > 0.05 THEN 1 ELSE 0 END) AS high, sum({CENTS.format('l_extendedprice')}) AS cents FROM (SELECT *, l_returnflag AS l_shipmode_ FROM {{lineitem}}) t GROUP BY l_shipmode_",
    "agg_rollup": f"SELECT l_returnflag, l_linestatus, sum({CENTS.format('l_extendedprice')}) AS cents FROM {{lineitem}} GROUP BY ROLLUP (l_returnflag, l_linestatus)",
    "agg_cube": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM {lineitem} GROUP BY CUBE (l_returnflag, l_linestatus)",
    "agg_grouping_sets": "SELECT l_returnflag, l_linestatus, count(*) AS n FROM {lineitem} GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))",
    "agg_pivot": "SELECT o_orderpriority, count(CASE WHEN o_orderstatus = 'F' THEN 1 END) AS f, count(CASE WHEN o_orderstatus = 'O' THEN 1 END) AS o, count(CASE WHEN o_orderstatus = 'P' THEN 1 END) AS p FROM {orders} GROUP BY o_orderpriority",
    "win_rank": "SELECT o_orderkey, rank() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC) AS r, dense_rank() OVER (PARTITION BY o_custkey ORDER BY o_orderpriority) AS d FROM {orders}",
    "win_ntile": "SELECT o_orderkey, ntile(4) OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice, o_orderkey) AS band FROM {orders}",
    "win_lag": "SELECT o_orderkey, lag(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS before, lead(o_orderkey) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey) AS after FROM {orders}",
    "win_frame": f"SELECT o_orderkey, sum({CENTS.format('o_totalprice')}) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS cents FROM {{orders}}",
    "win_range": "SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 2 PRECEDING AND 2 FOLLOWING) AS near FROM {part}",
    "topk": "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 10",
    "best_per_group": "SELECT o_custkey, o_orderkey FROM (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM {orders}) t WHERE r = 1",
    "set_union": "SELECT c_nationkey AS k FROM {customer} UNION SELECT s_nationkey FROM {supplier}",
    "set_intersect": "SELECT c_nationkey AS k FROM {customer} INTERSECT SELECT s_nationkey FROM {supplier}",
    "set_except": "SELECT n_nationkey AS k FROM {nation} EXCEPT SELECT s_nationkey FROM {supplier}",
    "set_except_all": "SELECT c_nationkey AS k FROM {customer} EXCEPT ALL SELECT s_nationkey FROM {supplier}",
    "str_functions": "SELECT p_partkey, lower(p_name) AS low, trim(p_brand) AS brand, translate(p_type, 'aeiou', 'AEIOU') AS type_, substring(p_name, 2, 5) AS part_, md5(p_name) AS m, length(p_name) AS n FROM {part}",
    "date_functions": "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m , quarter(o_orderdate) AS q, day(o_orderdate) AS dom FROM {orders}",
    "math_functions": "SELECT c_custkey, CAST(round(1e6 * exp(-abs(c_acctbal) / 10000)) AS BIGINT) AS e6, greatest(c_acctbal, 0) AS hi, least(c_acctbal, 0) AS lo FROM {customer}",
    "json_props": "SELECT event_type, count(*) AS n, sum(k) AS total FROM (SELECT event_type, CAST({json} AS BIGINT) AS k FROM {events}) t GROUP BY event_type",
    "quality_nulls": "SELECT count(*) AS n, count(DISTINCT c_name) AS names, count(*) - count(c_acctbal) AS no_balance FROM {customer}",
}
_TABLES = re.compile(r"\{(\w+)\}")
_JSON = {"spark": "get_json_object(props, '$.k')", "duckdb": "json_extract(props, '$.k')"}


def _statement(sql: str):
    def run(spark: SparkSession, d: str) -> DataFrame:
        text = sql.replace("{json}", _JSON["spark"])
        return spark.sql(text, **{t: table(spark, d, t) for t in set(_TABLES.findall(text))})

    return run


def asof_events(spark: SparkSession, d: str) -> DataFrame:
    """Each click with the latest earlier view of the same user."""
    e = table(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    kinds = ("click", "view")
    left = e.where(F.col("event_type") == kinds[0]).select("user_id", "ts", "event_id")
    right = e.where(F.col("event_type") == kinds[1]).select("user_id", "ts", F.col("event_id").alias("seen"))
    return asof_join(left, right, ["user_id"], "ts", ["seen"]).select("event_id", "seen")


def interval_events(spark: SparkSession, d: str) -> DataFrame:
    """Pairs of events of one user at most an hour apart, the later one of another type."""
    e = table(spark, d, "events").select("event_id", "user_id", "ts", "event_type")
    a = e.select("user_id", F.col("ts").alias("at"), F.col("event_id").alias("u"), F.col("event_type").alias("x"))
    b = e.select("user_id", F.col("ts").alias("then"), F.col("event_id").alias("v"), F.col("event_type").alias("y"))
    return interval_join(a, b, ["user_id"], "at", "then", 3600).where("x <> y").select("u", "v")


def lateral_orders(spark: SparkSession, d: str) -> DataFrame:
    """Each customer with its two dearest orders.

    Spark turns the LIMIT of a lateral subquery into a row number without an order of its own, after a sort that a shuffle
    undoes, so the rows it keeps depend on the order in which blocks arrive. Here the window holds the order.
    """
    order = W.partitionBy("o_custkey").orderBy(F.desc_nulls_last("o_totalprice"), F.asc_nulls_last("o_orderkey"))
    first = table(spark, d, "orders").select("o_custkey", "o_orderkey", F.row_number().over(order).alias("n")).where("n <= 2")
    return table(spark, d, "customer").join(first, F.col("c_custkey") == F.col("o_custkey")).select("c_custkey", "o_orderkey")


def queries() -> dict:
    return {f"rel_{n}": _statement(s) for n, s in STATEMENTS.items()} | {"rel_join_lateral": lateral_orders, "rel_join_asof": asof_events, "rel_join_interval": interval_events}


def oracle_sql() -> dict[str, str]:
    out = {f"rel_{n}": _TABLES.sub(r"\1", s.replace("{json}", _JSON["duckdb"])) for n, s in STATEMENTS.items()}
    out["rel_join_asof"] = """SELECT event_id, seen FROM (SELECT l.event_id, r.event_id AS seen, row_number() OVER (PARTITION BY l.event_id ORDER BY r.ts DESC, r.event_id DESC) AS n
      FROM (SELECT * FROM events WHERE event_type = 'click') l LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') r ON r.user_id = l.user_id AND r.ts <= l.ts) WHERE n = 1"""
    out["rel_join_interval"] = """SELECT a.event_id AS u, b.event_id AS v FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND epoch_us(b.ts) - epoch_us(a.ts) <= 3600000000 AND a.event_type <> b.event_type"""
    return out
