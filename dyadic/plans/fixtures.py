"""Cubes of the given tables: Spark cells and the SQL that defines the same cells."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from dyadic.operators import cells
from dyadic.plans.spec import CubeSpec

SPECS = {
    "v_hour": CubeSpec.of(10, b=3),
    "v_minute": CubeSpec.of(16, b=4),
    "v_day": CubeSpec.of(12, b=4),
    "c_2d": CubeSpec.of(10, 3, b=2),
    "c_2d_sq": CubeSpec.of(4, 4, b=2),
    "c_3d_sq": CubeSpec.of(3, 3, 3, b=1),
    "c_3d_month": CubeSpec.of(3, 3, 12, b=2),
    "c_4d": CubeSpec.of(4, 4, 4, 4, b=2),
    "c_star": CubeSpec.of(5, 3, 7, b=2),
}

_HOUR = "date_diff('hour', TIMESTAMP '2024-01-01', ts)"
_DAY = "date_diff('day', TIMESTAMP '1995-01-01', l_shipdate)"
_MONTH = "((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1)"
EVENT_TYPES = "(SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS code FROM (SELECT DISTINCT event_type FROM events)) t"
CELLS_SQL = {
    "v_hour": f"SELECT {_HOUR} AS x0, count(*) AS v FROM events GROUP BY ALL",
    "v_minute": "SELECT date_diff('minute', TIMESTAMP '2024-01-01', ts) AS x0, count(*) AS v FROM events GROUP BY ALL",
    "v_day": f"SELECT {_DAY} AS x0, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS v FROM lineitem GROUP BY ALL",
    "c_2d": f"SELECT {_HOUR} AS x0, t.code AS x1, count(*) AS v FROM events JOIN {EVENT_TYPES} USING (event_type) GROUP BY ALL",
    "c_2d_sq": f"SELECT user_id % 16 AS x0, {_HOUR} % 16 AS x1, count(*) AS v FROM events GROUP BY ALL",
    "c_3d_sq": f"SELECT user_id % 8 AS x0, {_HOUR} % 8 AS x1, t.code AS x2, count(*) AS v FROM events JOIN {EVENT_TYPES} USING (event_type) GROUP BY ALL",
    "c_3d_month": f"SELECT l_suppkey % 8 AS x0, l_partkey % 8 AS x1, {_MONTH} * 32 + day(l_shipdate) - 1 AS x2, count(*) AS v FROM lineitem GROUP BY ALL",
    "c_4d": f"SELECT {_DAY} // 160 AS x0, l_partkey % 16 AS x1, l_suppkey % 16 AS x2, (CAST(l_quantity AS BIGINT) - 1) // 4 AS x3, count(*) AS v FROM lineitem GROUP BY ALL",
    "c_star": "SELECT CAST(c_nationkey AS BIGINT) AS x0, p.code AS x1, (year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS x2, CAST(sum(CAST(round(o_totalprice * 100) AS BIGINT)) AS BIGINT) AS v FROM orders JOIN customer ON o_custkey = c_custkey JOIN (SELECT o_orderpriority, row_number() OVER (ORDER BY o_orderpriority) - 1 AS code FROM (SELECT DISTINCT o_orderpriority FROM orders)) p USING (o_orderpriority) GROUP BY ALL",
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Cells (x0, ..., v) of a fixture."""
    one = F.lit(1).cast("bigint")
    if name in ("v_hour", "v_minute", "c_2d", "c_2d_sq", "c_3d_sq"):
        events = table(spark, sf_dir, "events")
        hour = cells.by_hour("ts", "2024-01-01")
        if name in ("c_2d", "c_3d_sq"):
            events = cells.by_dict(events, "event_type", "code")
        dims = {
            "v_hour": [hour],
            "v_minute": [cells.by_minute("ts", "2024-01-01")],
            "c_2d": [hour, F.col("code")] if name == "c_2d" else [],
            "c_2d_sq": [cells.by_mod("user_id", 16), F.pmod(hour, F.lit(16))],
            "c_3d_sq": [cells.by_mod("user_id", 8), F.pmod(hour, F.lit(8)), F.col("code")] if name == "c_3d_sq" else [],
        }[name]
        return cells.build(events, dims, one)
    if name == "c_star":
        orders = cells.by_dict(table(spark, sf_dir, "orders"), "o_orderpriority", "code")
        customers = table(spark, sf_dir, "customer").select("c_custkey", "c_nationkey")
        joined = orders.join(customers, orders["o_custkey"] == customers["c_custkey"])
        return cells.build(joined, [F.col("c_nationkey"), F.col("code"), cells.by_month("o_orderdate", 1995)], cells.cents("o_totalprice"))
    items = table(spark, sf_dir, "lineitem")
    day = cells.by_day("l_shipdate", "1995-01-01")
    dims, measure = {
        "v_day": ([day], F.col("l_quantity").cast("bigint")),
        "c_3d_month": ([cells.by_mod("l_suppkey", 8), cells.by_mod("l_partkey", 8), cells.by_month("l_shipdate", 1995) * 32 + F.dayofmonth("l_shipdate") - 1], one),
        "c_4d": ([cells.by_bucket(day, 160), cells.by_mod("l_partkey", 16), cells.by_mod("l_suppkey", 16), cells.by_bucket(F.col("l_quantity").cast("bigint") - 1, 4)], one),
    }[name]
    return cells.build(items, dims, measure)
