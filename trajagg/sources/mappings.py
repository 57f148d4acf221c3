"""Trajectory points out of the given tables.

A point is ``traj_id long, x double, y double, t_us long, w double``: position, microseconds since the epoch, and a weight (volume).  A trajectory is all points of
one ``traj_id``.  Ties in time are broken by the further columns that ``tie_*`` carry; no method relies on a point id.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

DAY_US = 86_400_000_000


@dataclass(frozen=True)
class Domain:
    """Half-open box that holds every point of a mapping."""

    x0: float
    x1: float
    y0: float
    y1: float
    t0: int
    t1: int


EVENTS = Domain(0.0, 1024.0, 0.0, 128.0, 1_704_067_200_000_000, 1_706_659_200_000_000)
ITEMS = Domain(0.0, 131072.0, 900.0, 1000.0, 788_918_400_000_000, 1_009_843_200_000_000)
#: Longer texts lie outside, which ``validate`` reports.
TURNS = Domain(0.0, 65536.0, 0.0, 4.0, 0, 8_000_000)


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def micros(column: str):
    """Microseconds of a timestamp with or without zone (sessions run in UTC)."""
    return F.unix_micros(F.col(column).cast("timestamp"))


def user_events(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = load(spark, sf_dir, "events").select("event_id", "ts", "user_id", "value", "props")
    return e.select(
        F.col("user_id").alias("traj_id"), F.col("value").alias("x"), F.get_json_object("props", "$.k").cast("int").cast("double").alias("y"),
        micros("ts").alias("t_us"), F.col("value").alias("w"), F.col("event_id").alias("tie"),
    )


def _items(spark: SparkSession, sf_dir: str, trajectory: str) -> DataFrame:
    i = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate")
    p = load(spark, sf_dir, "part").select("p_partkey", "p_retailprice")
    rows = i.join(p, i.l_partkey == p.p_partkey)
    if trajectory == "o_custkey":
        rows = rows.join(load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    tie = F.struct("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax")
    return rows.select(F.col(trajectory).alias("traj_id"), F.col("l_extendedprice").alias("x"), F.col("p_retailprice").alias("y"), micros("l_shipdate").alias("t_us"), F.col("l_quantity").alias("w"), tie.alias("tie"))


def customer_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _items(spark, sf_dir, "o_custkey")


def order_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _items(spark, sf_dir, "l_orderkey")


def supplier_items(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _items(spark, sf_dir, "l_suppkey")


def conversation_turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load(spark, sf_dir, "conversations")
    role = F.when(F.col("role") == "system", 0.0).when(F.col("role") == "user", 1.0).when(F.col("role") == "assistant", 2.0).otherwise(3.0)
    return c.select(
        F.col("conv_id").alias("traj_id"), F.length(F.coalesce("text", F.lit(""))).cast("double").alias("x"), role.alias("y"),
        (F.col("turn") * 1_000_000).alias("t_us"), F.lit(1.0).alias("w"), F.md5("text").alias("tie"),
    )


MAPPINGS = {
    "user_events": (user_events, EVENTS), "customer_items": (customer_items, ITEMS), "order_items": (order_items, ITEMS),
    "supplier_items": (supplier_items, ITEMS), "conversation_turns": (conversation_turns, TURNS),
}


def validate(points: DataFrame, domain: Domain) -> DataFrame:
    """The points that a mapping must not have: nulls, or positions outside the domain.  Empty for a sound source."""
    inside = F.col("x").between(domain.x0, domain.x1) & (F.col("x") < domain.x1) & F.col("y").between(domain.y0, domain.y1) & (F.col("y") < domain.y1) & (F.col("t_us") >= domain.t0) & (F.col("t_us") < domain.t1)
    return points.filter(~F.coalesce(inside & F.col("traj_id").isNotNull(), F.lit(False)))
