"""Sightings (object_id, device_id, t_ms, reading_id) drawn from the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.walk import PLANS
from .space import Space, keys, tiles

HOUR = 720_000  # microseconds of `events` to a model millisecond: 30 days make 3600 s
DENSE, FAST, RAPID = 4_320_000, 8_640_000, 17_280_000  # 600, 300 and 150 s


def walked(df: DataFrame, plan: str) -> DataFrame:
    """Adds the walker's place x, y at (object_id, t_ms), NaN where one of these is null: of columns
    that may be null, the planner derives filters that repeat their whole arithmetic many times."""
    x, y = (F.coalesce(F.expr(e), F.lit(float("nan"))) for e in PLANS[plan]("object_id", "t_ms"))
    return df.withColumns({"x": x, "y": y})


def event_times(events: DataFrame, divisor: int = HOUR) -> DataFrame:
    """object_id, t_ms, reading_id of every event."""
    micros = F.unix_micros(F.col("ts").cast("timestamp")) - F.lit(1_704_067_200_000_000)
    return events.select(F.col("user_id").alias("object_id"), F.floor(micros / F.lit(divisor)).cast("long").alias("t_ms"), F.col("event_id").alias("reading_id"))


def shipment_times(lineitem: DataFrame, orders: DataFrame) -> DataFrame:
    """The same of every shipped line: its customer, its ship date and a second of the day."""
    lines = lineitem.select("l_orderkey", "l_linenumber", "l_shipdate").join(orders.select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    day = F.floor(F.unix_micros(F.col("l_shipdate").cast("timestamp")) / F.lit(1_000_000)).cast("long") - F.lit(788_918_400)
    second = day + (F.lit(7919) * F.col("l_orderkey") + F.lit(12347) * F.col("l_linenumber")) % F.lit(86400)
    return lines.select(F.col("o_custkey").alias("object_id"), F.floor(second * F.lit(1000) / F.lit(60000)).cast("long").alias("t_ms"), (F.col("l_orderkey") * 8 + F.col("l_linenumber")).alias("reading_id"))


def sightings(times: DataFrame, space: Space) -> DataFrame:
    """Rows at which the walker stands in a reader's circle. Readers are spread over the tiles
    their circles touch, so a place meets the few readers of its tile by an equi-join."""
    at = walked(times, space.plan)
    at = at.withColumns({t: F.coalesce(F.floor(F.col(c) / 8.0).cast("int"), F.lit(-1)) for t, c in (("tx", "x"), ("ty", "y"))})  # never null, as x and y
    if space.floors > 1:  # an object stays on its floor
        at = at.withColumn("floor", (F.col("object_id") % space.floors).cast("int"))
    near = F.broadcast(tiles(space.devices(), "(cx - r)", "(cy - r)", "(cx + r)", "(cy + r)"))
    inside = "(x - cx) * (x - cx) + (y - cy) * (y - cy) <= r * r"
    return at.join(near, keys(at, near, "tx", "ty")).where(inside).select("object_id", "device_id", "t_ms", "reading_id")
