"""Tracking records from sightings, spans with their predecessor, and look-ups in time."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

MAX_GAP = 20_000  # ms


def merge_runs(df: DataFrame, by: list[str], order: list[str], value: str, gap: tuple[str, int] | None = None) -> DataFrame:
    """Adds `run`: a number that rises within `by` whenever `value` changes or, with gap =
    (column, limit), the column has grown by more than the limit."""
    w = W.partitionBy(*by).orderBy(*order)
    breaks = ~F.col(value).eqNullSafe(F.lag(value).over(w))
    if gap:
        breaks = breaks | (F.col(gap[0]) - F.lag(gap[0]).over(w) > gap[1])
    first = F.row_number().over(w) == 1
    return df.withColumn("_break", F.when(first | breaks, 1).otherwise(0)).withColumn("run", F.sum("_break").over(w)).drop("_break")


def merge_readings(readings: DataFrame, max_gap_ms: int = MAX_GAP) -> DataFrame:
    """Tracking records: maximal runs of sightings of an object by one reader, at most
    `max_gap_ms` apart. object_id, device_id, t_start, t_end, n_readings, rec_no. One shuffle by
    object; ties in time go by reader, and repeated sightings change only n_readings."""
    runs = merge_runs(readings, ["object_id"], ["t_ms", "device_id"], "device_id", ("t_ms", max_gap_ms))
    records = runs.groupBy("object_id", "run", "device_id").agg(F.min("t_ms").alias("t_start"), F.max("t_ms").alias("t_end"), F.count("*").alias("n_readings"))
    w = W.partitionBy("object_id").orderBy("t_start", "t_end", "device_id")
    return records.select("object_id", "device_id", "t_start", "t_end", "n_readings", F.row_number().over(w).cast("long").alias("rec_no"))


def augment(records: DataFrame) -> DataFrame:
    """Each record with its object's preceding one, and the span (span_lo, span_hi] from the end
    of what came before to its own end. An object's spans do not overlap; a first record's span
    begins 1 ms before it, so that one comparison serves all rows."""
    w = W.partitionBy("object_id").orderBy("t_start", "t_end", "device_id")
    before = w.rowsBetween(W.unboundedPreceding, -1)
    latest = F.max("t_end").over(before)
    return records.withColumns(
        {
            "prev_device": F.lag("device_id").over(w),
            "prev_start": F.lag("t_start").over(w),
            "prev_end": F.lag("t_end").over(w),
            "span_lo": F.coalesce(latest, F.col("t_start") - 1),
            "span_hi": F.greatest(F.coalesce(latest, F.col("t_end")), F.col("t_end")),
        }
    )


def spans_of(readings: DataFrame, max_gap_ms: int = MAX_GAP) -> DataFrame:
    return augment(merge_readings(readings, max_gap_ms))


# storage

BASE_MS = 300_000
SPAN_SCHEMA = "object_id long, device_id int, t_start long, t_end long, n_readings long, rec_no long, prev_device int, prev_start long, prev_end long, span_lo long, span_hi long"
SPAN_COLUMNS = [c.split()[0] for c in SPAN_SCHEMA.split(", ")]


def with_buckets(spans: DataFrame, base_ms: int = BASE_MS) -> DataFrame:
    """A span belongs to the level whose buckets are as long as itself or longer, so it is in two
    buckets at most; `bucket` is one row for each, `home` the first of them."""
    length = F.greatest(F.col("span_hi") - F.col("span_lo"), F.lit(1))
    level = F.greatest(F.ceil(F.log2(length / F.lit(base_ms))), F.lit(0)).cast("int")
    wide = F.expr(f"cast({base_ms} * power(2, bucket_level) as bigint)")
    out = spans.withColumn("bucket_level", level).withColumn("_w", wide)
    out = out.withColumn("home", F.expr("(span_lo + 1) div _w"))
    return out.withColumn("bucket", F.explode(F.expr("sequence(home, span_hi div _w)"))).drop("_w")


def write_indexed(spans: DataFrame, path: str, base_ms: int = BASE_MS) -> None:
    """One shuffle, written once, partitioned by level and bucket. Partitions are rebalanced: the
    adaptive planner joins small buckets in a task and splits one that is too large for a task.
    The levels in use are written beside the rows."""
    spark = spans.sparkSession
    rows = with_buckets(spans, base_ms).select(*SPAN_COLUMNS, "home", "bucket_level", "bucket")
    rows.hint("rebalance", "bucket_level", "bucket").sortWithinPartitions("bucket_level", "bucket", "object_id", "span_lo").write.mode("overwrite").partitionBy("bucket_level", "bucket").parquet(path)
    found = spark.read.schema("object_id long, bucket_level int").parquet(path).select(F.lit(base_ms).cast("long").alias("base_ms"), "bucket_level").distinct()
    found.coalesce(1).write.mode("overwrite").json(f"{path}/_index")


def index_metadata(spark: SparkSession, path: str) -> tuple[int, tuple[int, ...]]:
    """Bucket length of level 0 and the levels in use."""
    found = spark.read.schema("base_ms long, bucket_level int").json(f"{path}/_index").collect()
    return (found[0].base_ms if found else BASE_MS), tuple(sorted(r.bucket_level for r in found))


def pruned_at(store: DataFrame, levels: tuple[int, ...], base_ms: int, t: int) -> DataFrame:
    """at() over the store's rows: one bucket of each level is read, by partition pruning."""
    chosen = F.lit(False)
    for n in levels:
        chosen = chosen | ((F.col("bucket_level") == n) & (F.col("bucket") == t // (base_ms << n)))
    return at(store.where(chosen), t)


def pruned_between(store: DataFrame, levels: tuple[int, ...], base_ms: int, ts: int, te: int) -> DataFrame:
    """between() over the store's rows; of a span in two buckets, the row of its first one read
    counts."""
    chosen = F.lit(False)
    for n in levels:
        wide = base_ms << n
        here = F.col("bucket").between(ts // wide, te // wide)
        chosen = chosen | ((F.col("bucket_level") == n) & here & (F.col("bucket") == F.greatest(F.col("home"), F.lit(ts // wide))))
    return between(store.where(chosen), ts, te)


# look-ups


def at(spans: DataFrame, t: int) -> DataFrame:
    """The one span of each object that contains t; objects before their first or after their
    last sighting have none."""
    return spans.where((F.col("span_lo") < t) & (F.col("span_hi") >= t))


def between(spans: DataFrame, ts: int, te: int) -> DataFrame:
    """Spans that meet [ts, te]."""
    return spans.where((F.col("span_hi") >= ts) & (F.col("span_lo") < te))


def state_at(spans: DataFrame, t: int) -> DataFrame:
    """object_id, state (active while a reader sees the object), covering, preceding and following
    reader. No join: both records of a gap are on the row."""
    active = F.col("t_start") <= t
    return at(spans, t).select(
        "object_id",
        F.when(active, "active").otherwise("inactive").alias("state"),
        F.when(active, F.col("device_id")).alias("covering"),
        F.col("prev_device").alias("preceding"),
        F.when(~active, F.col("device_id")).alias("following"),
    )


def state_changes(spans: DataFrame, ts: int, te: int) -> DataFrame:
    """Times an object's state turns within (ts, te]: a record that begins after an idle gap turns
    it active, a record that ends before a later one begins turns it inactive."""
    ends = F.when((F.col("prev_end") > ts) & (F.col("prev_end") <= te) & (F.col("t_start") > F.col("prev_end")), 1).otherwise(0)
    begins = F.when((F.col("t_start") > ts) & (F.col("t_start") <= te) & (F.coalesce(F.col("prev_end") < F.col("t_start"), F.lit(True))), 1).otherwise(0)
    near = spans.where((F.col("span_hi") >= ts) & (F.coalesce(F.col("prev_end"), F.col("t_start")) <= te))
    return near.groupBy("object_id").agg(F.sum(ends + begins).cast("long").alias("changes"))


def chain(spans: DataFrame, ts: int, te: int) -> DataFrame:
    """First and last record of each object's part of [ts, te], with the states at both ends and
    the case 1..4 these make: (active, active), (inactive, active), (active, inactive), both
    inactive."""
    order = F.struct("t_start", "t_end", "device_id")
    out = between(spans, ts, te).groupBy("object_id").agg(
        F.min(order).alias("a"), F.max(order).alias("b"), F.min_by("prev_device", order).alias("before"), F.count("*").alias("n_records"),
    )
    first, last = F.col("a.t_start") <= ts, F.col("b.t_start") <= te
    case = F.when(first & last, 1).when(~first & last, 2).when(first, 3).otherwise(4)
    return out.select("object_id", F.col("a.device_id").alias("first_device"), F.col("before").alias("device_before"), F.col("b.device_id").alias("last_device"), F.when(first, "active").otherwise("inactive").alias("start_state"), F.when(last, "active").otherwise("inactive").alias("end_state"), case.cast("int").alias("kind"), "n_records")
