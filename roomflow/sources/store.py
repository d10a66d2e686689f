"""The time index on disk: spans by dyadic level and bucket, read by partition pruning."""

from __future__ import annotations

import re
import tempfile
import uuid
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import tracking


def shared_folder(spark: SparkSession) -> str:
    """The folder that spark.checkpoint.dir names. A local session without one gets a temporary
    folder; a cluster, whose machines would not share one, is refused."""
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir", None) or sc.getCheckpointDir()
    if not named:
        if not re.fullmatch(r"local(\[.*\])?", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that all machines share")
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="checkpoints-"))
        named = sc.getCheckpointDir()
    return named.rstrip("/")


@dataclass(frozen=True)
class SpanStore:
    """An opened index. Its file list and its levels are read once, so a look-up plans on
    partition values alone and reads the buckets that its times fall in: one of each level for an
    instant, for an interval those it touches."""

    rows: DataFrame
    levels: tuple[int, ...]
    base_ms: int

    @classmethod
    def write(cls, spans: DataFrame, path: str | None = None, base_ms: int = tracking.BASE_MS) -> SpanStore:
        path = path or f"{shared_folder(spans.sparkSession)}/spans-{uuid.uuid4().hex}"
        tracking.write_indexed(spans, path, base_ms)
        return cls.open(spans.sparkSession, path)

    @classmethod
    def open(cls, spark: SparkSession, path: str) -> SpanStore:
        base_ms, levels = tracking.index_metadata(spark, path)
        rows = spark.read.schema(f"{tracking.SPAN_SCHEMA}, home long, bucket_level int, bucket long").parquet(path)
        return cls(rows, levels, base_ms)

    def all(self) -> DataFrame:
        """Every span once."""
        return self.rows.where("bucket = home").select(*tracking.SPAN_COLUMNS)

    def at(self, t: int) -> DataFrame:
        """Spans that contain t."""
        return tracking.pruned_at(self.rows, self.levels, self.base_ms, t).select(*tracking.SPAN_COLUMNS)

    def between(self, ts: int, te: int) -> DataFrame:
        """Spans that meet [ts, te], each once."""
        return tracking.pruned_between(self.rows, self.levels, self.base_ms, ts, te).select(*tracking.SPAN_COLUMNS)

    def at_each(self, times: list[int]) -> DataFrame:
        """Spans that contain one of the instants, with it as t_ms: buckets of all levels meet the
        instants by an equi-join, and only buckets that hold an instant are read."""
        slots = sorted({(n, t // (self.base_ms << n), t) for n in self.levels for t in times})
        clock = self.rows.sparkSession.createDataFrame(slots, "bucket_level int, bucket long, t_ms long")
        buckets = {n: sorted({b for m, b, _ in slots if m == n}) for n in self.levels}
        held = F.lit(False)
        for n, own in buckets.items():
            held = held | ((F.col("bucket_level") == n) & F.col("bucket").isin(own))
        live = self.rows.where(held).join(F.broadcast(clock), ["bucket_level", "bucket"])  # a row an instant and level
        return live.where("span_lo < t_ms AND span_hi >= t_ms").select(*tracking.SPAN_COLUMNS, "t_ms")
