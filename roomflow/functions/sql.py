"""The SQL surface: views of a workload, scalar functions that Catalyst inlines, a table function
and an aggregate."""

import heapq
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import Column, DataFrame, Row, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.functions import pandas_udf, udtf

from ..sources.space import Space


@udtf(returnType=T.StructType([T.StructField("rank", T.IntegerType()), T.StructField("poi_id", T.LongType()), T.StructField("flow", T.DoubleType())]))
class TopPlaces:
    """top_places(TABLE(q) WITH SINGLE PARTITION, k): the k rows (poi_id, flow) of most flow, ties
    by id; PARTITION BY in its place ranks within groups. It holds k rows, however many come."""

    def __init__(self):
        self.best: list[tuple[float, int]] = []

    def eval(self, row: Row, k: int):
        entry = (row["flow"], -row["poi_id"])
        if len(self.best) < k:
            heapq.heappush(self.best, entry)
        else:
            heapq.heappushpop(self.best, entry)

    def terminate(self) -> Iterator[tuple]:
        for i, (flow, poi) in enumerate(sorted(self.best, reverse=True)):
            yield i + 1, -poi, flow


@pandas_udf(T.DoubleType())
def covered_share(px: pd.Series, py: pd.Series, n_points: pd.Series) -> float:
    """covered_share(px, py, n_points): of a place's sample points, the share that occurs in the
    group, however many pieces hold a point."""
    return len(pd.DataFrame({"x": px, "y": py}).drop_duplicates()) / n_points.iloc[0]


def covered_share_of_masks(word: str, mask: str, n_points: str, words: int) -> Column:
    """covered_share of rows that hold masks of points, by aggregates that combine on the map side."""
    bits = (F.bit_count(F.bit_or(F.when(F.col(word) == i, F.col(mask)).otherwise(F.lit(0).cast("long")))) for i in range(words))
    return sum(bits, F.lit(0)) / F.first(n_points)


def register(spark: SparkSession, space: Space, spans: DataFrame, pois: DataFrame) -> None:
    """Views devices, pois, points, spans; functions ring_hit, gap_hit, box_meets, reach; the table
    function top_places and the aggregate covered_share."""
    spark.udtf.register("top_places", TopPlaces)
    spark.udf.register("covered_share", covered_share)
    for name, df in {"devices": space.devices(), "pois": pois, "points": space.points(pois), "spans": spans}.items():
        df.createOrReplaceTempView(name)
    d = "DOUBLE"
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION reach(v {d}, ms BIGINT) RETURNS {d} RETURN v * ms / 1000D")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION ring_hit(px {d}, py {d}, cx {d}, cy {d}, r_in {d}, r_out {d}) RETURNS BOOLEAN RETURN (px - cx) * (px - cx) + (py - cy) * (py - cy) <= r_out * r_out AND (r_in < 0 OR (px - cx) * (px - cx) + (py - cy) * (py - cy) > r_in * r_in)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION gap_hit(px {d}, py {d}, ax {d}, ay {d}, ra {d}, bx {d}, by_ {d}, rb {d}, budget {d}) RETURNS BOOLEAN RETURN greatest(sqrt((px - ax) * (px - ax) + (py - ay) * (py - ay)) - ra, 0D) + greatest(sqrt((px - bx) * (px - bx) + (py - by_) * (py - by_)) - rb, 0D) <= budget")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION box_meets(ax0 {d}, ay0 {d}, ax1 {d}, ay1 {d}, bx0 {d}, by0 {d}, bx1 {d}, by1 {d}) RETURNS BOOLEAN RETURN ax0 <= bx1 AND bx0 <= ax1 AND ay0 <= by1 AND by0 <= ay1")
