"""Presence of objects in places, and flow: overlap counted on sample points.

Hits are integers and divide by the place's number of points at the end only, so sums do not
depend on their order.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.space import keys, tiles
from .regions import ALL_IN_PIECE, ALL_IN_SNAPSHOT, ANY_IN_PIECE, ANY_IN_SNAPSHOT, CORNERS_OF_BLOCK, EPS, IN_PIECE, IN_SNAPSHOT, OF_POINT, ONE_IN_PIECE, boxed_snapshot, piece_boxes

BROADCAST_POINTS = 2_000_000
NO_CLIP = 1e18
CELL = 64.0  # metres; boxes meet blocks of points by cells of a lattice


def at_hand(points: DataFrame) -> DataFrame:
    """Sample points of few buildings are copied to every executor; more are joined by a shuffle.
    One floor plan's are few by rule and marked so; of others the number is counted."""
    return F.broadcast(points) if getattr(points, "few", False) else F.broadcast(points) if points.count() <= BROADCAST_POINTS else points


def blocks(points: DataFrame) -> DataFrame:
    """A row for each word of a place's points: their box bx0, by0, bx1, by1, the bits of all of them
    (`whole`), and the points themselves (`at`)."""
    floor = [c for c in points.columns if c == "floor"]
    corners = [f("p" + a).alias(f"b{a}{i}") for a in "xy" for i, f in enumerate((F.min, F.max))]
    return points.groupBy("poi_id", *floor, "word").agg(F.first("n_points").alias("n_points"), *corners, F.bit_or("mask").alias("whole"), F.collect_list(F.struct("px", "py", "mask")).alias("at"))


def _masks(boxed: DataFrame, points: DataFrame, all_in: str, any_in: str, one_in: str, of_block: dict[str, str] | None = None, of_point: dict[str, str] | None = None) -> DataFrame:
    """Columns of `boxed` with poi_id, n_points, word and the `mask` of points of that word which the
    row holds; a word may come in several rows, and a mask may be 0. `of_block` and `of_point` are
    columns that the tests use: the generated method must stay small enough to be compiled. A block that lies inside as a whole is one row, one
    that lies outside none, so that only the points of blocks on an edge are tested one by one.

    Boxes meet blocks by the cells both touch, a pair in the cell of the lower left corner of what
    they share. Of a box only what lies over the places is spread over cells, for what can be walked
    in a long gap reaches far beyond any building."""
    words, floor = blocks(points), keys(boxed, points)
    sides = [f"{a}{i}" for a in "xy" for i in (0, 1)]
    hull = words.agg(*((F.max if c[1] == "1" else F.min)(f"b{c}").alias(c) for c in sides)).first().asDict()

    # explode_outer, for the filters that the planner derives from explode repeat the whole arithmetic
    # of a box many times; a box beside the places gets no cell and meets nothing
    def cells(df: DataFrame, name: str = "") -> DataFrame:
        for a in "xy":
            lo, hi = (F.lit(hull[f"{a}{i}"] if hull[f"{a}{i}"] is not None else 0.0) for i in (0, 1))
            x0, x1 = F.col(f"{name}{a}0"), F.col(f"{name}{a}1")
            here = F.sequence(F.floor(F.greatest(x0, lo) / CELL).cast("int"), F.floor(F.least(x1, hi) / CELL).cast("int"))
            df = df.withColumn(f"_c{a}", F.explode_outer(F.when((x0 <= hi) & (x1 >= lo), here)))
        return df

    words = cells(words, "b")
    words = F.broadcast(words) if getattr(points, "few", False) or points.count() <= BROADCAST_POINTS else words
    own = " AND ".join(f"_c{a} = cast(floor(greatest({a}0, b{a}0) / {CELL}D) as int) AND {a}0 <= b{a}1 AND b{a}0 <= {a}1" for a in "xy")
    met = cells(boxed).join(words, [*floor, "_cx", "_cy"]).where(f"CASE WHEN {own} THEN {any_in} ELSE 1D END <= {EPS}")  # one condition: of many, the planner infers very many more
    whole = F.array(F.struct(F.lit(0.0).alias("px"), F.lit(0.0).alias("py"), F.col("whole").alias("mask")))
    met = met.withColumns({c: F.expr(e) for c, e in (of_block or {}).items()}).withColumn("_all", F.expr(all_in))
    met = met.withColumn("_p", F.explode_outer(F.when(F.col("_all"), whole).otherwise(F.col("at")))).drop("whole", "at", *(of_block or {}))
    met = met.withColumns({c: F.col(f"_p.{c}") for c in ("px", "py", "mask")})
    met = met.withColumns({c: F.expr(e) for c, e in (of_point or {}).items()})
    return met.withColumn("mask", F.expr(f"CASE WHEN _all THEN mask WHEN {one_in} THEN mask ELSE 0L END"))


def snapshot_masks(regions: DataFrame, points: DataFrame) -> DataFrame:
    """The points that regions of an instant hold, as masks."""
    return _masks(regions if "x0" in regions.columns else boxed_snapshot(regions), points, ALL_IN_SNAPSHOT, ANY_IN_SNAPSHOT, IN_SNAPSHOT)


def interval_masks(pieces: DataFrame, points: DataFrame) -> DataFrame:
    """The points that pieces hold, as masks."""
    boxed = pieces if "x0" in pieces.columns else piece_boxes(pieces, empty=True)  # an empty one holds no point
    known = {c: F.coalesce(c, F.lit(0.0)) for c in ("c1x", "c1y", "r1", "c2x", "c2y", "r2", "budget", "x0", "y0", "x1", "y1")}
    boxed = boxed.withColumns({**known, **{c: F.coalesce(c, F.lit(NO_CLIP)) for c in ("clip1", "clip2")}, "open": F.coalesce("open", F.lit(False))})  # none is null but clips
    if not getattr(pieces, "dealt", False):
        boxed = boxed.repartition("object_id")  # an object's in one partition: no later shuffle of points
    return _masks(boxed, points, ALL_IN_PIECE, ANY_IN_PIECE, ONE_IN_PIECE, CORNERS_OF_BLOCK, OF_POINT)


def snapshot_hits(regions: DataFrame, points: DataFrame) -> DataFrame:
    """Region and point columns of every point in a region: an equi-join on tiles, then the exact
    predicate. Regions that have boxes already keep them."""
    boxed = regions if "x0" in regions.columns else boxed_snapshot(regions)
    return tiles(boxed, "x0", "y0", "x1", "y1").join(at_hand(points), keys(boxed, points, "tx", "ty")).where(IN_SNAPSHOT)


def snapshot_presence(regions: DataFrame, points: DataFrame) -> DataFrame:
    """object_id, poi_id, hits, n_points, presence > 0."""
    hits = snapshot_hits(regions, points).groupBy("object_id", "poi_id").agg(F.count("*").alias("hits"), F.first("n_points").alias("n_points"))
    return hits.withColumn("presence", F.col("hits") / F.col("n_points"))


def interval_hits(pieces: DataFrame, points: DataFrame) -> DataFrame:
    """Piece and point columns of every point in a piece; pieces that have boxes keep them."""
    boxed = pieces if "x0" in pieces.columns else piece_boxes(pieces)
    return tiles(boxed, "x0", "y0", "x1", "y1").join(at_hand(points), keys(boxed, points, "tx", "ty")).where(IN_PIECE)


def covered(hits: DataFrame) -> DataFrame:
    """object_id, poi_id, word, bits, n_points: the union of an object's pieces on a place's sample
    points, as bit sets. They combine on the map side, so a point in many pieces is never shuffled
    and no distinct of points is needed."""
    return hits.groupBy("object_id", "poi_id", "word").agg(F.bit_or("mask").alias("bits"), F.first("n_points").alias("n_points")).where("bits != 0")


def interval_presence(pieces: DataFrame, points: DataFrame) -> DataFrame:
    """object_id, poi_id, hits, n_points, presence > 0, a point in several pieces counted once."""
    hits = covered(interval_masks(pieces, points)).groupBy("object_id", "poi_id").agg(F.sum(F.bit_count("bits")).alias("hits"), F.first("n_points").alias("n_points"))
    return hits.withColumn("presence", F.col("hits") / F.col("n_points"))


def interval_flow(hits: DataFrame) -> DataFrame:
    """poi_id, flow, from the points (or masks of points) that pieces hit."""
    out = covered(hits).groupBy("poi_id").agg(F.sum(F.bit_count("bits")).alias("hits"), F.first("n_points").alias("n_points"))
    return out.select("poi_id", (F.col("hits") / F.col("n_points")).alias("flow"))


def interval_flow_each(hits: DataFrame, which: list[int], one: bool) -> DataFrame:
    """poi_id, and flow<i> for every i of `which`: interval_flow() of several intervals in one pass,
    each over the masks whose `of` has bit i. With `one` set, all masks of an object have one `of`."""
    has = {i: F.shiftright("of", i).bitwiseAND(1) == 1 for i in which}
    keys = hits.groupBy("object_id", "poi_id", "word")
    if one:
        sets = keys.agg(F.bit_or("mask").alias("bits"), F.max("of").alias("of"), F.first("n_points").alias("n_points"))
        found = {i: F.when(own, F.bit_count("bits")).otherwise(0) for i, own in has.items()}
    else:
        sets = keys.agg(*(F.bit_or(F.when(own, F.col("mask")).otherwise(0)).alias(f"bits{i}") for i, own in has.items()), F.first("n_points").alias("n_points"))
        found = {i: F.bit_count(f"bits{i}") for i in which}
    out = sets.groupBy("poi_id").agg(*(F.sum(f).alias(f"hits{i}") for i, f in found.items()), F.first("n_points").alias("n_points"))
    return out.select("poi_id", *((F.col(f"hits{i}") / F.col("n_points")).alias(f"flow{i}") for i in which))


def flow(presence: DataFrame) -> DataFrame:
    """poi_id, flow: the sum of presences."""
    out = presence.groupBy("poi_id").agg(F.sum("hits").alias("hits"), F.first("n_points").alias("n_points"))
    return out.select("poi_id", (F.col("hits") / F.col("n_points")).alias("flow"))


def snapshot_flow(regions: DataFrame, points: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """The same for an instant (or, by t_ms, for several) in one shuffle: a point is hit once by
    an object at most."""
    out = snapshot_masks(regions, points).groupBy(*by, "poi_id").agg(F.sum(F.bit_count("mask")).alias("hits"), F.first("n_points").alias("n_points")).where("hits > 0")
    return out.select(*by, "poi_id", (F.col("hits") / F.col("n_points")).alias("flow"))


def interval_presence_arrow(pieces: DataFrame, points: DataFrame) -> DataFrame:
    """interval_presence() by numpy over Arrow batches: pieces of an object come together, and
    their hits are joined by a Boolean or instead of a shuffle of points. The points, whose number
    is checked, travel in a broadcast variable."""
    n = points.count()
    if n > BROADCAST_POINTS:
        return interval_presence(pieces, points)
    p = points.select("poi_id", "px", "py", "n_points").orderBy("poi_id").toPandas()
    shared = pieces.sparkSession.sparkContext.broadcast((p.poi_id.to_numpy(), p.px.to_numpy(), p.py.to_numpy(), p.n_points.to_numpy()))
    names = ["object_id", "c1x", "c1y", "r1", "c2x", "c2y", "r2", "budget", "clip1", "clip2"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        poi, px, py, n_points = shared.value
        last, seen = None, np.zeros(len(px), bool)

        def out() -> pa.RecordBatch:
            ids, first, hits = np.unique(poi[seen], return_index=True, return_counts=True)
            size = n_points[seen][first] if len(ids) else ids
            return pa.RecordBatch.from_arrays([pa.array(np.full(len(ids), last, np.int64)), pa.array(ids, pa.int64()), pa.array(hits, pa.int64()), pa.array(size, pa.int64()), pa.array(hits / size, pa.float64())], names=["object_id", "poi_id", "hits", "n_points", "presence"])

        for b in batches:
            for o, c1x, c1y, r1, c2x, c2y, r2, budget, clip1, clip2 in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if o != last:
                    if last is not None:
                        yield out()
                    last, seen = o, np.zeros(len(px), bool)
                a = np.maximum(np.sqrt((px - c1x) * (px - c1x) + (py - c1y) * (py - c1y)) - r1, 0.0)
                z = np.maximum(np.sqrt((px - c2x) * (px - c2x) + (py - c2y) * (py - c2y)) - r2, 0.0)
                inside = a + z <= budget
                if clip1 is not None:
                    inside &= a <= clip1
                if clip2 is not None:
                    inside &= z <= clip2
                seen |= inside
        if last is not None:
            yield out()

    rows = pieces.where("NOT infeasible").select(*names).repartition("object_id").sortWithinPartitions("object_id")
    return rows.mapInArrow(run, "object_id long, poi_id long, hits long, n_points long, presence double")


def envelope(regions: DataFrame, points: DataFrame, step: float) -> DataFrame:
    """Guaranteed bounds of an instant's presence: a cell counts as surely in (out) when its centre
    is deeper inside (outside) every circle than half a cell's diagonal, since distances change no
    faster than the point. poi_id, object_id, presence_lo, presence_hi, the share of area."""
    h = step / 2 * 2**0.5
    wide = boxed_snapshot(regions.withColumns({"out1": F.col("out1") + h, "out2": F.col("out2") + h}))
    wide = wide.withColumns({"out1": F.col("out1") - h, "out2": F.col("out2") - h})
    near = tiles(wide, "x0", "y0", "x1", "y1").join(at_hand(points), keys(wide, points, "tx", "ty"))

    def ring(n: int, slack: float) -> str:
        d = f"sqrt((px - c{n}x) * (px - c{n}x) + (py - c{n}y) * (py - c{n}y))"
        return f"({d} <= out{n} - {slack}D AND (in{n} < 0 OR {d} >= in{n} + {slack}D))"

    sure, able = (" AND ".join(ring(n, s) for n in (1, 2)) for s in (h, -h))
    out = near.where(able).groupBy("object_id", "poi_id").agg(F.count(F.when(F.expr(sure), 1)).alias("lo"), F.count("*").alias("hi"), F.first("n_points").alias("n"))
    return out.select("object_id", "poi_id", (F.col("lo") / F.col("n")).alias("presence_lo"), (F.col("hi") / F.col("n")).alias("presence_hi"))
