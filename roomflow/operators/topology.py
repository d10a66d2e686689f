"""Walking distances inside a floor plan, and the check of straight-line regions against them."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.space import TILE, Space, keys, tiles
from .presence import interval_hits, snapshot_hits


def _distance(ax: str, ay: str, bx: str, by: str) -> Column:
    return F.expr(f"sqrt(({ax} - {bx}) * ({ax} - {bx}) + ({ay} - {by}) * ({ay} - {by}))")


def in_sight(a: DataFrame, b: DataFrame, halls: DataFrame) -> DataFrame:
    """(a_id, b_id, w): straight distances of places that share a hallway rectangle; places come
    as node_id, x, y and meet by the rectangle they lie in, which they find by tile."""
    spread = tiles(halls, "x0", "y0", "x1", "y1")

    def placed(p: DataFrame, name: str) -> DataFrame:
        at = p.withColumns({"tx": F.floor(F.col("x") / TILE).cast("int"), "ty": F.floor(F.col("y") / TILE).cast("int")})
        return at.join(spread, keys(at, spread, "tx", "ty")).where("x >= x0 AND x <= x1 AND y >= y0 AND y <= y1").select("hall_id", F.col("node_id").alias(f"{name}_id"), F.col("x").alias(f"{name}x"), F.col("y").alias(f"{name}y"))

    pairs = placed(a, "a").join(placed(b, "b"), "hall_id")
    return pairs.groupBy("a_id", "b_id").agg(F.min(_distance("ax", "ay", "bx", "by")).alias("w"))


def _shortest(pair: pd.DataFrame) -> pd.DataFrame:
    """All shortest walks of one floor's graph of legs: every node in turn as a stop between."""
    ids = np.unique(np.concatenate([pair.a_id.to_numpy(), pair.b_id.to_numpy()]))
    best = np.full((len(ids), len(ids)), np.inf)
    best[np.searchsorted(ids, pair.a_id), np.searchsorted(ids, pair.b_id)] = pair.w
    for k in range(len(ids)):
        best = np.minimum(best, best[:, k, None] + best[None, k])
    i, j = np.nonzero(np.isfinite(best))
    return pd.DataFrame({"a_id": ids[i], "b_id": ids[j], "w": best[i, j]})


def door_distances(space: Space) -> DataFrame:
    """(a_id, b_id, w): shortest walks between hallway nodes. Legs are grouped by floor, each a graph
    of a plan's size (at most 200 nodes), so floors are solved side by side and none on the driver."""
    nodes, halls = space.hallway_nodes(), space.hallways()
    legs = in_sight(nodes, nodes, halls)
    if space.one_hallway:  # one convex hallway: all in sight
        return legs
    floor = legs.join(nodes.select(F.col("node_id").alias("a_id"), "floor"), "a_id") if space.floors > 1 else legs.withColumn("floor", F.lit(0))
    return floor.groupBy("floor").applyInPandas(_shortest, "a_id long, b_id long, w double")


def reader_to_doors(space: Space) -> DataFrame:
    """(device_id, partition_id, w): shortest walk from a reader to every room's door."""
    halls = space.hallways()
    readers = space.devices().select(F.col("device_id").cast("long").alias("node_id"), F.col("cx").alias("x"), F.col("cy").alias("y"), *space.floor_key)
    near = in_sight(readers, space.hallway_nodes(), halls)
    if not space.one_hallway:
        onward = door_distances(space)
        far = near.alias("n").join(onward.alias("d"), F.col("n.b_id") == F.col("d.a_id")).select(F.col("n.a_id"), F.col("d.b_id"), (F.col("n.w") + F.col("d.w")).alias("w"))
        near = near.unionByName(far).groupBy("a_id", "b_id").agg(F.min("w").alias("w"))
    return near.where(F.col("b_id") < 100 * space.floors).select(F.col("a_id").cast("int").alias("device_id"), F.col("b_id").cast("int").alias("partition_id"), "w")


def walk_points(space: Space, points: DataFrame) -> DataFrame:
    """(device_id, poi_id, px, py, walk): walking distance from each reader's centre to each sample
    point; straight within the hallway, through the one door of a room. One building's table."""
    rooms = space.rooms().select("partition_id", "door_x", "door_y")
    inside = points.where("partition_id >= 0").join(rooms, "partition_id").withColumn("_leg", _distance("px", "py", "door_x", "door_y"))
    inside = inside.join(reader_to_doors(space), "partition_id").select("device_id", "poi_id", "px", "py", (F.col("_leg") + F.col("w")).alias("walk"))
    places = points.where("partition_id < 0").select("poi_id", "px", "py", *space.floor_key).withColumn("node_id", F.xxhash64("poi_id", "px", "py")).withColumnsRenamed({"px": "x", "py": "y"})
    halls = space.hallways()
    readers = space.devices().select(F.col("device_id").cast("long").alias("node_id"), F.col("cx").alias("x"), F.col("cy").alias("y"), *space.floor_key)
    seen = in_sight(readers, places.select("node_id", "x", "y", *space.floor_key), halls)
    if not space.one_hallway:
        nodes = space.hallway_nodes()
        first = in_sight(readers, nodes, halls).join(door_distances(space).select(F.col("a_id").alias("b_id"), F.col("b_id").alias("c_id"), F.col("w").alias("w2")), "b_id")
        first = first.groupBy("a_id", "c_id").agg(F.min(F.col("w") + F.col("w2")).alias("w"))
        last = in_sight(nodes, places.select("node_id", "x", "y", *space.floor_key), halls).select(F.col("a_id").alias("c_id"), "b_id", F.col("w").alias("w2"))
        seen = seen.unionByName(first.join(last, "c_id").groupBy("a_id", "b_id").agg(F.min(F.col("w") + F.col("w2")).alias("w"))).groupBy("a_id", "b_id").agg(F.min("w").alias("w"))
    hall = seen.join(places, F.col("b_id") == F.col("node_id")).select(F.col("a_id").cast("int").alias("device_id"), "poi_id", F.col("x").alias("px"), F.col("y").alias("py"), F.col("w").alias("walk"))
    return inside.unionByName(hall)


def _with_walks(hits: DataFrame, space: Space, points: DataFrame) -> DataFrame:
    """Adds w1 and w2, the walks from the row's two readers (d1, d2) to its point, from per-door
    distances and the last leg, both computed on the row. A plan's tables (readers by rooms, and
    in a lattice readers by hallway points) are left to the planner, which measures them."""
    doors = reader_to_doors(space)
    rooms = space.rooms().select("partition_id", "door_x", "door_y")
    out = hits.join(rooms, "partition_id", "left").withColumn("_leg", _distance("px", "py", "door_x", "door_y"))
    walks = None if space.one_hallway else walk_points(space, points.where("partition_id < 0")).select("device_id", "poi_id", "px", "py", "walk")
    for n in (1, 2):
        out = out.join(doors.select("partition_id", F.col("device_id").alias(f"d{n}"), F.col("w").alias(f"_d{n}")), ["partition_id", f"d{n}"], "left")
        hall = _distance("px", "py", f"c{n}x", f"c{n}y")
        if walks is not None:
            out = out.join(walks.withColumnsRenamed({"device_id": f"d{n}", "walk": f"_h{n}"}), ["poi_id", "px", "py", f"d{n}"], "left")
            hall = F.coalesce(F.col(f"_h{n}"), hall)
        out = out.withColumn(f"w{n}", F.when(F.col("partition_id") >= 0, F.col("_leg") + F.col(f"_d{n}")).otherwise(hall))
    return out


def snapshot_hits_checked(regions: DataFrame, space: Space, points: DataFrame, mode: str = "part") -> DataFrame:
    """Points of straight-line regions that walking allows. mode 'point' asks it of every point;
    'part' keeps or drops what an object's region has in one room as a whole, by the shortest walk
    to it; 'none' asks nothing. Outer radii bound the walk from a reader's centre."""
    hits = snapshot_hits(regions, points)
    if mode == "none":
        return hits
    hits = _with_walks(hits, space, points)
    if mode == "point":
        return hits.where("w1 <= out1 AND w2 <= out2")
    # outer radii are the same in all rows of a part
    parts = hits.groupBy("object_id", "partition_id").agg(F.min("w1").alias("m1"), F.min("w2").alias("m2"), F.first("out1").alias("o1"), F.first("out2").alias("o2"))
    return hits.join(parts.where("m1 <= o1 AND m2 <= o2").select("object_id", "partition_id"), ["object_id", "partition_id"], "left_semi")


def interval_hits_checked(pieces: DataFrame, space: Space, points: DataFrame, mode: str = "part") -> DataFrame:
    """The same for an interval's pieces: walks replace straight distances in budget and clips. A
    part's shortest walks are aggregates, combined on the map side, that choose parts by a
    semi-join."""
    hits = interval_hits(pieces, points)
    if mode != "none":
        hits = _with_walks(hits, space, points)
        b1, b2 = "greatest(w1 - r1, 0D)", "greatest(w2 - r2, 0D)"
        if mode == "point":
            hits = hits.where(f"{b1} + {b2} <= budget AND (clip1 IS NULL OR {b1} <= clip1) AND (clip2 IS NULL OR {b2} <= clip2)")
        else:
            part = ["object_id", "span_lo", "kind", "partition_id"]
            least = {"_m": f"min({b1} + {b2})", "_m1": f"min({b1})", "_m2": f"min({b2})", "_b": "first(budget)", "_k1": "first(clip1)", "_k2": "first(clip2)"}
            parts = hits.groupBy(*part).agg(*(F.expr(e).alias(c) for c, e in least.items()))
            able = parts.where("_m <= _b AND (_k1 IS NULL OR _m1 <= _k1) AND (_k2 IS NULL OR _m2 <= _k2)").select(*part)
            hits = hits.join(able, part, "left_semi")
    return hits
