"""Upper bounds of flow from boxes: nodes of a packed hierarchy, place groups, join lists.

Boxes come as (object_id, x0, y0, x1, y1), several rows an object being its finer boxes. Leaves
are packed by the lattice cell of their centre; nodes are aggregates of a computed key, so packing
needs no global sort. Boxes meet by an equi-join on the cells they touch, never by comparing all
with all.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SIDE = 16.0  # metres; the lattice cells of the lowest nodes
MOST_NODES = 4096  # a level that the driver may hold; larger ones are packed once more
MEET = "a.x0 <= b.x1 AND b.x0 <= a.x1 AND a.y0 <= b.y1 AND b.y0 <= a.y1"
CORNERS = ("x0", "y0", "x1", "y1")


def floor_of(df: DataFrame) -> list[str]:
    return [c for c in df.columns if c == "floor"]


def cell(x: Column, y: Column, side: float) -> Column:
    """Number of the lattice cell that holds a point."""
    return (F.floor(x / F.lit(side)) * F.lit(1 << 20) + F.floor(y / F.lit(side)) + F.lit(1 << 40)).cast("long")


def centre(side: float, floor: list[str] = ()) -> Column:
    """Node of a box: the cell of its centre, on its floor."""
    out = cell((F.col("x0") + F.col("x1")) / 2, (F.col("y0") + F.col("y1")) / 2, side)
    return out + F.shiftleft(F.col("floor").cast("long"), 42) if floor else out


def joined() -> list[Column]:
    return [*(F.min(c).alias(c) for c in ("x0", "y0")), *(F.max(c).alias(c) for c in ("x1", "y1"))]


def within(hull: list[float]) -> list[Column]:
    """A box's corners, cut to a hull x0, y0, x1, y1; beside it, x0 > x1 or y0 > y1. What can be
    walked in a long gap reaches far beyond any building, and need not be spread over cells there."""
    return [(F.greatest if c[1] == "0" else F.least)(F.col(c), F.lit(float(h))).alias(c) for c, h in zip(CORNERS, hull, strict=True)]


def leaves(boxes: DataFrame, id_col: str = "object_id", side: float = SIDE, by: tuple[str, ...] = ()) -> DataFrame:
    """id, x0, y0, x1, y1, node: one box over all of an id's (or, with `by`, of an id's in each case),
    and the node it hangs under."""
    floor = floor_of(boxes)
    return boxes.groupBy(id_col, *by, *floor).agg(*joined()).withColumn("node", centre(side, floor))


def pack(leaf: DataFrame, count: str | None = None) -> DataFrame:
    """node, x0, y0, x1, y1, n: what hangs under each node, counted (or `count` summed)."""
    n = F.sum(count) if count else F.count("*")
    return leaf.groupBy("node", *floor_of(leaf)).agg(*joined(), n.cast("long").alias("n"))


def pack_again(nodes: DataFrame, side: float) -> DataFrame:
    """The level above: nodes of a coarser lattice over nodes."""
    return pack(nodes.withColumn("node", centre(side, floor_of(nodes))), "n")


def at_driver(nodes: DataFrame, side: float = SIDE, most: int = MOST_NODES) -> list:
    """The lowest level of at most `most` nodes. Every further level halves the lattice in both
    directions and reads only the level below."""
    while len(found := nodes.limit(most + 1).collect()) > most:
        side *= 2
        nodes = pack_again(nodes, side).persist()
    return found


def group_bounds(pois: DataFrame, boxes: DataFrame, side: float = SIDE) -> DataFrame:
    """node_id, bound: for every place group of the lattice, the objects under the nodes whose
    boxes meet the group's."""
    groups, nodes = pack(leaves(pois, "poi_id", side)), pack(leaves(boxes, side=side))
    pairs = meeting(groups.withColumnRenamed("node", "poi_node"), nodes.withColumnRenamed("node", "object_node"), ["poi_node"], ["object_node", "n"])
    return pairs.distinct().groupBy(F.col("poi_node").alias("node_id")).agg(F.sum("n").alias("bound"))


def meeting(a: DataFrame, b: DataFrame, of_a: list[str], of_b: list[str], side: float = 4 * SIDE) -> DataFrame:
    """Columns of the rows of a and b whose boxes meet, by the cells of a lattice that they touch.
    A pair is kept in the cell of the lower left corner of what both share, so it comes once."""

    def spread(df: DataFrame, name: str) -> DataFrame:
        out = df.withColumn("cx", F.explode(F.expr(f"sequence(cast(floor(x0 / {side}D) as int), cast(floor(x1 / {side}D) as int))")))
        out = out.withColumn("cy", F.explode(F.expr(f"sequence(cast(floor(y0 / {side}D) as int), cast(floor(y1 / {side}D) as int))")))
        return out.alias(name)

    own = f"a.cx = cast(floor(greatest(a.x0, b.x0) / {side}D) as int) AND a.cy = cast(floor(greatest(a.y0, b.y0) / {side}D) as int)"
    same = (F.col("a.cx") == F.col("b.cx")) & (F.col("a.cy") == F.col("b.cy"))
    if floor_of(a) and floor_of(b):
        same = same & (F.col("a.floor") == F.col("b.floor"))
    met = spread(b, "b").join(spread(a, "a"), same).where(f"{MEET} AND {own}")
    return met.select(*(F.col(f"a.{c}") for c in of_a), *(F.col(f"b.{c}") for c in of_b))


def join_list(pois: DataFrame, boxes: DataFrame) -> DataFrame:
    """(poi_id, object_id) whose boxes meet: every box of an object is tested against the place
    while pairs form, and one that meets is enough. Places are a building's: the planner measures
    them and copies few of them to the executors."""
    return meeting(pois.select("poi_id", *floor_of(pois), *CORNERS), boxes.select("object_id", *floor_of(boxes), *CORNERS), ["poi_id"], ["object_id"]).distinct()


def upper(pairs: DataFrame) -> DataFrame:
    """poi_id, bound: presence is at most 1, so flow is at most the length of the join list."""
    return pairs.groupBy("poi_id").agg(F.count("*").alias("bound"))


def area_upper(pois: DataFrame, boxes: DataFrame, pairs: DataFrame, points: DataFrame) -> DataFrame:
    """A tighter bound: of each object, at most the place's sample points inside its box."""
    one = boxes.groupBy("object_id").agg(*joined())
    inside = pairs.join(one, "object_id").join(points.select("poi_id", "n_points", "px", "py"), "poi_id").where("px >= x0 AND px <= x1 AND py >= y0 AND py <= y1")
    out = inside.groupBy("poi_id").agg(F.count("*").alias("hits"), F.first("n_points").alias("n_points"))
    return out.select("poi_id", (F.col("hits") / F.col("n_points")).alias("bound"))


def list_sizes(pois: DataFrame, boxes: DataFrame) -> DataFrame:
    """poi_id, length of the join list, 0 for places that nothing meets."""
    out = pois.select("poi_id").join(upper(join_list(pois, boxes)), "poi_id", "left")
    return out.select("poi_id", F.coalesce("bound", F.lit(0)).cast("long").alias("list_size"))
