"""Floor plans: readers, rooms, doors, places of interest and their sample points.

A plan is a dimension of fixed size (about 100 rooms, 143 readers, 375 places); its tables are
generated by rule and are small enough to broadcast for one building.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TILE = 8.0  # metres; readers and points meet regions by tile


@dataclass(frozen=True)
class Space:
    spark: SparkSession
    plan: str = "corridor"
    radius: float = 1.5
    step: float = 0.5
    floors: int = 1  # of equal plan; ids run on from floor to floor

    def _each_floor(self, df: DataFrame, id_col: str, per_floor: int) -> DataFrame:
        """A row for each floor, with `floor` and an id of its own; one floor needs no such key."""
        if self.floors == 1:
            return df
        out = df.withColumn("floor", F.explode(F.sequence(F.lit(0), F.lit(self.floors - 1))))
        return out.withColumn(id_col, (F.col(id_col) + F.col("floor") * per_floor).cast(df.schema[id_col].dataType))

    def devices(self) -> DataFrame:
        """device_id, cx, cy, r of 143 readers: one at every door, the others in the hallway."""
        ids = self.spark.range(143).select(F.col("id").cast("int").alias("device_id"))
        if self.plan == "corridor":
            x = "CASE WHEN device_id < 100 THEN 8 * (device_id % 50) + 4 ELSE 8 * (device_id - 100 + 4) END"
            y = "CASE WHEN device_id < 50 THEN 8 WHEN device_id < 100 THEN 14 ELSE 11 END"
        else:
            x = f"CASE WHEN device_id < 100 THEN {self._door('device_id')[0]} WHEN device_id < 136 THEN 22 * ((device_id - 100) % 6) ELSE 22 * ((5 * (device_id - 136)) % 6) END"
            y = f"CASE WHEN device_id < 100 THEN {self._door('device_id')[1]} WHEN device_id < 136 THEN 22 * ((device_id - 100) div 6) ELSE 22 * ((2 * (device_id - 136)) % 5) + 11 END"
        out = ids.select("device_id", F.expr(x).cast("double").alias("cx"), F.expr(y).cast("double").alias("cy"), F.lit(float(self.radius)).alias("r"))
        return self._each_floor(out, "device_id", 143)

    def _door(self, room: str) -> tuple[str, str]:
        if self.plan == "corridor":
            return f"(8 * ({room} % 50) + 4)", f"(CASE WHEN {room} < 50 THEN 8 ELSE 14 END)"
        return f"(22 * (({room} div 4) % 5) + 7 + 8 * ({room} % 2))", f"(22 * ({room} div 20) + 3 + 16 * (({room} div 2) % 2))"

    def rooms(self) -> DataFrame:
        """partition_id, x0, y0, x1, y1, door_x, door_y of the 100 rooms."""
        ids = self.spark.range(100).select(F.col("id").cast("int").alias("partition_id"))
        if self.plan == "corridor":
            x, y = "8 * (partition_id % 50)", "CASE WHEN partition_id < 50 THEN 0 ELSE 14 END"
        else:
            x = "22 * ((partition_id div 4) % 5) + 3 + 8 * (partition_id % 2)"
            y = "22 * (partition_id div 20) + 3 + 8 * ((partition_id div 2) % 2)"
        dx, dy = self._door("partition_id")
        out = ids.select("partition_id", F.expr(x).cast("double").alias("x0"), F.expr(y).cast("double").alias("y0"), F.expr(dx).cast("double").alias("door_x"), F.expr(dy).cast("double").alias("door_y"))
        return self._each_floor(out.withColumns({"x1": F.col("x0") + 8, "y1": F.col("y0") + 8}), "partition_id", 100)

    @property
    def one_hallway(self) -> bool:
        """Is the hallway one convex rectangle, all in sight?"""
        return self.plan == "corridor"

    def hallway_nodes(self) -> DataFrame:
        """node_id, x, y of doors and, in a lattice plan, the corners that hallways turn at."""
        doors = self.rooms().select(F.col("partition_id").cast("long").alias("node_id"), F.col("door_x").alias("x"), F.col("door_y").alias("y"), *self.floor_key)
        if self.one_hallway:
            return doors
        block = self.spark.range(25).select((F.col("id") % 5).alias("i"), F.floor(F.col("id") / 5).alias("j"), "id")
        corner = F.explode(F.array(*[F.struct(F.lit(k).alias("k"), F.lit(dx).alias("dx"), F.lit(dy).alias("dy")) for k, (dx, dy) in enumerate(((3, 3), (19, 3), (3, 19), (19, 19)))]))
        corners = block.select("*", corner.alias("c")).select((F.lit(100 * self.floors) + F.col("id") * 4 + F.col("c.k")).alias("node_id"), (22.0 * F.col("i") + F.col("c.dx")).alias("x"), (22.0 * F.col("j") + F.col("c.dy")).alias("y"))
        return doors.unionByName(self._each_floor(corners, "node_id", 100))

    def hallways(self) -> DataFrame:
        """hall_id, x0, y0, x1, y1: convex parts whose union is the hallway."""
        if self.one_hallway:
            rows = [(0, 0.0, 8.0, 400.0, 14.0)]
        else:
            rows = [(k, 22.0 * k - 3, -3.0, 22.0 * k + 3, 113.0) for k in range(6)] + [(6 + k, -3.0, 22.0 * k - 3, 113.0, 22.0 * k + 3) for k in range(6)]
        return self._each_floor(self.spark.createDataFrame(rows, "hall_id long, x0 double, y0 double, x1 double, y1 double"), "hall_id", 12)

    @property
    def floor_key(self) -> list[str]:
        return ["floor"] if self.floors > 1 else []

    def pois(self, part: DataFrame) -> DataFrame:
        """poi_id, name, brand, kind, partition_id (-1: hallway), x0, y0, x1, y1, area, n_points,
        ring of up to 375 places named by `part`: three strips a room (2, 3 and 3 m deep, counted
        from the lower wall in a corridor and from the door wall in a lattice) and 75 hallway tiles of 5 by 6 m."""
        p = part.where(f"p_partkey < {375 * self.floors}").select((F.col("p_partkey") % 375).alias("poi_id"), F.expr("cast(p_partkey div 375 as int)").alias("floor"), F.col("p_name").alias("name"), F.col("p_brand").alias("brand"), F.col("p_type").alias("kind"))
        room, strip, h = "cast(poi_id div 3 as int)", "(poi_id % 3)", "(poi_id - 300)"
        near, far = f"element_at(array(0, 2, 5), cast({strip} + 1 as int))", f"element_at(array(2, 5, 8), cast({strip} + 1 as int))"
        if self.plan == "corridor":
            up = "true"
            rx, wall = f"8 * ({room} % 50)", f"(CASE WHEN {room} >= 50 THEN 14 ELSE 0 END)"
            hx, hy = f"12 + 5 * {h}", "8"
        else:
            up = f"((({room} div 2) % 2) = 0)"  # the door is in the lower wall
            rx, wall = f"22 * (({room} div 4) % 5) + 3 + 8 * ({room} % 2)", self._door(room)[1]
            hx, hy = f"22 * (({h} div 3) % 5) + 3.5D + 5 * ({h} % 3)", f"22 * ({h} div 15) - 3"
        inside = "poi_id < 300"
        cols = {
            "partition_id": f"cast(CASE WHEN {inside} THEN {room} ELSE -1 END as int)",
            "x0": f"cast(CASE WHEN {inside} THEN {rx} ELSE {hx} END as double)",
            "y0": f"cast(CASE WHEN NOT {inside} THEN {hy} WHEN {up} THEN {wall} + {near} ELSE {wall} - {far} END as double)",
            "x1": f"cast(CASE WHEN {inside} THEN {rx} + 8 ELSE {hx} + 5 END as double)",
            "y1": f"cast(CASE WHEN NOT {inside} THEN {hy} + 6 WHEN {up} THEN {wall} + {far} ELSE {wall} - {near} END as double)",
        }
        p = p.select("*", *(F.expr(v).alias(k) for k, v in cols.items()))
        nx, ny = F.round((F.col("x1") - F.col("x0")) / self.step), F.round((F.col("y1") - F.col("y0")) / self.step)
        corner = [F.struct(F.col(a).alias("x"), F.col(b).alias("y")) for a, b in (("x0", "y0"), ("x1", "y0"), ("x1", "y1"), ("x0", "y1"))]
        if self.floors == 1:
            p = p.drop("floor")
        else:
            p = p.withColumns({"poi_id": F.col("poi_id") + 375 * F.col("floor"), "partition_id": F.when(F.col("partition_id") >= 0, F.col("partition_id") + 100 * F.col("floor")).otherwise(-1)})
        return p.withColumns({"area": (F.col("x1") - F.col("x0")) * (F.col("y1") - F.col("y0")), "n_points": (nx * ny).cast("long"), "ring": F.array(*corner)})

    def points(self, pois: DataFrame) -> DataFrame:
        """poi_id, partition_id, px, py, tx, ty, n_points: centres of a grid of `step` metres. A
        place's points are numbered; `word` and `mask` say which bit of which 64-bit word stands
        for the point, so that sets of a place's points are a few numbers."""
        h = self.step
        floor = [c for c in pois.columns if c == "floor"]
        cells = pois.select("poi_id", "partition_id", "n_points", *floor, "x0", "y0", F.explode(F.sequence(F.lit(0), F.round((F.col("x1") - F.col("x0")) / h).cast("int") - 1)).alias("i"), "y1")
        cells = cells.select("*", F.explode(F.sequence(F.lit(0), F.round((F.col("y1") - F.col("y0")) / h).cast("int") - 1)).alias("j"))
        out = cells.select("poi_id", "partition_id", "n_points", *floor, (F.col("x0") + (F.col("i") + F.lit(0.5)) * F.lit(h)).alias("px"), (F.col("y0") + (F.col("j") + F.lit(0.5)) * F.lit(h)).alias("py"), (F.col("i") * F.round((F.col("y1") - F.col("y0")) / h).cast("int") + F.col("j")).alias("_k"))
        out = out.withColumns({"word": F.shiftright("_k", 6), "mask": F.expr("shiftleft(1L, _k & 63)")}).drop("_k")
        out = out.withColumns({"tx": F.floor(F.col("px") / TILE).cast("int"), "ty": F.floor(F.col("py") / TILE).cast("int")})
        out.few = self.step >= 0.1 and self.floors <= 20  # at most 375 places of 30 square metres a floor
        return out


def share(pois: DataFrame, percent: float) -> DataFrame:
    """A fixed pseudo-random subset of the places."""
    return pois.where((F.col("poi_id") * 7919) % 375 < F.lit(3.75 * percent))


def keys(a: DataFrame, b: DataFrame, *others: str) -> list[str]:
    """What rows of a plan meet by: the floor, if both sides tell it, and `others`."""
    return [c for c in ("floor",) if c in a.columns and c in b.columns] + list(others)


def tiles(df: DataFrame, x0: str, y0: str, x1: str, y1: str) -> DataFrame:
    """A row for each tile that a box touches."""
    out = df.withColumn("tx", F.explode(F.expr(f"sequence(cast(floor({x0} / {TILE}D) as int), cast(floor({x1} / {TILE}D) as int))")))
    return out.withColumn("ty", F.explode(F.expr(f"sequence(cast(floor({y0} / {TILE}D) as int), cast(floor({y1} / {TILE}D) as int))")))
