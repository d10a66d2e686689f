"""A data source of random walkers, for runs of any size: spark.read.format("indoor_walk")."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import SparkSession
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition


class Objects(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class WalkReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.seconds = int(options.get("objects", 1000)), int(options.get("seconds", 3600))
        self.radius, self.seed, self.parts = float(options.get("radius", 1.5)), int(options.get("seed", 1)), int(options.get("partitions", 8))

    def partitions(self) -> list[Objects]:
        step = -(-self.n // self.parts)
        return [Objects(i, min(i + step, self.n)) for i in range(0, self.n, step)]

    def read(self, part: Objects) -> Iterator[pa.RecordBatch]:
        """Random waypoints in the corridor plan: to a random room's door through the hallway, into
        the room, a stay, and back, at 1.1 m/s; a sighting each second inside a reader's circle."""
        doors = np.array([(8.0 * (i % 50) + 4, 8.0 if i < 50 else 14.0) for i in range(100)])
        readers = np.vstack([doors, [(8.0 * (j + 4), 11.0) for j in range(43)]])
        for o in range(part.first, part.last):
            rng = np.random.default_rng((self.seed, o))
            at, path, total = doors[rng.integers(100)], [], 0.0
            path.append(at)
            times = [0.0]
            while times[-1] < self.seconds:
                door = doors[rng.integers(100)]
                inward = -1 if door[1] < 11 else 1
                inside = door + (rng.uniform(-3, 3), inward * rng.uniform(1, 7))
                for stop, stay in ((door, 0.0), (inside, float(rng.uniform(5, 120))), (door, 0.0)):
                    times.append(times[-1] + float(np.hypot(*(stop - path[-1]))) / 1.1 + 1e-9)
                    path.append(stop)
                    if stay:
                        times.append(times[-1] + stay)
                        path.append(stop)
            t = np.arange(self.seconds, dtype=np.float64)
            xy = np.column_stack([np.interp(t, times, [p[0] for p in path]), np.interp(t, times, [p[1] for p in path])])
            d2 = ((xy[:, None, :] - readers[None]) ** 2).sum(2)
            s, r = np.nonzero(d2 <= self.radius**2)
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(s), o)), pa.array(r.astype(np.int32)), pa.array(s * 1000), pa.array(o * self.seconds + s)], names=["object_id", "device_id", "t_ms", "reading_id"])


class IndoorWalk(DataSource):
    """Options: objects, seconds, radius, seed, partitions."""

    @classmethod
    def name(cls) -> str:
        return "indoor_walk"

    def schema(self) -> str:
        return "object_id long, device_id int, t_ms long, reading_id long"

    def reader(self, schema) -> WalkReader:
        return WalkReader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(IndoorWalk)
