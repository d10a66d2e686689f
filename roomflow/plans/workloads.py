"""Experiment workloads: the top-k queries over a range of one parameter, others at their default."""

from __future__ import annotations

import functools
from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import regions, tracking
from ..sources.store import SpanStore
from ..sources import generator, readings
from ..sources.space import Space, share
from . import queries as q
from . import topk

# The experiments' settings; the middle of the model hour is the query instant.
KS, SHARES, RANGES, MINUTES, FRACTIONS = (1, 2, 3, 4, 5, 10, 15), (2, 4, 6, 8, 10), (1.0, 1.5, 2.0, 2.5), (10, 20, 30, 40, 50, 60), (20, 40, 60, 80, 100)
K, SHARE, RANGE, LENGTH, MIDDLE = 5, 4, 1.5, 30, 1_800_000


def around(minutes: float) -> tuple[int, int]:
    half = int(minutes * 30_000)
    return MIDDLE - half, MIDDLE + half


def _of(spans: DataFrame, fraction: int) -> DataFrame:
    """Spans of the objects whose ids are below so many hundredths."""
    return spans.where(F.col("object_id") % 100 < fraction) if fraction < 100 else spans


class Workload:
    """Inputs of one data set at one detection range. Its spans are written once to a time index,
    which all queries read by partition pruning."""

    def __init__(self, spark: SparkSession, sf_dir: str, source: str = "events", plan: str = "corridor", radius: float = RANGE, divisor: int = readings.HOUR, walkers: int = 10_000, floors: int = 1):
        self.spark, self.space = spark, Space(spark, plan, radius, floors=floors)

        def read(name: str) -> DataFrame:
            return spark.read.parquet(f"{sf_dir}/{name}.parquet")

        if source == "walkers":  # random waypoints, a sighting a second
            generator.register(spark)
            made = spark.read.format("indoor_walk").options(objects=walkers, seconds=3600, radius=radius, partitions=max(8, walkers // 500)).load()
            self.times, self.readings = None, made
        else:
            self.times = self._times(read, source, divisor)
            self.readings = readings.sightings(self.times, self.space)
        self.pois = self.space.pois(read("part")).persist()  # 375 rows
        self._boxes: dict[tuple[int, int], DataFrame] = {}
        self._records: DataFrame | None = None
        self._store: SpanStore | None = None

    @staticmethod
    def _times(read: Callable[[str], DataFrame], source: str, divisor: int) -> DataFrame:
        return readings.event_times(read("events"), divisor) if source == "events" else readings.shipment_times(read("lineitem"), read("orders"))

    @property
    def records(self) -> DataFrame:
        if self._records is None:
            self._records = tracking.merge_readings(self.readings)
        return self._records

    @property
    def store(self) -> SpanStore:
        if self._store is None:
            self._store = SpanStore.write(tracking.augment(self.records))
        return self._store

    @property
    def spans(self) -> DataFrame:
        """All spans, for what is not about a time."""
        return self.store.all()

    def at(self, t: int) -> DataFrame:
        return self.store.at(t)

    def between(self, ts: int, te: int) -> DataFrame:
        return self.store.between(ts, te)

    def boxes(self, ts: int, te: int) -> DataFrame:
        """Boxes of the pieces of an interval, kept: the levels of a hierarchy all read them."""
        if (ts, te) not in self._boxes:
            self._boxes[ts, te] = regions.piece_boxes(regions.interval(self.between(ts, te), self.space.devices(), ts, te)).persist()
        return self._boxes[ts, te]

    def snapshot(self, k: int = K, percent: float = SHARE, t: int = MIDDLE, **how) -> DataFrame:
        return q.snapshot_top_k(self.at(t), self.space, share(self.pois, percent), t, k, **how)

    def interval(self, k: int = K, percent: float = SHARE, minutes: float = LENGTH, fraction: int = 100, **how) -> DataFrame:
        ts, te = around(minutes)
        return q.interval_top_k(_of(self.between(ts, te), fraction), self.space, share(self.pois, percent), ts, te, k, **how)

    def snapshot_work(self, k: int = K, percent: float = 100, t: int = MIDDLE, **how) -> topk.Work:
        return q.snapshot_work(self.at(t), self.space, share(self.pois, percent), t, k, **how)

    def interval_work(self, k: int = K, percent: float = 100, minutes: float = LENGTH, fraction: int = 100, **how) -> topk.Work:
        ts, te = around(minutes)
        return q.interval_work(_of(self.between(ts, te), fraction), self.space, share(self.pois, percent), ts, te, k, **how)


@functools.lru_cache(maxsize=32)
def _kept(app: str, spark: SparkSession, sf_dir: str, options: tuple) -> Workload:
    return Workload(spark, sf_dir, **dict(options))


def workload(spark: SparkSession, sf_dir: str, source: str = "events", **options) -> Workload:
    """The workload of these options, made once a session: its spans are kept as an index is."""
    return _kept(spark.sparkContext.applicationId, spark, sf_dir, tuple(sorted({"source": source, **options}.items())))


def sweep(values: Iterable, run: Callable[[object], DataFrame]) -> DataFrame:
    """setting, rank, poi_id, flow over the values of one parameter."""
    out = None
    for v in values:
        own = run(v).select(F.lit(float(v)).alias("setting"), "rank", "poi_id", "flow")
        out = own if out is None else out.unionByName(own)
    return out


def _local(flows: DataFrame) -> DataFrame:
    """poi_id, flow of a building's places, computed once for all that reads them."""
    return flows.sparkSession.createDataFrame([(r.poi_id, r.flow) for r in flows.select("poi_id", "flow").collect()], "poi_id long, flow double")


def _shared(how: dict) -> bool:
    """Can settings of a bounded sweep be searched in one go?"""
    return how.get("method") == "bounded" and how.get("check", "none") == "none" and how.get("bound", "count") == "count"


def sweep_bounded(w: Workload, values: Iterable, boxes: str = "fine", percent: float | None = SHARE, minutes: float | None = LENGTH, fraction: int | None = 100) -> DataFrame:
    """The sweep by bounded searches over an interval, all from one pass over its pieces. The
    parameter that is None takes the values."""
    asked = [(*around(v if minutes is None else minutes), v if fraction is None else fraction, share(w.pois, v if percent is None else percent)) for v in values]
    works = q.interval_works(w.between(min(a[0] for a in asked), max(a[1] for a in asked)), w.space, asked, K, boxes)
    found = {v: topk.cut(topk.as_flows(w.spark, work), a[3], K) for v, work, a in zip(values, works, asked, strict=True)}
    return sweep(values, found.get)


def sweep_share(w: Workload, kind: str, **how) -> DataFrame:
    """The sweep over shares of the places: a place's flow is the same in all of them. Flows of the
    widest share are computed once, and bounded searches over an interval share what they derive."""
    if how.get("method") != "bounded":
        flows = _local(getattr(w, kind)(percent=max(SHARES), k=375 * w.space.floors, **how))
        return sweep(SHARES, lambda p: topk.cut(flows, share(w.pois, p), K))
    if kind == "interval" and _shared(how):
        return sweep_bounded(w, SHARES, how.get("boxes", "fine"), percent=None)
    return sweep(SHARES, lambda p: getattr(w, kind)(percent=p, **how))


def sweep_fraction(w: Workload, **how) -> DataFrame:
    """The sweep over the number of objects, which are those of ids below so many hundredths: hits
    are counted once by hundredth, and a setting adds up its own. Bounded searches share what they
    derive."""
    if _shared(how):
        return sweep_bounded(w, FRACTIONS, how.get("boxes", "fine"), fraction=None)
    if how.get("method") == "bounded" or how.get("check", "none") != "none":
        return sweep(FRACTIONS, lambda f: w.interval(fraction=f, **how))
    (ts, te), pois = around(LENGTH), share(w.pois, SHARE)
    rows = q.interval_flow_by_hundredth(w.between(ts, te), w.space, pois, ts, te).collect()  # at most 100 a place
    hits = w.spark.createDataFrame([tuple(r) for r in rows], "part long, poi_id long, hits long, n_points long")

    def at(f: int) -> DataFrame:
        own = hits.where(F.col("part") < f).groupBy("poi_id").agg(F.sum("hits").alias("hits"), F.first("n_points").alias("n_points"))
        return topk.cut(own.select("poi_id", (F.col("hits") / F.col("n_points")).alias("flow")), pois, K)

    return sweep(FRACTIONS, at)


def sweep_k(run: Callable[[int], DataFrame]) -> DataFrame:
    """The sweep over k: flows are the same for all k, so the longest answer is computed once and
    each setting is its head."""
    settings = F.explode(F.filter(F.array(*[F.lit(float(k)) for k in KS]), lambda s: s >= F.col("rank")))
    return run(max(KS)).select(settings.alias("setting"), "rank", "poi_id", "flow")


#: Of each experiment: options of its workload, the settings it runs through, and what a setting is.
EXPERIMENTS: dict[str, tuple[dict, tuple, str]] = {
    "instant_k": ({}, KS, "k"),
    "instant_share": ({}, SHARES, "percent"),
    "instant_range": ({}, RANGES, "radius"),
    "interval_range": ({}, RANGES, "radius"),
    "interval_k": ({}, KS, "k"),
    "interval_share": ({}, SHARES, "percent"),
    "interval_objects": ({"source": "lineitem"}, FRACTIONS, "fraction"),
    "interval_length": ({}, MINUTES, "minutes"),
    "airport_instant_k": ({"source": "lineitem"}, KS, "k"),
    "airport_instant_share": ({"source": "lineitem"}, SHARES, "percent"),
    "airport_interval_k": ({"source": "lineitem"}, KS, "k"),
    "airport_interval_share": ({"source": "lineitem"}, SHARES, "percent"),
    "airport_interval_length": ({"source": "lineitem"}, MINUTES, "minutes"),
}
WALKERS = (10_000, 20_000, 30_000, 40_000, 50_000)  # fixed values: numbers of generated objects


def at_setting(spark: SparkSession, sf_dir: str, name: str, value: object) -> tuple[Workload, dict]:
    """The workload and the query's parameters at one setting of an experiment."""
    options, _, what = EXPERIMENTS.get(name) or ({"source": "walkers"}, WALKERS, "walkers")
    own = {what: value} if what in ("radius", "walkers") else {}
    return workload(spark, sf_dir, **options, **own), {} if own else {what: value}


def experiments(spark: SparkSession, sf_dir: str, **how) -> dict[str, Callable[[], DataFrame]]:
    """The thirteen experiments by name; `how` chooses the method (method='bounded', boxes=...)."""

    def runner(name: str) -> Callable[[], DataFrame]:
        kind = "snapshot" if "instant" in name else "interval"
        own = {k: v for k, v in how.items() if k in ("method", "bound", "check", "box" if kind == "snapshot" else "boxes")}

        def run(value: object) -> DataFrame:
            w, given = at_setting(spark, sf_dir, name, value)
            return getattr(w, kind)(**given, **own)

        _, settings, what = EXPERIMENTS[name]
        if what in ("percent", "fraction"):
            w = workload(spark, sf_dir, **EXPERIMENTS[name][0])
            return lambda: sweep_share(w, kind, **own) if what == "percent" else sweep_fraction(w, **own)
        if what == "minutes" and _shared(own):
            return lambda: sweep_bounded(workload(spark, sf_dir, **EXPERIMENTS[name][0]), settings, own.get("boxes", "fine"), minutes=None)
        return lambda: sweep_k(run) if what == "k" else sweep(settings, run)

    return {name: runner(name) for name in EXPERIMENTS}
