"""The engine against brute-force SQL, closed forms and its own other ways."""

import math

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from roomflow import catalogue, metrics
from roomflow.functions import sql
from roomflow.operators import bounds, presence, regions, topology, tracking
from roomflow.plans import queries as q
from roomflow.plans import topk, workloads
from roomflow.plans.queries import interval_top_k, snapshot_top_k
from roomflow.plans.workloads import Workload
from roomflow.sources import generator, readings
from roomflow.sources.space import Space, share
from roomflow.sources.store import SpanStore
from roomflow.streaming import merge

TABLES = "region nation customer part orders lineitem events conversations".split()
SLOW = [n for n in catalogue.ORACLES if n.startswith("sweep_") and n not in ("sweep_instant_range", "sweep_interval_objects")]


def rows(df: pd.DataFrame) -> list[tuple]:
    def text(v):
        return "" if pd.isna(v) else f"{float(v):.9g}" if isinstance(v, (float, int, np.number)) and not isinstance(v, (bool, np.bool_)) else str(v)

    return sorted(tuple(map(text, r)) for r in df[sorted(df.columns)].itertuples(index=False))


@pytest.fixture(scope="session")
def duck(sf):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


@pytest.mark.parametrize("name", sorted(set(catalogue.ORACLES) - set(SLOW)))
def test_oracle(spark, sf, duck, name):
    want, got = duck.execute(catalogue.ORACLES[name]).df(), catalogue.QUERIES[name](spark, sf).toPandas()
    assert sorted(want.columns) == sorted(got.columns)
    assert rows(want) == rows(got)


def test_worked_records(spark):
    """Two tags: one passes two readers, the other is seen twice by the same one."""
    seen = [(1, 1, t) for t in (1000, 2000, 3000)] + [(1, 3, t) for t in (60_000, 61_000)] + [(2, 1, 5000), (2, 1, 90_000), (2, 1, 91_000)]
    df = spark.createDataFrame([(o, d, t, i) for i, (o, d, t) in enumerate(seen)], "object_id long, device_id int, t_ms long, reading_id long")
    spans = tracking.spans_of(df.unionByName(df)).orderBy("object_id", "rec_no")  # repeated rows change counts only
    got = [(r.object_id, r.device_id, r.t_start, r.t_end, r.n_readings, r.prev_device, r.prev_end, r.span_lo, r.span_hi) for r in spans.collect()]
    assert got == [(1, 1, 1000, 3000, 6, None, None, 999, 3000), (1, 3, 60_000, 61_000, 4, 1, 3000, 3000, 61_000), (2, 1, 5000, 5000, 2, None, None, 4999, 5000), (2, 1, 90_000, 91_000, 4, 1, 5000, 5000, 91_000)]
    states = {r.object_id: (r.state, r.covering, r.preceding, r.following) for r in tracking.state_at(spans, 30_000).collect()}
    assert states == {1: ("inactive", None, 1, 3), 2: ("inactive", None, 1, 1)}
    assert {r.object_id: r.changes for r in tracking.state_changes(spans, 2000, 61_000).collect()} == {1: 2, 2: 2}
    assert [(r.object_id, r.kind) for r in tracking.chain(spans, 2000, 30_000).orderBy("object_id").collect()] == [(1, 3), (2, 4)]


def test_index_equals_scan(spark, sf, tmp_path):
    w = Workload(spark, sf)
    path = str(tmp_path / "spans")
    spans = tracking.augment(w.records)
    store = SpanStore.write(spans, path, base_ms=60_000)
    assert SpanStore.open(spark, path).levels == store.levels and len(store.levels) > 2 and rows(store.all().toPandas()) == rows(spans.toPandas())
    times = (100_000, 1_800_000, 3_599_999, 60_000)
    for t in times:
        assert rows(store.at(t).toPandas()) == rows(tracking.at(spans, t).toPandas())
    each = store.at_each(list(times))
    for t in times:
        assert rows(each.where(F.col("t_ms") == t).drop("t_ms").toPandas()) == rows(store.at(t).toPandas())
    for a, b in ((0, 3_600_000), (1_500_000, 2_100_000), (59_999, 60_001)):
        assert rows(store.between(a, b).toPandas()) == rows(tracking.between(spans, a, b).toPandas())
    for df in (store.at(1_800_000), store.between(1_500_000, 2_100_000), w.at(1_800_000)):
        scan = df._jdf.queryExecution().executedPlan().toString()
        assert "PartitionFilters: [" in scan and "bucket" in scan.split("PartitionFilters: [")[1][:400]
    scanned = metrics.collected_io(store.at(1_800_000))[1]["scan_files"]
    assert 0 < scanned <= len(store.levels) < metrics.collected_io(store.all())[1]["scan_files"]


def test_lens_area(spark):
    """Presence of two crossing circles against the closed form of a lens."""
    space = Space(spark, step=0.05)
    r = spark.createDataFrame([(1, False, 14.0, 11.0, -1.0, 2.0, 15.5, 11.0, -1.0, 1.5)], "object_id long, active boolean, c1x double, c1y double, in1 double, out1 double, c2x double, c2y double, in2 double, out2 double")
    poi = spark.createDataFrame([(300, -1, 12.0, 8.0, 17.0, 14.0, 12_000)], "poi_id long, partition_id int, x0 double, y0 double, x1 double, y1 double, n_points long")
    got = presence.snapshot_presence(r, space.points(poi)).first().presence * 30
    a, b, d = 2.0, 1.5, 1.5
    p, q = (d * d + a * a - b * b) / (2 * d), (d * d + b * b - a * a) / (2 * d)
    want = a * a * math.acos(p / a) + b * b * math.acos(q / b) - d * math.sqrt(a * a - p * p)
    assert got == pytest.approx(want, rel=0.01)
    env = presence.envelope(r, space.points(poi), 0.05).first()
    assert env.presence_lo * 30 <= want <= env.presence_hi * 30


@pytest.mark.parametrize("plan", ["corridor", "grid"])
def test_bounded_equals_exhaustive(spark, sf, plan):
    w = Workload(spark, sf, plan=plan, divisor=8_640_000 if plan == "grid" else 720_000)
    pois, (t, ts, te) = share(w.pois, 10), (150_000, 75_000, 225_000) if plan == "grid" else (1_800_000, 1_500_000, 2_100_000)
    for k in (1, 5, 40):
        want = rows(snapshot_top_k(w.spans, w.space, pois, t, k).toPandas())
        assert want == rows(snapshot_top_k(w.spans, w.space, pois, t, k, "bounded", bound="area").toPandas())
    want = rows(interval_top_k(w.spans, w.space, pois, ts, te, 3).toPandas())
    assert want == rows(interval_top_k(w.spans, w.space, pois, ts, te, 3, "bounded", "coarse").toPandas())


def test_bounds_hold(spark, sf):
    w = Workload(spark, sf)
    for box in ("merge", "meet"):
        r = regions.snapshot(w.spans, w.space.devices(), 1_800_000)
        limit = bounds.upper(bounds.join_list(w.pois, regions.snapshot_boxes(r, box)))
        assert metrics.tightness(limit, presence.snapshot_flow(r, w.space.points(w.pois))).where("flow > bound").count() == 0


def test_best_first_stops_early(spark):
    """Groups whose bound is below the k-th flow are not opened, places below it not evaluated."""
    groups = {g: (100 - 10 * g, list(range(10 * g, 10 * g + 10))) for g in range(9)}
    opened, asked = [], []

    def expand(chosen):
        opened.extend(chosen)
        return {p: 100 - p for g in chosen for p in groups[g][1]}

    def evaluate(chosen):
        asked.extend(chosen)
        return {p: 99.5 - p for p in chosen}

    work = topk.best_first(groups, expand, evaluate, 3)
    assert sorted(opened) == [0] and sorted(asked) == [0, 1, 2] and (work.places, work.pruned, work.rounds) == (90, 87, 1)
    loose = topk.best_first(groups, expand, lambda chosen: {p: 0.5 for p in chosen}, 3)  # bounds say nothing
    assert loose.evaluated == 90 and topk.best_first({}, expand, evaluate, 3).flows == {}
    with pytest.raises(ValueError):
        pois = spark.createDataFrame([(1,)], "poi_id long")
        topk.cut(pois, pois, 0)


def test_first_batches_agree(spark, sf):
    w = Workload(spark, sf, plan="grid", divisor=8_640_000)
    want = interval_top_k(w.between(75_000, 225_000), w.space, w.pois, 75_000, 225_000, 5).collect()
    for first in (1, 40, 400):
        work = q.interval_work(w.between(75_000, 225_000), w.space, w.pois, 75_000, 225_000, 5, first=first)
        assert topk.cut(topk.as_flows(spark, work), w.pois, 5).collect() == want


def test_nodes_are_packed_until_few(spark):
    boxes = spark.range(3000).select(F.col("id").alias("object_id"), (F.col("id") * 20.0).alias("x0"), F.lit(0.0).alias("y0"), (F.col("id") * 20.0 + 5).alias("x1"), F.lit(3.0).alias("y1"))
    nodes = bounds.at_driver(bounds.pack(bounds.leaves(boxes)), most=100)
    assert len(nodes) <= 100 and sum(n.n for n in nodes) == 3000 and min(n.x0 for n in nodes) == 0 and max(n.x1 for n in nodes) == 2999 * 20 + 5


def test_box_joins(spark):
    """Pairs by cells against all pairs."""
    rng = np.random.default_rng(3)

    def made(n, name):
        x, y, a, b = rng.uniform(-200, 400, n), rng.uniform(-90, 90, n), rng.uniform(0, 150, n), rng.uniform(0, 9, n)
        return spark.createDataFrame(pd.DataFrame({name: range(n), "x0": x, "y0": y, "x1": x + a, "y1": y + b}))

    a, b = made(60, "poi_id"), made(80, "object_id")
    want = sorted(map(tuple, a.alias("a").crossJoin(b.alias("b")).where(bounds.MEET).select("poi_id", "object_id").collect()))
    assert sorted(map(tuple, bounds.meeting(a, b, ["poi_id"], ["object_id"]).collect())) == want and len(want) > 30


def test_blocks_equal_points(spark, sf):
    """What pieces and regions hold by whole blocks of points is what they hold point by point."""
    w = Workload(spark, sf)
    points = w.space.points(w.pois)
    for exclude in (False, True):
        pieces = regions.interval(w.between(1_500_000, 2_100_000), w.space.devices(), 1_500_000, 2_100_000, exclude_ranges=exclude)
        want = set(map(tuple, presence.covered(presence.interval_hits(pieces, points)).collect()))
        assert want == set(map(tuple, presence.covered(presence.interval_masks(pieces, points)).collect())) and want
    r = regions.snapshot(w.at(1_800_000), w.space.devices(), 1_800_000)
    want = {tuple(x) for x in presence.snapshot_hits(r, points).groupBy("poi_id").count().collect()}
    assert want == {tuple(x) for x in presence.snapshot_masks(r, points).groupBy("poi_id").agg(F.sum(F.bit_count("mask"))).where("2 > 1").collect() if x[1]}


@pytest.mark.parametrize("name", ["sweep_interval_objects", "sweep_interval_objects_bounded"])
def test_one_index_a_sweep(spark, sf, name, monkeypatch):
    """Settings of a sweep over objects read one index."""
    workloads._kept.cache_clear()
    written, write = [], SpanStore.write.__func__
    monkeypatch.setattr(SpanStore, "write", classmethod(lambda cls, *a, **k: (written.append(1), write(cls, *a, **k))[1]))
    assert catalogue.QUERIES[name](spark, sf).count() == 25 and len(written) == 1


def test_one_pass_for_all_shares(spark, sf, monkeypatch):
    """Flows of the exhaustive sweep over shares are computed once."""
    asked, own = [], q.interval_top_k
    monkeypatch.setattr(q, "interval_top_k", lambda *a, **k: (asked.append(1), own(*a, **k))[1])
    assert catalogue.QUERIES["sweep_airport_interval_share"](spark, sf).count() == 25 and len(asked) == 1


@pytest.mark.parametrize("name", ["door_distances", "lattice_door_distances"])
def test_doors_come_from_a_table(spark, sf, name):
    assert any("events.parquet" in f for f in catalogue.QUERIES[name](spark, sf).inputFiles())


def test_aggregate_needs_no_python(spark, sf):
    plan = catalogue.QUERIES["interval_presence_by_aggregate"](spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "ArrowAggregatePython" not in plan and "AggregateInPandas" not in plan


@pytest.mark.parametrize("options", [{}, {"plan": "grid"}, {"source": "lineitem"}], ids=str)
def test_no_filter_repeats_the_walk(spark, sf, options):
    """A walker's place is arithmetic of some length; no derived filter or join condition holds it again."""
    plan = Workload(spark, sf, **options).readings._jdf.queryExecution().executedPlan().toString()
    cycle = "64000" if options.get("plan") == "grid" else "40000"
    assert cycle in plan
    assert not [line for line in plan.splitlines() if ("Join" in line or "Filter" in line) and cycle in line]


def test_a_null_time_is_nowhere(spark):
    """Of rows without object or time there are no sightings, at no place, the first tile's neither."""
    df = spark.createDataFrame([(None, 0, 1), (0, None, 2), (0, 0, 3)], "object_id long, t_ms long, reading_id long")
    assert {r.reading_id for r in readings.sightings(df, Space(spark)).collect()} == {3}


def test_speeding_gap_is_empty(spark):
    df = spark.createDataFrame([(1, 0, 0, 0, 1, 1, None, None, None, -1, 0), (1, 40, 1000, 1000, 1, 2, 0, 0, 0, 0, 1000)], merge.SPANS)
    p = regions.interval(df, Space(spark).devices(), 0, 1000).where("kind = 'gap'").first()
    assert p.infeasible


def test_soundness(spark, sf):
    """With the merging gap as slack, active objects' regions hold the true place, too."""
    w = Workload(spark, sf)
    assert metrics.containment(w.spans, w.space, [600_000, 1_800_000]).where("NOT active AND violations > 0").count() == 0
    for d in (sf, "/root/testdata/sf0.01"):
        own = workloads.workload(spark, d)
        assert metrics.containment(own.spans, own.space, [300_000, 332_968, 900_000, 1_800_000, 2_700_000], slack_ms=tracking.MAX_GAP).where("violations > 0").count() == 0
    assert metrics.interval_containment(w.spans, w.space, 1_500_000, 2_100_000).first().violations == 0


class ThreeRooms(Space):
    """A hallway from (0, 0) to (24, 4) and three rooms of 8 by 8 m above it. Readers 0 and
    2 stand near the first room's door; the middle room's door is at its far side."""

    def devices(self):
        return self.spark.createDataFrame([(0, 7.0, 4.0, 1.0), (1, 23.0, 4.0, 1.0), (2, 5.0, 4.0, 1.0)], "device_id int, cx double, cy double, r double")

    def rooms(self):
        doors = {0: 7.0, 1: 15.5, 2: 23.0}
        return self.spark.createDataFrame([(i, 8.0 * i, 4.0, 8.0 * i + 8, 12.0, doors[i], 4.0) for i in range(3)], "partition_id int, x0 double, y0 double, x1 double, y1 double, door_x double, door_y double")

    def hallways(self):
        return self.spark.createDataFrame([(0, 0.0, 0.0, 24.0, 4.0)], "hall_id long, x0 double, y0 double, x1 double, y1 double")


@pytest.mark.parametrize("check", ["part", "point"])
def test_walls_matter(spark, check):
    """Seen by reader 0, then by reader 2, 9 s later: in a straight line the middle room is within
    reach, on foot it is not; the first room is either way."""
    space = ThreeRooms(spark)
    pois = spark.createDataFrame([(i, i, 8.0 * i, 4.0, 8.0 * i + 8, 12.0, 64.0, 256) for i in range(3)], "poi_id long, partition_id int, x0 double, y0 double, x1 double, y1 double, area double, n_points long")
    seen = [(1, 0, 0, 0), (1, 2, 9_000, 1)]
    spans = tracking.spans_of(spark.createDataFrame(seen, "object_id long, device_id int, t_ms long, reading_id long"))
    plain = {r.poi_id: r.flow for r in snapshot_top_k(spans, space, pois, 4_500, 3).collect()}
    walked = {r.poi_id: r.flow for r in snapshot_top_k(spans, space, pois, 4_500, 3, check=check).collect()}
    assert plain[1] > 0 and plain[0] > 0 and plain[2] == 0
    assert walked[1] == 0 and 0 < walked[0] <= plain[0]


def test_lattice_walks_by_dijkstra(spark):
    """Shortest walks of a lattice against a plain search."""
    import heapq

    space = Space(spark, "grid")
    at = {r.node_id: (r.x, r.y) for r in space.hallway_nodes().collect()}
    halls = [tuple(r)[1:] for r in space.hallways().collect()]
    near = {a: {b: math.dist(at[a], at[b]) for b in at if any(all(x0 <= p[0] <= x1 and y0 <= p[1] <= y1 for p in (at[a], at[b])) for x0, y0, x1, y1 in halls)} for a in at}
    got = {(r.a_id, r.b_id): r.w for r in topology.door_distances(space).collect()}
    assert len(got) == len(at) ** 2
    for a in list(at)[::37]:
        best, heap = {a: 0.0}, [(0.0, a)]
        while heap:
            d, n = heapq.heappop(heap)
            for m, w in near[n].items():
                if d + w < best.get(m, 1e9) - 1e-12:
                    best[m] = d + w
                    heapq.heappush(heap, (d + w, m))
        assert all(got[a, b] == pytest.approx(best[b]) for b in at)


def test_circle_in_rectangle(spark):
    """Presence of one circle cut by a rectangle's side against the closed form of a segment."""
    space = Space(spark, step=0.05)
    r = spark.createDataFrame([(1, True, 12.5, 11.0, -1.0, 2.0, 12.5, 11.0, -1.0, 2.0)], "object_id long, active boolean, c1x double, c1y double, in1 double, out1 double, c2x double, c2y double, in2 double, out2 double")
    poi = spark.createDataFrame([(300, -1, 12.0, 8.0, 17.0, 14.0, 12_000)], "poi_id long, partition_id int, x0 double, y0 double, x1 double, y1 double, n_points long")
    got = presence.snapshot_presence(r, space.points(poi)).first().presence * 30
    h = 2.0 - 0.5  # height of the segment beyond the side at x = 12
    want = math.pi * 4 - (4 * math.acos((2 - h) / 2) - (2 - h) * math.sqrt(2 * 2 * h - h * h))
    assert got == pytest.approx(want, rel=0.01)


def test_work_measured(spark, sf):
    rows_, io = metrics.collected_io(Workload(spark, sf).snapshot(percent=100))
    assert len(rows_) == 5 and io["scan_files"] > 0 and io["shuffle_rows"] > 0
    assert metrics.timed(lambda: spark.range(10), repeats=1) > 0


def test_generated_walkers(spark):
    generator.register(spark)
    df = spark.read.format("indoor_walk").options(objects=6, seconds=600, partitions=2).load()
    spans = tracking.spans_of(df)
    assert df.select("object_id").distinct().count() == 6
    pieces = regions.interval(spans, Space(spark).devices(), 0, 600_000)
    assert pieces.where("infeasible").count() == 0


def test_sql_surface(spark, sf):
    w = Workload(spark, sf)
    sql.register(spark, w.space, w.spans, w.pois)
    n = spark.sql("SELECT count(*) AS n FROM points p JOIN devices d ON ring_hit(p.px, p.py, d.cx, d.cy, -1D, d.r)").first().n
    want = w.space.points(w.pois).crossJoin(w.space.devices()).where("(px - cx) * (px - cx) + (py - cy) * (py - cy) <= r * r").count()
    assert n == want and spark.sql("SELECT gap_hit(1D, 0D, 0D, 0D, 0.5D, 2D, 0D, 0.5D, 1D) AS h, box_meets(0D,0D,1D,1D,1D,1D,2D,2D) AS b").first() == (True, True)


def sighting_stream(spark, w, path, last: int = 2):
    """Sightings as files in order of time, then of a stranger so much later that all records close."""
    for i in range(4):
        w.readings.where((F.col("t_ms") >= i * 900_000) & (F.col("t_ms") < (i + 1) * 900_000)).coalesce(1).write.parquet(f"{path}/{i}")
    for i in range(last):
        spark.range(1).select(F.lit(-1).cast("long").alias("object_id"), F.lit(0).alias("device_id"), F.lit(4_000_000 + i * 400_000).cast("long").alias("t_ms"), F.lit(0).cast("long").alias("reading_id")).coalesce(1).write.parquet(f"{path}/{4 + i}")
    return spark.readStream.schema(w.readings.schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", "true").parquet(path)


def test_stream_equals_batch(spark, sf, tmp_path):
    w = Workload(spark, sf)
    stream = sighting_stream(spark, w, str(tmp_path / "in"), last=3)
    query = merge.merge_readings(stream).writeStream.format("memory").queryName("closed").outputMode("append").option("checkpointLocation", str(tmp_path / "cp")).start()
    query.processAllAvailable()
    query.stop()
    names = ["object_id", "device_id", "t_start", "t_end", "n_readings", "rec_no", "prev_device", "prev_start", "prev_end", "span_lo", "span_hi"]
    got = sorted(map(tuple, spark.table("closed").where("object_id >= 0").select(*names).collect()), key=str)
    assert got == sorted(map(tuple, w.spans.select(*names).collect()), key=str)


def test_current_ranking(spark, sf, tmp_path):
    """Every batch's ranking is that of the spans closed so far."""
    w, answers = Workload(spark, sf), {}
    stream = sighting_stream(spark, w, str(tmp_path / "in"))
    writer = merge.current_top_k(stream, w.space, w.pois, lambda df, i: answers.update({i: [tuple(r) for r in df.collect()]}), k=3, lag_ms=300_000)
    query = writer.option("checkpointLocation", str(tmp_path / "cp")).start()
    query.processAllAvailable()
    query.stop()
    last = max(i for i, a in answers.items() if a and a[0][0] < 3_600_000)
    t = answers[last][0][0]
    assert answers[last] == [(t, *r) for r in map(tuple, snapshot_top_k(w.at(t), w.space, w.pois, t, 3).collect())]


def test_windows(spark, sf):
    """Session windows against a plain pass, sliding counts against a plain count."""
    w = Workload(spark, sf)
    seen, want = w.readings.toPandas().sort_values(["object_id", "device_id", "t_ms"]), []
    for (o, d), g in seen.groupby(["object_id", "device_id"]):
        cut = np.flatnonzero(np.diff(g.t_ms.to_numpy()) >= 20_000) + 1
        want += [(o, d, x.min(), x.max(), len(x)) for x in np.split(g.t_ms.to_numpy(), cut)]
    assert sorted(map(tuple, merge.session_records(w.readings).select("object_id", "device_id", "t_start", "t_end", "n_readings").collect())) == sorted(want)
    got = {(r.begins.timestamp(), r.device_id): r.objects for r in merge.sightings_per_window(w.readings, width="10 minutes", slide="5 minutes").collect()}
    for (b, d), n in list(got.items())[:40]:
        own = seen[(seen.device_id == d) & (seen.t_ms >= b * 1000) & (seen.t_ms < b * 1000 + 600_000)]
        assert n == own.object_id.nunique()


ASKED = [(1_500_000, 2_100_000, 100), (900_000, 2_700_000, 100), (1_000_000, 1_000_500, 100), (900_000, 2_700_000, 40)]


def test_pieces_of_several_intervals(spark, sf):
    """One pass gives each interval the pieces that it has by itself, each with its box."""
    w = Workload(spark, sf)
    made = regions.intervals(w.spans, [(ts, te, F.col("object_id") % 100 < of) for ts, te, of in ASKED])
    made = regions.boxed_once(regions.placed(made, w.space.devices())).persist()
    names = ["object_id", "kind", "c1x", "c1y", "c2x", "c2y", "budget", "clip1", "clip2", "d1", "d2", *bounds.CORNERS]
    for i, (ts, te, of) in enumerate(ASKED):
        own = regions.piece_boxes(regions.interval(w.between(ts, te).where(F.col("object_id") % 100 < of), w.space.devices(), ts, te))
        got = [tuple(r) for r in made.where(F.shiftright("of", i).bitwiseAND(1) == 1).select(*names).collect()]
        assert sorted(got, key=str) == sorted((tuple(r) for r in own.select(*names).collect()), key=str) and got
    assert made.count() < sum(made.where(F.shiftright("of", i).bitwiseAND(1) == 1).count() for i in range(4))


@pytest.mark.parametrize("boxes", ["coarse", "fine"])
def test_searches_in_one_go(spark, sf, boxes):
    """Searches that share pieces, lists and flows answer as each does by itself."""
    w = Workload(spark, sf)
    asked = [(*a, share(w.pois, p)) for a, p in zip(ASKED, (4, 10, 100, 100), strict=True)]
    for own, work in zip(asked, q.interval_works(w.spans, w.space, asked, 5, boxes), strict=True):
        ts, te, of, pois = own
        alone = q.interval_work(w.between(ts, te).where(F.col("object_id") % 100 < of), w.space, pois, ts, te, 5, boxes)
        assert (work.flows, work.places, work.groups, work.opened, work.lists, work.rounds) == (alone.flows, alone.places, alone.groups, alone.opened, alone.lists, alone.rounds)


@pytest.mark.parametrize("name", ["sweep_interval_objects_bounded", "sweep_airport_interval_length_bounded", "sweep_airport_interval_share_bounded"])
def test_one_pass_a_bounded_sweep(spark, sf, name, monkeypatch):
    """A bounded sweep over an interval deals its pieces once, not once a setting, and joins no boxes by a shuffle."""
    read, own = [], SpanStore.between
    monkeypatch.setattr(SpanStore, "between", lambda *a: (read.append(1), own(*a))[1])
    settings = {r.setting for r in catalogue.QUERIES[name](spark, sf).collect()}
    assert len(settings) in (5, 6) and len(read) == 1
