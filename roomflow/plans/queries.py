"""Top-k queries at an instant and over an interval: compute every flow, or bound and prune."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import bounds, presence, regions, topology
from ..sources.space import Space, keys, tiles
from ..sources.store import SpanStore
from . import topk

SPANS_A_PART = 100_000  # dealt by object: what is kept for an object's points must fit a task


def _ids(space: Space, ids: list[int], name: str = "poi_id") -> DataFrame:
    return space.spark.createDataFrame([(i,) for i in ids], f"{name} long")


def _grouped(pois: DataFrame, nodes: list) -> tuple[dict, dict, dict, dict]:
    """By place group: its places, its floor, the nodes whose boxes meet the group's, and what the
    search starts from, the bound with the ids of the places."""
    members: dict[int, list] = defaultdict(list)
    floor = bounds.floor_of(pois)
    for p in pois.select("poi_id", *floor, *bounds.CORNERS, bounds.centre(bounds.SIDE, floor).alias("node")).collect():  # places of a building
        members[p.node].append(p)
    hull = {g: (min(p.x0 for p in own), min(p.y0 for p in own), max(p.x1 for p in own), max(p.y1 for p in own)) for g, own in members.items()}
    level = {g: own[0].floor if floor else None for g, own in members.items()}
    met = {g: [n for n in nodes if (not floor or n.floor == level[g]) and n.x0 <= x1 and x0 <= n.x1 and n.y0 <= y1 and y0 <= n.y1] for g, (x0, y0, x1, y1) in hull.items()}
    groups = {g: (sum(n.n for n in met[g]), sorted(p.poi_id for p in own)) for g, own in members.items()}
    return members, level, met, groups


def bounded(space: Space, pois: DataFrame, boxed: DataFrame, flows: Callable[[DataFrame], DataFrame], k: int, bound: str = "count", first: int | None = None, measure: bool = False) -> topk.Work:
    """The best-first search over places. `boxed` (kept) has object_id and box columns, one row for
    each of an object's boxes; `flows` gives exact flows on the sample points it gets.

    Objects hang under nodes of a lattice and places under groups. A group's bound adds the counts
    of the nodes whose boxes meet the group's, on the driver, since both are a building's (coarser
    nodes are made until they are few). Opening a group builds the join lists of its places from
    the boxes under those nodes alone, each tested against the places as pairs form.
    """
    spark = space.spark
    leaf = bounds.leaves(boxed).persist()
    try:
        nodes = bounds.at_driver(bounds.pack(leaf))
        members, level, met, groups = _grouped(pois, nodes)
        floor = bounds.floor_of(pois)
        points = space.points(pois)
        several = "piece" in boxed.columns

        def expand(chosen: list[int]) -> dict[int, float]:
            cells = sorted({n.node for g in chosen for n in met[g]})
            rows = [(p.poi_id, level[g], p.x0, p.y0, p.x1, p.y1) for g in chosen for p in members[g]]
            places = spark.createDataFrame(rows, "poi_id long, floor int, x0 double, y0 double, x1 double, y1 double")
            places = places if floor else places.drop("floor")
            own = leaf
            if len(cells) < len(nodes) <= bounds.MOST_NODES and len(cells) <= 256:  # else nearly all objects are asked
                own = leaf.where(F.col("node").isin(cells))
            boxes = boxed.select("object_id", *floor, *bounds.CORNERS)
            boxes = own if not several else boxes if own is leaf else boxes.join(own.select("object_id"), "object_id", "left_semi")
            pairs = bounds.meeting(places, boxes, ["poi_id"], ["object_id"])
            pairs = pairs.distinct() if several else pairs
            limit = bounds.upper(pairs) if bound == "count" else bounds.area_upper(places, boxes, pairs, points)
            return {r.poi_id: r.bound for r in limit.collect()}

        def evaluate(chosen: list[int]) -> dict[int, float]:
            few = points.join(F.broadcast(_ids(space, chosen)), "poi_id", "left_semi")  # a round's places
            few.few = getattr(points, "few", False)
            return {r.poi_id: r.flow for r in flows(few).collect()}

        work = topk.best_first(groups, expand, evaluate, k, first)
        if measure:
            seen = pois.join(F.broadcast(_ids(space, list(work.flows))), "poi_id", "left_semi").select("poi_id", *floor, *bounds.CORNERS)
            met_by = bounds.meeting(seen, boxed.select("object_id", *floor, *bounds.CORNERS), ["poi_id"], ["object_id"])
            work.objects, work.derived = leaf.count(), met_by.select("object_id").distinct().count()
        return work
    finally:
        leaf.unpersist()


def _snapshot_flows(space: Space, check: str) -> Callable[[DataFrame, DataFrame], DataFrame]:
    def flows(of: DataFrame, where: DataFrame) -> DataFrame:
        if check == "none":
            return presence.snapshot_flow(of, where)
        hits = topology.snapshot_hits_checked(of, space, where, check).groupBy("poi_id").agg(F.count("*").alias("hits"), F.first("n_points").alias("n_points"))
        return hits.select("poi_id", (F.col("hits") / F.col("n_points")).alias("flow"))

    return flows


def _interval_flows(space: Space, check: str) -> Callable[[DataFrame, DataFrame], DataFrame]:
    def flows(of: DataFrame, where: DataFrame) -> DataFrame:
        return presence.interval_flow(presence.interval_hits(of, where) if check == "none" else topology.interval_hits_checked(of, space, where, check))

    return flows


def snapshot_work(spans: DataFrame, space: Space, pois: DataFrame, t: int, k: int, box: str = "meet", bound: str = "count", check: str = "none", v_max: float = regions.V_MAX, ring_mode: str = "annulus", first: int | None = None, measure: bool = False) -> topk.Work:
    """The bounded search at an instant, with what it did. Each object's region is derived once,
    though it is in many lists."""
    boxed = regions.boxed_snapshot(regions.snapshot(spans, space.devices(), t, v_max, ring_mode), box).persist()
    flows = _snapshot_flows(space, check)
    try:
        return bounded(space, pois, boxed, lambda points: flows(boxed, points), k, bound, first, measure)
    finally:
        boxed.unpersist()


def interval_work(spans: DataFrame, space: Space, pois: DataFrame, ts: int, te: int, k: int, boxes: str = "fine", bound: str = "count", check: str = "none", v_max: float = regions.V_MAX, first: int | None = None, measure: bool = False) -> topk.Work:
    """The bounded search over an interval: one box an object, or a box for each of its pieces."""
    pieces = regions.piece_boxes(regions.interval(spans, space.devices(), ts, te, v_max)).persist()
    flows = _interval_flows(space, check)
    lists = regions.coarse_boxes(pieces) if boxes == "coarse" else pieces.select("object_id", *bounds.floor_of(pieces), *bounds.CORNERS, F.lit(1).alias("piece"))
    lists = lists.persist()
    try:
        return bounded(space, pois, lists, lambda points: flows(pieces, points), k, bound, first, measure)
    finally:
        lists.unpersist()
        pieces.unpersist()


def interval_works(spans: DataFrame, space: Space, asked: list[tuple[int, int, int, DataFrame]], k: int, boxes: str = "fine", v_max: float = regions.V_MAX) -> list[topk.Work]:
    """The bounded searches of several settings: an interval ts and te, hundredths of the objects
    (those of ids below) and the places.

    Pieces of all settings are made in one pass and dealt by object once; a piece tells by bits
    which settings have it. Every setting is searched by itself, the widest first. What one of them
    has to list or evaluate is read off the pieces for all settings that are still to come, so
    what several ask for is done once.
    """
    spark, cases = space.spark, list(dict.fromkeys(a[:3] for a in asked))
    who = [F.lit(True) if of >= 100 else F.col("object_id") % 100 < of for _, _, of in cases]
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-spans.count() // SPANS_A_PART))
    made = regions.intervals(spans, [(ts, te, w) for (ts, te, _), w in zip(cases, who, strict=True)], v_max)
    dealt = made.repartition(parts, "object_id").persist()
    one = len({c[:2] for c in cases}) == 1
    number = F.explode(F.array(*(F.lit(i) for i in range(len(cases))))).alias("case")
    pieces = regions.boxed_once(regions.placed(dealt, space.devices()))
    floor = bounds.floor_of(pieces)
    hulls = pieces.groupBy("object_id", "of", *floor).agg(*bounds.joined()).select("*", number).where(F.expr("(shiftright(of, case) & 1) = 1"))
    leaf = bounds.leaves(hulls, by=("case",)).persist()
    try:
        nodes = {i: bounds.at_driver(bounds.pack(leaf.where(F.col("case") == i))) for i in range(len(cases))}
        limits: dict[tuple[int, int], float] = {}
        flows: dict[tuple[int, int], float] = {}
        lists = pieces if boxes == "fine" else leaf.withColumn("of", F.expr("shiftleft(1, case)"))
        works: dict[int, topk.Work] = {}
        order = sorted(range(len(asked)), key=lambda n: (asked[n][0] - asked[n][1], -asked[n][2], -asked[n][3].count()))
        for at, n in enumerate(order):
            pois, own = asked[n][3], cases.index(asked[n][:3])
            todo = sorted({cases.index(asked[m][:3]) for m in order[at:]})
            grouped = {i: _grouped(pois, nodes[i]) for i in todo}
            members, level, _, groups = grouped[own]
            left = sum(1 << i for i in todo)
            some = F.col("of").bitwiseAND(left) != 0
            points = space.points(pois)

            def expand(chosen: list[int]) -> dict[int, float]:
                new = [(p.poi_id, level[g], p.x0, p.y0, p.x1, p.y1) for g in chosen for p in members[g] if (own, p.poi_id) not in limits]
                if new:
                    places = spark.createDataFrame(new, "poi_id long, floor int, x0 double, y0 double, x1 double, y1 double")
                    places = places if floor else places.drop("floor")
                    hull = [f([p[c] for p in new]) for c, f in ((2, min), (3, min), (4, max), (5, max))]
                    near = lists.where(some).select("object_id", "of", *floor, *bounds.within(hull))
                    pairs = bounds.meeting(F.broadcast(places), near.where("x0 <= x1 AND y0 <= y1"), ["poi_id"], ["object_id", "of"])
                    pairs = pairs.groupBy("object_id", "poi_id").agg(F.bit_or("of").alias("of"))
                    sizes = pairs.groupBy("poi_id").agg(*(F.sum(F.shiftright("of", i).bitwiseAND(1)).alias(f"n{i}") for i in todo))
                    limits.update({(i, p[0]): 0 for i in todo for p in new})
                    limits.update({(i, r.poi_id): r[f"n{i}"] for r in sizes.collect() for i in todo})
                return {p.poi_id: limits[own, p.poi_id] for g in chosen for p in members[g] if limits[own, p.poi_id]}

            def evaluate(chosen: list[int]) -> dict[int, float]:
                new = [p for p in chosen if (own, p) not in flows]
                if new:
                    few = points.join(F.broadcast(_ids(space, new)), "poi_id", "left_semi")  # a round's places
                    few.few = getattr(points, "few", False)
                    live = pieces.where(some)
                    live.dealt = True
                    found = presence.interval_flow_each(presence.interval_masks(live, few), todo, one).collect()
                    flows.update({(i, p): 0.0 for i in todo for p in new})
                    flows.update({(i, r.poi_id): r[f"flow{i}"] for r in found for i in todo})
                return {p: flows[own, p] for p in chosen}

            works[n] = topk.best_first(groups, expand, evaluate, k)
        return [works[n] for n in range(len(asked))]
    finally:
        leaf.unpersist()
        dealt.unpersist()


def interval_flow_by_hundredth(spans: DataFrame, space: Space, pois: DataFrame, ts: int, te: int, v_max: float = regions.V_MAX) -> DataFrame:
    """part, poi_id, hits, n_points: what the objects of each remainder of id by 100 give to flows."""
    pieces = regions.interval(spans, space.devices(), ts, te, v_max)
    hits = presence.covered(presence.interval_masks(pieces, space.points(pois)))
    return hits.groupBy((F.col("object_id") % 100).alias("part"), "poi_id").agg(F.sum(F.bit_count("bits")).alias("hits"), F.first("n_points").alias("n_points"))


def snapshot_top_k(spans: DataFrame, space: Space, pois: DataFrame, t: int, k: int, method: str = "exhaustive", box: str = "meet", bound: str = "count", check: str = "none", v_max: float = regions.V_MAX, ring_mode: str = "annulus", pad_zero: bool = True) -> DataFrame:
    """rank, poi_id, flow of the k busiest places at time t. method 'exhaustive' computes every
    flow; 'bounded' bounds place groups and places by the boxes that meet them and computes flows
    in that order until the answer is certain."""
    if method == "exhaustive":
        spans_t = regions.snapshot(spans, space.devices(), t, v_max, ring_mode)
        return topk.cut(_snapshot_flows(space, check)(spans_t, space.points(pois)), pois, k, pad_zero)
    work = snapshot_work(spans, space, pois, t, k, box, bound, check, v_max, ring_mode)
    return topk.cut(topk.as_flows(space.spark, work), pois, k, pad_zero)


def interval_top_k(spans: DataFrame, space: Space, pois: DataFrame, ts: int, te: int, k: int, method: str = "exhaustive", boxes: str = "fine", bound: str = "count", check: str = "none", v_max: float = regions.V_MAX, pad_zero: bool = True) -> DataFrame:
    """rank, poi_id, flow of the k busiest places during [ts, te]. 'bounded' uses one box an
    object (boxes='coarse') or a box for each of its pieces ('fine')."""
    if method == "exhaustive":
        pieces = regions.interval(spans, space.devices(), ts, te, v_max)
        flows = presence.interval_flow(presence.interval_masks(pieces, space.points(pois))) if check == "none" else _interval_flows(space, check)(pieces, space.points(pois))
        return topk.cut(flows, pois, k, pad_zero)
    work = interval_work(spans, space, pois, ts, te, k, boxes, bound, check, v_max)
    return topk.cut(topk.as_flows(space.spark, work), pois, k, pad_zero)


def detected_only(spans: DataFrame, space: Space, pois: DataFrame, t: int, k: int) -> DataFrame:
    """Baseline without uncertainty: objects whose reader's circle touches the place at time t.
    Circles and places meet by the tiles they touch."""
    seen = regions.with_readers(spans.where((F.col("t_start") <= t) & (F.col("t_end") >= t)), space.devices()).withColumnsRenamed({"_f2": "floor"})
    near = "(greatest(x0, least(c2x, x1)) - c2x) * (greatest(x0, least(c2x, x1)) - c2x) + (greatest(y0, least(c2y, y1)) - c2y) * (greatest(y0, least(c2y, y1)) - c2y) <= r2 * r2"
    circles = tiles(seen.select("object_id", *bounds.floor_of(seen), "c2x", "c2y", "r2"), "(c2x - r2)", "(c2y - r2)", "(c2x + r2)", "(c2y + r2)")
    places = tiles(pois.select("poi_id", *bounds.floor_of(pois), *bounds.CORNERS), *bounds.CORNERS)
    touched = circles.join(places, keys(circles, places, "tx", "ty")).where(near)
    return topk.cut(touched.groupBy("poi_id").agg(F.count_distinct("object_id").cast("double").alias("flow")), pois, k)


def _at_each(store: SpanStore, space: Space, pois: DataFrame, times: list[int], v_max: float) -> DataFrame:
    """(t_ms, poi_id, hits, n_points) in one pass over the buckets that hold an instant."""
    live = regions.snapshot_each(store.at_each(times), space.devices(), v_max)
    return presence.snapshot_hits(live, space.points(pois)).groupBy("t_ms", "poi_id").agg(F.count("*").alias("hits"), F.first("n_points").alias("n_points"))


def flow_timeline(store: SpanStore, space: Space, pois: DataFrame, times: list[int], v_max: float = regions.V_MAX) -> DataFrame:
    """(t_ms, poi_id, flow) at several instants: spans meet the instants inside them by an
    equi-join on the index's buckets, and all instants go through one plan."""
    return _at_each(store, space, pois, times, v_max).select("t_ms", "poi_id", (F.col("hits") / F.col("n_points")).alias("flow"))


def dwell_presence(store: SpanStore, space: Space, pois: DataFrame, ts: int, te: int, slices: int = 6, v_max: float = regions.V_MAX) -> DataFrame:
    """(poi_id, flow): mean flow over instants spread evenly through the interval."""
    times = [ts + (2 * i + 1) * (te - ts) // (2 * slices) for i in range(slices)]
    out = _at_each(store, space, pois, times, v_max).groupBy("poi_id").agg(F.sum("hits").alias("hits"), F.first("n_points").alias("n"))
    return out.select("poi_id", (F.col("hits") / (F.col("n") * slices)).alias("flow"))
