"""Cost and accuracy measures of queries."""

from __future__ import annotations

import time
from collections.abc import Callable
from statistics import median

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.walk import PLANS
from .operators import regions
from .operators.tracking import at
from .plans.topk import Work
from .sources.readings import walked
from .sources.space import TILE, Space, tiles


def timed(query: Callable[[], DataFrame], repeats: int = 3) -> float:
    """Median wall time of a query written nowhere."""
    took = []
    for _ in range(repeats):
        began = time.perf_counter()
        query().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    return median(took)


def probe(spans: DataFrame, t: int) -> DataFrame:
    """spans_total, spans_hit: how selective a look-up in time is."""
    return spans.select(F.count("*").alias("spans_total"), F.count(F.when((F.col("span_lo") < t) & (F.col("span_hi") >= t), 1)).alias("spans_hit"))


def false_positives(pairs: DataFrame, presence: DataFrame) -> DataFrame:
    """pairs, empty: join-list pairs, and those in which the object's presence is 0."""
    seen = presence.where("hits > 0").select("poi_id", "object_id", F.lit(1).alias("hit"))
    return pairs.join(seen, ["poi_id", "object_id"], "left").agg(F.count("*").alias("pairs"), F.count(F.when(F.col("hit").isNull(), 1)).alias("empty"))


def tightness(bounds: DataFrame, flows: DataFrame) -> DataFrame:
    """poi_id, bound, flow, ratio."""
    out = bounds.join(flows, "poi_id", "left").select("poi_id", "bound", F.coalesce("flow", F.lit(0.0)).alias("flow"))
    return out.withColumn("ratio", F.when(F.col("flow") > 0, F.col("bound") / F.col("flow")))


def rank_overlap(a: DataFrame, b: DataFrame) -> DataFrame:
    """shared, precision, jaccard, kendall (over the places both rank) of two answers."""
    both = a.select("poi_id", F.col("rank").alias("i")).join(b.select("poi_id", F.col("rank").alias("j")), "poi_id", "full")
    pair = both.where("i IS NOT NULL AND j IS NOT NULL")
    order = pair.alias("x").join(pair.alias("y"), F.col("x.poi_id") < F.col("y.poi_id")).select(F.signum((F.col("x.i") - F.col("y.i")) * (F.col("x.j") - F.col("y.j"))).alias("s"))
    n = both.agg(F.count("i").alias("n"), F.count(F.when(F.col("i").isNotNull() & F.col("j").isNotNull(), 1)).alias("shared"), F.count("*").alias("every"))
    return n.join(order.agg(F.avg("s").alias("kendall"))).select("shared", (F.col("shared") / F.col("n")).alias("precision"), (F.col("shared") / F.col("every")).alias("jaccard"), "kendall")


def containment(spans: DataFrame, space: Space, times: list[int], v_max: float = regions.V_MAX, ring_mode: str = "disc", slack_ms: int = 0) -> DataFrame:
    """t_ms, active, objects, violations: objects whose true place lies outside their region.
    Regions of inactive objects are sound when there are none. An active object may truly leave
    its reader's circle for less than the merging gap, which its record hides; with that gap as
    slack_ms, there are none of those either."""
    out = None
    for t in times:
        x, y = PLANS[space.plan]("object_id", f"{t}L")
        r = regions.snapshot(at(spans, t), space.devices(), t, v_max, ring_mode, slack_ms=slack_ms).withColumns({"px": F.expr(x), "py": F.expr(y)})
        one = r.groupBy(F.lit(t).cast("long").alias("t_ms"), "active").agg(F.count("*").alias("objects"), F.count(F.when(~F.expr(regions.IN_SNAPSHOT), 1)).alias("violations"))
        out = one if out is None else out.unionByName(one)
    return out


def interval_containment(spans: DataFrame, space: Space, ts: int, te: int, step_ms: int = 60_000, v_max: float = regions.V_MAX) -> DataFrame:
    """samples, violations: true places at steps of the interval that no piece of the object holds."""
    pieces = regions.interval(spans, space.devices(), ts, te, v_max)
    known = spans.groupBy("object_id").agg(F.min("t_start").alias("a"), F.max("t_end").alias("b"))
    truth = known.withColumn("t_ms", F.explode(F.sequence(F.lit(ts), F.lit(te), F.lit(step_ms)))).where("t_ms >= a AND t_ms <= b")
    x, y = PLANS[space.plan]("object_id", "t_ms")
    truth = truth.select("object_id", "t_ms", F.expr(x).alias("px"), F.expr(y).alias("py"))
    held = truth.join(pieces, "object_id", "left").groupBy("object_id", "t_ms").agg(F.max(F.coalesce(F.expr(regions.IN_PIECE), F.lit(False))).alias("held"))
    return held.agg(F.count("*").alias("samples"), F.count(F.when(~F.col("held"), 1)).alias("violations"))


def true_visits(times: DataFrame, space: Space, pois: DataFrame) -> DataFrame:
    """poi_id, flow: distinct objects truly inside each place at the given (object_id, t_ms).
    Positions have one tile and meet the places that touch it."""
    at = walked(times, space.plan).withColumns({"tx": F.floor(F.col("x") / TILE).cast("int"), "ty": F.floor(F.col("y") / TILE).cast("int")})
    places = tiles(pois.select("poi_id", "x0", "y0", "x1", "y1"), "x0", "y0", "x1", "y1")
    inside = at.join(places, ["tx", "ty"]).where("x >= x0 AND x < x1 AND y >= y0 AND y < y1")
    return inside.groupBy("poi_id").agg(F.count_distinct("object_id").cast("double").alias("flow"))


def work_frame(spark: SparkSession, runs: dict[str, Work]) -> DataFrame:
    """What bounded queries did: run, places, groups, opened, lists, evaluated, pruned, rounds, and,
    where measured, objects and derived (objects whose region an evaluated place's list needs)."""
    rows = [(n, w.places, w.groups, w.opened, w.lists, w.evaluated, w.pruned, w.rounds, w.objects, w.derived) for n, w in runs.items()]
    return spark.createDataFrame(rows, "run string, places long, groups long, opened long, lists long, evaluated long, pruned long, rounds long, objects long, derived long")


def collected_io(df: DataFrame) -> tuple[list, dict[str, int]]:
    """The rows of a small answer, and what its plan read and moved: files and bytes of scans, bytes
    and rows of shuffles, from the metrics of the plan that ran."""
    rows = df.collect()
    found = {"scan_files": 0, "scan_bytes": 0, "scan_rows": 0, "shuffle_bytes": 0, "shuffle_rows": 0}

    def add(plan, name: str, metric: str) -> None:
        value = plan.metrics().get(metric)
        if value.isDefined():
            found[name] += value.get().value()

    def walk(plan) -> None:
        kind = plan.getClass().getSimpleName()
        if kind == "AdaptiveSparkPlanExec":
            return walk(plan.executedPlan())
        if kind.endswith("QueryStageExec"):
            return walk(plan.plan())
        if kind == "FileSourceScanExec":
            add(plan, "scan_files", "numFiles"), add(plan, "scan_bytes", "filesSize"), add(plan, "scan_rows", "numOutputRows")
        if kind == "ShuffleExchangeExec":
            add(plan, "shuffle_bytes", "shuffleBytesWritten"), add(plan, "shuffle_rows", "shuffleRecordsWritten")
        children = plan.children()
        for i in range(children.size()):
            walk(children.apply(i))

    walk(df._jdf.queryExecution().executedPlan())
    return rows, found
