"""The k places of most flow: ranking, and the best-first search over place groups and places."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

GROWTH = 8  # of a round's batch: rounds cost a job or two each, places little


def cut(flows: DataFrame, pois: DataFrame, k: int, pad_zero: bool = True) -> DataFrame:
    """rank, poi_id, flow of the k places of most flow, ties by id; with pad_zero, places without
    flow fill up the k."""
    if k < 1:
        raise ValueError("k must be positive")
    every = pois.select("poi_id").join(flows, "poi_id", "left" if pad_zero else "inner").select("poi_id", F.coalesce("flow", F.lit(0.0)).alias("flow"))
    best = every.orderBy(F.desc("flow"), F.asc("poi_id")).limit(k)
    return best.select(F.row_number().over(W.orderBy(F.desc("flow"), F.asc("poi_id"))).alias("rank"), "poi_id", "flow")


@dataclass
class Work:
    """What a bounded query did and found."""

    places: int = 0
    groups: int = 0
    opened: int = 0  # groups whose places got their join lists
    lists: int = 0
    rounds: int = 0
    flows: dict[int, float] = field(default_factory=dict)  # of the places evaluated
    objects: int | None = None  # measured on request
    derived: int | None = None  # objects whose region met an evaluated place's list

    @property
    def evaluated(self) -> int:
        return len(self.flows)

    @property
    def pruned(self) -> int:
        return self.places - len(self.flows)


def best_first(groups: dict[int, tuple[float, list[int]]], expand: Callable[[list[int]], dict[int, float]], evaluate: Callable[[list[int]], dict[int, float]], k: int, first: int | None = None, growth: int = GROWTH) -> Work:
    """Flows of all places that can be among the k best.

    `groups` gives the bound and the places of each group, expand(groups) the bounds of the places
    in them that an object's box meets, evaluate(places) exact flows. A round opens groups in
    falling order of bound until they hold a batch of places, and evaluates the batch of greatest
    bounds; groups and places whose bound is below the k-th flow so far are never opened or
    evaluated (a bound equal to it is, since ids break ties). The first batch is k places, batches
    grow by `growth`. The driver holds groups and places of the plan, never objects.
    """
    work, size, bounds = Work(sum(len(p) for _, p in groups.values()), len(groups)), first or k, {}
    closed = sorted(groups, key=lambda g: (-groups[g][0], g))
    while True:
        kth = sorted(work.flows.values(), reverse=True)[k - 1] if len(work.flows) >= k else 0.0
        closed = [g for g in closed if groups[g][0] >= kth and groups[g][0] > 0]
        able = sorted((p for p, b in bounds.items() if p not in work.flows and b >= kth), key=lambda p: (-bounds[p], p))
        chosen, held = [], len(able)
        for g in closed:
            ahead = able[min(size, len(able)) - 1] if len(able) >= size else None
            if held >= size and (ahead is None or groups[g][0] <= bounds[ahead]):
                break
            chosen.append(g)
            held += len(groups[g][1])
        if chosen:
            new = expand(chosen)
            bounds |= new
            closed, work.opened, work.lists = closed[len(chosen) :], work.opened + len(chosen), work.lists + len(new)
            able = sorted((p for p, b in bounds.items() if p not in work.flows and b >= kth), key=lambda p: (-bounds[p], p))
        batch = able[:size]
        if batch:
            work.flows |= dict.fromkeys(batch, 0.0) | evaluate(batch)
            work.rounds, size = work.rounds + 1, size * growth
        elif not chosen:
            return work


def as_flows(spark: SparkSession, work: Work) -> DataFrame:
    return spark.createDataFrame([(i, f) for i, f in sorted(work.flows.items()) if f > 0], "poi_id long, flow double")
