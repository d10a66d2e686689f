"""Mixing sources to target weights by a min-cost flow over membership patterns."""

from __future__ import annotations

import heapq

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def capped_targets(sizes: list[int], weights: list[float], share: float, cap: float) -> list[float]:
    """Splits share * sum(sizes) by weight; a target stops at cap times its own size, and the
    excess goes to the others by weight until none is above (or all are full)."""
    target, free, left = [0.0] * len(sizes), [i for i, s in enumerate(sizes) if s > 0], share * sum(sizes)
    while free:
        total = sum(weights[i] for i in free)
        over = [i for i in free if left * weights[i] / total > cap * sizes[i]]
        if not over:
            for i in free:
                target[i] = left * weights[i] / total
            break
        for i in over:
            target[i] = float(cap * sizes[i])
            left -= target[i]
        free = [i for i in free if i not in over]
    return target


def min_cost_flow(n: int, arcs: list[tuple[int, int, int, int]], s: int, t: int) -> list[int]:
    """Flow on each arc (from, to, capacity, cost >= 0) of a cheapest maximal flow from s to t:
    successive shortest paths with node potentials. Integers throughout, so runs agree."""
    graph: list[list[int]] = [[] for _ in range(n)]
    to, cap, cost = [], [], []
    for a, b, c, w in arcs:
        graph[a].append(len(to))
        to.append(b), cap.append(c), cost.append(w)
        graph[b].append(len(to))
        to.append(a), cap.append(0), cost.append(-w)
    potential = [0] * n
    while True:
        dist, via, heap = {s: 0}, {}, [(0, s)]
        while heap:
            d, a = heapq.heappop(heap)
            if d > dist[a]:
                continue
            for e in graph[a]:
                if cap[e] and (x := d + cost[e] + potential[a] - potential[to[e]]) < dist.get(to[e], 1 << 62):
                    dist[to[e]], via[to[e]] = x, e
                    heapq.heappush(heap, (x, to[e]))
        if t not in dist:
            return [cap[2 * i + 1] for i in range(len(arcs))]
        for a in range(n):
            potential[a] += min(dist.get(a, dist[t]), dist[t])
        path, a = [], t
        while a != s:
            path.append(via[a])
            a = to[via[a] ^ 1]
        push = min(cap[e] for e in path)
        for e in path:
            cap[e] -= push
            cap[e ^ 1] += push


def route(patterns: list[tuple[tuple[int, ...], int]], targets: list[int], repeats: int) -> dict[tuple[int, int], int]:
    """Tokens that each (pattern, source) delivers. A pattern holds the sources its documents
    belong to and their tokens; it can deliver them `repeats` times, and the r-th time costs r, so
    no pattern is repeated while another one that could serve has fresh tokens. A source takes its
    target at most."""
    k, p = len(targets), len(patterns)
    src, sink = k + p, k + p + 1
    arcs, owner = [], []
    for j, (_, tokens) in enumerate(patterns):
        arcs += [(src, k + j, tokens, r) for r in range(repeats)]
    for j, (members, tokens) in enumerate(patterns):
        for i in members:
            owner.append((len(arcs), j, i))
            arcs.append((k + j, i, tokens * repeats, 0))
    arcs += [(i, sink, q, 0) for i, q in enumerate(targets)]
    flow = min_cost_flow(k + p + 2, arcs, src, sink)
    return {(j, i): flow[a] for a, j, i in owner}


def take_prefix(docs: DataFrame, group: list[str], size: str, quota: str, order: Column, ties: list[str]) -> DataFrame:
    """Adds `copies`: in a seeded order every document gets quota div total copies, and those
    whose running size begins within the rest get one more while that brings the group nearer to
    its quota.

    The running size is a distributed one: sizes are summed over 4096 bins of the order (combined
    on the map side), only bins are accumulated, and rows are ordered just within the bin in which
    the quota ends. A group with a third of all rows thus never meets in one task.
    """
    docs = docs.withColumn("_o", order).withColumn("_bin", F.shiftrightunsigned("_o", 52).cast("int"))
    bins = docs.groupBy(*group, "_bin").agg(F.sum(size).alias("_sum"), F.first(quota).alias("_quota"))
    w = W.partitionBy(*group)
    bins = bins.withColumns({"_upto": F.sum("_sum").over(w.orderBy("_bin")), "_total": F.sum("_sum").over(w)})
    # a total of 0 or a quota of whole rounds leaves no rest
    whole = F.when(F.col("_total") > 0, F.expr("_quota div _total")).otherwise(F.lit(0))
    bins = bins.withColumn("_whole", whole).withColumn("_rest", F.col("_quota") - F.col("_whole") * F.col("_total"))
    state = F.when(F.col("_upto") <= F.col("_rest"), 1).when(F.col("_upto") - F.col("_sum") < F.col("_rest"), 2).otherwise(0)
    bins = bins.select(*[F.col(c).alias(f"_g{i}") for i, c in enumerate(group)], F.col("_bin").alias("_b"), state.alias("_state"), "_whole", "_rest", (F.col("_upto") - F.col("_sum")).alias("_before"))
    same = F.col("_bin") == F.col("_b")
    for i, c in enumerate(group):
        same = same & F.col(c).eqNullSafe(F.col(f"_g{i}"))
    at = docs.join(bins, same)
    at = at.drop("_b", *[f"_g{i}" for i in range(len(group))])
    within = W.partitionBy(*group).orderBy("_o", *ties).rowsBetween(W.unboundedPreceding, -1)
    edge = at.where("_state = 2").withColumn("_start", F.col("_before") + F.coalesce(F.sum(size).over(within), F.lit(0)))
    edge = edge.withColumn("_one", (F.col("_start") + F.col(size) / 2 <= F.col("_rest")).cast("int")).drop("_start")
    rest = at.where("_state <> 2").withColumn("_one", (F.col("_state") == 1).cast("int"))
    out = rest.unionByName(edge).withColumn("copies", (F.col("_whole") + F.col("_one")).cast("int"))
    return out.drop("_o", "_bin", "_state", "_whole", "_rest", "_before", "_one")


def mix(docs: DataFrame, sources: Column, size: Column, targets_of, repeats: int = 2, seed: int = 17, id_col: str = "doc_id", max_patterns: int = 100_000) -> DataFrame:
    """`docs` with size, source, source_size, target and copies.

    `sources` is an array column: a document may belong to several sources (a null entry is a
    source of its own). Documents are aggregated by membership pattern; `targets_of(names, sizes)`
    gives the token target of each source, names by code point with null last. A min-cost flow
    routes the patterns' tokens to the targets, preferring documents not yet used. A pattern's
    documents are dealt to its sources in a seeded order, each source getting the share of tokens
    that the flow has it pay for; of its share a source takes whole documents in another seeded
    order, at most `repeats` times, until its part of the flow is met. So every document belongs to
    one source, `source`, whose size and target it shows, and a source's taken tokens come near
    what the flow routes to it.

    The driver holds one row per pattern, checked against `max_patterns`. Rows repeated whole tie
    in the seeded order and are interchangeable. A document of size 0 takes nothing whatever its
    copies. Columns named size, source, source_size, target or copies are replaced.
    """
    spark = docs.sparkSession
    docs = docs.withColumns({"_size": size, "_key": F.to_json(F.struct(F.array_sort(F.array_distinct(sources)).alias("s")), {"ignoreNullFields": "false"})})
    found = docs.groupBy("_key").agg(F.sum("_size").alias("tokens"), F.first(F.array_sort(F.array_distinct(sources))).alias("s")).limit(max_patterns + 1).collect()
    if len(found) > max_patterns:
        raise ValueError(f"more than {max_patterns} membership patterns")
    found.sort(key=lambda r: r["_key"])
    names = sorted({x for r in found for x in r.s}, key=lambda x: (x is None, x or ""))
    sizes = [sum(int(r.tokens) for r in found if n in r.s) for n in names]
    targets = targets_of(names, sizes)
    at = {n: i for i, n in enumerate(names)}
    flow = route([(tuple(at[x] for x in r.s), int(r.tokens)) for r in found], [round(t) for t in targets], repeats)
    rows = []
    for j, r in enumerate(found):
        total, upto = sum(flow[j, at[x]] for x in r.s), 0
        for n, x in enumerate(sorted(r.s, key=at.get)):
            paid = flow[j, at[x]]
            lo = upto / total if total else n / len(r.s)  # nobody pays: all belong to the first source
            upto += paid
            hi = 1.0 if total == upto and total else upto / total if total else float(n == 0)
            rows.append((r["_key"], lo if total else float(n > 0), hi, x, paid, sizes[at[x]], float(targets[at[x]])))
    plan = spark.createDataFrame(rows, "_key string, _lo double, _hi double, source string, _quota long, source_size long, target double")
    # a document's place among its pattern's, by a seeded hash: the shares of sources are ranges of it
    docs = docs.drop("size", "source", "source_size", "target", "copies").withColumn("_share", F.pmod(F.xxhash64(F.lit(seed), F.lit("share"), F.col(id_col)), F.lit(1 << 40)) / F.lit(float(1 << 40)))
    own = docs.join(F.broadcast(plan) if len(rows) <= 10_000 else plan, "_key").where("_share >= _lo AND _share < _hi").drop("_lo", "_hi", "_share")
    out = take_prefix(own.withColumnRenamed("_size", "size"), ["_key", "source"], "size", "_quota", F.xxhash64(F.lit(seed), F.col(id_col)), [id_col, "size"])
    return out.withColumn("copies", F.least("copies", F.lit(repeats))).drop("_key", "_quota")


def weights_in_turn(weights: tuple[float, ...], share: float, cap: float):
    """Targets by weights that repeat over the sources in their order."""
    return lambda names, sizes: capped_targets(sizes, [weights[i % len(weights)] for i in range(len(names))], share, cap)
