"""Connected components of an edge table, wholly distributed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..common import staged


def _both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))


def _large_star(edges: DataFrame) -> DataFrame:
    """Hangs each node's larger neighbours on the smallest node around it."""
    sym = _both_ways(edges)
    low = staged(sym.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m")), "lows")
    return sym.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    """Hangs each node and its smaller neighbours on the smallest of them."""
    down = edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    low = staged(down.groupBy("a").agg(F.min("b").alias("m")), "lows")
    others = down.join(low, "a").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return others.unionByName(low.select("a", F.col("m").alias("b"))).where("a <> b").distinct()


def components(edges: DataFrame) -> DataFrame:
    """(node, component) of every node that has an edge (a, b); component is the smallest node.

    Alternates the two star steps, which converge in a logarithmic number of rounds whatever the
    components' shapes; every round is written to the shared folder, so lost executors cost one
    round at most. The driver sees a count and a checksum.
    """
    edges, before = edges.where("a <> b"), None
    # minima are staged, or the planner could not split the joins at the centre of a large star
    while True:
        edges = staged(_small_star(staged(_large_star(edges), "stars")), "components")
        now = edges.agg(F.count("*"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first()
        if now == before or not now[0]:
            break
        before = now
    roots = edges.select(F.col("b").alias("node")).distinct().select("node", F.col("node").alias("component"))
    return edges.select(F.col("a").alias("node"), F.col("b").alias("component")).unionByName(roots)
