"""Where an object may have been: regions at an instant and pieces over an interval.

A region or piece is a row of circles and distances; whether a point lies in it is a column
expression over that row, so geometry stays inside generated code. Products instead of powers,
in one order, keep results equal to the last bit across engines.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .tracking import at, between

V_MAX = 1.1  # m/s


def reach(v_max: float, ms: Column) -> Column:
    """Metres walked in so many milliseconds."""
    return F.lit(float(v_max)) * ms / F.lit(1000.0)


def with_readers(spans: DataFrame, devices: DataFrame) -> DataFrame:
    """Adds the circles of the record's own reader (c2x, c2y, r2) and of the one before (c1x, c1y,
    r1; null without one). Readers of a building are a small dimension."""
    own = F.broadcast(devices.select(F.col("device_id"), F.col("cx").alias("c2x"), F.col("cy").alias("c2y"), F.col("r").alias("r2"), *_floor(devices, "_f2")))
    before = F.broadcast(devices.select(F.col("device_id").alias("prev_device"), F.col("cx").alias("c1x"), F.col("cy").alias("c1y"), F.col("r").alias("r1"), *_floor(devices, "_f1")))
    return spans.join(own, "device_id").join(before, "prev_device", "left")


def _floor(devices: DataFrame, name: str) -> list[Column]:
    return [F.col("floor").alias(name)] if "floor" in devices.columns else []


def _on_floors(df: DataFrame) -> DataFrame:
    """A row for each floor that a region or piece may reach: those of its two readers. Where
    readers carry no floor, there is one only."""
    if "_f2" not in df.columns:
        return df
    return df.withColumn("floor", F.explode(F.array_distinct(F.array_compact(F.array("_f2", "_f1"))))).drop("_f1", "_f2")


def ring(r: Column, rho: Column, hole: Column | bool = True) -> tuple[Column, Column]:
    """Inner and outer radius of what is within `rho` of a reader's circle; without a hole (inner
    radius -1) the circle itself belongs to it."""
    own = F.lit(hole) if isinstance(hole, bool) else hole
    return F.when(own, r).otherwise(F.lit(-1.0)), r + rho


def snapshot(spans: DataFrame, devices: DataFrame, t: int, v_max: float = V_MAX, ring_mode: str = "annulus", active_mode: str = "disc", slack_ms: int = 0) -> DataFrame:
    """One region an object at time t: two rings (c1x, c1y, in1, out1) and (c2x, c2y, in2, out2) to
    whose intersection it belongs, `active`, and the readers d1 and d2 of the rings.

    Active: inside the reader's circle, and within reach of the preceding one (with
    active_mode='literal' outside that one's circle). Inactive: within reach of the preceding
    circle and of the following one backwards in time, outside both circles unless
    ring_mode='disc'. A first record's region is its whole circle.

    Merging hides that an object may leave its reader's circle for less than the merging gap. With
    that gap as `slack_ms`, active regions grow by what can be walked out and back in it.
    """
    return _snapshot(at(spans, t), devices, F.lit(t), [], v_max, ring_mode, active_mode, slack_ms)


def snapshot_each(live: DataFrame, devices: DataFrame, v_max: float = V_MAX, ring_mode: str = "annulus", active_mode: str = "disc", slack_ms: int = 0) -> DataFrame:
    """snapshot() of spans that each come with their own instant t_ms inside them."""
    return _snapshot(live, devices, F.col("t_ms"), ["t_ms"], v_max, ring_mode, active_mode, slack_ms)


def _snapshot(live: DataFrame, devices: DataFrame, t: Column, keep: list[str], v_max: float, ring_mode: str, active_mode: str, slack_ms: int) -> DataFrame:
    out = with_readers(live, devices).withColumn("active", F.col("t_start") <= t)
    since, until = reach(v_max, t - F.col("prev_end")), reach(v_max, F.col("t_start") - t)
    lone, act, hole = F.col("prev_device").isNull(), F.col("active"), F.lit(ring_mode == "annulus")
    in1, out1 = ring(F.col("r1"), since, F.when(act, F.lit(active_mode == "literal")).otherwise(hole))
    in2, out2 = ring(F.col("r2"), F.when(act, F.lit(0.0)).otherwise(until), ~act & hole)
    if slack_ms:
        out2 = F.when(act & (F.col("n_readings") > 1), out2 + reach(v_max, F.lit(slack_ms)) / 2).otherwise(out2)
    floors = [c for c in ("_f1", "_f2") if c in out.columns]
    out = out.select(
        *keep, *floors, "object_id", "active",
        F.coalesce("c1x", "c2x").alias("c1x"), F.coalesce("c1y", "c2y").alias("c1y"), F.when(lone, F.lit(-1.0)).otherwise(in1).alias("in1"), F.when(lone, F.col("r2")).otherwise(out1).alias("out1"),
        "c2x", "c2y", in2.alias("in2"), out2.alias("out2"), F.coalesce("prev_device", "device_id").alias("d1"), F.col("device_id").alias("d2"),
    )
    return _on_floors(out)


def in_ring(x: str, y: str, n: int) -> str:
    d2 = f"(({x} - c{n}x) * ({x} - c{n}x) + ({y} - c{n}y) * ({y} - c{n}y))"
    return f"({d2} <= out{n} * out{n} AND (in{n} < 0 OR {d2} > in{n} * in{n}))"


IN_SNAPSHOT = f"{in_ring('px', 'py', 1)} AND {in_ring('px', 'py', 2)}"


EPS = "1e-6D"  # what is decided for a whole block of points leaves rounding this much room


def _excess(n: int) -> tuple[str, str]:
    """How far (in squares) the farthest, and the nearest, point of a block is from ring n; below 0
    inside. Numbers, for the planner takes long over conditions of many parts."""
    near, far = ("(({0}) * ({0}) + ({1}) * ({1}))".format(*(f.format(a=a, n=n) for a in "xy")) for f in ("greatest(b{a}0 - c{n}{a}, c{n}{a} - b{a}1, 0D)", "greatest(abs(b{a}0 - c{n}{a}), abs(b{a}1 - c{n}{a}))"))
    out, in_ = f"out{n} * out{n}", f"in{n} * in{n}"
    return f"{far} - {out}, if(in{n} < 0, -1D, {in_} - {near})", f"{near} - {out}, if(in{n} < 0, -1D, {in_} - {far})"


#: Does a region surely hold all points of a block (bx0, by0, bx1, by1), or may it hold one?
ALL_IN_SNAPSHOT = f"greatest({_excess(1)[0]}, {_excess(2)[0]}) < -{EPS}"
ANY_IN_SNAPSHOT = f"greatest({_excess(1)[1]}, {_excess(2)[1]})"  # up to EPS


def boxed_snapshot(regions: DataFrame, box: str = "meet") -> DataFrame:
    """Adds each region's box x0, y0, x1, y1: 'merge' joins the boxes of both grown circles (an
    active object's is its reader's circle), 'meet' intersects them, which is tighter and as
    sound. Regions of an empty box are gone."""
    lo = [(F.col(f"c{n}{a}") - F.col(f"out{n}")) for n in (1, 2) for a in "xy"]
    hi = [(F.col(f"c{n}{a}") + F.col(f"out{n}")) for n in (1, 2) for a in "xy"]
    if box == "meet":
        x0, y0, x1, y1 = F.greatest(lo[0], lo[2]), F.greatest(lo[1], lo[3]), F.least(hi[0], hi[2]), F.least(hi[1], hi[3])
    else:
        act = F.col("active")
        x0, y0 = F.when(act, lo[2]).otherwise(F.least(lo[0], lo[2])), F.when(act, lo[3]).otherwise(F.least(lo[1], lo[3]))
        x1, y1 = F.when(act, hi[2]).otherwise(F.greatest(hi[0], hi[2])), F.when(act, hi[3]).otherwise(F.greatest(hi[1], hi[3]))
    return regions.withColumns({"x0": x0, "y0": y0, "x1": x1, "y1": y1}).where("x0 <= x1 AND y0 <= y1")


def snapshot_boxes(regions: DataFrame, box: str = "meet") -> DataFrame:
    """object_id, x0, y0, x1, y1."""
    out = boxed_snapshot(regions, box)
    return out.select("object_id", *(c for c in out.columns if c == "floor"), "x0", "y0", "x1", "y1")


def interval(spans: DataFrame, devices: DataFrame, ts: int, te: int, v_max: float = V_MAX, case4: str = "exact", exclude_ranges: bool = False) -> DataFrame:
    """Pieces whose union is each object's region during [ts, te]: a record that meets the interval
    gives its circle, a gap that does gives what can be walked between its two circles, clipped
    by the reach back from the next reader where the interval begins inside the gap and by the
    reach from the last one where it ends inside. One rule for all four cases, no extra pass.

    budget, clip1 and clip2 are distances beyond the circles; null clips don't bind. A gap that
    only a faster walker could cross is flagged `infeasible` and holds no point. case4='literal'
    splits a gap that holds the whole interval into its two clipped pieces. With exclude_ranges, a
    gap's piece leaves out both circles (`open` is true): nobody saw the object there.
    """
    out = with_readers(between(spans, ts, te), devices)
    seen, has_gap, gap, on, back = _rule(ts, te, v_max)
    null = F.lit(None).cast("double")

    def piece(kind: str, c1: bool, budget: Column, clip1: Column, clip2: Column) -> Column:
        first = ("c1x", "c1y", "r1") if c1 else ("c2x", "c2y", "r2")
        return F.struct(F.lit(kind).alias("kind"), *[F.col(a).alias(b) for a, b in zip(first, ("c1x", "c1y", "r1"), strict=True)], "c2x", "c2y", "r2", budget.alias("budget"), clip1.alias("clip1"), clip2.alias("clip2"), F.col("prev_device" if c1 else "device_id").alias("d1"), F.col("device_id").alias("d2"), F.lit(exclude_ranges and c1).alias("open"))

    circle = F.when(seen, piece("circle", False, F.lit(0.0), null, null))
    gaps = [F.when(has_gap, piece("gap", True, gap, on, back))]
    if case4 == "literal":
        both = has_gap & on.isNotNull() & back.isNotNull()
        gaps = [F.when(has_gap, piece("gap", True, gap, on, F.when(~both, back))), F.when(both, piece("gap", True, gap, null, back))]
    floors = [c for c in ("_f1", "_f2") if c in out.columns]
    out = out.select("object_id", "span_lo", *floors, F.explode(F.array_compact(F.array(circle, *gaps))).alias("p")).select("object_id", "span_lo", *floors, "p.*")
    if floors:
        out = _on_floors(out.withColumn("_f1", F.when(F.col("kind") == "gap", F.col("_f1"))))
    return _feasible(out)


def _rule(ts: int, te: int, v_max: float) -> tuple[Column, Column, Column, Column, Column]:
    """Of a record in an interval: does it give its circle, and the gap before it a piece; that
    piece's budget, and its clips from the first circle on and from the second one back."""
    seen = (F.col("t_start") <= te) & (F.col("t_end") >= ts)
    has_gap = F.col("prev_device").isNotNull() & (F.col("prev_end") < te) & (F.col("t_start") > ts) & (F.col("t_start") > F.col("prev_end"))
    back = F.when(F.col("prev_end") < ts, reach(v_max, F.col("t_start") - F.lit(ts)))
    on = F.when(F.col("t_start") > te, reach(v_max, F.lit(te) - F.col("prev_end")))
    return seen, has_gap, reach(v_max, F.col("t_start") - F.col("prev_end")), on, back


def _feasible(pieces: DataFrame) -> DataFrame:
    far = F.sqrt((F.col("c1x") - F.col("c2x")) * (F.col("c1x") - F.col("c2x")) + (F.col("c1y") - F.col("c2y")) * (F.col("c1y") - F.col("c2y"))) - F.col("r1") - F.col("r2")
    return pieces.withColumn("infeasible", (F.col("kind") == "gap") & (far > F.col("budget")))


def intervals(spans: DataFrame, asked: list[tuple[int, int, Column]], v_max: float = V_MAX) -> DataFrame:
    """The pieces of several intervals (ts, te, which objects) in one pass: object_id, of, gap, d1,
    d2, budget, clip1, clip2. Bit i of `of` tells that the i-th interval has the piece: what no
    clip binds is one row for all of them. Rows are kept narrow; placed() adds the circles."""
    never = F.lit(1 << 62)  # of a record without predecessor, so that no test is about nulls: these make code too long to be compiled
    rows = spans.where("t_start IS NOT NULL AND span_lo IS NOT NULL AND span_hi IS NOT NULL").select("object_id", "device_id", "prev_device", "t_start", F.coalesce("t_end", -never).alias("t_end"), F.coalesce("prev_end", never).alias("prev_end"), "span_lo", "span_hi")
    times = list(dict.fromkeys(a[:2] for a in asked))
    # a loop over the intervals, for all of them written out are again too long
    of = [sum((F.when(who, F.lit(1 << i)).otherwise(0) for i, (*own, who) in enumerate(asked) if tuple(own) == t), F.lit(0)) for t in times]
    cases = F.array(*(F.struct(F.lit(ts).cast("long").alias("ts"), F.lit(te).cast("long").alias("te"), o.alias("of")) for (ts, te), o in zip(times, of, strict=True)))

    def has(c: Column) -> tuple[Column, Column, Column]:
        seen, has_gap, *_ = _rule(c.ts, c.te, v_max)
        near = (F.col("span_hi") >= c.ts) & (F.col("span_lo") < c.te)  # between()
        return near & seen, near & has_gap, (F.col("t_start") > c.te) | (F.col("prev_end") < c.ts)

    circle = F.aggregate(cases, F.lit(0), lambda n, c: n + F.when(has(c)[0], c.of).otherwise(0))
    free = F.aggregate(cases, F.lit(0), lambda n, c: n + F.when(has(c)[1] & ~has(c)[2], c.of).otherwise(0))
    clipped = F.transform(cases, lambda c: F.when(has(c)[1] & has(c)[2], c.of).otherwise(0))
    kept = ["object_id", "device_id", "prev_device", "t_start", "prev_end"]
    rows = rows.select(*kept, F.posexplode_outer(F.concat(F.array(circle, free), clipped)).alias("_n", "of")).where("of != 0")
    at = [F.element_at(F.array(*(F.lit(t) for t in (0, 0, *own))), F.col("_n") + 1) for own in zip(*times, strict=True)]
    rows = rows.withColumns({"_ts": at[0], "_te": at[1], "gap": F.col("_n") > 0, "_clip": F.col("_n") > 1})
    gap = F.when(F.col("gap"), reach(v_max, F.col("t_start") - F.col("prev_end"))).otherwise(0.0)
    on = F.when(F.col("_clip") & (F.col("t_start") > F.col("_te")), reach(v_max, F.col("_te") - F.col("prev_end")))
    back = F.when(F.col("_clip") & (F.col("prev_end") < F.col("_ts")), reach(v_max, F.col("t_start") - F.col("_ts")))
    d1 = F.when(F.col("gap"), F.col("prev_device")).otherwise(F.col("device_id"))
    return rows.select("object_id", "of", "gap", d1.alias("d1"), F.col("device_id").alias("d2"), gap.alias("budget"), on.alias("clip1"), back.alias("clip2"))


def placed(pieces: DataFrame, devices: DataFrame) -> DataFrame:
    """Rows of intervals() with their circles, as interval() gives them."""
    out = with_readers(pieces.withColumnsRenamed({"d1": "prev_device", "d2": "device_id"}), devices).withColumnsRenamed({"prev_device": "d1", "device_id": "d2"})
    out = out.withColumns({"kind": F.when(F.col("gap"), "gap").otherwise("circle"), "open": F.lit(False)}).drop("gap")
    return _feasible(_on_floors(out))


def _beyond(n: int, x: str = "px", y: str = "py") -> str:
    """Distance from circle n's edge to a point outside, 0 inside."""
    return f"greatest(sqrt(({x} - c{n}x) * ({x} - c{n}x) + ({y} - c{n}y) * ({y} - c{n}y)) - r{n}, 0D)"


def _over(b1: str, b2: str) -> str:
    """How much these distances beyond the circles exceed what a piece allows."""
    return f"{b1} + {b2} - budget, coalesce({b1} - clip1, -1D), coalesce({b2} - clip2, -1D)"


IN_PIECE = f"(NOT open OR ({_beyond(1)} > 0D AND {_beyond(2)} > 0D)) AND {_beyond(1)} + {_beyond(2)} <= budget AND (clip1 IS NULL OR {_beyond(1)} <= clip1) AND (clip2 IS NULL OR {_beyond(2)} <= clip2)"

#: The same for pieces. One that leaves no circle out is convex, so it holds all points of a block if
#: it holds the block's corners.
CORNERS_OF_BLOCK = {f"_k{n}{i}": _beyond(n, x, y) for n in (1, 2) for i, (x, y) in enumerate((x, y) for x in ("bx0", "bx1") for y in ("by0", "by1"))}
ALL_IN_PIECE = "if(open, 1D, greatest(" + ", ".join(_over(f"_k1{i}", f"_k2{i}") for i in range(4)) + f")) < -{EPS}"
OF_POINT = {f"_b{n}": _beyond(n) for n in (1, 2)}
ONE_IN_PIECE = "(NOT open OR (_b1 > 0D AND _b2 > 0D)) AND _b1 + _b2 <= budget AND (clip1 IS NULL OR _b1 <= clip1) AND (clip2 IS NULL OR _b2 <= clip2)"
ANY_IN_PIECE = "greatest(" + _over(*(_beyond(n, f"greatest(bx0, least(c{n}x, bx1))", f"greatest(by0, least(c{n}y, by1))") for n in (1, 2))) + ")"  # up to EPS


def piece_boxes(pieces: DataFrame, empty: bool = False) -> DataFrame:
    """Adds the box x0, y0, x1, y1 of every piece: that of the ellipse around both circles, joined
    with the circles' own, cut by the clip circles' boxes. Infeasible pieces have none, and
    with `empty` false no piece whose clips leave nothing of its box."""
    p = pieces.where("NOT infeasible").withColumns({"_dx": F.col("c2x") - F.col("c1x"), "_dy": F.col("c2y") - F.col("c1y")})
    p = p.withColumn("_d2", F.col("_dx") * F.col("_dx") + F.col("_dy") * F.col("_dy")).withColumn("_a", (F.col("budget") + F.col("r1") + F.col("r2")) / 2)
    p = p.withColumns({"_a2": F.col("_a") * F.col("_a"), "_cos2": F.when(F.col("_d2") > 0, F.col("_dx") * F.col("_dx") / F.col("_d2")).otherwise(1.0)})
    p = p.withColumn("_b2", F.greatest(F.col("_a2") - F.col("_d2") / 4, F.lit(0.0)))
    half_x = F.sqrt(F.col("_a2") * F.col("_cos2") + F.col("_b2") * (1 - F.col("_cos2")))
    half_y = F.sqrt(F.col("_a2") * (1 - F.col("_cos2")) + F.col("_b2") * F.col("_cos2"))
    wide = 1e9
    out = p
    for axis, half in (("x", half_x), ("y", half_y)):
        c1, c2 = F.col(f"c1{axis}"), F.col(f"c2{axis}")
        lo = F.least((c1 + c2) / 2 - half, c1 - F.col("r1"), c2 - F.col("r2"))
        hi = F.greatest((c1 + c2) / 2 + half, c1 + F.col("r1"), c2 + F.col("r2"))
        k1, k2 = F.col("r1") + F.coalesce("clip1", F.lit(wide)), F.col("r2") + F.coalesce("clip2", F.lit(wide))
        circle = F.col("kind") == "circle"
        out = out.withColumns({f"{axis}0": F.when(circle, c2 - F.col("r2")).otherwise(F.greatest(lo, c1 - k1, c2 - k2)), f"{axis}1": F.when(circle, c2 + F.col("r2")).otherwise(F.least(hi, c1 + k1, c2 + k2))})
    out = out.drop("_dx", "_dy", "_d2", "_a", "_a2", "_b2", "_cos2")
    return out if empty else out.where("x0 <= x1 AND y0 <= y1")


def boxed_once(pieces: DataFrame) -> DataFrame:
    """piece_boxes() whose arithmetic is done once a row: the planner would repeat all of it in each
    test of a corner that it moves before the box, and cannot move tests before an explode."""
    box = F.explode_outer(F.array(F.struct("x0", "y0", "x1", "y1")))
    out = piece_boxes(pieces, empty=True).withColumn("_box", box)
    return out.withColumns({c: F.col(f"_box.{c}") for c in ("x0", "y0", "x1", "y1")}).drop("_box").where("x0 <= x1 AND y0 <= y1")


def coarse_boxes(boxed: DataFrame) -> DataFrame:
    """One box an object over all its pieces."""
    return boxed.groupBy("object_id", *(c for c in boxed.columns if c == "floor")).agg(F.min("x0").alias("x0"), F.min("y0").alias("y0"), F.max("x1").alias("x1"), F.max("y1").alias("y1"))
