"""Where a walker stands at a time: a scripted walk of at most 1.0 m/s, told as SQL text.

Both walks are functions of (object, model time in ms), so any row of a table that has an object
and a time can be placed. `div` and `lit` adapt the text to an engine.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass


@dataclass(frozen=True)
class Dialect:
    """How an engine writes integer division and double literals."""

    div: Callable[[str, str], str]
    lit: Callable[[float], str]


SPARK = Dialect(lambda a, b: f"(({a}) div ({b}))", lambda x: f"{float(x)!r}D")


def _mod(a: str, b: str) -> str:
    return f"(({a}) % ({b}))"


def corridor(o: str, tau: str, d: Dialect = SPARK) -> tuple[str, str]:
    """A cycle of 40 s: wait at a door, into the room and back, wait, on to the next door through
    the hallway's centre. Odd objects use the rooms on the other side."""
    u = f"({tau} + {_mod(f'{o} * 13000', '40000')})"
    cycle, s = d.div(u, "40000"), f"({_mod(u, '40000')} / {d.lit(1000)})"
    m = f"({cycle} + 37 * {o})"

    def door(k: str) -> str:
        return f"(49 - abs(49 - {_mod(k, '98')}))"

    x0, x1 = f"(8 * {door(m)} + 4)", f"(8 * {door(f'{m} + 1')} + 4)"
    f = f"(({s} - {d.lit(28)}) / {d.lit(6)})"  # 0..1 to the centre, 1..2 on
    x = f"(CASE WHEN {s} < {d.lit(28)} THEN {d.lit(1)} * {x0} ELSE {x0} + ({x1} - {x0}) * ({f} / {d.lit(2)}) END)"
    y = (
        f"(CASE WHEN {s} < {d.lit(8)} THEN {d.lit(8)} WHEN {s} < {d.lit(20)} THEN {d.lit(8)} - ({d.lit(6)} - abs({s} - {d.lit(14)})) "
        f"WHEN {s} < {d.lit(28)} THEN {d.lit(8)} WHEN {f} < {d.lit(1)} THEN {d.lit(8)} + {d.lit(3)} * {f} ELSE {d.lit(8)} + {d.lit(3)} * ({d.lit(2)} - {f}) END)"
    )
    return x, f"(CASE WHEN {_mod(o, '2')} = 1 THEN {d.lit(22)} - {y} ELSE {y} END)"


def grid(o: str, tau: str, d: Dialect = SPARK) -> tuple[str, str]:
    """A cycle of 64 s over a lattice of hallways: along one edge with a detour into the room at
    its middle, then along the next edge at right angles."""
    u = f"({tau} + {_mod(f'13000 * {o}', '64000')})"
    cycle = d.div(u, "64000")
    way = f"least({_mod(u, '64000')} / {d.lit(1000)}, {d.lit(62)})"

    def turn(k: str) -> str:
        return f"(5 - abs(5 - {_mod(k, '10')}))"

    col, row = f"{o} + {cycle}", f"{d.div(o, '10')} + {cycle}"
    i0, j0 = turn(col), turn(row)
    hx, vy = f"({turn(f'{col} + 1')} - {i0})", f"({turn(f'{row} + 1')} - {j0})"
    side = f"(CASE WHEN {j0} = 0 THEN 1 WHEN {j0} = 5 THEN -1 WHEN {_mod(col, '2')} = 0 THEN 1 ELSE -1 END)"
    x = f"({d.lit(22)} * {i0} + {hx} * (CASE WHEN {way} < {d.lit(7)} THEN {way} WHEN {way} < {d.lit(25)} THEN {d.lit(7)} WHEN {way} < {d.lit(40)} THEN {way} - {d.lit(18)} ELSE {d.lit(22)} END))"
    y = f"({d.lit(22)} * {j0} + (CASE WHEN {way} >= {d.lit(7)} AND {way} < {d.lit(25)} THEN {side} * ({d.lit(9)} - abs({way} - {d.lit(16)})) WHEN {way} >= {d.lit(40)} THEN {vy} * ({way} - {d.lit(40)}) ELSE {d.lit(0)} END))"
    return x, y


PLANS = {"corridor": corridor, "grid": grid}
