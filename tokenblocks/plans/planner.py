"""What a read has to touch: streams with all their ancestors, and blocks that statistics don't rule out."""

from __future__ import annotations

import math
import sys

from pyspark.sql import Column
from pyspark.sql import functions as F


def ancestors(stream: str, parents: dict[str, str | None]) -> list[str]:
    out, now = [], parents.get(stream)
    while now:
        if now in out or now == stream:
            raise ValueError(f"the predictors of {stream} form a cycle")
        out.append(now)
        now = parents.get(now)
    return out


def closure(streams: list[str], parents: dict[str, str | None]) -> list[str]:
    """The streams and everything that has to be decoded before them, parents first."""
    out: list[str] = []
    for s in streams:
        for x in [*reversed(ancestors(s, parents)), s]:
            if x not in out:
                out.append(x)
    return out


def topological(streams: list[str], parents: dict[str, str | None]) -> list[str]:
    return closure(streams, {s: p for s, p in parents.items() if p in streams})


def around(value: float) -> tuple[float, float]:
    """The doubles next to a number on either side; twice itself where it is one."""
    try:
        near = float(value)
    except OverflowError:
        return (sys.float_info.max, math.inf) if value > 0 else (-math.inf, -sys.float_info.max)
    if not math.isfinite(near) or near == value:
        return near, near
    return (near, math.nextafter(near, math.inf)) if near < value else (math.nextafter(near, -math.inf), near)


def may_hold(op: str, value: object) -> Column:
    """Whether a block whose values lie in [min_value, max_value] may hold a value that passes `op`. Bounds and numbers that
    doubles can't tell apart are taken to match; a block without bounds may hold anything unless all of it is null."""
    low, high = F.col("min_value"), F.col("max_value")
    down, up = map(F.lit, around(value) if isinstance(value, (int, float)) and not isinstance(value, bool) else (value, value))
    kept = {"=": (low <= up) & (high >= down), "<": low < up, "<=": low <= up, ">": high > down, ">=": high >= down}[op]
    return F.coalesce(kept, F.lit(True)) & (F.col("n_nulls") < F.col("n_tokens"))


def holds(op: str, value: object, low: object, high: object) -> bool:
    """The same for one block at hand. NaN ranks above all numbers."""
    if low is None:
        return True
    rank = lambda x: (x != x, 0.0 if x != x else x)  # noqa: E731, PLR0124
    down, up = around(value) if isinstance(value, (int, float)) and not isinstance(value, bool) else (value, value)
    low, high, down, up = map(rank, (low, high, down, up))
    return {"=": low <= up and high >= down, "<": low < up, "<=": low <= up, ">": high > down, ">=": high >= down}[op]
