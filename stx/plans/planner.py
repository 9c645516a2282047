"""Rules that choose a join, before Catalyst sees a plan. The result says why."""

from __future__ import annotations

import math
from dataclasses import dataclass

from stx.types import Box, Layout, Summary

BROADCAST_BYTES, QUAD_POINTS, SKEW, CELL_BYTES = 32 << 20, 100, 4.0, 32 << 20
STRATEGIES = ("empty", "broadcast", "index", "repartition", "grid", "quadtree_rtree", "nested")


@dataclass(frozen=True)
class JoinPlan:
    strategy: str
    cells: str = "grid"
    grid: tuple[int, int] = (1, 1)
    box: Box | None = None
    quadsplit: tuple[bool, bool] = (False, False)
    reasons: tuple[str, ...] = ()


def grid_for(nbytes: int, cell_bytes: int = CELL_BYTES) -> tuple[int, int]:
    """Square grid whose cells hold about cell_bytes of both inputs."""
    side = max(1, min(1000, math.ceil(math.sqrt(nbytes / cell_bytes))))
    return side, side


def plan_join(left: Summary, right: Summary, layout_left: Layout | None = None, layout_right: Layout | None = None, *, strategy: str = "auto", refine: str = "auto", skew: float | None = None,
              grid: tuple[int, int] | None = None, broadcast_bytes: int = BROADCAST_BYTES, predicate: str = "intersects", slack: float = 0.0) -> JoinPlan:
    """First rule that holds wins."""
    why: list[str] = []
    widened = None if right.box is None else Box(tuple(v - slack for v in right.box.lo), tuple(v + slack for v in right.box.hi))
    common = left.box.meet(widened) if left.box and widened else None
    if common is None:
        return JoinPlan("empty", reasons=("an extent is empty or the extents are disjoint",))
    ok = predicate in ("intersects", "covers")
    split = (False, False)
    if refine == "quadsplit":
        split = (left.mean_points > 1, False)
    elif refine == "auto" and ok:
        split = (left.mean_points > QUAD_POINTS, predicate == "intersects" and right.mean_points > QUAD_POINTS)
    if any(split):
        why.append(f"mean number of vertices above {QUAD_POINTS}: quad split")
    g = grid or grid_for(left.nbytes + right.nbytes)

    def made(name: str, reason: str, **more) -> JoinPlan:
        return JoinPlan(name, box=common, grid=g, quadsplit=split, reasons=(*why, reason), **more)

    if strategy != "auto":
        name, _, cells = strategy.partition(":")
        if name not in STRATEGIES:
            raise ValueError(f"strategies are {', '.join(STRATEGIES)}")
        if name == "index" and not (layout_left and layout_right):
            raise ValueError("an index join needs both inputs laid out")
        if name == "repartition" and not (layout_left or layout_right):
            raise ValueError("a repartition join needs one input laid out")
        if name == "broadcast" and min(left.nbytes, right.nbytes) > broadcast_bytes:
            return made("grid", f"the smaller side has {min(left.nbytes, right.nbytes)} bytes: too many to broadcast")
        return made(name, "named by the caller", cells=cells or "grid")
    if min(left.nbytes, right.nbytes) <= broadcast_bytes:
        return made("broadcast", "the smaller side fits in memory")
    if layout_left and layout_right:
        return made("index", "both inputs are laid out")
    if layout_left or layout_right:
        return made("repartition", "one input is laid out")
    if skew is not None and skew > SKEW:
        return made("grid", f"no layout; the fullest cell holds {skew:.1f} times the mean", cells="rstar")
    return made("grid", "no layout")
