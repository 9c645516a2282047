"""Values that travel beside DataFrames: boxes, layouts, summaries.

A dataset is a plain DataFrame with feature columns: `fid` long, `geom` WKB (may be absent for points
and boxes), its box as flat doubles `x0 y0 x1 y1` (a third axis as `t0 t1`), and ordinary columns.
Points may carry `x y` alone.
"""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

BOX = ("x0", "y0", "x1", "y1")


@dataclass(frozen=True)
class Box:
    """A closed box in any number of dimensions."""

    lo: tuple[float, ...]
    hi: tuple[float, ...]

    @staticmethod
    def of(x0: float, y0: float, x1: float, y1: float) -> Box:
        return Box((float(x0), float(y0)), (float(x1), float(y1)))

    def meet(self, other: Box) -> Box | None:
        lo = tuple(max(a, b) for a, b in zip(self.lo, other.lo))
        hi = tuple(min(a, b) for a, b in zip(self.hi, other.hi))
        return Box(lo, hi) if all(a <= b for a, b in zip(lo, hi)) else None

    @property
    def sides(self) -> tuple[float, ...]:
        return tuple(b - a for a, b in zip(self.lo, self.hi))


@dataclass(frozen=True)
class Summary:
    n: int
    box: Box | None
    nbytes: int
    npts: int
    mean_sides: tuple[float, ...]

    @property
    def mean_points(self) -> float:
        return self.npts / self.n if self.n else 0.0


@dataclass(frozen=True)
class Part:
    """One partition: its cell (half-open), the true box of its records, and their number and bytes."""

    pid: int
    lo: tuple[float, ...]
    hi: tuple[float, ...]
    n: int = 0
    nbytes: int = 0
    cell_lo: tuple[float, ...] = ()
    cell_hi: tuple[float, ...] = ()
    path: str = ""


@dataclass(frozen=True)
class Layout:
    """How a dataset is partitioned; lives beside its DataFrame."""

    kind: str
    dims: tuple[str, ...]
    disjoint: bool
    parts: tuple[Part, ...]
    partitioner: dict = field(default_factory=dict)

    @property
    def n(self) -> int:
        return sum(p.n for p in self.parts)

    @property
    def nbytes(self) -> int:
        return sum(p.nbytes for p in self.parts)

    @property
    def box(self) -> Box | None:
        """The box of all records, on the first two axes."""
        if not self.parts:
            return None
        return Box(tuple(min(p.lo[k] for p in self.parts) for k in (0, 1)), tuple(max(p.hi[k] for p in self.parts) for k in (0, 1)))

    def to_json(self) -> str:
        return json.dumps(asdict(self))

    @staticmethod
    def from_json(text: str) -> Layout:
        d = json.loads(text)
        parts = tuple(Part(**{k: tuple(v) if isinstance(v, list) else v for k, v in p.items()}) for p in d["parts"])
        return Layout(d["kind"], tuple(d["dims"]), d["disjoint"], parts, {k: tuple(v) if isinstance(v, list) else v for k, v in d["partitioner"].items()})


def box_columns(df: DataFrame) -> DataFrame:
    """The rows with x0 y0 x1 y1, from x y if they are points."""
    if "x0" in df.columns:
        return df
    return df.withColumns({"x0": F.col("x"), "y0": F.col("y"), "x1": F.col("x"), "y1": F.col("y")})


def box_predicate(q: Box, dims: tuple[str, ...] = ("x", "y"), points: bool = False):
    """Closed overlap of the records' boxes with q, as comparisons that reach the scan."""
    cond = F.lit(True)
    for axis, (a, b) in zip(dims, zip(q.lo, q.hi)):
        lo, hi = (axis, axis) if points else (f"{axis}0", f"{axis}1")
        cond = cond & (F.col(lo) <= F.lit(b)) & (F.col(hi) >= F.lit(a))
    return cond
