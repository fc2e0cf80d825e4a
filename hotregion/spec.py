"""What a region query asks for, and the fixed column names of points and answers."""

from __future__ import annotations

from dataclasses import dataclass, field
from typing import Any

import numpy as np
from pyspark.sql import types as T

from hotregion.functions.overlap import Disjoint, OverlapPolicy, UpTo
from hotregion.functions.scoring import ScoreFunction, Sum

POINTS = T.StructType([T.StructField("x", T.LongType()), T.StructField("y", T.LongType()), T.StructField("w", T.LongType()), T.StructField("cat", T.StringType())])
REGIONS = T.StructType([T.StructField("rank", T.IntegerType()), *(T.StructField(c, T.LongType()) for c in ("x0", "y0", "x1", "y1", "score"))])
UNIVERSES = ("aligned", "classes", "continuum")


@dataclass(frozen=True)
class RegionQuery:
    """The k best w x h rectangles under a monotone score, mutually admissible under an overlap policy.

    Rectangles are half-open, [x, x + w) x [y, y + h), on integer coordinates. universe names the candidate anchors:
    aligned (an enclosed point touches the left edge and one the bottom edge), classes (either edge of either pair is
    touched), continuum (aligned, and edges pushed against accepted rectangles; one-task search only).
    """

    w: int
    h: int
    k: int
    score: ScoreFunction = field(default_factory=Sum)
    overlap: OverlapPolicy = field(default_factory=Disjoint)
    universe: str = "aligned"

    def __post_init__(self):
        if self.w <= 0 or self.h <= 0 or self.k < 0:
            raise ValueError("w and h must be positive and k not negative")
        if self.universe not in UNIVERSES:
            raise ValueError(f"universe must be one of {UNIVERSES}")

    @property
    def excludes(self) -> bool:
        """Whether an answer rules out its like: all that overlap it, or that overlap it by more than a share below one."""
        p = self.overlap
        return type(p) is Disjoint or (type(p) is UpTo and 0 <= p.numerator < p.denominator)

    def conflicts(self, left: np.ndarray, bottom: np.ndarray, x: int, y: int) -> np.ndarray:
        """Which rectangles may not stand beside one anchored at x, y."""
        if type(self.overlap) is Disjoint:
            return (np.abs(left - x) < self.w) & (np.abs(bottom - y) < self.h)
        return self.overlap.conflicts(left, bottom, x, y, self.w, self.h)


@dataclass
class RegionRun:
    """An answer: its regions as a DataFrame (and as rows, at most k), and what finding them took."""

    regions: Any
    rows: list[tuple[int, int, int]]
    stats: dict[str, Any]
