"""When two results exclude each other, and what overlap costs."""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np

from hotregion.functions.geometry import overlap_area, overlaps


class OverlapPolicy:
    """conflict: may b not stand beside accepted a; penalty: whether scores fall with overlap instead."""

    penalised = False

    def conflict(self, ax: int, ay: int, bx: int, by: int, w: int, h: int) -> bool:
        raise NotImplementedError

    def conflicts(self, ax: np.ndarray, ay: np.ndarray, bx: int, by: int, w: int, h: int) -> np.ndarray:
        """conflict with each of several accepted ones."""
        return np.array([self.conflict(a, b, bx, by, w, h) for a, b in zip(ax.tolist(), ay.tolist())], bool)


@dataclass(frozen=True)
class Disjoint(OverlapPolicy):
    def conflict(self, ax, ay, bx, by, w, h):
        return overlaps(ax, ay, bx, by, w, h)


@dataclass(frozen=True)
class UpTo(OverlapPolicy):
    """Overlap up to numerator / denominator of a rectangle's area is tolerated."""

    numerator: int
    denominator: int

    def conflict(self, ax, ay, bx, by, w, h):
        return overlap_area(ax, ay, bx, by, w, h) * self.denominator > self.numerator * w * h

    def conflicts(self, ax, ay, bx, by, w, h):
        if w * h * max(self.numerator, self.denominator) >= 1 << 62:
            return super().conflicts(ax, ay, bx, by, w, h)
        return np.maximum(0, w - np.abs(ax - bx)) * np.maximum(0, h - np.abs(ay - by)) * self.denominator > self.numerator * w * h


@dataclass(frozen=True)
class Allowed(OverlapPolicy):
    """No constraint: plain top-k."""

    def conflict(self, ax, ay, bx, by, w, h):
        return False


@dataclass(frozen=True)
class Penalised(OverlapPolicy):
    """Nothing is excluded; a score falls with what better results took.

    kind area: floor(score * (1 - numerator / denominator * largest overlapped fraction)).
    kind content: the score of the points that no better result encloses.
    """

    kind: str = "area"
    numerator: int = 1
    denominator: int = 1
    penalised = True

    def conflict(self, ax, ay, bx, by, w, h):
        return overlaps(ax, ay, bx, by, w, h)

    def area_score(self, score: int, x: int, y: int, near: list[tuple[int, int]], w: int, h: int) -> int:
        most = max((overlap_area(a, b, x, y, w, h) for a, b in near), default=0)
        whole = w * h * self.denominator
        return score * max(0, whole - self.numerator * most) // whole
