"""Tiles of whole cells, which tile owns an anchor, and the copies of points that neighbours need."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hotregion.functions.geometry import cell_of, interleave, z_order

#: Cells that a tile looks beyond its low and high sides, by what for: points of its rectangles; bounds of foreign cells.
RINGS = {"halo": (0, 1), "stats": (1, 2)}


@dataclass(frozen=True)
class TileLayout:
    """Tiles of wp x hp from the origin; numbers count from the smallest used tile (i0, j0), in Z-order."""

    wp: int
    hp: int
    i0: int = 0
    j0: int = 0
    i1: int = 0
    j1: int = 0

    @classmethod
    def for_query(cls, w: int, h: int, cells_x: int = 18, cells_y: int = 9) -> TileLayout:
        if cells_x < 2 or cells_y < 2:
            raise ValueError("a tile has at least two cells each way")
        return cls(w * cells_x, h * cells_y)

    def snap(self, w: int, h: int) -> TileLayout:
        """The nearest layout whose tiles are of whole cells."""
        return TileLayout(w * max(2, round(self.wp / w)), h * max(2, round(self.hp / h)), self.i0, self.j0, self.i1, self.j1)

    def over(self, points: DataFrame) -> TileLayout:
        """The layout with its used range of tiles, from one aggregate over the points (one more tile at the low sides: anchors precede their points)."""
        got = points.agg(F.min("x"), F.min("y"), F.max("x"), F.max("y")).first()
        if got[0] is None:
            return self
        return TileLayout(self.wp, self.hp, got[0] // self.wp - 1, got[1] // self.hp - 1, got[2] // self.wp + 1, got[3] // self.hp + 1)

    @classmethod
    def choose(cls, stats: DataFrame, w: int, h: int, most: int) -> TileLayout:
        """The largest square-ish tile (in cells, powers of two) whose densest instance holds at most `most` points; stats: ci, cj, n."""
        size = 32
        while size > 2:
            top = stats.groupBy(cell_of(F.col("ci"), size), cell_of(F.col("cj"), size)).agg(F.sum("n").alias("n")).agg(F.max("n")).first()[0]
            if (top or 0) <= most:
                break
            size //= 2
        return cls.for_query(w, h, size, size)

    def tile_id(self, i: Column, j: Column) -> Column:
        return z_order(i - self.i0, j - self.j0)

    def place(self, z: int) -> tuple[int, int]:
        """Tile numbers (i, j) of a Z-order number."""
        i = j = bit = 0
        while z >> 2 * bit:
            i |= (z >> 2 * bit & 1) << bit
            j |= (z >> 2 * bit + 1 & 1) << bit
            bit += 1
        return i + self.i0, j + self.j0

    def bits(self) -> int:
        """Bits of the largest tile's Z-order number over two."""
        return max(self.i1 - self.i0, self.j1 - self.j0, 1).bit_length()

    def owner(self, x: int, y: int) -> int:
        return interleave(x // self.wp - self.i0, y // self.hp - self.j0)


def assign(points: DataFrame, layout: TileLayout) -> DataFrame:
    """points with ti, tj, tile_id of the tile that holds them."""
    i, j = cell_of(F.col("x"), layout.wp), cell_of(F.col("y"), layout.hp)
    return points.withColumns({"ti": i, "tj": j, "tile_id": layout.tile_id(i, j)})


def replicate(points: DataFrame, layout: TileLayout, w: int, h: int, ring: str = "halo") -> DataFrame:
    """Each point once for every tile that needs it: (tile_id, ti, tj, is_halo, x, y, w, cat). A narrow explode, no join."""
    low, high = RINGS[ring]
    i, j = cell_of(F.col("x"), layout.wp), cell_of(F.col("y"), layout.hp)

    def reach(place: Column, own: Column, size: int, step: int) -> list[tuple[int, Column]]:
        inside = place - own * size
        out = [(0, F.lit(True)), (-1, inside < high * step)]
        return [*out, (1, inside >= size - low * step)] if low else out

    copies = []
    for di, near_i in reach(F.col("x"), i, layout.wp, w):
        for dj, near_j in reach(F.col("y"), j, layout.hp, h):
            to = F.struct((i + di).alias("ti"), (j + dj).alias("tj"), F.lit(bool(di or dj)).alias("is_halo"))
            copies.append(F.when(near_i & near_j & (i + di >= layout.i0) & (j + dj >= layout.j0), to))
    return points.select(F.explode(F.array_compact(F.array(*copies))).alias("t"), "x", "y", "w", "cat").select(layout.tile_id(F.col("t.ti"), F.col("t.tj")).alias("tile_id"), "t.ti", "t.tj", "t.is_halo", "x", "y", "w", "cat")


@dataclass(frozen=True)
class StoredTiles:
    """Tiles written once, with copies for neighbours up to w x h, for many queries of that size or smaller ones (see sources.files).

    table: tile_id, ti, tj, is_halo, x, y, w, cat. ring: what the copies were made for. A smaller query reads only the copies it needs.
    """

    spark: SparkSession
    table: DataFrame
    layout: TileLayout
    w: int
    h: int
    ring: str

    def owned(self) -> DataFrame:
        """The points, once each."""
        return self.table.where("not is_halo").select("x", "y", "w", "cat")

    def rows(self, q, ring: str) -> DataFrame:
        lay = self.layout
        if q.w > self.w or q.h > self.h or lay.wp % q.w or lay.hp % q.h or (ring == "stats" and self.ring == "halo"):
            raise ValueError(f"tiles of {lay.wp} x {lay.hp} with copies ({self.ring}) for {self.w} x {self.h} serve no query of {q.w} x {q.h} with copies for {ring}")
        low, high = RINGS[ring]
        x0, y0 = F.col("ti") * lay.wp, F.col("tj") * lay.hp
        near = (F.col("x") >= x0 - low * q.w) & (F.col("x") < x0 + lay.wp + high * q.w) & (F.col("y") >= y0 - low * q.h) & (F.col("y") < y0 + lay.hp + high * q.h)
        return self.table.where(near).select("tile_id", "x", "y", "w", "cat")
