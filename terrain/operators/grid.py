"""The raster and its boxes on three levels. A box's number interleaves the bits of its row and column, so its 4 x 4
children, on the level below, have the 16 numbers from 16 * box_id on."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WIDTH, BITS = 64, 20


@dataclass(frozen=True)
class Profile:
    """Sides of boxes, samples a box and clusters a box, of levels 1, 2, 3."""

    sides: tuple[int, int, int]
    samples: tuple[int, int, int]
    clusters: tuple[int, int, int]
    width: int = WIDTH

    @property
    def strides(self) -> tuple[int, ...]:
        """Steps of a lattice that picks about as many as are sampled."""
        return tuple(max(1, round(s / n**0.5)) for s, n in zip(self.sides, self.samples, strict=True))


#: The paper's boxes and samples, and the same fan-out for small rasters.
PAPER = Profile((16, 64, 256), (50, 100, 100), (50, 100, 100), 2560)
SMALL = Profile((4, 16, 64), (5, 25, 100), (5, 5, 10))


def row_col(loc: Column, width: int = WIDTH) -> tuple[Column, Column]:
    return F.floor(loc / width).cast("int"), F.pmod(loc, F.lit(width)).cast("int")


def interleave(row: Column, col: Column) -> Column:
    out = F.lit(0).cast("bigint")
    for b in range(BITS):
        out = out + F.shiftleft(F.shiftright(row, b).bitwiseAND(F.lit(1)).cast("bigint"), 2 * b + 1) + F.shiftleft(F.shiftright(col, b).bitwiseAND(F.lit(1)).cast("bigint"), 2 * b)
    return out


def box_of(loc: Column, level: int, profile: Profile = SMALL) -> Column:
    r, c = row_col(loc, profile.width)
    side = profile.sides[level - 1]
    return interleave(F.floor(r / side).cast("int"), F.floor(c / side).cast("int"))


def assign_boxes(locs: DataFrame, profile: Profile = SMALL, levels: tuple[int, ...] = (1, 2, 3)) -> DataFrame:
    """(level, box_id, loc) on all levels: arithmetic and an explode, no shuffle."""
    each = F.array(*[F.struct(F.lit(lv).alias("level"), box_of(F.col("loc"), lv, profile).alias("box_id")) for lv in levels])
    return locs.select("loc", F.explode(each).alias("b")).select("b.level", "b.box_id", "loc")


def parent(box_id: Column) -> Column:
    return F.shiftright(box_id, 4)


def children(box_id: Column) -> Column:
    """The 16 boxes below, as an array."""
    first = F.shiftleft(box_id, 4)
    return F.sequence(first, first + 15)


def pixels_of(box_id: int, level: int, profile: Profile = SMALL) -> list[int]:
    """The locations of a box, side ** 2 of them: a list that a scan can be filtered with."""
    row = sum(((box_id >> (2 * b + 1)) & 1) << b for b in range(BITS))
    col = sum(((box_id >> (2 * b)) & 1) << b for b in range(BITS))
    side = profile.sides[level - 1]
    return [r * profile.width + c for r in range(row * side, (row + 1) * side) for c in range(col * side, (col + 1) * side) if c < profile.width]


def latitude_longitude(row: Column, col: Column, north: float = 49.0, west: float = -125.0, step: float = 4 / 111.0) -> Column:
    """Coordinates of a pixel by an affine map (4 km pixels)."""
    return F.struct((F.lit(north) - row * step).alias("lat"), (F.lit(west) + col * step).alias("lon"))
