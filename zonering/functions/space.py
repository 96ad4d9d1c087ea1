"""Data spaces: coordinates to integer cells, cells to positions on a curve, and distances.

Coordinates are quantised once; all geometry of regions after that is of integers. Boxes are half-open.
"""

from __future__ import annotations

import math
from dataclasses import dataclass, field
from datetime import datetime, timedelta

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Dim:
    """One dimension: a column expression and its domain [lo, hi). Times have an ISO origin as lo and days as span; periodic ones wrap."""

    name: str
    expr: str
    lo: float | str
    hi: float = 0.0
    days: int = 0
    periodic: bool = False

    @property
    def micros(self) -> int:
        return self.days * 86_400_000_000

    def value(self) -> Column:
        """Position in the domain: microseconds since the origin, or the coordinate as a double."""
        if self.days:
            return F.expr(f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'{self.lo}', {self.expr})")
        x = F.expr(self.expr).cast("double")
        return F.lit(float(self.lo)) + F.pmod(x - self.lo, F.lit(float(self.hi - self.lo))) if self.periodic else x

    def about(self, a: float, b: float) -> Column | None:
        """A test of a time itself, a day wider than [a, b) so that no clock matters: unlike one of ``value``, it reaches the scan."""
        try:
            ends = [datetime.fromisoformat(str(self.lo)) + timedelta(days=d, microseconds=math.floor(x)) for x, d in ((a, -1), (b, 1))]
        except (OverflowError, ValueError):
            return None
        return F.expr(f"{self.expr} >= TIMESTAMP_NTZ'{ends[0]}' AND {self.expr} < TIMESTAMP_NTZ'{ends[1]}'")

    def cell(self, x: float, bits: int, up: bool = False) -> int:
        """Cell of a value of the domain, on the driver; up: the first cell that begins at or after it."""
        at = x * (1 << bits) / self.micros if self.days else (x - self.lo) / (self.hi - self.lo) * (1 << bits)
        return min(1 << bits, max(0, math.ceil(at) if up else math.floor(at)))


@dataclass(frozen=True)
class Space:
    dims: tuple[Dim, ...]
    bits: int = 10
    cells: tuple[str, ...] = field(init=False)

    def __post_init__(self):
        object.__setattr__(self, "cells", tuple(f"c{i}" for i in range(len(self.dims))))
        if len(self.dims) * self.bits > 62:
            raise ValueError("dims x bits: 62 at most")

    @property
    def d(self) -> int:
        return len(self.dims)

    @property
    def side(self) -> int:
        return 1 << self.bits


def with_cells(df: DataFrame, space: Space, out_of_domain: str = "clamp") -> DataFrame:
    """df with c0, c1, ...: null where the coordinate is null or NaN. out_of_domain: clamp, drop or error."""
    out = df
    for name, dim in zip(space.cells, space.dims):
        out = out.withColumn("__value", dim.value())
        v, n = F.col("__value"), space.side
        if dim.days:
            raw = F.call_function("div", v * n, F.lit(dim.micros).cast("long"))
            inside = (v >= 0) & (v < F.lit(dim.micros))
        else:
            x = F.when(~F.isnan(v), v)
            raw = F.floor((F.least(F.greatest(x, F.lit(float(dim.lo))), F.lit(float(dim.hi))) - float(dim.lo)) / float(dim.hi - dim.lo) * n)
            inside = (x >= float(dim.lo)) & (x < float(dim.hi))
        cell = F.least(F.greatest(raw, F.lit(0)), F.lit(n - 1)).cast("long")
        cell = F.when(v.isNull() | (F.lit(False) if dim.days else F.isnan(v)), F.lit(None).cast("long")).otherwise(cell)
        if out_of_domain == "error":
            cell = F.when(inside | cell.isNull(), cell).otherwise(F.raise_error(F.lit(f"{dim.name} is out of its domain")).cast("long"))
        elif out_of_domain == "drop":
            out = out.where(inside | v.isNull())
        elif out_of_domain != "clamp":
            raise ValueError(f"out_of_domain: clamp, drop or error, not {out_of_domain}")
        out = out.withColumn(name, cell).drop("__value")
    return out


def morton(cells: list[Column], bits: int) -> Column:
    """Position on the Z curve; dimension 0 has the least significant bit of each group."""
    out = None
    for i, c in enumerate(cells):
        if len(cells) == 1:
            return c
        part = None
        for b in range(bits):
            bit = F.shiftleft(F.shiftright(c, b).bitwiseAND(F.lit(1).cast("long")), b * len(cells) + i)
            part = bit if part is None else part.bitwiseOR(bit)
        out = part if out is None else out.bitwiseOR(part)
    return out


def unmorton(z: Column, d: int, bits: int) -> list[Column]:
    """Cells of a position on the Z curve."""
    out = []
    for i in range(d):
        c = None
        for b in range(bits):
            bit = F.shiftleft(F.shiftright(z, b * d + i).bitwiseAND(F.lit(1).cast("long")), b)
            c = bit if c is None else c.bitwiseOR(bit)
        out.append(c)
    return out


def with_curve(df: DataFrame, space: Space, curve: str = "z") -> DataFrame:
    """df with z, the position of the cells on a curve: z or rowmajor (Hilbert is for leaves, see ``hilbert``)."""
    cells = [F.col(c) for c in space.cells]
    if curve == "z":
        return df.withColumn("z", morton(cells, space.bits))
    if curve == "rowmajor":
        out = F.lit(0).cast("long")
        for c in reversed(cells):
            out = out * space.side + c
        return df.withColumn("z", out)
    raise ValueError(f"curve: z or rowmajor, not {curve}")


def interleave(cell: tuple[int, ...], bits: int) -> int:
    """As ``morton``, on the driver."""
    return sum((c >> b & 1) << b * len(cell) + i for i, c in enumerate(cell) for b in range(bits))


def hilbert(x: int, y: int, bits: int) -> int:
    """Position of a cell on the Hilbert curve of a square of 2^bits cells a side."""
    out, s = 0, 1 << bits - 1
    while s:
        right, upper = int(bool(x & s)), int(bool(y & s))
        out += s * s * (3 * right ^ upper)
        if not upper:
            x, y = (s - 1 - (x & s - 1), s - 1 - (y & s - 1)) if right else (x & s - 1, y & s - 1)
            x, y = y, x
        else:
            x, y = x & s - 1, y & s - 1
        s >>= 1
    return out


def with_sky(df: DataFrame, vec: str = "embedding") -> DataFrame:
    """df with ra in [0, 360) and dec in [-90, 90], degrees of the direction of the vector's first three components."""
    df = df.withColumns({f"__v{i}": F.get(vec, i).cast("double") for i in range(3)})
    x, y, z = (F.col(f"__v{i}") for i in range(3))
    ra = F.pmod(F.round(F.pmod(F.degrees(F.atan2(y, x)), F.lit(360.0)), 9), F.lit(360.0))
    dec = F.round(F.degrees(F.asin(z / F.sqrt(x * x + y * y + z * z))), 9)
    return df.withColumn("ra", ra).withColumn("dec", dec).drop("__v0", "__v1", "__v2")


def great_circle(ra1: Column, dec1: Column, ra2: Column, dec2: Column) -> Column:
    """Angle between two directions in degrees; half-angle form, so small angles keep their digits."""
    a, b = F.sin(F.radians(dec2 - dec1) / 2), F.sin(F.radians(ra2 - ra1) / 2)
    return F.degrees(2 * F.asin(F.least(F.lit(1.0), F.sqrt(a * a + F.cos(F.radians(dec1)) * F.cos(F.radians(dec2)) * b * b))))


def ring_distance(a: Column, b: Column, m: int) -> Column:
    """The shorter way around a ring of m keys."""
    gap = F.abs(a - b)
    return F.least(gap, F.lit(m) - gap)


def md5_key(name: Column) -> Column:
    """The first 32 bits of md5 as a long."""
    return F.conv(F.substring(F.md5(name), 1, 8), 16, 10).cast("long")


def register_sql(spark: SparkSession) -> None:
    """Temporary SQL functions; Spark inlines them, so they stay native: cell_of, morton2, great_circle."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION cell_of(v DOUBLE, lo DOUBLE, hi DOUBLE, bits INT) RETURNS BIGINT RETURN CAST(LEAST(GREATEST(FLOOR((v - lo) / (hi - lo) * shiftleft(1, bits)), 0), shiftleft(1, bits) - 1) AS BIGINT)")
    bit = " | ".join(f"shiftleft(shiftright(x, {b}) & 1L, {2 * b}) | shiftleft(shiftright(y, {b}) & 1L, {2 * b + 1})" for b in range(16))
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION morton2(x BIGINT, y BIGINT) RETURNS BIGINT RETURN {bit}")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION great_circle(r1 DOUBLE, d1 DOUBLE, r2 DOUBLE, d2 DOUBLE) RETURNS DOUBLE RETURN degrees(2 * asin(least(1.0D, sqrt(pow(sin(radians(d2 - d1) / 2), 2) + cos(radians(d1)) * cos(radians(d2)) * pow(sin(radians(r2 - r1) / 2), 2)))))")
