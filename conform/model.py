"""Limits on values and on the rate of change, in whole numbers.

A pair of points is within the speed limits if s_min * dt <= dx * scale <= s_max * dt, which never divides; scale is
the number of time units that s_min and s_max count (3.6e9 for a rate per hour and times in microseconds).
"""

from __future__ import annotations

import hashlib
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SAFE = 1 << 62
POINTS = "series_id string, t bigint, x bigint, ver bigint, seq bigint"


@dataclass(frozen=True)
class Limits:
    """None leaves a side open. A value band that is open on both sides puts no point out of range."""

    x_min: int | None = None
    x_max: int | None = None
    s_min: int | None = None
    s_max: int | None = None
    scale: int = 1

    def problems(self) -> list[str]:
        out = []
        if self.x_min is not None and self.x_max is not None and self.x_min > self.x_max:
            out.append("x_min > x_max")
        if self.s_min is not None and self.s_min > 0:
            out.append("s_min > 0")
        if self.s_max is not None and self.s_max < 0:
            out.append("s_max < 0")
        if self.scale < 1:
            out.append("scale < 1")
        return out

    def checked(self) -> "Limits":
        if found := self.problems():
            raise ValueError("no series can obey these limits: " + ", ".join(found))
        return self

    @property
    def limits_id(self) -> str:
        return hashlib.sha256(repr((self.x_min, self.x_max, self.s_min, self.s_max, self.scale)).encode()).hexdigest()[:16]

    def value_ok(self, x: Column | str = "x") -> Column:
        x = F.col(x) if isinstance(x, str) else x
        out = x.isNotNull()
        if self.x_min is not None:
            out &= x >= self.x_min
        if self.x_max is not None:
            out &= x <= self.x_max
        return out

    def speed_ok(self, dx: Column, dt: Column) -> Column:
        """Null where dx or dt is null."""
        wide = dx.cast("decimal(38,0)") * self.scale if self.scale > 1 else dx
        out = dx.isNotNull()
        if self.s_min is not None:
            out &= wide >= dt.cast("decimal(38,0)") * self.s_min
        if self.s_max is not None:
            out &= wide <= dt.cast("decimal(38,0)") * self.s_max
        return F.when(dx.isNotNull() & dt.isNotNull(), out)

    def sql_value(self, x: str = "x") -> str:
        parts = [f"{x} IS NOT NULL"] + ([f"{x} >= {self.x_min}"] if self.x_min is not None else []) + (
            [f"{x} <= {self.x_max}"] if self.x_max is not None else [])
        return "(" + " AND ".join(parts) + ")"

    def sql_speed(self, dx: str, dt: str) -> str:
        parts = ["TRUE"]
        if self.s_min is not None:
            parts.append(f"CAST({dx} AS HUGEINT) * {self.scale} >= CAST({dt} AS HUGEINT) * ({self.s_min})")
        if self.s_max is not None:
            parts.append(f"CAST({dx} AS HUGEINT) * {self.scale} <= CAST({dt} AS HUGEINT) * ({self.s_max})")
        return "(" + " AND ".join(parts) + ")"


def check(limits: DataFrame) -> DataFrame:
    """A table of limits (x_min, x_max, s_min, s_max, scale; null: open) with problems, what no series can obey, in words; empty if none."""
    wrong = {"x_min > x_max": F.col("x_min") > F.col("x_max"), "s_min > 0": F.col("s_min") > 0, "s_max < 0": F.col("s_max") < 0,
        "scale < 1": F.col("scale") < 1}
    found = F.array(*[F.when(F.coalesce(c, F.lit(False)), F.lit(name)) for name, c in wrong.items()])
    return limits.withColumn("problems", F.array_join(F.array_compact(found), ", "))
