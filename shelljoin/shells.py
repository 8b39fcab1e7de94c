"""Shell lists: radii in ascending order; shell k is the annulus from radius k - 1 to radius k.

The inner edge belongs to a shell, the outer doesn't. Distances stay squared."""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


@dataclass(frozen=True)
class ShellSpec:
    radii: tuple[float, ...]

    def __post_init__(self):
        r = self.radii
        if not r or r[0] <= 0 or any(b <= a for a, b in zip(r, r[1:], strict=False)):
            raise ValueError("radii must be positive and ascend")

    @classmethod
    def from_list(cls, radii) -> ShellSpec:
        return cls(tuple(sorted(radii)))

    @property
    def count(self) -> int:
        return len(self.radii)

    @property
    def outer(self):
        return self.radii[-1]

    @property
    def r2(self) -> tuple[float, ...]:
        return tuple(r * r for r in self.radii)

    @property
    def int_r2(self) -> tuple[int, ...]:
        """For whole squared distances: d2 < ceil(r2) exactly if d2 < r2."""
        return tuple(int(r) ** 2 if r == int(r) else math.ceil(r * r) for r in self.radii)

    @property
    def names(self) -> list[str]:
        return shell_names(self.count)


def shell_names(k: int) -> list[str]:
    return [f"c{i:02d}" for i in range(k)]


def log_shells(k: int, r_min: float, r_max: float) -> ShellSpec:
    """k radii at equal ratios, both ends included."""
    ratio = math.log(r_max / r_min) / (k - 1) if k > 1 else 0
    return ShellSpec((*(r_min * math.exp(ratio * i) for i in range(k - 1)), r_max))


def linear_shells(k: int, r_max: float) -> ShellSpec:
    return ShellSpec(tuple(r_max * (i + 1) / k for i in range(k)))


def scaled_shells(k: int, n_points: int, r_min: float = 1.0, r_max: float = 5000.0) -> ShellSpec:
    """The published radii stretched so that n_points have as many neighbours as 10^8 had."""
    f = (1e8 / max(n_points, 1)) ** (1 / 3)
    return log_shells(k, r_min * f, r_max * f)


#: Forty radii, as dense at 60 000 points as the published run.
FORTY = log_shells(40, 59_282 / 5000, 59_282)
#: Three radii that are wide enough for most halos to have points in every shell.
WIDE = ShellSpec(tuple(FORTY.radii[i] for i in (25, 32, 39)))
THREE = ShellSpec(tuple(FORTY.radii[i] for i in (12, 26, 39)))


def shell_frame(spark: SparkSession, shells: ShellSpec) -> DataFrame:
    r2 = shells.int_r2
    rows = [(k, b, a) for k, (a, b) in enumerate(zip(r2, (0, *r2), strict=False))]
    return spark.createDataFrame(rows, "shell int, r2_in long, r2_out long")


def shell_of(d2: Column, shells: ShellSpec) -> Column:
    """The first shell whose squared radius exceeds d2; null beyond the last.

    A tree of comparisons, log2 of the number of shells deep, inside generated code."""
    r2 = shells.int_r2

    def pick(a: int, b: int) -> Column:
        if a == b:
            return F.lit(a)
        mid = (a + b) // 2
        return F.when(d2 < r2[mid], pick(a, mid)).otherwise(pick(mid + 1, b))

    return F.when(d2 < r2[-1], pick(0, len(r2) - 1))
