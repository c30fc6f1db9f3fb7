"""Windows, thresholds and schemas.

A stream is a sequence of transactions numbered from 1; the window with index w (from 1) of size n and
slide s covers base < tid <= base + n with base = (w - 1) * s. Numbers stay absolute when it slides.
"""

from __future__ import annotations

from dataclasses import dataclass
from decimal import Decimal

from pyspark.sql import types as T

TRANSACTIONS = T.StructType([T.StructField("tid", T.LongType(), False), T.StructField("items", T.ArrayType(T.IntegerType()))])
PATTERNS = T.StructType([T.StructField("pattern", T.ArrayType(T.IntegerType())), T.StructField("reg", T.LongType()), T.StructField("cnt", T.LongType()), T.StructField("sum_sq", T.DecimalType(38, 0))])


@dataclass(frozen=True)
class WindowSpec:
    """size and slide in transactions ("count") or in microseconds ("time")."""

    size: int
    slide: int = 1
    unit: str = "count"

    def __post_init__(self):
        if self.size < 1 or not 1 <= self.slide <= self.size:
            raise ValueError(f"1 <= slide <= size is needed, not slide {self.slide}, size {self.size}")
        if self.unit not in ("count", "time"):
            raise ValueError(f"unit is count or time, not {self.unit!r}")

    def base(self, win_id: int) -> int:
        if win_id < 1:
            raise ValueError("windows are numbered from 1")
        return (win_id - 1) * self.slide

    def windows(self, n_transactions: int, partial: bool = False) -> int:
        """Windows that a stream of so many transactions fills; an incomplete slide never makes one."""
        if n_transactions < self.size:
            return int(partial and n_transactions > 0)
        return (n_transactions - self.size) // self.slide + 1


@dataclass(frozen=True)
class Threshold:
    """Largest regularity, as a number of positions or as a percentage of the window."""

    max_reg: int | None = None
    pct: str | float | Decimal | None = None

    def __post_init__(self):
        if (self.max_reg is None) == (self.pct is None):
            raise ValueError("give exactly one of max_reg and pct")

    def resolve(self, n: int) -> int:
        """Gaps are whole numbers, so rounding the percentage down loses nothing."""
        lam = self.max_reg if self.max_reg is not None else int(Decimal(str(self.pct)) * n // 100)
        if not 1 <= lam <= n:
            raise ValueError(f"the threshold must be within 1..{n}, not {lam}")
        return lam


class TooManyPatterns(RuntimeError):
    """Raised instead of a result that was cut short."""
