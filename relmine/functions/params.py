"""Mining parameters and the one place where a threshold is applied."""

from __future__ import annotations

from dataclasses import dataclass
from decimal import Decimal
from math import floor

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def absolute(minsup: int | float | str | Decimal, groups: int) -> int:
    """A support count.  Integers are counts; anything else is a share of the groups, taken exactly."""
    if isinstance(minsup, int):
        return minsup
    return floor(Decimal(str(minsup)) * groups)


def above(df: DataFrame, column: str, minsup: int, strict: bool = True) -> DataFrame:
    """Rows whose count exceeds minsup, or reaches it where strict is False."""
    return df.where(F.col(column) > minsup if strict else F.col(column) >= minsup)


@dataclass(frozen=True)
class SetParams:
    minsup: int | float | str | Decimal
    minconf: float = 0.5
    strict: bool = True
    max_k: int = 100
    prune_ancestors: bool = True
    growth: str = "explode"
    materialise: bool = True


@dataclass(frozen=True)
class SeqParams:
    minsup: int | float | str | Decimal
    window: int = 0
    min_gap: int = 0
    max_gap: int | None = None
    strict: bool = True
    max_k: int = 100
    prune: str = "explode"

    def __post_init__(self):
        if min(self.window, self.min_gap, self.max_gap or 0) < 0:
            raise ValueError("window and gaps can't be negative")
