"""Terms and thresholds.

A basket is an id and a set of items; an item has a weight. The weight of a set is the mean of its items'
weights, its support the number of baskets that hold it, its weighted support the product of both. A heavy set
reaches a threshold in all three. Weights are whole thousandths, sums are compared, and nothing is divided
before a result is shown, so thresholds that are met with equality are met in every engine.
"""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction
from math import ceil

from pyspark.sql import Column
from pyspark.sql import functions as F

MILLI = 1000
SEPARATOR = "|"
RESULT = "itemset string, k int, support bigint, sw bigint"


def exact(x: float | str | Fraction) -> Fraction:
    return x if isinstance(x, Fraction) else Fraction(str(x))


@dataclass(frozen=True)
class Limits:
    """Thresholds as whole numbers: s >= min_sup, sw >= min_wt * k, s * sw * den >= num * k."""

    min_sup: int
    min_wt: int
    num: int
    den: int

    def heavy(self, s: int, sw: int, k: int) -> bool:
        return s >= self.min_sup and sw >= self.min_wt * k and s * sw * self.den >= self.num * k

    def light(self, sw: int, k: int) -> bool:
        """Mean weight below the threshold; all lighter extensions are so too."""
        return sw < self.min_wt * k

    def reach(self, s: int, sw: int, k: int) -> bool:
        """s times the mean weight reaches the weighted threshold."""
        return s * sw * self.den >= self.num * k

    def _wide(self, c: Column) -> Column:
        return c.cast("decimal(38,0)") if self.num > 10**13 else c.cast("long")

    def heavy_column(self, s: Column, sw: Column, k: Column) -> Column:
        return (s >= self.min_sup) & (sw >= F.lit(self.min_wt) * k) & self.reach_column(s, sw, k)

    def reach_column(self, s: Column, sw: Column, k: Column) -> Column:
        return self._wide(s) * self._wide(sw) * self.den >= F.lit(self.num) * self._wide(k)


@dataclass(frozen=True)
class Thresholds:
    """min_wt is a weight; min_sup and min_ws are counts, or with unit ``frac`` shares of the number of baskets.

    A share of the support is rounded up to whole baskets, never below ``floor``; a share of the weighted
    support is compared exactly.
    """

    min_sup: float
    min_wt: float
    min_ws: float
    unit: str = "abs"
    floor: int = 1

    @classmethod
    def tied(cls, x: float, min_wt: float, unit: str = "abs") -> Thresholds:
        """One threshold fewer: support and weighted support share theirs."""
        return cls(x, min_wt, x, unit)

    def limits(self, baskets: int = 1) -> Limits:
        m = baskets if self.unit == "frac" else 1
        ws = exact(self.min_ws) * m * MILLI
        return Limits(max(self.floor, ceil(exact(self.min_sup) * m)), ceil(exact(self.min_wt) * MILLI), ws.numerator, ws.denominator)


def shown(df):
    """Result rows with weight and weighted support as numbers to look at."""
    weight = F.col("sw") / (F.lit(1000.0) * F.col("k"))
    return df.withColumn("weight", weight).withColumn("wsup", F.col("support") * weight)
