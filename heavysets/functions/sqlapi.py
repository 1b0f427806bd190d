"""The SQL surface: functions, a table function and an aggregate, registered for one session."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import pandas_udf, udtf

from ..model import SEPARATOR, Limits
from ..operators.grow import walk


class Subsets:
    """Rows (itemset, k) of all subsets of 1 to max_k items; a null basket gives none."""

    def eval(self, items: list, max_k: int) -> Iterator[tuple[str, int]]:
        clean = sorted({x for x in items or [] if x is not None})
        for k in range(1, min(max_k or 0, len(clean)) + 1):
            for found in combinations(clean, k):
                yield SEPARATOR.join(found), k


class GrowSets:
    """Rows (itemset, k, support, sw) of one owner's heavy sets, from the rows that growth tasks are sent.

    In SQL: ``grow_sets(TABLE(rows) PARTITION BY (grp), min_sup, min_wt, num, den)``, the limits as whole numbers.
    """

    def __init__(self):
        self.items, self.weights, self.starts, self.paths, self.limits = {}, {}, set(), [], None

    def eval(self, row, min_sup: int, min_wt: int, num: int, den: int):
        self.limits = Limits(min_sup, min_wt, num, den)
        if row["ranks"] is None:
            self.items[row["rank"]], self.weights[row["rank"]] = row["item"], row["w"]
            if row["own"]:
                self.starts.add(row["rank"])
        else:
            self.paths.append((list(row["ranks"]), row["n"]))

    def terminate(self) -> Iterator[tuple[str, int, int, int]]:
        if self.limits is not None:
            for path, s, sw in walk(self.paths, self.weights, self.limits, self.starts):
                yield SEPARATOR.join(sorted(self.items[i] for i in path)), len(path), s, sw


def views(prepared, found: DataFrame | None = None) -> None:
    """Temporary views ``item_table`` (candidates with support, weight and rank) and, of a mine, ``heavy_sets``."""
    prepared.items.createOrReplaceTempView("item_table")
    if found is not None:
        found.createOrReplaceTempView("heavy_sets")


def mean_weight(w: pd.Series) -> float:
    """Mean of weights in thousandths, as a weight. Built-in ``avg`` does the same inside the JVM and is what the engine uses."""
    return float(w.mean()) / 1000.0


def register(spark: SparkSession) -> None:
    """weighted_support(support, sw, k), set_subsets(items, max_k), grow_sets(TABLE ...) and mean_weight(w) for SQL."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION weighted_support(support BIGINT, sw BIGINT, k INT) RETURNS DOUBLE RETURN support * sw / (1000.0D * k)")
    spark.udtf.register("set_subsets", udtf(Subsets, returnType="itemset string, k int"))
    spark.udtf.register("grow_sets", udtf(GrowSets, returnType="itemset string, k int, support bigint, sw bigint"))
    spark.udf.register("mean_weight", pandas_udf(mean_weight, "double"))
