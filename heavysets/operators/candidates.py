"""Pass 1: supports, heavy single items, the cutoff weight, candidates and their order."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import Limits
from ..storage import written

#: Rows that are put in order by one task; larger tables are dealt by range.
SORTED_ALONE = 100_000


def item_support(baskets: DataFrame) -> DataFrame:
    """(item, s) from (tid, items); a basket counts an item once, null items and arrays count for nothing."""
    items = baskets.select(F.explode(F.array_distinct("items")).alias("item")).filter("item is not null")
    return items.groupBy("item").agg(F.count("*").alias("s"))


def counted(baskets: DataFrame) -> DataFrame:
    """``item_support`` and, under the null item, the number of baskets that hold anything: all of pass 1 in one scan."""
    clean = F.filter(F.array_distinct("items"), lambda x: x.isNotNull())
    several = baskets.select(clean.alias("items")).filter("size(items) > 0")
    cells = several.select(F.explode(F.array_append("items", F.lit(None).cast("string"))).alias("item"))
    return cells.groupBy("item").agg(F.count("*").alias("s"))


def weigh(supports: DataFrame, weights: DataFrame, missing: str = "error", strategy: str | None = None) -> DataFrame:
    """(item, s, w) of (item, s). Items without a weight raise when the rows are read, are dropped, or weigh nothing.

    strategy: a join hint such as ``merge`` or ``broadcast`` for the weights.
    """
    side = weights.hint(strategy) if strategy else weights
    joined = supports.join(side, "item", "inner" if missing == "drop" else "left")
    if missing == "zero":
        return joined.select("item", "s", F.coalesce("w", F.lit(0)).cast("long").alias("w"))
    if missing == "error":
        fault = F.raise_error(F.concat(F.lit("item without weight: "), F.col("item"))).cast("long")
        told = F.when(F.col("w").isNull(), fault).otherwise(F.col("w"))
        return joined.select("item", "s", told.cast("long").alias("w"))
    return joined.select("item", "s", F.col("w").cast("long").alias("w"))


def weighted_support(baskets: DataFrame, weights: DataFrame, missing: str = "error", strategy: str | None = None) -> DataFrame:
    return weigh(item_support(baskets), weights, missing, strategy)


def flag_heavy_items(table: DataFrame, limits: Limits) -> DataFrame:
    return table.withColumn("is_suffix", limits.heavy_column(F.col("s"), F.col("w"), F.lit(1)))


def cutoff_weight(flagged: DataFrame) -> DataFrame:
    """One row: the largest weight among items heavy on their own (null if there is none)."""
    return flagged.agg(F.max(F.when(F.col("is_suffix"), F.col("w"))).alias("cutoff"))


def ceiling_weight(weights: DataFrame) -> DataFrame:
    """One row: the largest weight of the catalogue."""
    return weights.agg(F.max("w").cast("long").alias("ceiling"))


def candidates(table: DataFrame, limits: Limits, bound: str = "cutoff", weights: DataFrame | None = None, support_rule: str = "support", cap_rule: bool = True) -> DataFrame:
    """Items that can be part of a heavy set, flagged, from (item, s, w).

    bound: ``cutoff`` keeps an item if its support times the cutoff weight reaches the threshold, ``ceiling`` takes the
    largest weight of ``weights`` (of ``table`` when none are given). support_rule: ``support`` drops items of low support,
    ``both`` only those whose weight is low as well. cap_rule drops items heavier than the cutoff, which no
    heavy set can hold. The bound is a one-row side, so nothing comes to the driver.
    """
    flagged = flag_heavy_items(table, limits)
    if bound == "cutoff":
        top = cutoff_weight(flagged).withColumnRenamed("cutoff", "top")
    else:
        top = ceiling_weight(table if weights is None else weights).withColumnRenamed("ceiling", "top")
    low = F.col("s") < limits.min_sup
    out = flagged.crossJoin(F.broadcast(top)).filter(limits.reach_column(F.col("s"), F.col("top"), F.lit(1)))
    out = out.filter(~low if support_rule == "support" else ~(low & (F.col("w") < limits.min_wt)))
    if cap_rule and bound == "cutoff":
        out = out.filter("w <= top")
    return out.drop("top")


def numbered(table: DataFrame, order: list[Column], name: str, rows: int | None = None, alone: int = SORTED_ALONE) -> DataFrame:
    """``table`` with ``name``, 0, 1, 2 and so on in the given order, which has to be total.

    ``rows`` is how many there may be. Up to ``alone`` one task sorts them. More are dealt by range, each range is
    numbered in a task of its own, and only the ranges' counts come to the driver.
    """
    if rows is not None and rows <= alone:
        return table.withColumn(name, (F.row_number().over(Window.orderBy(*order)) - 1).cast("int"))
    dealt = written(table.repartitionByRange(*order).withColumn("_range", F.spark_partition_id()))
    before, at = [], 0
    for part, n in sorted(tuple(r) for r in dealt.groupBy("_range").agg(F.count("*").alias("n")).collect()):
        before.append((part, at))
        at += n
    shift = table.sparkSession.createDataFrame(before, "_range int, _shift long")  # a row for each partition
    inside = F.row_number().over(Window.partitionBy("_range").orderBy(*order)) - 1
    return dealt.join(F.broadcast(shift), "_range").withColumn(name, (F.col("_shift") + inside).cast("int")).drop("_range", "_shift")


def rank_order(tie: str = "support") -> list[Column]:
    """Rising weight. Ties: more support first, then the item; ``tie="item"`` by item alone."""
    return [F.col("w"), *([F.col("s").desc()] if tie == "support" else []), F.col("item")]


def rank_items(table: DataFrame, tie: str = "support", rows: int | None = SORTED_ALONE, alone: int = SORTED_ALONE) -> DataFrame:
    """Adds rank, counting from 0 and rising with weight; ``rows`` None: as many as there are, dealt by range."""
    return numbered(table, rank_order(tie), "rank", rows, alone)


def item_table(baskets: DataFrame, weights: DataFrame, limits: Limits, bound: str = "cutoff", support_rule: str = "support", cap_rule: bool = True, tie: str = "support", missing: str = "error") -> DataFrame:
    """(item, s, w, is_suffix, rank) of the candidates."""
    return rank_items(candidates(weighted_support(baskets, weights, missing), limits, bound, weights, support_rule, cap_rule), tie)
