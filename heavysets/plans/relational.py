"""Growth level by level with DataFrame operators alone."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..model import SEPARATOR, Thresholds
from ..operators import shards
from ..operators.grow import CUTOFF
from ..storage import kept, written
from .sharded import Prepared, grow_groups

FOUND = "suffix array<int>, k int, support long, sw long"


def grow_levels(merged: DataFrame, items: DataFrame, heavy: Callable[[Column, Column, Column], Column], start: DataFrame | None = None, max_len: int | None = None) -> DataFrame:
    """(suffix, k, support, sw): ``suffix`` holds ranks from heavy to light.

    merged: (ranks, n) with ranks rising; items: (rank, w). heavy(s, sw, k) is the test; it has to be one that every
    prefix of a heavy set passes, when its items are taken in falling order of rank. start: (rank) of the items that may come
    first. A pattern goes by a number: a level's rows are (number, base, n). Each level counts the items of all
    bases at once, keeps what passes, and cuts the next level's bases out of this one's. Levels are written, so
    the plan does not grow with the length of sets. Joins are left to Spark, which broadcasts by the size of what was written.
    """
    spark = merged.sparkSession
    weights = items.select(F.col("rank").alias("item"), "w")
    parents = spark.range(1).select(F.lit(0).cast("long").alias("pattern"), F.array().cast("array<int>").alias("suffix"), F.lit(0).cast("long").alias("sw"))
    state = merged.select(F.lit(0).cast("long").alias("pattern"), "ranks", "n")
    parts, k = [], 0
    while max_len is None or k < max_len:
        k += 1
        cells = state.select("pattern", "n", F.explode("ranks").alias("item"))
        counted = cells.groupBy("pattern", "item").agg(F.sum("n").alias("s"))
        if k == 1 and start is not None:
            counted = counted.join(start.select(F.col("rank").alias("item")), "item", "left_semi")
        counted = counted.join(weights, "item").join(parents, "pattern")
        more = F.col("sw") + F.col("w")
        passed = counted.filter(heavy(F.col("s"), more, F.lit(k)))
        longer = F.concat("suffix", F.array("item")).alias("suffix")
        found = written(passed.select("pattern", "item", F.monotonically_increasing_id().alias("number"), longer, more.alias("sw"), "s"))
        if found.isEmpty():
            break
        parts.append(found.select("suffix", F.lit(k).alias("k"), F.col("s").alias("support"), "sw"))
        parents = found.select(F.col("number").alias("pattern"), "suffix", "sw")
        rows = state.select("pattern", "ranks", "n", F.posexplode("ranks").alias("at", "item")).filter("at > 0")
        below = rows.join(found.select("pattern", "item", "number"), ["pattern", "item"])
        base = below.select(F.col("number").alias("pattern"), F.slice("ranks", F.lit(1), F.col("at")).alias("ranks"), "n")
        state = written(base.groupBy("pattern", "ranks").agg(F.sum("n").alias("n")))
    if not parts:
        return spark.createDataFrame([], FOUND)
    out = parts[0]
    for part in parts[1:]:
        out = out.union(part)
    return out


def named(found: DataFrame, items: DataFrame, *also: str) -> DataFrame:
    """(itemset, k, support, sw) with the items' names in order; sw is summed from the items' weights.

    Names meet ranks in a join; sets are their own keys.
    """
    cells = found.select("suffix", "k", "support", *also, F.explode("suffix").alias("rank"))
    met = cells.join(items.select("rank", "item", "w"), "rank")
    text = F.array_join(F.array_sort(F.collect_list("item")), SEPARATOR).alias("itemset")
    sets = met.groupBy("suffix", "k", "support", *also).agg(text, F.sum("w").cast("long").alias("sw"))
    return sets.select("itemset", "k", "support", "sw", *also)


def mine(prepared: Prepared, start: DataFrame | None = None, max_len: int | None = None) -> DataFrame:
    return named(grow_levels(prepared.merged, prepared.items, prepared.limits.heavy_column, start, max_len), prepared.items)


def cutoff_growth_relational(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, max_len: int | None = None, **pass1_options) -> DataFrame:
    """The method's result from joins and aggregates, with no Python in the data path."""
    return mine(Prepared(baskets, weights, thresholds, **pass1_options), None, max_len)


def hybrid(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, groups: int | None = None, max_cells_per_task: int = 5_000_000, **pass1_options) -> DataFrame:
    """Suffixes whose records would not fit a task grow level by level, the others in grouped tasks: the engine for data of unknown shape."""
    prepared = Prepared(baskets, weights, thresholds, **pass1_options)
    cells = kept(shards.suffix_cells(prepared.merged, prepared.items.filter("is_suffix")))
    large, small = cells.filter(F.col("cells") > max_cells_per_task), cells.filter(F.col("cells") <= max_cells_per_task)
    n, total = small.agg(F.count("*"), F.sum("cells")).first()
    # So many owners that the cells of one stay near the limit, even if no two of its suffixes share a basket.
    groups = max(1, min(n, max(prepared.groups(groups), -(-2 * (total or 0) // max_cells_per_task))))
    owners = written(shards.assign_owner(small, groups, "balanced", prepared.merged, prepared.size))
    local = grow_groups(prepared, shards.shard_records(prepared.merged, owners, prepared.size), owners, groups, CUTOFF)
    return local.unionByName(mine(prepared, large)) if not large.isEmpty() else local
