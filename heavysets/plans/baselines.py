"""Baselines and background models beside the ceiling-bound growth of ``sharded``."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import RESULT, SEPARATOR, Thresholds
from ..operators import candidates as pass1
from ..operators import encode
from ..storage import kept, written
from .relational import named
from .sharded import ceiling_prepared


def levelwise_ceiling(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, max_len: int | None = None) -> DataFrame:
    """Generate and test, one scan for each length: sets whose support times the catalogue's largest weight reaches the threshold.

    That bound and the support fall with every item added, so a candidate needs all its subsets.
    """
    prepared = ceiling_prepared(baskets, weights, thresholds)
    limits, lines = prepared.limits, prepared.merged
    top = weights.agg(F.max("w").cast("long").alias("top"))
    cells = lines.select("n", F.explode("ranks").alias("item"))
    bound = (F.col("s") >= limits.min_sup) & limits.reach_column(F.col("s"), F.col("top"), F.lit(1))
    level = cells.groupBy("item").agg(F.sum("n").alias("s")).crossJoin(F.broadcast(top)).filter(bound).select(F.array("item").alias("itemset"), "s")
    parts, k = [], 0
    while True:
        level = written(level)
        if level.isEmpty():
            break
        k += 1
        parts.append(level.withColumn("k", F.lit(k)))
        if max_len is not None and k >= max_len:
            break
        a = level.select(F.slice("itemset", 1, k - 1).alias("head"), F.element_at("itemset", -1).alias("x"))
        pairs = a.join(a.withColumnRenamed("x", "y"), "head").filter("x < y").select(F.concat("head", F.array("x", "y")).alias("itemset"))
        # Every subset of one item less has to be there; the two that were joined are.
        subsets = pairs.select("itemset", F.explode(F.transform(F.sequence(F.lit(0), F.lit(k)), lambda i: F.filter("itemset", lambda x, j: j != i))).alias("part"))
        short = subsets.join(level.select(F.col("itemset").alias("part")), "part", "left_anti").select("itemset").distinct()
        wanted = written(pairs.join(short, "itemset", "left_anti"))  # so Spark knows how few there are
        if wanted.isEmpty():
            break
        level = count_sets(lines, wanted, k + 1).crossJoin(F.broadcast(top)).filter(bound).select("itemset", "s")
    if not parts:
        return baskets.sparkSession.createDataFrame([], "itemset string, k int, support long, sw long")
    out = parts[0]
    for part in parts[1:]:
        out = out.union(part)
    sets = named(out.select(F.col("itemset").alias("suffix"), "k", F.col("s").alias("support")), prepared.items)
    return sets.filter(limits.heavy_column(F.col("support"), F.col("sw"), F.col("k")))


def count_sets(lines: DataFrame, wanted: DataFrame, k: int) -> DataFrame:
    """(itemset, s) of the wanted arrays of k ranks over (ranks, n), both rising.

    A line meets a set at its first and its last item, if enough of the line lies between; what else the set has is tested after.
    """
    begun = lines.filter(F.size("ranks") >= k).select("ranks", "n", F.posexplode("ranks").alias("at", "first"))
    rest = F.slice("ranks", F.col("at") + F.lit(k), F.size("ranks"))
    ends = begun.select("ranks", "n", "first", F.explode(rest).alias("last"))
    met = ends.join(wanted.withColumn("first", F.get("itemset", F.lit(0))).withColumn("last", F.element_at("itemset", -1)), ["first", "last"])
    if k > 2:
        met = met.filter(F.size(F.array_except("itemset", "ranks")) == 0)
    return met.groupBy("itemset").agg(F.sum("n").alias("s"))


def plain_frequent(baskets: DataFrame, min_sup: int, max_len: int | None = None) -> DataFrame:
    """(itemset, k, support) by Spark's own pattern growth: support alone."""
    from pyspark.ml.fpm import FPGrowth

    sets = baskets.select(F.array_distinct(F.filter("items", lambda x: x.isNotNull())).alias("items")).filter("size(items) > 0")
    m = sets.count()
    if not m:
        return baskets.sparkSession.createDataFrame([], "itemset string, k int, support long")
    model = FPGrowth(itemsCol="items", minSupport=max(0.0, (min_sup - 0.5) / m)).fit(sets)
    found = model.freqItemsets.select(F.array_join(F.array_sort("items"), SEPARATOR).alias("itemset"), F.size("items").alias("k"), F.col("freq").cast("long").alias("support")).filter(F.col("support") >= min_sup)
    return found if max_len is None else found.filter(F.col("k") <= max_len)


def filter_after_frequent(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds) -> DataFrame:
    """Frequent sets first, both weight tests after: exact, as the support threshold is one of the three."""
    m = baskets.filter("size(items) > 0").count() if thresholds.unit == "frac" else 1
    limits = thresholds.limits(m)
    parts = plain_frequent(baskets, limits.min_sup).withColumn("item", F.explode(F.split("itemset", r"\|")))
    summed = parts.join(weights, "item").groupBy("itemset", "k", "support").agg(F.sum("w").cast("long").alias("sw"), F.count("*").alias("known"))
    return summed.filter(limits.heavy_column(F.col("support"), F.col("sw"), F.col("k")) & (F.col("known") == F.col("k"))).drop("known")


def multi_minsup(baskets: DataFrame, minimums: DataFrame, max_len: int | None = None) -> DataFrame:
    """(itemset, k, support) of sets that reach the lowest of their items' own thresholds (item, mis).

    Items are ordered so that the lowest threshold comes first in growth and holds for all below it: the first item's
    threshold is carried as the weight of a pattern, the others weigh nothing.
    """
    baskets = kept(baskets)
    support = pass1.item_support(baskets).join(minimums, "item")
    table = written(pass1.rank_items(support.withColumn("w", -F.col("mis")), "item", None))
    few = table.count() <= encode.MAPPED
    merged = written(encode.compress_baskets(encode.encode_baskets(baskets, table, few)))
    state = merged.select(F.lit(-1).cast("long").alias("pattern"), F.lit(None).cast("long").alias("mis"), "ranks", "n")
    parents = baskets.sparkSession.range(1).select(F.lit(-1).cast("long").alias("pattern"), F.array().cast("array<int>").alias("suffix"))
    own = table.select(F.col("rank").alias("item"), F.col("mis").alias("own"))
    parts, k = [], 0
    while max_len is None or k < max_len:
        k += 1
        rows = state.select("pattern", "mis", "ranks", "n", F.posexplode("ranks").alias("at", "item"))
        counted = rows.groupBy("pattern", "mis", "item").agg(F.sum("n").alias("support"))
        if k == 1:
            counted = counted.drop("mis").join(own.withColumnRenamed("own", "mis"), "item")
        passed = counted.filter("support >= mis").join(parents, "pattern")
        longer = F.concat("suffix", F.array("item")).alias("suffix")
        found = written(passed.select("pattern", "item", F.col("mis").alias("least"), F.monotonically_increasing_id().alias("number"), longer, "support"))
        if found.isEmpty():
            break
        parts.append(found.select("suffix", F.lit(k).alias("k"), "support"))
        parents = found.select(F.col("number").alias("pattern"), "suffix")
        below = rows.filter("at > 0").join(found.select("pattern", "item", "least", "number"), ["pattern", "item"])
        base = below.select(F.col("number").alias("pattern"), F.col("least").alias("mis"), F.slice("ranks", F.lit(1), F.col("at")).alias("ranks"), "n")
        state = written(base.groupBy("pattern", "mis", "ranks").agg(F.sum("n").alias("n")))
    if not parts:
        return baskets.sparkSession.createDataFrame([], "itemset string, k int, support long")
    out = parts[0]
    for part in parts[1:]:
        out = out.union(part)
    return named(out, table).drop("sw")


def subsets(items, most: int | None = None):
    """Column: all subsets of an array's items, of 1 to ``most`` if that is given, as arrays in the array's order.

    One fold over the items, so the expression does not grow with their number: each item is added to all that came before.
    """
    none = F.array(F.slice(items, 1, 0))

    def more(found, x):
        short = found if most is None else F.filter(found, lambda s: F.size(s) < most)
        return F.concat(found, F.transform(short, lambda s: F.concat(s, F.array(x))))

    return F.filter(F.aggregate(items, none, more), lambda s: F.size(s) > 0)


def explode_subsets(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, max_len: int | None = None) -> DataFrame:
    """Every subset, or each up to a length, is counted: no pruning at all, the yardstick of all the others.

    Equal baskets are one row with a count, and items go by number until frequent sets are named.
    """
    baskets = kept(baskets)
    m = baskets.filter("size(items) > 0").count() if thresholds.unit == "frac" else 1
    limits = thresholds.limits(m)
    lines = written(encode.merge_equal(baskets))
    singles = written(lines.select(F.explode("items").alias("item")).distinct())
    n = singles.count()
    known = written(pass1.numbered(singles, [F.col("item")], "rank", n))
    coded = encode.encode_baskets(lines.select(F.col("n").alias("tid"), "items"), known, n <= encode.MAPPED)
    spread = coded.repartition("ranks").select(F.col("tid").alias("n"), F.explode(subsets(F.col("ranks"), max_len)).alias("set"))
    frequent = spread.groupBy("set").agg(F.sum("n").alias("support")).filter(F.col("support") >= limits.min_sup)
    cells = frequent.select("set", "support", F.explode("set").alias("rank")).join(known, "rank").join(weights, "item")
    text = F.array_join(F.array_sort(F.collect_list("item")), SEPARATOR).alias("itemset")
    summed = cells.groupBy("set", "support").agg(text, F.sum("w").cast("long").alias("sw"), F.count("*").cast("int").alias("k"))
    rows = summed.filter(F.col("k") == F.size("set")).select("itemset", "k", "support", "sw")
    return rows.filter(limits.heavy_column(F.col("support"), F.col("sw"), F.col("k")))


def exhaustive(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, max_len: int | None = None) -> DataFrame:
    """Sets of every length by joins of the long form with itself, each level all that occurs: no bound but existence.

    The yardstick in relations, where ``explode_subsets`` is that in arrays: a level holds (basket, set) rows.
    """
    baskets = kept(baskets)
    m = baskets.filter("size(items) > 0").count() if thresholds.unit == "frac" else 1
    limits = thresholds.limits(m)
    rows = written(baskets.select(F.monotonically_increasing_id().alias("line"), F.array_distinct("items").alias("items")))
    cells = written(rows.select("line", F.explode("items").alias("item")).join(weights, "item"))
    level = cells.select("line", F.array("item").alias("set"), F.col("w").cast("long").alias("sw"))
    parts, k = [], 0
    while max_len is None or k < max_len:
        level = written(level)
        if level.isEmpty():
            break
        k += 1
        parts.append(level.groupBy("set", "sw").agg(F.count("*").alias("support")).withColumn("k", F.lit(k)))
        longer = level.join(cells, "line").filter(F.col("item") > F.element_at("set", -1))
        level = longer.select("line", F.concat("set", F.array("item")).alias("set"), (F.col("sw") + F.col("w")).cast("long").alias("sw"))
    if not parts:
        return baskets.sparkSession.createDataFrame([], RESULT)
    out = parts[0]
    for part in parts[1:]:
        out = out.union(part)
    heavy = out.filter(limits.heavy_column(F.col("support"), F.col("sw"), F.col("k")))
    return heavy.select(F.array_join("set", SEPARATOR).alias("itemset"), "k", "support", "sw")
