"""What stands around mining: filters and joins on baskets, comparisons of results, rules, and the case study."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..model import SEPARATOR
from ..storage import written


def with_items(baskets: DataFrame, all_of: list[str] = (), any_of: list[str] = (), none_of: list[str] = ()) -> DataFrame:
    keep = F.lit(True)
    for x in all_of:
        keep = keep & F.array_contains("items", x)
    if any_of:
        keep = keep & F.arrays_overlap("items", F.array(*map(F.lit, any_of)))
    if none_of:
        keep = keep & ~F.arrays_overlap("items", F.array(*map(F.lit, none_of)))
    return baskets.filter(F.coalesce(keep, F.lit(False)))


def basket_length_between(baskets: DataFrame, lo: int, hi: int) -> DataFrame:
    return baskets.filter(F.size(F.array_distinct("items")).between(lo, hi))


def band(x: Column, edges: list[float], labels: list[str]) -> Column:
    """The label of the first edge above x, the last label beyond all edges."""
    out = F.when(x < edges[0], labels[0])
    for e, name in zip(edges[1:], labels[1:], strict=False):
        out = out.when(x < e, name)
    return out.otherwise(labels[len(edges)])


def sets_with(found: DataFrame, item: str) -> DataFrame:
    return found.filter(F.array_contains(F.split("itemset", r"\|"), item))


def long_form(baskets: DataFrame) -> DataFrame:
    return baskets.select("tid", F.explode(F.array_distinct("items")).alias("item")).filter("item is not null")


def pair_supports(baskets: DataFrame, ranks: DataFrame) -> DataFrame:
    """(heavier, lighter, support) of items that meet in a basket, by their ranks (item, rank)."""
    cells = long_form(baskets).join(ranks.select("item", "rank"), "item")
    a = cells.select("tid", F.col("item").alias("heavier"), F.col("rank").alias("r"))
    b = cells.select("tid", F.col("item").alias("lighter"), F.col("rank").alias("q"))
    return a.join(b, "tid").filter("r > q").groupBy("heavier", "lighter").agg(F.count("*").alias("support"))


def support_of(baskets: DataFrame, sets: DataFrame) -> DataFrame:
    """(itemset, support) of any sets; those that never occur get 0. A set is looked for where its rarest item is."""
    cells = long_form(baskets)
    support = cells.groupBy("item").agg(F.count("*").alias("s"))
    wanted = sets.select("itemset").distinct().withColumn("parts", F.split("itemset", r"\|"))
    spread = wanted.withColumn("item", F.explode("parts")).join(support, "item", "left")
    rarest = spread.groupBy("itemset", "parts").agg(F.min_by("item", F.struct(F.coalesce("s", F.lit(0)), "item")).alias("rare"))
    lines = baskets.select("tid", F.array_distinct("items").alias("items"))
    met = lines.withColumn("rare", F.explode("items")).join(rarest, "rare").filter(F.size(F.array_except("parts", "items")) == 0)
    counted = met.groupBy("itemset").agg(F.count("*").alias("support"))
    return wanted.select("itemset").join(counted, "itemset", "left").select("itemset", F.coalesce("support", F.lit(0)).cast("long").alias("support"))


def weighted_rules(found: DataFrame, baskets: DataFrame, total: int, min_conf: float) -> DataFrame:
    """Rules from heavy sets. An antecedent need not be heavy, so supports that are not in ``found`` are counted."""
    sets = found.filter("k > 1").select("itemset", "k", "support", F.split("itemset", r"\|").alias("parts"))
    masks = F.sequence(F.lit(1), (F.pow(F.lit(2), F.col("k")) - 2).cast("int"))
    ruled = sets.withColumn("mask", F.explode(masks))
    chosen = lambda on: F.array_join(F.filter("parts", lambda x, i: (F.expr("mask").bitwiseAND(F.call_function("shiftleft", F.lit(1), i)) != 0) == F.lit(on)), SEPARATOR)
    ruled = ruled.select("itemset", "support", chosen(True).alias("antecedent"), chosen(False).alias("consequent"))
    sides = ruled.select(F.col("antecedent").alias("itemset")).union(ruled.select(F.col("consequent").alias("itemset"))).distinct()
    known = sides.join(found.select("itemset", "support"), "itemset")
    missing = sides.join(found.select("itemset"), "itemset", "left_anti")
    supports = written(known.unionByName(support_of(baskets, missing)))
    a = supports.select(F.col("itemset").alias("antecedent"), F.col("support").alias("a"))
    c = supports.select(F.col("itemset").alias("consequent"), F.col("support").alias("c"))
    out = ruled.join(a, "antecedent").join(c, "consequent")
    confidence = F.col("support") / F.col("a")
    return out.filter(confidence >= min_conf).select("antecedent", "consequent", "support", confidence.alias("confidence"), (F.col("support") * total / (F.col("a") * F.col("c"))).alias("lift"))


def top_heavy_sets(found: DataFrame, n: int, by: str = "support") -> DataFrame:
    return found.orderBy(F.desc(by), "itemset").limit(n)


def compare_mines(a: DataFrame, b: DataFrame) -> DataFrame:
    """Side by side; a set that one of them lacks has null there."""
    left = a.select("itemset", F.col("support").alias("support_a"))
    return left.join(b.select("itemset", F.col("support").alias("support_b")), "itemset", "full_outer")


def asof(left: DataFrame, right: DataFrame, key: str, at: str, since: str, value: str, days: int = 30) -> DataFrame:
    """``left`` with the value of ``right`` that was the latest not after its time, by key.

    Time is cut into spans of ``days``, so a key of very many rows is many groups. Inside a span both sides are laid over each
    other and the last value is carried along; what a span starts with is carried over from the last value of each
    span before it, a table of one row for each key and span.
    """
    span = lambda c: F.floor(F.unix_micros(F.col(c).cast("timestamp")) / (days * 86_400_000_000)).alias("_span")
    versions = right.select(F.col(key), F.col(since).alias(at), F.col(value), F.lit(0).alias("_side"), span(since))
    rows = left.withColumn("_span", span(at)).withColumn("_side", F.lit(1))
    ends = versions.groupBy(key, "_span").agg(F.max_by(value, at).alias("_end"))
    spans = rows.select(key, "_span").distinct().unionByName(versions.select(key, "_span").distinct()).distinct()
    before = Window.partitionBy(key).orderBy("_span").rowsBetween(Window.unboundedPreceding, -1)
    carried = spans.join(ends, [key, "_span"], "left").withColumn("_before", F.last("_end", ignorenulls=True).over(before)).drop("_end")
    both = versions.unionByName(rows, allowMissingColumns=True).join(carried, [key, "_span"], "left")
    order = Window.partitionBy(key, "_span").orderBy(at, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    latest = F.coalesce(F.last(value, ignorenulls=True).over(order), F.col("_before"))
    return both.withColumn(value, latest).filter("_side = 1").select(*left.columns, value)


def connected(edges: DataFrame) -> DataFrame:
    """(node, component): every node takes the least label around it and then its label's label, until nothing changes."""
    both = written(edges.select("a", "b").union(edges.select(F.col("b"), F.col("a"))).distinct())
    labels = written(both.select(F.col("a").alias("node"), F.col("a").alias("component")).distinct())
    while True:
        near = both.join(labels.withColumnRenamed("node", "b"), "b").groupBy(F.col("a").alias("node")).agg(F.min("component").alias("m"))
        new = labels.join(near, "node").select("node", "component", F.least("component", "m").alias("low"))
        jump = new.select(F.col("node").alias("low"), F.col("low").alias("lower"))
        step = written(new.join(jump, "low", "left").select("node", F.col("component").alias("was"), F.least("low", F.coalesce("lower", "low")).alias("component")))
        labels = step.select("node", "component")
        if step.filter("was <> component").isEmpty():
            return labels


def validate(baskets: DataFrame, weights: DataFrame) -> DataFrame:
    """One row of counts: what would disturb mining."""
    cells = baskets.select("tid", F.explode_outer("items").alias("item"))
    a = cells.agg(
        F.count_if(F.col("item").isNull()).alias("null_items"),
        F.count_if(F.col("item").contains(SEPARATOR)).alias("items_with_separator"),
    )
    c = weights.agg(F.count_if(F.col("w") < 0).alias("negative_weights"), F.count_if(F.col("w").isNull()).alias("null_weights"))
    d = long_form(baskets).select("item").distinct().join(weights, "item", "left_anti").agg(F.count("*").alias("items_without_weight"))
    return a.crossJoin(c).crossJoin(d)


def wsup(support: Column, sw: Column, k: Column) -> Column:
    """Weighted support as a number."""
    return support * sw / (F.lit(1000.0) * k)
