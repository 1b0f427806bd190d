"""Pass 2: baskets as sorted arrays of ranks, merged where they are equal."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Up to so many candidates each row looks its items up in a map; beyond, its items are joined. Both give the same rows.
MAPPED = 256


def baskets_from(df: DataFrame, tid: str, item: str) -> DataFrame:
    """(tid, items) from the long form; a basket is a set, null items do not belong to it."""
    return df.groupBy(F.col(tid).alias("tid")).agg(F.array_sort(F.collect_set(F.col(item).cast("string"))).alias("items"))


def baskets_from_columns(df: DataFrame, tid: Column, columns: dict) -> DataFrame:
    """(tid, items) of label=value items from columns or expressions; null values leave their item out."""
    parts = [F.when(c.isNotNull(), F.concat(F.lit(f"{label}="), c.cast("string"))) for label, c in columns.items()]
    return df.select(tid.alias("tid"), F.array_compact(F.array(*parts)).alias("items"))


def encode_baskets(baskets: DataFrame, ranks: DataFrame, mapped: bool) -> DataFrame:
    """(tid, ranks) of baskets that hold a candidate, ranks rising, each once.

    A basket is a row: rows of one tid stay apart, a null tid is a tid. ``mapped``: the candidates are few (MAPPED at
    most), so a one-row map of them is broadcast and nothing is shuffled. Else items meet the candidates in a join, which
    Spark broadcasts only if their table is below its threshold, and are gathered by a number made for the row; for
    that number to hold when a task is run again, ``baskets`` has to be a stored table.
    """
    if mapped:
        lookup = ranks.agg(F.map_from_entries(F.collect_list(F.struct("item", "rank"))).alias("m"))
        known = F.filter(F.array_distinct("items"), lambda x: x.isNotNull())
        found = F.filter(F.transform(known, lambda x: F.element_at("m", x)), lambda x: x.isNotNull())
        out = baskets.crossJoin(F.broadcast(lookup)).select("tid", F.array_sort(found).alias("ranks"))
        return out.filter(F.size("ranks") > 0)
    rows = baskets.withColumn("_row", F.monotonically_increasing_id())  # before the items are spread
    cells = rows.select("_row", "tid", F.explode("items").alias("item")).join(ranks.select("item", "rank"), "item")
    gathered = cells.groupBy("_row").agg(F.any_value("tid").alias("tid"), F.array_sort(F.collect_set("rank")).alias("ranks"))
    return gathered.drop("_row")


def compress_baskets(encoded: DataFrame) -> DataFrame:
    """(ranks, n): equal baskets merge before they travel."""
    return encoded.groupBy("ranks").agg(F.count("*").alias("n"))


def merge_equal(baskets: DataFrame) -> DataFrame:
    """(items, n): the distinct items of a basket in order, and how many baskets hold just these; empty ones are left out."""
    clean = F.array_sort(F.array_distinct(F.filter("items", lambda x: x.isNotNull())))
    return baskets.select(clean.alias("items")).filter("size(items) > 0").groupBy("items").agg(F.count("*").alias("n"))
