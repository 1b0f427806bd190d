"""Weighting schemes: each gives (item, w) in thousandths."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Weight ranges of the sweeps, in thousandths.
RANGES = {"01_05": (100, 500), "05_1": (500, 1000), "1_2": (1000, 2000), "2_4": (2000, 4000), "4_6": (4000, 6000)}


def hashed(item: Column, lo: int, hi: int, seed: str = "") -> Column:
    """A weight that only the item's name, the range and the seed decide."""
    head = F.substring(F.md5(F.concat(item, F.lit(seed)).cast("binary")), 1, 6)
    return (F.lit(lo) + F.pmod(F.conv(head, 16, 10).cast("long"), F.lit(hi - lo + 1))).cast("long")


def weights_random(items: DataFrame, lo: int, hi: int, seed: str = "") -> DataFrame:
    return items.select("item").distinct().select("item", hashed(F.col("item"), lo, hi, seed).alias("w"))


def weights_from(df: DataFrame, item: str, weight: str) -> DataFrame:
    """User-given real weights; one row for each item, the largest where an item has several."""
    return df.groupBy(F.col(item).cast("string").alias("item")).agg(F.round(F.max(F.col(weight).cast("decimal(28,6)")) * 1000).cast("long").alias("w"))


def weights_price(part: DataFrame, *columns: str) -> DataFrame:
    """Mean price in thousands, in thousandths: whole money units, rounded half up. Items are label=value of the columns."""
    return None if not columns else _stacked(part, columns).groupBy("item").agg(F.floor(F.sum(F.round(F.col("price") * 100).cast("long")) / (F.count("*") * 100)).cast("long").alias("w"))


def _stacked(part: DataFrame, columns: tuple) -> DataFrame:
    return part.select(F.explode(F.array(*[F.col(c).cast("string") for c in columns])).alias("item"), F.col("p_retailprice").alias("price"))


def scaled(x: Column, least: Column, most: Column, lo: int, hi: int) -> Column:
    """Min-max into the range, floored to thousandths; the raw values are rounded to 9 digits first. One value alone gets lo."""
    share = F.when(most > least, (F.round(x, 9) - F.round(least, 9)) / (F.round(most, 9) - F.round(least, 9))).otherwise(F.lit(0.0))
    return (F.lit(lo) + F.floor(F.round(share * (hi - lo), 6))).cast("long")


def rescale(weights: DataFrame, lo: int, hi: int) -> DataFrame:
    ends = weights.agg(F.min("w").cast("double").alias("a"), F.max("w").cast("double").alias("b"))
    return weights.crossJoin(F.broadcast(ends)).select("item", scaled(F.col("w").cast("double"), F.col("a"), F.col("b"), lo, hi).alias("w"))


def weights_idf(supports: DataFrame, lo: int, hi: int) -> DataFrame:
    """From (item, s): the rarest item weighs hi, the commonest lo."""
    ends = supports.agg(F.max("s").alias("most"), F.min("s").alias("least"))
    x = F.ln(F.col("most") / F.col("s"))
    return supports.crossJoin(F.broadcast(ends)).select("item", scaled(x, F.lit(0.0), F.ln(F.col("most") / F.col("least")), lo, hi).alias("w"))


def weights_tfidf(counts: DataFrame, m: DataFrame, lo: int, hi: int) -> DataFrame:
    """From (item, tf, df) and a one-row m: mean frequency in the texts that hold the word times the log of m / df."""
    raw = counts.crossJoin(F.broadcast(m)).select("item", (F.col("tf") / F.col("df") * F.ln(F.col("m") / F.col("df"))).alias("x"))
    ends = raw.agg(F.min("x").alias("a"), F.max("x").alias("b"))
    return raw.crossJoin(F.broadcast(ends)).select("item", scaled(F.col("x"), F.col("a"), F.col("b"), lo, hi).alias("w"))


def weights_entropy(supports: DataFrame, m: DataFrame) -> DataFrame:
    """Binary entropy of the share of baskets that hold the item."""
    p = F.col("s") / F.col("m")
    h = F.when((p <= 0) | (p >= 1), F.lit(0.0)).otherwise(-p * F.log2(p) - (1 - p) * F.log2(1 - p))
    return supports.crossJoin(F.broadcast(m)).select("item", F.floor(F.round(h * 1000, 6)).cast("long").alias("w"))
