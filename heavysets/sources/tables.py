"""Sources and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import shown


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def toy_baskets(spark: SparkSession) -> DataFrame:
    """The worked example's eight baskets (fixed values)."""
    return spark.sql("SELECT tid, split(x, '') AS items FROM VALUES (1, 'abcdeg'), (2, 'acegh'), (3, 'acdeg'), (4, 'bfi'), (5, 'acegh'), (6, 'bcd'), (7, 'afgi'), (8, 'cdh') AS t(tid, x)")


def toy_weights(spark: SparkSession) -> DataFrame:
    """The worked example's weights in thousandths (fixed values)."""
    return spark.sql("SELECT item, cast(w AS bigint) AS w FROM VALUES ('a', 1300), ('b', 1200), ('c', 1100), ('d', 1300), ('e', 1200), ('f', 1500), ('g', 1200), ('h', 1100), ('i', 1300) AS t(item, w)")


def read_baskets_text(spark: SparkSession, path: str, sep: str = " ") -> DataFrame:
    """(tid, items) of a file with one basket a line."""
    items = F.filter(F.split("value", sep), lambda x: x != "")
    return spark.read.text(path).select(F.monotonically_increasing_id().alias("tid"), items.alias("items"))


def write_baskets_text(baskets: DataFrame, path: str, sep: str = " ") -> None:
    baskets.select(F.array_join("items", sep).alias("value")).write.text(path)


def read_weights(spark: SparkSession, path: str, fmt: str = "csv") -> DataFrame:
    """(item, w) of real weights; rows that do not parse go to _corrupt_record in csv and json."""
    if fmt == "parquet":
        df = spark.read.parquet(path)
    else:
        df = spark.read.schema("item string, weight decimal(18,3), _corrupt_record string").option("columnNameOfCorruptRecord", "_corrupt_record").format(fmt).load(path)
        df = df.filter("item is not null and weight is not null")
    return df.select("item", F.round(F.col("weight") * 1000).cast("long").alias("w"))


def write_heavy_sets(found: DataFrame, path: str) -> None:
    """Parquet in folders by length."""
    shown(found).write.mode("overwrite").partitionBy("k").parquet(path)


def noop_sink(df: DataFrame) -> None:
    """Runs the plan and keeps nothing, for timing."""
    df.write.format("noop").mode("overwrite").save()
