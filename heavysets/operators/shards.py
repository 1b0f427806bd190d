"""Records for the owners of suffix items, and who owns what."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .candidates import numbered

#: Up to so many ranks each row looks owners up by place in one array (four bytes a rank); beyond, its places are joined.
ARRAYED = 1 << 20


def suffix_cells(encoded: DataFrame, suffixes: DataFrame) -> DataFrame:
    """(rank, cells): how many items the records that end in each suffix would hold."""
    at = encoded.select(F.posexplode("ranks").alias("p", "rank"))
    counted = at.groupBy("rank").agg(F.sum(F.col("p") + 1).alias("cells"))
    return suffixes.select("rank").join(counted, "rank", "left").select("rank", F.coalesce("cells", F.lit(0)).cast("long").alias("cells"))


def assign_owner(suffixes: DataFrame, groups: int, how: str = "modulo", encoded: DataFrame | None = None, rows: int | None = None) -> DataFrame:
    """(rank, grp) of suffix ranks.

    ``modulo``: the rank modulo the number of groups. ``balanced``: suffixes are dealt out by falling number of cells, to and
    fro, so large ones spread and each group's lot is about the same; nothing comes to the driver.
    """
    if how == "modulo":
        return suffixes.select("rank", F.pmod("rank", F.lit(groups)).cast("int").alias("grp"))
    order = numbered(suffix_cells(encoded, suffixes), [F.col("cells").desc(), F.col("rank")], "at", rows)
    turn, place = F.floor(F.col("at") / groups) % 2, F.col("at") % groups
    return order.select("rank", F.when(turn == 0, place).otherwise(groups - 1 - place).cast("int").alias("grp"))


def shard_records(encoded: DataFrame, owners: DataFrame, ranks: int, dedup: str = "longest", stop: str = "skip", merge: bool = True) -> DataFrame:
    """(grp, ranks, n): basket prefixes for the owners of the suffixes in them, from (ranks, n).

    dedup: ``longest`` sends an owner one record, the prefix up to its heaviest suffix in the basket, ``per_suffix`` one
    for each suffix. stop: ``skip`` passes over items that are no suffix, ``literal`` stops at the first of them from the
    heavy end, which loses baskets and is kept to show that it does. ``ranks`` is the number of ranks there are.
    """
    if ranks <= ARRAYED:
        spots = _spots_by_array(encoded, owners, ranks, dedup, stop)
    else:
        spots = _spots_by_join(encoded, owners, dedup, stop)
    out = spots.select("grp", F.slice("ranks", F.lit(1), F.col("p")).alias("ranks"), "n")
    return out.groupBy("grp", "ranks").agg(F.sum("n").alias("n")) if merge else out


def _spots_by_array(encoded: DataFrame, owners: DataFrame, ranks: int, dedup: str, stop: str) -> DataFrame:
    """(ranks, n, grp, p) row by row, from one array of owners by rank that every task has."""
    every = F.transform(F.sequence(F.lit(0), F.lit(max(0, ranks - 1))), lambda r: F.struct(r.cast("int").alias("rank"), F.lit(-1).alias("grp")))
    filled = encoded.sparkSession.range(1).select(F.explode(every).alias("x")).select("x.*")
    owned = filled.join(owners.select(F.col("rank").alias("_r"), F.col("grp").alias("_g")), F.col("rank") == F.col("_r"), "left")
    pairs = F.array_sort(F.collect_list(F.struct("rank", F.coalesce("_g", "grp").alias("grp"))))
    table = owned.agg(F.transform(pairs, lambda x: x["grp"]).alias("own"))
    rows = encoded.crossJoin(F.broadcast(table)).withColumn("o", F.transform("ranks", lambda r: F.get("own", r)))
    spots = F.filter(F.transform("o", lambda o, i: F.struct(o.alias("grp"), (i + 1).alias("p"))), lambda x: x["grp"] >= 0)
    if stop == "literal":
        broken = F.array_max(F.transform("o", lambda o, i: F.when(o < 0, i + 1).otherwise(F.lit(0))))
        rows = rows.withColumn("broken", broken)
        spots = F.filter(spots, lambda x: x["p"] > F.col("broken"))
    rows = rows.withColumn("spots", spots)
    if dedup == "longest":
        mine = lambda g: F.filter("spots", lambda x: x["grp"] == g)
        last = lambda g: F.array_max(F.transform(mine(g), lambda x: x["p"]))
        groups = F.array_distinct(F.transform("spots", lambda x: x["grp"]))
        rows = rows.withColumn("spots", F.transform(groups, lambda g: F.struct(g.alias("grp"), last(g).alias("p"))))
    return rows.select(F.explode("spots").alias("x"), "ranks", "n").select("ranks", "n", "x.grp", "x.p")


def _spots_by_join(encoded: DataFrame, owners: DataFrame, dedup: str, stop: str) -> DataFrame:
    """(ranks, n, grp, p) by joining each place with its owner; merged baskets are their own keys."""
    at = encoded.select("ranks", "n", F.posexplode("ranks").alias("i", "rank")).withColumn("p", F.col("i") + 1)
    met = at.join(owners, "rank", "left" if stop == "literal" else "inner")
    if stop == "literal":
        broken = met.groupBy("ranks").agg(F.max(F.when(F.col("grp").isNull(), F.col("p")).otherwise(0)).alias("broken"))
        met = met.join(broken, "ranks").filter("grp is not null and p > broken")
    if dedup == "longest":
        return met.groupBy("ranks", "n", "grp").agg(F.max("p").alias("p"))
    return met.select("ranks", "n", "grp", "p")
