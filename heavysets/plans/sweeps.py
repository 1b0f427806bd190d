"""Sweeps of the experiments: weight ranges, thresholds and numbers of owners, on the four data sets' stand-ins."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import weights as W
from ..model import Thresholds
from ..operators import candidates as pass1
from ..operators import encode, grow, shards
from ..storage import kept, written
from . import sharded
from . import workloads as L


@dataclass(frozen=True)
class Sweep:
    """Baskets and the thresholds that a sweep holds: shares of the baskets for support and weighted support.

    The weight threshold lies a fifth up the range, as weights do not stay the same from range to range.
    """

    baskets: Callable[[SparkSession, str], DataFrame]
    min_sup: float
    min_ws: float
    #: Five thresholds of the weighted support for weights from 1 to 2.
    steps: tuple[float, ...]

    def thresholds(self, lo: int, hi: int, min_ws: float | None = None) -> Thresholds:
        return Thresholds(self.min_sup, (lo + (hi - lo) // 5) / 1000, self.min_ws if min_ws is None else min_ws, "frac", 3)


def _all_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    return L.text_baskets(written(L.words(spark, sf_dir, None)))[0]


SWEEPS = {
    "names": Sweep(L.order_names, 0.003, 0.0042, (0.0042, 0.006, 0.009, 0.05, 0.08)),
    "attrs": Sweep(L.attribute_rows, 0.05, 0.08, (0.08, 0.12, 0.2, 0.3, 0.5)),
    "profiles": Sweep(L.customer_profiles, 0.05, 0.1, (0.1, 0.2, 0.3, 0.5, 0.8)),
    "words": Sweep(_all_words, 0.4, 0.1, (0.1, 0.6, 0.7, 0.8, 0.9)),
}


def both_bounds(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds) -> Iterator[tuple[str, sharded.Prepared, grow.Switches, bool]]:
    """(method, tables, switches, whether every candidate is a suffix) of the method and its baseline."""
    yield "cutoff", sharded.Prepared(baskets, weights, thresholds), grow.CUTOFF, False
    yield "ceiling", sharded.ceiling_prepared(baskets, weights, thresholds), grow.CEILING, True


def _all(parts: list[DataFrame]) -> DataFrame:
    out = parts[0]
    for part in parts[1:]:
        out = out.union(part)
    return out


def measured(spark: SparkSession, sf_dir: str, name: str, counters: bool | str = True) -> DataFrame:
    """Sets, candidates, nodes, peak memory and seconds of sequential growth, for five ranges and both bounds.

    Pass 1 counts once for all arms and equal baskets are merged once; an arm is an owner, so all grow at a time, each in one
    task. Few candidates grow over masks, which have the tree's counts; bytes are traced of trees, of those that may be the peak.
    """
    sweep = SWEEPS[name]
    baskets = kept(sweep.baskets(spark, sf_dir))
    supports, lines = written(pass1.counted(baskets)), written(encode.merge_equal(baskets))
    m, known = supports.agg(F.max(F.when(F.col("item").isNull(), F.col("s"))), F.count("item")).first()
    singles = supports.filter("item is not null")
    # Ranges of more work come first, as there may be fewer cores than arms.
    arms = [(label, method, *W.RANGES[label]) for label in reversed(W.RANGES) for method in ("ceiling", "cutoff")]
    tables, settings = [], {}
    for grp, (_, method, lo, hi) in enumerate(arms):
        limits, weights = sweep.thresholds(lo, hi).limits(m or 0), W.weights_random(singles, lo, hi)
        cutoff = method == "cutoff"
        found = pass1.candidates(pass1.weigh(singles, weights), limits, method, weights, cap_rule=cutoff)
        own = F.col("is_suffix") if cutoff else F.lit(True)
        tables.append(pass1.rank_items(found, rows=known).select(F.lit(grp).alias("grp"), "rank", "item", "w", own.alias("own")))
        settings[grp] = (limits, grow.CUTOFF if cutoff else grow.CEILING)
    items = written(_all(tables))
    sizes = {r["grp"]: r for r in items.groupBy("grp").agg(F.count("*").alias("size"), F.max(F.when(F.col("own"), F.col("rank"))).alias("top")).collect()}  # a row for each arm
    records, held = [], []
    for grp, row in sizes.items():
        table = items.filter(F.col("grp") == grp)
        encoded = encode.encode_baskets(lines.select(F.col("n").alias("tid"), "items"), table, row["size"] <= encode.MAPPED)
        owners = table.filter("own").select("rank", F.lit(0).alias("grp"))
        shipped = shards.shard_records(encoded.select("ranks", F.col("tid").alias("n")), owners, row["size"])
        records.append(shipped.select(F.lit(grp).alias("grp"), "ranks", "n"))
        held.append(table.filter(F.col("rank") <= F.lit(row["top"])))  # no record reaches beyond its arm's last suffix
    sums = ("sets", "tree_nodes", "search_nodes", "peak_nodes", "peak_bytes")
    rows = [(grp, label, method, sizes[grp]["size"] if grp in sizes else 0) for grp, (label, method, *_) in enumerate(arms)]
    out = spark.createDataFrame(rows, "grp int, weights string, method string, candidates int")  # a row for each arm
    if records:
        stream = _all(held).unionByName(written(_all(records)), allowMissingColumns=True)
        stream = stream.select(*[c.split()[0] for c in sharded.STREAM.split(", ")])
        found = written(sharded.grow_stream(stream, settings, counters, packed=True))
    else:
        found = spark.createDataFrame([], sharded.COUNTERS)
    out = out.join(F.broadcast(found), "grp", "left")
    return written(out.select("weights", "method", "candidates", *[F.coalesce(c, F.lit(0).cast("long")).alias(c) for c in sums], "seconds").coalesce(1))


def sets_by_range(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Heavy sets by length for five ranges."""
    sweep, parts = SWEEPS[name], []
    baskets = kept(sweep.baskets(spark, sf_dir))
    for label, (lo, hi) in W.RANGES.items():
        weights = W.weights_random(baskets.select(F.explode("items").alias("item")), lo, hi)
        found = sharded.cutoff_growth_sharded(baskets, weights, sweep.thresholds(lo, hi))
        parts.append(found.groupBy("k").agg(F.count("*").alias("sets")).select(F.lit(label).alias("weights"), "k", "sets"))
    return _all(parts)


def sets_by_threshold(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Heavy sets by length for five thresholds of the weighted support, weights from 1 to 2."""
    sweep, parts = SWEEPS[name], []
    baskets = kept(sweep.baskets(spark, sf_dir))
    weights = W.weights_random(baskets.select(F.explode("items").alias("item")), *W.RANGES["1_2"])
    for x in sweep.steps:
        found = sharded.cutoff_growth_sharded(baskets, weights, sweep.thresholds(*W.RANGES["1_2"], x))
        parts.append(found.groupBy("k").agg(F.count("*").alias("sets")).select(F.lit(x).alias("min_ws"), "k", "sets"))
    return _all(parts)


def volume_by_groups(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, groups: tuple[int, ...] = (1, 2, 4, 8, 16)) -> DataFrame:
    """What pass 2 ships, by method and number of owners: records, cells (items in them), kilobytes at four bytes a cell, and the fullest owner's cells."""
    parts = []
    for method, prepared, _, every in both_bounds(kept(baskets), weights, thresholds):
        for n in groups:
            v = sharded.shard_volume(prepared, n, "modulo", every)
            sums = v.agg(F.sum("records").alias("records"), F.sum("cells").alias("cells"), F.max("cells").alias("most_cells"))
            kb = (F.col("cells") * 4 / 1000).alias("kb")
            parts.append(sums.select(F.lit(method).alias("method"), F.lit(n).alias("groups"), "records", "cells", kb, "most_cells"))
    return _all(parts)
