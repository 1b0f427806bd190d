"""Growth in grouped tasks: one task for each owner of suffix items, or one task for all."""

from __future__ import annotations

import time
import tracemalloc
from collections.abc import Iterable, Iterator
from dataclasses import replace
from itertools import chain

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import RESULT, SEPARATOR, Limits, Thresholds
from ..operators import candidates as pass1
from ..operators import encode, footprint, grow, masks, shards
from ..storage import kept, written

COUNTERS = "grp int, tree_nodes long, search_nodes long, peak_nodes long, peak_bytes long, records long, cells long, sets long, seconds double"
STREAM = "grp int, rank int, item string, w long, own boolean, ranks array<int>, n long"
#: Rows that a growth task hands on at once.
BATCH = 4096


class Prepared:
    """Both passes' tables of one workload, each written once: baskets, supports, candidates, merged baskets.

    The baskets are stored first where they are not, so the joins that make them run once. Pass 1 is one scan: it counts
    items and, under the null item, baskets. What comes to the driver is three numbers.
    """

    def __init__(self, baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, bound: str = "cutoff", support_rule: str = "support", cap_rule: bool = True, tie: str = "support", missing: str = "error"):
        self.spark = baskets.sparkSession
        self.baskets, self.weights, self.thresholds = kept(baskets), weights, thresholds
        self.supports = written(pass1.counted(self.baskets))
        m, known = self.supports.agg(F.max(F.when(F.col("item").isNull(), F.col("s"))), F.count("item")).first()
        self.limits: Limits = thresholds.limits(m or 0)
        table = pass1.weigh(self.supports.filter("item is not null"), weights, missing)
        found = pass1.candidates(table, self.limits, bound, weights, support_rule, cap_rule)
        self.items = written(pass1.rank_items(found, tie, known))
        self.size, self.suffixes = self.items.agg(F.count("*"), F.count_if("is_suffix")).first()
        self._merged: DataFrame | None = None

    @property
    def few(self) -> bool:
        return self.size <= encode.MAPPED

    @property
    def merged(self) -> DataFrame:
        """(ranks, n)"""
        if self._merged is None:
            self._merged = written(encode.compress_baskets(encode.encode_baskets(self.baskets, self.items, self.few)))
        return self._merged

    def groups(self, asked: int | None, every: bool = False) -> int:
        """Owners: as many as asked for, or as partitions of a shuffle, but no more than suffixes."""
        most = self.size if every else self.suffixes
        return max(1, min(asked or int(self.spark.conf.get("spark.sql.shuffle.partitions")), most))

    def owners(self, groups: int, how: str = "modulo", every: bool = False) -> DataFrame:
        """(rank, grp)"""
        own = self.items if every else self.items.filter("is_suffix")
        merged = self.merged if how == "balanced" else None
        return written(shards.assign_owner(own, groups, how, merged, self.size))


def task_rows(prepared: Prepared, records: DataFrame, owners: DataFrame) -> DataFrame:
    """What each owner (grp) is sent: the items that its records hold, marked where it owns them, and the records."""
    records = kept(records)
    held = records.select("grp", F.explode("ranks").alias("rank")).distinct()
    own = owners.select("rank", "grp", F.lit(True).alias("own"))
    known = held.join(prepared.items.select("rank", "item", "w"), "rank").join(own, ["rank", "grp"], "left")
    stream = known.unionByName(records.withColumn("own", F.lit(None).cast("boolean")), allowMissingColumns=True)
    return stream.select(*[c.split()[0] for c in STREAM.split(", ")])


def grow_groups(prepared: Prepared, records: DataFrame, owners: DataFrame, groups: int, switches: grow.Switches, counters: bool | str = False, fold: bool = True) -> DataFrame:
    """Heavy sets (or counters) of records (grp, ranks, n), each owner growing its own suffixes only.

    An owner is a partition. It is sent the items that its records hold, by a join, and then its records, so no task
    and no closure holds the catalogue. counters="traced" measures the bytes allocated, which slows the task.
    """
    settings = dict.fromkeys(range(groups), (prepared.limits, switches))
    return grow_stream(task_rows(prepared, records, owners), settings, counters, fold)


def grow_stream(stream: DataFrame, settings: dict[int, tuple[Limits, grow.Switches]], counters: bool | str = False, fold: bool = True, packed: bool = False) -> DataFrame:
    """``grow_groups`` of what each owner is sent, as ``task_rows`` gives it; settings: limits and switches by owner, from 0.

    ``packed``: tasks of few enough items grow over masks, with the same sets and counts; bytes are then traced by growing, after that,
    the trees of which one may be the peak.
    """
    names = [c.split()[0] for c in (COUNTERS if counters else RESULT).split(", ")]
    dealt = stream.repartitionById(len(settings), F.col("grp")).sortWithinPartitions(F.col("ranks").isNotNull())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        if counters == "traced":
            tracemalloc.start()
        began, count = time.perf_counter(), grow.Counters()
        items, weights, starts, grp, shipped = {}, {}, set(), None, [0, 0]
        head = []
        for batch in batches:  # what the items are, then the records
            known = batch.column("ranks").null_count
            for grp, rank, item, w, mine in zip(*(c.to_pylist() for c in batch.slice(0, known).columns[:5]), strict=True):  # noqa: B007
                items[rank], weights[rank] = item, w
                if mine:
                    starts.add(rank)
            if known < batch.num_rows:
                head.append(batch.slice(known))
                break
        few = packed and fold and len(items) <= masks.WIDTH
        if grp is None or few:
            tracemalloc.stop()
        if grp is None:
            return
        limits, switches = settings[grp]

        def shipments() -> Iterator[tuple[pa.Array, pa.Array]]:
            for batch in chain(head, batches):
                paths = batch.column("ranks")
                shipped[0] += len(paths)
                shipped[1] += len(paths.flatten())
                yield paths, batch.column("n")

        def spread(columns: Iterable[tuple[pa.Array, pa.Array]]) -> Iterator[tuple[list[int], int]]:
            return (row for pair in columns for row in zip(*(c.to_pylist() for c in pair), strict=True))

        sizes, columns = None, shipments()
        if few:
            if counters == "traced":
                columns = list(columns)  # read once more, when the trees are built
            paths, n = masks.packed(columns, ranks := sorted(items))
            sizes = footprint.Sizes(int(n.sum())) if counters == "traced" else None
            found = masks.walk(paths, n, ranks, weights, limits, starts, switches, count, sizes)
        else:
            found = grow.walk(spread(columns), weights, limits, starts, switches, count, fold)
        out: list[tuple] = []
        sets = 0
        for path, s, sw in found:
            sets += 1
            if not counters:
                out.append((SEPARATOR.join(sorted(items[i] for i in path)), len(path), s, sw))
                if len(out) == BATCH:
                    yield _batch(out, names, RESULT)
                    out = []
        if counters:
            traced = tracemalloc.get_traced_memory()[1] if counters == "traced" else count.peak * grow.NODE_BYTES
            tracemalloc.stop()
            if sizes:
                traced = footprint.traced_peak(spread(columns), weights, limits, starts, switches, sizes.peaks())
            out = [(grp, count.tree, count.search, count.peak, traced, *shipped, sets, time.perf_counter() - began)]
        yield _batch(out, names, COUNTERS if counters else RESULT)

    return dealt.mapInArrow(run, COUNTERS if counters else RESULT)


_TYPES = {"int": pa.int32(), "long": pa.int64(), "bigint": pa.int64(), "double": pa.float64(), "string": pa.string()}


def _batch(rows: list[tuple], names: list[str], schema: str) -> pa.RecordBatch:
    kinds = [_TYPES[c.split()[1]] for c in schema.split(", ")]
    columns = zip(*rows, strict=True) if rows else [[]] * len(names)
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names=names)


def records_for(prepared: Prepared, groups: int, how: str = "modulo", dedup: str = "longest", stop: str = "skip", every: bool = False, merge: bool = True) -> tuple[DataFrame, DataFrame]:
    """Records (grp, ranks, n) and owners (rank, grp)."""
    owners = prepared.owners(groups, how, every)
    return shards.shard_records(prepared.merged, owners, prepared.size, dedup, stop, merge), owners


def grown(prepared: Prepared, groups: int | None = None, how: str = "modulo", switches: grow.Switches = grow.CUTOFF, counters: bool | str = False, dedup: str = "longest", stop: str = "skip", every: bool = False) -> DataFrame:
    """The second pass and the growth on prepared tables. ``every``: all candidates are suffixes, as in the baseline."""
    groups = prepared.groups(groups, every)
    records, owners = records_for(prepared, groups, how, dedup, stop, every)
    return grow_groups(prepared, records, owners, groups, switches, counters, fold=dedup == "longest")


def ceiling_prepared(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, support_rule: str = "support") -> Prepared:
    return Prepared(baskets, weights, thresholds, bound="ceiling", support_rule=support_rule, cap_rule=False)


def cutoff_growth_sharded(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, groups: int | None = None, how: str = "modulo", stop: str = "skip", switches: grow.Switches = grow.CUTOFF, counters: bool | str = False, dedup: str = "longest", **pass1_options) -> DataFrame:
    """The parallel method: two passes, then each owner grows its suffixes without any exchange. Nothing is gathered."""
    return grown(Prepared(baskets, weights, thresholds, **pass1_options), groups, how, switches, counters, dedup, stop)


def cutoff_growth(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, switches: grow.Switches = grow.CUTOFF, counters: bool | str = False, **pass1_options) -> DataFrame:
    """The sequential method: all suffixes in one task."""
    return grown(Prepared(baskets, weights, thresholds, **pass1_options), 1, switches=switches, counters=counters)


def ceiling_growth_sharded(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, groups: int | None = None, suffix_bound: str = "mean", counters: bool | str = False, support_rule: str = "support", how: str = "modulo") -> DataFrame:
    """The parallel baseline: candidates by the catalogue's largest weight, records and bases for every item, tests at output."""
    prepared = ceiling_prepared(baskets, weights, thresholds, support_rule)
    return grown(prepared, groups, how, replace(grow.CEILING, bound=suffix_bound), counters, every=True)


def ceiling_growth(baskets: DataFrame, weights: DataFrame, thresholds: Thresholds, suffix_bound: str = "mean", counters: bool | str = False, support_rule: str = "support") -> DataFrame:
    """The sequential baseline."""
    return ceiling_growth_sharded(baskets, weights, thresholds, 1, suffix_bound, counters, support_rule)


def shard_volume(prepared: Prepared, groups: int, how: str = "modulo", every: bool = False, dedup: str = "longest") -> DataFrame:
    """(grp, records, cells): what pass 2 ships to each owner, before equal records merge."""
    records, _ = records_for(prepared, groups, how, dedup, every=every, merge=False)
    cells = F.sum(F.col("n") * F.size("ranks")).cast("long").alias("cells")
    return records.groupBy("grp").agg(F.sum("n").cast("long").alias("records"), cells)
