"""Bytes traced of few trees: the peak is that of growth with all of them under tracing."""

import random
import sys

import pyarrow as pa
import pytest

SMOKE = "/root/testdata/sf0.001"


@pytest.mark.parametrize("n", [1, 5, 6, 170, 171, 10_922, 10_923, 43_690, 43_691])
def test_bytes_of_dicts(n):
    from heavysets.operators import footprint

    made = {}
    for i in range(n):
        made[i, 0] = i
    assert footprint.dict_bytes(n) == sys.getsizeof(made)


@pytest.mark.parametrize("seed", range(4))
def test_few_trees_have_the_peak_of_all(seed):
    from heavysets.model import Limits
    from heavysets.operators import footprint, grow, masks

    rand = random.Random(seed)
    ranks = list(range((12, 24, 40, 64)[seed]))
    weights = dict(zip(ranks, sorted((rand.randint(500, 2000) for _ in ranks)), strict=True))
    records = [(sorted(rand.sample(ranks, rand.randint(1, 10))), rand.randint(1, (1, 400)[seed % 2])) for _ in range(1500)]
    m = sum(n for _, n in records)
    limits, starts = Limits(max(1, m // 60), 900, m * 20, 1), set(ranks[1::2]) | set(ranks[-3:])
    batch = (pa.array([r for r, _ in records], pa.list_(pa.int32())), pa.array([n for _, n in records], pa.int64()))
    for switches in (grow.CUTOFF, grow.CEILING, grow.Switches(prune_suffix=False, bound="support", keep_mean=False)):
        sizes, count = footprint.Sizes(m), grow.Counters()
        for _ in masks.walk(*masks.packed([batch], ranks), ranks, weights, limits, starts, switches, count, sizes):
            pass
        assert not sizes.open and sizes.held == sizes.spare == 0
        few, every = (footprint.traced_peak(iter(records), weights, limits, starts, switches, only) for only in (sizes.peaks(), None))
        assert abs(few - every) <= every // 33  # free lists hold what earlier trees were of
        left = grow.Counters()
        list(grow.walk(records, weights, limits, starts, switches, left, only=sizes.peaks()))
        assert left.peak <= count.peak and left.tree <= count.tree


def test_traced_arms_grow_over_masks(spark):
    import __spark_entry__ as entry
    from heavysets.functions import weights as W
    from heavysets.operators import grow
    from heavysets.plans import sharded, sweeps
    from heavysets.storage import written
    from pyspark.sql import functions as F

    by = {(r["weights"], r["method"]): r for r in entry.queries()["memory_traced"](spark, SMOKE).collect()}
    assert len(by) == 10
    sweep = sweeps.SWEEPS["profiles"]
    baskets = written(sweep.baskets(spark, SMOKE))
    weights = W.weights_random(baskets.select(F.explode("items").alias("item")), *W.RANGES["05_1"])
    for method, prepared, switches, every in sweeps.both_bounds(baskets, weights, sweep.thresholds(*W.RANGES["05_1"])):
        whole = sharded.grown(prepared, 1, switches=switches, counters="traced", every=every).first()
        assert abs(by["05_1", method]["peak_bytes"] - whole["peak_bytes"]) <= whole["peak_bytes"] // 20
        for c in ("sets", "tree_nodes", "search_nodes", "peak_nodes"):
            assert by["05_1", method][c] == whole[c]


def test_trees_under_tracing_are_few(monkeypatch):
    """All trees were built under tracing before."""
    import tracemalloc

    from heavysets.model import Limits
    from heavysets.operators import grow, trie
    from heavysets.plans import sharded

    rand, made = random.Random(7), []
    begun = trie.TailTrie.__init__
    monkeypatch.setattr(trie.TailTrie, "__init__", lambda self, every=False: (made.append(tracemalloc.is_tracing()), begun(self, every))[1])
    records = [(sorted(rand.sample(range(20), 8)), 1) for _ in range(400)]
    names = [c.split()[0] for c in sharded.STREAM.split(", ")]
    items = [(0, i, f"i{i}", 1000 + i, True, None, None) for i in range(20)]
    rows = items + [(0, None, None, None, None, r, n) for r, n in records]
    kinds = [pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.bool_(), pa.list_(pa.int32()), pa.int64()]
    batch = pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], names=names)

    class Stream:
        """Runs the task here."""

        def repartitionById(self, *_):  # noqa: N802
            return self

        sortWithinPartitions = repartitionById  # noqa: N815

        def mapInArrow(self, run, schema):  # noqa: N802
            return [row for out in run(iter([batch])) for row in out.to_pylist()]

    monkeypatch.setattr(sharded.F, "col", lambda c: type("C", (), {"isNotNull": lambda self: None})())
    limits = Limits(20, 900, 1, 1)
    (row,) = sharded.grow_stream(Stream(), {0: (limits, grow.CUTOFF)}, "traced", packed=True)
    assert row["sets"] > 200 and row["peak_bytes"] > 100_000 and row["records"] == 400
    assert 2 <= len(made) < 20 and all(made) and not tracemalloc.is_tracing()
