"""The sweeps' measures: one pass for all arms, and growth over masks that counts as trees do."""

import random

import pyarrow as pa
import pytest

SMOKE = "/root/testdata/sf0.001"
COUNTS = ("sets", "tree_nodes", "search_nodes", "peak_nodes")


@pytest.mark.parametrize("seed", range(12))
def test_masks_give_the_sets_and_counts_of_trees(seed):
    from heavysets.model import Limits
    from heavysets.operators import grow, masks

    rand = random.Random(seed)
    ranks = sorted(rand.sample(range(200), (1, 8, 12, 64)[seed % 4]))
    weights = dict(zip(ranks, sorted(rand.randint(500, 2000) for _ in ranks), strict=True))
    records = [(sorted(rand.sample(ranks, rand.randint(1, min(9, len(ranks))))), rand.randint(1, 4)) for _ in range((0, 1, 60, 300)[seed // 3])]
    m = sum(n for _, n in records)
    limits = Limits(max(1, m // 20), 900, m * 100, 1)
    starts = set(rand.sample(ranks, 1 + len(ranks) // 2))
    batch = (pa.array([r for r, _ in records], pa.list_(pa.int32())), pa.array([n for _, n in records], pa.int64()))
    # A batch cut out of a larger one has offsets that do not begin at 0.
    parts = [tuple(c.slice(0, len(c) // 2) for c in batch), tuple(c.slice(len(c) // 2) for c in batch)]
    for switches in (grow.CUTOFF, grow.CEILING, grow.Switches(stop_on_weight="single"), grow.Switches(prune_suffix=False, bound="support", keep_mean=False)):
        trees, bits = grow.Counters(), grow.Counters()
        found = list(grow.walk(records, weights, limits, starts, switches, trees))
        assert found == list(masks.walk(*masks.packed(parts, ranks), ranks, weights, limits, starts, switches, bits))
        assert trees == bits


@pytest.mark.parametrize("name", ["profiles", "attrs"])
def test_arms_are_prepared_together(spark, name):
    import __spark_entry__ as entry
    from heavysets import storage
    from heavysets.functions import weights as W
    from heavysets.plans import sharded, sweeps
    from pyspark.sql import functions as F

    made = len(storage._made)
    by = {(r["weights"], r["method"]): r for r in entry.queries()[f"nodes_by_range_{name}"](spark, SMOKE).collect()}
    assert len(by) == 10 and len(storage._made) - made < 15  # five tables for each arm and a growth one after the other before
    sweep = sweeps.SWEEPS[name]
    baskets = storage.written(sweep.baskets(spark, SMOKE))
    weights = W.weights_random(baskets.select(F.explode("items").alias("item")), *W.RANGES["1_2"])
    for method, prepared, switches, every in sweeps.both_bounds(baskets, weights, sweep.thresholds(*W.RANGES["1_2"])):
        alone = sharded.grown(prepared, 1, switches=switches, counters=True, every=every).first()
        assert by["1_2", method]["candidates"] == prepared.size
        assert [by["1_2", method][c] for c in COUNTS] == [alone[c] for c in COUNTS]
