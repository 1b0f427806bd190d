"""What the measures show, on the smallest tables: orderings that the method claims, and measures that can fail."""

import pytest

SMOKE = "/root/testdata/sf0.001"


def _rows(spark, name):
    import __spark_entry__ as entry

    return entry.queries()[name](spark, SMOKE).collect()


@pytest.mark.parametrize("name", ["names", "profiles"])
def test_cutoff_tests_no_more_than_ceiling(spark, name):
    by = {(r["weights"], r["method"]): r for r in _rows(spark, f"nodes_by_range_{name}")}
    assert len(by) == 10
    for weights in {w for w, _ in by}:
        cut, ceil = by[weights, "cutoff"], by[weights, "ceiling"]
        assert cut["sets"] == ceil["sets"]
        for c in ("candidates", "search_nodes", "tree_nodes", "peak_nodes"):
            assert cut[c] <= ceil[c], (weights, c)
    assert any(2 * by[w, "cutoff"]["search_nodes"] < by[w, "ceiling"]["search_nodes"] for w, m in by if m == "cutoff")


def test_sets_grow_with_weights_and_fall_with_thresholds(spark):
    total = {}
    for r in _rows(spark, "sets_by_range_profiles"):
        total[r["weights"]] = total.get(r["weights"], 0) + r["sets"]
    assert total.get("01_05", 0) <= total["05_1"] <= total["1_2"] <= total["2_4"]
    steps = {}
    for r in _rows(spark, "sets_by_minws_profiles"):
        steps[r["min_ws"]] = steps.get(r["min_ws"], 0) + r["sets"]
    falling = [steps[x] for x in sorted(steps)]
    assert falling == sorted(falling, reverse=True) and falling[0] > falling[-1]


def test_each_pruning_saves_nodes(spark):
    by = {r["switches"]: r for r in _rows(spark, "nodes_ablation")}
    assert len({r["sets"] for r in by.values()}) == 1
    assert by["all"]["search_nodes"] < by["no_weight_stop"]["search_nodes"]
    assert by["all"]["tree_nodes"] < by["no_mean_rule"]["tree_nodes"] < by["no_mean_rule_no_base_elimination"]["tree_nodes"]
    assert by["no_mean_rule"]["search_nodes"] < by["no_mean_rule_no_base_elimination"]["search_nodes"] < by["none"]["search_nodes"]
    assert by["all"]["search_nodes"] < by["ceiling"]["search_nodes"]


def test_less_is_shipped(spark):
    by = {(r["method"], r["groups"]): r for r in _rows(spark, "shard_volume_by_groups")}
    for n in (1, 2, 4, 8, 16):
        assert by["cutoff", n]["cells"] <= by["ceiling", n]["cells"]
    for method in ("cutoff", "ceiling"):
        kb = [by[method, n]["kb"] for n in (1, 2, 4, 8, 16)]
        assert kb == sorted(kb)


def test_printed_rules_lose(spark):
    by = {r["variant"]: r for r in _rows(spark, "lossy_variants")}
    assert by["exact"]["lost"] == 0
    assert all(r["lost"] > 0 and r["sets"] + r["lost"] == by["exact"]["sets"] for name, r in by.items() if name != "exact")


def test_closure_holds_for_prefixes_alone(spark):
    by = {r["part"]: r for r in _rows(spark, "closure_violations")}
    assert by["prefix"]["looked_at"] > 100 and by["prefix"]["violations"] == 0
    assert by["without_heaviest"]["violations"] > 0


def test_traced_memory(spark):
    by = {(r["weights"], r["method"]): r["peak_bytes"] for r in _rows(spark, "memory_traced")}
    assert len(by) == 10 and all(x > 10_000 for x in by.values())
