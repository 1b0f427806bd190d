"""Worked example, counter-examples, brute force on random instances, invariants and plans."""

import itertools
import random

import pytest
from pyspark.sql import functions as F

from heavysets.model import Limits, Thresholds
from heavysets.operators import candidates as pass1
from heavysets.operators.grow import CEILING, CUTOFF, Counters, Switches, walk
from heavysets.operators.trie import TailTrie
from heavysets.plans import baselines, relational, sharded
from heavysets.sources.tables import toy_baskets, toy_weights

TOY = Thresholds(4, 1.2, 4)
THIRTEEN = {
    "a": (5, 1300), "d": (4, 1300), "e": (4, 1200), "g": (5, 1200), "a|c": (4, 2400), "a|e": (4, 2500), "a|g": (5, 2500), "c|d": (4, 2400),
    "e|g": (4, 2400), "a|c|e": (4, 3600), "a|c|g": (4, 3600), "a|e|g": (4, 3700), "a|c|e|g": (4, 4800),
}


def exhaustive(baskets, weights, limits):
    counts = {}
    for b in baskets:
        items = sorted(set(b) & set(weights))
        for k in range(1, len(items) + 1):
            for x in itertools.combinations(items, k):
                counts[x] = counts.get(x, 0) + 1
    return {"|".join(x): (s, sum(weights[i] for i in x)) for x, s in counts.items() if limits.heavy(s, sum(weights[i] for i in x), len(x))}


def local(baskets, weights, limits, switches=CUTOFF, bound="cutoff", rule="support", cap=True, groups=1, stop="skip", tie="support", counters=None):
    """Pass 1, sharding and growth without Spark."""
    s = {}
    for b in baskets:
        for i in set(b):
            s[i] = s.get(i, 0) + 1
    heavy = {i for i in s if limits.heavy(s[i], weights[i], 1)}
    if bound == "cutoff" and not heavy:
        return {}
    top = max(weights[i] for i in heavy) if bound == "cutoff" else max(weights.values())
    low = lambda i: s[i] < limits.min_sup if rule == "support" else s[i] < limits.min_sup and weights[i] < limits.min_wt
    kept = [i for i in s if limits.reach(s[i], top, 1) and not low(i) and not (cap and bound == "cutoff" and weights[i] > top)]
    kept.sort(key=lambda i: (weights[i], -s[i] if tie == "support" else 0, i))
    rank = {i: r for r, i in enumerate(kept)}
    starts = [rank[i] for i in kept if i in heavy or bound == "ceiling"]
    owner = {r: r % groups for r in starts}
    out = {}
    for g in range(groups):
        rows = []
        for b in baskets:
            path = sorted(rank[i] for i in set(b) if i in rank)
            ends = []
            for p in range(len(path) - 1, -1, -1):
                if path[p] in owner:
                    if owner[path[p]] == g:
                        ends.append(p)
                elif stop == "literal":
                    break
            if ends:
                rows.append((tuple(path[: ends[0] + 1]), 1))
        for ranks, n, sw in walk(rows, [weights[i] for i in kept], limits, {r for r in starts if owner[r] == g}, switches, counters):
            key = "|".join(sorted(kept[r] for r in ranks))
            assert key not in out
            out[key] = (n, sw)
    return out


def _instance(seed):
    rng = random.Random(seed)
    weights = {c: rng.randint(1, 30) for c in "abcdefg"}
    baskets = [[c for c in weights if rng.random() < 0.5] for _ in range(12)]
    return baskets, weights, Limits(rng.randint(1, 5), rng.randint(1, 20), rng.randint(5, 80), 1)


@pytest.mark.parametrize("block", range(4))
def test_random_instances(block):
    for seed in range(block * 110, block * 110 + 110):
        baskets, weights, limits = _instance(seed)
        truth = exhaustive(baskets, weights, limits)
        for tie in ("support", "item"):
            assert local(baskets, weights, limits, tie=tie) == truth
        assert local(baskets, weights, limits, groups=3) == truth
        assert local(baskets, weights, limits, rule="both", cap=False, groups=2) == truth
        for switches in (Switches(prune_suffix=False), Switches(prune_suffix=False, bound="support"), Switches(stop_on_weight=False), Switches(keep_mean=False), Switches(every=False, prune_suffix=False, stop_on_weight=False, keep_mean=False)):
            assert local(baskets, weights, limits, switches) == truth
        assert local(baskets, weights, limits, CEILING, "ceiling", cap=False) == truth
        assert local(baskets, weights, limits, CEILING, "ceiling", cap=False, groups=2) == truth
        for x in truth:  # closure under prefixes of falling weight
            items = sorted(x.split("|"), key=lambda i: -weights[i])
            assert all("|".join(sorted(items[:k])) in truth for k in range(1, len(items)))


def test_metamorphic():
    for seed in range(60):
        baskets, weights, limits = _instance(seed)
        truth = local(baskets, weights, limits)
        twice = local(baskets * 2, weights, Limits(2 * limits.min_sup, limits.min_wt, 2 * limits.num, 1))
        assert {k: (2 * s, w) for k, (s, w) in truth.items()} == twice
        scaled = local(baskets, {i: 10 * w for i, w in weights.items()}, Limits(limits.min_sup, 10 * limits.min_wt, 10 * limits.num, 1))
        assert {k: (s, 10 * w) for k, (s, w) in truth.items()} == scaled
        assert set(local(baskets, weights, Limits(limits.min_sup + 1, limits.min_wt, limits.num, 1))) <= set(truth)
        assert local([*baskets, []], weights, limits) == truth
        assert local(baskets[::-1], weights, limits) == truth


def test_toy_nodes():
    c = Counters()
    baskets = ["abcdeg", "acegh", "acdeg", "bfi", "acegh", "bcd", "afgi", "cdh"]
    weights = {"a": 1300, "b": 1200, "c": 1100, "d": 1300, "e": 1200, "f": 1500, "g": 1200, "h": 1100, "i": 1300}
    assert local(baskets, weights, TOY.limits(), counters=c) == THIRTEEN
    for order, nodes in (("cgead", 8), ("cbgead", 15)):
        trie = TailTrie()
        for b in baskets:
            trie.insert([order.index(i) for i in sorted((i for i in b if i in order), key=order.index)], 1)
        if order == "cgead":
            assert len(trie) == nodes
            d = trie.project(4)
            assert d == {(0, 1, 2, 3): 2, (0,): 2}
            trie.fold(4)
            assert trie.project(3) == {(0, 1, 2): 4, (1,): 1}


def test_printed_rules_lose_sets():
    toy = (["abcdeg", "acegh", "acdeg", "bfi", "acegh", "bcd", "afgi", "cdh"], {"a": 1300, "b": 1200, "c": 1100, "d": 1300, "e": 1200, "f": 1500, "g": 1200, "h": 1100, "i": 1300}, TOY.limits())
    assert set(THIRTEEN) - set(local(*toy, Switches(stop_on_weight="single"))) == {"a|c", "a|c|e", "a|c|e|g", "a|c|g", "c|d"}
    k2 = (["uxyz"] * 5, {"x": 10, "y": 1, "z": 1, "u": 1}, Limits(1, 1, 15, 1))
    assert "u|x|y|z" in local(*k2, CEILING, "ceiling", cap=False)
    assert "u|x|y|z" not in local(*k2, Switches(False, False, "lowest", False, True), "ceiling", cap=False)
    k3 = (["pq", "q", "q", "q"], {"p": 10, "q": 5}, Limits(4, 1, 5, 1))
    assert local(*k3, rule="both", cap=False) == {"q": (4, 5)}
    assert local(*k3, rule="both", cap=False, stop="literal") == {}
    k4 = (["xyz"] * 3, {"x": 10, "y": 10, "z": 1}, Limits(1, 6, 1, 1))
    assert set(local(*k4)) == {"x", "y", "x|y", "x|y|z"}
    assert 4 * 1100 < 4 * 2400 / 2  # the bound by the lighter item is no bound


def test_thresholds():
    t = Thresholds(0.003, 1.2, 0.0042, "frac").limits(14743)
    assert (t.min_sup, t.min_wt) == (45, 1200)
    assert t.reach(1, t.num // t.den + 1, 1) and not t.reach(1, t.num // t.den, 1)
    tied = Thresholds.tied(4, 1.2)
    assert (tied.min_sup, tied.min_ws) == (4, 4)
    assert TOY.limits().heavy(4, 2400, 2) and not TOY.limits().heavy(4, 2399, 2)


def _sets(df):
    return {r["itemset"]: (r["support"], r["sw"]) for r in df.collect()}


ENGINES = {
    "single": lambda b, w, t: sharded.cutoff_growth(b, w, t),
    "sharded": lambda b, w, t: sharded.cutoff_growth_sharded(b, w, t, 3),
    "modulo": lambda b, w, t: sharded.cutoff_growth_sharded(b, w, t, 2, "modulo"),
    "per_suffix": lambda b, w, t: sharded.cutoff_growth_sharded(b, w, t, 2, dedup="per_suffix"),
    "relational": lambda b, w, t: relational.cutoff_growth_relational(b, w, t),
    "hybrid": lambda b, w, t: relational.hybrid(b, w, t, 2, 5),
    "ceiling": lambda b, w, t: sharded.ceiling_growth_sharded(b, w, t, 2),
    "levelwise": lambda b, w, t: baselines.levelwise_ceiling(b, w, t),
    "filtered": lambda b, w, t: baselines.filter_after_frequent(b, w, t),
    "exploded": lambda b, w, t: baselines.explode_subsets(b, w, t, 6),
    "exhaustive": lambda b, w, t: baselines.exhaustive(b, w, t),
    "balanced": lambda b, w, t: sharded.cutoff_growth_sharded(b, w, t, 3, "balanced"),
}


@pytest.mark.parametrize("name", ENGINES)
def test_engines_on_the_worked_example(spark, name):
    assert _sets(ENGINES[name](toy_baskets(spark), toy_weights(spark), TOY)) == THIRTEEN


def test_engines_on_edges(spark):
    rows = [(1, ["a", "a", None, "b"]), (2, None), (3, []), (4, ["a", "ü"]), (5, ["b", "c"])]
    b = spark.createDataFrame(rows, "tid long, items array<string>")
    w = spark.createDataFrame([("a", 0), ("b", 2000), ("ü", 2000)], "item string, w long")
    for engine in (sharded.cutoff_growth_sharded, relational.cutoff_growth_relational):
        assert _sets(engine(b, w, Thresholds(1, 0, 0), missing="drop")) == {"a": (2, 0), "b": (2, 2000), "ü": (1, 2000), "a|b": (1, 2000), "a|ü": (1, 2000)}
        assert _sets(engine(b, w, Thresholds(1, 9, 0), missing="drop")) == {}
        assert _sets(engine(b.limit(0), w, TOY, missing="drop")) == {}
    with pytest.raises(Exception, match="item without weight"):
        pass1.weighted_support(b, w).collect()
    assert {r["item"]: r["w"] for r in pass1.weighted_support(b, w, "zero").collect()}["c"] == 0


def test_wide_catalogue_uses_the_long_form(spark):
    b = spark.range(400).selectExpr("id AS tid", "array(concat('i', id), concat('i', (id + 1) % 400), 'z') AS items")
    w = spark.range(400).selectExpr("concat('i', id) AS item", "cast(1000 + id % 7 AS bigint) AS w").union(spark.sql("SELECT 'z', 1500L"))
    t = Thresholds(2, 1, 0)
    p = sharded.Prepared(b, w, t)
    assert not p.few
    assert _sets(sharded.cutoff_growth_sharded(b, w, t, 5)) == _sets(baselines.explode_subsets(b, w, t, 3)) == _sets(relational.mine(p))


def _catalogue(spark, n):
    """Rows that share a tid, null tids, repeated and null items, over a catalogue of n items."""
    b = spark.range(n).selectExpr(
        "CASE WHEN id % 5 = 0 THEN NULL WHEN id % 5 = 1 THEN 7 ELSE id END AS tid",
        f"array(concat('i', id), concat('i', (id + 1) % {n}), concat('i', id), NULL, concat('i', (id + 2) % {n})) AS items",
    )
    w = spark.range(n).selectExpr("concat('i', id) AS item", "cast(1000 + id % 7 AS bigint) AS w")
    return b, w


def test_both_encodings_give_the_same(spark):
    from heavysets.operators import encode
    from heavysets.storage import written

    for n in (255, 256, 257):
        b, w = _catalogue(spark, n)
        t = Thresholds(2, 1, 0)
        p = sharded.Prepared(b, w, t)
        assert p.size == n and p.few == (n <= 256)
        rows = [sorted((str(r["tid"]), r["ranks"]) for r in encode.encode_baskets(p.baskets, p.items, mapped).collect()) for mapped in (True, False)]
        assert rows[0] == rows[1] and len(rows[0]) == n and all(len(r) == len(set(r)) == 3 for _, r in rows[0])
        assert _sets(sharded.grown(p, 4)) == _sets(relational.mine(p)) == _sets(baselines.explode_subsets(b, w, t))
    same = written(spark.createDataFrame([(1, ["a", "b"]), (1, ["b", "c"])], "tid long, items array<string>"))
    ranks = spark.createDataFrame([("a", 0), ("b", 1), ("c", 2)], "item string, rank int")
    for mapped in (True, False):
        assert sorted(r["ranks"] for r in encode.encode_baskets(same, ranks, mapped).collect()) == [[0, 1], [1, 2]]


def test_owners_by_array_and_by_join(spark):
    from heavysets.operators import shards

    b, w = _catalogue(spark, 60)
    p = sharded.Prepared(b, w, Thresholds(2, 1.003, 0))
    assert 0 < p.suffixes < p.size
    for how in ("modulo", "balanced"):
        owners = p.owners(7, how)
        assert owners.count() == p.suffixes and {r["grp"] for r in owners.collect()} == set(range(7))
        for dedup in ("longest", "per_suffix"):
            for stop in ("skip", "literal"):
                got = []
                for f in (shards._spots_by_array(p.merged, owners, p.size, dedup, stop), shards._spots_by_join(p.merged, owners, dedup, stop)):
                    got.append(sorted((r["ranks"], r["grp"], r["p"], r["n"]) for r in f.collect()))
                assert got[0] == got[1] and got[0]


def test_plans(spark, tmp_path):
    from heavysets.operators import encode, shards

    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    toy_baskets(spark).write.parquet(str(tmp_path / "b"))
    b = spark.read.parquet(str(tmp_path / "b"))
    text = plan(pass1.item_support(b))
    assert text.count("Exchange") == 1 and "ReadSchema: struct<items" in text and "Python" not in text
    assert plan(pass1.counted(b)).count("Exchange") == 1
    p = sharded.Prepared(b, toy_weights(spark), TOY)
    text = plan(encode.encode_baskets(b, p.items, True))
    assert "CartesianProduct" not in text and "Exchange hash" not in text and "Python" not in text
    wide, w = _catalogue(spark, 3000)
    p = sharded.Prepared(wide, w, Thresholds(1, 1, 0))
    before = spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "1000")
    try:  # beyond the threshold nothing that grows with the catalogue is broadcast, and no plan holds it
        for df in (encode.encode_baskets(p.baskets, p.items, False), shards._spots_by_join(p.merged, p.owners(8), "longest", "skip"), relational.named(p.merged.select(F.col("ranks").alias("suffix"), F.lit(1).alias("k"), F.col("n").alias("support")), p.items)):
            assert "BroadcastHashJoin" not in plan(df) and len(plan(df)) < 20_000
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", before)


def test_a_hundred_thousand_candidates(spark):
    """Ranks by range, no literal for a rank, nothing of the catalogue on the driver."""
    n = 120_000
    b = spark.range(n).selectExpr("id AS tid", f"array(concat('i', id), concat('i', (id + 1) % {n}), 'top') AS items")
    w = spark.range(n).selectExpr("concat('i', id) AS item", "cast(1000 + id % 7 AS bigint) AS w").union(spark.sql("SELECT 'top', 1500L"))
    p = sharded.Prepared(b, w, Thresholds(2, 1, 0))
    assert p.size == n + 1
    ranks = p.items.selectExpr("count(distinct rank)", "min(rank)", "max(rank)", "count_if(item = 'top' and rank = 120000)").first()
    assert tuple(ranks) == (n + 1, 0, n, 1)
    found = sharded.grown(p, 8)
    by = {r["k"]: (r["n"], r["s"]) for r in found.groupBy("k").agg(F.count("*").alias("n"), F.sum("support").alias("s")).collect()}
    assert by == {1: (n + 1, 3 * n), 2: (n, 2 * n)}
    assert relational.mine(p).count() == 2 * n + 1


def test_ranks(spark):
    table = pass1.weighted_support(toy_baskets(spark), toy_weights(spark))
    dense = {r["item"]: r["rank"] for r in pass1.rank_items(table).collect()}
    dealt = {r["item"]: r["rank"] for r in pass1.rank_items(table, rows=None).collect()}
    assert dense == dealt and sorted(dense.values()) == list(range(len(dense)))


def test_text_sources(spark, tmp_path):
    from heavysets.sources.tables import read_baskets_text, read_weights, write_baskets_text, write_heavy_sets

    write_baskets_text(toy_baskets(spark), str(tmp_path / "t"))
    b = read_baskets_text(spark, str(tmp_path / "t"))
    (tmp_path / "w.csv").write_text("a,1.3\nb,1.2\nc,1.1\nd,1.3\ne,1.2\nf,1.5\ng,1.2\nh,1.1\ni,1.3\nbad,x\n")
    w = read_weights(spark, str(tmp_path / "w.csv"))
    found = sharded.cutoff_growth(b, w, TOY)
    assert _sets(found) == THIRTEEN
    write_heavy_sets(found, str(tmp_path / "out"))
    assert spark.read.parquet(str(tmp_path / "out")).filter("k = 4").count() == 1
