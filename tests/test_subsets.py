"""Counting every subset of large baskets, and of odd ones."""

from itertools import combinations

from pyspark.sql import functions as F


def test_the_expression_does_not_grow_with_the_baskets(spark):
    from heavysets.plans.baselines import subsets

    assert str(subsets(F.col("items"), 12)).count("transform") == str(subsets(F.col("items"), 2)).count("transform")
    row = spark.sql("SELECT sequence(1, 14) AS items").select(subsets(F.col("items"), 14).alias("s")).first()
    assert sorted(row["s"]) == sorted(list(c) for k in range(1, 15) for c in combinations(range(1, 15), k))


def test_every_subset_is_counted(spark):
    from heavysets.model import Thresholds
    from heavysets.plans.baselines import explode_subsets

    rows = [(1, list("abcdefghijkl")), (1, list("lkjihgfedcba")), (None, ["b", None, "a", "b"]), (2, []), (3, None), (4, ["x", "a"])]
    baskets = spark.createDataFrame(rows, "tid long, items array<string>")
    weights = spark.createDataFrame([(c, 1000 + i) for i, c in enumerate("abcdefghijkl")], "item string, w long")  # x has none
    sets = [{i for i in items or [] if i} for _, items in rows]
    for most in (None, 1, 3):
        want = {}
        for k in range(1, (most or 12) + 1):
            for c in combinations("abcdefghijkl", k):
                s = sum(set(c) <= b for b in sets)
                if s >= 2:
                    want["|".join(c)] = (k, s, sum(1000 + ord(i) - ord("a") for i in c))
        found = explode_subsets(baskets, weights, Thresholds(2, 1, 1), most).collect()
        assert {r["itemset"]: (r["k"], r["support"], r["sw"]) for r in found} == want and len(found) == len(want)
