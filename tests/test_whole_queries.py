"""Queries that do the whole job, against brute force on small tables."""

import datetime

SMOKE = "/root/testdata/sf0.001"


def test_asof_prices_of_all_orders(spark, tmp_path):
    import __spark_entry__ as entry

    day = lambda n: datetime.datetime(1995, 1, 1) + datetime.timedelta(days=n)
    parts = [(1, "A"), (2, "B"), (3, "A")]
    orders = [(k, day(13 * k)) for k in range(1, 45)]
    lines = [(k, 1 + (k + i) % 3, day(13 * k + 20 + 9 * i), 100.0 * k + i, float(1 + i)) for k in range(1, 45) for i in range(2)]
    for name, rows, schema in (
        ("part", parts, "p_partkey long, p_brand string"),
        ("orders", orders, "o_orderkey long, o_orderdate timestamp_ntz"),
        ("lineitem", lines, "l_orderkey long, l_partkey long, l_shipdate timestamp_ntz, l_extendedprice double, l_quantity double"),
    ):
        spark.createDataFrame(rows, schema).write.parquet(str(tmp_path / f"{name}.parquet"))
    brand, sums = dict(parts), {}
    for _, part, at, cents, n in lines:
        months = sums.setdefault(brand[part], {})
        month = at.replace(day=1)
        a, b = months.get(month, (0, 0))
        months[month] = (a + round(cents * 100), b + int(n))
    want = []
    for key, at in orders:
        for k, part, *_ in lines:
            if k == key:
                past = [m for m in sums[brand[part]] if m <= at]
                a, b = sums[brand[part]][max(past)] if past else (0, 1)
                want.append((key, brand[part], a // b if past else None))
    got = [tuple(r) for r in entry.queries()["weights_asof_order"](spark, str(tmp_path)).collect()]
    order = lambda r: (r[0], r[1], r[2] or -1)
    assert sorted(got, key=order) == sorted(want, key=order)


def _brute(baskets, reaches):
    """Sets and supports, grown item by item in the order of falling threshold of what ``reaches`` asks of (set, support)."""
    where = {}
    for at, items in enumerate(baskets):
        for x in set(items) - {None}:
            where[x] = where.get(x, 0) | 1 << at
    names, out = sorted(where), {}

    def grow(head, bits, start):
        for i in range(start, len(names)):
            both = bits & where[names[i]]
            if reaches([*head, names[i]], both.bit_count()):
                out["|".join([*head, names[i]])] = both.bit_count()
                grow([*head, names[i]], both, i + 1)

    grow([], -1, 0)
    return out


def test_own_thresholds_have_no_longest_set(spark):
    import __spark_entry__ as entry
    from heavysets.plans.workloads import customer_profiles

    baskets = [r["items"] for r in customer_profiles(spark, SMOKE).collect()]
    single = _brute(baskets, lambda x, s: len(x) == 1)
    mis = {x: max(75, s * 4 // 5) for x, s in single.items()}
    loose = _brute(baskets, lambda x, s: s >= 75)
    want = {x: s for x, s in loose.items() if s >= min(mis[i] for i in x.split("|"))}
    got = {r["itemset"]: r["support"] for r in entry.queries()["multi_minsup_profile"](spark, SMOKE).collect()}
    assert got == want and max(x.count("|") for x in want) >= 3


def test_compared_models_have_no_longest_set(spark, monkeypatch):
    import random

    from heavysets import queries_around as around
    from heavysets.functions import weights as W
    from heavysets.model import Thresholds
    from heavysets.operators import candidates as pass1
    from tests.test_mining import exhaustive

    rng = random.Random(4)
    baskets = [[x for x, p in zip("abcdefgh", (0.9, 0.8, 0.8, 0.7, 0.6, 0.5, 0.09, 0.05), strict=True) if rng.random() < p] or ["a"] for _ in range(60)]
    table = spark.createDataFrame(list(enumerate(baskets)), "tid long, items array<string>")
    monkeypatch.setattr(around.L, "customer_profiles", lambda s, d: table)
    m, single = 60, _brute(baskets, lambda x, s: len(x) == 1)
    mis = {x: max(3, s * 4 // 5) for x, s in single.items()}
    low = _brute(baskets, lambda x, s: s >= 3)
    weights = {r["item"]: r["w"] for r in W.weights_idf(pass1.item_support(table), 1000, 2000).collect()}
    sets = {
        "high_support": [x for x, s in low.items() if s >= m // 5],
        "low_support": list(low),
        "own_thresholds": [x for x, s in low.items() if s >= min(mis[i] for i in x.split("|"))],
        "heavy_sets": list(exhaustive(baskets, weights, Thresholds(0.02, 1.4, 0.04, "frac", 3).limits(m))),
    }
    rare = {x for x, s in single.items() if s < m // 10}
    assert rare and all(max(x.count("|") for x in sets[name]) >= 3 for name in ("high_support", "low_support"))
    got = {r["model"]: (r["sets"], r["with_rare_item"]) for r in around.rare_item_compare(spark, "").collect()}
    assert got == {name: (len(found), sum(bool(rare & set(x.split("|"))) for x in found)) for name, found in sets.items()}


def test_rules_and_weighted_supports_of_all_lengths(spark):
    import itertools

    import __spark_entry__ as entry
    from heavysets import queries_around as around

    baskets = [set(r["items"]) for r in around.L.user_weeks(spark, SMOKE).collect()]
    heavy = {r["itemset"]: (r["support"], r["sw"]) for r in around.week_sets(spark, SMOKE).collect()}
    assert max(x.count("|") for x in heavy) >= 2
    held = lambda x: sum(set(x) <= b for b in baskets)
    want = {}
    for name, (support, _) in heavy.items():
        parts = name.split("|")
        for n in range(1, len(parts)):
            for left in itertools.combinations(parts, n):
                right = [x for x in parts if x not in left]
                if support / held(left) >= 0.5:
                    want["|".join(left), "|".join(right)] = (support, round(support / held(left), 9), round(support * len(baskets) / (held(left) * held(right)), 9))
    got = {(r["antecedent"], r["consequent"]): (r["support"], round(r["confidence"], 9), round(r["lift"], 9)) for r in entry.queries()["rules_weeks"](spark, SMOKE).collect()}
    assert got == want
    wsup = {r["itemset"]: round(r["wsup"], 6) for r in entry.queries()["wsup_sql_function"](spark, SMOKE).collect()}
    assert wsup == {x: round(s * sw / (1000.0 * (x.count("|") + 1)), 6) for x, (s, sw) in heavy.items()}


def test_exploded_subsets_go_as_far_as_baskets(spark):
    import __spark_entry__ as entry

    rows = [{tuple(r) for r in entry.queries()[name](spark, SMOKE).collect()} for name in ("heavy_names_explode_subsets", "heavy_names_single")]
    assert rows[0] == rows[1] and max(r[1] for r in rows[0]) == 3
