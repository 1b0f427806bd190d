"""Level-wise counting: which candidates a line is tested against, and that none is missed."""

import random
import re
from itertools import combinations


def test_lines_meet_candidates_at_both_ends(spark):
    from heavysets.plans.baselines import count_sets

    rand = random.Random(7)
    rows = [(sorted(rand.sample(range(12), rand.randint(1, 9))), rand.randint(1, 5)) for _ in range(80)] + [(list(range(12)), 3), ([5], 2)]
    lines = spark.createDataFrame(rows, "ranks array<int>, n long")
    for k in (2, 3, 4, 12):
        every = list(combinations(range(12), k))
        sets = rand.sample(every, min(60, len(every)))
        wanted = spark.createDataFrame([(list(c),) for c in sets], "itemset array<int>")
        counted = count_sets(lines, wanted, k)
        want = {c: sum(n for ranks, n in rows if set(c) <= set(ranks)) for c in sets}
        found = counted.collect()
        assert {tuple(r["itemset"]): r["s"] for r in found} == {c: s for c, s in want.items() if s} and len(found) == sum(map(bool, want.values()))
        # Met at the last item alone, each line was tested against all candidates that end in one of its items.
        join = re.search(r"Join Inner, .*", counted._jdf.queryExecution().optimizedPlan().toString()).group()
        assert "first#" in join and "last#" in join
