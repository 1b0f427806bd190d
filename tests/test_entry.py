"""The registry, with and without the optional subpackage, and queries of each kind against brute force or each other."""

import os
import shutil
import subprocess
import sys

ROOT = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))


def test_names_and_sql_agree():
    import __spark_entry__ as entry

    queries, sql = entry.queries(), entry.oracle_sql()
    assert set(sql) <= set(queries)
    assert len(queries) > 100


def test_entry(spark):
    import __spark_entry__ as entry

    df = entry.entry(spark)
    assert df.columns == ["itemset", "k", "support", "sw", "weight"] and df.count() > 0


def test_imports_without_the_optional_parts(tmp_path):
    shutil.copytree(f"{ROOT}/heavysets", tmp_path / "heavysets", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(f"{ROOT}/__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; q = e.queries(); assert q and not any(n.startswith('op') for n in q) and 'pipeline' not in q; e.oracle_sql()"
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, timeout=120)


def test_surrounding_operators(spark):
    from heavysets.operators import around as A
    from heavysets.plans.sharded import cutoff_growth
    from heavysets.sources.tables import toy_baskets, toy_weights
    from tests.test_mining import TOY

    b = toy_baskets(spark)
    assert [r["tid"] for r in A.with_items(b, ["a", "g"], none_of=["d", "f"]).orderBy("tid").collect()] == [2, 5]
    found = cutoff_growth(b, toy_weights(spark), TOY)
    rules = {(r["antecedent"], r["consequent"]): (r["support"], round(r["confidence"], 4), round(r["lift"], 4)) for r in A.weighted_rules(found, b, 8, 0.0).collect()}
    assert rules["c", "d"] == (4, round(4 / 6, 4), round(4 * 8 / (6 * 4), 4))  # c is not heavy on its own
    assert rules["a|c", "e|g"] == (4, 1.0, 2.0)
    sets = spark.sql("SELECT explode(array('a|g', 'b|i', 'z', 'h')) AS itemset")
    assert {r["itemset"]: r["support"] for r in A.support_of(b, sets).collect()} == {"a|g": 5, "b|i": 1, "z": 0, "h": 3}
    edges = spark.createDataFrame([(i, i + 1) for i in range(30)] + [(100, 101)], "a long, b long")
    assert {r["component"] for r in A.connected(edges).collect()} == {0, 100}
    row = A.validate(spark.createDataFrame([(1, ["a|b", None])], "tid long, items array<string>"), toy_weights(spark)).first()
    assert (row["null_items"], row["items_with_separator"], row["items_without_weight"]) == (1, 1, 1)
