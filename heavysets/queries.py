"""The registry: a query for each method, variant, baseline, measure and workload, and the SQL that checks it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import oracles
from .model import Thresholds
from .operators import candidates as pass1
from .operators.grow import Switches
from .plans import baselines, relational, sharded
from .plans.workloads import WORKLOADS, customer_profiles, order_names
from .sources.tables import toy_baskets, toy_weights
from .storage import kept

Query = Callable[[SparkSession, str], DataFrame]
TOY = Thresholds(4, 1.2, 4)
SPARK: dict[str, Query] = {}
SQL: dict[str, str] = {}


def _weighed(found: DataFrame) -> DataFrame:
    return found.select("itemset", "k", "support", "sw", (F.col("sw") / (F.lit(1000.0) * F.col("k"))).alias("weight"))


def _heavy(engine: Callable, workload: str, **options) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        made, thresholds = WORKLOADS[workload]
        return _weighed(engine(*made(spark, sf_dir), thresholds, **options))

    return run


def _add(name: str, query: Query, sql: str | None = None) -> None:
    SPARK[name] = query
    if sql is not None:
        SQL[name] = sql


def _mining() -> None:
    for name, (baskets, weights, closed, before) in oracles.workload_sql().items():
        sql = oracles.heavy_sql(baskets, weights, WORKLOADS[name][1], closed, before)
        _add(f"heavy_{name}", _heavy(sharded.cutoff_growth_sharded, name), sql)
    for prefix, workload, left_out in (("heavy_names", "names_1_2", ()), ("profile_random", "profile_random", ("explode_subsets", "exhaustive")), ("user_weeks", "user_weeks", ())):
        for name, engine, options in ENGINES:
            if name not in left_out:  # every subset of a basket of twenty items is beyond any yardstick
                _add(f"{prefix}_{name}", _heavy(engine, workload, **options), SQL[f"heavy_{workload}"])
    for name, engine in (("relational", relational.cutoff_growth_relational), ("ceiling", sharded.ceiling_growth_sharded), ("levelwise", baselines.levelwise_ceiling)):
        _add(f"profile_idf_{name}", _heavy(engine, "profile_idf"), SQL["heavy_profile_idf"])


#: Every engine, variant and baseline that gives the heavy sets exactly.
ENGINES: tuple[tuple[str, Callable, dict], ...] = (
    ("single", sharded.cutoff_growth, {}),
    ("sharded", sharded.cutoff_growth_sharded, {"groups": 16}),
    ("sharded_balanced", sharded.cutoff_growth_sharded, {"how": "balanced"}),
    ("per_suffix", sharded.cutoff_growth_sharded, {"dedup": "per_suffix"}),
    ("relational", relational.cutoff_growth_relational, {}),
    ("hybrid", relational.hybrid, {"max_cells_per_task": 5000}),
    ("no_pruning", sharded.cutoff_growth, {"switches": Switches(prune_suffix=False, bound="support", stop_on_weight=False, keep_mean=False)}),
    ("printed_rule", sharded.cutoff_growth_sharded, {"support_rule": "both", "cap_rule": False}),
    ("ceiling", sharded.ceiling_growth, {}),
    ("ceiling_sharded", sharded.ceiling_growth_sharded, {}),
    ("levelwise", baselines.levelwise_ceiling, {}),
    ("filtered_frequent", baselines.filter_after_frequent, {}),
    ("explode_subsets", baselines.explode_subsets, {}),
    ("exhaustive", baselines.exhaustive, {}),
)


def _toy() -> None:
    rows = "SELECT tid, unnest(string_split(x, '')) AS item FROM (VALUES (1, 'abcdeg'), (2, 'acegh'), (3, 'acdeg'), (4, 'bfi'), (5, 'acegh'), (6, 'bcd'), (7, 'afgi'), (8, 'cdh')) t(tid, x)"
    weights = "SELECT * FROM (VALUES ('a', 1300), ('b', 1200), ('c', 1100), ('d', 1300), ('e', 1200), ('f', 1500), ('g', 1200), ('h', 1100), ('i', 1300)) t(item, w)"
    table = f"WITH b AS ({rows}), w AS ({weights}), t AS (SELECT b.item, CAST(count(*) AS BIGINT) AS s, CAST(any_value(w) AS BIGINT) AS w FROM b JOIN w ON b.item = w.item GROUP BY b.item), c AS (SELECT *, s >= 4 AND w >= 1200 AND s * w >= 4000 AS is_suffix FROM t), "
    limits = TOY.limits()
    _add("toy_item_table", lambda s, d: pass1.flag_heavy_items(pass1.weighted_support(toy_baskets(s), toy_weights(s)), limits), table + "x AS (SELECT 1) SELECT item, s, w, is_suffix FROM c")
    kept = "k AS (SELECT c.* FROM c, top WHERE s >= 4 AND s * top >= 4000 {cap}) SELECT item, s, w, is_suffix, CAST(row_number() OVER (ORDER BY w, s DESC, item) - 1 AS INTEGER) AS rank FROM k"
    _add("toy_candidates_cutoff", lambda s, d: pass1.item_table(toy_baskets(s), toy_weights(s), limits), table + "top AS (SELECT max(w) AS top FROM c WHERE is_suffix), " + kept.format(cap="AND w <= top"))
    _add("toy_candidates_ceiling", lambda s, d: pass1.item_table(toy_baskets(s), toy_weights(s), limits, "ceiling", cap_rule=False), table + "top AS (SELECT max(w) AS top FROM w), " + kept.format(cap=""))
    _add("toy_heavy_sets", lambda s, d: _weighed(sharded.cutoff_growth_sharded(toy_baskets(s), toy_weights(s), TOY, 2, "modulo")), oracles.heavy_sql(rows, weights, TOY))
    ranked = table + "top AS (SELECT max(w) AS top FROM c WHERE is_suffix), k AS (SELECT c.*, row_number() OVER (ORDER BY w, s DESC, item) - 1 AS r FROM c, top WHERE s >= 4 AND s * top >= 4000 AND w <= top), e AS (SELECT b.tid, k.r, k.is_suffix FROM b JOIN k ON b.item = k.item), "

    def toy_records(spark: SparkSession, sf_dir: str) -> DataFrame:
        prepared = sharded.Prepared(toy_baskets(spark), toy_weights(spark), TOY)
        records, _ = sharded.records_for(prepared, 2, "modulo", merge=False)
        return records.groupBy("grp", F.array_join("ranks", ",").alias("ranks")).agg(F.sum("n").cast("long").alias("n"))

    longest = "o AS (SELECT tid, r % 2 AS grp, max(r) AS upto FROM e WHERE is_suffix GROUP BY tid, r % 2), p AS (SELECT o.tid, o.grp, string_agg(CAST(e.r AS VARCHAR), ',' ORDER BY e.r) AS ranks FROM o JOIN e ON e.tid = o.tid AND e.r <= o.upto GROUP BY o.tid, o.grp) SELECT CAST(grp AS INTEGER) AS grp, ranks, CAST(count(*) AS BIGINT) AS n FROM p GROUP BY grp, ranks"
    _add("toy_shard_records", toy_records, ranked + longest)

    def toy_base(spark: SparkSession, sf_dir: str) -> DataFrame:
        prepared = sharded.Prepared(toy_baskets(spark), toy_weights(spark), TOY)
        rows = prepared.merged.select("n", "ranks", F.posexplode("ranks").alias("p", "suffix")).filter("p > 0").join(prepared.items.filter("is_suffix").select(F.col("rank").alias("suffix")), "suffix")
        return rows.groupBy("suffix", F.array_join(F.slice("ranks", F.lit(1), F.col("p")), ",").alias("prefix")).agg(F.sum("n").cast("long").alias("n"))

    bases = "p AS (SELECT a.tid, a.r AS suffix, string_agg(CAST(e.r AS VARCHAR), ',' ORDER BY e.r) AS prefix FROM e a JOIN e ON e.tid = a.tid AND e.r < a.r WHERE a.is_suffix GROUP BY a.tid, a.r) SELECT CAST(suffix AS INTEGER) AS suffix, prefix, CAST(count(*) AS BIGINT) AS n FROM p GROUP BY suffix, prefix"
    _add("toy_prefix_base", toy_base, ranked + bases)


def _background() -> None:
    _add("plain_frequent_names", lambda s, d: baselines.plain_frequent(order_names(s, d), 60), oracles.mined(oracles.NAMES, "SELECT DISTINCT item, 1 AS w FROM b", Thresholds(60, 0, 0)) + "SELECT itemset, CAST(k AS INTEGER) AS k, CAST(support AS BIGINT) AS support FROM heavy")

    def multi(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Each item's own threshold: four fifths of its support, 75 at least."""
        b = kept(customer_profiles(spark, sf_dir))
        least = F.greatest(F.lit(75).cast("long"), F.floor(F.col("s") * 4 / 5).cast("long"))
        return baselines.multi_minsup(b, pass1.item_support(b).select("item", least.alias("mis")))

    _add("multi_minsup_profile", multi, oracles.own_thresholds(oracles.PROFILES, "greatest(75, count(*) * 4 // 5)"))


for _part in (_mining, _toy, _background):
    _part()


def queries() -> dict[str, Query]:
    return dict(SPARK)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
