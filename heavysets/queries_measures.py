"""Queries of the measures, the sweeps and the case study, with the SQL that checks them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as O
from .functions import weights as W
from .model import Thresholds
from .operators import around as A
from .operators import candidates as pass1
from .operators.grow import CEILING, CUTOFF, Switches
from .plans import baselines, sharded, sweeps
from .plans import workloads as L
from .sources.tables import read_table as table
from .storage import kept, written

SPARK: dict = {}
SQL: dict = {}


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        SPARK[name or f.__name__] = f
        if sql is not None:
            SQL[name or f.__name__] = sql
        return f

    return add


# --- sweeps


SWEPT = {
    "names": (O.NAMES, ""),
    "attrs": (O.ATTRIBUTES, ""),
    "profiles": (O.PROFILES, ""),
    "words": (O.TOP_BASKETS, O.top_sql(O.token_sql(None))),
}


def _range_sql(name: str) -> str:
    baskets, before = SWEPT[name]
    parts = []
    for label, (lo, hi) in W.RANGES.items():
        t = sweeps.SWEEPS[name].thresholds(lo, hi)
        mined = O.mined(baskets, O.random_weights(lo, hi), t, False, before)
        parts.append(f"SELECT '{label}' AS weights, CAST(k AS INTEGER) AS k, CAST(count(*) AS BIGINT) AS sets FROM ({mined} SELECT * FROM heavy) GROUP BY k")
    return " UNION ALL ".join(parts)


def _threshold_sql(name: str) -> str:
    baskets, before = SWEPT[name]
    sweep = sweeps.SWEEPS[name]
    mined = O.mined(baskets, O.random_weights(1000, 2000), sweep.thresholds(1000, 2000, min(sweep.steps)), False, before)
    steps = ", ".join(f"({x}, {round(x * 10_000)})" for x in sweep.steps)
    return (
        f"{mined}, steps(x, t) AS (VALUES {steps}) SELECT CAST(x AS DOUBLE) AS min_ws, CAST(k AS INTEGER) AS k, CAST(count(*) AS BIGINT) AS sets "
        "FROM heavy, steps WHERE CAST(support AS BIGINT) * sw * 10 >= t * (SELECT count(DISTINCT tid) FROM b) * k GROUP BY x, k"
    )


for _name in sweeps.SWEEPS:
    query(name=f"nodes_by_range_{_name}")(lambda s, d, n=_name: sweeps.measured(s, d, n))
    query(_range_sql(_name), f"sets_by_range_{_name}")(lambda s, d, n=_name: sweeps.sets_by_range(s, d, n))
    query(_threshold_sql(_name), f"sets_by_minws_{_name}")(lambda s, d, n=_name: sweeps.sets_by_threshold(s, d, n))


@query()
def memory_traced(s: SparkSession, d: str) -> DataFrame:
    """Bytes that the growth task allocates at its peak, as traced by the interpreter."""
    return sweeps.measured(s, d, "profiles", "traced")


@query()
def nodes_ablation(s: SparkSession, d: str) -> DataFrame:
    """Nodes with each pruning switched off, rare items heavy.

    Without the stop the list is walked to its end; without the mean rule bases keep all frequent items. That rule leaves
    in a base nothing but items whose sets pass or are not followed anyway, so what base elimination saves shows only where
    the rule is off: without it too, every tested and frequent set gets its base.
    """
    made, t = L.WORKLOADS["profile_idf"]
    b, w = made(s, d)
    columns = ("sets", "tree_nodes", "search_nodes", "peak_nodes")
    arms = {
        "all": CUTOFF,
        "no_mean_rule_no_base_elimination": Switches(prune_suffix=False, bound="support", keep_mean=False),
        "no_weight_stop": Switches(stop_on_weight=False),
        "no_mean_rule": Switches(keep_mean=False),
        "none": Switches(prune_suffix=False, bound="support", stop_on_weight=False, keep_mean=False),
    }
    prepared = sharded.Prepared(b, w, t)
    parts = [sharded.grown(prepared, 1, switches=x, counters=True).select(F.lit(name).alias("switches"), *columns) for name, x in arms.items()]
    ceiling = sharded.ceiling_prepared(b, w, t)
    parts.append(sharded.grown(ceiling, 1, switches=CEILING, counters=True, every=True).select(F.lit("ceiling").alias("switches"), *columns))
    return sweeps._all(parts)


# --- what pass 2 ships


def _volume_sql(baskets: str, weights: str, t: Thresholds) -> str:
    """Both methods' ranks, then for each number of owners the longest prefix that an owner of some suffix needs."""
    head = f"""WITH b AS (SELECT DISTINCT tid, item FROM ({baskets}) WHERE item IS NOT NULL), w AS ({weights}), l AS ({O.limits_sql(t)}),
        t AS (SELECT b.item, any_value(w.w) AS w, count(*) AS s FROM b JOIN w ON b.item = w.item GROUP BY b.item),
        h AS (SELECT t.*, s >= ms AND w >= mw AND CAST(s AS BIGINT) * w * den >= num AS is_suffix FROM t, l),
        tops AS (SELECT max(w) FILTER (is_suffix) AS cutoff, (SELECT max(w) FROM w) AS ceiling FROM h),"""
    return head + """
        k AS (
            SELECT 'cutoff' AS method, h.item, h.w, h.s, is_suffix FROM h, l, tops WHERE s >= ms AND w <= cutoff AND CAST(s AS BIGINT) * cutoff * den >= num
            UNION ALL SELECT 'ceiling', h.item, h.w, h.s, true FROM h, l, tops WHERE s >= ms AND CAST(s AS BIGINT) * ceiling * den >= num
        ),
        e AS (SELECT tid, method, r, is_suffix FROM b JOIN (SELECT *, row_number() OVER (PARTITION BY method ORDER BY w, s DESC, item) - 1 AS r FROM k) k ON b.item = k.item),
        g AS (SELECT unnest([1, 2, 4, 8, 16]) AS groups),
        o AS (SELECT tid, method, groups, r % groups AS grp, max(r) AS upto FROM e, g WHERE is_suffix GROUP BY ALL),
        p AS (SELECT o.method, o.groups, o.grp, o.tid, count(*) AS cells FROM o JOIN e ON e.tid = o.tid AND e.method = o.method AND e.r <= o.upto GROUP BY ALL),
        s AS (SELECT method, groups, grp, count(*) AS records, sum(cells) AS cells FROM p GROUP BY ALL)
        SELECT method, CAST(groups AS INTEGER) AS groups, CAST(sum(records) AS BIGINT) AS records, CAST(sum(cells) AS BIGINT) AS cells, sum(cells) * 4 / 1000.0::DOUBLE AS kb, CAST(max(cells) AS BIGINT) AS most_cells FROM s GROUP BY ALL"""


def _volume(workload: str):
    def run(s: SparkSession, d: str) -> DataFrame:
        made, t = L.WORKLOADS[workload]
        return sweeps.volume_by_groups(*made(s, d), t)

    return run


query(_volume_sql(O.PROFILES, O.idf_weights(1000, 2000), L.WORKLOADS["profile_idf"][1]), "shard_volume_by_groups")(_volume("profile_idf"))
query(_volume_sql(O.NAMES, O.random_weights(1000, 2000), L.WORKLOADS["names_1_2"][1]), "shard_volume_names")(_volume("names_1_2"))


# --- closure, tightness, variants that lose


@query(
    O.mined(O.PROFILES, O.random_weights(1000, 2000), L.WORKLOADS["profile_random"][1])
    + """, h AS (SELECT key, k, string_split(key, '|') AS x FROM f, l WHERE sw >= l.mw * k AND CAST(support AS BIGINT) * sw * l.den >= l.num * k),
    p AS (SELECT k, i, array_to_string(list_sort(list_filter(x, lambda e, j: j <> i)), '|') AS part FROM (SELECT k, x, unnest(range(1, k + 1)) AS i FROM h WHERE k > 1)),
    z AS (SELECT CASE WHEN i = k THEN 'prefix' WHEN i = 1 THEN 'without_heaviest' ELSE 'with_heaviest' END AS part, part IN (SELECT itemset FROM heavy) AS held FROM p)
    SELECT part, CAST(count(*) AS BIGINT) AS looked_at, CAST(count(*) FILTER (NOT held) AS BIGINT) AS violations FROM z GROUP BY part"""
)
def closure_violations(s: SparkSession, d: str) -> DataFrame:
    """Heavy sets less one item, and how many of those are not heavy: none of the prefixes in falling order of weight may be.

    The sets come from an engine that knows nothing of prefixes.
    """
    made, t = L.WORKLOADS["profile_random"]
    b, w = made(s, d)
    found = written(baselines.filter_after_frequent(b, w, t))
    ranks = pass1.rank_items(pass1.weighted_support(b, w)).select("item", "rank")
    cells = found.filter("k > 1").select("itemset", "k", F.explode(F.split("itemset", r"\|")).alias("item")).join(ranks, "item")
    falling = F.transform(F.array_sort(F.collect_list(F.struct((-F.col("rank")).alias("r"), "item"))), lambda x: x["item"])
    lists = cells.groupBy("itemset", "k").agg(falling.alias("x"))
    less = lists.select("k", F.posexplode(F.transform("x", lambda e: F.array_join(F.array_sort(F.filter("x", lambda y: y != e)), "|"))).alias("i", "less"))
    kind = F.when(F.col("i") == F.col("k") - 1, "prefix").when(F.col("i") == 0, "without_heaviest").otherwise("with_heaviest")
    met = less.join(found.select(F.col("itemset").alias("less"), F.lit(True).alias("held")), "less", "left")
    return met.groupBy(kind.alias("part")).agg(F.count("*").alias("looked_at"), F.count_if(F.col("held").isNull()).alias("violations"))


_T = L.WORKLOADS["profile_idf"][1]


@query(
    f"""WITH b AS (SELECT DISTINCT tid, item FROM ({O.PROFILES}) WHERE item IS NOT NULL), w AS ({O.idf_weights(1000, 2000)}), l AS ({O.limits_sql(_T)}),
    t AS (SELECT b.item, w.w, count(*) AS s FROM b JOIN w ON b.item = w.item GROUP BY b.item, w.w),
    c AS (SELECT max(w) AS c FROM t, l WHERE s >= ms AND w >= mw AND s * w * den >= num), z AS (SELECT max(w) AS z FROM w)
    SELECT CAST(count(*) FILTER (s >= ms AND s * c * den >= num) AS BIGINT) AS cutoff_candidates, CAST(count(*) FILTER (s >= ms AND s * z * den >= num) AS BIGINT) AS ceiling_candidates,
    CAST(any_value(c) AS BIGINT) AS cutoff, CAST(any_value(z) AS BIGINT) AS ceiling FROM t, l, c, z"""
)
def candidate_tightness(s: SparkSession, d: str) -> DataFrame:
    """Candidates under each bound, and the bounds."""
    made, t = L.WORKLOADS["profile_idf"]
    b, w = made(s, d)
    limits = t.limits(b.count())
    counted = pass1.weighted_support(b, w)
    cut = pass1.candidates(counted, limits, cap_rule=False).agg(F.count("*").alias("cutoff_candidates"))
    ceil = pass1.candidates(counted, limits, "ceiling", w).agg(F.count("*").alias("ceiling_candidates"))
    return cut.crossJoin(ceil).crossJoin(pass1.cutoff_weight(pass1.flag_heavy_items(counted, limits))).crossJoin(pass1.ceiling_weight(w))


@query()
def lossy_variants(s: SparkSession, d: str) -> DataFrame:
    """Sets that the printed rules find, and how many of the exact ones they lose."""
    b = kept(L.customer_profiles(s, d))
    w = W.weights_random(b.select(F.explode("items").alias("item")), 1000, 2000)
    t = Thresholds(0.2, 1.3, 0.5, "frac", 3)
    exact = written(sharded.cutoff_growth_sharded(b, w, t).select("itemset"))
    runs = {
        "exact": exact,
        "single_weight_stop": sharded.cutoff_growth_sharded(b, w, t, switches=Switches(stop_on_weight="single")),
        "stop_at_first_other": sharded.cutoff_growth_sharded(b, w, t, stop="literal", support_rule="both", cap_rule=False),
        "lightest_item_bound": sharded.ceiling_growth(b, w, t, "lowest"),
    }
    parts = []
    for name, found in runs.items():
        found = written(found.select("itemset"))
        lost = exact.join(found, "itemset", "left_anti").agg(F.count("*").alias("lost"))
        parts.append(found.agg(F.count("*").alias("sets")).crossJoin(lost).select(F.lit(name).alias("variant"), "sets", "lost"))
    return sweeps._all(parts)


# --- weights and mining of further tables


@query("SELECT p_name AS item, CAST(round(max(CAST(p_retailprice AS DECIMAL(28, 6))) * 1000) AS BIGINT) AS w FROM part GROUP BY p_name")
def weights_given(s: SparkSession, d: str) -> DataFrame:
    return W.weights_from(table(s, d, "part"), "p_name", "p_retailprice")


PAGES = "SELECT page_id AS tid, unnest(regexp_extract_all(lower(regexp_replace(html, '<[^>]*>', ' ', 'g')), '[a-z]+')) AS item FROM pages"
PAGE_T = L.WORKLOADS["pages"][1]


@query(O.heavy_sql(O.TOP_BASKETS, O.idf_weights(1000, 2000), PAGE_T, True, O.top_sql(PAGES)))
def heavy_pages(s: SparkSession, d: str) -> DataFrame:
    made, t = L.WORKLOADS["pages"]
    found = sharded.cutoff_growth_sharded(*made(s, d), t)
    return found.select("itemset", "k", "support", "sw", (F.col("sw") / (F.lit(1000.0) * F.col("k"))).alias("weight"))


# --- case study: what a text collection's heaviest pair leads to


CASE_T = L.WORKLOADS["words_en"][1]
CASE = O.mined(O.TOP_BASKETS, O.tfidf_weights(2000, 4000), CASE_T, False, O.top_sql(O.token_sql("en")))
PAIR = ", pair AS (SELECT string_split(itemset, '|') AS p FROM heavy WHERE k = 2 ORDER BY support DESC, itemset LIMIT 1)"
HOLDING = PAIR + ", held AS (SELECT doc_id, text FROM documents, pair WHERE lang = 'en' AND list_has_all(regexp_extract_all(lower(text), '[a-z]+'), p))"
POSTS = HOLDING + ", norm AS (SELECT doc_id, md5(regexp_replace(lower(text), '[^a-z]+', ' ', 'g')) AS h FROM held)"
EDGES = POSTS + """, turns AS (SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS next, list_has_all(regexp_extract_all(lower(text), '[a-z]+'), p) AS has FROM conversations, pair),
    edges AS (
        SELECT a, b FROM (SELECT doc_id AS b, min(doc_id) OVER (PARTITION BY h) AS a FROM norm) WHERE a <> b
        UNION SELECT 1000000000 + x.conv_id * 1000 + x.turn, 1000000000 + x.conv_id * 1000 + x.next FROM turns x JOIN turns y ON y.conv_id = x.conv_id AND y.turn = x.next WHERE x.has AND y.has
    )"""
COMPONENTS = EDGES + """, both_ways AS (SELECT a, b FROM edges UNION SELECT b, a FROM edges),
    reach(n, m) AS (SELECT a, a FROM both_ways UNION SELECT reach.n, e.b FROM reach JOIN both_ways e ON e.a = reach.m),
    comp AS (SELECT n AS node, min(m) AS component FROM reach GROUP BY n)"""


def case_sets(s: SparkSession, d: str) -> DataFrame:
    made, t = L.WORKLOADS["words_en"]
    return written(sharded.cutoff_growth_sharded(*made(s, d), t))


def top_pair(s: SparkSession, d: str) -> list[str]:
    """The pair of words of most support among the heavy sets of the texts: two words."""
    best = case_sets(s, d).filter("k = 2").orderBy(F.desc("support"), "itemset").first()
    return best["itemset"].split("|") if best else []


def _has(pair: list[str]):
    found = F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)"))
    out = F.lit(bool(pair))
    for word in pair:
        out = out & F.array_contains(found, word)
    return F.coalesce(out, F.lit(False))


def _posts(s: SparkSession, d: str, pair: list[str]) -> DataFrame:
    text = F.regexp_replace(F.lower("text"), "[^a-z]+", " ").cast("binary")
    return table(s, d, "documents").filter("lang = 'en'").filter(_has(pair)).select("doc_id", F.md5(text).alias("h"))


def _links(s: SparkSession, d: str) -> DataFrame:
    """Exact copies among the texts that hold the pair, by their first, and turns that follow each other and both hold it."""
    pair = top_pair(s, d)
    posts = kept(_posts(s, d, pair))
    first = posts.groupBy("h").agg(F.min("doc_id").alias("a"))
    copies = posts.join(first, "h").filter("a <> doc_id").select("a", F.col("doc_id").alias("b"))
    node = F.lit(1_000_000_000).cast("long") + F.col("conv_id") * 1000
    order = Window.partitionBy("conv_id").orderBy("turn")
    turns = table(s, d, "conversations").select("conv_id", "turn", _has(pair).alias("has"))
    turns = turns.withColumn("next", F.lead("turn").over(order)).withColumn("goes_on", F.lead("has").over(order))
    follow = turns.filter("has and goes_on").select((node + F.col("turn")).alias("a"), (node + F.col("next")).alias("b"))
    return copies.union(follow).distinct()


@query(CASE + "SELECT itemset, CAST(k AS INTEGER) AS k, CAST(support AS BIGINT) AS support, sw / (1000.0 * k) AS weight FROM heavy WHERE k > 1 ORDER BY support DESC, itemset LIMIT 20")
def case_top_sets(s: SparkSession, d: str) -> DataFrame:
    """The twenty heavy sets of two words and more that most texts hold."""
    found = case_sets(s, d).filter("k > 1")
    return A.top_heavy_sets(found, 20).select("itemset", "k", "support", (F.col("sw") / (F.lit(1000.0) * F.col("k"))).alias("weight"))


@query(CASE + HOLDING + " SELECT doc_id FROM held")
def case_texts(s: SparkSession, d: str) -> DataFrame:
    """Texts that hold the pair of most support."""
    return _posts(s, d, top_pair(s, d)).select("doc_id")


@query(CASE + POSTS + " SELECT h, CAST(count(*) AS BIGINT) AS copies, min(doc_id) AS first FROM norm GROUP BY h ORDER BY copies DESC, first LIMIT 3")
def case_top_reposts(s: SparkSession, d: str) -> DataFrame:
    """The three of them that were posted most often."""
    posts = _posts(s, d, top_pair(s, d)).groupBy("h").agg(F.count("*").alias("copies"), F.min("doc_id").alias("first"))
    return posts.orderBy(F.desc("copies"), "first").limit(3)


@query(CASE + EDGES + " SELECT CAST(a AS BIGINT) AS a, CAST(b AS BIGINT) AS b FROM edges")
def case_edges(s: SparkSession, d: str) -> DataFrame:
    return _links(s, d)


@query(CASE + COMPONENTS + " SELECT CAST(node AS BIGINT) AS node, CAST(component AS BIGINT) AS component FROM comp")
def case_components(s: SparkSession, d: str) -> DataFrame:
    return A.connected(_links(s, d))


@query(CASE + COMPONENTS + ", sizes AS (SELECT component, count(*) AS size FROM comp GROUP BY component) SELECT CAST(size AS BIGINT) AS size, CAST(count(*) AS BIGINT) AS clusters FROM sizes GROUP BY size")
def case_cluster_sizes(s: SparkSession, d: str) -> DataFrame:
    """One large cluster or many small ones: how many there are of each size."""
    sizes = A.connected(_links(s, d)).groupBy("component").agg(F.count("*").alias("size"))
    return sizes.groupBy("size").agg(F.count("*").alias("clusters"))


def queries() -> dict:
    return dict(SPARK)


def oracle_sql() -> dict:
    return dict(SQL)
