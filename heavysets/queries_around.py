"""Queries of the surrounding operators, weighting schemes, sweeps and the case study, with the SQL that checks them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from . import oracles as O
from .functions import weights as W
from .model import Thresholds
from .operators import around as A
from .operators import candidates as pass1
from .operators import encode
from .plans import sharded
from .plans import workloads as L
from .sources.tables import read_table as table

SPARK: dict = {}
SQL: dict = {}


def query(sql: str | None = None):
    def add(f):
        SPARK[f.__name__] = f
        if sql is not None:
            SQL[f.__name__] = sql
        return f

    return add


WEEK_T = Thresholds(0.1, 1.2, 0.2, "frac", 3)
FEW = Thresholds(0.2, 1.2, 0.5, "frac", 3)
NAMES = f"b AS (SELECT DISTINCT tid, item FROM ({O.NAMES}))"
WEEKS = f"b AS (SELECT DISTINCT tid, item FROM ({O.WEEKS}))"
WEEK_W = O.random_weights(1000, 2000)


def weeks(s: SparkSession, d: str) -> tuple[DataFrame, DataFrame]:
    return L.WORKLOADS["user_weeks"][0](s, d)


def week_sets(s: SparkSession, d: str, t: Thresholds = WEEK_T) -> DataFrame:
    return sharded.cutoff_growth_sharded(*weeks(s, d), t)


def week_sql(t: Thresholds = WEEK_T) -> str:
    return O.mined(O.WEEKS, WEEK_W, t)


# --- supports and weights


@query("SELECT item, CAST(count(DISTINCT tid) AS BIGINT) AS s FROM (" + O.KEYS + ") GROUP BY item")
def item_support_parts(s, d):
    return pass1.item_support(L.order_names(s, d, "l_partkey"))


@query("SELECT item, CAST(count(DISTINCT tid) AS BIGINT) AS s FROM (" + O.token_sql("en") + ") GROUP BY item")
def item_support_words(s, d):
    return L.words(s, d).distinct().groupBy("item").agg(F.count("*").alias("s"))


@query("SELECT item, CAST(count(DISTINCT tid) AS BIGINT) AS s FROM (" + O.WEEKS + ") GROUP BY item")
def item_support_events(s, d):
    return pass1.item_support(L.user_weeks(s, d))


@query(f"SELECT item, CAST({O.hashed('item', 1000, 2000)} AS BIGINT) AS w FROM (SELECT DISTINCT p_name AS item FROM part)")
def weights_random_names(s, d):
    return W.weights_random(table(s, d, "part").select(F.col("p_name").alias("item")), 1000, 2000)


@query(O.BRANDTYPE_PRICES)
def weights_price(s, d):
    return L.brandtype_prices(s, d)


@query("WITH " + O.top_sql(O.token_sql("en")) + f"b AS ({O.TOP_BASKETS}), u AS (SELECT DISTINCT tid, item FROM b) SELECT item, w FROM ({O.idf_weights(1000, 2000).replace('FROM b ', 'FROM u ')})")
def weights_idf_words(s, d):
    return W.weights_idf(L.top_words(L.words(s, d)).select("item", F.col("df").alias("s")), 1000, 2000)


@query("WITH " + O.top_sql(O.token_sql("en")) + f"z AS (SELECT 1) SELECT item, w FROM ({O.tfidf_weights(2000, 4000)})")
def weights_tfidf_words(s, d):
    tokens = L.words(s, d)
    return W.weights_tfidf(L.top_words(tokens), L.text_total(tokens), 2000, 4000)


@query(f"""WITH {WEEKS}, p AS (SELECT item, count(*) / (SELECT count(DISTINCT tid) FROM b) AS p FROM b GROUP BY item)
    SELECT item, CAST(floor(round(CASE WHEN p <= 0 OR p >= 1 THEN 0 ELSE -p * log2(p) - (1 - p) * log2(1 - p) END * 1000, 6)) AS BIGINT) AS w FROM p""")
def weights_entropy(s, d):
    b = L.user_weeks(s, d)
    return W.weights_entropy(pass1.item_support(b), b.agg(F.count("*").alias("m")))


@query(f"WITH {WEEKS}, w AS ({WEEK_W}), r AS (SELECT item, CAST(w AS DOUBLE) AS w, CAST(min(w) OVER () AS DOUBLE) AS a, CAST(max(w) OVER () AS DOUBLE) AS z FROM w) SELECT item, CAST(4000 + floor(round((w - a) / (z - a) * 2000, 6)) AS BIGINT) AS w FROM r")
def weights_rescaled(s, d):
    return W.rescale(weeks(s, d)[1], 4000, 6000)


JOINED = f"WITH {NAMES}, w AS ({O.random_weights(1000, 2000)}) SELECT item, CAST(count(*) AS BIGINT) AS s, CAST(any_value(w) AS BIGINT) AS w FROM b JOIN w USING (item) GROUP BY item"


@query(JOINED)
def weighted_items(s, d):
    return pass1.weighted_support(*L.WORKLOADS["names_1_2"][0](s, d), strategy="broadcast")


@query(JOINED)
def weighted_items_merge(s, d):
    return pass1.weighted_support(*L.WORKLOADS["names_1_2"][0](s, d), strategy="merge")


# --- pass 1 and 2 on names


PASS1 = f"WITH {NAMES}, w AS ({O.random_weights(1000, 2000)}), l AS ({O.limits_sql(L.WORKLOADS['names_1_2'][1])}), t AS (SELECT item, count(*) AS s, any_value(w) AS w FROM b JOIN w USING (item) GROUP BY item), h AS (SELECT t.*, s >= ms AND w >= mw AND CAST(s AS BIGINT) * w * den >= num AS is_suffix FROM t, l), "


def prepared_names(s, d) -> sharded.Prepared:
    made, t = L.WORKLOADS["names_1_2"]
    return sharded.Prepared(*made(s, d), t)


@query(PASS1 + "x AS (SELECT 1) SELECT item, CAST(s AS BIGINT) AS s, CAST(w AS BIGINT) AS w FROM h WHERE is_suffix")
def heavy_items_names(s, d):
    made, t = L.WORKLOADS["names_1_2"]
    b, w = made(s, d)
    return pass1.flag_heavy_items(pass1.weighted_support(b, w), t.limits(b.count())).filter("is_suffix").drop("is_suffix")


@query(PASS1 + "x AS (SELECT 1) SELECT CAST(max(w) AS BIGINT) AS cutoff FROM h WHERE is_suffix")
def cutoff_names(s, d):
    made, t = L.WORKLOADS["names_1_2"]
    b, w = made(s, d)
    return pass1.cutoff_weight(pass1.flag_heavy_items(pass1.weighted_support(b, w), t.limits(b.count())))


RANKED = PASS1 + "k AS (SELECT h.*, CAST(row_number() OVER (ORDER BY w, s DESC, item) - 1 AS INTEGER) AS r FROM h, l WHERE s >= ms AND w <= (SELECT max(w) FROM h WHERE is_suffix) AND s * (SELECT max(w) FROM h WHERE is_suffix) * den >= num), "


@query(RANKED + "x AS (SELECT 1) SELECT item, r AS rank FROM k")
def item_ranks(s, d):
    return prepared_names(s, d).items.select("item", "rank")


ENCODED = RANKED + "e AS (SELECT tid, string_agg(CAST(r AS VARCHAR), ',' ORDER BY r) AS ranks FROM b JOIN k USING (item) GROUP BY tid) "


@query(ENCODED + "SELECT tid, ranks FROM e")
def encoded_baskets(s, d):
    p = prepared_names(s, d)
    return encode.encode_baskets(p.baskets, p.items, p.few).select("tid", F.array_join("ranks", ",").alias("ranks"))


@query(ENCODED + "SELECT ranks, CAST(count(*) AS BIGINT) AS n FROM e GROUP BY ranks")
def compressed_baskets(s, d):
    return prepared_names(s, d).merged.select(F.array_join("ranks", ",").alias("ranks"), "n")


SHARDS = RANKED + "e AS (SELECT tid, r, is_suffix FROM b JOIN k USING (item)), o AS (SELECT tid, r % 8 AS grp, max(r) AS upto FROM e WHERE is_suffix GROUP BY tid, r % 8), p AS (SELECT o.tid, o.grp, count(*) AS cells FROM o JOIN e ON e.tid = o.tid AND e.r <= o.upto GROUP BY o.tid, o.grp) "


@query(SHARDS + "SELECT CAST(grp AS INTEGER) AS grp, CAST(count(*) AS BIGINT) AS records, CAST(sum(cells) AS BIGINT) AS cells FROM p GROUP BY grp")
def shard_records_names(s, d):
    return sharded.shard_volume(prepared_names(s, d), 8)


@query(SHARDS + ", g AS (SELECT grp, sum(cells) AS cells FROM p GROUP BY grp) SELECT max(cells) * count(*) / CAST(sum(cells) AS DOUBLE) AS skew FROM g")
def owner_skew(s, d):
    v = sharded.shard_volume(prepared_names(s, d), 8)
    return v.agg((F.max("cells") * F.count("*") / F.sum("cells").cast("double")).alias("skew"))


@query(ENCODED.replace("string_agg(CAST(r AS VARCHAR), ',' ORDER BY r) AS ranks", "list(r ORDER BY r) AS ranks") + ", x AS (SELECT unnest(generate_series(1, len(ranks))) AS p, ranks FROM e) SELECT array_to_string(ranks[1:p], ',') AS prefix, CAST(count(*) AS BIGINT) AS n FROM x GROUP BY 1")
def basket_prefixes(s, d):
    rows = prepared_names(s, d).merged.select("n", F.posexplode("ranks").alias("p", "r"), "ranks")
    return rows.groupBy(F.array_join(F.slice("ranks", F.lit(1), F.col("p") + 1), ",").alias("prefix")).agg(F.sum("n").cast("long").alias("n"))


def _profile(bound):
    def f(s, d):
        made, t = L.WORKLOADS["profile_idf"]
        b, w = made(s, d)
        return pass1.candidates(pass1.weighted_support(b, w), t.limits(b.count()), bound, w, cap_rule=False).select("item", "s", "w", "is_suffix")

    return f


_T = L.WORKLOADS["profile_idf"][1]
_P = f"WITH b AS (SELECT DISTINCT tid, item FROM ({O.PROFILES}) WHERE item IS NOT NULL), w AS ({O.idf_weights(1000, 2000)}), l AS ({O.limits_sql(_T)}), t AS (SELECT item, count(*) AS s, any_value(w) AS w FROM b JOIN w USING (item) GROUP BY item), h AS (SELECT t.*, s >= ms AND w >= mw AND CAST(s AS BIGINT) * w * den >= num AS is_suffix FROM t, l) SELECT item, CAST(s AS BIGINT) AS s, CAST(w AS BIGINT) AS w, is_suffix FROM h, l WHERE s >= ms AND s * (SELECT max(w) FROM h {{where}}) * den >= num"
SPARK["candidates_cutoff_profile"], SQL["candidates_cutoff_profile"] = _profile("cutoff"), _P.format(where="WHERE is_suffix")
SPARK["candidates_ceiling_profile"], SQL["candidates_ceiling_profile"] = _profile("ceiling"), _P.format(where="")


@query(PASS1.replace("x AS", "x AS") + "e AS (SELECT tid, item, row_number() OVER (PARTITION BY tid ORDER BY w, s DESC, item) AS q, w, s FROM b JOIN h USING (item)) SELECT a.item AS heavier, z.item AS lighter, CAST(count(*) AS BIGINT) AS support FROM e a JOIN e z ON a.tid = z.tid AND a.q > z.q GROUP BY 1, 2")
def pair_supports(s, d):
    made, _ = L.WORKLOADS["names_1_2"]
    b, w = made(s, d)
    return A.pair_supports(b, pass1.rank_items(pass1.weighted_support(b, w)))


# --- baskets


@query("SELECT tid, array_to_string(list_sort(list(DISTINCT item)), ',') AS items FROM (" + O.NAMES + ") GROUP BY tid")
def order_baskets(s, d):
    return L.order_names(s, d).select("tid", F.array_join("items", ",").alias("items"))


@query("SELECT item, CAST(count(*) AS BIGINT) AS n FROM (" + O.ATTRIBUTES + ") GROUP BY item")
def attribute_baskets(s, d):
    return L.attribute_rows(s, d).select(F.explode("items").alias("item")).groupBy("item").agg(F.count("*").alias("n"))


@query("SELECT event_type, CASE WHEN value < 15 THEN 'L' WHEN value < 60 THEN 'M' ELSE 'H' END AS band, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1, 2")
def event_value_bands(s, d):
    return table(s, d, "events").groupBy("event_type", A.band(F.col("value"), [15, 60], ["L", "M", "H"]).alias("band")).agg(F.count("*").alias("n"))


@query(f"WITH {WEEKS}, i AS (SELECT tid, list(item) AS x FROM b GROUP BY tid) SELECT tid FROM i WHERE list_contains(x, 'click:L') AND (list_contains(x, 'purchase:H') OR list_contains(x, 'purchase:M')) AND NOT list_contains(x, 'login:H')")
def baskets_with_items(s, d):
    return A.with_items(L.user_weeks(s, d), ["click:L"], ["purchase:H", "purchase:M"], ["login:H"]).select("tid")


@query(f"WITH {WEEKS}, i AS (SELECT tid, count(*) AS n FROM b GROUP BY tid) SELECT CAST(n AS INTEGER) AS n, CAST(count(*) AS BIGINT) AS baskets FROM i WHERE n BETWEEN 5 AND 9 GROUP BY n")
def baskets_by_length(s, d):
    return A.basket_length_between(L.user_weeks(s, d), 5, 9).groupBy(F.size("items").alias("n")).agg(F.count("*").alias("baskets"))


@query("SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(count(*) AS BIGINT) AS orders FROM orders WHERE o_orderdate >= TIMESTAMP '1995-01-01' AND o_orderdate < TIMESTAMP '1997-01-01' GROUP BY 1")
def orders_in_year(s, d):
    o = table(s, d, "orders").filter((F.col("o_orderdate") >= F.lit("1995-01-01").cast("timestamp_ntz")) & (F.col("o_orderdate") < F.lit("1997-01-01").cast("timestamp_ntz")))
    return o.groupBy(F.year("o_orderdate").alias("y")).agg(F.count("*").alias("orders"))


@query("SELECT l_orderkey AS tid, p_name AS item, CAST(count(*) AS BIGINT) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1, 2 HAVING count(*) > 1")
def basket_item_counts(s, d):
    lines = table(s, d, "lineitem").select("l_orderkey", "l_partkey").join(table(s, d, "part").select("p_partkey", "p_name"), F.col("l_partkey") == F.col("p_partkey"))
    return lines.groupBy(F.col("l_orderkey").alias("tid"), F.col("p_name").alias("item")).agg(F.count("*").alias("n")).filter("n > 1")


@query("SELECT 'k=' || CAST(json_extract(props, '$.k') AS VARCHAR) AS item, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1")
def event_prop_items(s, d):
    return table(s, d, "events").groupBy(F.concat(F.lit("k="), F.get_json_object("props", "$.k")).alias("item")).agg(F.count("*").alias("n"))


@query("SELECT label, value, CAST(count(*) AS BIGINT) AS n FROM (SELECT 'status' AS label, o_orderstatus AS value FROM orders UNION ALL SELECT 'priority', o_orderpriority FROM orders) GROUP BY 1, 2")
def attribute_items_long(s, d):
    o = table(s, d, "orders").select(F.expr("stack(2, 'status', o_orderstatus, 'priority', o_orderpriority) AS (label, value)"))
    return o.groupBy("label", "value").agg(F.count("*").alias("n"))


@query("SELECT CAST(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) // 30 AS BIGINT) AS months, CAST(count(*) AS BIGINT) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate >= o_orderdate GROUP BY 1")
def ship_lag_items(s, d):
    rows = table(s, d, "lineitem").select("l_orderkey", "l_shipdate").join(table(s, d, "orders").select("o_orderkey", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey")).filter("l_shipdate >= o_orderdate")
    return rows.groupBy(F.floor(F.datediff("l_shipdate", "o_orderdate") / 30).alias("months")).agg(F.count("*").alias("n"))


@query("SELECT tid, CAST(count(DISTINCT item) AS BIGINT) AS n FROM (" + O.WEEKS + ") GROUP BY tid")
def user_week_baskets(s, d):
    return L.user_weeks(s, d).select("tid", F.size("items").cast("long").alias("n"))


@query("SELECT tid, CAST(count(*) AS BIGINT) AS words, CAST(count(DISTINCT item) AS BIGINT) AS distinct_words FROM (" + O.token_sql("en") + ") GROUP BY tid")
def words_of_documents(s, d):
    return L.words(s, d).groupBy("tid").agg(F.count("*").alias("words"), F.countDistinct("item").alias("distinct_words"))


@query("SELECT item, CAST(count(*) AS BIGINT) AS n FROM (SELECT unnest(regexp_extract_all(lower(regexp_replace(html, '<[^>]*>', ' ', 'g')), '[a-z]+')) AS item FROM pages) GROUP BY item")
def page_terms(s, d):
    return L.page_terms(s, d).groupBy("item").agg(F.count("*").alias("n"))


@query("SELECT CAST(count(DISTINCT user_id) AS BIGINT) AS users, CAST(count(DISTINCT event_type) AS BIGINT) AS types, CAST(count(DISTINCT props) AS BIGINT) AS props FROM events")
def distinct_counts(s, d):
    return table(s, d, "events").agg(F.countDistinct("user_id").alias("users"), F.countDistinct("event_type").alias("types"), F.countDistinct("props").alias("props"))


@query(f"WITH {NAMES}, n AS (SELECT tid, count(*) AS n FROM b GROUP BY tid) SELECT CAST(min(n) AS BIGINT) AS least, quantile_cont(n, 0.5) AS mid, quantile_cont(n, 0.9) AS high, CAST(max(n) AS BIGINT) AS most FROM n")
def basket_length_profile(s, d):
    n = L.order_names(s, d).select(F.size("items").cast("long").alias("n"))
    return n.agg(F.min("n").alias("least"), F.percentile("n", F.lit(0.5)).alias("mid"), F.percentile("n", F.lit(0.9)).alias("high"), F.max("n").alias("most"))


@query(f"WITH {WEEKS}, w AS ({WEEK_W}), r AS (SELECT tid, item, row_number() OVER (PARTITION BY tid ORDER BY w DESC, item) AS q FROM b JOIN w USING (item)) SELECT tid, item FROM r WHERE q = 1")
def heaviest_item_per_basket(s, d):
    b, w = weeks(s, d)
    return A.long_form(b).join(w, "item").groupBy("tid").agg(F.min_by("item", F.struct(-F.col("w"), "item")).alias("item"))


@query("SELECT c_mktsegment, r_name, CAST(count(*) AS BIGINT) AS n, CAST(grouping(c_mktsegment) AS INTEGER) AS g1, CAST(grouping(r_name) AS INTEGER) AS g2 FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ROLLUP (c_mktsegment, r_name)")
def basket_counts_rollup(s, d):
    c = table(s, d, "customer").join(table(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.rollup("c_mktsegment", "r_name").agg(F.count("*").alias("n"), F.grouping("c_mktsegment").cast("int").alias("g1"), F.grouping("r_name").cast("int").alias("g2"))


@query("SELECT lang, source, CAST(count(*) AS BIGINT) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())")
def basket_counts_grouping_sets(s, d):
    table(s, d, "documents").select("lang", "source").createOrReplaceTempView("heavysets_documents")
    return s.sql("SELECT lang, source, count(*) AS n FROM heavysets_documents GROUP BY GROUPING SETS ((lang), (source), ())")


@query(week_sql() + ", r AS (SELECT k, split_part(itemset, ':', 1) AS first, support FROM heavy) SELECT CAST(coalesce(k, 0) AS INTEGER) AS k, coalesce(first, '*') AS first, CAST(count(*) AS BIGINT) AS n FROM r GROUP BY CUBE (k, first)")
def set_counts_cube(s, d):
    return week_sets(s, d).withColumn("first", F.split("itemset", ":")[0]).cube("k", "first").agg(F.count("*").alias("n")).select(F.coalesce("k", F.lit(0)).alias("k"), F.coalesce("first", F.lit("*")).alias("first"), "n")


# --- results


SETS = "itemset, CAST(k AS INTEGER) AS k, CAST(support AS BIGINT) AS support"


@query(week_sql() + f"SELECT {SETS} FROM heavy WHERE list_contains(string_split(itemset, '|'), 'click:L')")
def sets_with_item(s, d):
    return A.sets_with(week_sets(s, d), "click:L").select("itemset", "k", "support")


@query(week_sql() + f", r AS (SELECT *, row_number() OVER (PARTITION BY k ORDER BY support DESC, itemset) AS q FROM heavy) SELECT {SETS} FROM r WHERE q <= 5")
def top_sets_by_k(s, d):
    w = Window.partitionBy("k").orderBy(F.desc("support"), "itemset")
    return week_sets(s, d).withColumn("q", F.row_number().over(w)).filter("q <= 5").select("itemset", "k", "support")


@query(week_sql() + f"SELECT {SETS} FROM heavy ORDER BY support DESC, itemset LIMIT 20")
def top_heavy_sets(s, d):
    return A.top_heavy_sets(week_sets(s, d).select("itemset", "k", "support"), 20)


@query(week_sql() + f"SELECT {SETS} FROM heavy WHERE k = (SELECT max(k) FROM heavy)")
def longest_sets(s, d):
    w = Window.partitionBy()
    return week_sets(s, d).withColumn("most", F.max("k").over(w)).filter("k = most").select("itemset", "k", "support")


@query(week_sql() + "SELECT itemset, support * sw / (1000.0 * k) AS wsup FROM heavy")
def wsup_function(s, d):
    return week_sets(s, d).select("itemset", A.wsup(F.col("support"), F.col("sw"), F.col("k")).alias("wsup"))


@query(week_sql() + """SELECT '{"itemset":"' || itemset || '","k":' || k || ',"support":' || support || '}' AS json FROM heavy""")
def sets_as_json(s, d):
    return week_sets(s, d).select(F.to_json(F.struct("itemset", "k", "support")).alias("json"))


@query(week_sql() + f"SELECT {SETS} FROM heavy WHERE sw * 10 >= 13000 * k AND support >= 200")
def sql_heavy_sets(s, d):
    week_sets(s, d).createOrReplaceTempView("heavy_sets")
    return s.sql("SELECT itemset, k, support FROM heavy_sets WHERE sw * 10 >= 13000 * k AND support >= 200")


@query(week_sql() + ", n AS (SELECT k, count(*) AS n FROM heavy GROUP BY k) SELECT CAST(k AS INTEGER) AS k, CAST(n AS BIGINT) AS n, CAST(coalesce(n - lag(n) OVER (ORDER BY k), 0) AS BIGINT) AS delta FROM n")
def counts_by_minws_delta(s, d):
    n = week_sets(s, d).groupBy("k").agg(F.count("*").alias("n"))
    return n.withColumn("delta", F.coalesce(F.col("n") - F.lag("n").over(Window.orderBy("k")), F.lit(0)).cast("long"))


@query(week_sql() + ", r AS (SELECT itemset, support, sum(support) OVER (ORDER BY support DESC, itemset ROWS UNBOUNDED PRECEDING) AS run, sum(support) OVER () AS total FROM heavy WHERE k = 1) SELECT itemset, run / CAST(total AS DOUBLE) AS share FROM r")
def support_share_cumulative(s, d):
    w = Window.orderBy(F.desc("support"), "itemset").rowsBetween(Window.unboundedPreceding, 0)
    one = week_sets(s, d).filter("k = 1")
    return one.select("itemset", (F.sum("support").over(w) / F.sum("support").over(Window.partitionBy()).cast("double")).alias("share"))


TWO = f"WITH a AS (SELECT itemset, support FROM ({week_sql()} SELECT * FROM heavy)), z AS (SELECT itemset, support FROM ({week_sql(FEW)} SELECT * FROM heavy)) "


def _two(s, d):
    return week_sets(s, d).select("itemset", "support"), week_sets(s, d, FEW).select("itemset", "support")


@query(TWO + "SELECT itemset, CAST(coalesce(a.support, -1) AS BIGINT) AS support_a, CAST(coalesce(z.support, -1) AS BIGINT) AS support_b FROM a FULL JOIN z USING (itemset)")
def compare_mines(s, d):
    return A.compare_mines(*_two(s, d)).fillna(-1)


@query(TWO + "SELECT itemset, CAST(support AS BIGINT) AS support FROM a WHERE itemset NOT IN (SELECT itemset FROM z)")
def sets_lost(s, d):
    a, z = _two(s, d)
    return a.join(z, "itemset", "left_anti")


@query(TWO + "SELECT itemset, CAST(support AS BIGINT) AS support FROM (SELECT * FROM a UNION SELECT * FROM z)")
def mines_union(s, d):
    a, z = _two(s, d)
    return a.unionByName(z).distinct()


@query(TWO + "SELECT itemset, CAST(support AS BIGINT) AS support FROM (SELECT * FROM a INTERSECT SELECT * FROM z)")
def mines_intersect(s, d):
    a, z = _two(s, d)
    return a.intersect(z)


@query(TWO + "SELECT itemset, CAST(support AS BIGINT) AS support FROM (SELECT * FROM a EXCEPT SELECT * FROM z)")
def mines_except(s, d):
    a, z = _two(s, d)
    return a.subtract(z)


# The items of two mines' sets, each as often as it occurs: multisets.
ITEMS = ", ia AS (SELECT unnest(string_split(itemset, '|')) AS item FROM a), iz AS (SELECT unnest(string_split(itemset, '|')) AS item FROM z) "


def _two_items(s, d):
    return [x.select(F.explode(F.split("itemset", r"\|")).alias("item")) for x in _two(s, d)]


def _multiset(kind: str, spark_op):
    sql = TWO + ITEMS + f"SELECT item, CAST(count(*) AS BIGINT) AS n FROM (SELECT item FROM ia {kind} ALL SELECT item FROM iz) GROUP BY item"
    name = f"mines_{kind.lower()}_all"

    @query(sql)
    def run(s, d):
        a, z = _two_items(s, d)
        return spark_op(a, z).groupBy("item").agg(F.count("*").alias("n"))

    SPARK[name], SQL[name] = SPARK.pop("run"), SQL.pop("run")


_multiset("UNION", lambda a, z: a.unionAll(z))
_multiset("INTERSECT", lambda a, z: a.intersectAll(z))
_multiset("EXCEPT", lambda a, z: a.exceptAll(z))


@query(f"WITH {WEEKS}, w AS ({WEEK_W}), n AS (SELECT item, count(*) AS s FROM b GROUP BY item) SELECT item, CAST(rank() OVER (ORDER BY s DESC) AS INTEGER) AS place, CAST(dense_rank() OVER (ORDER BY s // 10 DESC) AS INTEGER) AS step, CAST(ntile(4) OVER (ORDER BY w, item) AS INTEGER) AS quarter FROM n JOIN w USING (item)")
def item_rank_groups(s, d):
    """Items by place, by steps of ten baskets and by quarters of weight; the windows run over the catalogue."""
    counted = pass1.weighted_support(*weeks(s, d))
    place, step = F.rank().over(Window.orderBy(F.desc("s"))), F.dense_rank().over(Window.orderBy(F.floor(F.col("s") / 10).desc()))
    return counted.select("item", place.alias("place"), step.alias("step"), F.ntile(4).over(Window.orderBy("w", "item")).alias("quarter"))


@query()
def distinct_counts_approximate(s, d):
    """Sketched counts beside the exact ones."""
    e = table(s, d, "events")
    sketched = [F.approx_count_distinct(c, 0.02).alias(f"{c}_about") for c in ("user_id", "props")]
    return e.agg(*sketched, F.countDistinct("user_id").alias("user_id"), F.countDistinct("props").alias("props"))


@query(week_sql() + "SELECT itemset, CAST(k AS INTEGER) AS k, CAST(support AS BIGINT) AS support, CAST(sw AS BIGINT) AS sw FROM heavy")
def sql_grow_sets(s, d):
    """The growth as a table function, one partition for each owner."""
    from .functions.sqlapi import register

    register(s)
    prepared = sharded.Prepared(*weeks(s, d), WEEK_T)
    records, owners = sharded.records_for(prepared, prepared.groups(8))
    sharded.task_rows(prepared, records, owners).createOrReplaceTempView("task_rows")
    x = prepared.limits
    return s.sql(f"SELECT * FROM grow_sets(TABLE(task_rows) PARTITION BY (grp), {x.min_sup}L, {x.min_wt}L, {x.num}L, {x.den}L)")


@query(week_sql() + ", i AS (SELECT k, unnest(string_split(itemset, '|')) AS item FROM heavy), n AS (SELECT item, count(*) AS s FROM b GROUP BY item) SELECT i.item, CAST(any_value(n.s) AS BIGINT) AS s, CAST(count(*) AS BIGINT) AS sets FROM i JOIN n USING (item) GROUP BY i.item")
def sql_views(s, d):
    """In how many heavy sets each candidate is, from the views."""
    from .functions.sqlapi import views

    prepared = sharded.Prepared(*weeks(s, d), WEEK_T)
    views(prepared, sharded.grown(prepared))
    return s.sql("SELECT t.item, any_value(t.s) AS s, count(*) AS sets FROM (SELECT explode(split(itemset, '[|]')) AS item FROM heavy_sets) x JOIN item_table t ON t.item = x.item GROUP BY t.item")


@query(f"WITH {WEEKS}, i AS (SELECT tid FROM b WHERE item IN ('click:L', 'view:M') GROUP BY tid HAVING count(*) = 2) SELECT tid FROM i")
def baskets_holding_set(s, d):
    return A.with_items(L.user_weeks(s, d), ["click:L", "view:M"]).select("tid")


@query(f"WITH {WEEKS}, g AS (SELECT unnest(['click:L|view:M', 'purchase:H', 'no:X|view:M']) AS itemset), c AS (SELECT itemset, tid FROM g, b WHERE list_contains(string_split(itemset, '|'), item) GROUP BY itemset, tid HAVING count(*) = len(string_split(any_value(itemset), '|'))) SELECT g.itemset, CAST(count(c.tid) AS BIGINT) AS support FROM g LEFT JOIN c ON c.itemset = g.itemset GROUP BY g.itemset")
def support_of_sets(s, d):
    sets = s.sql("SELECT explode(array('click:L|view:M', 'purchase:H', 'no:X|view:M')) AS itemset")
    return A.support_of(L.user_weeks(s, d), sets)


@query(week_sql() + """, fs AS (SELECT array_to_string(list_sort(string_split(key, '|')), '|') AS itemset, support FROM f),
    h AS (SELECT itemset, support, string_split(itemset, '|') AS x, k FROM heavy WHERE k > 1),
    r AS (SELECT itemset, support, k, x, unnest(range(1, CAST(2 ** k - 1 AS BIGINT))) AS mask FROM h),
    t AS (SELECT support, array_to_string(list_filter(x, lambda e, i: (mask >> (i - 1)) & 1 = 1), '|') AS antecedent, array_to_string(list_filter(x, lambda e, i: (mask >> (i - 1)) & 1 = 0), '|') AS consequent FROM r)
    SELECT antecedent, consequent, CAST(t.support AS BIGINT) AS support, t.support / CAST(a.support AS DOUBLE) AS confidence, CAST(t.support AS DOUBLE) * (SELECT count(DISTINCT tid) FROM b) / (a.support * z.support) AS lift
    FROM t JOIN fs a ON a.itemset = antecedent JOIN fs z ON z.itemset = consequent WHERE t.support / CAST(a.support AS DOUBLE) >= 0.5""")
def rules_weeks(s, d):
    """Rules from heavy sets of every length; antecedents need not be heavy."""
    b = L.user_weeks(s, d)
    return A.weighted_rules(week_sets(s, d), b, b.count(), 0.5)


@query(f"WITH {WEEKS}, w AS ({WEEK_W}) SELECT CAST(0 AS BIGINT) AS null_items, CAST(0 AS BIGINT) AS items_with_separator, CAST(count(*) FILTER (w < 0) AS BIGINT) AS negative_weights, CAST(count(*) FILTER (w IS NULL) AS BIGINT) AS null_weights, CAST(0 AS BIGINT) AS items_without_weight FROM w")
def validation_counts(s, d):
    return A.validate(*weeks(s, d))


@query("SELECT DISTINCT p_name AS item FROM part WHERE p_name NOT LIKE 'blue%'")
def items_without_weight(s, d):
    part = table(s, d, "part").select(F.col("p_name").alias("item")).distinct()
    return part.join(part.filter(F.col("item").startswith("blue")), "item", "left_anti")


# --- joins in time


@query("SELECT b.lo, CAST(count(*) AS BIGINT) AS orders FROM orders JOIN (SELECT unnest([1, 11, 21]) AS lo) b ON day(o_orderdate) >= b.lo AND day(o_orderdate) < b.lo + 5 GROUP BY b.lo")
def orders_in_bands(s, d):
    """Days that fall into bands, by the ten days they share."""
    bands = s.sql("SELECT explode(array(1, 11, 21)) AS lo").withColumn("ten", F.floor((F.col("lo") - 1) / 10))
    days = table(s, d, "orders").select(F.dayofmonth("o_orderdate").alias("day")).withColumn("ten", F.floor((F.col("day") - 1) / 10))
    return days.join(F.broadcast(bands), "ten").filter("day >= lo and day < lo + 5").groupBy("lo").agg(F.count("*").alias("orders"))


@query("SELECT p.event_id AS tid, CAST(count(DISTINCT e.event_type) AS BIGINT) AS types FROM events p JOIN events e ON e.user_id = p.user_id AND e.ts >= p.ts - INTERVAL 6 HOUR AND e.ts <= p.ts WHERE p.event_type = 'purchase' GROUP BY p.event_id")
def baskets_around_purchase(s, d):
    """What a user did in the six hours before a purchase; both sides meet by user and six-hour block."""
    e = table(s, d, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    six = 6 * 3600 * 10**6
    block = F.floor(F.col("t") / six)
    p = e.filter("event_type = 'purchase'").select(F.col("event_id").alias("tid"), "user_id", F.col("t").alias("at"), F.explode(F.array(block, block - 1)).alias("block"))
    other = e.select("user_id", "event_type", "t", block.alias("block"))
    return p.join(other, ["user_id", "block"]).filter((F.col("t") <= F.col("at")) & (F.col("t") >= F.col("at") - six)).groupBy("tid").agg(F.countDistinct("event_type").alias("types"))


PRICE = "SELECT p_brand, date_trunc('month', l_shipdate) AS since, CAST(floor(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) / sum(CAST(l_quantity AS BIGINT))) AS BIGINT) AS w FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1, 2"


@query(f"""WITH v AS ({PRICE}), o AS (SELECT o_orderkey, o_orderdate AS at, p_brand FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey)
    SELECT o.o_orderkey, o.p_brand, v.w FROM o ASOF LEFT JOIN v ON o.p_brand = v.p_brand AND o.at >= v.since""")
def weights_asof_order(s, d):
    """Every order's brands with the price that was the latest at its date."""
    line, part = table(s, d, "lineitem"), table(s, d, "part").select("p_partkey", "p_brand")
    sold = line.join(part, F.col("l_partkey") == F.col("p_partkey"))
    price = sold.groupBy("p_brand", F.date_trunc("month", "l_shipdate").cast("timestamp_ntz").alias("since")).agg(F.floor(F.sum(F.round(F.col("l_extendedprice") * 100).cast("long")) / F.sum(F.col("l_quantity").cast("long"))).cast("long").alias("w"))
    orders = table(s, d, "orders").select("o_orderkey", F.col("o_orderdate").alias("at"))
    rows = orders.join(sold.select("l_orderkey", "p_brand"), F.col("o_orderkey") == F.col("l_orderkey")).select("o_orderkey", "at", "p_brand")
    return A.asof(rows, price, "p_brand", "at", "since", "w").select("o_orderkey", "p_brand", "w")


@query("SELECT event_id, CAST(coalesce(epoch_us(ts) - epoch_us(lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id)), -1) AS BIGINT) AS gap FROM events")
def event_gaps(s, d):
    e = table(s, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    gap = F.col("t") - F.lag("t").over(Window.partitionBy("user_id").orderBy("t", "event_id"))
    return e.select("event_id", F.coalesce(gap, F.lit(-1)).cast("long").alias("gap"))


@query("WITH n AS (SELECT event_type, CAST(date_trunc('day', ts) AS DATE) AS day, count(*) AS n FROM events GROUP BY 1, 2) SELECT event_type, CAST(day AS VARCHAR) AS day, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW) AS BIGINT) AS n7 FROM n")
def item_support_7d(s, d):
    n = table(s, d, "events").groupBy("event_type", F.to_date("ts").alias("day")).agg(F.count("*").alias("n"))
    w = Window.partitionBy("event_type").orderBy(F.unix_date("day")).rangeBetween(-6, 0)
    return n.select("event_type", F.col("day").cast("string").alias("day"), F.sum("n").over(w).alias("n7"))


# --- windows of a stream, as a batch


@query("SELECT user_id, CAST(epoch_us(ts) // 86400000000 AS BIGINT) AS day, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS items FROM events GROUP BY 1, 2")
def window_baskets_tumbling(s, d):
    from .streaming.baskets import window_baskets

    out = window_baskets(table(s, d, "events"), "1 day")
    return out.select("user_id", F.floor(F.unix_micros("start") / 86400000000).alias("day"), F.array_join("items", ",").alias("items"))


@query("WITH e AS (SELECT user_id, event_type, unnest([epoch_us(ts) // 43200000000, epoch_us(ts) // 43200000000 - 1]) AS half FROM events) SELECT user_id, CAST(half AS BIGINT) AS half, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS items FROM e GROUP BY 1, 2")
def window_baskets_sliding(s, d):
    from .streaming.baskets import window_baskets

    out = window_baskets(table(s, d, "events"), "1 day", "12 hours")
    return out.select("user_id", F.floor(F.unix_micros("start") / 43200000000).alias("half"), F.array_join("items", ",").alias("items"))


@query("WITH g AS (SELECT user_id, ts, event_type, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events), r AS (SELECT user_id, ts, event_type, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS run FROM g) SELECT user_id, CAST(epoch_us(min(ts)) AS BIGINT) AS start, array_to_string(list_sort(list(DISTINCT event_type)), ',') AS items FROM r GROUP BY user_id, run")
def session_baskets(s, d):
    from .streaming.baskets import sessions

    return sessions(table(s, d, "events"), "6 hours").select("user_id", F.unix_micros("start").alias("start"), F.array_join("items", ",").alias("items"))


@query("SELECT event_type AS item, CAST(epoch_us(ts) // 86400000000 AS BIGINT) AS day, CAST(count(*) AS BIGINT) AS s FROM events GROUP BY 1, 2")
def stream_item_support(s, d):
    from .streaming.baskets import item_support_by_window

    return item_support_by_window(table(s, d, "events"), "1 day").select("item", F.floor(F.unix_micros("start") / 86400000000).alias("day"), "s")


@query()
def rare_item_compare(s, d):
    """One high and one low support threshold, thresholds of each item's own, and heavy sets: how many sets each finds, and how many hold a rare item."""
    from .plans import baselines

    b = L.customer_profiles(s, d)
    m = b.count()
    w = W.weights_idf(pass1.item_support(b), 1000, 2000)
    rare = pass1.item_support(b).filter(F.col("s") < m // 10).select("item")
    mis = pass1.item_support(b).select("item", F.greatest(F.lit(max(3, m // 50)).cast("long"), F.floor(F.col("s") * 4 / 5).cast("long")).alias("mis"))
    found = {
        "high_support": baselines.plain_frequent(b, m // 5).select("itemset"),
        "low_support": baselines.plain_frequent(b, max(3, m // 50)).select("itemset"),
        "own_thresholds": baselines.multi_minsup(b, mis).select("itemset"),
        "heavy_sets": sharded.cutoff_growth_sharded(b, w, Thresholds(0.02, 1.4, 0.04, "frac", 3)).select("itemset"),
    }
    out = None
    for name, sets in found.items():
        held = sets.withColumn("item", F.explode(F.split("itemset", r"\|"))).join(rare, "item", "left_semi").select("itemset").distinct()
        row = sets.agg(F.count("*").alias("sets")).crossJoin(held.agg(F.count("*").alias("with_rare_item"))).select(F.lit(name).alias("model"), "sets", "with_rare_item")
        out = row if out is None else out.union(row)
    return out


@query(f"WITH {WEEKS} SELECT x.item || '|' || y.item AS itemset, 2 AS k, CAST(count(*) AS BIGINT) AS support FROM b x JOIN b y ON x.tid = y.tid AND x.item < y.item GROUP BY 1 UNION ALL SELECT item, 1, CAST(count(*) AS BIGINT) FROM b GROUP BY item")
def subsets_table(s, d):
    """Supports of all sets of one and two items through the table function."""
    from .functions.sqlapi import register

    register(s)
    L.user_weeks(s, d).createOrReplaceTempView("week_baskets")
    return s.sql("SELECT f.itemset, f.k, count(*) AS support FROM week_baskets b, LATERAL set_subsets(b.items, 2) f GROUP BY f.itemset, f.k")


@query(week_sql() + "SELECT itemset, support * sw / (1000.0 * k) AS wsup FROM heavy")
def wsup_sql_function(s, d):
    from .functions.sqlapi import register

    register(s)
    week_sets(s, d).createOrReplaceTempView("heavy_sets")
    return s.sql("SELECT itemset, weighted_support(support, sw, k) AS wsup FROM heavy_sets")


def queries() -> dict:
    return dict(SPARK)


def oracle_sql() -> dict:
    return dict(SQL)
