"""DuckDB SQL for the queries. Mining is a recursive query over (pattern, basket) rows, from heavy to light."""

from __future__ import annotations

from .model import MILLI, Thresholds, exact

WEIGHT_FIELDS = "CAST(k AS INTEGER) AS k, CAST(support AS BIGINT) AS support, CAST(sw AS BIGINT) AS sw, sw / (1000.0 * k) AS weight"


def hashed(item: str, lo: int, hi: int) -> str:
    return f"({lo} + CAST('0x' || substr(md5({item}), 1, 6) AS BIGINT) % {hi - lo + 1})"


def random_weights(lo: int, hi: int) -> str:
    return f"SELECT DISTINCT item, {hashed('item', lo, hi)} AS w FROM b"


def idf_weights(lo: int, hi: int) -> str:
    return f"""SELECT item, CAST({lo} + floor(round(CASE WHEN mx > mn THEN round(ln(mx / s), 9) / round(ln(mx / mn), 9) ELSE 0 END * {hi - lo}, 6)) AS BIGINT) AS w
        FROM (SELECT item, CAST(count(*) AS DOUBLE) AS s, CAST(max(count(*)) OVER () AS DOUBLE) AS mx, CAST(min(count(*)) OVER () AS DOUBLE) AS mn FROM b GROUP BY item)"""


def limits_sql(t: Thresholds) -> str:
    """One row: ms, mw, and num, den with s * sw * den >= num * k."""
    sup, wt, ws = exact(t.min_sup), exact(t.min_wt) * MILLI, exact(t.min_ws)
    m = "(SELECT count(DISTINCT tid) FROM b)" if t.unit == "frac" else "1"
    least = -(-wt.numerator // wt.denominator)
    return f"SELECT greatest({t.floor}, ({sup.numerator} * {m} + {sup.denominator - 1}) // {sup.denominator}) AS ms, {least} AS mw, {ws.numerator * MILLI} * {m} AS num, {ws.denominator} AS den"


def mined(baskets: str, weights: str, t: Thresholds, closed: bool = False, before: str = "", start: str = "true") -> str:
    """Heavy sets of the baskets (tid, item). ``closed`` prunes by the heaviness of prefixes too; without it only by support."""
    prune = "s >= l.ms" + (" AND sw >= l.mw * k AND CAST(s AS BIGINT) * sw * l.den >= l.num * k" if closed else "")
    return f"""
        WITH RECURSIVE {before}
        b AS (SELECT DISTINCT tid, item FROM ({baskets}) WHERE item IS NOT NULL),
        w AS ({weights}),
        l AS ({limits_sql(t)}),
        c AS (SELECT *, row_number() OVER (ORDER BY w, s DESC, item) AS r FROM (SELECT b.item, w.w, count(*) AS s FROM b JOIN w ON b.item = w.item GROUP BY b.item, w.w), l WHERE s >= l.ms),
        e AS (SELECT b.tid, c.item, c.w, c.r, c.s FROM b JOIN c ON b.item = c.item),
        g(tid, key, r, sw, k, s) AS (
            SELECT tid, item, r, w, 1, s FROM (SELECT e.tid, e.item, e.r, e.w, e.w AS sw, 1 AS k, e.s FROM e WHERE {start}), l WHERE {prune}
            UNION ALL
            SELECT tid, key, r, sw, k, s FROM (
                SELECT g.tid, g.key || '|' || e.item AS key, e.r, g.sw + e.w AS sw, g.k + 1 AS k, count(*) OVER (PARTITION BY g.key, e.r) AS s
                FROM g JOIN e ON e.tid = g.tid AND e.r < g.r
            ), l WHERE {prune}
        ),
        f AS (SELECT key, k, sw, any_value(s) AS support FROM g GROUP BY key, k, sw),
        heavy AS (SELECT array_to_string(list_sort(string_split(key, '|')), '|') AS itemset, k, support, sw FROM f, l
            WHERE sw >= l.mw * k AND CAST(support AS BIGINT) * sw * l.den >= l.num * k)
        """


def heavy_sql(baskets: str, weights: str, t: Thresholds, closed: bool = False, before: str = "") -> str:
    return mined(baskets, weights, t, closed, before) + f"SELECT itemset, {WEIGHT_FIELDS} FROM heavy"


def own_thresholds(baskets: str, threshold: str) -> str:
    """Sets that reach the lowest of their items' thresholds: grown from the item of lowest threshold, which then holds for all."""
    return f"""
        WITH RECURSIVE b AS (SELECT DISTINCT tid, item FROM ({baskets}) WHERE item IS NOT NULL),
        m AS (SELECT *, row_number() OVER (ORDER BY mis, item) AS r FROM (SELECT item, {threshold} AS mis, count(*) AS s FROM b GROUP BY item)),
        e AS (SELECT b.tid, m.* FROM b JOIN m ON b.item = m.item),
        g(tid, key, r, mis, k, s) AS (
            SELECT tid, item, r, mis, 1, s FROM e WHERE s >= mis
            UNION ALL
            SELECT tid, key, r, mis, k, s FROM (
                SELECT g.tid, g.key || '|' || e.item AS key, e.r, g.mis, g.k + 1 AS k, count(*) OVER (PARTITION BY g.key, e.r) AS s
                FROM g JOIN e ON e.tid = g.tid AND e.r > g.r
            ) WHERE s >= mis
        )
        SELECT array_to_string(list_sort(string_split(key, '|')), '|') AS itemset, CAST(any_value(k) AS INTEGER) AS k, CAST(any_value(s) AS BIGINT) AS support FROM g GROUP BY key"""


NAMES = "SELECT l_orderkey AS tid, p_name AS item FROM lineitem JOIN part ON l_partkey = p_partkey"
KEYS = "SELECT l_orderkey AS tid, CAST(l_partkey AS VARCHAR) AS item FROM lineitem JOIN part ON l_partkey = p_partkey"
BRANDTYPES = "SELECT l_orderkey AS tid, p_brand || '/' || p_type AS item FROM lineitem JOIN part ON l_partkey = p_partkey"
BRANDTYPE_PRICES = "SELECT p_brand || '/' || p_type AS item, CAST(sum(CAST(round(p_retailprice * 100) AS BIGINT)) // (count(*) * 100) AS BIGINT) AS w FROM part GROUP BY 1"
PROFILES = """
    SELECT c_custkey AS tid, unnest(['seg=' || c_mktsegment, 'nat=' || c_nationkey]) AS item FROM customer
    UNION ALL SELECT o_custkey, unnest(['st=' || o_orderstatus, CASE WHEN o_orderpriority LIKE '1%' THEN 'pr=' || o_orderpriority END, CASE WHEN o_totalprice > 400000 THEN 'big' END]) FROM orders
    UNION ALL SELECT o_custkey, unnest([CASE WHEN l_quantity > 45 THEN 'rf=' || l_returnflag END, 'brand=' || p_brand])
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey WHERE l_quantity > 40"""
ATTRIBUTES = """
    SELECT row_number() OVER () AS tid, unnest(['rf=' || l_returnflag, 'ls=' || l_linestatus, 'disc=' || CASE WHEN l_discount < 0.05 THEN 'lo' ELSE 'hi' END,
        'tax=' || CASE WHEN l_tax < 0.04 THEN 'lo' ELSE 'hi' END, 'qty=' || CAST(floor((l_quantity - 1) / 10) AS INTEGER), 'type=' || p_type, 'prio=' || o_orderpriority,
        'st=' || o_orderstatus, 'seg=' || c_mktsegment, 'reg=' || r_name, 'year=' || year(o_orderdate),
        'lag=' || CASE WHEN date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) > 60 THEN 'long' ELSE 'short' END]) AS item
    FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey
    JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"""
EMBEDDING = "SELECT vec_id AS tid, 'd' || d AS item FROM (SELECT vec_id, unnest(embedding) AS x, generate_subscripts(embedding, 1) - 1 AS d FROM embeddings) WHERE x > CAST(0.1 AS FLOAT)"
WEEKS = "SELECT user_id * 10 + day(ts) // 7 AS tid, event_type || ':' || CASE WHEN value < 15 THEN 'L' WHEN value < 60 THEN 'M' ELSE 'H' END AS item FROM events"


def token_sql(lang: str | None) -> str:
    where = f" WHERE lang = '{lang}'" if lang else ""
    letters = "[a-z]+" if lang else "[a-zß-ɏ]+"
    return f"SELECT doc_id AS tid, unnest(regexp_extract_all(lower(text), '{letters}')) AS item FROM documents{where}"


TURNS = "SELECT conv_id * 1000 + turn AS tid, unnest(regexp_extract_all(lower(text), '[a-z]+')) AS item FROM conversations"


def top_sql(tokens: str, n: int = 1000) -> str:
    """tok (with repeats) and top (item, tf, df) as leading common tables."""
    return f"tok AS ({tokens}), top AS (SELECT item, count(*) AS tf, count(DISTINCT tid) AS df FROM tok GROUP BY item ORDER BY df DESC, item LIMIT {n}), "


TOP_BASKETS = "SELECT tid, item FROM tok WHERE item IN (SELECT item FROM top)"


def tfidf_weights(lo: int, hi: int) -> str:
    return f"""SELECT item, CAST({lo} + floor(round(CASE WHEN b1 > a1 THEN (round(x, 9) - round(a1, 9)) / (round(b1, 9) - round(a1, 9)) ELSE 0 END * {hi - lo}, 6)) AS BIGINT) AS w
        FROM (SELECT item, x, min(x) OVER () AS a1, max(x) OVER () AS b1 FROM (SELECT item, tf / df * ln((SELECT count(DISTINCT tid) FROM tok) / df) AS x FROM top))"""


def workload_sql() -> dict[str, tuple[str, str, bool, str]]:
    """name: (baskets, weights, closed, leading tables). Only where support alone leaves too many sets are prefixes trusted."""
    idf_top = idf_weights(1000, 2000)
    return {
        "names_1_2": (NAMES, random_weights(1000, 2000), False, ""),
        "names_01_05": (NAMES, random_weights(100, 500), False, ""),
        "names_05_1": (NAMES, random_weights(500, 1000), False, ""),
        "names_2_4": (NAMES, random_weights(2000, 4000), False, ""),
        "names_4_6": (NAMES, random_weights(4000, 6000), False, ""),
        "part_keys": (KEYS, random_weights(2000, 4000), False, ""),
        "attr_rows": (ATTRIBUTES, random_weights(1000, 2000), False, ""),
        "attr_rows_4_6": (ATTRIBUTES, random_weights(4000, 6000), False, ""),
        "profile_idf": (PROFILES, idf_weights(1000, 2000), False, ""),
        "profile_random": (PROFILES, random_weights(1000, 2000), False, ""),
        "words_all": (TOP_BASKETS, tfidf_weights(2000, 4000), False, top_sql(token_sql(None))),
        "words_en": (TOP_BASKETS, tfidf_weights(2000, 4000), False, top_sql(token_sql("en"))),
        "words_en_idf": (TOP_BASKETS, idf_top, True, top_sql(token_sql("en"))),
        "brandtype_price": (BRANDTYPES, BRANDTYPE_PRICES, False, ""),
        "embedding_dims": (EMBEDDING, random_weights(1000, 2000), False, ""),
        "user_weeks": (WEEKS, random_weights(1000, 2000), False, ""),
        "turns": (TOP_BASKETS, idf_top, False, top_sql(TURNS)),
    }
