"""The experiments' workloads on the given tables: baskets, weights and thresholds by name.

A workload's baskets are written once: the joins that make them run once, whatever reads them after.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import weights as W
from ..model import Thresholds
from ..operators.candidates import item_support
from ..operators.encode import baskets_from
from ..sources.tables import read_table
from ..storage import written

TOP_WORDS = 1000


def _items_of(baskets: DataFrame) -> DataFrame:
    return baskets.select(F.explode("items").alias("item"))


def order_names(spark: SparkSession, sf_dir: str, column: str = "p_name") -> DataFrame:
    """Orders as baskets of their parts' names (or keys, brands, types)."""
    lines = read_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    if column == "l_partkey":
        return baskets_from(lines, "l_orderkey", "l_partkey")
    parts = read_table(spark, sf_dir, "part").select("p_partkey", column)
    return baskets_from(lines.join(parts, F.col("l_partkey") == F.col("p_partkey")), "l_orderkey", column)


def order_brandtypes(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = read_table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey")
    parts = read_table(spark, sf_dir, "part").select("p_partkey", F.concat_ws("/", "p_brand", "p_type").alias("item"))
    return baskets_from(lines.join(parts, F.col("l_partkey") == F.col("p_partkey")), "l_orderkey", "item")


def brandtype_prices(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = read_table(spark, sf_dir, "part").select(F.concat_ws("/", "p_brand", "p_type").alias("item"), F.round(F.col("p_retailprice") * 100).cast("long").alias("cents"))
    return part.groupBy("item").agg(F.floor(F.sum("cents") / (F.count("*") * 100)).cast("long").alias("w"))


def attribute_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items as baskets of twelve attribute=value items; the id is made, as line numbers are not unique."""
    line, order = read_table(spark, sf_dir, "lineitem"), read_table(spark, sf_dir, "orders")
    customer, nation, region, part = (read_table(spark, sf_dir, t) for t in ("customer", "nation", "region", "part"))
    rows = line.join(order, F.col("l_orderkey") == F.col("o_orderkey")).join(part.select("p_partkey", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    where = customer.join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(region, F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", "c_mktsegment", "r_name")
    rows = rows.join(where, F.col("o_custkey") == F.col("c_custkey"))
    parts = {
        "rf": F.col("l_returnflag"), "ls": F.col("l_linestatus"),
        "disc": F.when(F.col("l_discount") < 0.05, "lo").otherwise("hi"), "tax": F.when(F.col("l_tax") < 0.04, "lo").otherwise("hi"),
        "qty": F.floor((F.col("l_quantity") - 1) / 10).cast("int"), "type": F.col("p_type"), "prio": F.col("o_orderpriority"), "st": F.col("o_orderstatus"),
        "seg": F.col("c_mktsegment"), "reg": F.col("r_name"), "year": F.year("o_orderdate"), "lag": F.when(F.datediff("l_shipdate", "o_orderdate") > 60, "long").otherwise("short"),
    }
    items = F.array(*[F.concat(F.lit(f"{k}="), v.cast("string")) for k, v in parts.items()])
    return rows.select(F.monotonically_increasing_id().alias("tid"), F.array_compact(items).alias("items"))


def customer_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    customer, order, line = (read_table(spark, sf_dir, t) for t in ("customer", "orders", "lineitem"))
    part = read_table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    own = customer.select(F.col("c_custkey").alias("tid"), F.explode(F.array(F.concat(F.lit("seg="), "c_mktsegment"), F.concat(F.lit("nat="), F.col("c_nationkey").cast("string")))).alias("item"))
    by_order = order.select(F.col("o_custkey").alias("tid"), F.explode(F.array_compact(F.array(F.concat(F.lit("st="), "o_orderstatus"), F.when(F.col("o_orderpriority").startswith("1"), F.concat(F.lit("pr="), "o_orderpriority")), F.when(F.col("o_totalprice") > 400000, F.lit("big"))))).alias("item"))
    lines = line.filter("l_quantity > 40").join(order.select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey")).join(part, F.col("l_partkey") == F.col("p_partkey"))
    by_line = lines.select(F.col("o_custkey").alias("tid"), F.explode(F.array_compact(F.array(F.when(F.col("l_quantity") > 45, F.concat(F.lit("rf="), "l_returnflag")), F.concat(F.lit("brand="), "p_brand")))).alias("item"))
    return baskets_from(own.union(by_order).union(by_line), "tid", "item")


def words(spark: SparkSession, sf_dir: str, lang: str | None = "en") -> DataFrame:
    """(tid, item) with repeats: words of letters a to z; with no language, runs of letters from U+00DF to U+024F belong as well."""
    docs = read_table(spark, sf_dir, "documents").select("doc_id", "lang", F.lower("text").alias("t"))
    if lang:
        docs = docs.filter(F.col("lang") == lang)
    letters = "([a-z]+)" if lang else "([a-zß-ɏ]+)"
    return docs.select(F.col("doc_id").alias("tid"), F.explode(F.regexp_extract_all("t", F.lit(letters))).alias("item"))


def word_counts(tokens: DataFrame) -> DataFrame:
    return tokens.groupBy("item").agg(F.count("*").alias("tf"), F.countDistinct("tid").alias("df"))


def top_words(tokens: DataFrame, n: int = TOP_WORDS) -> DataFrame:
    """The n words of most texts, ties by the word: a top-k table."""
    return word_counts(tokens).orderBy(F.desc("df"), "item").limit(n)


def text_baskets(tokens: DataFrame, n: int = TOP_WORDS) -> tuple[DataFrame, DataFrame]:
    """Texts as baskets of the top words, and the words' counts."""
    top = written(top_words(tokens, n))
    return written(baskets_from(tokens.join(F.broadcast(top.select("item")), "item"), "tid", "item")), top  # n words


def text_total(tokens: DataFrame) -> DataFrame:
    """One row m: texts with a word."""
    return tokens.agg(F.countDistinct("tid").alias("m"))


def embedding_dims(spark: SparkSession, sf_dir: str, above: float = 0.1) -> DataFrame:
    rows = read_table(spark, sf_dir, "embeddings").select("vec_id", F.posexplode("embedding").alias("d", "x"))
    return baskets_from(rows.filter(F.col("x") > F.lit(above).cast("float")).withColumn("item", F.concat(F.lit("d"), F.col("d").cast("string"))), "vec_id", "item")


def user_weeks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Users' 7-day blocks of a month as baskets of event type and value band."""
    e = read_table(spark, sf_dir, "events")
    band = F.when(F.col("value") < 15, "L").when(F.col("value") < 60, "M").otherwise("H")
    rows = e.select((F.col("user_id") * 10 + F.floor(F.dayofmonth("ts") / 7)).alias("tid"), F.concat("event_type", F.lit(":"), band).alias("item"))
    return baskets_from(rows, "tid", "item")


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(tid, item) with repeats: words of conversation turns."""
    rows = read_table(spark, sf_dir, "conversations").select((F.col("conv_id") * 1000 + F.col("turn")).alias("tid"), F.lower("text").alias("t"))
    return rows.select("tid", F.explode(F.regexp_extract_all("t", F.lit("([a-z]+)"))).alias("item"))


def page_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read_table(spark, sf_dir, "pages").select(F.col("page_id").alias("tid"), F.lower(F.regexp_replace("html", "<[^>]*>", " ")).alias("t"))
    return rows.select("tid", F.explode(F.regexp_extract_all("t", F.lit("([a-z]+)"))).alias("item"))


def _random(baskets: Callable, lo: int, hi: int) -> Callable:
    def made(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
        b = written(baskets(spark, sf_dir))
        return b, W.weights_random(_items_of(b), lo, hi)

    return made


def _texts(lang: str | None, scheme: str, lo: int, hi: int) -> Callable:
    def made(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
        tokens = written(words(spark, sf_dir, lang))
        b, top = text_baskets(tokens)
        if scheme == "tfidf":
            return b, W.weights_tfidf(top, text_total(tokens), lo, hi)
        return b, W.weights_idf(top.select("item", F.col("df").alias("s")), lo, hi)

    return made


def _profile_idf(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    b = written(customer_profiles(spark, sf_dir))
    return b, W.weights_idf(item_support(b), 1000, 2000)


def _turn_idf(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    b, top = text_baskets(written(turns(spark, sf_dir)))
    return b, W.weights_idf(top.select("item", F.col("df").alias("s")), 1000, 2000)


def _page_idf(spark: SparkSession, sf_dir: str) -> tuple[DataFrame, DataFrame]:
    b, top = text_baskets(written(page_terms(spark, sf_dir)))
    return b, W.weights_idf(top.select("item", F.col("df").alias("s")), 1000, 2000)


def _share(s: float, w: float, ws: float, floor: int = 3) -> Thresholds:
    return Thresholds(s, w, ws, "frac", floor)


#: name: (baskets and weights, thresholds)
WORKLOADS: dict[str, tuple[Callable, Thresholds]] = {
    "names_1_2": (_random(order_names, 1000, 2000), _share(0.003, 1.2, 0.0042)),
    "names_01_05": (_random(order_names, 100, 500), _share(0.003, 0.12, 0.00042)),
    "names_05_1": (_random(order_names, 500, 1000), _share(0.003, 0.6, 0.0021)),
    "names_2_4": (_random(order_names, 2000, 4000), _share(0.003, 2.4, 0.0084)),
    "names_4_6": (_random(order_names, 4000, 6000), _share(0.003, 4.4, 0.0168)),
    "part_keys": (_random(lambda s, d: order_names(s, d, "l_partkey"), 2000, 4000), _share(0.0002, 2.0, 0.0005)),
    "attr_rows": (_random(attribute_rows, 1000, 2000), _share(0.05, 1.3, 0.08)),
    "attr_rows_4_6": (_random(attribute_rows, 4000, 6000), _share(0.05, 4.5, 0.3)),
    "profile_idf": (_profile_idf, _share(0.02, 1.2, 0.15)),
    "profile_random": (_random(customer_profiles, 1000, 2000), _share(0.05, 1.2, 0.2)),
    "words_all": (_texts(None, "tfidf", 2000, 4000), _share(0.3, 2.1, 1.0)),
    "words_en": (_texts("en", "tfidf", 2000, 4000), _share(0.5, 1.3, 1.2)),
    "words_en_idf": (_texts("en", "idf", 1000, 2000), _share(0.3, 1.0, 0.6)),
    "brandtype_price": (lambda s, d: (written(order_brandtypes(s, d)), brandtype_prices(s, d)), _share(0.0005, 0.94, 0.0005)),
    "embedding_dims": (_random(embedding_dims, 1000, 2000), _share(0.05, 1.3, 0.1)),
    "user_weeks": (_random(user_weeks, 1000, 2000), _share(0.1, 1.2, 0.2)),
    "turns": (_turn_idf, _share(0.1, 1.0, 0.15)),
    "pages": (_page_idf, _share(0.4, 1.12, 0.46)),
}
