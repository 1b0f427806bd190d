"""The registered queries of this subpackage, and the SQL that checks them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_warc_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .warc import round_trip

    return round_trip(_table(spark, sf_dir, "pages")).drop("url", "record_bytes")


def op2_language_profiles(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .language import identify

    return identify(_table(spark, sf_dir, "documents"))


def op3_ring_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .sharding import shard_documents

    return shard_documents(_table(spark, sf_dir, "documents"))


def op4_media_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .media import text_media

    rows = text_media(_table(spark, sf_dir, "documents"))
    return rows.withColumn("feature", F.concat_ws(",", F.transform("fingerprint", lambda x: F.lower(F.hex(x))))).drop("fingerprint")


def op5_bin_completion(spark: SparkSession, sf_dir: str) -> DataFrame:
    from heavysets import _tokenizer_assets

    from .packing import pack_documents

    return pack_documents(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op6_cube_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .mixing import mix

    return mix(_table(spark, sf_dir, "documents")).drop("mark")


def op7_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .neardup import near_duplicates

    return near_duplicates(_table(spark, sf_dir, "documents"), k=3, percent=85)


def op8_repeated_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .substrings import repeated_spans

    return repeated_spans(_table(spark, sf_dir, "documents"))


def op9_vector_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    from .vectors import vector_links

    return vector_links(_table(spark, sf_dir, "embeddings"))


def op10_token_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    from heavysets import _tokenizer_assets

    from .records import tokenize_to_records

    return tokenize_to_records(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"))


def mix_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """What ``op6_cube_mix`` aims at, without the mix itself: size, source_size and target of each document."""
    from .common import word_count
    from .mixing import targets

    rows = _table(spark, sf_dir, "documents").select("doc_id", "source", word_count("text").alias("size"))
    plan = targets(rows).select(F.col("source").alias("_source"), "source_size", "target")
    return rows.join(plan, F.col("source").eqNullSafe(F.col("_source"))).select("doc_id", "size", "source_size", F.round("target", 3).alias("target"))


def shard_loads(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rows and slots of each shard of ``op3_ring_shards``, and the digests of what all of them hold."""
    rows = op3_ring_shards(spark, sf_dir)
    return rows.groupBy("shard").agg(F.count("*").alias("n"), F.min("slot").alias("first"), F.max("slot").alias("last"), F.countDistinct("slot").alias("slots"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    found = {name: f for name, f in globals().items() if name.startswith("op") and callable(f)}
    return found | {"mix_targets": mix_targets, "shard_loads": shard_loads}


def oracle_sql() -> dict[str, str]:
    return {
        "op1_warc_chain": """
            WITH p AS (SELECT page_id, url, encode(coalesce(html, '')) AS body FROM pages),
            d AS (SELECT page_id, url, octet_length(body) AS n, sha256(body) AS h FROM p),
            w AS (SELECT *, min(page_id) OVER (PARTITION BY h) AS first FROM d)
            SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, h AS payload_digest,
                   CASE WHEN n >= 100 AND first <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
                   CASE WHEN n >= 100 AND first <> page_id THEN first END AS refers_to
            FROM w
        """,
        "op7_near_duplicates": r"""
            WITH RECURSIVE d AS (
                SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
            ),
            s AS (
                SELECT DISTINCT doc_id, array_to_string(w[i:i + 2], ' ') AS x
                FROM (SELECT doc_id, w, unnest(generate_series(1, greatest(least(len(w), 1), len(w) - 2))) AS i FROM d)
            ),
            n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
            pairs AS (
                SELECT a.doc_id AS a, b.doc_id AS b FROM s a JOIN s b ON a.x = b.x AND a.doc_id <> b.doc_id
                JOIN n na ON na.doc_id = a.doc_id JOIN n nb ON nb.doc_id = b.doc_id
                WHERE 100 * least(na.n, nb.n) >= 85 * greatest(na.n, nb.n)
                GROUP BY a.doc_id, b.doc_id HAVING 100 * count(*) >= 85 * (any_value(na.n) + any_value(nb.n) - count(*))
            ),
            reach(a, b) AS (SELECT doc_id, doc_id FROM d UNION SELECT r.a, p.b FROM reach r JOIN pairs p ON p.a = r.b),
            low AS (SELECT a, min(b) AS c FROM reach GROUP BY a)
            SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, low.c AS component_id, low.c = d.doc_id AS kept
            FROM d JOIN low ON low.a = d.doc_id LEFT JOIN n ON n.doc_id = d.doc_id
        """,
        "mix_targets": r"""
            WITH d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size FROM documents),
            s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size, row_number() OVER (ORDER BY source ASC NULLS LAST) - 1 AS turn FROM d GROUP BY source),
            r AS (SELECT *, [5.0, 2.0, 1.0][turn % 3 + 1]::DOUBLE AS weight, 3.0 * source_size AS room, (SELECT sum(size) FROM d)::DOUBLE AS total FROM s),
            l AS (SELECT *, room / weight AS level FROM r),
            f AS (SELECT *, (SELECT sum(CASE WHEN o.level <= l.level THEN o.room ELSE o.weight * l.level END) FROM l o) <= total AS filled FROM l),
            g AS (SELECT (any_value(total) - coalesce(sum(room) FILTER (filled), 0)) / sum(weight) FILTER (NOT filled) AS share FROM f)
            SELECT doc_id, size, source_size, round(CASE WHEN filled THEN room ELSE least(room, weight * share) END, 3) AS target
            FROM d JOIN f ON d.source IS NOT DISTINCT FROM f.source, g
        """,
        "shard_loads": """
            WITH n AS (SELECT count(*) AS n FROM documents), s AS (SELECT unnest(range(40)) AS shard)
            SELECT CAST(shard AS INTEGER) AS shard, CAST(n // 40 + CASE WHEN shard < n % 40 THEN 1 ELSE 0 END AS BIGINT) AS n,
                   CAST(0 AS BIGINT) AS first, CAST(n // 40 + CASE WHEN shard < n % 40 THEN 1 ELSE 0 END - 1 AS BIGINT) AS last,
                   CAST(n // 40 + CASE WHEN shard < n % 40 THEN 1 ELSE 0 END AS BIGINT) AS slots
            FROM s, n
        """,
        "op9_vector_links": """
            WITH RECURSIVE v AS (
                SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE label IS NOT NULL
            ),
            pairs AS (
                SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id
                WHERE list_cosine_similarity(a.e, b.e) >= 0.98
            ),
            reach(a, b) AS (
                SELECT vec_id, vec_id FROM embeddings UNION SELECT r.a, p.b FROM reach r JOIN pairs p ON p.a = r.b
            ),
            low AS (SELECT a, min(b) AS c FROM reach GROUP BY a),
            n AS (SELECT a, count(*) AS n FROM pairs GROUP BY a)
            SELECT e.vec_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_links, low.c AS component_id, low.c = e.vec_id AS kept
            FROM embeddings e JOIN low ON low.a = e.vec_id LEFT JOIN n ON n.a = e.vec_id
        """,
    }
