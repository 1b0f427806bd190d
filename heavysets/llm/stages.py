"""The operators as stages over the whole documents table: rows in, rows of the same columns out.

A row travels as one struct beside the columns that a stage works with, so a table may have further columns of any name.
Where a stage has to come back to its rows, each has a number of its own, as a doc_id may be null or stand in several
rows: no row is taken for another.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import scratch, written
from .language import TAUGHT, learn, predict
from .mixing import mark, mix
from .neardup import near_duplicates
from .packing import pack_documents
from .substrings import cut_spans, repeated_spans


def _carried(docs: DataFrame) -> DataFrame:
    return docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row"), "doc_id", "text", "lang", "source")


def _numbered(docs: DataFrame) -> DataFrame:
    """(_id, _row), written: a number is made once and stays with its row whatever is run again."""
    row = F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("_row")
    return written(docs.select(F.monotonically_increasing_id().alias("_id"), row))


def keep_languages(docs: DataFrame, taught: int = TAUGHT) -> DataFrame:
    """Documents whose text has a language; a null lang is filled in.

    Prototypes are learned from the table's own labelled rows. Texts without a letter are rejected (null texts
    among them), all others stay. With no labelled row nothing is rejected for want of a prototype: a text with
    a letter stays.
    """
    rows = _carried(docs)
    found = predict(rows, learn(rows.select("text", "lang"), taught))
    letters = F.coalesce(F.col("text").rlike(r"\p{L}"), F.lit(False))
    lang = F.when(F.col("lang").isNull() & (F.col("lang_pred") != "und"), F.col("lang_pred")).otherwise(F.col("lang"))
    kept = found.filter((F.col("lang_pred") != "und") | letters)
    return kept.select(F.col("_row").withField("lang", lang).alias("_row")).select("_row.*")


def drop_near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80) -> DataFrame:
    """One document of each group of near-duplicates: one of smallest doc_id, a null doc_id being the largest.

    Every row is a document. Rows of one doc_id are compared like others; texts without a word stay, all of them.
    """
    rows = _numbered(docs)
    with scratch() as tables:
        found = near_duplicates(rows.select(F.col("_id").alias("doc_id"), F.col("_row.text").alias("text")), k, percent)
        known = rows.select("_id", F.col("_row.doc_id").cast("long").alias("name"))
        known = known.join(found.select(F.col("doc_id").alias("_id"), "component_id").hint("merge"), "_id")  # a row for each document: never broadcast
        first = F.min(F.struct(F.col("name").isNull(), "name", "_id").alias("first"))
        kept = tables.keep(written(known.groupBy("component_id").agg(first.alias("first")).select("first._id")))
    return rows.join(kept.hint("merge"), "_id").select("_row.*")


def drop_repeated_spans(docs: DataFrame) -> DataFrame:
    """Documents without the spans that an earlier row has; those of which nothing is left go."""
    rows = _numbered(docs).select("_row", F.col("_row.text").alias("text"), F.col("_id").alias("doc_id"))
    with scratch() as tables:
        spans = tables.keep(written(repeated_spans(rows)))
    out = cut_spans(rows, spans)
    same = F.col("text").eqNullSafe(F.col("_row.text"))
    row = F.col("_row").withField("text", F.col("text"))
    if "n_chars" in docs.columns:
        long = F.length("text").cast(docs.schema["n_chars"].dataType)
        row = row.withField("n_chars", F.when(same, F.col("_row.n_chars")).otherwise(long))
    emptied = F.coalesce((F.col("text") == "") & ~same, F.lit(False))
    return out.filter(~emptied).select(row.alias("_row")).select("_row.*")


def mix_sources(docs: DataFrame) -> DataFrame:
    """Each document as many times as the mix takes it."""
    rows = _numbered(docs)
    named = rows.select(F.col("_id").alias("doc_id"), "_row.source", "_row.text", mark(F.col("_row.doc_id"), F.col("_row.text")).alias("mark"))
    with scratch() as tables:
        chosen = tables.keep(written(mix(named, marked=True).filter("copies > 0").select(F.col("doc_id").alias("_id"), "copies")))
    taken = rows.join(chosen.hint("merge"), "_id")  # a row for each document: never broadcast
    return taken.withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int")))).select("_row.*")


def pack_sequences(docs: DataFrame, tokenizer: str) -> DataFrame:
    """Pieces of the documents with their places in sequences of 2048 ids."""
    return pack_documents(docs, tokenizer)
