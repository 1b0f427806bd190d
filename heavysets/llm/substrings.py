"""Substring dedup: every stretch of enough words that stands, byte for byte, in one earlier document.

Texts are cut into variable chunks by what they hold. A gear hash rolls over the words: it shifts by a bit for each
word and adds the word's random value, and forgets words after RUN of them. Among the places of any LEAST words the one of
least gear hash is their anchor; a chunk is the stretch whose windows of LEAST words share an anchor, so its ends follow
from the words around alone, and an insertion moves no cut but those beside it. Chunks are deduplicated by digest:
of equal ones, all but the first document's are repeats.

Chunks of one anchor whose digests differ agree in part at most (a passage ends inside them). They are settled by
digests of their windows, so that what is found is exact: every window of LEAST words that a document of smaller doc_id has.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bounded_batches, lean, slices, written

#: Words that a span must have to count.
LEAST = 16
SPACES = np.zeros(256, dtype=bool)
SPACES[[32, 9, 10, 11, 12, 13]] = True


_RANDOM = np.random.default_rng(7)
_BYTE = _RANDOM.integers(1, 1 << 63, 256, dtype=np.uint64)
_PLACE = _RANDOM.integers(1, 1 << 63, 256, dtype=np.uint64) | np.uint64(1)


def word_bounds(texts: list[bytes]) -> tuple[bytes, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """All texts between blanks, the place where each text begins, and the words: text, begin and end in those bytes."""
    joined = b" " + b" ".join(texts) + b" "
    space = SPACES[np.frombuffer(joined, dtype=np.uint8)]
    starts = np.cumsum(np.fromiter((len(t) + 1 for t in texts), np.int64, len(texts)))
    starts = np.concatenate(([1], starts[:-1] + 1))
    begin = np.flatnonzero(space[:-1] & ~space[1:]) + 1
    end = np.flatnonzero(~space[:-1] & space[1:]) + 1
    return joined, starts, np.searchsorted(starts, begin, side="right") - 1, begin, end


def word_hashes(joined: bytes, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    data = np.frombuffer(joined, dtype=np.uint8)
    size = end - begin
    first = np.cumsum(size) - size
    letters = data[~SPACES[data]]
    place = np.arange(len(letters)) - np.repeat(first, size)
    place ^= place >> 8
    h = np.add.reduceat(_BYTE[letters] * _PLACE[place & 255], first)
    return (h ^ (h >> np.uint64(31))) * np.uint64(0x9E3779B97F4A7C15)


def gear(words: np.ndarray, run: int) -> np.ndarray:
    """Gear hash of the ``run`` words from each word on; the words' hashes are the table of random values."""
    n = len(words) - run + 1
    h = np.zeros(n, dtype=np.uint64)
    for i in range(run):
        h = (h << np.uint64(1)) + words[i : n + i]
    # A word's last bits are shifted least, so all bits take part in the order only once they are stirred.
    h ^= h >> np.uint64(29)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    return h ^ (h >> np.uint64(32))


def anchors(words: np.ndarray, least: int) -> np.ndarray:
    """For the ``least`` words from each word on, the least gear hash of the runs of about half as many words in them."""
    run = (least + 1) // 2
    h = gear(words, run)
    out = h[: len(words) - least + 1].copy()
    for i in range(1, least - run + 1):
        np.minimum(out, h[i : i + len(out)], out=out)
    return out


PLACE = "struct<doc_id:long,at:long,words:long>"
CHUNKS = f"doc_id long, key long, digest long, at long, words long, others array<{PLACE}>"


def folded(docs: np.ndarray, at: np.ndarray, words: np.ndarray, digests: list[np.ndarray], fold: bool) -> list[pa.Array]:
    """The columns doc_id, digests, at, words and others; rows of equal digests are one row, the first's, with the others in an array.

    So of a passage that is in very many documents one row for each slice of texts travels.
    """
    order = np.argsort(digests[0], kind="stable")
    same = digests[0][order[1:]] == digests[0][order[:-1]]
    near = np.append(same, False) | np.append(False, same) if fold and len(order) else np.zeros(len(order), dtype=bool)
    lone, several = order[~near], order[near]
    several = several[np.lexsort((at[several], docs[several], *[d[several] for d in digests]))]
    head = np.ones(len(several), dtype=bool)
    head[1:] = np.any([d[several[1:]] != d[several[:-1]] for d in digests], axis=0)
    rows, members = np.concatenate((lone, several[head])), several[~head]
    sizes = np.diff(np.append(np.flatnonzero(head), len(several))) - 1
    offsets = np.concatenate((np.zeros(len(lone) + 1, dtype=np.int32), np.cumsum(sizes, dtype=np.int32)))
    places = pa.StructArray.from_arrays([pa.array(c[members]) for c in (docs, at, words)], names=["doc_id", "at", "words"])
    others = pa.ListArray.from_arrays(pa.array(offsets), places, mask=pa.array(np.diff(offsets) == 0))  # null: half the bytes of an empty array
    return [*(pa.array(c[rows]) for c in (docs, *digests, at, words)), others]


def chunk_table(docs: DataFrame, least: int, fold: bool = False) -> DataFrame:
    """doc_id, key (anchor), digest of the bytes, at (begin and length in bytes) and words (first window and number of windows) of each chunk.

    With ``fold``, equal chunks of texts that are read together are one row.
    """
    bounded_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean()
        for batch in batches:
            ids = batch["doc_id"].to_numpy()
            for start, n in slices(batch["text"], 2 << 20):
                joined, starts, text, begin, end = word_bounds(batch["text"].slice(start, n).to_pylist())
                if len(begin) < least:
                    continue
                whole = np.flatnonzero(text[: len(text) - least + 1] == text[least - 1 :])
                if not len(whole):
                    continue
                keys = anchors(word_hashes(joined, begin, end), least)[whole]
                new = np.append(True, (np.diff(whole) != 1) | (keys[1:] != keys[:-1]) | (text[whole[1:]] != text[whole[:-1]]))
                heads = np.flatnonzero(new)
                count = np.diff(np.append(heads, len(whole)))
                j = whole[heads]
                a, b, t = begin[j], end[j + count + least - 2], text[j]
                digest = xxhash.xxh3_64_digest
                e = np.frombuffer(b"".join([digest(joined[x:y]) for x, y in zip(a.tolist(), b.tolist(), strict=True)]), dtype="<i8").copy()
                place, count = (a - starts[t]) << 32 | (b - a), (j - np.searchsorted(text, t)) << 32 | count
                columns = folded(ids[start + t], place, count, [keys[heads].view(np.int64), e], fold)
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "key", "digest", "at", "words", "others"])

    return docs.mapInArrow(run, CHUNKS)


WINDOWS = f"doc_id long, h1 long, h2 long, at long, words long, others array<{PLACE}>"


def window_table(rows: DataFrame, least: int, fold: bool = False) -> DataFrame:
    """doc_id, 128-bit digest, at and words of each window in the chunks (_chunks, an array of words) of the rows' texts, folded as in ``chunk_table``."""
    bounded_batches(rows.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean()
        for batch in batches:
            for start, n in slices(batch["text"], 1 << 20):
                chunks, ids = batch["_chunks"].slice(start, n), batch["doc_id"].to_numpy()[start : start + n]
                joined, starts, text, begin, end = word_bounds(batch["text"].slice(start, n).to_pylist())
                offsets = chunks.offsets.to_numpy()
                own = np.repeat(np.arange(n), np.diff(offsets))
                words = chunks.flatten().to_numpy()
                origin = np.searchsorted(text, np.arange(n + 1))
                count = words & 0xFFFFFFFF
                t = np.repeat(own, count)
                j = np.repeat((words >> 32) - (np.cumsum(count) - count), count) + np.arange(count.sum())
                inside = j + least <= (origin[1:] - origin[:-1])[t]  # rows may share a doc_id
                t, j = t[inside], j[inside]
                a, b = begin[origin[t] + j], end[origin[t] + j + least - 1]
                digest = xxhash.xxh3_128_digest
                h = np.frombuffer(b"".join([digest(joined[x:y]) for x, y in zip(a.tolist(), b.tolist(), strict=True)]), dtype="<i8").reshape(-1, 2)
                columns = folded(ids[t], (a - starts[t]) << 32 | (b - a), j << 32 | 1, [h[:, 0].copy(), h[:, 1].copy()], fold)
                yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "h1", "h2", "at", "words", "others"])

    return rows.select("doc_id", "text", "_chunks").mapInArrow(run, WINDOWS)


def unfolded(rows: DataFrame, *also: str) -> DataFrame:
    """A row for each place, with doc_id, at and words of its own."""
    own = F.struct("doc_id", "at", "words").cast(PLACE)
    places = F.when(F.col("others").isNull(), F.array(own)).otherwise(F.concat(F.array(own), "others"))
    return rows.select(F.explode(places).alias("_place"), *also).select("_place.*", *also)


def repeated_spans(docs: DataFrame, least: int = LEAST, within: bool = False) -> DataFrame:
    """doc_id, start_byte, end_byte, n_words, first_doc and first_docs of each repeated span.

    Places are bytes of the UTF-8 text, from the begin of a word to the end of one. A span has ``least`` words or more, and first_doc,
    of smaller doc_id, has all its bytes in one piece; first_docs is an array of it. Where a text goes on with what another document has, spans may overlap. The
    first document keeps its copies; ``within`` asks for later copies inside one document too. Null doc_ids and null or empty texts have no span; rows that repeat a
    doc_id count as one document, so that none of them is a repeat of another. An empty table gives an empty result.
    """
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("binary").alias("text")).filter("doc_id is not null and text is not null")
    equal = Window.partitionBy("key", "digest").orderBy("doc_id", "at")
    keyed = Window.partitionBy("key").orderBy("digest").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    last = F.when(F.col("others").isNotNull(), F.array_max(F.col("others.doc_id"))).otherwise(F.col("doc_id"))
    # By key first: rows of one key lie together then, and the windows by key and digest need no exchange of their own.
    chunks = chunk_table(rows, least, not within).withColumn("top", F.greatest(last, "doc_id"))
    several = F.count("*").over(keyed) > 1 if within else F.min("doc_id").over(keyed) < F.max("top").over(keyed)
    mixed = F.lit(True) if within else F.min("digest").over(keyed) < F.max("digest").over(keyed)
    chunks = chunks.withColumn("several", several).withColumn("mixed", mixed).filter("several")
    chunks = chunks.withColumn("first", F.first("doc_id").over(equal)).withColumn("origin", F.first("at").over(equal))
    chunks = unfolded(chunks, "first", "origin", "mixed")
    # A chunk's first document goes on to the windows, and stands there for the others that have the chunk.
    settled = F.lit(False) if within else F.col("first") < F.col("doc_id")
    chunks = written(chunks.withColumn("settled", settled).filter("settled or mixed").drop("mixed"))
    open_ = chunks.filter("not settled").groupBy(F.col("doc_id").alias("_doc")).agg(F.collect_list("words").alias("_chunks"))
    left = rows.join(open_.hint("merge"), F.col("doc_id") == F.col("_doc"))  # grows with the input: never broadcast
    same = Window.partitionBy("h1", "h2").orderBy("doc_id", "at")
    windows = window_table(left, least, not within).withColumn("start", F.first("words").over(same))
    windows = windows.withColumn("first", F.first("doc_id").over(same)).withColumn("origin", F.first("at").over(same))
    windows = unfolded(windows, "first", "origin", "start")
    later = F.col("first") < F.col("doc_id")
    if within:
        later = later | (F.shiftright("words", 32) - F.shiftright("start", 32) >= least)
    found = chunks.filter("settled").drop("settled").unionByName(windows.filter(later).drop("start"))
    begin, word = F.shiftright("at", 32), F.shiftright("words", 32)
    low = F.lit((1 << 32) - 1)
    parts = found.select("doc_id", "first", begin.alias("start"), (begin + F.col("at").bitwiseAND(low)).alias("stop"), word.alias("word"), (word + F.col("words").bitwiseAND(low) + (least - 1)).alias("upto"), (begin - F.shiftright("origin", 32)).alias("shift"))
    order = Window.partitionBy("doc_id").orderBy("start", "stop")
    # Parts that overlap and lie the same way in the same document are one piece there too.
    joined = (F.col("first") == F.lag("first").over(order)) & (F.col("shift") == F.lag("shift").over(order)) & (F.col("start") <= F.lag("stop").over(order))
    runs = parts.withColumn("new", (~F.coalesce(joined, F.lit(False))).cast("long")).withColumn("run", F.sum("new").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    spans = runs.groupBy("doc_id", "run").agg(F.min("start").alias("start_byte"), F.max("stop").alias("end_byte"), (F.max("upto") - F.min("word")).alias("n_words"), F.min("first").alias("first_doc"))
    return spans.withColumn("first_docs", F.array("first_doc")).drop("run")


def cut_spans(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """``docs`` with the spans taken out of their texts, and n_chars brought up to date where the table has it.

    Spans may overlap. A text that loses everything but white space becomes empty. Documents without spans stay as they are.
    """
    by = spans.groupBy(F.col("doc_id").alias("_doc")).agg(F.array_sort(F.collect_list(F.struct("start_byte", "end_byte"))).alias("_spans"))
    joined = docs.join(by.hint("merge"), F.col("doc_id") == F.col("_doc"), "left")  # spans grow with the input: never broadcast
    raw = F.col("text").cast("binary")
    # What stands between one span's end and the next one's start.
    edges_from = F.concat(F.array(F.lit(0).cast("long")), F.transform("_spans", lambda s: s["end_byte"]))
    edges_to = F.concat(F.transform("_spans", lambda s: s["start_byte"]), F.array(F.octet_length("text").cast("long")))
    kept = F.zip_with(edges_from, edges_to, lambda a, b: F.substring(raw, (a + 1).cast("int"), F.greatest(b - a, F.lit(0)).cast("int")).cast("string"))
    text = F.when(F.col("_spans").isNull(), F.col("text")).otherwise(F.array_join(kept, ""))
    text = F.when(F.col("_spans").isNotNull() & (F.length(F.trim(F.translate(text, "\n\t\r", "   "))) == 0), F.lit("")).otherwise(text)
    out = {c: text.alias("text") if c == "text" else F.length(text).cast(docs.schema[c].dataType).alias(c) if c == "n_chars" else F.col(c) for c in docs.columns}
    return joined.select(*out.values())
