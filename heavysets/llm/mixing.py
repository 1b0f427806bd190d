"""Mixing sources to target weights by cube-method balanced sampling.

Every document of a source is taken floor(f) times, f being the source's target over its size, and once more
with probability f - floor(f). Which ones is decided by the flight of the cube method: the vector of probabilities
moves along directions that change neither the expected number of documents nor the expected number of
words, until probabilities reach 0 or 1. The flight runs on a window of three documents, so a stream of any length
needs constant memory and leaves two undecided at most.

Documents are dealt into blocks of a source by a hash; each block flies alone, long documents first. What is
undecided flies again in blocks of blocks, until one block is left for each source. There half of the documents, of
graded sizes, is held back. They and the last two undecided ones, often the longest, are the landing problem: the count
is given up first, so that many short documents make up for a long one, and the last dozen are rounded in all
ways for the one whose words and count come nearest to what was expected.
"""

from __future__ import annotations

import random
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import lean, word_count, written

#: Source weights in order of the sources' names, repeating.
WEIGHTS = (5, 2, 1)
MOST = 3.0
BLOCK = 4096
SEED = 29
TINY = 1e-9
#: Rows whose roundings are all tried, and rows at most that are held back to make up for long ones.
HELD = 12
MOST_HELD = 256


def targets(rows: DataFrame, weights: tuple = WEIGHTS, most: float = MOST) -> DataFrame:
    """A row for each source of (source, size): n, source_size, target.

    Shares follow the weights; a source stops at ``most`` times its size and the rest is shared anew. A source is
    full if the level at which it fills is not above the final one, which two running sums show for all at once.
    """
    by = rows.groupBy("source").agg(F.count("*").alias("n"), F.sum("size").alias("source_size"))
    names = Window.orderBy(F.col("source").asc_nulls_last())  # a row for each source
    turn = (F.row_number().over(names) - 1) % len(weights)
    by = by.withColumn("weight", F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (turn + 1).cast("int")))
    by = by.withColumn("room", most * F.col("source_size")).withColumn("level", F.col("room") / F.col("weight"))
    total = F.sum("source_size").over(Window.partitionBy()).cast("double")
    rise = Window.orderBy("level").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    everyone = Window.partitionBy()
    filled = F.sum("room").over(rise) + F.col("level") * (F.sum("weight").over(everyone) - F.sum("weight").over(rise))
    by = by.withColumn("total", total).withColumn("full", filled <= F.col("total"))
    left = F.col("total") - F.coalesce(F.sum(F.when(F.col("full"), F.col("room"))).over(everyone), F.lit(0.0))
    share = left / F.sum(F.when(~F.col("full"), F.col("weight"))).over(everyone)
    return by.withColumn("target", F.when(F.col("full"), F.col("room")).otherwise(F.least(F.col("room"), F.col("weight") * share))).select("source", "n", "source_size", "target")


class Flight:
    """The flight over a stream of (probability, size, row); at most two rows wait."""

    def __init__(self, seed: str):
        self.random = random.Random(seed)
        self.wait: list[list] = []
        self.limit = 3

    def add(self, p: float, size: int, row: tuple) -> Iterator[tuple]:
        """Takes a row in; gives (row, 0.0 or 1.0) of the rows that this decides."""
        self.wait.append([p, size, row])
        yield from self._decide()

    def _decide(self) -> Iterator[tuple]:
        if len(self.wait) == self.limit:
            self._move()
        done = [w for w in self.wait if w[0] < TINY or w[0] > 1 - TINY]
        if done:
            self.wait = [w for w in self.wait if TINY <= w[0] <= 1 - TINY]
        for p, _, row in done:
            yield row, float(p > 0.5)

    def _move(self) -> None:
        """Words and count stay: three documents have one direction left; with two, words alone stay."""
        sizes = [w[1] for w in self.wait]
        if len(sizes) == 2:
            a, b = sizes
            u = (b, -a) if a and b else (int(not a), int(not b))
        else:
            a, b, c = sizes
            u = (c - b, a - c, b - a) if not a == b == c else (1, -1, 0)
        up = down = float("inf")
        for (p, _, _), d in zip(self.wait, u, strict=True):
            if d > 0:
                up, down = min(up, (1 - p) / d), min(down, p / d)
            elif d < 0:
                up, down = min(up, p / -d), min(down, (1 - p) / -d)
        step = up if self.random.random() * (up + down) < down else -down
        for w, d in zip(self.wait, u, strict=True):
            w[0] += step * d

    def land(self, held: list[tuple]) -> Iterator[tuple]:
        """Decides what waits and the held rows, which fall in size and still have their first probabilities.

        What waits goes up with its probability, or the other way where the held rows could not make up for it; their
        probabilities shift together until the expected words are again what they were. Then they fly in twos, which
        keeps words alone, but for a dozen of graded sizes: those and the one row left are rounded so that words, then count,
        come nearest to what was expected.
        """
        rows = [list(r) for r in held]
        if len(self.wait) + len(held) > HELD + 2:
            for p, size, row in sorted(self.wait, key=lambda w: -w[1]):
                end = float(self.random.random() < p)
                if abs((end - p) * size) > _room(rows, p - end) and abs((1 - end - p) * size) <= _room(rows, p - 1 + end):
                    end = 1 - end
                _shift(rows, (p - end) * size)
                yield row, end
            self.wait, self.limit = [], 2
            last = set(ladder(len(rows)))
            for i, r in enumerate(rows):
                if i not in last:
                    yield from self.add(*r)
            rows = [r for i, r in enumerate(rows) if i in last]
        rows = [*self.wait, *rows]
        p, size = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], dtype=np.float64)
        ends = np.arange(1 << len(rows))[:, None] >> np.arange(len(rows)) & 1
        off = ends - p
        best = ends[np.argmin(np.abs(off @ size) + 0.01 * np.abs(off.sum(axis=1)))]
        for e, r in zip(best.tolist(), rows, strict=True):
            yield r[2], float(e)


def _room(rows: list[list], way: float) -> float:
    """Words that the rows' probabilities can still rise by (``way`` above 0) or fall by."""
    return sum((1 - p if way > 0 else p) * size for p, size, _ in rows)


def _shift(rows: list[list], words: float) -> None:
    """Moves all probabilities by one share of the room they have, so that the expected words change by ``words`` if they can."""
    room = _room(rows, words)
    share = min(1.0, abs(words) / room) if room else 0.0
    for r in rows:
        r[0] += share * (1 - r[0]) if words > 0 else -share * r[0]


def ladder(n: int, most: int = HELD) -> list[int]:
    """Places, among n rows by falling size, of the rows held back for the landing: spread over the shorter three quarters."""
    return sorted({round(x) for x in np.linspace(n // 4, n - 1, min(n, most))}) if n else []


COLUMNS = ("doc_id", "stratum", "block", "mark", "size", "p")
SCHEMA = pa.schema([("doc_id", pa.int64()), ("stratum", pa.int64()), ("block", pa.int64()), ("mark", pa.int64()), ("size", pa.int64()), ("p", pa.float64())])


def fly(rows: DataFrame, last: bool, seed: int = SEED) -> DataFrame:
    """One round over the blocks of (doc_id, stratum, block, mark, size, p): decided rows get p 0 or 1."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean()
        flight, at, out = None, None, []
        rows: list[tuple] = []  # of the last round only, where a block is all that is left of its source

        def close() -> None:
            if flight and last:
                held = set(ladder(len(rows), min(max(HELD, len(rows) // 2), MOST_HELD)) if len(rows) > HELD + 2 else range(len(rows)))
                for i, (p, size, row) in enumerate(rows):
                    if i not in held:
                        out.extend((*r, x) for r, x in flight.add(p, size, row))
                out.extend((*r, x) for r, x in flight.land([rows[i] for i in sorted(held)]))
                rows.clear()
            elif flight:
                out.extend((*w[2], w[0]) for w in flight.wait)

        for batch in batches:
            for doc, stratum, block, mark, size, p in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if at != (stratum, block):
                    close()
                    at, flight = (stratum, block), Flight(f"{seed}/{stratum}/{block}/{last}")
                row = (doc, stratum, block, mark, size)
                if last:
                    rows.append((p, size, row))
                else:
                    out.extend((*r, x) for r, x in flight.add(p, size, row))
            yield _rows(out)
            out.clear()
        close()
        yield _rows(out)

    dealt = rows.select(*COLUMNS).repartition("stratum", "block").sortWithinPartitions("stratum", "block", F.desc("size"), "mark", "doc_id")
    return dealt.mapInArrow(run, "doc_id long, stratum long, block long, mark long, size long, p double")


def _rows(out: list) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(zip(*out, strict=True) if out else [[]] * len(COLUMNS), SCHEMA, strict=True)], schema=SCHEMA)


def cube(rows: DataFrame, block: int = BLOCK, seed: int = SEED) -> DataFrame:
    """Balanced sample of (doc_id, stratum, n, mark, size, p): the same rows with p 0 or 1.

    n is the number of rows of the stratum; mark is a hash that deals and orders them.
    """
    blocks = F.ceil(F.col("n") / block)
    level = rows.withColumn("block", F.pmod("mark", blocks.cast("long")))
    most = rows.agg(F.max(blocks)).first()[0] or 0
    parts = []
    while most > 1:
        flown = written(fly(level, False, seed))
        parts.append(flown.filter("p = 0 or p = 1"))
        most = -(-most // (block // 2))
        level = flown.filter("p > 0 and p < 1").withColumn("block", F.pmod("block", F.lit(most)))
    parts.append(fly(level, True, seed))
    out = parts[0]
    for part in parts[1:]:
        out = out.union(part)
    return out.select("doc_id", "stratum", "mark", "size", F.col("p").cast("int").alias("extra"))


def mark(doc_id: Column, text: Column, seed: int = SEED) -> Column:
    """The hash that deals and orders documents; it follows from a row's own values."""
    return F.xxhash64(doc_id.cast("long"), F.crc32(F.coalesce(text, F.lit("")).cast("binary")), F.lit(seed))


def mix(docs: DataFrame, weights: tuple = WEIGHTS, most: float = MOST, block: int = BLOCK, seed: int = SEED, marked: bool = False) -> DataFrame:
    """doc_id, size, source_size, target, copies, taken and mark of each document.

    A document is taken whole, copies times. A null text has size 0; a null source is a source of its own, last in
    order; null doc_ids and repeated rows are rows like others. Documents of size 0 keep their copies but take
    no words. An empty table gives an empty result. ``marked``: docs bring the hash that orders them, as mark.
    """
    order = F.col("mark") if marked else mark(F.col("doc_id"), F.col("text"), seed)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "source", word_count("text").alias("size"), order.alias("mark"))
    rows = written(rows)
    plan = targets(rows, weights, most)
    ratio = F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0))
    plan = plan.withColumn("whole", F.floor(ratio + TINY).cast("long")).withColumn("p", F.greatest(F.lit(0.0), ratio - F.col("whole")))
    plan = written(plan.withColumn("stratum", F.xxhash64("source")))
    same = rows["source"].eqNullSafe(plan["source"])
    dealt = rows.join(plan, same).select("doc_id", "stratum", "n", "mark", "size", "p")
    chosen = cube(dealt, block, seed).join(plan.select("stratum", "source_size", "target", "whole"), "stratum")
    copies = F.col("whole") + F.col("extra")
    return chosen.select("doc_id", "size", "source_size", "target", (copies * F.col("size")).alias("taken"), copies.alias("copies"), "mark")
