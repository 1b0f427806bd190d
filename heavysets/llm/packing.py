"""Packing documents into sequences by bin completion.

The solver sees lengths and how often each occurs, a table of fixed size whatever the number of documents. Best-fit
decreasing gives the first incumbent, which is a number to reach and no more. The search then takes the largest
length left, enumerates the fillings of the room beside it that no other filling dominates, least waste first, and
uses one of them for as many sequences as its lengths last, then for one fewer, then the next filling. Branches whose
waste exceeds what the incumbent allows are cut. One rule holds at every size; what a filling dominates is tested
against all lengths at hand, none is left out by number.

Rows are then matched with places by their rank among rows of equal length. Ranks are counted in buckets of a
hash, as many as the length has rows for, so a length that holds a third of all rows is no single task's work.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bounded_batches, inline_rows, slices, written
from .tokens import encoder

SIZE = 2048
#: Rows of one length that are ranked in one task.
RANKED = 1_000_000
#: Steps back and fillings looked at, after the first descent, before the search settles for the best packing it knows.
EFFORT = 5000

Pattern = tuple[tuple[tuple[int, int], ...], int]  # ((length, times), ...) and how many sequences


def best_fit(counts: dict[int, int], size: int = SIZE) -> list[Pattern]:
    """Best-fit decreasing on counts: alike bins are kept together, each length goes to the fullest bins that take it."""
    bins: dict[int, list[list]] = {}  # room: [(filling, number of bins)]
    done: list[list] = []
    for length in sorted((n for n in counts if counts[n]), reverse=True):
        left = counts[length]
        for room in sorted(r for r in bins if r >= length):
            while left and bins.get(room):
                filling, n = bins[room].pop()
                times = room // length
                use = min(n, left // times)
                if use:  # bins that take as many as fit
                    left -= use * times
                    _put(bins, done, room - times * length, [(*filling, (length, times)), use])
                    n -= use
                if n and left and left < times:
                    _put(bins, done, room - left * length, [(*filling, (length, left)), 1])
                    n, left = n - 1, 0
                if n:
                    bins[room].append([filling, n])
                    break
            if not bins.get(room):
                bins.pop(room, None)
            if not left:
                break
        if left:
            times = size // length
            if left // times:
                _put(bins, done, size - times * length, [((length, times),), left // times])
            if left % times:
                _put(bins, done, size - left % times * length, [((length, left % times),), 1])
    return [(tuple(f), n) for f, n in done] + [(tuple(f), n) for part in bins.values() for f, n in part]


def _put(bins: dict, done: list, room: int, entry: list) -> None:
    if room:
        bins.setdefault(room, []).append(entry)
    else:
        done.append(entry)


def _spread(sums: int, length: int, times: int, mask: int) -> int:
    """Sums (a bit each) that arise when up to ``times`` pieces of a length are added."""
    step = 1
    while times:
        take = min(step, times)
        sums |= (sums << (take * length)) & mask
        times, step = times - take, step * 2
    return sums


class Effort:
    """What the search may still look at; no limit as long as ``left`` is None."""

    class Spent(Exception):
        pass

    left: int | None = None

    def spend(self) -> None:
        if self.left is not None:
            if self.left <= 0:
                raise Effort.Spent
            self.left -= 1


class Fillings:
    """Undominated fillings of a room from counts by length.

    A filling is dominated if a set of its pieces (or none) can make way for one longer piece at hand that still
    fits, or if several of its pieces make way for one of their summed length: whatever the pieces taken out go
    into, the longer one would have been harder to place.
    """

    def __init__(self, counts: list[int], lengths: list[int], room: int, effort: Effort | None = None):
        """``lengths`` fall; those that are used up or do not fit are passed over."""
        self.counts, self.room, self.effort = counts, room, effort or Effort()
        self.lengths = [n for n in lengths if n <= room and counts[n]]
        self._suffix: list[int] | None = None

    def _reach(self) -> list[int]:
        """Bit s of entry i: the lengths from place i on can sum up to s."""
        if self._suffix is None:
            mask = (1 << (self.room + 1)) - 1
            out = [1] * (len(self.lengths) + 1)
            for i in range(len(self.lengths) - 1, -1, -1):
                n = self.lengths[i]
                out[i] = _spread(out[i + 1], n, min(self.counts[n], self.room // n), mask)
            self._suffix = out
        return self._suffix

    def in_order(self, most_waste: int, after: tuple | None = None) -> Iterator[tuple[int, tuple]]:
        """(waste, ((length, times), ...)), least waste first, longer pieces first among equals; only those beyond ``after``."""
        if self.lengths and self.lengths[0] == self.room:
            only = (0, ((self.room, 1),))  # dominates all others
            if after is None or _key(only) > _key(after):
                yield only
            return
        reach = self._reach()
        first = after[0] if after else 0
        for waste in range(first, min(most_waste, self.room) + 1):
            goal = self.room - waste
            if reach[0] >> goal & 1:
                start = after[1] if after and waste == first else None
                for chosen in self._exact(goal, start):
                    self.effort.spend()
                    if self._undominated(chosen, waste):
                        yield waste, chosen

    def _exact(self, left: int, start: tuple | None, at: int = 0, chosen: tuple = (), one: int = 1, two: int = 0) -> Iterator[tuple]:
        """Fillings that sum up to ``left``, beyond ``start`` in order; branches that are dominated already are cut.

        ``one`` and ``two`` are the sums of any of the chosen pieces and of two or more of them.
        """
        if not left:
            if start is None:
                yield chosen
            return
        reach, lengths, counts = self._reach(), self.lengths, self.counts
        head = start[0] if start else None
        for i in range(at, len(lengths)):
            n = lengths[i]
            if not reach[i] >> left & 1:
                return
            if n > left or head and n > head[0]:
                continue
            for times in range(min(counts[n], left // n), 0, -1):
                tight = bool(head) and head == (n, times)
                if head and n == head[0] and times > head[1] or not reach[i + 1] >> (left - times * n) & 1:
                    continue
                a, b = one, two
                for _ in range(times):
                    a, b = a | a << n, b | b << n | (a & ~1) << n
                if not self._held(b, n, (*chosen, (n, times))):
                    yield from self._exact(left - times * n, start[1:] if tight else None, i + 1, (*chosen, (n, times)), a, b)

    def _held(self, two: int, least: int, chosen: tuple) -> bool:
        """Several pieces sum up to a longer one at hand."""
        two >>= least + 1
        at = least + 1
        used = dict(chosen)
        while two:
            skip = (two & -two).bit_length() - 1
            at, two = at + skip, two >> skip
            if at > self.room:
                return False
            if self.counts[at] > used.get(at, 0):
                return True
            at, two = at + 1, two >> 1
        return False

    def _undominated(self, chosen: tuple, waste: int) -> bool:
        """No piece at hand is longer than a sum of chosen ones by ``waste`` or less."""
        if not waste:
            return True
        used, sums = dict(chosen), 1
        for n, times in chosen:
            sums = _spread(sums, n, times, (1 << (self.room + 1)) - 1)
        for n in self.lengths:
            if self.counts[n] > used.get(n, 0) and sums >> max(0, n - waste) & ((1 << min(n, waste)) - 1):
                return False
        return True


def _key(option: tuple[int, tuple]) -> tuple:
    """Order of fillings of one room: waste, then longer pieces first."""
    waste, chosen = option
    return waste, [x for n, times in chosen for x in [-n] * times]


def lower_bound(counts: dict[int, int], size: int = SIZE) -> int:
    """Sequences that any packing needs: by volume, and by long pieces and what fits beside them."""
    total = sum(n * c for n, c in counts.items())
    best = -(-total // size)
    for small in sorted({n for n in counts if n <= size // 2} | {0}):
        long = sum(c for n, c in counts.items() if n > size - small)
        half = sum(c for n, c in counts.items() if size // 2 < n <= size - small)
        room = sum((size - n) * c for n, c in counts.items() if size // 2 < n <= size - small)
        rest = sum(n * c for n, c in counts.items() if small <= n <= size // 2)
        best = max(best, long + half + max(0, -(-(rest - room) // size)))
    return best


@dataclass
class Packing:
    """Patterns and how they came about: the first ``completed`` sequences are the search's own, the others best fit's."""

    patterns: list[Pattern]
    completed: int
    sequences: int
    bound: int
    proven: bool


@dataclass
class _Choice:
    """Sequences of one largest length: the filling used and how often."""

    length: int
    waste: int
    filling: tuple
    times: int


class _Search:
    """Depth-first search over fillings. ``target`` is the number of sequences that a packing may need to be of use."""

    def __init__(self, counts: dict[int, int], size: int, target: int):
        self.size, self.target = size, target
        self.counts = [counts.get(n, 0) for n in range(size + 1)]
        self.lengths = sorted(counts, reverse=True)
        self.total = self.left = sum(n * c for n, c in counts.items())
        self.used = self.waste = 0
        self.made: list[_Choice] = []
        self.effort = Effort()

    def _apply(self, choice: _Choice, times: int) -> None:
        for n, t in choice.filling:
            self.counts[n] -= t * times
        self.counts[choice.length] -= times
        self.left -= (self.size - choice.waste) * times
        self.used += times
        self.waste += choice.waste * times

    def _next(self, length: int, after: tuple | None) -> bool:
        """Takes the next filling beside the largest length; False if none is left that the target allows."""
        spare = self.target * self.size - self.total - self.waste
        if spare < 0 or self.used + -(-self.left // self.size) > self.target:
            return False
        self.counts[length] -= 1
        lengths = self.lengths[self.lengths.index(length) :]
        try:
            found = next(Fillings(self.counts, lengths, self.size - length, self.effort).in_order(spare, after), None)
        finally:
            self.counts[length] += 1
        if found is None:
            return False
        need = dict(found[1])
        need[length] = need.get(length, 0) + 1
        choice = _Choice(length, found[0], found[1], 0)
        times = min(self.counts[n] // t for n, t in need.items())
        if found[0]:
            times = max(1, min(times, spare // found[0]))
        self._apply(choice, times)
        choice.times = times
        self.made.append(choice)
        return True

    def down(self) -> bool:
        """Goes on until all is packed (True) or no filling is left."""
        while self.left:
            length = next(n for n in self.lengths if self.counts[n])
            last = self.made[-1] if self.made else None
            after = (last.waste, last.filling) if last and last.length == length else None
            if not self._next(length, after):
                return False
        return self.used <= self.target

    def back(self) -> bool:
        """Undoes choices until another one can be made in the place of one."""
        while self.made:
            self.effort.spend()
            last = self.made[-1]
            if last.times > 1:
                self._apply(last, -1)
                last.times -= 1
                return True
            self._apply(last, -1)
            self.made.pop()
            if self._next(last.length, (last.waste, last.filling)):
                return True
        return False

    def patterns(self) -> list[Pattern]:
        return [(_merge(c.length, c.filling), c.times) for c in self.made]


def solve(counts: dict[int, int], size: int = SIZE, effort: int = EFFORT) -> Packing:
    """Patterns that pack all counted pieces into as few sequences as the search finds with this effort.

    ``proven``: the bound is reached or every branch was seen. If the search completes no packing as good as best
    fit's, the longest run of its first choices that best fit can finish as well is kept.
    """
    counts = {n: c for n, c in counts.items() if c}
    rest = best_fit(counts, size)
    bound, best = lower_bound(counts, size), sum(n for _, n in rest)
    search, found, proven = _Search(counts, size, best), None, False
    done = search.down()
    first = search.patterns()
    search.effort.left = effort
    try:
        while best > bound or found is None:
            if done:
                found, best = search.patterns(), search.used
                search.target = best - 1
            elif not search.back():
                proven = True
                break
            done = not done and search.down()
    except Effort.Spent:
        pass
    rest = []
    if found is None:
        found, rest = _finished(counts, size, first, best)
    return Packing([*found, *rest], sum(n for _, n in found), best, bound, proven or best <= bound)


def _finished(counts: dict[int, int], size: int, first: list[Pattern], best: int) -> tuple[list[Pattern], list[Pattern]]:
    """The longest run of ``first``, by halving, that best fit finishes within ``best`` sequences."""
    low, high, rest = 0, len(first), best_fit(counts, size)
    while low < high:
        middle = (low + high + 1) // 2
        left = dict(counts)
        for filling, n in first[:middle]:
            for length, times in filling:
                left[length] -= times * n
        tail = best_fit(left, size)
        if sum(n for _, n in first[:middle]) + sum(n for _, n in tail) <= best:
            low, rest = middle, tail
        else:
            high = middle - 1
    return first[:low], rest


def _merge(first: int, chosen: tuple) -> tuple:
    if chosen and chosen[0][0] == first:
        return ((first, chosen[0][1] + 1), *chosen[1:])
    return ((first, 1), *chosen)


def pieces(docs: DataFrame, tokenizer: str, kind: str = "word", end_id: int = 0, size: int = SIZE) -> DataFrame:
    """doc_id, piece, start, length and ids_crc32 of each document's pieces. A null text is an empty one: its piece is the end id."""
    bounded_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes = encoder(tokenizer, kind)
        for batch in batches:
            for begin, n in slices(batch["text"]):
                ids, offsets = codes.encode(batch["text"].slice(begin, n))
                raw = memoryview(ids.tobytes())
                end = np.array([end_id], dtype="<u4").tobytes()
                row, piece, length, crc = [], [], [], []
                for i, (a, b) in enumerate(zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)):
                    total = b - a + 1
                    for k, at in enumerate(range(0, total, size)):
                        m = min(size, total - at)
                        last = at + m == total
                        c = zlib.crc32(raw[4 * (a + at) : 4 * (a + at + m - last)])
                        row.append(begin + i)
                        piece.append(k)
                        length.append(m)
                        crc.append(zlib.crc32(end, c) if last else c)
                yield pa.RecordBatch.from_arrays([batch["doc_id"].take(pa.array(row, pa.int64())), pa.array(piece, pa.int32()), pa.array(np.array(piece, dtype=np.int64) * size), pa.array(length, pa.int64()), pa.array(crc, pa.int64())], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


def places(patterns: list[Pattern]) -> list[tuple]:
    """(length, first rank, end rank, pieces a sequence, first sequence, first offset) for each length of each pattern."""
    taken: dict[int, int] = {}
    out, sequence = [], 0
    for filling, n in patterns:
        offset = 0
        for length, times in filling:
            first = taken.get(length, 0)
            out.append((length, first, first + n * times, times, sequence, offset))
            taken[length] = first + n * times
            offset += length * times
        sequence += n
    return out


def pack(cut: DataFrame, size: int = SIZE, effort: int = EFFORT, ranked: int = RANKED) -> DataFrame:
    """``cut`` (pieces with doc_id, piece, length, ids_crc32) with sequence_id, offset and filled_by.

    filled_by tells whether the sequence comes from the search (``completion``) or from best fit.
    """
    spark = cut.sparkSession
    by = cut.groupBy("length").agg(F.count("*").alias("n")).withColumn("_buckets", F.ceil(F.col("n") / ranked).cast("long"))
    by = inline_rows(spark, [tuple(r) for r in by.collect()], "_length long, _n long, _buckets long")  # a row for each length
    mark = F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32"), F.col("_buckets")).cast("long")
    cut = cut.join(F.broadcast(by), F.col("length") == F.col("_length")).withColumn("_bucket", mark).drop("_length", "_n", "_buckets")
    counted = cut.groupBy("length", "_bucket").agg(F.count("*").alias("n")).collect()  # one for each length, and one more for each ``ranked`` rows
    counts: dict[int, int] = {}
    before = []
    for length, bucket, n in sorted(tuple(r) for r in counted):
        before.append((length, bucket, counts.get(length, 0)))
        counts[length] = counts.get(length, 0) + n
    packing = solve(counts, size, effort)
    table = inline_rows(spark, places(packing.patterns), "_l long, _first long, _end long, _times long, _sequence long, _offset long")
    shift = inline_rows(spark, before, "length long, _bucket long, _before long")
    order = Window.partitionBy("length", "_bucket").orderBy("doc_id", "piece", "ids_crc32")
    inside = cut.withColumn("_in", F.row_number().over(order) - 1)
    placed = inside.join(F.broadcast(shift), ["length", "_bucket"]).withColumn("_rank", F.col("_in") + F.col("_before"))
    hit = (F.col("length") == F.col("_l")) & (F.col("_rank") >= F.col("_first")) & (F.col("_rank") < F.col("_end"))
    at = F.col("_rank") - F.col("_first")
    out = placed.join(F.broadcast(table), hit)
    out = out.withColumn("sequence_id", (F.col("_sequence") + F.floor(at / F.col("_times"))).cast("long"))
    out = out.withColumn("offset", F.col("_offset") + F.pmod(at, F.col("_times")) * F.col("length"))
    filled = F.when(F.col("sequence_id") < packing.completed, "completion").otherwise("best_fit")
    return out.select(*[c for c in cut.columns if c != "_bucket"], "sequence_id", "offset", filled.alias("filled_by"))


def pack_documents(docs: DataFrame, tokenizer: str, kind: str = "word", end_id: int = 0, size: int = SIZE) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset and filled_by of each piece.

    Documents of more than ``size`` ids are cut into pieces of that length, the last may be shorter; no other is cut. A
    null or empty text is the end id alone. Null doc_ids and repeated rows are packed like others. An empty table gives an empty result.
    """
    cut = written(pieces(docs, tokenizer, kind, end_id, size))
    return pack(cut, size).select("doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset", "filled_by")
