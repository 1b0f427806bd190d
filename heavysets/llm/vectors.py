"""Embedding near-duplicates through an inverted multi-index.

Vectors are brought to unit length and cut in halves. Each half has a codebook of its own, fitted on a bounded
sample; a vector's cell is the pair of its nearest centroids, so the two codebooks make a product grid. A query
visits cells by the multi-sequence order: the two lists of centroids are walked in order of a lower bound on the
distance that a neighbour in that cell must have in that half, smallest sums of squares first. The walk ends where
the sum exceeds what the target recall asks for: the sums that neighbours at the threshold need are measured
on the sample, on its own links and on points laid at the threshold in random directions. A target recall of 1 walks
on to the squared distance that the threshold allows, beyond which no neighbour can be. What is found is
verified in double precision. The number of centroids is the one of least estimated work on the sample.

Rows of one cell are dealt into chunks by a hash, and a task gets one chunk of queries and one of entries, so that
no task holds an unbounded cell. A task returns counts and a spanning forest of its links, never the pairs.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, written
from .components import components
from .neardup import forest

COSINE = 0.98
SAMPLE = 10_000
CHUNK = 1024
RECALL = 0.9995
CENTROIDS = (4, 8, 16, 32, 64, 128, 256)
#: Work of a visited cell against that of one comparison.
VISIT = 1000
TRIED = 400
ROUNDS = 8
_SLACK = 1e-9
#: Sums that a block of walks holds at once.
WALKED = 1 << 20


def codebook(half: np.ndarray, k: int, seed: int = 3) -> np.ndarray:
    """k centroids of the rows, by Lloyd's rounds from random rows."""
    rng = np.random.default_rng(seed)
    centres = half[rng.permutation(len(half))[: min(k, len(half))]].copy()
    for _ in range(ROUNDS):
        near = distances(half, centres).argmin(axis=1)
        count = np.bincount(near, minlength=len(centres))
        total = np.zeros_like(centres)
        np.add.at(total, near, half)
        centres[count > 0] = total[count > 0] / count[count > 0, None]
    return np.unique(centres, axis=0)


def distances(rows: np.ndarray, centres: np.ndarray) -> np.ndarray:
    return np.maximum(0, (rows**2).sum(axis=1)[:, None] - 2 * rows @ centres.T + (centres**2).sum(axis=1)[None, :])


def bounds(rows: np.ndarray, centres: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Nearest centroid of each row, and the squared distance that any point of each centroid's cell has from the row at least."""
    d = distances(rows, centres)
    near = d.argmin(axis=1)
    gap = np.sqrt(distances(centres, centres))[near]
    with np.errstate(divide="ignore", invalid="ignore"):
        low = np.where(gap > 0, (d - d.min(axis=1, keepdims=True)) / (2 * gap), 0.0)
    return near, np.maximum(0, low) ** 2


def visits(low1: np.ndarray, low2: np.ndarray, most: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, i, j) of the cells that each row's walk visits, in rising order of low1[row, i] + low2[row, j] up to ``most``.

    The walks of a block of rows go on together; both lists are short, so the merged sequence is one sorting.
    """
    found = []
    step = max(1, WALKED // (low1.shape[1] * low2.shape[1]))
    for at in range(0, len(low1), step):
        sums = low1[at : at + step, :, None] + low2[at : at + step, None, :]
        row, i, j = np.nonzero(sums <= most)
        order = np.lexsort((sums[row, i, j], row))
        found.append((row[order] + at, i[order], j[order]))
    return tuple(np.concatenate(c) for c in zip(*found, strict=True)) if found else (np.zeros(0, np.int64),) * 3


class Index:
    """Two codebooks and how far a walk goes."""

    def __init__(self, drawn: np.ndarray, k: int, cosine: float, recall: float):
        self.half = (drawn.shape[1] + 1) // 2
        first, second = self.parts(drawn)
        self.books = codebook(first, k), codebook(second, k, 4)
        self.most = 2 - 2 * cosine + _SLACK
        if recall < 1:
            self.most = min(self.most, 1.1 * self._needed(drawn, cosine, recall) + _SLACK)

    def parts(self, unit: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        return unit[:, : self.half], unit[:, self.half :] if unit.shape[1] > 1 else np.zeros((len(unit), 1))

    def bounds(self, unit: np.ndarray) -> tuple:
        first, second = self.parts(unit)
        return (*bounds(first, self.books[0]), *bounds(second, self.books[1]))

    def _needed(self, drawn: np.ndarray, cosine: float, recall: float) -> float:
        """The sum that so large a share of neighbours needs."""
        near1, low1, near2, low2 = self.bounds(drawn)
        rng = np.random.default_rng(9)
        aside = rng.normal(size=drawn.shape)
        aside -= (aside * drawn).sum(axis=1)[:, None] * drawn
        aside /= np.maximum(np.linalg.norm(aside, axis=1), 1e-12)[:, None]
        first, second = self.parts(cosine * drawn + np.sqrt(max(0.0, 1 - cosine * cosine)) * aside)
        row = np.arange(len(drawn))
        laid = low1[row, distances(first, self.books[0]).argmin(axis=1)] + low2[row, distances(second, self.books[1]).argmin(axis=1)]
        out = float(np.quantile(laid, recall)) if len(laid) else 0.0
        own = []
        for at in range(0, len(drawn), 500):
            a, b = np.nonzero(drawn[at : at + 500] @ drawn.T >= cosine)
            own.append(low1[at + a, near1[b]] + low2[at + a, near2[b]])
        own = np.concatenate(own) if own else np.zeros(0)
        return max(out, float(np.quantile(own, recall)) if len(own) else 0.0)

    def work(self, tried: np.ndarray, rows: float) -> float:
        """Estimated work of a query among so many rows."""
        _, low1, _, low2 = self.bounds(tried)
        seen = np.mean([(a[:, None] + b[None, :] <= self.most).sum() for a, b in zip(low1, low2, strict=True)])
        return float(seen * (VISIT + rows / (len(self.books[0]) * len(self.books[1]))))


def fit(drawn: np.ndarray, rows: float, cosine: float, recall: float) -> Index:
    best = None
    for k in CENTROIDS:
        index = Index(drawn, k, cosine, recall)
        work = index.work(drawn[:TRIED], rows)
        if best is not None and work >= best[0]:
            break
        best = work, index
    return best[1]


def _matrix(column) -> np.ndarray:
    return np.stack([np.asarray(x, dtype=np.float64) for x in column]) if len(column) else np.zeros((0, 1))


def compare(frame: pd.DataFrame, cosine: float) -> pd.DataFrame:
    """Links of a task's queries with its entries: weighted counts (a, n) and forest edges (a, b)."""
    asks, entries = frame[frame["ask"]], frame[~frame["ask"]]
    if not len(asks) or not len(entries):
        return pd.DataFrame({"a": [], "b": [], "n": []}).astype("Int64")
    p, x = _matrix(asks["e"]), _matrix(entries["e"])
    cos = (p @ x.T) / (np.sqrt((p * p).sum(axis=1))[:, None] * np.sqrt((x * x).sum(axis=1))[None, :])
    mine, theirs = asks["rep"].to_numpy(), entries["rep"].to_numpy()
    linked = (cos >= cosine) & (mine[:, None] != theirs[None, :])
    n = linked @ entries["copies"].to_numpy()
    square = np.zeros((len(mine) + len(theirs),) * 2, dtype=bool)
    square[: len(mine), len(mine) :] = linked
    square[len(mine) :, : len(mine)] = linked.T
    ids = np.concatenate((mine, theirs))
    edges = [(int(ids[a]), int(ids[b])) for a, b in forest(square)]
    hit = n > 0
    rows = [*((int(a), None, int(c)) for a, c in zip(mine[hit], n[hit], strict=True)), *((a, b, None) for a, b in edges if a != b)]
    return pd.DataFrame(rows, columns=["a", "b", "n"]).astype("Int64")


def vector_links(vectors: DataFrame, cosine: float = COSINE, chunk: int = CHUNK, sample: int = SAMPLE, recall: float = RECALL) -> DataFrame:
    """vec_id, n_links, component_id and kept of each row of (vec_id, embedding, label).

    Rows are linked when their labels are equal and not null, their vectors have the same length and their cosine is at
    least ``cosine``. A vector that is null, empty, zero or holds a null or a number that is not finite is linked
    with nothing, and so is a row without vec_id. Equal vectors of a label are compared once and counted as often
    as they stand there. An empty table gives an empty result.
    """
    spark = vectors.sparkSession
    bounded_batches(spark)
    rows = vectors.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("embedding").alias("e"), "label")
    sound = F.forall("e", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists("e", lambda v: v != 0)
    sound = F.coalesce(F.col("vec_id").isNotNull() & F.col("label").isNotNull() & sound, F.lit(False))
    distinct = written(rows.filter(sound).groupBy("label", "e").agg(F.min("vec_id").alias("rep"), F.count("*").alias("copies")))
    common = distinct.groupBy(F.size("e").alias("d")).agg(F.count("*").alias("n")).orderBy(F.desc("n"), "d").first()
    if common is None:
        return rows.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    width = common["d"]
    drawn = _matrix([r["e"] for r in distinct.filter(F.size("e") == width).orderBy(F.xxhash64("rep", "label"), "rep").limit(sample).select("e").collect()])
    drawn /= np.linalg.norm(drawn, axis=1)[:, None]
    labels = distinct.select("label").distinct().count()
    index = fit(drawn, common["n"] / labels, cosine, recall)
    kind = vectors.schema["embedding"].dataType.simpleString()
    schema = f"label string, rep long, copies long, e {kind}, width int, i int, j int, ask boolean"

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = np.diff(batch["e"].offsets.to_numpy())
            same, odd = np.flatnonzero(sizes == width), np.flatnonzero(sizes != width)
            # A row as an entry of its own cell, then as a query of every cell that its walk visits; other lengths share one cell.
            at, i, j, asks = [odd, odd], [np.full(2 * len(odd), -1)], [np.full(2 * len(odd), -1)], [np.zeros(len(odd), bool), np.ones(len(odd), bool)]
            if len(same):
                unit = batch["e"].take(pa.array(same)).flatten().to_numpy(zero_copy_only=False).astype(np.float64).reshape(-1, width)
                near1, low1, near2, low2 = index.bounds(unit / np.linalg.norm(unit, axis=1)[:, None])
                row, x, y = visits(low1, low2, index.most)
                at += [same, same[row]]
                i += [near1, x]
                j += [near2, y]
                asks += [np.zeros(len(same), bool), np.ones(len(row), bool)]
            i, j, asks = (np.concatenate(c) for c in (i, j, asks))
            part = batch.take(pa.array(np.concatenate(at)))
            more = [pa.array(i, pa.int32()), pa.array(j, pa.int32()), pa.array(asks)]
            yield pa.RecordBatch.from_arrays([*(part[c] for c in ("label", "rep", "copies", "e", "width")), *more], names=["label", "rep", "copies", "e", "width", "i", "j", "ask"])

    flat = distinct.select(F.col("label").cast("string").alias("label"), "rep", "copies", "e", F.size("e").alias("width"))
    placed = written(flat.mapInArrow(place, schema))
    cell = ["label", "width", "i", "j"]
    sums = placed.groupBy(*cell).agg(F.sum(F.col("ask").cast("long")).alias("asks"), F.sum((~F.col("ask")).cast("long")).alias("entries")).filter("asks > 0 and entries > 0")
    mark = F.xxhash64("rep", F.lit(5))
    parts_a, parts_e = F.ceil(F.col("asks") / chunk).cast("int"), F.ceil(F.col("entries") / chunk).cast("int")
    own = F.pmod(mark, F.when(F.col("ask"), parts_a).otherwise(parts_e)).cast("int")
    others = F.sequence(F.lit(0), F.when(F.col("ask"), parts_e).otherwise(parts_a) - 1)
    laid = placed.join(sums, cell).withColumn("own", own).withColumn("other", F.explode(others))
    laid = laid.withColumn("p", F.when(F.col("ask"), F.col("own")).otherwise(F.col("other"))).withColumn("q", F.when(F.col("ask"), F.col("other")).otherwise(F.col("own")))
    # Without this the tasks of a cell would stay together where the join has put the cell.
    laid = laid.select(*cell, "p", "q", "rep", "copies", "e", "ask").repartition(*cell, "p", "q")
    found = written(laid.groupBy(*cell, "p", "q").applyInPandas(lambda frame: compare(frame, cosine), "a long, b long, n long"))

    counts = found.filter("n is not null").groupBy(F.col("a").alias("rep")).agg(F.sum("n").alias("links"))
    classes = components(found.filter("b is not null").select("a", "b"))
    known = distinct.join(counts, "rep", "left").join(classes, F.col("rep") == F.col("node"), "left")
    known = written(known.select("label", "e", (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("links"), F.coalesce("component", "rep").alias("class")))
    out = rows.withColumn("key", F.when(sound, F.col("e"))).join(known.withColumnRenamed("e", "key"), ["label", "key"], "left")
    component = F.coalesce("class", "vec_id")
    return out.select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.col("vec_id").eqNullSafe(component).alias("kept"))
