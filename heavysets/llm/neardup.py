"""Near-duplicate documents: fast similarity sketches, banding and exact verification on whole shingle sets.

Documents of one shingle set are one representative from the start. Representatives that share a band meet in
a bucket. Each bucket has a hub, the member that meets most others; every member is compared with its hub on full
sets. What this leaves open are pairs of which one member at least is not linked to the hub. They are compared
in blocks: the hub's members are dealt into chunks by a hash, a task gets two chunks and multiplies their
incidence matrices, so no pair is emitted, no task holds an unbounded group, and no link between members of
a bucket is missed. Only a spanning forest of a task's links leaves it.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, lean, slices, written
from .components import components
from .shingles import bands, digests, shingle_sets, sketches

ROWS = 4
CHUNK = 512
#: Shingles of a chunk, for long documents: a chunk ends at the first of both limits (a single document may exceed it).
CELLS = 250_000
MISS = 1e-5
COLUMN_BLOCK = 4096


def band_count(percent: int, rows: int = ROWS, miss: float = MISS) -> int:
    """Bands needed so that a pair at the threshold shares none with a chance of ``miss`` at most."""
    return int(np.ceil(np.log(miss) / np.log(1 - (percent / 100) ** rows)))


def sketch_table(docs: DataFrame, k: int, percent: int, rows: int = ROWS) -> DataFrame:
    """doc_id, n (size of the shingle set), d1, d2 (digest of the set) and bands of each document."""
    bounded_batches(docs.sparkSession)
    t = rows * band_count(percent, rows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean()
        for batch in batches:
            for start, n in slices(batch["text"], 2 << 20):
                sets, offsets = shingle_sets(batch["text"].slice(start, n), k)
                d1, d2 = digests(sets, offsets)
                found = bands(sketches(sets, offsets, t), rows)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(n + 1, dtype=np.int32) * found.shape[1]), pa.array(found.reshape(-1)))
                yield pa.RecordBatch.from_arrays([batch["doc_id"].slice(start, n), pa.array(np.diff(offsets)), pa.array(d1), pa.array(d2), lists], names=["doc_id", "n", "d1", "d2", "bands"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "doc_id long, n long, d1 long, d2 long, bands array<long>")


def set_table(docs: DataFrame, k: int) -> DataFrame:
    """x (doc_id) and s, its shingle set."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lean()
        for batch in batches:
            for start, n in slices(batch["text"], 2 << 20):
                sets, offsets = shingle_sets(batch["text"].slice(start, n), k)
                yield pa.RecordBatch.from_arrays([batch["doc_id"].slice(start, n), pa.ListArray.from_arrays(pa.array(offsets.astype(np.int32)), pa.array(sets.view(np.int64)))], names=["x", "s"])

    return docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(run, "x long, s array<long>")


def overlaps(sets: list[np.ndarray]) -> np.ndarray:
    """Sizes of all intersections, as a matrix. Shingles that stand in one set alone are left out."""
    n = len(sets)
    row = np.repeat(np.arange(n, dtype=np.int32), [len(s) for s in sets])
    _, at, count = np.unique(np.concatenate(sets) if n else np.zeros(0, np.int64), return_inverse=True, return_counts=True)
    place = np.cumsum(count > 1) - 1
    keep = count[at] > 1
    row, column = row[keep], place[at][keep]
    order = np.argsort(column, kind="stable")
    row, column = row[order], column[order]
    out = np.zeros((n, n), dtype=np.float32)
    for begin in range(0, int(column[-1]) + 1 if len(column) else 0, COLUMN_BLOCK):
        a, b = np.searchsorted(column, [begin, begin + COLUMN_BLOCK])
        there = np.zeros((n, min(COLUMN_BLOCK, int(column[-1]) + 1 - begin)), dtype=np.float32)
        there[row[a:b], column[a:b] - begin] = 1
        out += there @ there.T
    return out


def forest(linked: np.ndarray) -> list[tuple[int, int]]:
    """Edges of a spanning forest of a symmetric matrix of links."""
    n = len(linked)
    free, out = np.ones(n, dtype=bool), []
    for root in range(n):
        if not free[root]:
            continue
        free[root] = False
        queue = [root]
        while queue:
            at = queue.pop()
            new = np.flatnonzero(linked[at] & free)
            free[new] = False
            out += [(at, int(x)) for x in new]
            queue += new.tolist()
    return out


def block_links(frame: pd.DataFrame, percent: int) -> pd.DataFrame:
    """Spanning forest of the links among a task's members of which one at least is open (not linked to the hub)."""
    lean()
    frame = frame.sort_values("x")
    sets = [np.asarray(s) for s in frame["s"]]
    sizes = np.array([len(s) for s in sets], dtype=np.float64)
    common = overlaps(sets)
    union = sizes[:, None] + sizes[None, :] - common
    linked = 100 * common >= percent * union
    open_ = frame["open"].to_numpy()
    linked &= open_[:, None] | open_[None, :]
    np.fill_diagonal(linked, False)
    ids = frame["x"].to_numpy()
    pairs = forest(linked)
    return pd.DataFrame({"a": ids[[p[0] for p in pairs]], "b": ids[[p[1] for p in pairs]]}, dtype="int64")


def links(docs: DataFrame, reps: DataFrame, k: int, percent: int, chunk: int = CHUNK) -> DataFrame:
    """Verified edges (a, b) whose components are those of all links between representatives (rep, n, bands) that share a band."""
    # What is counted by bucket, hub or document is written before it is joined: the other side of the join then comes straight
    # from its exchange, and Spark can split a bucket or hub that holds a large share of all rows.
    spread = reps.select("rep", F.posexplode("bands").alias("band", "h"))
    crowded = written(spread.groupBy("band", "h").agg(F.count("*").alias("m")).filter("m > 1"))
    met = written(spread.join(crowded, ["band", "h"]))
    drawn = met.groupBy("rep").agg(F.sum("m").alias("pull"))
    met = written(met.join(drawn, "rep"))
    best = F.max(F.struct("pull", (-F.col("rep")).alias("minus")))
    hubs = written(met.groupBy("band", "h").agg(best.alias("best")).select("band", "h", (-F.col("best.minus")).alias("hub")))
    pairs = met.join(hubs, ["band", "h"]).filter("rep <> hub").groupBy("hub", F.col("rep").alias("x")).agg(F.max("m").alias("m"))
    pairs = written(pairs)

    wanted = written(pairs.select("x").union(pairs.select("hub")).distinct())
    chosen = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(wanted, F.col("doc_id") == F.col("x"), "left_semi")
    sets = written(set_table(chosen, k).filter("size(s) > 0"))

    own = sets.select(F.col("x").alias("hub"), F.col("s").alias("t"))
    common = F.size(F.array_intersect("s", "t"))
    compared = pairs.join(sets, "x").join(own, "hub").select("hub", "x", "m", F.size("s").alias("size"), (100 * common >= percent * (F.size("s") + F.size("t") - common)).alias("linked"))
    # Written before the aggregate, or that would bind the join to its exchange by hub; rows that share an id come together here.
    compared = written(compared).groupBy("hub", "x").agg(F.max("m").alias("m"), F.max("linked").alias("linked"), F.max("size").cast("long").alias("size"))
    compared = written(compared)
    direct = compared.filter("linked").select(F.col("hub").alias("a"), F.col("x").alias("b"))

    # Pairs besides the hub exist in buckets of three and more; they are open if one of them is not linked to the hub.
    crowd = compared.filter("m > 2")
    is_open = ~F.col("linked")
    sums = crowd.groupBy("hub").agg(
        F.count_if(is_open).alias("open_n"),
        F.count_if("linked").alias("linked_n"),
        F.sum(F.when(is_open, F.col("size")).otherwise(0)).alias("open_cells"),
        F.sum(F.when(is_open, 0).otherwise(F.col("size"))).alias("linked_cells"),
    )
    sums = written(sums.filter("open_n > 0 and open_n + linked_n > 1"))
    parts = lambda n, cells: F.greatest(F.ceil(F.col(n) / chunk), F.ceil(F.col(cells) / CELLS))
    open_parts, linked_parts = parts("open_n", "open_cells"), parts("linked_n", "linked_cells")
    mark = F.xxhash64("x", F.lit(7))
    dealt = crowd.join(sums, "hub").select("hub", "x", (~F.col("linked")).alias("open"), open_parts.alias("po"), linked_parts.alias("pl"), F.pmod(mark, F.when(F.col("linked"), linked_parts).otherwise(open_parts)).cast("int").alias("c"))
    count = lambda n: F.when(n > 0, F.sequence(F.lit(0), (n - 1).cast("int"))).otherwise(F.array().cast("array<int>"))
    with_open = F.transform(count(F.col("po")), lambda o: F.struct(F.least(o, F.col("c")).alias("i"), F.greatest(o, F.col("c")).alias("j"), F.lit(False).alias("mixed")))
    with_linked = F.transform(count(F.col("pl")), lambda o: F.struct(F.col("c").alias("i"), o.alias("j"), F.lit(True).alias("mixed")))
    from_linked = F.transform(count(F.col("po")), lambda o: F.struct(o.alias("i"), F.col("c").alias("j"), F.lit(True).alias("mixed")))
    tasks = F.when(F.col("open"), F.concat(with_open, with_linked)).otherwise(from_linked)
    laid = dealt.withColumn("task", F.explode(tasks)).select("hub", "task.*", "x", "open").join(sets, "x")
    blocks = laid.groupBy("hub", "i", "j", "mixed").applyInPandas(lambda frame: block_links(frame, percent), "a long, b long")
    return written(direct.union(blocks))


def near_duplicates(docs: DataFrame, k: int = 5, percent: int = 80, chunk: int = CHUNK) -> DataFrame:
    """doc_id, n_shingles, component_id and kept of each document.

    Documents are linked when 100 * intersection >= percent * union of their sets of k-word shingles; a component has
    the smallest doc_id in it. A null or empty text or one of white space has no shingle and stays alone. A row with
    null doc_id is never a representative: it takes its equals' component, or null, and is kept only if alone.
    Repeated rows get equal results, an empty table none; other columns are not read.
    """
    sketch = written(sketch_table(docs, k, percent))
    groups = written(sketch.filter("n > 0").groupBy("d1", "d2", "n").agg(F.min("doc_id").alias("rep")).filter("rep is not null"))
    named = groups.select(F.col("d1").alias("e1"), F.col("d2").alias("e2"), "rep")
    reps = sketch.join(named, (F.col("doc_id") == F.col("rep")) & (F.col("d1") == F.col("e1")) & (F.col("d2") == F.col("e2"))).select("rep", "bands").dropDuplicates(["rep"])
    found = written(components(links(docs, reps, k, percent, chunk)))
    classes = groups.join(found, groups["rep"] == found["node"], "left").select("d1", "d2", "n", F.coalesce("component", "rep").alias("class"))
    out = sketch.drop("bands").join(classes, ["d1", "d2", "n"], "left")
    component = F.when(F.col("n") > 0, F.col("class")).otherwise(F.col("doc_id"))
    return out.select("doc_id", F.col("n").alias("n_shingles"), component.alias("component_id")).withColumn("kept", F.col("doc_id").eqNullSafe(F.col("component_id")))
