"""Consistent-hash ring with virtual nodes and bounded loads, from DataFrame functions only.

The ring has a fixed number of cells. Every shard owns the cells that end at its virtual nodes. A row falls
into the cell of its key's hash and belongs to the first virtual node clockwise; when that shard is full, the
row goes on to the next virtual node whose shard has room. Loads are bounded by ``slack``: a shard takes
``ceil((1 + slack) * rows / shards)`` rows at most, and with ``slack=0`` the capacities add up to the number of rows, so that
every shard is filled and counts differ by one at most.

What overflows where is worked out from the cells' counts alone (a table of fixed size), so rows move once,
by cell, and no task holds a shard. Rows of equal keys share a cell; keys are document ids.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import crc_text, inline_rows, text_bytes

CELLS = 8192
VIRTUAL = 32
#: Rows of one cell that are ranked in one task.
RANKED = 1_000_000


def ring(shards: int, virtual: int = VIRTUAL, cells: int = CELLS) -> list[tuple[int, int]]:
    """(cell, shard) of the virtual nodes, clockwise. A node whose cell is taken goes to the next free one."""
    if shards < 1 or shards * virtual > cells:
        raise ValueError("shards * virtual must lie between 1 and the number of cells")
    taken: dict[int, int] = {}
    for shard in range(shards):
        for copy in range(virtual):
            at = int.from_bytes(hashlib.blake2b(f"{shard}/{copy}".encode(), digest_size=8).digest(), "big") % cells
            while at in taken:
                at = (at + 1) % cells
            taken[at] = shard
    return sorted(taken.items())


def owners(nodes: list[tuple[int, int]], cells: int = CELLS) -> list[int]:
    """For each cell the place, in ``nodes``, of the first virtual node at or after it."""
    out, at = [], 0
    for cell in range(cells):
        while at < len(nodes) and nodes[at][0] < cell:
            at += 1
        out.append(at % len(nodes))
    return out


def flow(counts: dict[int, int], shards: int, slack: float = 0.0, virtual: int = VIRTUAL, cells: int = CELLS) -> list[tuple]:
    """Segments (cell, first rank, end rank, shard, first slot, home shard) that deal out all rows of all cells."""
    nodes = ring(shards, virtual, cells)
    home = owners(nodes, cells)
    total = sum(counts.values())
    if slack:
        room = [-int(-(1 + slack) * total // shards)] * shards
    else:
        room = [total // shards + (s < total % shards) for s in range(shards)]
    used = [0] * shards
    out = []
    # Rows wait at a node as (cell, first rank, end rank); each round every node takes what fits and sends the rest on.
    waiting: dict[int, list] = {}
    for cell in range(cells):
        if counts.get(cell):
            waiting.setdefault(home[cell], []).append((cell, 0, counts[cell]))
    while waiting:
        sent: dict[int, list] = {}
        for node in sorted(waiting):
            shard = nodes[node][1]
            for cell, first, end in waiting[node]:
                n = min(end - first, room[shard] - used[shard])
                if n:
                    out.append((cell, first, first + n, shard, used[shard], nodes[home[cell]][1]))
                    used[shard] += n
                if first + n < end:
                    sent.setdefault((node + 1) % len(nodes), []).append((cell, first + n, end))
        waiting = sent
    return out


def assign(df: DataFrame, key: Column, ties: list[Column], shards: int, slack: float = 0.0, virtual: int = VIRTUAL, cells: int = CELLS, ranked: int = RANKED) -> DataFrame:
    """``df`` with shard, slot (gapless from 0 in each shard) and home_shard (where the ring alone would put the row).

    key: 64-bit hash that places a row; ties: what orders the rows of a cell. Null keys hash like any other
    value; rows that agree in key and ties may swap places with each other, which changes no result row. An
    empty table gives an empty result.
    """
    spark = df.sparkSession
    cell = F.pmod(F.shiftrightunsigned(key, 16), F.lit(cells)).cast("int")
    placed = df.withColumn("_cell", cell).withColumn("_part", F.lit(0))
    counts = {r["_cell"]: r["n"] for r in placed.groupBy("_cell").agg(F.count("*").alias("n")).collect()}  # at most `cells` rows
    table = inline_rows(spark, flow(counts, shards, slack, virtual, cells), "_at int, _first long, _end long, shard int, _slot long, home_shard int")
    full = [(c, -(-n // ranked)) for c, n in counts.items() if n > ranked]
    if full:  # a cell of very many rows is ranked in parts, which follow each other
        parts = inline_rows(spark, full, "_full int, _parts int")
        turn = F.when(F.col("_parts").isNotNull(), F.pmod(F.xxhash64(*ties), F.col("_parts"))).otherwise(0).cast("int")
        placed = placed.join(F.broadcast(parts), F.col("_cell") == F.col("_full"), "left").withColumn("_part", turn).drop("_full", "_parts")
        rows = placed.filter(F.col("_cell").isin([c for c, _ in full])).groupBy("_cell", "_part").agg(F.count("*").alias("n")).collect()
        before, seen = [], {}
        for c, part, n in sorted(tuple(r) for r in rows):
            before.append((c, part, seen.get(c, 0)))
            seen[c] = seen.get(c, 0) + n
        shift = inline_rows(spark, before, "_c int, _p int, _before long")
        placed = placed.join(F.broadcast(shift), (F.col("_cell") == F.col("_c")) & (F.col("_part") == F.col("_p")), "left").drop("_c", "_p")
    else:
        placed = placed.withColumn("_before", F.lit(0).cast("long"))
    inside = F.row_number().over(Window.partitionBy("_cell", "_part").orderBy(*ties)) - 1
    ranks = placed.withColumn("_rank", inside.cast("long") + F.coalesce("_before", F.lit(0)))
    hit = (F.col("_cell") == F.col("_at")) & (F.col("_rank") >= F.col("_first")) & (F.col("_rank") < F.col("_end"))
    out = ranks.join(F.broadcast(table), hit).withColumn("slot", F.col("_slot") + F.col("_rank") - F.col("_first"))
    return out.drop("_cell", "_part", "_before", "_rank", "_at", "_first", "_end", "_slot")


def shard_documents(docs: DataFrame, shards: int = 40, virtual: int = VIRTUAL) -> DataFrame:
    """Documents dealt into shards under the law ``rows``: counts at most one apart.

    Size is the text's UTF-8 bytes plus 16; a null text has none and the CRC of the empty text. A null doc_id
    is placed by the text's CRC and size. Other columns of ``docs`` are not read.
    """
    rows = docs.select("doc_id", (text_bytes("text") + 16).alias("size"), crc_text("text").alias("text_crc32"))
    key = F.when(F.col("doc_id").isNull(), F.xxhash64("text_crc32", "size")).otherwise(F.xxhash64(F.col("doc_id").cast("long")))
    out = assign(rows, key, [key, F.col("doc_id"), F.col("text_crc32"), F.col("size")], shards, 0.0, virtual)
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"), "home_shard")
