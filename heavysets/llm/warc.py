"""WARC archives: writing, and reading back by verified chains of record boundaries.

A reader that splits an archive into blocks cannot trust the record magic, as payloads may hold it too. Each
task therefore scans its block for every place that looks like a record's head, reads the head's lengths and
so gets the offset of the would-be successor. Inside the block these pointers are followed by doubling, which
leaves for each candidate the first offset beyond the block that its chain leads to. Between blocks the same
is done with joins: starting at offset 0 of each file, a chain of doubling rounds marks the reachable
entrances. Blocks are then read from their entrance, so nothing but reachable records is ever returned.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches, shared_dir, written
from .files import new_file, place

MAGIC = b"WARC/1.1\r\n"
END = b"\r\n\r\n"
#: First guess of how far a head reaches; more is read where it does not end there.
HEAD = 1 << 16
BLOCK = 8 << 20
LEAST = 100
DATE = "2024-01-01T00:00:00Z"
_LENGTH = re.compile(rb"\r\nContent-Length: *(\d+)\r\n", re.I)


def record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """One record. A revisit holds the HTTP head alone; the payload's digest and length stand in its WARC head."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if refers_to is not None else http + payload
    name = "null" if page_id is None else str(page_id)
    lines = [
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: <urn:page:{name}>",
        f"WARC-Date: {DATE}",
        f"WARC-Payload-Digest: sha256:{digest}",
        f"X-Payload-Length: {len(payload)}",
        "Content-Type: application/http; msgtype=response",
        f"Content-Length: {len(block)}",
    ]
    if url is not None:
        lines.insert(2, "WARC-Target-URI: " + "".join(c if c > " " and c != "\x7f" else "".join(f"%{b:02X}" for b in c.encode()) for c in url))
    if refers_to is not None:
        lines[1:1] = [f"WARC-Refers-To: <urn:page:{refers_to}>", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    return MAGIC + "\r\n".join(lines).encode() + END + block + END


def head_of(data: bytes, at: int) -> tuple[int, int] | None:
    """(offset behind the head, content length) of a record that would begin at ``at``; None if no whole head is there."""
    if not data.startswith(MAGIC, at):
        return None
    end = data.find(END, at)
    found = _LENGTH.search(data, at, end + 2) if end >= 0 else None
    return (end + 4, int(found[1])) if found else None


def candidates(data: bytes, origin: int, stop: int, size: int) -> tuple[np.ndarray, np.ndarray] | None:
    """Offsets in [origin, stop) that look like a head, and where each one's successor would begin.

    None if a head goes on behind the data, though the file does too. What follows a place is looked for once and
    kept until a place lies behind it, so many false heads before one far end cost no more than one.
    """
    offsets, after = [], []
    at, end = data.find(MAGIC), -1
    length = _LENGTH.search(data, max(0, at))
    while 0 <= at < stop - origin:
        if end < at:
            end = data.find(END, at)
            if end < 0 and origin + len(data) < size:
                return None
            if end < 0:
                break
        if length and length.start() < at:
            length = _LENGTH.search(data, at)
        if length and length.end() <= end + 2:
            nxt = origin + end + 4 + int(length[1]) + len(END)
            if nxt <= size:
                offsets.append(origin + at)
                after.append(nxt)
        at = data.find(MAGIC, at + 1)
    return np.array(offsets, dtype=np.int64), np.array(after, dtype=np.int64)


def leave(offsets: np.ndarray, after: np.ndarray, stop: int) -> np.ndarray:
    """For each candidate the first offset at or beyond ``stop`` on its chain; -1 if the chain breaks."""
    place_of = np.searchsorted(offsets, after)
    inside = after < stop
    ok = inside & (place_of < len(offsets))
    ok[ok] = offsets[place_of[ok]] == after[ok]
    n = len(offsets)  # n: left the block, n + 1: broken
    jump = np.where(ok, place_of, np.where(inside, n + 1, n))
    jump = np.concatenate((jump, [n, n + 1]))
    value = np.concatenate((np.where(inside, -1, after), [-1, -1]))
    for _ in range(max(1, n).bit_length() + 1):
        value = np.where(jump < n, value[np.minimum(jump, n - 1)] if n else value, value)
        jump = jump[jump]
    return value[:n]


def write_archives(pages: DataFrame, least: int = LEAST) -> DataFrame:
    """One archive for each task; returns their list (path, size, records).

    Equal payloads of ``least`` bytes at least: the smallest page_id is the response. The groups are counted by
    digest before any html moves, and only groups of two or more are joined to the pages.
    """
    spark = pages.sparkSession
    bounded_batches(spark)
    folder = shared_dir(spark)
    payload = F.coalesce(F.col("html"), F.lit("")).cast("binary")
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", payload.alias("payload"))
    rows = rows.withColumn("digest", F.unhex(F.sha2("payload", 256)))
    groups = rows.filter(F.octet_length("payload") >= least).groupBy("digest").agg(F.min("page_id").alias("first"), F.count("*").alias("n")).filter("n > 1 and first is not null").select(F.col("digest").alias("same"), "first")
    groups = written(groups)
    rows = rows.join(groups, F.col("digest") == F.col("same"), "left").select("page_id", "url", "payload", "digest", F.when(~F.col("page_id").eqNullSafe(F.col("first")), F.col("first")).alias("refers_to"))

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        path, out, at, n = "", None, 0, 0
        for batch in batches:
            if batch.num_rows and out is None:
                path = new_file(folder, ".warc")
                system, name = place(path)
                out = system.open_output_stream(name)
            for page, url, body, digest, first in zip(*(batch[c].to_pylist() for c in ("page_id", "url", "payload", "digest", "refers_to")), strict=True):
                got = record(page, url, body, digest.hex(), first)
                out.write(got)
                at, n = at + len(got), n + 1
        if out is not None:
            out.close()
            yield pa.RecordBatch.from_pydict({"path": [path], "size": [at], "records": [n]})

    return written(rows.mapInArrow(write, "path string, size long, records long"))


def _read(path: str, first: int, end: int) -> bytes:
    system, name = place(path)
    with system.open_input_file(name) as file:
        file.seek(first)
        return file.read(end - first)


def entrances(archives: DataFrame, block: int = BLOCK) -> DataFrame:
    """(path, size, entrance) of each reachable block: the offset of its first true record."""
    spark = archives.sparkSession
    tasks = int(spark.conf.get("spark.sql.shuffle.partitions"))
    blocks = archives.select("path", "size", F.explode(F.sequence(F.lit(0).cast("long"), (F.col("size") - 1).cast("long"), F.lit(block).cast("long"))).alias("origin")).filter("size > 0")

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, size, origin in zip(*(batch[c].to_pylist() for c in ("path", "size", "origin")), strict=True):
                stop = min(size, origin + block)
                more, found = HEAD, None
                while found is None:
                    found = candidates(_read(path, origin, min(size, stop + more)), origin, stop, size)
                    more *= 4
                offsets, after = found
                out = leave(offsets, after, stop)
                keep = out >= 0
                yield pa.RecordBatch.from_pydict({"path": [path] * int(keep.sum()), "size": [size] * int(keep.sum()), "at": offsets[keep], "to": out[keep]}, schema=LINKS)

    links = written(blocks.repartition(tasks, "path", "origin").mapInArrow(scan, "path string, size long, at long, to long"))
    # Only candidates that some chain enters, or a file's start, can be entrances.
    entered = links.select("path", F.col("to").alias("at")).union(archives.select("path", F.lit(0).cast("long"))).distinct()
    jump = written(links.join(entered, ["path", "at"], "left_semi"))
    reach = written(archives.filter("size > 0").select("path", "size", F.lit(0).cast("long").alias("at")))
    known = reach.count()
    while True:
        step = jump.select("path", "at", "to")
        more = reach.join(step, ["path", "at"]).select("path", "size", F.col("to").alias("at")).filter("at < size")
        reach = written(reach.union(more).distinct())
        if (now := reach.count()) == known:
            return reach.withColumnRenamed("at", "entrance")
        known = now
        second = step.select("path", F.col("at").alias("to"), F.col("to").alias("then"))
        jump = written(jump.join(second, ["path", "to"], "left").select("path", "size", "at", F.coalesce("then", "to").alias("to")))


LINKS = pa.schema([("path", pa.string()), ("size", pa.int64()), ("at", pa.int64()), ("to", pa.int64())])
ROWS = pa.schema([("page_id", pa.int64()), ("payload_bytes", pa.int64()), ("payload_digest", pa.string()), ("record_type", pa.string()), ("refers_to", pa.int64()), ("url", pa.string()), ("record_bytes", pa.int64())])


def parse(data: bytes, at: int) -> tuple[dict, int]:
    """The row of the record at ``at`` and the offset behind it. The payload of a response is checked against its digest."""
    start, length = head_of(data, at)
    fields = dict(line.split(": ", 1) for line in data[at + len(MAGIC) : start - 4].decode().split("\r\n"))
    page = fields["WARC-Record-ID"][len("<urn:page:") : -1]
    digest = fields["WARC-Payload-Digest"].removeprefix("sha256:")
    kind, n = fields["WARC-Type"], int(fields["X-Payload-Length"])
    if kind == "response":
        body = data.index(END, start) + 4
        payload = memoryview(data)[body : start + length]
        if len(payload) != n or hashlib.sha256(payload).hexdigest() != digest:
            raise ValueError(f"record {page}: the payload does not match its digest")
    refers = fields.get("WARC-Refers-To")
    end = start + length + len(END)
    return {"page_id": None if page == "null" else int(page), "payload_bytes": n, "payload_digest": digest, "record_type": kind, "refers_to": int(refers[len("<urn:page:") : -1]) if refers else None, "url": fields.get("WARC-Target-URI"), "record_bytes": end - at}, end


def read_archives(archives: DataFrame, block: int = BLOCK) -> DataFrame:
    """The reachable records of the archives, one row each."""
    tasks = int(archives.sparkSession.conf.get("spark.sql.shuffle.partitions"))

    def walk(path: str, size: int, entrance: int) -> Iterator[dict]:
        stop = min(size, (entrance // block + 1) * block)
        data, origin, at = _read(path, entrance, min(size, stop + HEAD)), entrance, entrance
        while at < stop:
            more = HEAD
            while not (got := head_of(data, at - origin)) and origin + len(data) < size:  # the head runs past what was read
                data, origin, more = _read(path, at, min(size, at + more)), at, 4 * more
            if not got:
                raise ValueError(f"{path}: no record at {at}")
            if got[0] + got[1] + len(END) > len(data):  # the payload does
                data, origin = _read(path, at, min(size, origin + got[0] + got[1] + len(END))), at
            row, end = parse(data, at - origin)
            yield row
            at = origin + end

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, size, entrance in zip(*(batch[c].to_pylist() for c in ("path", "size", "entrance")), strict=True):
                yield pa.RecordBatch.from_pylist(list(walk(path, size, entrance)), schema=ROWS)

    return entrances(archives, block).repartition(tasks, "path", "entrance").mapInArrow(read, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long, url string, record_bytes long")


def round_trip(pages: DataFrame, block: int = BLOCK, least: int = LEAST) -> DataFrame:
    """Writes a record for each page and reads all archives back.

    A null html is an empty payload; a null page_id is written as such and never referred to; repeated rows of the
    smallest page_id are all responses. An empty table writes no archive and gives no row.
    """
    return read_archives(write_archives(pages, least), block)
