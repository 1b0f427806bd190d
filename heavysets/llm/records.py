"""Length-delimited binary records of token ids, with masked checksums and a separate offset index.

A record is the length of its data (8 bytes, little-endian), the masked CRC-32C of those 8 bytes, the data and the
data's masked CRC-32C: the framing of the public TFRecord format. The data are a document's ids as 2 or 4
byte integers, by the size of the vocabulary. Beside each file stands an index of 24 bytes a record (offset of the
record, offset of its first id among the file's ids, number of ids), so that a reader can shuffle.

Files follow ascending doc_id: the table is dealt by range and sorted inside each range, one file for each
task. A list of the files is written as a table; the number of ids before each file is summed from it.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import bounded_batches, shared_dir, slices, written
from .files import new_file, place
from .tokens import encoder

POLYNOMIAL = 0x82F63B78
MASK = 0xA282EAD8
LANE = 256
INDEX = np.dtype([("at", "<i8"), ("first", "<i8"), ("n", "<i8")])


def _byte_table() -> np.ndarray:
    table = np.arange(256, dtype=np.uint32)
    for _ in range(8):
        table = np.where(table & 1, (table >> 1) ^ POLYNOMIAL, table >> 1).astype(np.uint32)
    return table


def _lane_tables(table: np.ndarray) -> np.ndarray:
    """What a checksum becomes when LANE zero bytes follow it, for each of its four bytes."""
    state = (np.arange(256, dtype=np.uint32)[None, :] << np.array([0, 8, 16, 24], dtype=np.uint32)[:, None]).astype(np.uint32)
    for _ in range(LANE):
        state = table[state & 255] ^ (state >> 8)
    return state


TABLE = _byte_table()
LANES = _lane_tables(TABLE)


def masked(crc: np.ndarray) -> np.ndarray:
    crc = crc.astype(np.uint32)
    return (((crc >> np.uint32(15)) | (crc << np.uint32(17))) + np.uint32(MASK)).astype(np.uint32)


def crc32c(data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
    """CRC-32C of each run data[offsets[i]:offsets[i+1]] of bytes.

    All runs are cut into lanes of equal length, padded in front (zeros in front change nothing when the
    register starts at zero); the lanes advance together, byte by byte, and are then joined run by run.
    """
    sizes = np.diff(offsets)
    lanes = np.maximum(1, -(-np.maximum(sizes, 4) // LANE))  # short runs are padded behind the start value too
    last = np.cumsum(lanes)
    grid = np.zeros((int(last[-1]) if len(last) else 0, LANE), dtype=np.uint8)
    flat = grid.reshape(-1)
    to = np.repeat(last * LANE - sizes - (np.cumsum(sizes) - sizes), sizes) + np.arange(int(sizes.sum()))
    flat[to] = data[int(offsets[0]) : int(offsets[-1])]
    long = sizes >= 4
    for k in range(4):  # the start value of all ones, laid over the first four bytes
        flat[(last * LANE - sizes + k)[long]] ^= 255
    state = np.zeros(len(grid), dtype=np.uint32)
    columns = np.ascontiguousarray(grid.T)
    for k in range(LANE):
        state = TABLE[(state ^ columns[k]) & 255] ^ (state >> 8)
    out = state[last - lanes]
    for k in range(1, int(lanes.max()) if len(lanes) else 1):
        more = np.flatnonzero(lanes > k)
        was = out[more]
        was = LANES[0, was & 255] ^ LANES[1, (was >> 8) & 255] ^ LANES[2, (was >> 16) & 255] ^ LANES[3, was >> 24]
        out[more] = was ^ state[last[more] - lanes[more] + k]
    for i in np.flatnonzero(~long):
        crc = 0xFFFFFFFF
        for b in data[offsets[i] : offsets[i + 1]].tolist():
            crc = int(TABLE[(crc ^ b) & 255]) ^ (crc >> 8)
        out[i] = crc
    return out ^ np.uint32(0xFFFFFFFF)


def frame(ids: np.ndarray, offsets: np.ndarray, width: int) -> tuple[bytes, np.ndarray]:
    """The framed records of a batch and each record's place."""
    data = ids.astype(f"<u{width}").view(np.uint8)
    offsets = offsets * width
    sizes = np.diff(offsets)
    heads = sizes.astype("<u8").view(np.uint8).reshape(-1, 8)
    head_crc = masked(crc32c(heads.reshape(-1), np.arange(len(sizes) + 1) * 8)).astype("<u4").view(np.uint8).reshape(-1, 4)
    data_crc = masked(crc32c(data, offsets)).astype("<u4").view(np.uint8).reshape(-1, 4)
    ends = np.cumsum(sizes + 16)
    starts = ends - sizes - 16
    out = np.empty(int(ends[-1]) if len(ends) else 0, dtype=np.uint8)
    out[starts[:, None] + np.arange(8)] = heads
    out[starts[:, None] + np.arange(8, 12)] = head_crc
    out[(ends - 4)[:, None] + np.arange(4)] = data_crc
    out[np.repeat(starts + 12 - offsets[:-1], sizes) + np.arange(len(data))] = data
    return out.tobytes(), starts


def write_records(docs: DataFrame, tokenizer: str, kind: str = "byte", end_id: int = 0, width: int = 2) -> DataFrame:
    """Writes the documents' ids and returns the list of files: path, doc ids, first and last doc_id, ids, bytes and ids before."""
    spark = docs.sparkSession
    bounded_batches(spark)
    folder = shared_dir(spark)

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes = encoder(tokenizer, kind)
        path, out, index = "", None, None
        at = first = rows = 0
        span: list = []
        for batch in batches:
            if not batch.num_rows:
                continue
            if out is None:
                path = new_file(folder, ".records")
                system, name = place(path)
                out, index = system.open_output_stream(name), system.open_output_stream(f"{name}.index")
            for start, n in slices(batch["text"], 8 << 20):
                ids, offsets = codes.encode(batch["text"].slice(start, n))
                gaps = np.arange(1, n + 1)
                full = np.full(len(ids) + n, end_id, dtype=np.uint32)
                full[np.arange(len(ids)) + np.repeat(gaps - 1, np.diff(offsets))] = ids
                offsets = offsets + np.arange(n + 1)
                if len(full) and int(full.max()) >= 1 << (8 * width):
                    raise ValueError("an id does not fit the record's integer width")
                framed, places = frame(full, offsets, width)
                out.write(framed)
                entry = np.empty(n, dtype=INDEX)
                entry["at"], entry["first"], entry["n"] = at + places, first + offsets[:-1], np.diff(offsets)
                index.write(entry.tobytes())
                at, first, rows = at + len(framed), first + len(full), rows + n
            keys = batch["doc_id"].to_pylist()
            span = [span[0] if span else keys[0], keys[-1]]
            ids_of.append(np.array([-1 if k is None else k for k in keys], dtype="<i8"))
            known.append(np.array([k is not None for k in keys], dtype=np.uint8))
        if out is not None:
            out.close()
            index.close()
            with system.open_output_stream(f"{name}.ids") as to:
                to.write(np.concatenate(ids_of).tobytes())
                to.write(np.concatenate(known).tobytes())
            ids_of.clear()
            known.clear()
            yield pa.RecordBatch.from_pydict({"path": [path], "rows": [rows], "first_id": [span[0]], "last_id": [span[1]], "n_ids": [first], "n_bytes": [at], "part": [_part()]}, schema=LIST)

    ids_of: list = []
    known: list = []
    rows = docs.select(F.col("doc_id").cast("long"), "text").repartitionByRange(F.col("doc_id").asc_nulls_first()).sortWithinPartitions(F.col("doc_id").asc_nulls_first(), F.crc32(F.coalesce("text", F.lit("")).cast("binary")))
    files = written(rows.mapInArrow(write, "path string, rows long, first_id long, last_id long, n_ids long, n_bytes long, part int"))
    order = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # a row for each file
    return files.withColumn("before", F.coalesce(F.sum("n_ids").over(order), F.lit(0)).cast("long"))


LIST = pa.schema([("path", pa.string()), ("rows", pa.int64()), ("first_id", pa.int64()), ("last_id", pa.int64()), ("n_ids", pa.int64()), ("n_bytes", pa.int64()), ("part", pa.int32())])
READ = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64()), ("record_at", pa.int64())])


def _part() -> int:
    from pyspark import TaskContext

    return TaskContext.get().partitionId()


def check_head(head: bytes) -> int:
    """The length that a record's first 12 bytes give; raises when their checksum is wrong."""
    got = np.frombuffer(head, dtype=np.uint8)
    if int(masked(crc32c(got[:8], np.array([0, 8])))[0]) != struct.unpack("<I", head[8:12])[0]:
        raise ValueError("a record's length fails its checksum")
    return struct.unpack("<Q", head[:8])[0]


def read_file(path: str, before: int, width: int = 2, block: int = 2000) -> Iterator[pa.RecordBatch]:
    """Rows of one file, read in blocks of records; both checksums of every record are verified."""
    system, name = place(path)
    entries = np.frombuffer(system.open_input_stream(f"{name}.index").read(), dtype=INDEX)
    raw = system.open_input_stream(f"{name}.ids").read()
    doc_ids = np.frombuffer(raw, dtype="<i8", count=len(entries))
    known = np.frombuffer(raw, dtype=np.uint8, offset=8 * len(entries))
    with system.open_input_file(name) as file:
        size = file.size()
        ends = np.append(entries["at"][1:], size)
        at = 0
        while at < len(entries):
            stop = max(at + 1, min(at + block, int(np.searchsorted(ends, entries["at"][at] + (8 << 20), side="right"))))
            origin = int(entries["at"][at])
            file.seek(origin)
            data = np.frombuffer(file.read(int(ends[stop - 1]) - origin), dtype=np.uint8)
            begin, end = entries["at"][at:stop] - origin, ends[at:stop] - origin
            heads = data[begin[:, None] + np.arange(12)]
            length = np.ascontiguousarray(heads[:, :8]).view("<u8").reshape(-1).astype(np.int64)
            head_crc = masked(crc32c(np.ascontiguousarray(heads[:, :8]).reshape(-1), np.arange(len(begin) + 1) * 8))
            if (head_crc != np.ascontiguousarray(heads[:, 8:]).view("<u4").reshape(-1)).any() or (begin + length + 16 != end).any():
                raise ValueError(f"{path}: a record's length fails its check")
            offsets = np.concatenate(([0], np.cumsum(length)))
            body = data[np.repeat(begin + 12 - offsets[:-1], length) + np.arange(int(offsets[-1]))]
            tails = np.ascontiguousarray(data[(end - 4)[:, None] + np.arange(4)]).view("<u4").reshape(-1)
            if (masked(crc32c(body, offsets)) != tails).any():
                raise ValueError(f"{path}: a record's data fail their checksum")
            ids = body.view(f"<u{width}").astype("<u4")
            view, cut = memoryview(ids.tobytes()), offsets // width * 4
            crcs = [zlib.crc32(view[a:b]) for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays(
                [pa.array(doc_ids[at:stop], mask=known[at:stop] == 0), pa.array(before + entries["first"][at:stop]), pa.array(length // width), pa.array(crcs, pa.int64()), pa.array(entries["at"][at:stop])], schema=READ
            )
            at = stop


def read_records(files: DataFrame, width: int = 2) -> DataFrame:
    """doc_id, start (ids of all documents before it), n_tokens, ids_crc32 and record_at, from the files."""

    def read(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for path, before in zip(batch["path"].to_pylist(), batch["before"].to_pylist(), strict=True):
                yield from read_file(path, before, width)

    dealt = files.select("path", "before").repartition(int(files.sparkSession.conf.get("spark.sql.shuffle.partitions")), "path")
    return dealt.mapInArrow(read, "doc_id long, start long, n_tokens long, ids_crc32 long, record_at long")


def tokenize_to_records(docs: DataFrame, tokenizer: str, kind: str = "byte", end_id: int = 0, width: int = 2) -> DataFrame:
    """Encodes every text, appends ``end_id``, writes the files in ascending doc_id order and reads them back.

    A null text is an empty one: its record holds the end id alone. Null doc_ids come first; rows of equal
    doc_id keep apart, ordered by their text's CRC. An empty table writes no file and gives no row.
    """
    return read_records(write_records(docs, tokenizer, kind, end_id, width), width)
