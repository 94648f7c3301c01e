"""Token ids in a length-delimited binary format, and back.

A data file is MAGIC, one byte of id width, then records. A record is
    length    u64   bytes of the payload
    check     u32   masked CRC-32 of the eight length bytes
    payload   flag u8 (1: doc_id is null), doc_id i64, ids u16 or u32
    check     u32   masked CRC-32 of the payload
and all numbers are little-endian. The index file beside it has, for each record, its offset u64 and its number of ids
u64, so that a reader may fetch records in any order. A check is masked by a rotation and a constant, as stored checksums
of data that hold checksums should be.
"""

from __future__ import annotations

import struct
import uuid
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ampstate.llm.common import fresh_path, written
from ampstate.llm.tokens import pieces

#: Fixed values of the format.
MAGIC = b"AMPSEQ01"
MASK = 0xA282EAD8
HEAD, ITEM, ENTRY = struct.Struct("<QI"), struct.Struct("<Bq"), struct.Struct("<QQ")


def masked(data: bytes) -> int:
    c = zlib.crc32(data)
    return (((c >> 15) | (c << 17)) + MASK) & 0xFFFFFFFF


def frame(doc_id: int | None, ids: bytes) -> bytes:
    payload = ITEM.pack(doc_id is None, doc_id or 0) + ids
    size = struct.pack("<Q", len(payload))
    return size + struct.pack("<I", masked(size)) + payload + struct.pack("<I", masked(payload))


def unframe(data: bytes, offset: int, width: int) -> tuple[int | None, np.ndarray, int]:
    """doc_id, ids and the offset of the next record; a wrong check or a short record raises ValueError."""
    if offset + HEAD.size > len(data):
        raise ValueError(f"record at {offset}: cut short")
    size, check = HEAD.unpack_from(data, offset)
    if masked(data[offset : offset + 8]) != check:
        raise ValueError(f"record at {offset}: the length is damaged")
    end = offset + HEAD.size + size
    payload = data[offset + HEAD.size : end]
    if end + 4 > len(data) or masked(payload) != struct.unpack_from("<I", data, end)[0]:
        raise ValueError(f"record at {offset}: the content is damaged")
    null, doc_id = ITEM.unpack_from(payload)
    return None if null else doc_id, np.frombuffer(payload, f"<u{width}", offset=ITEM.size), end + 4


def opened(uri: str):
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri)


def write_batches(batches: Iterator[pa.RecordBatch], path: str, end_id: int | None, out: str, chunk: int, overlap: int) -> Iterator[pa.RecordBatch]:
    made, tail = pieces(path), b""
    if end_id is not None:
        tail = np.array([end_id], made.dtype).tobytes()
    name = f"part-{uuid.uuid4().hex}"
    data, index, n, tokens, first, at = None, [], 0, 0, None, 0
    for batch in batches:
        for key, text in zip(batch.column(0), batch.column(1), strict=True):
            if data is None:
                fs, folder = opened(out)
                fs.create_dir(folder, recursive=True)
                data = fs.open_output_stream(f"{folder}/{name}.seq.tmp")
                data.write(MAGIC + bytes([made.width]))
                at, first = len(MAGIC) + 1, key.as_py()
            ids = made.spliced(text.as_py() or "", chunk, overlap)[0] + tail
            record = frame(key.as_py(), ids)
            data.write(record)
            index.append(ENTRY.pack(at, len(ids) // made.width))
            at, n, tokens = at + len(record), n + 1, tokens + len(ids) // made.width
    if data is not None:
        data.close()
        with fs.open_output_stream(f"{folder}/{name}.idx") as f:
            f.write(b"".join(index))
        fs.move(f"{folder}/{name}.seq.tmp", f"{folder}/{name}.seq")
        yield pa.RecordBatch.from_pydict({"path": [f"{out}/{name}"], "records": pa.array([n], pa.int64()), "tokens": pa.array([tokens], pa.int64()), "first": pa.array([first], pa.int64())})


def read_batches(batches: Iterator[pa.RecordBatch], with_ids: bool) -> Iterator[pa.RecordBatch]:
    names = ["doc_id", "start", "n_tokens", "ids_crc32"] + ["ids"] * with_ids
    for batch in batches:
        for uri, n, start in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            fs, place = opened(uri)
            with fs.open_input_stream(f"{place}.idx") as f:
                index = list(ENTRY.iter_unpack(f.read()))
            if len(index) != n:
                raise ValueError(f"{uri}: the index has {len(index)} records, the manifest {n}")
            with fs.open_input_stream(f"{place}.seq") as f:
                top = f.read(len(MAGIC) + 1)
                if top[:-1] != MAGIC:
                    raise ValueError(f"{uri}: not a file of this format")
                rows, size = [], 0
                for _, count in index:
                    head = f.read(HEAD.size)
                    record = head + f.read(HEAD.unpack(head)[0] + 4)
                    doc_id, ids, _ = unframe(record, 0, top[-1])
                    if len(ids) != count:
                        raise ValueError(f"{uri}: the index doesn't match its file")
                    wide = ids.astype("<u4")
                    rows.append((doc_id, start, count, zlib.crc32(wide), wide if with_ids else None))
                    start, size = start + count, size + count
                    if size > 1_000_000:
                        yield batch_of(rows, names)
                        rows, size = [], 0
                if rows:
                    yield batch_of(rows, names)


def write_records(spark: SparkSession, docs: DataFrame, path: str, end_id: int | None, out: str | None = None, chunk: int = 32_768, overlap: int = 1_024) -> DataFrame:
    """Encodes docs(doc_id, text) into files under out, in ascending doc_id order over all of them; returns the manifest.

    The manifest has a row a file (path, records, tokens, first doc_id) and names only files of tasks that ended well, each
    under a name of its own attempt, so a lost or repeated task leaves nothing that is read. Null doc_ids come first, rows
    of one doc_id stand by text, null texts are empty, and an empty table gives an empty manifest.
    """
    out = out or fresh_path(spark, "records")

    ordered = docs.select("doc_id", "text").repartitionByRange("doc_id").sortWithinPartitions("doc_id", "text")
    return written(spark, ordered.mapInArrow(lambda batches: write_batches(batches, path, end_id, out, chunk, overlap), "path string, records long, tokens long, first long"), "manifest")


def read_records(manifest: DataFrame, with_ids: bool = True) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 and, if asked for, ids of every record of the files that a manifest names.

    start counts the ids of all records before, over all files in the order of their first doc_id.
    """
    order = Window.orderBy(F.col("first").asc_nulls_first()).rowsBetween(Window.unboundedPreceding, -1)  # a row a file
    placed = manifest.select("path", "records", F.coalesce(F.sum("tokens").over(order), F.lit(0)).alias("start"))

    return placed.repartition("path").mapInArrow(lambda batches: read_batches(batches, with_ids), "doc_id long, start long, n_tokens long, ids_crc32 long" + ", ids array<long>" * with_ids)


def batch_of(rows: list[tuple], names: list[str]) -> pa.RecordBatch:
    columns = [pa.array([r[i] for r in rows], pa.int64()) for i in range(4)]
    if len(names) > 4:
        ends = np.cumsum([0, *(len(r[4]) for r in rows)])
        columns.append(pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.array(np.concatenate([r[4] for r in rows]).astype(np.int64))))
    return pa.RecordBatch.from_arrays(columns, names=names)


def fetch(uri: str, numbers: list[int]) -> list[tuple[int | None, np.ndarray]]:
    """Records of one file by their numbers, in the order asked for: a shuffled read through the index."""
    fs, place = opened(uri)
    with fs.open_input_stream(f"{place}.idx") as f:
        index = list(ENTRY.iter_unpack(f.read()))
    found = []
    with fs.open_input_file(f"{place}.seq") as f:
        width = f.read(len(MAGIC) + 1)[-1]
        for i in numbers:
            f.seek(index[i][0])
            head = f.read(HEAD.size)
            doc_id, ids, _ = unframe(head + f.read(HEAD.unpack(head)[0] + 4), 0, width)
            found.append((doc_id, ids))
    return found
