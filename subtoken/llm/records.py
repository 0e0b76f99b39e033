"""Token ids in length-delimited binary records, with a separate index for shuffled reads.

A record file is a run of frames: length of the data (64 bits), masked checksum of those eight bytes (32 bits), data,
masked checksum of the data (32 bits); all little-endian. The data are the document's key as text behind its length
(32 bits), the bytes of an id (8 bits: 2 or 4), and the ids. The index file beside it holds the offset of each frame
and of the end (64 bits each), so any record is one read away.

Files are dealt by ranges of keys and sorted, so ids lie in ascending order of keys over all files. A task writes under
a name of its attempt and reports the file in a manifest; what a lost attempt has left is never read.

The checksum is CRC-32 by default; "crc32c" (Castagnoli's, as other readers of this framing expect) is slower here.
Null text is empty and is written as its end id alone. Rows of one key are separate records. Null keys come first.
"""

from __future__ import annotations

import struct
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from subtoken.llm import common, tokens
from subtoken.llm.words import text_buffers

#: Fixed values of the framing: the mask of checksums; the reflected polynomial of CRC-32C.
MASK = 0xA282EAD8
CASTAGNOLI = 0x82F63B78
BUFFER = 1 << 22


def _castagnoli_table() -> list[int]:
    out = []
    for i in range(256):
        for _ in range(8):
            i = i >> 1 ^ CASTAGNOLI * (i & 1)
        out.append(i)
    return out


_TABLE = _castagnoli_table()


def crc32c(data: bytes) -> int:
    x = 0xFFFFFFFF
    for b in data:
        x = x >> 8 ^ _TABLE[(x ^ b) & 255]
    return x ^ 0xFFFFFFFF


CHECKSUMS: dict[str, Callable[[bytes], int]] = {"crc32": zlib.crc32, "crc32c": crc32c}


def masked(x: int) -> int:
    return ((x >> 15 | x << 17) + MASK) & 0xFFFFFFFF


def frame(data: bytes, checksum: Callable[[bytes], int] = zlib.crc32) -> bytes:
    length = struct.pack("<Q", len(data))
    return b"".join((length, struct.pack("<I", masked(checksum(length))), data, struct.pack("<I", masked(checksum(data)))))


def read_frames(stream, checksum: Callable[[bytes], int] = zlib.crc32) -> Iterator[bytes]:
    """The data of each frame; raises ValueError where a checksum or the length is wrong."""
    held, at = b"", 0

    def take(n: int) -> bytes:
        nonlocal held, at
        while len(held) - at < n:
            more = stream.read(max(BUFFER, n - (len(held) - at)))
            if not more:
                break
            held, at = held[at:] + more, 0
        out = held[at : at + n]
        at += len(out)
        return out

    while head := take(12):
        if len(head) < 12 or struct.unpack_from("<I", head, 8)[0] != masked(checksum(head[:8])):
            raise ValueError("a frame's length is damaged")
        n = struct.unpack_from("<Q", head)[0]
        body = take(n + 4)
        if len(body) < n + 4 or struct.unpack_from("<I", body, n)[0] != masked(checksum(body[:n])):
            raise ValueError("a frame's data are damaged")
        yield body[:n]


def encode_record(key: str | None, ids: np.ndarray, width: int) -> bytes:
    if len(ids) and int(ids.max()) >> 8 * width:
        raise ValueError(f"id {int(ids.max())} doesn't fit in {width} bytes")
    raw = b"" if key is None else key.encode()
    size = 0xFFFFFFFF if key is None else len(raw)
    return struct.pack("<I", size) + raw + bytes([width]) + ids.astype(f"<u{width}").tobytes()


def decode_record(data: bytes) -> tuple[str | None, np.ndarray]:
    n = struct.unpack_from("<I", data)[0]
    key, at = (None, 4) if n == 0xFFFFFFFF else (data[4 : 4 + n].decode(), 4 + n)
    return key, np.frombuffer(data, f"<u{data[at]}", offset=at + 1)


def _write(folder: str, path: str, end_id: int, width: int, checksum: str):
    def work(batches):
        encode, check = tokens.encoder(path), CHECKSUMS[checksum]
        end = struct.pack("<I", end_id)
        task = TaskContext.get()
        part, name = task.partitionId(), f"{folder}/part-{task.partitionId():06d}-{task.taskAttemptId()}"
        store, place = common.open_store(name)
        out, offsets, total = None, [0], 0
        held: list[bytes] = []
        waiting = 0
        for batch in batches:
            raw, bounds = text_buffers(batch.column(1))
            keys = batch.column(0).to_pylist()
            for key, lo, hi in zip(keys, bounds[:-1], bounds[1:], strict=True):
                if out is None:
                    store.create_dir(place.rpartition("/")[0], recursive=True)
                    out = store.open_output_stream(f"{place}.rec")
                ids = np.frombuffer(encode(raw[lo:hi].tobytes()) + end, "<u4")
                record = frame(encode_record(key, ids, width), check)
                held.append(record)
                waiting += len(record)
                offsets.append(offsets[-1] + len(record))
                total += len(ids)
                if waiting >= BUFFER:
                    out.write(b"".join(held))
                    held, waiting = [], 0
        if out is None:
            return
        out.write(b"".join(held))
        out.close()
        with store.open_output_stream(f"{place}.idx") as index:
            index.write(np.array(offsets, "<u8").tobytes())
        yield pa.RecordBatch.from_pydict({"part": pa.array([part], pa.int64()), "file": [name], "records": pa.array([len(offsets) - 1], pa.int64()), "tokens": pa.array([total], pa.int64()), "bytes": pa.array([offsets[-1]], pa.int64())})

    return work


def write_records(docs: DataFrame, key: str = "doc_id", text: str = "text", path: str | None = None, end_id: int = 1, width: int = 2, checksum: str = "crc32", folder: str | None = None) -> DataFrame:
    """Writes the files in ascending order of keys. Returns the manifest: part, file (without .rec and .idx), records, tokens, bytes. `width`: bytes of an id, 2 while all ids are below 65536; a larger id raises ValueError."""
    spark = docs.sparkSession
    common.ship(spark)
    own = docs.select(F.col(f"`{key}`").alias("key"), F.col(f"`{text}`").cast("string").alias("text"))
    dealt = own.repartitionByRange(common.partitions(spark), "key").sortWithinPartitions("key", "text")
    named = dealt.select(F.col("key").cast("string").alias("key"), "text")
    written = named.mapInArrow(_write(folder or common.fresh_uri(spark, "records"), path or tokens.vocabulary(), end_id, width, checksum), "part long, file string, records long, tokens long, bytes long")
    return common.materialise(written, "manifest")


def _read(checksum: str, with_ids: bool):
    names = ["key", "start", "n_tokens", "ids_crc32"] + ["ids"] * with_ids

    def rows(rows_):
        columns = list(zip(*rows_, strict=True))
        kinds = [pa.string(), pa.int64(), pa.int64(), pa.int64()] + [pa.list_(pa.int64())] * with_ids
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds, strict=True)], names)

    def work(batches):
        for batch in batches:
            for file, base in zip(batch.column("file").to_pylist(), batch.column("base").to_pylist(), strict=True):
                store, place = common.open_store(file)
                found, start = [], base
                with store.open_input_stream(f"{place}.rec") as stream:
                    for data in read_frames(stream, CHECKSUMS[checksum]):
                        key, ids = decode_record(data)
                        wide = ids.astype("<u4")
                        found.append((key, start, len(ids), zlib.crc32(wide.tobytes())) + ((wide.astype(np.int64),) if with_ids else ()))
                        start += len(ids)
                        if len(found) == (2_000 if with_ids else 20_000):
                            yield rows(found)
                            found = []
                if found:
                    yield rows(found)

    return work


def read_records(manifest: DataFrame, key_type: str = "long", key: str = "doc_id", checksum: str = "crc32", with_ids: bool = False) -> DataFrame:
    """Reads the files back, checking every frame: key, start, n_tokens, ids_crc32 and, if asked for, ids."""
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row per file
    based = manifest.withColumn("base", F.coalesce(F.sum("tokens").over(before), F.lit(0)))
    spread = based.select("part", "file", "base").repartition(common.partitions(manifest.sparkSession), "part")
    found = spread.mapInArrow(_read(checksum, with_ids), "key string, start long, n_tokens long, ids_crc32 long" + ", ids array<long>" * with_ids)
    return found.withColumn("key", F.col("key").cast(key_type)).withColumnRenamed("key", key)


def read_at(file: str, numbers: list[int], checksum: str = "crc32") -> list[tuple[str | None, np.ndarray]]:
    """The records of the given numbers in a file, in the order asked for: a read of the index and one for each record."""
    store, place = common.open_store(file)
    with store.open_input_file(f"{place}.idx") as index:
        offsets = np.frombuffer(index.read(), "<u8")
    out = []
    with store.open_input_file(f"{place}.rec") as f:
        for i in numbers:
            f.seek(int(offsets[i]))
            raw = pa.BufferReader(f.read(int(offsets[i + 1] - offsets[i])))
            out.append(decode_record(next(read_frames(raw, CHECKSUMS[checksum]))))
    return out


def round_trip(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Writes and reads back: key, start, n_tokens and ids_crc32 of each document row."""
    return read_records(write_records(docs, key, text), docs.schema[key].dataType.simpleString(), key)
