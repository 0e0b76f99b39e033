"""Best-fit packing of documents into token sequences: hierarchical residual packing.

Documents are cut into pieces only where they are longer than a sequence. Each partition packs its pieces best-fit,
longest first, and emits the bins that are full or that nothing could still fill ("nearly full"); its other bins are
items of the next round, where the partitions of a group are packed together in the same way. Rounds go on, `fan_in`
partitions to one, until one partition is left, whose bins are all emitted.

Best-fit leaves at most one bin of a partition half full or less, and two bins that are fuller never fit together. So
each merge of a later round takes such a bin of some partition, of which a group has `fan_in` at most, and any bin with
more room serves it as well as one with less. Of the fuller bins only the `fan_in` roomiest for each round to come go
on, therefore; the others are emitted. No number of sequences is lost by that, and what meets in a task is bounded,
whatever the sizes of documents. A bin is a row with its pieces, at most as many as it has tokens.
Null text is empty; a document always has at least its end id. Repeated rows are packed as often as they occur.
"""

from __future__ import annotations

import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subtoken.llm import common, tokens
from subtoken.llm.words import text_buffers

#: Rounds to come at most, at any size: eight to the power of it is the number of partitions.
ROUNDS = 12
PIECE = "struct<key:{key},piece:int,start:bigint,length:bigint,ids_crc32:bigint>"


def cut(path: str, end_id: int, most: int):
    """Pieces of each document, as bins of one piece."""

    def work(batches):
        encode, end = tokens.encoder(path), struct.pack("<I", end_id)
        for batch in batches:
            raw, bounds = text_buffers(batch.column(1))
            row, piece, start, length, crc = [], [], [], [], []
            for i, (lo, hi) in enumerate(zip(bounds[:-1], bounds[1:], strict=True)):
                ids = encode(raw[lo:hi].tobytes()) + end
                for k, at in enumerate(range(0, len(ids), 4 * most)):
                    part = ids[at : at + 4 * most]
                    row.append(i)
                    piece.append(k)
                    start.append(at // 4)
                    length.append(len(part) // 4)
                    crc.append(zlib.crc32(part))
            keys = batch.column(0).take(pa.array(row, pa.int64()))
            fields = [keys, pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64())]
            members = pa.StructArray.from_arrays(fields, ["key", "piece", "start", "length", "ids_crc32"])
            one = pa.ListArray.from_arrays(pa.array(np.arange(len(row) + 1), pa.int32()), members)
            yield pa.RecordBatch.from_arrays([pa.array([None] * len(row), pa.int64()), pa.array(length, pa.int64()), one], ["sequence_id", "size", "pieces"])

    return work


def best_fit(sizes: np.ndarray, most: int) -> np.ndarray:
    """The bin of each item, longest first into the fullest bin that still takes it. Bins by free room are found in a bit mask."""
    out = np.empty(len(sizes), np.int64)
    free: list[list[int]] = [[] for _ in range(most + 1)]
    mask, bins = 0, 0
    for i in np.argsort(-sizes, kind="stable").tolist():
        n = int(sizes[i])
        above = mask >> n
        if above:
            room = n + (above & -above).bit_length() - 1
            b = free[room].pop()
            if not free[room]:
                mask ^= 1 << room
        else:
            b, room = bins, most
            bins += 1
        out[i] = b
        room -= n
        if room:
            free[room].append(b)
            mask |= 1 << room
    return out


def _round(most: int, level: int, last: bool, roomiest: int):
    """One best-fit round over a partition's items. Emitted bins get a number; the others go on."""

    def work(batches):
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        table = pa.Table.from_batches(held)
        sizes = table["size"].to_numpy()
        to = best_fit(sizes, most)
        order = np.argsort(to, kind="stable")
        full = np.bincount(to, weights=sizes).astype(np.int64)
        pieces = table["pieces"].combine_chunks().take(pa.array(order))
        counts = np.diff(pieces.offsets.to_numpy())
        per_bin = np.bincount(to[order], weights=counts, minlength=len(full)).astype(np.int64)
        merged = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(per_bin)]), pa.int32()), pieces.flatten())
        done = np.ones(len(full), bool)
        if not last:  # what may still be merged: the bin of half the room, and the roomiest of the others
            done[np.argsort(full, kind="stable")[: roomiest + 1]] = False
            done[full == most] = True
        ids = (level << 56) + (TaskContext.get().partitionId() << 32) + np.arange(len(full))
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64(), mask=~done), pa.array(full, pa.int64()), merged], ["sequence_id", "size", "pieces"])

    return work


def pack(docs: DataFrame, key: str = "doc_id", text: str = "text", path: str | None = None, most: int = 4096, end_id: int = 1, fan_in: int = 8) -> DataFrame:
    """A row per piece: key, piece, start, length, ids_crc32, sequence_id, offset. Extra columns are ignored."""
    spark = docs.sparkSession
    common.ship(spark)
    own = docs.select(F.col(f"`{key}`").alias("key"), F.col(f"`{text}`").cast("string").alias("text"))
    schema = f"sequence_id bigint, size bigint, pieces array<{PIECE.format(key=own.schema['key'].dataType.simpleString())}>"
    items = own.mapInArrow(cut(path or tokens.vocabulary(), end_id, most), schema)
    parts, level, done = None, 0, []
    while parts is None or parts > 0:
        last = parts == 1
        packed = common.materialise(items.mapInArrow(_round(most, level, last, ROUNDS * fan_in), schema), f"bins{level}")
        done.append(packed.filter("sequence_id is not null") if not last else packed)
        if last:
            break
        items = packed.filter("sequence_id is null")
        have = max(1, items.rdd.getNumPartitions()) if parts is None else parts
        parts = max(1, -(-have // fan_in))
        items = items.coalesce(parts)
        level += 1
    found = done[0]
    for x in done[1:]:
        found = found.unionByName(x)
    return found.mapInArrow(_places, f"key {own.schema['key'].dataType.simpleString()}, piece int, start bigint, length bigint, ids_crc32 bigint, sequence_id bigint, offset bigint").withColumnRenamed("key", key)


def _places(batches):
    """Pieces of bins, each at the sum of the lengths before it."""
    for b in batches:
        lists = b.column("pieces")
        members = lists.flatten()
        counts = np.diff(lists.offsets.to_numpy())
        length = members.field("length").to_numpy()
        before = np.concatenate([[0], np.cumsum(length)])
        first = np.concatenate([[0], np.cumsum(counts)])[:-1]
        offset = before[:-1] - np.repeat(before[first], counts)
        ids = np.repeat(b.column("sequence_id").to_numpy(), counts)
        yield pa.RecordBatch.from_arrays([*(members.field(x) for x in ("key", "piece", "start", "length", "ids_crc32")), pa.array(ids), pa.array(offset)], ["key", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])
