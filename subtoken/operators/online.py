"""An online linear learner: one-against-all logistic regression over hashed n-grams, trained by partitions and averaged after each pass.

Documents come with the cells of their n-grams (`hashed`), or as texts whose character n-grams are hashed in the worker
that reads them: the same cells, without strings of n-grams.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subtoken.plans import scratch

#: The primes of xxHash64, and the seed that Spark's xxhash64 has; characters hashed at once; codes of n-grams up to which they are numbered by a table.
P1, P2, P3, P4, P5, SEED = (np.uint64(x) for x in (0x9E3779B185EBCA87, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x85EBCA77C2B2AE63, 0x27D4EB2F165667C5, 42))
CHARS, TABLE = 1_000_000, 1 << 22


def hashed(docs: DataFrame, array, bits: int) -> DataFrame:
    """docs with `cells`: hashed n-grams of the array column."""
    return docs.withColumn("grams", array).withColumn("cells", F.transform("grams", lambda g: F.pmod(F.xxhash64(g), F.lit(1 << bits)).cast("int"))).drop("grams")


def _turned(x: np.ndarray, by: int) -> np.ndarray:
    return (x << np.uint64(by)) | (x >> np.uint64(64 - by))


def _short_hash(raw: np.ndarray, start: np.ndarray, size: int) -> np.ndarray:
    """xxHash64 of the `size` < 32 bytes at each start."""
    h, at = np.full(len(start), SEED + P5 + np.uint64(size)), 0

    def read(n: int) -> np.ndarray:
        out = np.zeros(len(start), np.uint64)
        for j in range(n):
            out |= raw[start + (at + j)].astype(np.uint64) << np.uint64(8 * j)
        return out

    while size - at >= 8:
        h = _turned(h ^ (_turned(read(8) * P2, 31) * P1), 27) * P1 + P4
        at += 8
    if size - at >= 4:
        h = _turned(h ^ (read(4) * P1), 23) * P2 + P3
        at += 4
    while at < size:
        h = _turned(h ^ (read(1) * P5), 11) * P1
        at += 1
    h = (h ^ (h >> np.uint64(33))) * P2
    h = (h ^ (h >> np.uint64(29))) * P3
    return h ^ (h >> np.uint64(32))


def _numbered(codes: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """Numbers of the distinct ones among codes below `size`, and a place of each."""
    if size > TABLE:
        _, place, numbers = np.unique(codes, return_index=True, return_inverse=True)
        return numbers, place
    place = np.full(size, -1, np.int32)
    place[codes] = np.arange(len(codes), dtype=np.int32)
    own = np.flatnonzero(place >= 0)
    new = np.empty(size, np.int32)
    new[own] = np.arange(len(own), dtype=np.int32)
    return new[codes], place[own]


def text_cells(texts: list[str], lo: int, hi: int, bits: int) -> list[np.ndarray]:
    """The cells of each text's character n-grams: those that `hashed` gives of tx.char_grams, in any order. An n-gram is hashed once, however often it occurs."""
    joined = "".join(texts)
    raw = np.frombuffer(joined.encode("utf-8", "surrogatepass"), np.uint8)
    points = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), "<u4")
    first = np.append(np.flatnonzero((raw & 0xC0) != 0x80), len(raw))  # where each character starts
    sizes = np.array([len(t) for t in texts], np.int64)
    ends = np.cumsum(sizes)
    chars, place = _numbered(points, int(points.max(initial=0)) + 1)
    kinds, numbers = len(place), chars
    parts = [[] for _ in texts]
    for k in range(1, min(hi, len(points)) + 1):
        if k > 1:
            numbers, place = _numbered(numbers[:-1].astype(np.int64) * kinds + chars[k - 1 :], len(place) * kinds)
        if k < lo:
            continue
        start, length = first[place], first[place + k] - first[place]
        cells = np.empty(len(place), np.int64)
        for size in np.unique(length):
            rows = np.flatnonzero(length == size)
            cells[rows] = (_short_hash(raw, start[rows], int(size)) & np.uint64((1 << bits) - 1)).astype(np.int64)
        found = cells[numbers]
        for own, begin, n in zip(parts, ends - sizes, sizes, strict=True):
            own.append(found[begin : begin + max(0, n - k + 1)])
    return [np.concatenate([np.zeros(0, np.int64), *own]) for own in parts]


def _weighted(batch, grams: tuple[int, int] | None, bits: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Distinct cells of each row, and their weights of length 1."""
    if grams is None:
        each = (np.asarray(c, np.int64) for c in batch.column("cells").to_pylist())
    else:
        each = (c for part in _portions(batch.column("text").to_pylist()) for c in text_cells(part, *grams, bits))
    for cells in each:
        n = np.bincount(cells, minlength=1 << bits) if len(cells) > 1 << bits else None
        at, n = np.unique(cells, return_counts=True) if n is None else (np.flatnonzero(n), n[n > 0])
        yield at, n / np.sqrt((n * n).sum()) if len(n) else n


def _portions(texts: list[str]) -> Iterator[list[str]]:
    """Runs of some texts, of so many characters together that hashing them stays small."""
    held, size = [], 0
    for t in texts:
        held.append(t or "")
        size += len(held[-1])
        if size >= CHARS:
            yield held
            held, size = [], 0
    if held:
        yield held


def _pass(weights, kinds: list[str], bits: int, rate: float, l2: float, grams: tuple[int, int] | None):
    def work(batches):
        import pyarrow as pa

        w = weights.value.copy()
        square = np.full_like(w, 1e-6)
        for b in batches:
            for (at, x), gold in zip(_weighted(b, grams, bits), b.column("variety").to_pylist(), strict=True):
                p = 1 / (1 + np.exp(-(w[:, at] @ x)))
                g = np.outer(p - np.array([k == gold for k in kinds]), x) + l2 * w[:, at]
                square[:, at] += g * g
                w[:, at] -= rate * g / np.sqrt(square[:, at])
        kind, cell = np.nonzero(square > 1e-6)
        columns = [kind.astype(np.int32), cell.astype(np.int32), w[kind, cell].astype(np.float64), square[kind, cell].astype(np.float64)]
        yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["kind", "cell", "w", "s"])

    return work


def fit_online(train: DataFrame, kinds: list[str], bits: int = 16, passes: int = 2, rate: float = 0.5, l2: float = 1e-6, grams: tuple[int, int] | None = None) -> np.ndarray:
    """Weights (class by cell) of instances (cells, variety), or of (text, variety) with the lengths of their n-grams. A pass trains each partition from the same weights with adaptive rates; cells are averaged, weighted by how much each partition has seen of them. The model has a fixed size."""
    spark = train.sparkSession
    scratch.ship(spark)
    w = np.zeros((len(kinds), 1 << bits), np.float32)
    own = train.select("cells" if grams is None else F.lower("text").alias("text"), "variety")
    for _ in range(passes):
        shared = spark.sparkContext.broadcast(w)
        rows = own.mapInArrow(_pass(shared, kinds, bits, rate, l2, grams), "kind int, cell int, w double, s double").groupBy("kind", "cell").agg((F.sum(F.col("w") * F.col("s")) / F.sum("s")).alias("w"))
        found = rows.toArrow()  # at most one row for each class and cell
        w = w.copy()
        w[found.column("kind").to_numpy(), found.column("cell").to_numpy()] = found.column("w").to_numpy()
    return w


def score_online(docs: DataFrame, weights: np.ndarray, kinds: list[str], grams: tuple[int, int] | None = None) -> DataFrame:
    """(doc_id, variety, s): the margin of each class."""
    scratch.ship(docs.sparkSession)
    shared = docs.sparkSession.sparkContext.broadcast(weights)
    bits = weights.shape[1].bit_length() - 1

    def work(batches):
        import pyarrow as pa

        for b in batches:
            w = shared.value
            s = np.array([w[:, at] @ x for at, x in _weighted(b, grams, bits)], np.float64).reshape(-1, len(kinds))
            doc = b.column("doc_id").take(pa.array(np.repeat(np.arange(b.num_rows), len(kinds))))
            yield pa.RecordBatch.from_arrays([doc, pa.array(kinds * b.num_rows, pa.string()), pa.array(s.ravel())], ["doc_id", "variety", "s"])

    own = docs.select("doc_id", "cells" if grams is None else F.lower("text").alias("text"))
    return own.mapInArrow(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, variety string, s double")
