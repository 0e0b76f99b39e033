"""What the operators share: the scratch folder (that of the library), memory of workers, packed arrays, connected components."""

from __future__ import annotations

import contextlib
from collections.abc import Iterable

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from subtoken.plans.scratch import clean, fresh, fresh_uri, materialise, open_store, ship

__all__ = ["clean", "fresh", "fresh_uri", "materialise", "open_store", "ship"]  # and what follows

def trim() -> None:
    """Returns memory that this worker has freed to the system, as workers live on from stage to stage."""
    import ctypes

    import pyarrow as pa

    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only where the C library can
        ctypes.CDLL(None).malloc_trim(0)


def partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def power_of_two(n: int) -> int:
    return 1 << max(0, (n - 1).bit_length())


def pack(*arrays: np.ndarray) -> bytes:
    """Arrays end to end, each behind its type and length."""
    out = []
    for a in arrays:
        a = np.ascontiguousarray(a)
        out += [a.dtype.str.ljust(4).encode(), len(a).to_bytes(8, "little"), a.tobytes()]
    return b"".join(out)


def unpack(body: bytes) -> list[np.ndarray]:
    out, at = [], 0
    while at < len(body):
        kind, n = np.dtype(body[at : at + 4].decode().strip()), int.from_bytes(body[at + 4 : at + 12], "little")
        out.append(np.frombuffer(body, kind, n, at + 12))
        at += 12 + n * kind.itemsize
    return out


def squeeze(values: np.ndarray) -> list[np.ndarray]:
    """Ascending 64-bit values as the first one and differences of no more bytes than the largest needs."""
    steps = np.diff(values)
    width = max(1, (int(steps.max()).bit_length() + 7) // 8) if len(steps) else 1
    return [values[:1], np.array([width], np.uint8), steps.view(np.uint8).reshape(-1, 8)[:, :width].ravel()]


def unsqueeze(first: np.ndarray, width: np.ndarray, low: np.ndarray) -> np.ndarray:
    w = int(width[0])
    full = np.zeros((len(low) // w, 8), np.uint8)
    full[:, :w] = low.reshape(-1, w)
    with np.errstate(over="ignore"):
        return np.cumsum(np.concatenate([first, full.view(np.uint64).ravel()]), dtype=np.uint64)


def runs(rows: Iterable, key: str = "part"):
    """Groups record batches, sorted by an integer column, by its values: (value, [(batch, from, to)...])."""
    held, at = [], None
    for batch in rows:
        values = batch.column(key).to_numpy(zero_copy_only=False)
        cuts = np.concatenate([[0], np.flatnonzero(values[1:] != values[:-1]) + 1, [len(values)]]) if len(values) else [0]
        for i, j in zip(cuts[:-1], cuts[1:], strict=True):
            if at is not None and values[i] != at:
                yield at, held
                held = []
            at = values[i]
            held.append((batch, int(i), int(j)))
    if held:
        yield at, held


def long_bits(values: np.ndarray) -> np.ndarray:
    return values.view(np.int64)


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """Connected components of links (a, b): a row (node, root) for each node, root the smallest node it reaches.

    Large-star and small-star steps alternate until a round changes nothing. Each round is a table in the scratch
    folder; a node with many links never gathers them in one task, only minima and counts do.
    """

    def directed(e: DataFrame) -> DataFrame:
        return e.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).filter("a <> b").distinct()

    def star(e: DataFrame, large: bool) -> DataFrame:
        both = e.unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b"))) if large else e
        least = both.groupBy("a").agg(F.min("b").alias("m"))
        least = least.select("a", F.least("a", "m").alias("m"))
        near = both.join(least, "a")
        if large:
            new = near.filter("b > a").select(F.col("b").alias("a"), F.col("m").alias("b"))
            return directed(new)
        return directed(near.select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b"))))

    now = materialise(directed(edges), "links")
    size = F.struct(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("s"))
    last = now.agg(size.alias("x")).head()[0]
    for _ in range(most_rounds):
        now = materialise(star(star(now, True), False), "links")
        this = now.agg(size.alias("x")).head()[0]
        if this == last:
            break
        last = this
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    return now.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(now.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct())


def of_columns(df: DataFrame, *names: str) -> list[Column]:
    """The named columns, whatever others there are."""
    return [F.col(f"`{n}`") for n in names]
