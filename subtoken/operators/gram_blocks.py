"""Naive Bayes of character n-grams, and of words if asked for, on TF-IDF weights or counts, document by document in Arrow batches: pairs of a document and an n-gram are never rows.

An n-gram or word is told by 64 bits mixed from its characters. The pairs stay inside a worker: what is shuffled are sums by
n-gram (how many documents have it, its mass by class), one partial row for each task that meets it, and sums by document.

Weights and the model lie in the scratch folder in slices of the n-grams' range, each of `most` n-grams or so, and a
worker holds one slice at a time. With one slice (the count decides) documents are read once for their n-grams, once
for the model and once to be scored; with more, once for each slice and step. A model of counts needs no weights: it is summed
in one reading.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subtoken.functions import text as tx
from subtoken.operators.kn_blocks import distinct
from subtoken.plans import scratch

#: N-grams of a slice, some 400 MB of a worker while the model is summed; n-grams sorted at once; rows of a batch; n-grams looked up at once.
MOST, BUFFER, ROWS, ASKED = 8_000_000, 8_000_000, 250_000, 600_000
#: Odd multipliers of the polynomial and of the mixing.
STEP, MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
_held: dict[str, tuple] = {}


def names(text: str, lo: int, hi: int, words: list[str] = ()) -> np.ndarray:
    """The n-grams of lo..hi characters and the words, sorted, each as often as it occurs. A word is another name than the n-gram of its characters."""
    u = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64) + np.uint64(1)
    h, out = u, []
    for k in range(1, min(hi, len(u)) + 1):
        if k > 1:
            h = h[:-1] * STEP + u[k - 1 :]
        if k >= lo:
            out.append(h)
    g = np.concatenate([np.zeros(0, np.uint64), *out])
    g ^= g >> np.uint64(32)
    g *= MIX
    g ^= g >> np.uint64(29)
    if words:
        g = np.concatenate([g, np.array([xxhash.xxh3_64_intdigest(w, 1) for w in words], np.uint64)])
    g.sort()
    return g


def _names(batch: pa.RecordBatch, lo: int, hi: int) -> Iterator[np.ndarray]:
    """Those of each row's text and, if the batch has them, words."""
    words = batch.column("words") if "words" in batch.schema.names else None
    for i, text in enumerate(batch.column("text")):
        yield names(text.as_py() or "", lo, hi, words[i].as_py() or () if words is not None else ())


def counted(g: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Distinct values of sorted ones, and how often each occurs."""
    first = np.flatnonzero(np.concatenate([[True], g[1:] != g[:-1]])) if len(g) else np.zeros(0, np.int64)
    return g[first], np.diff(np.append(first, len(g)))


def _rows(columns: dict[str, np.ndarray]) -> Iterator[pa.RecordBatch]:
    n = len(next(iter(columns.values())))
    for i in range(0, n, ROWS):
        yield pa.RecordBatch.from_arrays([pa.array(x[i : i + ROWS]) for x in columns.values()], list(columns))


def _frequencies(lo: int, hi: int):
    """(g, df) of a task's documents; buffers of them are added up as long as their n-grams are no more than a buffer holds."""

    def work(batches):
        held, size = [], 0
        g, n = np.zeros(0, np.uint64), np.zeros(0, np.int64)
        for batch in batches:
            for all_ in _names(batch, lo, hi):
                held.append(counted(all_)[0])
                size += len(held[-1])
                if size >= BUFFER:
                    g, n = added(g, n, held)
                    held, size = [], 0
                    if len(g) >= BUFFER:
                        yield from _rows({"g": g.view(np.int64), "df": n})
                        g, n = g[:0], n[:0]
        if held:
            g, n = added(g, n, held)
        if len(g):
            yield from _rows({"g": g.view(np.int64), "df": n})

    def added(g, n, held):
        own = np.concatenate(held)
        held.clear()
        own.sort()
        own, more = counted(own)
        if not len(g):
            return own, more
        order, first = distinct(np.concatenate([g, own]))
        return np.concatenate([g, own])[order[first]], np.add.reduceat(np.concatenate([n, more])[order], first)

    return work


def _counts(kinds: list[str | None], lo: int, hi: int):
    """(g, f0, f1...): how often each n-gram is in a task's documents of each class; an n-gram has a row for each buffer of them."""

    def work(batches):
        number = {k: i for i, k in enumerate(kinds)}
        held, size = [[] for _ in kinds], 0
        for batch in batches:
            for g, kind in zip(_names(batch, lo, hi), batch.column("variety").to_pylist(), strict=True):
                held[number[kind]].append(g)
                size += len(g)
                if size >= BUFFER:
                    yield from flush(held)
                    held, size = [[] for _ in kinds], 0
        if size:
            yield from flush(held)

    def flush(held):
        each = []
        for parts in held:
            g = np.concatenate([np.zeros(0, np.uint64), *parts])
            g.sort()
            each.append(counted(g))
            parts.clear()
        own = np.unique(np.concatenate([g for g, _ in each]))
        sums = np.zeros((len(kinds), len(own)))
        for f, (g, n) in zip(sums, each, strict=True):
            f[np.searchsorted(own, g)] = n
        yield from _rows({"g": own.view(np.int64), **{f"f{k}": f for k, f in enumerate(sums)}})

    return work


class _Slice:
    """The n-grams of a slice in ascending order, their idf and other columns, found by their leading bits."""

    def __init__(self, uri: str, others: list[str]) -> None:
        import pyarrow.parquet as pq

        store, place = scratch.open_store(uri)
        read = pq.read_table(place, columns=["g", "idf", *others], filesystem=store, partitioning=None)
        g = read.column("g").to_numpy().view(np.uint64)
        order = distinct(g)[0]
        self.n = len(g)
        self.g = np.append(g[order], np.uint64(0xFFFFFFFFFFFFFFFF))
        self.idf = np.append(read.column("idf").to_numpy()[order], 0.0)
        self.others = [np.append(read.column(c).to_numpy()[order], 0.0) for c in others]
        low, high = (int(self.g[0]), int(self.g[self.n - 1])) if self.n else (0, 0)
        self.low, self.shift = np.uint64(low), np.uint64(max(0, (high - low).bit_length() - max(1, self.n.bit_length())))
        cells = (high - low >> int(self.shift)) + 1
        self.starts = np.zeros(cells + 1, np.int32)
        np.cumsum(np.bincount(((self.g[: self.n] - self.low) >> self.shift).view(np.int64), minlength=cells), out=self.starts[1:])
        self.low_high = np.uint64(low), np.uint64(high)

    def find(self, g: np.ndarray) -> np.ndarray:
        """Places of sorted, distinct n-grams; behind the last one for those that the slice doesn't have."""
        out = np.full(len(g), self.n)
        i, j = np.searchsorted(g, self.low_high[0]), np.searchsorted(g, self.low_high[1], "right")
        if not self.n or i == j:
            return out
        g = g[i:j]
        at = self.starts[(g - self.low) >> self.shift].astype(np.int64)
        todo = np.flatnonzero(self.g[at] < g)
        while len(todo):
            at[todo] += 1
            todo = todo[self.g[at[todo]] < g[todo]]
        out[i:j] = np.where(self.g[at] == g, at, self.n)
        return out


class _Asked:
    """Runs of a batch's documents: which (first, last), each pair's document and count, the places of their distinct n-grams in the slice, and which of these each pair has. One search serves all of them, in the order in which the slice lies in memory."""

    def __init__(self, s: _Slice, first: int, held: list[tuple[np.ndarray, np.ndarray]]) -> None:
        self.first, self.last = first, first + len(held)
        self.doc = np.repeat(np.arange(len(held)), [len(g) for g, _ in held])
        self.n = np.concatenate([n for _, n in held])
        g = np.concatenate([g for g, _ in held])
        order, begin = distinct(g)
        self.which = np.empty(len(g), np.int32)
        self.which[order] = np.repeat(np.arange(len(begin), dtype=np.int32), np.diff(np.append(begin, len(g))))
        self.at = s.find(g[order[begin]])
        self.w = self.n * s.idf[self.at][self.which]

    def sums(self, x: np.ndarray) -> np.ndarray:
        """Of each document's pairs."""
        return np.bincount(self.doc, x, self.last - self.first)


def _asked(s: _Slice, batch: pa.RecordBatch, lo: int, hi: int) -> Iterator[_Asked]:
    held, size, first = [], 0, 0
    for g in _names(batch, lo, hi):
        held.append(counted(g))
        size += len(held[-1][0])
        if size >= ASKED:
            yield _Asked(s, first, held)
            first, held, size = first + len(held), [], 0
    if held:
        yield _Asked(s, first, held)


def _slice(uri: str, others: list[str], finish=None) -> _Slice:
    """The slice at a URI; a worker holds the last one only."""
    key = f"{uri} {others}"
    if key not in _held:
        _held.clear()
        s = _Slice(uri, others)
        _held[key] = finish(s) or s if finish else s
    return _held[key]


def _squares(uri: str, lo: int, hi: int):
    """(doc_id, square): the sum of squared weights of each document in a slice."""

    def work(batches):
        s = _slice(uri, [])
        for batch in batches:
            out = np.zeros(batch.num_rows)
            for x in _asked(s, batch, lo, hi):
                out[x.first : x.last] = x.sums(x.w * x.w)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out)], ["doc_id", "square"])

    return work


def _masses(uri: str, kinds: list[str | None], lo: int, hi: int):
    """(g, idf, f0, f1...): the masses by class of a task's documents, beside the weight; columns text, variety, words if there are any and, with several slices, the square of the length."""

    def work(batches):
        s = _slice(uri, [])
        mass, number = np.zeros((len(kinds), s.n + 1)), {k: i for i, k in enumerate(kinds)}
        for batch in batches:
            known = batch.column("square").to_numpy() if "square" in batch.schema.names else None
            of = np.array([number[k] for k in batch.column("variety").to_pylist()])
            for x in _asked(s, batch, lo, hi):
                squares = x.sums(x.w * x.w) if known is None else known[x.first : x.last]
                w = x.w / np.sqrt(np.where(squares > 0, squares, np.inf))[x.doc]
                there, kind = np.unique(of[x.first : x.last], return_inverse=True)
                each = np.bincount(kind[x.doc] * len(x.at) + x.which, w, len(there) * len(x.at)).reshape(len(there), -1)
                for k, sums in zip(there, each, strict=True):
                    some = np.flatnonzero(sums)
                    mass[k][x.at[some]] += sums[some]
        some = np.flatnonzero(mass[:, : s.n].any(axis=0))
        for i in range(0, len(some), ROWS):
            part = some[i : i + ROWS]
            yield pa.RecordBatch.from_arrays([pa.array(s.g[part].view(np.int64)), pa.array(s.idf[part]), *(pa.array(m[part]) for m in mass)], ["g", "idf", *(f"f{k}" for k in range(len(kinds)))])

    return work


def _sums(uri: str, kinds: int, alpha: float, lo: int, hi: int):
    """(doc_id, square, X, s0, s1...) of each document in a slice, before lengths are scaled to 1."""

    def logs(s):
        s.others = [np.log((f + alpha) / alpha) for f in s.others]

    def work(batches):
        s = _slice(uri, [f"f{k}" for k in range(kinds)], logs)
        for batch in batches:
            out = np.zeros((2 + kinds, batch.num_rows))
            for x in _asked(s, batch, lo, hi):
                out[:, x.first : x.last] = [x.sums(x.w * x.w), x.sums(x.w), *(x.sums(x.w * f[x.at][x.which]) for f in s.others)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(x) for x in out)], ["doc_id", "square", "X", *(f"s{k}" for k in range(kinds))])

    return work


class TfidfModel:
    """Naive Bayes on TF-IDF weights of the n-grams of lo..hi characters of lower-cased texts (doc_id, text, variety), with `words` also of their words. Not `weighted`: on their counts, lengths as they are."""

    def __init__(self, train: DataFrame, lo: int, hi: int, alpha: float, most: int = MOST, words: bool = False, weighted: bool = True) -> None:
        spark = train.sparkSession
        scratch.ship(spark)
        self.lo, self.hi, self.alpha, self.words, self.weighted = lo, hi, alpha, words, weighted
        own = self._texts(train, "variety")
        units = ["text"] + ["words"] * words
        docs = {r.variety: r.n for r in train.groupBy("variety").agg(F.count("*").alias("n")).collect()}  # one row per class
        self.total, self.docs = sum(docs.values()), {k: n for k, n in docs.items() if k is not None}
        kinds = [*sorted(self.docs), *[k for k in docs if k is None]]
        columns = ", ".join(f"f{k} double" for k in range(len(kinds)))
        sums = [F.sum(f"f{k}").alias(f"f{k}") for k in range(len(kinds))]
        if weighted:
            df = own.select(*units).mapInArrow(_frequencies(lo, hi), "g long, df long").groupBy("g").agg(F.sum("df").alias("df"))
            idf = F.log(F.lit(1.0 + self.total) / (1.0 + F.col("df"))) + 1.0
            weights = scratch.materialise(df.select("g", idf.alias("idf")), "weights")
        else:
            counts = own.select(*units, "variety").mapInArrow(_counts(kinds, lo, hi), f"g long, {columns}").groupBy("g").agg(*sums)
            weights = scratch.materialise(counts.withColumn("idf", F.lit(1.0)), "weights")
        self.size = weights.count()
        bits = max(0, (max(1, self.size) - 1) // most).bit_length()
        self.slices = range(1 << bits)
        number = F.shiftrightunsigned("g", 64 - bits).cast("int") if bits else F.lit(0)
        if weighted:
            uri = self._put(weights.withColumn("slice", number), "weights")
            if bits:
                squares = self._each(own.select("doc_id", *units), lambda k: _squares(f"{uri}/slice={k}", lo, hi), "doc_id {0}, square double").groupBy("doc_id").agg(F.sum("square").alias("square"))
                own = own.join(scratch.materialise(squares, "squares"), "doc_id")
            taken = own.select(*units, "variety", *(["square"] if bits else []))
            masses = self._each(taken, lambda k: _masses(f"{uri}/slice={k}", kinds, lo, hi), f"g long, idf double, {columns}")
            weights = masses.groupBy("g").agg(F.max("idf").alias("idf"), *sums)  # every n-gram of training has a mass
        self.kinds = kinds[: len(self.docs)]
        self.uri = self._put(weights.withColumn("slice", number), "model")
        read = spark.read.parquet(self.uri).agg(F.lit(0).alias("_"), *[F.coalesce(F.sum(f"f{k}"), F.lit(0.0)).alias(f"f{k}") for k in range(len(self.kinds))]).head()
        self.mass = {v: read[f"f{k}"] for k, v in enumerate(self.kinds)}

    def _texts(self, docs: DataFrame, *others: str) -> DataFrame:
        words = [tx.words(F.col("text")).alias("words")] if self.words else []
        spark = docs.sparkSession
        if docs.rdd.getNumPartitions() < spark.sparkContext.defaultParallelism:  # one file is one task, whatever its texts
            docs = docs.select("doc_id", "text", *others).repartition(spark.sparkContext.defaultParallelism)
        return docs.select("doc_id", F.lower("text").alias("text"), *words, *others)

    def _put(self, df: DataFrame, name: str) -> str:
        """Writes a table by slices; a slice without rows has a file too."""
        uri = scratch.fresh_uri(df.sparkSession, name)
        for k in self.slices:
            df.filter(F.col("slice") == k).drop("slice").write.parquet(f"{uri}/slice={k}")
        return uri

    def _each(self, docs: DataFrame, work, schema: str) -> DataFrame:
        kind = docs.schema["doc_id"].dataType.simpleString() if "doc_id" in docs.columns else ""
        out = None
        for k in self.slices:
            one = docs.mapInArrow(work(k), schema.format(kind))
            out = one if out is None else out.unionByName(one)
        return out

    def scores(self, docs: DataFrame) -> DataFrame:
        """(doc_id, variety, s) of every document and class."""
        columns = ", ".join(f"s{k} double" for k in range(len(self.kinds)))
        sums = self._each(self._texts(docs), lambda k: _sums(f"{self.uri}/slice={k}", len(self.kinds), self.alpha, self.lo, self.hi), f"doc_id {{0}}, square double, X double, {columns}")
        if len(self.slices) > 1:
            sums = sums.groupBy("doc_id").agg(*[F.sum(c).alias(c) for c in ("square", "X", *(f"s{k}" for k in range(len(self.kinds))))])
        length = F.when(F.col("square") > 0, F.sqrt("square")).otherwise(1.0) if self.weighted else F.lit(1.0)
        prior = [float(np.log(self.docs[v] / self.total)) for v in self.kinds]
        unseen = [float(np.log(self.alpha) - np.log(self.mass[v] + self.alpha * self.size)) for v in self.kinds]
        rows = [F.struct(F.lit(v).alias("variety"), (F.lit(prior[k]) + F.col(f"s{k}") / length + F.col("X") / length * F.lit(unseen[k])).alias("s")) for k, v in enumerate(self.kinds)]
        return sums.select("doc_id", F.explode(F.array(*rows)).alias("e")).select("doc_id", "e.variety", "e.s")
