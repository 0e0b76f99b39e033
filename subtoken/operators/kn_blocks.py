"""Kneser-Ney perplexity of documents by n-grams in Arrow batches: n-grams of documents are never rows. The models are those of kneser_ney.

Both sides, training and scored, are cut into n-grams in the worker that reads them and dealt by the symbols before the
last one (one word, two characters): counts of every longer order, and the sums of every longer context, are then of one
task. That task keeps of the training side only what the scored n-grams ask for, so no model is written: a table in the
scratch folder holds, for each scored n-gram, its counts and its contexts' sums, and beside them the counts of counts.
Orders too short to be dealt that way are summed as rows and looked up in slices of a table, one at a time. Discounts
follow from all counts, so probabilities come last, in a map over the scored n-grams, and are summed by document.

A symbol is told by 64 bits (words) or exactly (characters), an n-gram and a context by 64 bits mixed from its symbols.
What a task holds follows the n-grams behind one word or pair of characters, not the corpus: a word that makes up a
twentieth of all text has that share of the n-grams in one task.
"""

from __future__ import annotations

import contextlib
import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subtoken.operators.kneser_ney import symbols
from subtoken.plans import scratch

#: Symbols cut at once; n-grams of a bucket, on average; scored n-grams of a block; rows of a slice of the short orders.
CUT, BUCKET, BLOCK, SLICE = 1_500_000, 1_000_000, 250_000, 1_000_000
#: No hash of a word is meant by these, no character has them.
START, END = np.int64(1 << 40), np.int64((1 << 40) + 1)
STEP, MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
_held: dict[str, tuple] = {}


def trim() -> None:
    """Returns memory that this worker has freed to the system, as workers live on from stage to stage."""
    import ctypes

    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only where the C library can
        ctypes.CDLL(None).malloc_trim(0)


def mixed(h: np.ndarray) -> np.ndarray:
    h = h ^ (h >> np.uint64(32))
    h = h * MIX
    return h ^ (h >> np.uint64(29))


def coded(s: np.ndarray, kind: str) -> tuple[np.ndarray, np.ndarray]:
    """The distinct symbols, and which of them each one is."""
    if kind == "char":
        small = np.where(s >= START, s - START + 0x110000, s)
        there = np.zeros(0x110002, bool)
        there[small] = True
        own = np.flatnonzero(there)
        new = np.zeros(len(there), np.int32)
        new[own] = np.arange(len(own))
        return np.where(own >= 0x110000, own - 0x110000 + START, own), new[small]
    order, first = distinct(s.view(np.uint64))
    ids = np.empty(len(s), np.int32)
    ids[order] = np.repeat(np.arange(len(first), dtype=np.int32), np.diff(np.append(first, len(s))))
    return s[order[first]], ids


def narrow(a: np.ndarray) -> np.ndarray:
    """Non-negative integers in as few bytes as the largest needs."""
    top = int(a.max()) if len(a) else 0
    return a.astype(np.uint8 if top < 1 << 8 else np.uint16 if top < 1 << 16 else np.uint32 if top < 1 << 32 else np.uint64)


def planes(a: np.ndarray) -> tuple[str, int, bytes]:
    """Integers by the place of their bytes, compressed."""
    return a.dtype.str, len(a), pa.Codec("zstd").compress(np.ascontiguousarray(a.view(np.uint8).reshape(len(a), -1).T), asbytes=True)


def flat(kind: str, n: int, body: bytes) -> np.ndarray:
    width = np.dtype(kind).itemsize
    raw = pa.Codec("zstd").decompress(body, n * width, asbytes=True)
    return np.ascontiguousarray(np.frombuffer(raw, np.uint8).reshape(width, n).T).view(kind).ravel()


def distinct(keys: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The order that sorts keys, and where each distinct one starts in it."""
    places = np.uint64((1 << len(keys).bit_length()) - 1)  # values sort several times faster than their places: a place is put in the low bits
    order = (np.sort(keys & ~places | np.arange(len(keys), dtype=np.uint64)) & places).view(np.int64)
    k = keys[order]
    if (k[1:] < k[:-1]).any():  # keys that differ in those bits only
        order = order[np.argsort(k, kind="stable")]
        k = keys[order]
    return order, np.flatnonzero(np.concatenate([[True], k[1:] != k[:-1]])) if len(k) else np.zeros(0, np.int64)


def named(back: list[np.ndarray], m: int, rows=slice(None)) -> tuple[np.ndarray, np.ndarray]:
    """Keys and contexts of order m of n-grams given by their symbols, the last one first. The first order's context is empty."""
    context = np.zeros(len(back[0][rows]), np.uint64)
    if m == 1:
        return mixed(back[0][rows] * STEP), context
    for x in back[1:m]:
        context = mixed(context * STEP + x[rows] + np.uint64(7))
    return mixed(context * MIX + back[0][rows]), context


def _cut(order: int, kind: str, depth: int, kinds: int, buckets: int, scored: bool):
    """(bucket, scored, size, body, docs): a bucket's share of the n-grams of some documents. Columns: doc_id, s (symbols as long, or text), v (number of the variety)."""

    def padded(columns) -> tuple[np.ndarray, np.ndarray]:
        """All symbols with starts and ends, and the number of each document's n-grams."""
        parts, sizes = [], []
        for c in columns:
            if pa.types.is_list(c.type) or pa.types.is_large_list(c.type):
                at = c.offsets.to_numpy()
                own, n = c.values.to_numpy(zero_copy_only=False)[at[0] : at[-1]], np.diff(at)
            else:
                each = [np.frombuffer(x.encode("utf-32-le", "surrogatepass"), "<u4") for x in c.to_pylist()]
                own, n = np.concatenate(each), np.array([len(x) for x in each])
            parts.append(own.astype(np.int64))
            sizes.append(n)
        n = np.concatenate(sizes).astype(np.int64)
        ends = np.cumsum(n + order)
        out = np.full(int(ends[-1]), START)
        inside = np.ones(len(out), bool)
        inside[(ends - 1)] = False
        for j in range(order - 1):
            inside[ends - n - order + j] = False
        out[inside] = np.concatenate(parts)
        out[ends - 1] = END
        return out, n + 1

    def flush(held) -> Iterator[pa.RecordBatch]:
        s, counts = padded([b.column("s") for b in held])
        values, ids = coded(s, kind)
        ok = np.ones(len(s), bool)
        begin = np.cumsum(counts + order - 1) - counts - order + 1
        for j in range(order - 1):
            ok[begin + j] = False
        last = np.flatnonzero(ok)
        mine = np.repeat(np.arange(len(counts)), counts)
        if not scored:
            mine = np.concatenate([b.column("v").to_numpy() for b in held]).astype(np.int64)[mine]
        back = np.stack([ids[last - j] for j in range(order)])
        u = values.view(np.uint64)
        near = np.zeros(len(last), np.uint64)
        for j in range(1, depth + 1):
            near = mixed(near * STEP + u[back[j]] + np.uint64(7))
        bucket = (near >> np.uint64(20)) % np.uint64(buckets)
        often = np.ones(len(last), np.uint8)
        if not scored and kind == "char":  # equal n-grams of a variety are one; those of words hardly repeat here
            key = mine.astype(np.uint64)
            for row in back:
                key = mixed(key * STEP + u[row])
            at, first = distinct(key)
            often = narrow(np.diff(np.append(first, len(at))))
            at = at[first]
            back, mine, bucket = back[:, at], mine[at], bucket[at]
        if scored:
            at = np.argsort(bucket.astype(np.uint16), kind="stable")
        else:  # by bucket and variety; then by two symbols, so that codes repeat and compress
            at = np.argsort(bucket << np.uint64(48) | mine.astype(np.uint64) << np.uint64(40) | (back[1].astype(np.uint64) & np.uint64(0x3FFFFF)) << np.uint64(18) | (back[min(2, order - 1)].astype(np.uint64) >> np.uint64(4)) & np.uint64(0x3FFFF))
        bounds = np.concatenate([[0], np.cumsum(np.bincount(bucket.astype(np.int64), minlength=buckets))])
        back, mine, often = back[:, at], mine[at], often[at]
        new = np.zeros(len(values), np.int32)
        rows, docs = [], pa.concat_arrays([b.column("doc_id") for b in held])
        for k in np.flatnonzero(np.diff(bounds)):
            i, j = bounds[k], bounds[k + 1]
            part, who = back[:, i:j], mine[i:j]
            there = np.zeros(len(values), bool)
            there[part.ravel()] = True
            own = np.flatnonzero(there)
            new[own] = np.arange(len(own))
            first = np.flatnonzero(np.concatenate([[True], who[1:] != who[:-1]]))  # still in the order of documents or varieties
            each, seen = np.diff(np.append(first, len(who))), pa.array([], docs.type)
            if scored:
                seen = docs.take(pa.array(who[first]))
            else:
                each = np.bincount(who, minlength=kinds)
            steps = np.diff(u[own], prepend=u[own][:1])
            raw = pickle.dumps((u[own[0]], planes(steps), planes(narrow(new[part].ravel())), planes(narrow(each)), planes(often[i:j])), 5)
            rows.append((int(k), scored, raw, seen.to_pylist()))
        columns = [pa.array(x) for x in list(zip(*rows, strict=True))[:3]]
        yield pa.RecordBatch.from_arrays([columns[0].cast(pa.int32()), columns[1], columns[2].cast(pa.binary()), pa.array([r[3] for r in rows], pa.list_(docs.type))], ["bucket", "scored", "body", "docs"])

    def work(batches):
        held, size = [], 0
        for batch in batches:
            c = batch.column("s")
            listed = pa.types.is_list(c.type) or pa.types.is_large_list(c.type)
            each = np.diff(c.offsets.to_numpy()) if listed else pc.utf8_length(c).to_numpy(zero_copy_only=False)
            begin, total = 0, size
            sums = np.cumsum(each)
            while begin < batch.num_rows:
                done = int(sums[begin - 1]) if begin else 0
                end = min(batch.num_rows, max(begin + 1, int(np.searchsorted(sums, done + CUT - total, "right"))))
                held.append(batch.slice(begin, end - begin))
                total += int(sums[end - 1]) - done
                begin = end
                if total >= CUT * 9 // 10:
                    yield from flush(held)
                    held, total = [], 0
            size = total
        if held:
            yield from flush(held)
        held = batch = c = None
        trim()

    return work


class _Level:
    """A variety's n-grams of an order in a bucket, sorted by key, with their counts, and their contexts' sums: all counts, how many are 1, 2, more."""

    def __init__(self, keys: np.ndarray, a: np.ndarray, contexts: np.ndarray) -> None:
        self.keys, self.a = keys, narrow(a)
        at, first = distinct(contexts)
        self.contexts = contexts[at[first]]
        a = a[at]
        self.sums = [narrow(np.add.reduceat(x.astype(np.int64), first)) if len(first) else np.zeros(0, np.uint8) for x in (a, a == 1, a == 2, a > 2)]

    def find(self, keys: np.ndarray, contexts: np.ndarray) -> list[np.ndarray]:
        """Of each asked n-gram: its count and its context's sums, zeros for those that aren't there."""
        out = []
        for asked, own, columns in ((keys, self.keys, [self.a]), (contexts, self.contexts, self.sums)):
            if not len(own):
                out += [np.zeros(len(asked), np.uint8) for _ in columns]
                continue
            at = np.minimum(np.searchsorted(own, asked), len(own) - 1)
            there = own[at] == asked
            out += [narrow(np.where(there, c[at], 0)) for c in columns]
        return out


def _levels(orders: list[int], depth: int) -> list[tuple[int, bool]]:
    """The orders beyond the short ones, longest first, and whether n-grams have their own counts: a model's longest order does, and those below, which models share, count neighbours."""
    return [(m, raw) for m in range(orders[-1], depth, -1) for raw in (False, True) if (m in orders if raw else m < orders[-1])]


def _gather(orders: list[int], depth: int, kinds: int):
    """Of a bucket: counts of counts (v, m, n1..n4; m below zero for n-grams' own counts), rows of the short orders (v, x, w, a), blocks of scored n-grams (size, body, docs)."""
    order, levels = orders[-1], _levels(orders, depth)
    names = ["v", "m", "n1", "n2", "n3", "n4", "x", "w", "a", "size", "body", "docs"]

    def batch(n: int, kind, **given) -> pa.RecordBatch:
        types = [pa.int32(), pa.int32(), *[pa.int64()] * 8, pa.binary(), pa.list_(kind)]
        return pa.RecordBatch.from_arrays([pa.array(given[c], t) if c in given else pa.nulls(n, t) for c, t in zip(names, types, strict=True)], names)

    def opened(body: bytes) -> tuple:
        """A body's symbols, the codes of its n-grams by place, where each document or variety begins, and how often each n-gram is."""
        least, *rest = pickle.loads(body)
        steps, codes, each, often = (flat(*x) for x in rest)
        return np.cumsum(steps, dtype=np.uint64) + least, codes.reshape(order, -1), np.concatenate([[0], np.cumsum(each.astype(np.int64))]), often

    def block(held: list) -> tuple:
        """The distinct n-grams of some documents, which one each n-gram is, whose it is, the documents, and room for what is found."""
        parts = [opened(body) for body, _ in held]
        back = [np.concatenate([values[codes[j]] for values, codes, *_ in parts]) for j in range(order)]
        base = np.cumsum([0] + [len(d) for _, d in held])
        mine = np.concatenate([o + np.repeat(np.arange(len(b) - 1), np.diff(b)) for (_, _, b, _), o in zip(parts, base, strict=False)])
        at, first = distinct(named(back, order)[0])
        which = np.empty(len(at), np.int64)
        which[at] = np.repeat(np.arange(len(first)), np.diff(np.append(first, len(at))))
        return [x[at[first]] for x in back], narrow(which), narrow(mine), [d for _, d in held], [[None] * len(levels) for _ in range(kinds)]

    def work(batches):
        train, held, blocks, size, kind = [], [], [], 0, pa.int64()
        for b in batches:
            kind = b.column("docs").type.value_type
            for scored, body, docs in zip(b.column("scored").to_pylist(), b.column("body").to_pylist(), b.column("docs"), strict=True):
                if not scored:
                    train.append(opened(body))
                    continue
                held.append((body, docs.values))
                size += pickle.loads(body)[4][1]
                if size >= BLOCK:
                    blocks.append(block(held))
                    held, size = [], 0
        if held:
            blocks.append(block(held))
        for v in range(kinds):
            own = [(values, codes[:, at[v] : at[v + 1]], often[at[v] : at[v + 1]]) for values, codes, at, often in train if at[v + 1] > at[v]]
            if not own:
                continue
            back = [np.concatenate([values[codes[j]] for values, codes, _ in own]) for j in range(order)]
            often = np.concatenate([c for *_, c in own])
            at, first = distinct(named(back, order)[0])
            a, rows = np.add.reduceat(often[at].astype(np.int64), first), at[first]
            own_counts = a
            for m in range(order, depth, -1):
                keys, contexts = named(back, m, rows)
                for i, (_, raw) in enumerate(levels):
                    if levels[i][0] == m:
                        c = own_counts if raw else a
                        level = _Level(keys, c, contexts)  # rows are in the order of their keys
                        for asked, *_, found in blocks:
                            found[v][i] = level.find(*named(asked, m))
                        yield batch(1, kind, v=[v], m=[-m if raw else m], **{f"n{k}": [int((c == k).sum())] for k in (1, 2, 3, 4)})
                del keys, contexts, level, c
                at, first = distinct(named(back, m - 1, rows)[0])  # a start's n-grams keep their counts, others count their neighbours
                if m > orders[0]:
                    own_counts = np.add.reduceat(own_counts[at], first)
                a = np.add.reduceat(np.where(back[m - 2][rows] == np.uint64(START), a, 1)[at], first)
                rows = rows[at[first]]
            for i in range(0, len(rows), BLOCK):
                r = rows[i : i + BLOCK]
                yield batch(len(r), kind, v=np.full(len(r), v), w=back[0][r].view(np.int64), a=a[i : i + BLOCK], **({"x": back[1][r].view(np.int64)} if depth == 2 else {}))
        train, own, back, often, at, first, a, own_counts, rows = [], *[None] * 8
        trim()
        for back, which, mine, docs, found in blocks:
            raw = pickle.dumps((back[:depth], found, which, mine), 5)
            yield batch(1, kind, size=[len(raw)], body=[pa.Codec("zstd").compress(raw, asbytes=True)], docs=[pa.concat_arrays(docs).to_pylist()])

    return work


def _table(uris: list[str], asked: np.ndarray, columns: list[str]) -> list[np.ndarray]:
    """The columns of the asked keys, sorted and distinct, in slices of a table; zeros for keys without a row. A worker holds the last slice only."""
    import pyarrow.parquet as pq

    out = [np.zeros(len(asked), np.int64) for _ in columns]
    for uri in uris:
        if uri not in _held:
            if len(uris) > 1 or len(_held) > 3:
                _held.clear()
            store, place = scratch.open_store(uri)
            read = pq.read_table(place, filesystem=store, partitioning=None)
            key = read.column("key").to_numpy()
            order = np.argsort(key)
            _held[uri] = key[order], [read.column(c).to_numpy()[order] for c in columns]
        key, values = _held[uri]
        if not len(key):
            continue
        i, j = np.searchsorted(asked, key[0]), np.searchsorted(asked, key[-1], "right")
        at = np.searchsorted(key, asked[i:j])
        there = key[np.minimum(at, len(key) - 1)] == asked[i:j]
        for o, c in zip(out, values, strict=True):
            o[i:j][there] = c[at[there]]
    return out


def _join(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    return (mixed(x * STEP + np.uint64(7)) * MIX + w).view(np.int64)


def _sums(orders: list[int], depth: int, kinds: int, cuts: dict, ones: dict, uris: dict[str, list[str]]):
    """(doc_id, n, s0, s1...): the n-grams of a block by document, and the sums of their log probabilities by variety, for each order."""
    levels = _levels(orders, depth)

    def kept(a: np.ndarray, d: tuple) -> np.ndarray:
        a = a.astype(np.float64)
        return np.where(a > 0, np.maximum(a - np.where(a == 1, d[0], np.where(a == 2, d[1], d[2])), 0.0), 0.0)

    def spare(k1, k2, k3, d: tuple):
        return k1 * min(d[0], 1.0) + k2 * min(d[1], 2.0) + k3 * min(d[2], 3.0)

    def short(name: str, key: np.ndarray, columns: list[str]) -> list[np.ndarray]:
        values, at = np.unique(key, return_inverse=True)
        return [c[at] for c in _table(uris[name], values, columns)]

    def work(batches):
        for b in batches:
            for size, body, docs in zip(b.column("size").to_pylist(), b.column("body").to_pylist(), b.column("docs"), strict=True):
                back, found, which, mine = pickle.loads(pa.Codec("zstd").decompress(body, size, asbytes=True))
                n = len(docs.values)
                out = [np.bincount(mine, minlength=n)]
                words = short("words", back[0].view(np.int64), [f"a{v}" for v in range(kinds)])
                if depth == 2:
                    pairs = short("pairs", _join(back[1], back[0]), [f"a{v}" for v in range(kinds)])
                    contexts = short("contexts", back[1].view(np.int64), [f"{c}{v}" for v in range(kinds) for c in ("t", "one", "two", "more")])
                for v in range(kinds):
                    if v not in ones:
                        out += [np.zeros(n) for _ in orders]
                        continue
                    total, k1, k2, k3 = ones[v]
                    rest = spare(k1, k2, k3, cuts[v, 1]) / total
                    p = kept(words[v], cuts[v, 1]) / total + rest / (k1 + k2 + k3 + 1)
                    longer = [(2, [pairs[v], *contexts[4 * v : 4 * v + 4]])] if depth == 2 else []
                    for m, x in [*longer, *((-m if raw else m, f) for (m, raw), f in zip(levels[::-1], found[v][::-1], strict=True))]:
                        q = p
                        if x is not None:
                            a, t, *k = (c.astype(np.float64) for c in x)
                            seen = np.maximum(t, 1.0)
                            q = np.where(t > 0, kept(a, cuts[v, m]) / seen + spare(*k, cuts[v, m]) / seen * p, p)
                        if m > 0:
                            p = q
                            continue
                        with np.errstate(divide="ignore"):
                            out.append(np.bincount(mine, np.log(q)[which], n))
                yield pa.RecordBatch.from_arrays([docs.values, *(pa.array(x) for x in out)], ["doc_id", "n", *(f"s{v}_{o}" for v in range(kinds) for o in orders)])

    return work


def _discounts(n: list[float], modified: bool) -> tuple[float, float, float]:
    n1, n2, n3, n4 = n
    if not (n1 and (not modified or (n2 and n3 and n4))):
        return (0.5, 1.0, 1.5) if modified else (0.5, 0.5, 0.5)
    y = n1 / (n1 + 2 * n2)
    # few n-grams can give an estimate below zero, which would make probabilities negative: nothing is taken off then
    return tuple(max(d, 0.0) for d in ((1 - 2 * y * n2 / n1, 2 - 3 * y * n3 / n2, 3 - 4 * y * n4 / n3) if modified else (y, y, y)))


def _usable(d: tuple[float, float, float]) -> tuple[float, float, float]:
    """Discounts with the fixed values for those that are zero: a context without any rarer n-gram would leave nothing for symbols it wasn't seen with, and perplexities would be infinite."""
    return tuple(x if x > 0 else fixed for x, fixed in zip(d, (0.5, 1.0, 1.5), strict=True))


def _sliced(table: DataFrame, rows: int, name: str) -> list[str]:
    """The files of a table with a column key, by ranges of it."""
    n = -(-rows // SLICE)
    kept = scratch.materialise(table.repartitionByRange(n, "key") if n > 1 else table.coalesce(1), name)
    return sorted(f.replace("file:/", "file:///", 1) if f.startswith("file:/") and not f.startswith("file:///") else f for f in kept.inputFiles())


def perplexity(train: DataFrame, docs: DataFrame, order: int, kind: str, modified: bool, varieties: list[str]) -> DataFrame:
    """(doc_id, variety, n, ppl) of docs (doc_id, text) under the model of each variety of train (text, variety): what kneser_ney.perplexity gives of fit_kn's model."""
    return perplexities(train, docs, [order], kind, modified, varieties).withColumnRenamed(f"ppl{order}", "ppl")


def perplexities(train: DataFrame, docs: DataFrame, orders: list[int], kind: str, modified: bool, varieties: list[str]) -> DataFrame:
    """(doc_id, variety, n, ppl<order>...) by models of several orders at once: n-grams of the longest hold the others, and orders below a model's longest are the same for all."""
    spark = train.sparkSession
    scratch.ship(spark)
    orders = sorted(set(orders))
    order = orders[-1]
    depth = min(2 if kind == "char" else 1, orders[0] - 1)
    kinds = len(varieties)
    if kinds > 256:
        raise ValueError("varieties are told by 8 bits")
    own = train.filter(F.col("text").isNotNull() & F.col("variety").isin(varieties))
    rest = docs.filter("text is not null")
    length = F.coalesce(F.sum(F.length("text")), F.lit(0)).alias("n")
    size = sum(d.agg(length).head()[0] for d in (own, rest)) // (1 if kind == "char" else 6)
    buckets = min(max(int(spark.conf.get("spark.sql.shuffle.partitions")), size // (BUCKET * (2 if kind == "char" else 1))), 1 << 16)

    def cut(d: DataFrame, number, scored: bool) -> DataFrame:
        if d.rdd.getNumPartitions() < spark.sparkContext.defaultParallelism:  # one file is one task, whatever its texts
            d = d.select("doc_id", "text", *([] if scored else ["variety"])).repartition(spark.sparkContext.defaultParallelism)
        s = F.lower("text") if kind == "char" else F.transform(symbols(F.col("text"), kind), lambda w: F.xxhash64(w))
        rows = d.select(key.alias("doc_id"), s.alias("s"), number.alias("v"))
        return rows.mapInArrow(_cut(order, kind, depth, kinds, buckets, scored), f"bucket int, scored boolean, body binary, docs array<{type_}>")

    type_ = docs.schema["doc_id"].dataType.simpleString()
    key = F.lit(None).cast(type_)
    number = F.array_position(F.array(*[F.lit(v) for v in varieties]), F.col("variety")).cast("int") - 1
    own = own.select(F.lit(None).cast(type_).alias("doc_id"), "text", "variety")
    left = cut(own, number, False)
    key = F.col("doc_id")
    both = left.unionByName(cut(rest, F.lit(0), True)).repartition(buckets, "bucket")
    schema = f"v int, m int, n1 long, n2 long, n3 long, n4 long, x long, w long, a long, size long, body binary, docs array<{type_}>"
    found = scratch.materialise(both.mapInArrow(_gather(orders, depth, kinds), schema), "ngrams")

    counted = {(r.v, r.m): [r.n1, r.n2, r.n3, r.n4] for r in found.filter("m is not null").groupBy("v", "m").agg(*[F.sum(f"n{k}").alias(f"n{k}") for k in (1, 2, 3, 4)]).collect()}  # one row for each variety and order
    rows = found.filter("w is not null").groupBy("v", "x", "w").agg(F.sum("a").alias("a"))
    uris = {}

    def wide(table: DataFrame, columns: tuple[str, ...] = ("a",)) -> DataFrame:
        return table.groupBy("key").agg(*[F.coalesce(F.max(F.when(F.col("v") == v, F.col(c))), F.lit(0)).cast("long").alias(f"{c}{v}") for v in range(kinds) for c in columns])

    sums = [F.sum("a").alias("t"), F.count_if(F.col("a") == 1).alias("one"), F.count_if(F.col("a") == 2).alias("two"), F.count_if(F.col("a") > 2).alias("more")]
    if depth == 2:
        rows = scratch.materialise(rows, "pairs")
        of = rows.groupBy("v").agg(*[F.count_if(F.col("a") == k).alias(f"n{k}") for k in (1, 2, 3, 4)]).collect()
        counted |= {(r.v, 2): [r.n1, r.n2, r.n3, r.n4] for r in of}
        uris["contexts"] = _sliced(wide(rows.groupBy("v", F.col("x").alias("key")).agg(*sums), ("t", "one", "two", "more")), rows.count(), "contexts")
        keyed = rows.select("v", "a", "x", "w").mapInArrow(_pair_keys, "v int, a long, key long")
        uris["pairs"] = _sliced(wide(keyed), rows.count(), "pairs")
        rows = rows.groupBy("v", "w").agg(F.count("*").alias("a"))
    words = scratch.materialise(wide(rows.select("v", F.col("w").alias("key"), "a")), "words")
    each = F.explode(F.array(*[F.struct(F.lit(v).alias("v"), F.col(f"a{v}").alias("a")) for v in range(kinds)])).alias("e")
    of = words.select(each).select("e.*").filter("a > 0").groupBy("v").agg(*sums, *[F.count_if(F.col("a") == k).alias(f"n{k}") for k in (1, 2, 3, 4)]).collect()
    counted |= {(r.v, 1): [r.n1, r.n2, r.n3, r.n4] for r in of}
    ones = {r.v: (r.t, r.one, r.two, r.more) for r in of}
    uris["words"] = _sliced(words, words.count(), "words")

    cuts = {k: _usable(_discounts(n, modified)) for k, n in counted.items()}
    scores = found.filter("body is not null").select("size", "body", "docs").mapInArrow(_sums(orders, depth, kinds, cuts, ones, uris), f"doc_id {type_}, n long, " + ", ".join(f"s{v}_{o} double" for v in range(kinds) for o in orders))
    scores = scores.groupBy("doc_id").agg(F.sum("n").alias("n"), *[F.sum(f"s{v}_{o}").alias(f"s{v}_{o}") for v in range(kinds) for o in orders])
    if not ones:
        return scores.filter("false").select("doc_id", F.lit("").alias("variety"), "n", *[F.lit(0.0).alias(f"ppl{o}") for o in orders])
    e = F.explode(F.array(*[F.struct(F.lit(varieties[v]).alias("variety"), *[F.exp(-F.col(f"s{v}_{o}") / F.col("n")).alias(f"ppl{o}") for o in orders]) for v in sorted(ones)])).alias("e")
    return scores.select("doc_id", "n", e).select("doc_id", "e.variety", "n", *[f"e.ppl{o}" for o in orders])


def _pair_keys(batches):
    for b in batches:
        x, w = (b.column(c).to_numpy().view(np.uint64) for c in ("x", "w"))
        yield pa.RecordBatch.from_arrays([b.column("v"), b.column("a"), pa.array(_join(x, w))], ["v", "a", "key"])
