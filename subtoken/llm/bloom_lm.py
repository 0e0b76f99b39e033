"""Language-model scoring with a log-frequency Bloom filter.

Training documents are counted: tokens and pairs of tokens (with a start and an end). A count c is stored as a level,
1 + floor(log2 c), and each n-gram enters a Bloom filter once for each of its levels; a query probes level after level
until one is missing, and takes the middle of the last level's range. False positives can only raise a level, and
rarely by more than one.

    p(w | v) = weight * min(1, c(v w) / c(v)) + (1 - weight) * (c(w) + 0.1) / (N + 0.1 (V + 1)),   all c from probes

The filter has `bits_per_entry` bits an entry on any corpus, so its error stays the same as it grows; the column
`filter_error` is the share of unseen n-grams that it would find, from its filled bits. All n-grams are stored, those
seen once too, unless `least_pairs` says otherwise. Counting runs over all training documents: tasks count runs of
tokens, buckets of hashes merge the counts, and each bucket sets the bits of its own slice of the filter. Pairs are
told apart by so many bits of their hashes that at most one in four thousand meets another of the corpus.

The base score needs exact counts of all tokens. Where the filter has at most `most_bytes`
(by default what Spark broadcasts of a table) it is broadcast, with the
commonest tokens' counts (at most `head`); the rest of the counts meet the documents' remaining tokens bucket by
bucket, as packed arrays. A larger filter is never gathered: blocks of documents ask for the distinct n-grams they
have, each bucket of hashes answers from its own slice and counts, and the answers meet the blocks again. Both ways
give the same scores.

Null text is empty and has one token, its end. Rows of one key are scored separately. With nothing to learn from, all
probabilities of the base are 1.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subtoken.llm import common
from subtoken.llm.words import STEP, U64, WordHasher, chunks, mix, splits, stream

END, START = stream(17, 2)
WORD, PAIR, SLICE, TAIL, DOC, ASK = 1, 2, 3, 4, 5, 6
#: Low bits of a pair's hash that are left out, if nothing is known of the corpus.
SPARE = 12
LEVELS = 62


def held_out(key) -> bool:
    return zlib.crc32(("" if key is None else str(key)).encode()) % 10 == 0


def tokens_of(words: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each text's words and its end, and where each text starts."""
    return np.insert(words, first[1:], END), first + np.arange(len(first))


def spare_bits(most_tokens: int, parts: int) -> int:
    """How many low bits of the pairs' hashes to leave out, given a bound of the tokens."""
    return 64 - min(64 - SPARE, max(parts.bit_length() + 12, most_tokens.bit_length() + 12))


def pairs_of(tokens: np.ndarray, starts: np.ndarray, spare: int = SPARE) -> np.ndarray:
    """Hash of each token with the one before it; the first of a text follows its start."""
    before = np.empty_like(tokens)
    before[1:] = tokens[:-1]
    before[starts[:-1]] = START
    with np.errstate(over="ignore"):
        return mix(before * STEP[20] + tokens * STEP[21]) >> U64(spare) << U64(spare)


def _narrow(counts: np.ndarray) -> np.ndarray:
    top = int(counts.max()) if len(counts) else 0
    return counts.astype(np.uint8 if top < 1 << 8 else np.uint32 if top < 1 << 32 else np.uint64)


def _bucketed(values: np.ndarray, parts: int) -> list[tuple[int, int, int]]:
    """(bucket, from, to) of ascending hashes."""
    b = (values >> U64(64 - parts.bit_length() + 1)).astype(np.int64) if parts > 1 else np.zeros(len(values), np.int64)
    cut = splits(b)
    return [(int(b[i]), int(i), int(j)) for i, j in zip(cut[:-1], cut[1:], strict=True)]


def _count(parts: int, flush_at: int, spare: int):
    """Counts of runs of training tokens and pairs, by bucket of hash."""

    def work(batches):
        hasher = WordHasher()
        held = {WORD: [], PAIR: []}
        size = 0

        def flush():
            rows = []
            for kind, arrays in held.items():
                values, counts = np.unique(np.concatenate(arrays), return_counts=True)
                for b, i, j in _bucketed(values, parts):
                    rows.append((b, kind, common.pack(*common.squeeze(values[i:j] >> U64(spare) if kind == PAIR else values[i:j]), _narrow(counts[i:j]))))
                held[kind] = []
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.int32(), pa.binary()), strict=True)], ["part", "kind", "body"])

        for batch in batches:
            keep = pa.array([not held_out(k) for k in batch.column(0).to_pylist()], pa.bool_())
            for _, _, data, bounds in chunks(batch.column(1).filter(keep)):
                words, _, _, first = hasher(data, bounds)
                tokens, starts = tokens_of(words, first)
                held[WORD].append(tokens)
                held[PAIR].append(pairs_of(tokens, starts, spare))
                size += len(tokens)
                if size >= flush_at:
                    yield flush()
                    size = 0
        if size:
            yield flush()

    return work


def _merge(least_pairs: int, bits_per_entry: int, spare: int):
    """A row of each bucket's merged counts of tokens, with sums, and a row of its slice of the filter, with its bytes and set bits."""

    def row(part, kind, n, total, levels, body):
        return pa.RecordBatch.from_arrays([pa.array([part], pa.int32()), pa.array([kind], pa.int32()), pa.array([n], pa.int64()), pa.array([total], pa.int64()), pa.array([levels.tolist()], pa.list_(pa.int64())), pa.array([body], pa.binary())], ["part", "kind", "n", "total", "levels", "body"])

    def work(batches):
        for part, held in common.runs(batches):
            grams, entries = [], 0
            for kind in (WORD, PAIR):
                values, counts = [], []
                for batch, i, j in held:
                    kinds = batch.column("kind").to_numpy()[i:j]
                    for k in np.flatnonzero(kinds == kind) + i:
                        first, width, low, n = common.unpack(batch.column("body")[int(k)].as_py())
                        values.append(common.unsqueeze(first, width, low) << U64(spare if kind == PAIR else 0))
                        counts.append(n.astype(np.int64))
                if not values:
                    continue
                v, c = np.concatenate(values), np.concatenate(counts)
                order = np.argsort(v, kind="stable")
                v, c = v[order], c[order]
                at = splits(v)[:-1]
                v, c = v[at], np.add.reduceat(c, at)
                total = int(c.sum())
                if kind == PAIR:
                    v, c = v[c >= least_pairs], c[c >= least_pairs]
                levels = np.bincount(level_of(c), minlength=LEVELS + 2) if len(c) else np.zeros(LEVELS + 2, np.int64)
                grams.append(common.pack(v, _narrow(c)))
                entries += int(levels @ np.arange(LEVELS + 2))
                if kind == WORD:
                    yield row(part, WORD, len(v), total, levels, grams[-1])
            slice_bytes = max(8, -(-entries * bits_per_entry // 8))
            bits = Filter.slice_bits(grams, 1, slice_bytes, spare)
            yield row(part, SLICE, slice_bytes, int(np.bitwise_count(np.frombuffer(bits, np.uint8)).sum(dtype=np.int64)), np.zeros(LEVELS + 2, np.int64), bits)

    return work


def level_of(counts: np.ndarray) -> np.ndarray:
    """1 + floor(log2 c)."""
    return np.frexp(np.asarray(counts, np.float64))[1].astype(np.int64)


def middle(levels: np.ndarray) -> np.ndarray:
    """The count that a level stands for; none for level 0."""
    top = np.exp2(levels.astype(np.float64))
    return np.where(levels > 0, (top / 2 + top - 1) / 2, 0.0)


class Filter:
    """The bits, in slices by the first bits of an n-gram's hash; two probes for each level."""

    def __init__(self, bits: np.ndarray, parts: int, sizes: np.ndarray | None = None, spare: int = SPARE) -> None:
        self.bits, self.parts, self.spare = bits, parts, U64(spare)
        sizes = np.full(parts, len(bits) // parts, np.int64) if sizes is None else sizes
        self.sizes, self.starts = sizes.astype(U64) * U64(8), (np.cumsum(sizes) - sizes).astype(U64) * U64(8)
        self.shift = U64(64 - parts.bit_length() + 1)

    def places(self, values: np.ndarray, level) -> tuple[np.ndarray, np.ndarray]:
        with np.errstate(over="ignore"):
            x = mix((values >> self.spare) + U64(0xD1342543DE82EF95) * np.asarray(level, U64))
            y = mix(x + U64(0x2545F4914F6CDD1D))
        own = (values >> self.shift).astype(np.int64) if self.parts > 1 else 0
        return self.starts[own] + x % self.sizes[own], self.starts[own] + y % self.sizes[own]

    def _has(self, at: np.ndarray) -> np.ndarray:
        return self.bits[at >> U64(3)] >> (at & U64(7)).astype(np.uint8) & 1 > 0

    def levels(self, values: np.ndarray) -> np.ndarray:
        """How many levels in a row each n-gram has."""
        out = np.zeros(len(values), np.int64)
        live = np.arange(len(values))
        for level in range(1, LEVELS + 1):
            x, y = self.places(values[live], level)
            hit = self._has(x)
            hit[hit] = self._has(y[hit])
            live = live[hit]
            if not len(live):
                break
            out[live] = level
        return out

    @staticmethod
    def slice_bits(bodies: list[bytes], parts: int, slice_bytes: int, spare: int = SPARE) -> bytes:
        """The slice of one bucket, with all levels of its n-grams set."""
        own = Filter(np.zeros(slice_bytes, np.uint8), 1, spare=spare)
        for body in bodies:
            values, counts = common.unpack(body)
            levels = level_of(counts)
            for level in range(1, int(levels.max(initial=0)) + 1):
                for at in own.places(values[levels >= level], level):
                    np.bitwise_or.at(own.bits, (at >> U64(3)).astype(np.int64), np.left_shift(np.uint8(1), (at & U64(7)).astype(np.uint8)))
        return own.bits.tobytes()


def _top(cutoff: int):
    def work(batches):
        for b in batches:
            for body in b.column("body"):
                values, counts = common.unpack(body.as_py())
                counts = counts.astype(np.int64)
                keep = counts >= cutoff
                yield pa.RecordBatch.from_arrays([pa.array(common.long_bits(values[keep])), pa.array(counts[keep])], ["hash", "n"])

    return work


def _in_context(c: np.ndarray, pair: np.ndarray, end: float, begins: np.ndarray, weight: float, mass: float) -> np.ndarray:
    """Score of each text from its tokens' and pairs' counts; there are as many starts as ends."""
    before = np.empty(len(c))
    before[1:] = c[:-1]
    before[begins] = end
    ratio = np.minimum(1.0, pair / np.maximum(np.maximum(before, pair), 1.0))
    return np.add.reduceat(np.log10(weight * ratio + (1 - weight) * (c + 0.1) / mass), begins)


def _gathered(tokens: np.ndarray, starts: np.ndarray, spare: int) -> tuple[np.ndarray, ...]:
    """A block's distinct tokens, ascending, which of them stands where, and the same of its pairs."""
    return *np.unique(tokens, return_inverse=True), *np.unique(pairs_of(tokens, starts, spare), return_inverse=True)


def _block(texts: list) -> bytes:
    """Documents' tokens, packed as the distinct ones, commonest first, which of them stands where (byte by byte, so that it compresses), and lengths."""
    tokens, lengths = (np.concatenate(x) for x in zip(*texts, strict=True))
    each, at, n = np.unique(tokens, return_inverse=True, return_counts=True)
    order = np.argsort(-n, kind="stable")
    rank = np.empty(len(each), np.uint32)
    rank[order] = np.arange(len(each))
    return zlib.compress(common.pack(each[order], rank[at].view(np.uint8).reshape(-1, 4).T.ravel(), _narrow(lengths)), 1)


def _tokens(body: bytes) -> tuple[np.ndarray, np.ndarray]:
    each, at, lengths = common.unpack(zlib.decompress(body))
    return each[at.reshape(4, -1).T.copy().view(np.uint32).ravel()], np.concatenate([[0], np.cumsum(lengths.astype(np.int64))])


def _blocks(size: int, key_type: pa.DataType):
    """Runs of documents of about `size` tokens: a number, the documents' keys, and their tokens, packed."""

    def work(batches):
        hasher, uid = WordHasher(), TaskContext.get().partitionId() << 33
        keys, texts, held = [], [], 0

        def row():
            all_keys = pa.concat_arrays([k.cast(key_type) for k in keys])
            return pa.RecordBatch.from_arrays([pa.array([uid], pa.int64()), pa.ListArray.from_arrays(pa.array([0, len(all_keys)], pa.int32()), all_keys), pa.array([_block(texts)], pa.binary())], ["uid", "keys", "body"])

        for batch in batches:
            for i, j, data, bounds in chunks(batch.column(1)):
                words, _, _, first = hasher(data, bounds)
                tokens, starts = tokens_of(words, first)
                keys.append(batch.column(0).slice(i, j - i))
                texts.append((tokens, np.diff(starts)))
                held += len(tokens)
                if held >= size:
                    yield row()
                    uid, keys, texts, held = uid + 1, [], [], 0
        if texts:
            yield row()

    return work


def _ask(parts: int, spare: int):
    """The distinct n-grams of each block, by the bucket that has their slice and counts."""

    def work(batches):
        for batch in batches:
            for uid, body in zip(batch.column("uid").to_pylist(), batch.column("body"), strict=True):
                words, _, pairs, _ = _gathered(*_tokens(body.as_py()), spare)
                places = {b: [i, j, 0, 0] for b, i, j in _bucketed(words, parts)}
                for b, i, j in _bucketed(pairs, parts):
                    places.setdefault(b, [0, 0, 0, 0])[2:] = i, j
                rows = [(b, ASK, uid, common.pack(*common.squeeze(words[i:j]), *common.squeeze(pairs[k:m] >> U64(spare)))) for b, (i, j, k, m) in places.items()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.int32(), pa.int64(), pa.binary()), strict=True)], ["part", "kind", "uid", "body"])

    return work


def _answer(spare: int):
    """Counts and levels of the n-grams that blocks ask for; a bucket's counts and its slice come before its questions."""

    def work(batches):
        at = None
        for batch in batches:
            out = []
            for k, (part, kind, uid) in enumerate(zip(*(batch.column(c).to_pylist() for c in ("part", "kind", "uid")), strict=True)):
                body = batch.column("body")[k].as_py()
                if part != at:
                    at, lm, known = part, Filter(np.zeros(8, np.uint8), 1, spare=spare), (np.zeros(0, U64), np.zeros(0, np.uint8))
                if kind == SLICE:
                    lm = Filter(np.frombuffer(body, np.uint8), 1, spare=spare)
                elif kind == WORD:
                    known = common.unpack(body)
                else:
                    packed = common.unpack(body)
                    words, pairs = (common.unsqueeze(*x) if len(x[0]) else x[0] for x in (packed[:3], packed[3:]))
                    place = np.minimum(np.searchsorted(known[0], words), max(0, len(known[0]) - 1))
                    counts = np.where(known[0][place] == words, known[1][place], 0).astype(np.int64) if len(known[0]) else np.zeros(len(words), np.int64)
                    levels = [lm.levels(x).astype(np.uint8) for x in (words, pairs << U64(spare))]
                    out.append((part, uid, zlib.compress(common.pack(_narrow(counts), *levels), 1)))
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), (pa.int32(), pa.int64(), pa.binary()), strict=True)], ["part", "uid", "body"])

    return work


def _answered(n: int, v: int, weight: float, spare: int):
    """A row for each document of a block; it comes before its answers, and they in order of their buckets."""

    def work(batches):
        mass = n + 0.1 * (v + 1)
        for _, held in common.runs(batches, "uid"):
            bodies = [batch.column("body")[k].as_py() for batch, i, j in held for k in range(i, j)]
            keys = held[0][0].column("keys")[held[0][1]].values
            tokens, starts = _tokens(bodies[0])
            _, word_at, _, pair_at = _gathered(tokens, starts, spare)
            counts, word_levels, pair_levels = (np.concatenate(x) for x in zip(*(common.unpack(zlib.decompress(b)) for b in bodies[1:]), strict=True))
            c, begins = middle(word_levels)[word_at], starts[:-1]
            found = counts[word_at].astype(np.float64)
            base = np.add.reduceat(np.log10((found + 0.1) / mass), begins)
            known = np.add.reduceat((found > 0).astype(np.int64), begins)
            columns = [keys, pa.array([held_out(k) for k in keys.to_pylist()], pa.bool_()), pa.array(np.diff(starts)), pa.array(known), pa.array(base), pa.array(_in_context(c, middle(pair_levels)[pair_at], c[-1], begins, weight, mass))]
            yield pa.RecordBatch.from_arrays(columns, ["key", "held_out", "n_tokens", "n_known", "base_score", "score"])

    return work


def _score(model, parts: int, n: int, v: int, weight: float, flush_at: int, spare: int):
    """A row per document, and packed rows of its tokens beyond the broadcast head."""
    names = ["part", "kind", "uid", "key", "held_out", "n_tokens", "n_known", "base", "score", "body"]

    def work(batches):
        hasher = WordHasher()
        bits, sizes, head, head_n = model.value
        lm = Filter(bits, parts, sizes, spare)
        uid = TaskContext.get().partitionId() << 33
        mass = n + 0.1 * (v + 1)
        held: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        size, kind_of_key = 0, pa.int64()

        def packed(rows):
            k = len(rows)
            return pa.RecordBatch.from_arrays([pa.array([r[0] for r in rows], pa.int32()), pa.array([r[1] for r in rows], pa.int32()), pa.array([r[2] for r in rows], pa.int64()), pa.nulls(k, kind_of_key), pa.nulls(k, pa.bool_()), pa.nulls(k, pa.int64()), pa.nulls(k, pa.int64()), pa.nulls(k, pa.float64()), pa.nulls(k, pa.float64()), pa.array([r[3] for r in rows], pa.binary())], names)

        def flush():
            h, who, tf = (np.concatenate(x) for x in zip(*held, strict=True))
            order = np.argsort(h, kind="stable")
            h, who, tf = h[order], who[order], tf[order]
            return packed([(b, TAIL, None, common.pack(*common.squeeze(h[i:j]), who[i:j], _narrow(tf[i:j]))) for b, i, j in _bucketed(h, parts)])

        for batch in batches:
            keys, kind_of_key = batch.column(0), batch.column(0).type
            out = [held_out(k) for k in keys.to_pylist()]
            for i, j, data, bounds in chunks(batch.column(1)):
                words, _, _, first = hasher(data, bounds)
                tokens, starts = tokens_of(words, first)
                begins, lengths = starts[:-1], np.diff(starts)
                u, of = np.unique(tokens, return_inverse=True)
                c = middle(lm.levels(u))[of]
                score = _in_context(c, middle(lm.levels(pairs_of(tokens, starts, spare))), c[-1], begins, weight, mass)
                place = np.minimum(np.searchsorted(head, u), max(0, len(head) - 1))
                common_word = head[place] == u if len(head) else np.zeros(len(u), bool)
                logs = np.where(common_word, np.log10(head_n[place] + 0.1), 0.0) if len(head) else np.zeros(len(u))
                base = np.add.reduceat(logs[of], begins)
                known = np.add.reduceat(common_word[of].astype(np.int64), begins)
                rest = np.flatnonzero(~common_word[of])
                if len(rest):
                    doc = np.searchsorted(starts, rest, "right") - 1
                    each, tf = np.unique(doc * len(u) + of[rest], return_counts=True)
                    held.append((u[each % len(u)], each // len(u) + uid, tf))
                    size += len(each)
                k = j - i
                yield pa.RecordBatch.from_arrays([pa.array(np.zeros(k), pa.int32()), pa.array([DOC] * k, pa.int32()), pa.array(np.arange(k) + uid), keys.slice(i, k), pa.array(out[i:j], pa.bool_()), pa.array(lengths, pa.int64()), pa.array(known), pa.array(base), pa.array(score), pa.nulls(k, pa.binary())], names)
                uid += k
                if size >= flush_at:
                    yield flush()
                    held, size = [], 0
        if held:
            yield flush()

    return work


def _rare(parts: int):
    """Sums over the tokens of a bucket, packed and dealt by document: how many are known, and their logarithms."""

    def work(batches):
        for _, held in common.runs(batches):
            words = counts = None
            for batch, i, j in held:
                kinds = batch.column("kind").to_numpy()
                for k in np.flatnonzero(kinds[i:j] == WORD) + i:
                    words, counts = common.unpack(batch.column("body")[int(k)].as_py())
            if words is None or not len(words):
                continue
            found = []
            for batch, i, j in held:
                kinds = batch.column("kind").to_numpy()
                for k in np.flatnonzero(kinds[i:j] == TAIL) + i:
                    first, width, low, who, tf = common.unpack(batch.column("body")[int(k)].as_py())
                    h, tf = common.unsqueeze(first, width, low), tf.astype(np.int64)
                    place = np.minimum(np.searchsorted(words, h), len(words) - 1)
                    hit = words[place] == h
                    if hit.any():
                        found.append((who[hit], tf[hit], tf[hit] * np.log10(counts[place[hit]].astype(np.float64) + 0.1)))
            if found:
                yield _dealt(*_summed(found), parts)

    return work


def _summed(found: list) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    who, known, logs = (np.concatenate(x) for x in zip(*found, strict=True))
    ids, of = np.unique(who, return_inverse=True)
    return ids, np.bincount(of, weights=known, minlength=len(ids)).astype(np.int64), np.bincount(of, weights=logs, minlength=len(ids))


def _dealt(ids: np.ndarray, known: np.ndarray, logs: np.ndarray, parts: int) -> pa.RecordBatch:
    to = (mix(ids.astype(U64)) % U64(parts)).astype(np.int64)
    order = np.argsort(to, kind="stable")
    cut = splits(to[order])
    bodies = [common.pack(ids[x], _narrow(known[x]), logs[x]) for x in np.split(order, cut[1:-1])] if len(ids) else []
    return pa.RecordBatch.from_arrays([pa.array(to[order][cut[:-1]], pa.int32()), pa.array(bodies, pa.binary())], ["part", "body"])


def _by_document(batches):
    """The sums of each document over all buckets."""
    for _, held in common.runs(batches):
        ids, known, logs = _summed([tuple(common.unpack(batch.column("body")[k].as_py())) for batch, i, j in held for k in range(i, j)])
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(known), pa.array(logs)], ["uid", "known", "logs"])


def score(docs: DataFrame, key: str = "doc_id", text: str = "text", weight: float = 0.4, bits_per_entry: int = 10, most_bytes: int = 10 << 20, head: int = 1 << 16, least_pairs: int = 1, flush_at: int = 2_000_000) -> DataFrame:
    """A row per document row: key, held_out, n_tokens, n_known, train_tokens, base_score, score, filter_error. Trains on rows whose key's CRC-32 isn't divisible by ten."""
    spark = docs.sparkSession
    common.ship(spark)
    parts = common.power_of_two(common.partitions(spark))
    own = docs.select(F.col(f"`{key}`").alias("key"), F.col(f"`{text}`").cast("string").alias("text"))
    most_tokens = own.agg(F.coalesce(F.sum(F.floor(F.octet_length("text") / 2) + 2), F.lit(0)) + F.count("*")).head()[0]
    spare = spare_bits(int(most_tokens), parts)
    dealt = own.mapInArrow(_count(parts, flush_at, spare), "part int, kind int, body binary").repartition(parts, "part").sortWithinPartitions("part")
    merged = common.materialise(dealt.mapInArrow(_merge(least_pairs, bits_per_entry, spare), "part int, kind int, n long, total long, levels array<long>, body binary"), "counts")

    filled = F.sum(F.pow(F.col("total") / (8 * F.col("n")), 2) * F.col("n")).alias("filled")
    sums = {r.kind: r for r in merged.groupBy("kind").agg(F.sum("n").alias("n"), F.sum("total").alias("total"), filled, *[F.sum(F.col("levels")[i]).alias(f"l{i}") for i in range(LEVELS + 2)]).collect()}  # two rows
    n, v = (sums[WORD].total, sums[WORD].n) if WORD in sums else (0, 0)
    size = sums[SLICE].n if SLICE in sums else 0
    names = ["n_tokens", "n_known", F.lit(n).cast("long").alias("train_tokens"), "base_score", "score", F.lit(sums[SLICE].filled / size if size else 0.0).alias("filter_error")]
    if size > most_bytes:
        found = _by_slices(own, merged, parts, n, v, weight, flush_at // 2, spare)
    else:
        found = _by_broadcast(own, merged, sums, parts, n, v, weight, head, flush_at, spare)
    return found.select(F.col("key").alias(key), "held_out", *names)


def _by_slices(own: DataFrame, merged: DataFrame, parts: int, n: int, v: int, weight: float, block: int, spare: int) -> DataFrame:
    """Documents scored by what their blocks asked of each bucket's slice and counts."""
    from pyspark.sql.pandas.types import to_arrow_type

    kind = T._parse_datatype_string(own.schema["key"].dataType.simpleString())
    keys = f"array<{kind.simpleString()}>"
    blocks = common.materialise(own.mapInArrow(_blocks(block, to_arrow_type(kind)), f"uid long, keys {keys}, body binary"), "blocks")
    asked = blocks.select("uid", "body").mapInArrow(_ask(parts, spare), "part int, kind int, uid long, body binary")
    tables = merged.select("part", "kind", F.lit(None).cast("long").alias("uid"), "body").unionByName(asked)
    answers = tables.repartition(parts, "part").sortWithinPartitions("part", "kind").mapInArrow(_answer(spare), "part int, uid long, body binary")
    met = blocks.select(F.lit(-1).alias("part"), "uid", "keys", "body").unionByName(answers.select("part", "uid", F.lit(None).cast(keys).alias("keys"), "body"))
    dealt = met.repartition(parts, "uid").sortWithinPartitions("uid", "part")
    return dealt.mapInArrow(_answered(n, v, weight, spare), f"key {kind.simpleString()}, held_out boolean, n_tokens long, n_known long, base_score double, score double")


def _by_broadcast(own: DataFrame, merged: DataFrame, sums: dict, parts: int, n: int, v: int, weight: float, head: int, flush_at: int, spare: int) -> DataFrame:
    """Documents scored where they are, with a broadcast filter; exact counts of rare tokens meet them by bucket."""
    slices = {r.part: r.body for r in merged.filter(F.col("kind") == SLICE).select("part", "body").toLocalIterator()}  # most_bytes in all
    sizes = np.array([len(slices.get(k, bytes(8))) for k in range(parts)])
    bits = np.frombuffer(b"".join(slices.get(k, bytes(8)) for k in range(parts)), np.uint8)
    common_words, cutoff = 0, LEVELS + 1
    while cutoff > 0 and WORD in sums and common_words + sums[WORD][f"l{cutoff}"] <= head:
        common_words += sums[WORD][f"l{cutoff}"]
        cutoff -= 1
    top = sorted((r.hash & 0xFFFFFFFFFFFFFFFF, r.n) for r in merged.filter(F.col("kind") == WORD).mapInArrow(_top(1 << cutoff), "hash long, n long").collect())  # at most `head`
    model = own.sparkSession.sparkContext.broadcast((bits, sizes, np.array([x[0] for x in top], U64), np.array([x[1] for x in top], np.float64)))

    kind = own.schema["key"].dataType.simpleString()
    scored = own.mapInArrow(_score(model, parts, n, v, weight, flush_at, spare), f"part int, kind int, uid long, key {kind}, held_out boolean, n_tokens long, n_known long, base double, score double, body binary")
    scored = common.materialise(scored, "scored")
    tables = merged.filter(F.col("kind") == WORD).select("part", "kind", "body").unionByName(scored.filter(F.col("kind") == TAIL).select("part", "kind", "body"))
    rare = tables.repartition(parts, "part").sortWithinPartitions("part").mapInArrow(_rare(parts), "part int, body binary")
    rare = rare.repartition(parts, "part").sortWithinPartitions("part").mapInArrow(_by_document, "uid long, known long, logs double")
    rows = scored.filter(F.col("kind") == DOC).join(rare, "uid", "left")
    known = F.col("n_known") + F.coalesce("known", F.lit(0))
    mass = F.log10(F.lit(float(n)) + 0.1 * (v + 1))
    base = F.col("base") + F.coalesce("logs", F.lit(0.0)) + (F.col("n_tokens") - known) * F.log10(F.lit(0.1)) - F.col("n_tokens") * mass
    return rows.select("key", "held_out", "n_tokens", known.alias("n_known"), base.alias("base_score"), "score")
