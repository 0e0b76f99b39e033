"""N-gram Jaccard join: links documents whose sets of word n-grams have a Jaccard similarity of at least a threshold.

Rare-first prefix filtering. Every gram has a global rank (documents that hold it, then its hash); a set's prefix is
its rarest grams, so many that two linked sets must share one. Grams that one set alone holds can't be shared: they
take up the front of the prefix without being moved anywhere, and a set whose whole prefix is of that kind is done.
What is left is joined on prefix grams under length and positional filters and verified once per pair, behind a
suffix filter.

How it runs:
1. map: hashes of each text's grams, equal sets once per task, as packed runs dealt by gram hash;
2. by gram: the number of sets that hold each gram, those of two or more sent on, dealt by set;
3. by set: sets whose prefix has a shared gram are kept as sorted ranks ("alive" sets: a few per cent);
4. a few rounds test each alive set against a few others of its posting lists, those it shares most with, so that large
   groups of near copies become one component without all their pairs; then all remaining pairs of different components
   that pass the filters are verified.

In large groups of near copies many pairs share most of their grams and still aren't linked, so the prefix can't tell
them apart. The suffix filter of the last step therefore comes before pairs are made: every set has a parity sketch, a
bit per hash value that says whether an odd number of its shared grams have it. Bits in which two sketches differ,
and grams that no other set has, are a lower bound of the symmetric difference, so no linked pair fails it.

A gram that one map task sees `HOT` times is sent straight to its sets, with a mark to its bucket, so no bucket
gathers the sets of a very common gram. Sets are told apart by 128-bit hashes, grams by 56 bits within a pair.
"""

from __future__ import annotations

from collections.abc import Iterator
from fractions import Fraction

import numpy as np
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subtoken.llm import common, tokens
from subtoken.llm.words import U64, WordHasher, chunks, mix, splits, whole, windows

#: A gram that this many sets hold ranks with all commoner ones, by hash.
HOT = 64
#: Least and most 64-bit words of a set's parity sketch; between them, two bits for each of its shared grams.
SKETCH = (4, 64)
#: Blocks of a gram's pairs when all are tested.
SALTS = 16
MARK = np.uint32(0xFFFFFFFF)
DOC, GRAMS, SHARED = 0, 1, 2
ROWS = "part int, kind int, key {key}, n long, node binary, body binary"


def gram_sets(column: pa.Array, n: int, hasher: WordHasher) -> Iterator[np.ndarray]:
    """The sorted distinct gram hashes of each text; texts of fewer words have one for all of them, those of none have none."""
    for i, j, data, bounds in chunks(column):
        words, _, _, first = hasher(data, bounds)
        grams = windows(words, n)
        for lo, hi in zip(first[:-1], first[1:], strict=True):
            if hi - lo >= n:
                yield np.unique(grams[lo : hi - n + 1])
            else:
                yield whole(words[lo:hi]) if hi > lo else np.zeros(0, U64)


def _deal(n: int, parts: int, flush_at: int, key_type: pa.DataType):
    """Stage 1: texts to packed grams by bucket, and a row per document."""

    def work(batches):
        tokens.release()
        hasher, shift = WordHasher(), U64(64 - parts.bit_length() + 1)
        seen: dict[bytes, int] = {}
        nodes, sizes, held, count, row = [], [], [], 0, TaskContext.get().partitionId() if TaskContext.get() else 0
        names = ["part", "kind", "key", "n", "node", "body"]

        def bucket_of(g):
            return (g >> shift).astype(np.int64) if parts > 1 else np.zeros(len(g), np.int64)

        def flush():
            nonlocal nodes, sizes, held, count
            if not held:
                return None
            g = np.concatenate(held)
            of = np.repeat(np.arange(len(held), dtype=np.uint32), [len(x) for x in held])
            order = np.argsort(g, kind="stable")
            g, of = g[order], of[order]
            at = splits(g)
            often = np.diff(at) >= HOT
            rows = []
            sig = np.frombuffer(b"".join(nodes), np.uint8).reshape(-1, 16)
            size = np.array(sizes, np.uint32)
            if often.any():
                hot = np.repeat(often, np.diff(at))
                rows += _to_sets(g[hot], np.full(int(hot.sum()), HOT, np.uint8), of[hot], sig, size, parts)
                marks = g[at[:-1][often]]
                g, of = np.concatenate([g[~hot], marks]), np.concatenate([of[~hot], np.full(len(marks), MARK)])
                order = np.argsort(g, kind="stable")
                g, of = g[order], of[order]
            b = bucket_of(g)
            cut = splits(b)
            for lo, hi in zip(cut[:-1], cut[1:], strict=True):
                ids = of[lo:hi]
                used = np.unique(ids[ids != MARK])
                local = np.where(ids == MARK, MARK, np.searchsorted(used, ids)).astype(np.uint32)
                if len(used) < 0xFFFF:
                    local = local.astype(np.uint16)  # the mark becomes 0xFFFF
                rows.append((int(b[lo]), GRAMS, None, None, None, common.pack(*common.squeeze(g[lo:hi]), local, sig[used].ravel(), size[used])))
            nodes, sizes, held, count = [], [], [], 0
            return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), pa.int32(), key_type, pa.int64(), pa.binary(), pa.binary()), strict=True)], names)

        for batch in batches:
            docs = []
            for grams in gram_sets(batch.column(1), n, hasher):
                if not len(grams):
                    docs.append((0, None))
                    continue
                node = xxhash.xxh3_128_digest(grams.tobytes())
                docs.append((len(grams), node))
                if node not in seen:
                    if len(seen) >= 1_000_000:
                        seen.clear()
                    seen[node] = 1
                    nodes.append(node)
                    sizes.append(len(grams))
                    held.append(grams)
                    count += len(grams)
                    if count >= flush_at:
                        yield flush()
            k = batch.num_rows
            row += k
            yield pa.RecordBatch.from_arrays([pa.array((np.arange(k) + row) % parts, pa.int32()), pa.array(np.full(k, DOC), pa.int32()), batch.column(0).cast(key_type), pa.array([d[0] for d in docs], pa.int64()), pa.array([d[1] for d in docs], pa.binary()), pa.nulls(k, pa.binary())], names)
        if (last := flush()) is not None:
            yield last

    return work


def _to_sets(g, df, of, sig, size, parts) -> list[tuple]:
    """Rows of shared grams for their sets, dealt by set: ranks (count, then hash) behind a table of the sets."""
    rank = (df.astype(U64) << U64(56)) | (g >> U64(8))
    part = (sig[:, :4].copy().view(np.uint32).ravel() % np.uint32(parts)).astype(np.int64)
    order = np.lexsort((of, part[of]))
    rank, of = rank[order], of[order]
    rows, cut = [], splits(part[of])
    for lo, hi in zip(cut[:-1], cut[1:], strict=True):
        at = splits(of[lo:hi])
        own = of[lo:hi][at[:-1]]
        rows.append((int(part[own[0]]), SHARED, None, None, None, common.pack(sig[own].ravel(), size[own], np.diff(at).astype(np.uint32), rank[lo:hi])))
    return rows


def _count(parts: int, key_type: pa.DataType):
    """Stage 2: by bucket of grams, counts the sets of each gram and sends on what two or more hold."""
    schema = [pa.int32(), pa.int32(), key_type, pa.int64(), pa.binary(), pa.binary()]
    names = ["part", "kind", "key", "n", "node", "body"]

    def work(batches):
        for _, held in common.runs(batches):
            grams, owner, weight, sigs, sizes, base = [], [], [], [], [], 0
            for batch, i, j in held:
                kinds = batch.column("kind").to_numpy()[i:j]
                passing = np.flatnonzero(kinds != GRAMS) + i
                if len(passing):
                    yield batch.take(pa.array(passing))
                for k in np.flatnonzero(kinds == GRAMS) + i:
                    first, width, low, local, sig, size = common.unpack(batch.column("body")[int(k)].as_py())
                    g = common.unsqueeze(first, width, low)
                    mark = local == np.iinfo(local.dtype).max
                    grams.append(g)
                    weight.append(np.where(mark, HOT, 1).astype(np.uint8))
                    owner.append(np.where(mark, -1, local.astype(np.int64) + base))
                    sigs.append(sig.reshape(-1, 16))
                    sizes.append(size)
                    base += len(size)
            if not grams:
                continue
            g, of, w, sig, size = (np.concatenate(x) for x in (grams, owner, weight, sigs, sizes))
            del grams, owner, weight, sigs, sizes
            # the same set may come from several tasks: it counts once for each gram
            _, same = np.unique(sig.view("V16").ravel(), return_inverse=True)
            order = np.lexsort((np.where(of < 0, -1, same[of]), g))
            g, of, w = g[order], of[order], w[order]
            who = np.where(of < 0, -1, same[of])
            new = np.ones(len(g), bool)
            new[1:] = (g[1:] != g[:-1]) | (who[1:] != who[:-1]) | (who[1:] < 0)
            g, of, w = g[new], of[new], w[new]
            at = splits(g)
            df = np.minimum(np.add.reduceat(w.astype(np.int64), at[:-1]), HOT)
            full = np.repeat(df, np.diff(at))
            keep = (full > 1) & (of >= 0)
            rows = _to_sets(g[keep], full[keep].astype(np.uint8), of[keep], sig, size, parts)
            if rows:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), schema, strict=True)], names)

    return work


def prefix_length(n: np.ndarray, threshold: Fraction) -> np.ndarray:
    """How many of a set's rarest grams must hold one of any linked set."""
    p, q = threshold.numerator, threshold.denominator
    return n - (n * p + q - 1) // q + 1


def _assemble(threshold: Fraction, key_type: pa.DataType):
    """Stage 3: by part of sets, gathers each set's shared grams and keeps the sets whose prefix has one."""
    names = ["part", "kind", "key", "n", "node", "body"]

    def work(batches):
        for _, held in common.runs(batches):
            of: dict[bytes, list] = {}
            for batch, i, j in held:
                kinds = batch.column("kind").to_numpy()[i:j]
                docs = np.flatnonzero(kinds == DOC) + i
                if len(docs):
                    yield batch.take(pa.array(docs))
                for k in np.flatnonzero(kinds == SHARED) + i:
                    sig, size, count, rank = common.unpack(batch.column("body")[int(k)].as_py())
                    at = np.concatenate([[0], np.cumsum(count.astype(np.int64))])
                    raw = sig.tobytes()
                    for x in range(len(size)):
                        of.setdefault(raw[16 * x : 16 * x + 16], [int(size[x])]).append(rank[at[x] : at[x + 1]])
            out = []
            for node, (n, *parts) in of.items():
                ranks = np.unique(np.concatenate(parts))
                if n - len(ranks) < prefix_length(n, threshold):
                    out.append((n, node, ranks.tobytes()))
            if out:
                n, node, body = zip(*out, strict=True)
                k = len(out)
                yield pa.RecordBatch.from_arrays([pa.array(np.zeros(k), pa.int32()), pa.array(np.full(k, SHARED), pa.int32()), pa.nulls(k, key_type), pa.array(n, pa.int64()), pa.array(node, pa.binary()), pa.array(body, pa.binary())], names)

    return work


def _postings(threshold: Fraction):
    """A row for each shared gram of a set's prefix, with its place in the set's order."""

    def work(batches):
        for b in batches:
            for node, n, body in zip(b.column("node"), b.column("n").to_numpy(), b.column("body"), strict=True):
                ranks = np.frombuffer(body.as_py(), U64)
                unique = n - len(ranks)
                k = int(prefix_length(n, threshold) - unique)
                ranks = ranks[:k]
                m = len(ranks)
                yield pa.RecordBatch.from_arrays([pa.array(common.long_bits(ranks)), pa.array([node.as_py()] * m, pa.binary()), pa.array(np.full(m, n)), pa.array(np.arange(m) + unique, pa.int64())], ["gram", "node", "n", "at"])

    return work


def sketch(ranks: np.ndarray) -> np.ndarray:
    """The parity sketch of a set's shared grams. A sketch of half the bits is the halves of the longer one, xor-ed."""
    bits = 64 * min(max(common.power_of_two(-(-2 * len(ranks) // 64)), SKETCH[0]), SKETCH[1])
    odd = np.bincount((mix(ranks) & U64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view(np.int64)


def _sketches(batches):
    """Node, sketch and number of grams that no other set has, of each set."""
    for b in batches:
        ranks = [np.frombuffer(x.as_py(), U64) for x in b.column("body")]
        alone = b.column("n").to_numpy() - np.array([len(x) for x in ranks], np.int64)
        yield pa.RecordBatch.from_arrays([b.column("node"), pa.array(alone, pa.int64()), pa.array([sketch(x) for x in ranks], pa.list_(pa.int64()))], ["node", "alone", "sketch"])


def differing(x: Column, y: Column) -> Column:
    """In how many bits two sketches differ; the longer one is halved. Sizes of linked sets differ by less than twice."""

    def halved(a: Column, b: Column) -> Column:
        half = F.size(b)
        short = F.zip_with(F.slice(a, 1, half), F.slice(a, half + 1, half), lambda i, j: i.bitwiseXOR(j))
        return F.when(F.size(a) > half, short).otherwise(a)

    bits = F.zip_with(halved(x, y), halved(y, x), lambda i, j: F.bit_count(i.bitwiseXOR(j)))
    return F.aggregate(bits, F.lit(0), lambda total, n: total + n)


def needed(a: int, b: int, t: Fraction) -> int:
    """The least intersection of linked sets of a and b grams."""
    p, q = t.numerator, t.denominator
    return -(-p * (a + b) // (p + q))


def apart(x: np.ndarray, y: np.ndarray, most: int, depth: int) -> int:
    """A lower bound of the symmetric difference of two sorted arrays, by halving around a middle value."""
    if depth == 0 or len(x) == 0 or len(y) == 0:
        return abs(len(x) - len(y))
    mid = y[len(y) // 2]
    i, j = int(np.searchsorted(x, mid)), len(y) // 2
    here = int(i < len(x) and x[i] == mid)
    left, right = abs(i - j), abs((len(x) - i - here) - (len(y) - j - 1))
    if left + right + 1 - here > most:
        return left + right + 1 - here
    left = apart(x[:i], y[:j], most - right - 1 + here, depth - 1)
    if left + right + 1 - here > most:
        return left + right + 1 - here
    return left + apart(x[i + here :], y[j + 1 :], most - left - 1 + here, depth - 1) + 1 - here


def _verify(threshold: Fraction):
    """Keeps (a, b, linked) of pairs with both sets; the suffix filter comes before the full intersection."""

    def work(batches):
        for b in batches:
            linked = []
            for na, nb, xa, xb in zip(b.column("na").to_numpy(), b.column("nb").to_numpy(), b.column("xa"), b.column("xb"), strict=True):
                x, y = np.frombuffer(xa.as_py(), U64), np.frombuffer(xb.as_py(), U64)
                least = needed(int(na), int(nb), threshold)
                # grams that no other set holds are outside x and y, so all of them count as different
                most = int(na) + int(nb) - 2 * least - (int(na) - len(x)) - (int(nb) - len(y))
                linked.append(most >= 0 and apart(x, y, most, 3) <= most and len(np.intersect1d(x, y, assume_unique=True)) >= least)
            yield pa.RecordBatch.from_arrays([b.column("a"), b.column("b"), pa.array(linked, pa.bool_())], ["a", "b", "linked"])

    return work


def similarity_classes(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = 5, threshold: float | Fraction = Fraction(4, 5), flush_at: int = 1_500_000, rounds: int = 4) -> tuple[DataFrame, DataFrame, DataFrame]:
    """The join. Returns (rows, links, roots).

    rows: a row for each document row: its key, n_grams (size of its set) and node (its set's id, null where empty).
    links: verified links (a, b) between different sets; a spanning part of them for large groups: every linked pair
    of sets is connected by links, but once two sets are known to be in one component their own pair isn't tested.
    Without rounds (0) no two sets are known to be in one before, and links has every linked pair of sets.
    roots: (node, root) for every set that has a link; sets without one are their own component.

    Null and empty texts have an empty set and are linked with nothing. Rows of equal key are separate rows. Extra
    columns are ignored.
    """
    t = Fraction(threshold).limit_denominator(1000)
    spark = docs.sparkSession
    common.ship(spark)
    parts = common.power_of_two(common.partitions(spark))
    own = docs.select(F.col(f"`{key}`").alias("key"), F.col(f"`{text}`").cast("string").alias("text"))
    from pyspark.sql.pandas.types import to_arrow_type

    kind = T._parse_datatype_string(own.schema["key"].dataType.simpleString())  # with all its fields nullable
    rows, arrow = ROWS.format(key=kind.simpleString()), to_arrow_type(kind)
    dealt = own.mapInArrow(_deal(n, parts, flush_at, arrow), rows)
    counted = dealt.repartition(parts, "part").sortWithinPartitions("part").mapInArrow(_count(parts, arrow), rows)
    sets = common.materialise(counted.repartition(parts, "part").sortWithinPartitions("part").mapInArrow(_assemble(t, arrow), rows), "sets")
    members = sets.filter(F.col("kind") == DOC).select("key", F.col("n").alias("n_grams"), "node")
    alive = sets.filter(F.col("kind") == SHARED).select("node", "n", "body")

    posted = common.materialise(alive.select("node", "n", "body").mapInArrow(_postings(t), "gram long, node binary, n long, at long"), "postings")
    small, large = t.numerator, t.denominator

    def verified(pairs: DataFrame) -> DataFrame:
        one = alive.select(F.col("node").alias("a"), F.col("n").alias("na"), F.col("body").alias("xa"))
        two = alive.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.col("body").alias("xb"))
        return common.materialise(pairs.select("a", "b").join(one, "a").join(two, "b").select("a", "b", "na", "nb", "xa", "xb").mapInArrow(_verify(t), "a binary, b binary, linked boolean"), "pairs")

    def labelled(links: DataFrame, all_of_it: bool) -> DataFrame:
        """(node, label): the smallest node within two links, or of the whole component; nodes of one label are in one component."""
        own = links.filter("linked")
        if all_of_it:
            return common.components(own.select("a", "b")).select("node", F.col("root").alias("label"))
        both = own.select("a", "b").unionByName(own.select(F.col("b").alias("a"), F.col("a").alias("b")))
        near = both.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("b"), F.least("a", "m").alias("m"))
        return both.join(near, "b").groupBy(F.col("a").alias("node")).agg(F.min("m").alias("m")).select("node", F.least("node", "m").alias("label"))

    def passes(a: str, b: str) -> Column:
        """Length and positional filter of two postings of a gram: what follows it in both bounds the intersection, as far as no rarer gram is common."""
        n, m = F.col(f"{a}.n"), F.col(f"{b}.n")
        rest = F.least(n - F.col(f"{a}.at"), m - F.col(f"{b}.at"))
        return (F.least(n, m) * large >= F.greatest(n, m) * small) & (rest * (small + large) >= (n + m) * small)

    # Rounds: each set with some sets picked from the posting lists that it shares with other components.
    tested = spark.createDataFrame([], "a binary, b binary, linked boolean")
    listed = posted.withColumn("label", F.col("node"))
    for turn in range(rounds):
        picks = [F.min(F.struct(F.xxhash64("node", F.lit(100 * turn + i)).alias("h"), "node", "label", "n", "at")) for i in range(8 if turn else 1)]
        mixed = listed.groupBy("gram").agg(F.min("label").alias("lo"), F.max("label").alias("hi"), F.array_distinct(F.transform(F.array(*picks), lambda p: p.dropFields("h"))).alias("ys")).filter("lo <> hi").select("gram", "ys")
        met = listed.alias("x").join(mixed, "gram").select(F.struct("x.node", "x.label", "x.n", "x.at").alias("x"), F.explode("ys").alias("y")).filter((F.col("x.label") != F.col("y.label")) & passes("x", "y"))
        met = met.groupBy(F.greatest("x.node", "y.node").alias("a"), F.least("x.node", "y.node").alias("b"), F.col("x.node").alias("x")).agg(F.count("*").alias("common"))
        if turn:
            met = met.join(tested, ["a", "b"], "left_anti")
        most = Window.partitionBy("x").orderBy(F.desc("common"), "a", "b")
        best = met.withColumn("k", F.row_number().over(most)).filter(F.col("k") <= (24 if turn else 1)).select("a", "b").distinct()
        tested = common.materialise(tested.unionByName(verified(best)), "tested")
        listed = common.materialise(posted.join(labelled(tested, turn == rounds - 1), "node", "left").select("gram", "node", "n", "at", F.coalesce("label", "node").alias("label")), "labelled")

    # The rest: all pairs of different labels that share a prefix gram and pass the filters.
    mixed = listed.groupBy("gram").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).filter("lo <> hi").select("gram")
    listed = listed.join(mixed, "gram", "left_semi").join(alive.select("node", "n", "body").mapInArrow(_sketches, "node binary, alone long, sketch array<long>"), "node")
    one, two, met = listed, listed, F.col("x.gram") == F.col("y.gram")
    if not rounds:  # a gram's pairs in blocks
        one = listed.withColumn("salt", F.pmod(F.xxhash64("node"), F.lit(SALTS)).cast("int"))
        two = listed.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        met = met & (F.col("x.salt") == F.col("y.salt"))
    n, m = F.col("x.n"), F.col("y.n")
    differ = F.col("x.alone") + F.col("y.alone") + differing(F.col("x.sketch"), F.col("y.sketch"))
    close = F.when(passes("x", "y"), (n + m - differ) * (small + large) >= 2 * (n + m) * small).otherwise(False)
    near = one.alias("x").join(two.alias("y"), met & (F.col("x.node") > F.col("y.node")) & (F.col("x.label") != F.col("y.label")) & close)
    third = near.select(F.col("x.node").alias("a"), F.col("y.node").alias("b")).distinct().join(tested, ["a", "b"], "left_anti")
    links = common.materialise(tested.unionByName(verified(third)).filter("linked").select("a", "b"), "linked")
    return members, links, common.components(links)


def _named(rows: DataFrame, roots: DataFrame) -> DataFrame:
    """(key, n_grams, component) of each row: the smallest key of its component, its own if it has no grams."""
    nodes = rows.filter("node is not null").groupBy("node").agg(F.min("key").alias("least"))
    nodes = nodes.join(roots, "node", "left").select("node", "least", F.coalesce("root", "node").alias("root"))
    lowest = nodes.groupBy("root").agg(F.min("least").alias("component"))
    named = nodes.join(lowest, "root").select("node", "component")
    return rows.join(named, "node", "left").select("key", "n_grams", F.when(F.col("node").isNull(), F.col("key")).otherwise(F.col("component")).alias("component"))


def jaccard_components(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = 5, threshold: float | Fraction = Fraction(4, 5)) -> DataFrame:
    """(key, n_shingles, component_id) for each document row: the size of its set and the smallest key it is connected to by links (null keys aside)."""
    rows, _, roots = similarity_classes(docs, key, text, n, threshold)
    return _named(rows, roots).select(F.col("key").alias(key), F.col("n_grams").alias("n_shingles"), F.col("component").alias("component_id"))


def link_counts(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = 5, threshold: float | Fraction = Fraction(4, 5)) -> DataFrame:
    """(key, n_shingles, n_links) for each document row: how many other rows it is linked with. Every pair that the filters let through is verified, so a large group of near copies costs all its pairs."""
    rows, links, _ = similarity_classes(docs, key, text, n, threshold, rounds=0)
    sizes = rows.filter("node is not null").groupBy("node").agg(F.count("*").alias("m"))
    both = links.unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b")))
    near = both.join(sizes, F.col("b") == F.col("node")).groupBy("a").agg(F.sum("m").alias("others"))
    counted = sizes.join(near, F.col("node") == F.col("a"), "left").select("node", (F.col("m") - 1 + F.coalesce("others", F.lit(0))).alias("n_links"))
    return rows.join(counted, "node", "left").select(F.col("key").alias(key), F.col("n_grams").alias("n_shingles"), F.coalesce("n_links", F.lit(0)).alias("n_links"))


def keep_one(docs: DataFrame, key: str = "doc_id", text: str = "text", n: int = 5, threshold: float | Fraction = Fraction(4, 5)) -> DataFrame:
    """The documents without all but one of each component, with their rows unchanged.

    The one of the smallest key stays; a null key comes first, and of several texts of that key the one of the smallest
    digest. Texts that aren't linked stay, also if they share a key or have none, and so do all rows without words. Of
    rows that agree in key and text one stays, the least by a hash of its other columns.
    """
    value = F.col(f"`{text}`").cast("string")
    digest = F.xxhash64(value)
    named = docs.select(F.struct(F.col(f"`{key}`").alias("k"), digest.alias("d")).alias("_id"), value.alias("_text"))
    rows, _, roots = similarity_classes(named, "_id", "_text", n, threshold)
    found = _named(rows, roots).filter((F.col("n_grams") == 0) | F.col("key").eqNullSafe(F.col("component")))
    kept = found.groupBy(F.col("key.k").alias("_k"), F.col("key.d").alias("_d")).agg(F.count("*").alias("_rows"), F.max("n_grams").alias("_grams"))
    both = docs.withColumn("_digest", digest).join(kept, F.col(f"`{key}`").eqNullSafe(F.col("_k")) & (F.col("_digest") == F.col("_d")))
    others = [F.col(f"`{f.name}`") for f in docs.schema.fields if f.name not in (key, text) and not isinstance(f.dataType, (T.MapType, T.VariantType))]
    turn = F.row_number().over(Window.partitionBy("_k", "_d").orderBy(F.xxhash64(*others) if others else F.lit(0)))
    first = both.withColumn("_turn", turn).filter((F.col("_grams") == 0) | (F.col("_turn") == 1))
    return first.select([F.col(f"`{c}`") for c in docs.columns])
