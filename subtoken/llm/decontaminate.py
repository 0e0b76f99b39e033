"""Benchmark decontamination by a distributed positional inverted index.

The index is dealt by documents: a segment (a few MB of text) holds, for each of its terms, the ascending list of the
term's positions, and where its documents start. It is a table in the scratch folder. Each benchmark item gives
phrases: its runs of `window` words, or all its words if there are fewer. Of each phrase, the list of the term that is
rarest over all segments is taken first; the lists of its other terms, from rare to common and each shifted by the
term's place in the phrase, are intersected with it until nothing or the whole phrase is left. `near` finds terms
within a distance instead.

Only terms of the benchmark are indexed for it, once for all of it (all terms, if the benchmark has more than
`MOST_TERMS`). The benchmark is a query set: it goes to the workers in blocks of items of at most `block_words` words, as
packed arrays, so what is broadcast is bounded whatever its size; hits of several blocks are united by document. Words
are told apart by 64-bit hashes, phrases so by 13 of them.

Null and empty texts have no words, no hits and aren't contaminated. Items without words match nothing; items that
share an id count as one. Rows of one key are separate rows; extra columns are ignored.
"""

from __future__ import annotations


import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subtoken.llm import common
from subtoken.llm.words import NOT_ALNUM, U64, WordHasher, chunks, splits, text_buffers

SEGMENT_BYTES = 1 << 22
#: Terms of a benchmark that are collected (8 bytes each), so that only they are indexed.
MOST_TERMS = 2_000_000


def _index(terms: np.ndarray | None):
    """Segments: keys, first word of each document, terms, how many positions each has, positions."""

    def work(batches):
        hasher = WordHasher(NOT_ALNUM)
        task, serial = TaskContext.get().partitionId(), 0
        for batch in batches:
            for i, j, data, bounds in chunks(batch.column(1), SEGMENT_BYTES):
                words, _, _, first = hasher(data, bounds)
                at = np.arange(len(words), dtype=np.uint32)
                if terms is not None and len(terms):
                    place = np.minimum(np.searchsorted(terms, words), len(terms) - 1)
                    known = terms[place] == words
                    words, at = words[known], at[known]
                elif terms is not None:
                    words, at = words[:0], at[:0]
                order = np.argsort(words, kind="stable")
                words, at = words[order], at[order]
                cut = splits(words)
                rows = [pa.array([(task << 32) + serial], pa.int64()), pa.ListArray.from_arrays(pa.array([0, j - i], pa.int32()), batch.column(0).slice(i, j - i))]
                rows += [pa.array([x.tobytes()], pa.binary()) for x in (first.astype(np.int64), words[cut[:-1]], np.diff(cut).astype(np.uint32), at)]
                serial += 1
                yield pa.RecordBatch.from_arrays(rows, ["segment", "keys", "first", "terms", "counts", "positions"])

    return work


def build_index(docs: DataFrame, key: str = "doc_id", text: str = "text", terms: np.ndarray | None = None) -> DataFrame:
    """The index as a table. terms: sorted term hashes to index (all where None)."""
    spark = docs.sparkSession
    common.ship(spark)
    own = docs.select(F.col(f"`{key}`").alias("key"), F.col(f"`{text}`").cast("string").alias("text"))
    kind = own.schema["key"].dataType.simpleString()
    return common.materialise(own.mapInArrow(_index(terms), f"segment long, keys array<{kind}>, first binary, terms binary, counts binary, positions binary"), "postings")


def _frequencies(batches):
    """Each task's sums of list lengths by term."""
    terms, counts = [], []
    for b in batches:
        for t, c in zip(b.column("terms"), b.column("counts"), strict=True):
            terms.append(np.frombuffer(t.as_py(), U64))
            counts.append(np.frombuffer(c.as_py(), np.uint32).astype(np.int64))
        if len(terms) > 50:
            terms, counts = _summed(terms, counts)
    if terms:
        terms, counts = _summed(terms, counts)
        yield pa.RecordBatch.from_pydict({"term": pa.array(common.long_bits(terms[0])), "n": pa.array(counts[0])})


def _summed(terms, counts):
    u, inverse = np.unique(np.concatenate(terms), return_inverse=True)
    return [u], [np.bincount(inverse, weights=np.concatenate(counts), minlength=len(u)).astype(np.int64)]


def term_counts(index: DataFrame) -> DataFrame:
    """(term, n): how often each indexed term occurs in all documents."""
    return index.select("terms", "counts").mapInArrow(_frequencies, "term long, n long").groupBy("term").agg(F.sum("n").alias("n"))


class Lists:
    """A segment's position lists."""

    def __init__(self, first: bytes, terms: bytes, counts: bytes, positions: bytes) -> None:
        self.first = np.frombuffer(first, np.int64)
        at = np.concatenate([[0], np.cumsum(np.frombuffer(counts, np.uint32).astype(np.int64))])
        flat = np.frombuffer(positions, np.uint32).astype(np.int64)
        self.of = {t: (flat, at[i], at[i + 1]) for i, t in enumerate(np.frombuffer(terms, U64).tolist())}

    def __getitem__(self, term: int) -> np.ndarray:
        found = self.of.get(term)
        return found[0][found[1] : found[2]] if found else np.zeros(0, np.int64)

    def phrase(self, terms: list[int], order: list[int]) -> np.ndarray:
        """Starts of the phrase within one document; order: places of its terms, the rarest first."""
        starts = self[terms[order[0]]] - order[0]
        for k in order[1:]:
            if not len(starts):
                return starts
            other = self[terms[k]]
            place = np.searchsorted(other, starts + k)
            place[place == len(other)] = 0
            starts = starts[other[place] == starts + k] if len(other) else starts[:0]
        if len(starts):
            doc = np.searchsorted(self.first, starts, "right") - 1
            starts = starts[(starts >= 0) & (starts + len(terms) <= self.first[np.minimum(doc + 1, len(self.first) - 1)])]
        return starts

    def near(self, terms: list[int], within: int) -> np.ndarray:
        """Documents (by number) where all terms lie within so many consecutive words."""
        lists = [self[t] for t in dict.fromkeys(terms)]
        if not all(len(x) for x in lists):
            return np.zeros(0, np.int64)
        rare = min(lists, key=len)
        ok = []
        for p in rare.tolist():  # any such stretch holds the rarest term: try the stretches that start at a term near it
            doc = int(np.searchsorted(self.first, p, "right")) - 1
            lo, hi = max(p - within + 1, int(self.first[doc])), min(p + within, int(self.first[doc + 1]))
            close = [x[np.searchsorted(x, lo) : np.searchsorted(x, hi)] for x in lists]
            if all(len(x) for x in close) and any(all((i := int(np.searchsorted(x, s))) < len(x) and x[i] < s + within for x in close) for s in np.unique(np.concatenate(close)).tolist()):
                ok.append(doc)
        return np.unique(np.array(ok, np.int64))


def words_of(texts: list[str | None], hasher: WordHasher) -> list[np.ndarray]:
    raw, bounds = text_buffers(pa.array(texts, pa.string()))
    words, _, _, first = hasher(raw[bounds[0] : bounds[-1]], bounds - bounds[0])
    return [words[a:b] for a, b in zip(first[:-1], first[1:], strict=True)]


class Phrases:
    """A block's phrases, as places in its words, grouped by their rarest term. Phrases with a term that no document has are left out."""

    def __init__(self, block: list[tuple[str, np.ndarray]], window: int, terms: np.ndarray, counts: np.ndarray) -> None:
        self.words = np.concatenate([np.zeros(0, U64), *(w for _, w in block)])
        self.names = [name for name, _ in block]
        sizes = np.array([len(w) for _, w in block], np.int64)
        each = np.maximum(1, sizes - window + 1)
        self.item = np.repeat(np.arange(len(block)), each)
        within = np.arange(int(each.sum())) - np.repeat(np.cumsum(each) - each, each)
        self.start, self.size = np.repeat(np.cumsum(sizes) - sizes, each) + within, np.minimum(sizes, window)[self.item]
        place = np.minimum(np.searchsorted(terms, self.words), max(0, len(terms) - 1))
        self.often = np.where(terms[place] == self.words, counts[place], 0) if len(terms) else np.zeros(len(self.words), np.int64)
        reach = self.start[:, None] + np.minimum(np.arange(window), self.size[:, None] - 1)
        self.rare = self.start + (np.argmin(self.often[reach], axis=1) if len(reach) else 0)
        keep = np.flatnonzero(self.often[self.rare] > 0)
        keep = keep[np.argsort(self.words[self.rare[keep]], kind="stable")]
        self.item, self.start, self.size = self.item[keep], self.start[keep], self.size[keep]
        self.terms, self.first = np.unique(self.words[self.rare[keep]], return_index=True)
        self.first = np.append(self.first, len(keep))

    def of(self, terms: np.ndarray):
        """(item, words, places of the words from rare to common) of the phrases whose rarest term is among these."""
        for t in np.flatnonzero(np.isin(self.terms, terms)).tolist():
            for k in range(self.first[t], self.first[t + 1]):
                lo, hi = self.start[k], self.start[k] + self.size[k]
                yield self.names[self.item[k]], self.words[lo:hi].tolist(), np.argsort(self.often[lo:hi], kind="stable").tolist()


def _match(shared, with_hits: bool):
    """A row per document: what of it the phrases of a block hit."""

    def work(batches):
        phrases: Phrases = shared.value
        for b in batches:
            for row in range(b.num_rows):
                lists = Lists(*(b.column(x)[row].as_py() for x in ("first", "terms", "counts", "positions")))
                words = np.diff(lists.first)
                items: list[set] = [set() for _ in words]
                step = np.zeros(int(lists.first[-1]) + 1, np.int32)
                for item, terms, order in phrases.of(np.frombuffer(b.column("terms")[row].as_py(), U64)):
                    for s in lists.phrase(terms, order).tolist():
                        step[s] += 1
                        step[s + len(terms)] -= 1
                        items[int(np.searchsorted(lists.first, s, "right")) - 1].add(item)
                hit = np.cumsum(step[:-1]) > 0
                total = np.concatenate([[0], np.cumsum(hit)])
                n_hit = np.diff(total[lists.first])
                keys = b.column("keys")[row].values
                columns = [pa.array(np.full(len(words), b.column("segment")[row].as_py())), pa.array(np.arange(len(words))), keys, pa.array(words), pa.array(n_hit, pa.int64()), pa.array([sorted(x) for x in items], pa.list_(pa.string()))]
                names = ["segment", "row", "key", "n_words", "n_hit", "items"]
                if with_hits:
                    columns.append(pa.array([(np.flatnonzero(hit[lo:hi])).tolist() for lo, hi in zip(lists.first[:-1], lists.first[1:], strict=True)], pa.list_(pa.int64())))
                    names.append("hits")
                yield pa.RecordBatch.from_arrays(columns, names)

    return work


def _terms(batches):
    """Each task's distinct terms of the benchmark."""
    hasher = WordHasher(NOT_ALNUM)
    for b in batches:
        for _, _, data, bounds in chunks(b.column(0), SEGMENT_BYTES):
            yield pa.RecordBatch.from_arrays([pa.array(common.long_bits(np.unique(hasher(data, bounds)[0])))], ["term"])


def _blocks(benchmark: DataFrame, item: str, text: str, block_words: int):
    """The benchmark's items, in blocks; one block is in memory at a time."""
    hasher = WordHasher(NOT_ALNUM)
    block, size = [], 0
    for r in benchmark.select(F.col(f"`{item}`").cast("string"), F.col(f"`{text}`").cast("string")).toLocalIterator():
        words = words_of([r[1]], hasher)[0]
        if not len(words):
            continue
        if block and size + len(words) > block_words:
            yield block
            block, size = [], 0
        block.append((r[0] or "", words))
        size += len(words)
    yield block


def contamination(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", window: int = 13, block_words: int = 500_000) -> DataFrame:
    """A row per document row: key, n_words, n_hit, n_items, items (ids, sorted), items_sha256, contaminated (at least a twentieth of its words is hit)."""
    spark: SparkSession = docs.sparkSession
    common.ship(spark)
    kind = docs.select(F.col(f"`{key}`")).schema[0].dataType.simpleString()
    asked = common.materialise(benchmark.select(F.col(f"`{item_text}`").cast("string").alias("text")).mapInArrow(_terms, "term long").distinct(), "terms")
    few = asked.limit(MOST_TERMS + 1).count() <= MOST_TERMS
    terms = np.sort(np.array([r.term for r in asked.toLocalIterator()], np.int64).view(U64)) if few else None
    index = build_index(docs, key, text, terms)
    counted = common.materialise(term_counts(index), "frequencies")

    def often(block: list) -> tuple[np.ndarray, np.ndarray]:
        own = np.unique(np.concatenate([np.zeros(0, U64), *(w for _, w in block)]))
        asked_now = spark.createDataFrame(pa.table({"term": common.long_bits(own)}))  # at most the block's words
        found = sorted((r.term & 0xFFFFFFFFFFFFFFFF, r.n) for r in counted.join(asked_now, "term").toLocalIterator())
        return np.array([t for t, _ in found], U64), np.array([n for _, n in found], np.int64)

    results = []
    blocks = _blocks(benchmark, item, item_text, block_words)
    block = next(blocks)
    while block is not None:
        after = next(blocks, None)
        several = after is not None or bool(results)
        shared = spark.sparkContext.broadcast(Phrases(block, window, *often(block)))
        results.append(index.mapInArrow(_match(shared, several), f"segment long, row long, key {kind}, n_words long, n_hit long, items array<string>" + ", hits array<long>" * several))
        block = after
    found = results[0]
    if len(results) > 1:
        for other in results[1:]:
            found = found.unionByName(other)
        found = found.groupBy("segment", "row", "key", "n_words").agg(F.flatten(F.collect_list("hits")).alias("hits"), F.flatten(F.collect_list("items")).alias("items"))
        found = found.withColumn("n_hit", F.size(F.array_distinct("hits")).cast("long"))
    ids = F.array_sort(F.array_distinct("items"))
    return found.select(F.col("key").alias(key), "n_words", "n_hit", F.size(ids).cast("long").alias("n_items"), ids.alias("items"), F.sha2(F.array_join(ids, ","), 256).alias("items_sha256"), ((F.col("n_hit") > 0) & (20 * F.col("n_hit") >= F.col("n_words"))).alias("contaminated"))


def near(index: DataFrame, words: list[str], within: int) -> DataFrame:
    """(key): documents where all the words lie within `within` consecutive words."""
    terms = [int(x) for w in words_of(words, WordHasher(NOT_ALNUM)) for x in w]

    def work(batches):
        for b in batches:
            for row in range(b.num_rows):
                lists = Lists(*(b.column(x)[row].as_py() for x in ("first", "terms", "counts", "positions")))
                yield pa.RecordBatch.from_arrays([b.column("keys")[row].values.take(pa.array(lists.near(terms, within)))], ["key"])

    return index.mapInArrow(work, f"key {index.schema['keys'].dataType.elementType.simpleString()}")


def keep_clean(docs: DataFrame, benchmark: DataFrame, key: str = "doc_id", **options) -> DataFrame:
    """The documents that aren't contaminated, unchanged; rows of one key go if one of them is."""
    dirty = contamination(docs, benchmark, key, **options).filter("contaminated").select(F.col(key).alias("_key")).distinct()
    return docs.join(dirty, F.col(f"`{key}`").eqNullSafe(F.col("_key")), "left_anti")


