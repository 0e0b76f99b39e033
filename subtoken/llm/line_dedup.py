"""Line dedup by content-defined chunks of lines.

A rolling hash over the hashes of the last `window` lines ends a chunk where its low bits are zero, once the chunk has
`window` lines. Boundaries so depend on near lines only: a passage of lines that occurs in several documents falls
into the same chunks inside, wherever it stands. Chunks of several lines that occur more than once in all documents
are removed, but for their first occurrence: the one in the document of the smallest key, the first there.

With `passages`, what such chunks leave is looked through as well: every window of two lines, wherever it stands, and
every single line of `long_line` words, so that any passage of several lines or of so many words which an earlier
document has, or the same one further up, is removed whole, also where no boundary falls inside it. What remains is
short single lines that are repeated in other surroundings. Windows are told apart by a cryptographic digest of their
bytes; one that overlaps the first of its kind is no repetition of it. Windows inside a removed chunk are found again,
which removes no more.

Chunks are grouped by their hash and their bytes, so a repetition is one byte for byte; a hash that two different
chunks share removes nothing. Both groupings combine before they shuffle. Places meet what is known of their chunk by
its hash; the commonest (each a thousandth of all repetitions, so at most a thousand) are salted.

Lines are what stands between line feeds; empty lines belong to the chunk before. Null text has no lines and stays
null. Rows of one key are each a document, and none is a repetition of another of that key. A document of which all is
repeated stays, with empty text. Columns are passed on, whatever they are; only the text is changed.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subtoken.llm import common
from subtoken.llm.words import BLANK, STEP, U64, WordHasher, chunks, mix, text_buffers


def boundaries(lines: np.ndarray, window: int, one_in: int) -> list[int]:
    """The first line of each chunk of a document, and the number of lines."""
    n = len(lines)
    if n <= window:
        return [0, n] if n else [0]
    m = n - window + 1
    with np.errstate(over="ignore"):
        rolling = sum(lines[k : k + m] * STEP[k] for k in range(window))
    ends = np.flatnonzero(mix(rolling) % U64(one_in) == 0) + window
    out = [0]
    for e in ends.tolist():
        if e - out[-1] >= window and e < n:
            out.append(e)
    return [*out, n]


def _chunk(window: int, one_in: int, with_bytes: bool):
    """Rows of the chunks of several lines: key, digest of the text, hash, which of its kind in the text, and its bytes or its place and lines."""

    def work(batches):
        hasher = WordHasher(b"\n", fold=False)
        for batch in batches:
            for i, j, data, bounds in chunks(batch.column(2)):
                lines, starts, ends, first = hasher(data, bounds)
                raw = data.tobytes()
                row, names, nth, lo, hi, count, body = [], [], [], [], [], [], []
                for k in range(j - i):
                    a, seen = int(first[k]), {}
                    cut = boundaries(lines[a : first[k + 1]], window, one_in)
                    for x, y in zip(cut[:-1], cut[1:], strict=True):
                        if y - x < 2:
                            continue
                        begin, end = int(starts[a + x]), int(ends[a + y - 1])
                        name = xxhash.xxh3_128_digest(raw[begin:end])
                        row.append(i + k)
                        names.append(name)
                        nth.append(seen.get(name, 0))
                        seen[name] = seen.get(name, 0) + 1
                        if with_bytes:
                            body.append(raw[begin:end])
                        else:
                            lo.append(begin - int(bounds[k]))
                            hi.append((int(starts[a + y]) if y < cut[-1] else int(bounds[k + 1])) - int(bounds[k]))
                            count.append(y - x)
                at = pa.array(row, pa.int64())
                columns = [batch.column(0).take(at), batch.column(1).take(at), pa.array(names, pa.binary()), pa.array(nth, pa.int32())]
                columns += [pa.array(body, pa.binary())] if with_bytes else [pa.array(x, pa.int64()) for x in (lo, hi, count)]
                yield pa.RecordBatch.from_arrays(columns, ["key", "digest", "hash", "nth"] + (["body"] if with_bytes else ["lo", "hi", "lines"]))

    return work


def _passages(window: int, one_in: int, long_line: int):
    """Rows of the chunks of several lines (`rolled`), of all two lines in a row and of long lines: key, digest of the text, hash of the bytes, whether one of its kind is before it in the text, where it begins, and the places of its lines, end included."""

    def work(batches):
        hasher = WordHasher(b"\n", fold=False)
        blank = np.zeros(256, bool)
        blank[list(BLANK)] = True
        for batch in batches:
            for i, j, data, bounds in chunks(batch.column(2)):
                lines, starts, ends, first = hasher(data, bounds)
                raw = data.tobytes()
                begins = ~blank[data]
                begins[1:] &= blank[data[:-1]]
                words = np.concatenate([[0], np.cumsum(begins)])
                long = words[ends] - words[starts] + (~blank[data[starts]] & ~begins[starts]) >= long_line if len(starts) else np.zeros(0, bool)
                row, names, nth, rolled, at, sizes = [], [], [], [], [], [0]
                for k in range(j - i):
                    a, z, seen = int(first[k]), int(first[k + 1]), {}
                    places = [*(starts[a:z] - bounds[k]).tolist(), int(bounds[k + 1] - bounds[k])]
                    cut = boundaries(lines[a:z], window, one_in)
                    for x, y in zip(cut[:-1], cut[1:], strict=True):
                        if y - x < 2:
                            continue
                        name = xxhash.xxh3_128_digest(raw[starts[a + x] : ends[a + y - 1]])
                        row.append(i + k)
                        names.append(name)
                        nth.append(int(seen.setdefault((name,), x) < x))
                        rolled.append(True)
                        at += places[x : y + 1]
                        sizes.append(len(at))
                    for x in range(a, z):
                        for last in [x] * bool(long[x]) + [x + 1] * (x + 1 < z):
                            name = hashlib.blake2b(raw[starts[x] : ends[last]], digest_size=16).digest()
                            row.append(i + k)
                            names.append(name)
                            nth.append(int(x - seen.setdefault(name, x) > last - x))
                            rolled.append(False)
                            at += places[x - a : last - a + 2]
                            sizes.append(len(at))
                rows = pa.array(row, pa.int64())
                held = pa.array(at, pa.int64())
                lo = held.take(pa.array(sizes[:-1], pa.int64()))
                yield pa.RecordBatch.from_arrays([batch.column(0).take(rows), batch.column(1).take(rows), pa.array(names, pa.binary()), pa.array(nth, pa.int32()), pa.array(rolled, pa.bool_()), lo, pa.ListArray.from_arrays(pa.array(sizes, pa.int32()), held)], ["key", "digest", "hash", "nth", "rolled", "lo", "at"])

    return work


def _met(places: DataFrame, known: DataFrame, salts: int = 32, share: int = 1000) -> DataFrame:
    """The places whose chunk is known. What makes up a thousandth of them goes to `salts` tasks; that is a thousand chunks at most."""
    total = known.agg(F.sum("n")).head()[0] or 0
    often = F.col("n") * share >= F.lit(total)
    hot = F.broadcast(known.filter(often).select("hash", F.lit(True).alias("often")))
    salted = places.join(hot, "hash", "left").withColumn("salt", F.when(F.col("often"), F.pmod(F.xxhash64("key", "lo"), F.lit(salts)).cast("int")).otherwise(0))
    spread = known.withColumn("salt", F.explode(F.when(often, F.sequence(F.lit(0), F.lit(salts - 1))).otherwise(F.array(F.lit(0)))))
    return salted.join(spread.select("hash", "first", "salt"), ["hash", "salt"]).drop("salt", "often")


def _cut(at: int, joined: bool):
    """Texts without their removed places; the two columns behind them are their number, adjoining ones as one if `joined`, and that of lines. If `joined`, a line is one place, whichever of its units are removed, and a third column counts those of chunks."""

    def work(batches):
        for b in batches:
            raw, bounds = text_buffers(b.column(at))
            places = b.column("_places").to_pylist()
            texts, n, lines, rolled = [], [], [], []
            empty = b.column(at).is_null().to_pylist()
            for lo, hi, gone, null in zip(bounds[:-1], bounds[1:], places, empty, strict=True):
                body = raw[lo:hi].tobytes()
                rolled.append(sum(1 for p in gone or [] if joined and p["rolled"]))
                if joined and gone:
                    gone = list({p["lo"]: p for p in gone}.values())
                if gone:
                    out, last = [], 0
                    for p in sorted(gone, key=lambda p: p["lo"]):
                        out.append(body[last : p["lo"]])
                        last = p["hi"]
                    body = b"".join([*out, body[last:]])
                texts.append(None if null else body.decode("utf-8"))
                borders = {p["hi"] for p in gone or []} if joined else ()
                n.append(sum(1 for p in gone or [] if p["lo"] not in borders))
                lines.append(sum(p["lines"] for p in gone or []))
            keep = [i for i, name in enumerate(b.schema.names) if name != "_places"]
            columns = [pa.array(texts, b.schema.field(i).type) if i == at else b.column(i) for i in keep]
            counts = {"_chunks_removed": n, "_lines_removed": lines} | ({"_rolled_lines": rolled} if joined else {})
            yield pa.RecordBatch.from_arrays([*columns, *(pa.array(x, pa.int64()) for x in counts.values())], [*(b.schema.names[i] for i in keep), *counts])

    return work


def remove_repeats(docs: DataFrame, key: str = "doc_id", text: str = "text", window: int = 2, one_in: int = 2, passages: bool = False, long_line: int = 50) -> DataFrame:
    """The documents with their texts cut, and two columns more: _chunks_removed and _lines_removed; with `passages` a third, _rolled_lines, of the lines that chunks remove."""
    common.ship(docs.sparkSession)
    digest = F.xxhash64(F.col(f"`{text}`").cast("string"))
    own = docs.select(F.col(f"`{key}`").alias("key"), digest.alias("digest"), F.col(f"`{text}`").cast("string").alias("text"))
    head = f"key {own.schema['key'].dataType.simpleString()}, digest long, hash binary, nth int"
    bodies = own.mapInArrow(_chunk(window, one_in, True), head + ", body binary")
    same = bodies.groupBy("hash", "body").agg(F.count("*").alias("n"), F.min("key").alias("first"))
    known = same.groupBy("hash").agg(F.sum("n").alias("n"), F.count("*").alias("contents"), F.min("first").alias("first")).filter("n > 1 and contents = 1").select("hash", "n", "first")
    if passages:
        places = own.mapInArrow(_passages(window, one_in, long_line), head + ", rolled boolean, lo long, at array<long>")
        known = known.unionByName(places.filter("not rolled").groupBy("hash").agg(F.count("*").alias("n"), F.min("key").alias("first")).filter("n > 1"))
    else:
        places = own.mapInArrow(_chunk(window, one_in, False), head + ", lo long, hi long, lines long")
    gone = _met(places, common.materialise(known, "repeated")).filter(~(F.col("key").eqNullSafe(F.col("first")) & (F.col("nth") == 0)))
    kept = ["lo", "hi", "lines"]
    if passages:
        each = F.transform(F.sequence(F.lit(1), F.size("at") - 1), lambda i: F.struct(F.get("at", i - 1).alias("lo"), F.get("at", i).alias("hi")))
        gone = gone.select("key", "digest", "rolled", F.explode(each).alias("line")).select("key", "digest", "line.lo", "line.hi", F.lit(1).cast("long").alias("lines"), "rolled")
        kept.append("rolled")
    gone = gone.groupBy("key", "digest").agg(F.collect_set(F.struct(*kept)).alias("_places")).withColumnRenamed("key", "_key").withColumnRenamed("digest", "_digest")
    both = docs.join(gone, F.col(f"`{key}`").eqNullSafe(F.col("_key")) & digest.eqNullSafe(F.col("_digest")), "left").drop("_key", "_digest")
    more = ["_chunks_removed", "_lines_removed"] + ["_rolled_lines"] * passages
    schema = T.StructType([*docs.schema.fields, *(T.StructField(c, T.LongType()) for c in more)])
    return both.mapInArrow(_cut(docs.columns.index(text), passages), schema)


def report(docs: DataFrame, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """key, n_chunks_removed, n_lines_removed, n_bytes (that stay) and text_sha256 of each document row; with `passages` also n_rolled_lines."""
    kept = F.coalesce(F.col(f"`{text}`").cast("string"), F.lit(""))
    out = remove_repeats(docs.select(f"`{key}`", f"`{text}`"), key, text, **options)
    rolled = [F.col("_rolled_lines").alias("n_rolled_lines")] if "_rolled_lines" in out.columns else []
    return out.select(F.col(f"`{key}`"), F.col("_chunks_removed").alias("n_chunks_removed"), F.col("_lines_removed").alias("n_lines_removed"), F.octet_length(kept).cast("long").alias("n_bytes"), F.sha2(kept, 256).alias("text_sha256"), *rolled)
