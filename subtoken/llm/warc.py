"""WARC archives: writing with deduplicated payloads, and reading by boundary chains.

Writing: of pages with equal payloads of at least `least` bytes, the one of the smallest id is a response, the others
are revisit records that refer to it and hold the HTTP header only. A record is a gzip member whose extra field "sl"
holds the member's length and that of its content, or plain text with compressed=False. Tasks write files of about
`target_bytes` under names of their attempt and report them in a manifest; what lost attempts have left is never read.

Reading: a file is dealt in splits. Each task looks for record magic in its split and emits candidates: where a record
may start and where, by its own length, the next one would. Magic inside a payload makes false candidates. Per file
(bounded by `target_bytes`), pointer jumping from its start, in steps that double, marks the candidates that the
chain of records reaches; only they are read, and their digests checked. A chain that doesn't end at the file's end
raises an error, as the file is damaged.

Null html is empty; a null url is the record's id. Repeated rows of the smallest id are all responses.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subtoken.llm import common
from subtoken.llm.words import text_buffers

#: Fixed values of the formats: start of a gzip member with an extra field, start of that field, start of a record, profile of revisits by payload.
MEMBER = b"\x1f\x8b\x08\x04"
EXTRA = struct.pack("<H", 12) + b"sl" + struct.pack("<H", 8)
PLAIN = b"WARC/1."
PROFILE = "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"
SPLIT = 1 << 23
OFTEN = 1000
HEAD = 1 << 16


def member(record: bytes, level: int = 1) -> bytes:
    packer = zlib.compressobj(level, zlib.DEFLATED, -15)
    body = packer.compress(record) + packer.flush()
    size = 10 + len(EXTRA) + 8 + len(body) + 8
    return MEMBER + b"\0\0\0\0\0\xff" + EXTRA + struct.pack("<II", size, len(record)) + body + struct.pack("<II", zlib.crc32(record), len(record) & 0xFFFFFFFF)


def record(page: str, url: str | None, payload: bytes, size: int, digest: str, refers_to: str | None, date: str = "1970-01-01T00:00:00Z") -> bytes:
    """A response record, or a revisit that refers to another page."""
    name = f"urn:page:{page}"
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {size}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    target = "".join(c if c > " " else f"%{ord(c):02X}" for c in url) if url else name
    lines = ["WARC/1.1", f"WARC-Type: {'response' if refers_to is None else 'revisit'}", f"WARC-Record-ID: <{name}>", f"WARC-Target-URI: {target}", f"WARC-Date: {date}", f"WARC-Payload-Digest: sha256:{digest}"]
    if refers_to is not None:
        lines += [f"WARC-Refers-To: <urn:page:{refers_to}>", f"WARC-Profile: {PROFILE}"]
    lines += ["Content-Type: application/http; msgtype=response", f"Content-Length: {len(block)}", "", ""]
    return "\r\n".join(lines).encode() + block + b"\r\n\r\n"


def parse(raw: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = {k.strip().lower(): v.strip() for k, _, v in (line.partition(":") for line in head.decode("utf-8", "replace").split("\r\n")[1:])}
    return fields, rest[: int(fields["content-length"])]


def _write(folder: str, compressed: bool, target_bytes: int):
    def work(batches):
        task = TaskContext.get()
        store, out, name, size, records, serial = None, None, "", 0, 0, 0
        made = []

        def close():
            nonlocal out, serial
            if out is not None:
                out.close()
                made.append((name, size, records))
                out, serial = None, serial + 1

        for batch in batches:
            raw, bounds = text_buffers(batch.column("html"))
            ids, urls, digests, refers = (batch.column(x).to_pylist() for x in ("page", "url", "digest", "refers_to"))
            for i, (lo, hi) in enumerate(zip(bounds[:-1], bounds[1:], strict=True)):
                if out is None:
                    name, size, records = f"{folder}/part-{task.partitionId():06d}-{serial:04d}-{task.taskAttemptId()}.warc" + ".gz" * compressed, 0, 0
                    store, place = common.open_store(name)
                    store.create_dir(place.rpartition("/")[0], recursive=True)
                    out = store.open_output_stream(place, compression=None)
                one = record(ids[i], urls[i], raw[lo:hi].tobytes() if refers[i] is None else b"", int(hi - lo), digests[i], refers[i])
                one = member(one) if compressed else one
                out.write(one)
                size += len(one)
                records += 1
                if size >= target_bytes:
                    close()
        close()
        if made:
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*made, strict=True), (pa.string(), pa.int64(), pa.int64()), strict=True)], ["file", "bytes", "records"])

    return work


def write(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html", least: int = 100, compressed: bool = True, target_bytes: int = 1 << 27, folder: str | None = None) -> DataFrame:
    """Writes the archives. Returns the manifest: file, bytes, records."""
    spark = pages.sparkSession
    common.ship(spark)
    text = F.coalesce(F.col(f"`{html}`").cast("string"), F.lit(""))
    own = pages.select(F.col(f"`{key}`").alias("page"), F.col(f"`{url}`").cast("string").alias("url"), text.alias("html"))
    own = own.withColumn("digest", F.sha2("html", 256))
    reps = own.filter(F.octet_length("html") >= least).groupBy("digest").agg(F.min("page").alias("rep"), F.count("*").alias("n")).filter("n > 1")
    reps = common.materialise(reps, "payloads")
    total = reps.agg(F.sum("n")).head()[0] or 0
    often = F.col("n") * OFTEN >= F.lit(total)  # payloads that make up so large a share of the copies that there are OFTEN of them at most
    hot = F.broadcast(reps.filter(often).select("digest", F.col("rep").alias("hot")))
    cold = reps.filter(~often).select("digest", "rep", F.lit(0).alias("salt"))
    salted = own.join(hot, "digest", "left").withColumn("salt", F.when(F.col("hot").isNotNull(), F.xxhash64("page").cast("int")).otherwise(0))
    both = salted.join(cold, ["digest", "salt"], "left").withColumn("rep", F.coalesce("hot", "rep")).withColumn("refers_to", F.when(F.col("rep") != F.col("page"), F.col("rep")).cast("string"))
    rows = both.select(F.coalesce(F.col("page").cast("string"), F.lit("")).alias("page"), "url", "html", "digest", "refers_to")
    return common.materialise(rows.mapInArrow(_write(folder or common.fresh_uri(spark, "warc"), compressed, target_bytes), "file string, bytes long, records long"), "manifest")


def _plain_end(data: bytes, at: int, origin: int) -> int | None:
    """Where a plain record that may start at data[at] would end, as an offset in the file."""
    stop = data.find(b"\r\n\r\n", at, at + HEAD)
    if stop < 0:
        return None
    head = data[at:stop].lower()
    k = head.find(b"\r\ncontent-length:")
    digits = head[k + 17 :].split(b"\r\n", 1)[0].strip() if k >= 0 else b""
    return origin + stop + 4 + int(digits) + 4 if digits.isdigit() and len(digits) < 16 else None


def find_candidates(data: bytes, origin: int, own: int, compressed: bool) -> tuple[list[int], list[int]]:
    """(offset, successor) of what may be records that start in the first `own` bytes of data, which lie at `origin`."""
    offsets, successors = [], []
    magic = MEMBER if compressed else PLAIN
    at = data.find(magic)
    while 0 <= at < own:
        if compressed:
            ok = data[at + 10 : at + 10 + len(EXTRA)] == EXTRA and len(data) >= at + 26
            end = origin + at + struct.unpack_from("<I", data, at + 16)[0] if ok else None
        else:
            end = _plain_end(data, at, origin)
        if end is not None and end > origin + at:
            offsets.append(origin + at)
            successors.append(end)
        at = data.find(magic, at + 1)
    return offsets, successors


def _candidates(batches):
    for batch in batches:
        for file, size, lo in zip(*(batch.column(x).to_pylist() for x in ("file", "bytes", "lo")), strict=True):
            store, place = common.open_store(file)
            with store.open_input_file(place) as f:
                f.seek(lo)
                data = f.read(min(SPLIT + HEAD, size - lo))
            offsets, successors = find_candidates(data, lo, min(SPLIT, size - lo), file.endswith(".gz"))
            n = len(offsets)
            yield pa.RecordBatch.from_arrays([pa.array([file] * n, pa.string()), pa.array([size] * n, pa.int64()), pa.array(offsets, pa.int64()), pa.array(successors, pa.int64())], ["file", "bytes", "offset", "successor"])


def reachable(offsets: np.ndarray, successors: np.ndarray, size: int) -> np.ndarray:
    """Which of a file's candidates (ascending) the chain from offset 0 reaches, by pointer jumping; raises ValueError if it doesn't end at the file's end."""
    n = len(offsets)
    after = np.searchsorted(offsets, successors)
    fits = (after < n) & (offsets[np.minimum(after, n - 1)] == successors) if n else np.zeros(0, bool)
    jump = np.append(np.where(fits, after, n), n)
    ends = np.append(successors == size, False)
    reached = np.zeros(n + 1, bool)
    if n and offsets[0] == 0:
        reached[0] = True
    for _ in range(max(1, n.bit_length())):
        reached[jump[reached]] = True
        jump = jump[jump]
    reached = reached[:n]
    if size and not (reached & ends[:n]).any():
        raise ValueError("the chain of records doesn't reach the end of the file")
    return reached


def _chain(group):
    group = group.sort_values("offset", kind="stable")
    keep = reachable(group["offset"].to_numpy(), group["successor"].to_numpy(), int(group["bytes"].iloc[0]))
    return group.loc[keep, ["file", "offset", "successor"]]


def boundaries(manifest: DataFrame) -> DataFrame:
    """(file, offset, successor) of every record of the files of a manifest (file, bytes)."""
    splits = manifest.filter("bytes > 0").select("file", "bytes", F.explode(F.sequence(F.lit(0).cast("long"), F.col("bytes") - 1, F.lit(SPLIT).cast("long"))).alias("lo"))
    parts = common.partitions(manifest.sparkSession)
    found = splits.repartition(parts, "file", "lo").mapInArrow(_candidates, "file string, bytes long, offset long, successor long")
    return found.groupBy("file").applyInPandas(_chain, "file string, offset long, successor long")


def _records(with_payload: bool):
    names = ["page", "payload_bytes", "payload_digest", "record_type", "refers_to"] + ["url", "payload"] * with_payload

    def rows(out):
        kinds = [pa.string(), pa.int64(), pa.string(), pa.string(), pa.string()] + [pa.string(), pa.binary()] * with_payload
        return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out, strict=True), kinds, strict=True)], names)

    def work(batches):
        name, f, held, origin, out, waiting = None, None, b"", 0, [], 0
        for batch in batches:
            for file, lo, hi in zip(*(batch.column(x).to_pylist() for x in ("file", "offset", "successor")), strict=True):
                if file != name:
                    if f is not None:
                        f.close()
                    store, place = common.open_store(file)
                    name, f, held, origin = file, store.open_input_file(place), b"", 0
                if not (origin <= lo and hi <= origin + len(held)):
                    f.seek(lo)
                    held, origin = f.read(max(hi - lo, 1 << 20)), lo
                raw = held[lo - origin : hi - origin]
                raw = zlib.decompress(raw, 31) if file.endswith(".gz") else raw
                fields, block = parse(raw)
                http, _, payload = block.partition(b"\r\n\r\n")
                size = int(next(line.split(b":", 1)[1] for line in http.lower().split(b"\r\n") if line.startswith(b"content-length:")))
                digest = fields["warc-payload-digest"].removeprefix("sha256:")
                kind = fields["warc-type"]
                if kind == "response" and (len(payload) != size or hashlib.sha256(payload).hexdigest() != digest):
                    raise ValueError(f"{file} at {lo}: the payload isn't that of its digest")
                page = fields["warc-record-id"][len("<urn:page:") : -1]
                refers = fields.get("warc-refers-to")
                out.append((page, size, digest, kind, refers[len("<urn:page:") : -1] if refers else None) + ((fields["warc-target-uri"], payload) if with_payload else ()))
                waiting += len(payload) if with_payload else 0
                if len(out) == 10_000 or waiting > 1 << 25:
                    yield rows(out)
                    out, waiting = [], 0
        if f is not None:
            f.close()
        if out:
            yield rows(out)

    return work


def read(manifest: DataFrame, key_type: str = "long", key: str = "page_id", with_payload: bool = False) -> DataFrame:
    """The records of the files: key, payload_bytes, payload_digest, record_type, refers_to; if asked for, url and payload."""
    found = boundaries(manifest).withColumn("block", F.floor(F.col("offset") / SPLIT))
    dealt = found.repartition(common.partitions(manifest.sparkSession), "file", "block").sortWithinPartitions("file", "offset")
    rows = dealt.mapInArrow(_records(with_payload), "page string, payload_bytes long, payload_digest string, record_type string, refers_to string" + ", url string, payload binary" * with_payload)
    return rows.select(F.col("page").cast(key_type).alias(key), "payload_bytes", "payload_digest", "record_type", F.col("refers_to").cast(key_type).alias("refers_to"), *["url", "payload"] * with_payload)


def round_trip(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html", compressed: bool = True) -> DataFrame:
    """Writes the pages to archives and reads them back."""
    return read(write(pages, key, url, html, compressed=compressed), pages.schema[key].dataType.simpleString(), key)


SQL = """
    WITH p AS (SELECT page_id, CAST(strlen(coalesce(html, '')) AS BIGINT) AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
    r AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS rep FROM p)
    SELECT page_id, payload_bytes, payload_digest, CASE WHEN payload_bytes >= 100 AND rep <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
           CASE WHEN payload_bytes >= 100 AND rep <> page_id THEN rep END AS refers_to FROM r"""
