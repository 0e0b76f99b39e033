"""Sharding by extendible hashing.

Documents hash by key. A shard is a bucket: all keys whose hash starts with some bits. Starting from one bucket, only
buckets of more bytes than the limit split, each on its next bit, until every bucket fits. The directory maps a prefix
of as many bits as the deepest bucket has to buckets; a shallower one fills several of its entries.

A histogram of bytes by a few bits more than needed is taken in one pass; from it follow all splits at once. Only
buckets that even so many bits leave too large go through another pass, on their own. What can't split, because all of
it has one key (one document over the limit, or repeated rows of a key), stays whole and says fits = false.

Null text has no bytes; a null key hashes as empty. Everything here is DataFrame operations.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subtoken.llm import common

#: Bits of a hash.
BITS = 60


def key_hash(key: str) -> Column:
    return F.conv(F.substring(F.md5(F.coalesce(F.col(key).cast("string"), F.lit(""))), 1, BITS // 4), 16, 10).cast("long")


def top(bits: Column | int) -> Column:
    """The first bits of a hash, as a number."""
    return F.expr("0") if isinstance(bits, int) and bits == 0 else F.call_function("shiftright", F.col("hash"), (F.lit(BITS) - bits).cast("int"))


def assign(docs: DataFrame, limit: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """A row per document row: key, n_bytes, shard (the bucket's bits), depth, shard_bytes, shard_docs, fits."""
    sized = docs.select(F.col(f"`{key}`").alias("key"), F.coalesce(F.octet_length(F.col(f"`{text}`").cast("string")), F.lit(0)).cast("long").alias("n_bytes"))
    rest = common.materialise(sized.withColumn("hash", key_hash("key")), "sizes")
    total = rest.agg(F.sum("n_bytes")).head()[0] or 0
    level, done = 0, []
    while True:
        share = max(1, total // max(1, limit))
        deeper = min(BITS, level + share.bit_length() + 4)
        bins = rest.groupBy(top(deeper).alias("bin")).agg(F.sum("n_bytes").alias("bytes"), F.count("*").alias("docs"), F.min("hash").alias("lo"), F.max("hash").alias("hi"))
        each = bins.withColumn("depth", F.explode(F.sequence(F.lit(level), F.lit(deeper)))).withColumn("prefix", F.call_function("shiftright", F.col("bin"), F.lit(deeper) - F.col("depth")))
        buckets = each.groupBy("depth", "prefix").agg(F.sum("bytes").alias("shard_bytes"), F.sum("docs").alias("shard_docs"), F.min("lo").alias("lo"), F.max("hi").alias("hi"))
        stops = buckets.filter((F.col("shard_bytes") <= limit) | (F.col("lo") == F.col("hi"))).drop("lo", "hi")
        leaf = each.select("bin", "depth", "prefix").join(stops, ["depth", "prefix"]).groupBy("bin").agg(F.min(F.struct("depth", "prefix", "shard_bytes", "shard_docs")).alias("leaf"))
        leaf = common.materialise(bins.select("bin").join(leaf, "bin", "left"), "directory")
        placed = rest.withColumn("bin", top(deeper)).join(leaf, "bin")
        done.append(placed.filter("leaf is not null").select("key", "n_bytes", "leaf"))
        if leaf.filter("leaf is null").limit(1).count() == 0:
            break
        rest = common.materialise(placed.filter("leaf is null").select("key", "n_bytes", "hash"), "rest")
        total, level = rest.agg(F.sum("n_bytes")).head()[0], deeper
    found = done[0]
    for x in done[1:]:
        found = found.unionByName(x)
    bits = F.when(F.col("leaf.depth") == 0, "").otherwise(F.lpad(F.bin(F.col("leaf.prefix")), F.col("leaf.depth"), F.lit("0")))
    return found.select(F.col("key").alias(key), "n_bytes", bits.alias("shard"), F.col("leaf.depth").alias("depth"), "leaf.shard_bytes", "leaf.shard_docs", (F.col("leaf.shard_bytes") <= limit).alias("fits"))


def directory(assigned: DataFrame) -> DataFrame:
    """A row per bucket: shard, depth, shard_bytes, shard_docs, and entries: how many of the directory's it fills."""
    buckets = assigned.groupBy("shard", "depth").agg(F.max("shard_bytes").alias("shard_bytes"), F.max("shard_docs").alias("shard_docs"))
    deepest = assigned.agg(F.max("depth")).head()[0] or 0
    return buckets.withColumn("entries", F.pow(F.lit(2), F.lit(deepest) - F.col("depth")).cast("long"))


def write(docs: DataFrame, limit: int, path: str, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Writes the documents by shard, each in one folder from one task (a shard fits its limit). Returns the directory."""
    placed = common.materialise(assign(docs, limit, key, text), "placed")
    shard = placed.select(F.col(key).alias("_key"), "shard").distinct()
    dealt = docs.join(shard, F.col(f"`{key}`").eqNullSafe(F.col("_key"))).drop("_key")
    dealt.repartition(common.partitions(docs.sparkSession), "shard").withColumn("shard", F.concat(F.lit("b"), "shard")).write.partitionBy("shard").parquet(path)
    return directory(placed)


def sql(limit: int) -> str:
    """The assignment of `documents` by doc_id as DuckDB SQL."""
    return f"""
    WITH d AS (SELECT doc_id, CAST(coalesce(strlen(text), 0) AS BIGINT) AS n_bytes,
                      CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '')), 1, {BITS // 4}) AS BIGINT) AS hash FROM documents),
    each AS (SELECT doc_id, n_bytes, hash, depth, hash >> ({BITS} - depth) AS prefix FROM d, (SELECT CAST(range AS INTEGER) AS depth FROM range({BITS + 1}))),
    stops AS (SELECT depth, prefix, CAST(sum(n_bytes) AS BIGINT) AS shard_bytes, count(*) AS shard_docs FROM each GROUP BY ALL
              HAVING sum(n_bytes) <= {limit} OR min(hash) = max(hash)),
    leaf AS (SELECT e.doc_id, e.n_bytes, s.*, row_number() OVER (PARTITION BY e.doc_id ORDER BY s.depth) AS k FROM each e JOIN stops s ON e.depth = s.depth AND e.prefix = s.prefix)
    SELECT doc_id, n_bytes, CASE WHEN depth = 0 THEN '' ELSE lpad(bin(prefix), depth, '0') END AS shard, depth, shard_bytes, shard_docs, shard_bytes <= {limit} AS fits
    FROM leaf WHERE k = 1"""
