"""Structured Streaming over the event and document tables, each run to the end with availableNow and returned as a table."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subtoken.functions import text as tx
from subtoken.operators import morph
from subtoken.plans import methods as m
from subtoken.plans import scratch
from subtoken.plans.register import query
from subtoken.sources import tables as t

EVENTS = T.StructType([T.StructField("event_id", T.LongType()), T.StructField("ts", T.TimestampNTZType()), T.StructField("user_id", T.LongType()), T.StructField("event_type", T.StringType()), T.StructField("value", T.DoubleType()), T.StructField("props", T.StringType())])


def stream(spark, sf, name: str, schema: T.StructType) -> DataFrame:
    """A table's file as a file stream."""
    return spark.readStream.schema(schema).parquet(f"{sf}/{name}.parquet*")


def events(spark, sf) -> DataFrame:
    """The event stream with an instant as event time (watermarks refuse local time)."""
    return stream(spark, sf, "events", EVENTS).withColumn("ts", F.col("ts").cast("timestamp"))


def finish(df: DataFrame, mode: str) -> DataFrame:
    """Runs a stream over what is there and returns its sink: parquet in append mode; in complete mode the last whole result, by foreachBatch. Update mode has no whole result to return."""
    if mode not in ("append", "complete"):
        raise ValueError(f"no sink for mode {mode}")
    spark = df.sparkSession
    out, at = scratch.fresh(spark, "sink"), scratch.fresh(spark, "progress")
    if mode == "append":
        q = df.writeStream.format("parquet").option("path", out).option("checkpointLocation", at).trigger(availableNow=True).start()
    else:
        q = df.writeStream.outputMode(mode).foreachBatch(lambda b, i: b.write.mode("overwrite").parquet(out)).option("checkpointLocation", at).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def _flat(df: DataFrame) -> DataFrame:
    return df.select(F.unix_seconds("window.start").alias("start"), F.unix_seconds("window.end").alias("end"), *[c for c in df.columns if c != "window"])


@query("stream_tumbling", "SELECT CAST(floor(epoch(ts) / 3600) AS BIGINT) * 3600 AS start, CAST(floor(epoch(ts) / 3600) AS BIGINT) * 3600 + 3600 AS \"end\", event_type, count(*) AS n FROM events GROUP BY ALL")
def stream_tumbling(spark, sf):
    return _flat(finish(events(spark, sf).groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n")), "complete"))


@query("stream_sliding", "SELECT s AS start, s + 3600 AS \"end\", event_type, count(*) AS n FROM (SELECT event_type, CAST(floor(epoch(ts) / 900) AS BIGINT) * 900 - 900 * k AS s FROM events, (SELECT unnest(range(0, 4)) AS k)) GROUP BY ALL")
def stream_sliding(spark, sf):
    return _flat(finish(events(spark, sf).groupBy(F.window("ts", "1 hour", "15 minutes"), "event_type").agg(F.count("*").alias("n")), "complete"))


@query("stream_session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS new FROM events), s AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT user_id, count(*) AS n FROM s GROUP BY user_id, k")
def stream_session(spark, sf):
    return finish(events(spark, sf).groupBy(F.session_window("ts", "30 minutes").alias("window"), "user_id").agg(F.count("*").alias("n")), "complete").select("user_id", "n")


@query("stream_dedup", "SELECT DISTINCT event_id, event_type FROM events")
def stream_dedup(spark, sf):
    return finish(events(spark, sf).withWatermark("ts", "1 hour").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"), "append")


#: Hours of event time in a file of the late stream, and by how many every fiftieth event is late.
HOURS, DELAY = 120, 72
LATE_SQL = f"""
    WITH e AS (SELECT CASE WHEN event_id % 50 = 0 THEN epoch(ts) - {DELAY * 3600} ELSE epoch(ts) END AS sec, event_type, CAST(floor(epoch(ts) / {HOURS * 3600}) AS BIGINT) AS batch FROM events),
    b AS (SELECT batch, max(sec) AS top FROM e GROUP BY batch),
    w AS (SELECT batch, max(top) OVER (ORDER BY batch ROWS BETWEEN UNBOUNDED PRECEDING AND 2 PRECEDING) - 3600 AS mark FROM b),
    x AS (SELECT CAST(floor(sec / 3600) AS BIGINT) * 3600 AS start, event_type, coalesce(CAST(floor(sec / 3600) AS BIGINT) * 3600 + 3600 <= mark, false) AS late FROM e JOIN w USING (batch))
    SELECT start, start + 3600 AS "end", event_type, count(*) FILTER (WHERE NOT late) AS n FROM x GROUP BY ALL
    HAVING count(*) FILTER (WHERE NOT late) > 0 AND start + 3600 <= (SELECT max(top) - 3600 FROM b)"""


@query("stream_watermark_late", LATE_SQL)
def stream_watermark_late(spark, sf):
    """Hourly counts in append mode, where every fiftieth event comes three days late.

    Events arrive in files of five days, a file a batch. A row is dropped if its window had closed by the watermark that
    the batch before it began with; only windows that the last watermark has closed are there.
    """
    source = scratch.fresh(spark, "arrivals")
    e = t.table(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp")).withColumn("batch", F.floor(F.unix_timestamp("ts") / (HOURS * 3600)))
    late = e.withColumn("ts", F.when(F.pmod("event_id", F.lit(50)) == 0, F.col("ts") - F.expr(f"INTERVAL {DELAY} HOURS")).otherwise(F.col("ts"))).select("batch", "event_id", "ts", "event_type")
    for r in late.select("batch").distinct().orderBy("batch").collect():  # a file for each five days, in their order of arrival
        late.filter(F.col("batch") == r.batch).drop("batch").coalesce(1).write.mode("append").parquet(source)
    arriving = spark.readStream.schema("event_id long, ts timestamp, event_type string").option("maxFilesPerTrigger", 1).parquet(source)
    return _flat(finish(arriving.withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count("*").alias("n")), "append"))


@query("stream_join", "SELECT p.event_id AS purchase, c.event_id AS click FROM events p JOIN events c ON c.user_id = p.user_id AND c.ts <= p.ts AND c.ts >= p.ts - INTERVAL 1 HOUR WHERE p.event_type = 'purchase' AND c.event_type = 'click'")
def stream_join(spark, sf):
    """Clicks of a user within an hour before a purchase, joined while both arrive."""
    e = events(spark, sf)
    c = e.filter("event_type = 'click'").select(F.col("event_id").alias("click"), "user_id", F.col("ts").alias("click_ts")).withWatermark("click_ts", "2 hours")
    p = events(spark, sf).filter("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("buyer"), "ts").withWatermark("ts", "2 hours")
    return finish(p.join(c, F.expr("buyer = user_id AND click_ts <= ts AND click_ts >= ts - INTERVAL 1 HOUR")).select("purchase", "click"), "append")


DOCS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])


@query("stream_lexicon", "SELECT lang AS variety, tok AS word, count(*) AS n FROM (SELECT lang, unnest(regexp_extract_all(lower(text), '\\p{L}+')) AS tok FROM documents) WHERE length(tok) >= 5 GROUP BY ALL")
def stream_lexicon(spark, sf):
    """The dictionaries, counted while documents arrive."""
    docs = stream(spark, sf, "documents", DOCS).select("text", F.col("lang").alias("variety"))
    return finish(morph.build_lexicon(docs), "complete")


@query("stream_static", m._with(*m.BASE, m.lex_sql(), m.seg_sql("SELECT DISTINCT tok FROM tok WHERE length(tok) >= 5", None), m.shares_sql("SELECT doc_id, tok, count(*) AS c FROM tok WHERE length(tok) >= 5 GROUP BY ALL", docs="SELECT doc_id FROM documents"), final="SELECT doc_id, pred FROM preds"))
def stream_static(spark, sf):
    """Arriving documents labelled against a static dictionary, batch by batch."""
    lexicon = morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'"))
    out, at = scratch.fresh(spark, "labelled"), scratch.fresh(spark, "progress")

    def label(batch, number):
        types = tx.candidates(batch)
        known = morph.segment(types.select("tok").distinct(), lexicon, None, t.VARIETIES, repeats=None)
        morph.decide_strict(morph.known_share(types, known, t.VARIETIES, docs=batch)).select("doc_id", "pred").write.mode("append").parquet(out)

    stream(spark, sf, "documents", DOCS).writeStream.foreachBatch(label).option("checkpointLocation", at).trigger(availableNow=True).start().awaitTermination()
    return spark.read.parquet(out)


LINES_SQL = "SELECT lang AS variety, count(*) AS n, CAST(sum(length(text)) AS BIGINT) AS chars FROM documents WHERE text IS NOT NULL GROUP BY lang"


def _line_corpus(spark, sf) -> str:
    """The documents as a folder of lines, for the data source to read."""
    from subtoken.sources.line_corpus import LineCorpus

    scratch.ship(spark)
    spark.dataSource.register(LineCorpus)
    out = scratch.fresh(spark, "lines")
    docs = t.table(spark, sf, "documents").filter("text is not null")
    docs.select(F.concat_ws("\t", "lang", F.regexp_replace("text", r"[\t\r\n]", " ")).alias("value")).repartition(4).write.text(out)
    return out


@query("source_lines", LINES_SQL)
def source_lines(spark, sf):
    """A line corpus read by the Python data source."""
    read = spark.read.format("line_corpus").load(_line_corpus(spark, sf))
    return read.groupBy("variety").agg(F.count("*").alias("n"), F.sum(F.length("text")).alias("chars"))


@query("stream_lines", LINES_SQL)
def stream_lines(spark, sf):
    """The same as a stream of arriving files."""
    read = spark.readStream.format("line_corpus").load(_line_corpus(spark, sf))
    return finish(read.groupBy("variety").agg(F.count("*").alias("n"), F.sum(F.length("text")).alias("chars")), "complete")


@query("stream_stateful", "SELECT user_id, count(*) AS n FROM events GROUP BY user_id")
def stream_stateful(spark, sf):
    """A running count for each user, kept by a custom state; the last row of each user is its total."""
    import pandas as pd

    def update(key, frames, state):
        n = (state.get[0] if state.exists else 0) + sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({"user_id": [key[0]], "n": [n]})

    counted = events(spark, sf).groupBy("user_id").applyInPandasWithState(update, "user_id long, n long", "n long", "append", "NoTimeout")
    return finish(counted, "append").groupBy("user_id").agg(F.max("n").alias("n"))
