"""The relational operators around the methods, one query each, with DuckDB SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from subtoken.functions import text as tx
from subtoken.operators import morph
from subtoken.plans import scratch
from subtoken.plans.register import query
from subtoken.sources import tables as t

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def views(spark, sf) -> None:
    for name in TABLES:
        t.table(spark, sf, name).createOrReplaceTempView(name)


def sql(name: str, text: str, spark_text: str | None = None) -> None:
    """A query whose SQL both engines run, or with its own text for Spark."""

    @query(name, text)
    def run(spark, sf):
        views(spark, sf)
        return spark.sql(spark_text or text)


MICRO = "CAST(floor({0} * 100 + 0.5) AS BIGINT)"

sql("rel_scan_pruned", "SELECT l_orderkey, l_quantity, l_shipdate FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01' AND l_shipdate < TIMESTAMP '1999-01-01'", "SELECT l_orderkey, l_quantity, l_shipdate FROM lineitem WHERE l_shipdate >= TIMESTAMP_NTZ '1998-01-01' AND l_shipdate < TIMESTAMP_NTZ '1999-01-01'")
sql("rel_predicates", "SELECT o_orderkey, CASE WHEN o_totalprice BETWEEN 1000 AND 50000 THEN 'mid' WHEN o_totalprice > 50000 THEN 'high' ELSE 'low' END AS band FROM orders WHERE o_orderstatus IN ('O', 'F') AND o_orderpriority LIKE '%-%' AND o_custkey IS NOT NULL")
sql("rel_strings", "SELECT p_partkey, upper(p_name) AS up, reverse(p_name) AS back, lpad(p_brand, 12, '*') AS padded, replace(p_name, ' ', '_') AS joined, CAST(length(p_name) AS BIGINT) AS n, CAST(strpos(p_name, 'e') AS BIGINT) AS at FROM part", "SELECT p_partkey, upper(p_name) AS up, reverse(p_name) AS back, lpad(p_brand, 12, '*') AS padded, replace(p_name, ' ', '_') AS joined, CAST(length(p_name) AS BIGINT) AS n, CAST(instr(p_name, 'e') AS BIGINT) AS at FROM part")
sql("rel_urls", "SELECT host, tld, count(*) AS n FROM (SELECT regexp_extract(url, '^[a-z]+://([^/]+)/', 1) AS host, regexp_extract(url, '^[a-z]+://[^/:]*[.]([a-z]+)[:/]', 1) AS tld FROM pages) GROUP BY host, tld")
sql("rel_html_strip", r"SELECT page_id, CAST(length(trim(regexp_replace(regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(script|style)\b.*?</(script|style)>', ' ', 'g'), '(?s)<[^>]*>', ' ', 'g'), '&[#A-Za-z0-9]+;', ' ', 'g'), '[ \t\r\n]+', ' ', 'g'))) AS BIGINT) AS n FROM pages", r"SELECT page_id, CAST(length(trim(regexp_replace(regexp_replace(regexp_replace(regexp_replace(html, '(?is)<(script|style)\\b.*?</(script|style)>', ' '), '(?s)<[^>]*>', ' '), '&[#A-Za-z0-9]+;', ' '), '[ \\t\\r\\n]+', ' '))) AS BIGINT) AS n FROM pages")
sql("rel_dates", "SELECT CAST(year(o_orderdate) AS INTEGER) AS y, CAST(month(o_orderdate) AS INTEGER) AS m, CAST(quarter(o_orderdate) AS INTEGER) AS q, count(*) AS n FROM orders GROUP BY 1, 2, 3")
sql("rel_math", f"SELECT p_partkey, {MICRO.format('ln(p_retailprice)')} AS logs, CAST(p_size % 7 AS BIGINT) AS mod7, CAST(floor(p_retailprice / 100) AS BIGINT) AS band, CAST(abs(p_size - 25) AS BIGINT) AS off FROM part")
sql("rel_decimal", "SELECT l_returnflag, CAST(sum(CAST(l_extendedprice AS DECIMAL(18, 2))) * 100 AS BIGINT) AS cents FROM lineitem GROUP BY l_returnflag")
sql("rel_json", "SELECT event_type, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1, 2", "SELECT event_type, CAST(get_json_object(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1, 2")
sql("rel_join_broadcast", "SELECT r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name", "SELECT /*+ BROADCAST(nation), BROADCAST(region) */ r_name, n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name, n_name")
_REVENUE = "o_orderpriority, count(*) AS n, CAST(floor(sum(l_quantity) + 0.5) AS BIGINT) AS quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY o_orderpriority"
sql("rel_join_merge", f"SELECT {_REVENUE}", f"SELECT /*+ MERGE(orders) */ {_REVENUE}")
sql("rel_join_shuffle_hash", f"SELECT {_REVENUE}", f"SELECT /*+ SHUFFLE_HASH(orders) */ {_REVENUE}")
sql("rel_join_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
sql("rel_join_anti", "SELECT doc_id, source FROM documents WHERE NOT EXISTS (SELECT 1 FROM labels WHERE labels.doc_id = documents.doc_id)")
sql("rel_join_left", "SELECT documents.doc_id, quality, toxic FROM documents LEFT JOIN labels ON documents.doc_id = labels.doc_id")
sql("rel_join_full", "SELECT coalesce(a.source, b.source) AS source, a.n AS en, b.n AS fr FROM (SELECT source, count(*) AS n FROM documents WHERE lang = 'en' GROUP BY source) a FULL OUTER JOIN (SELECT source, count(*) AS n FROM documents WHERE lang = 'fr' GROUP BY source) b ON a.source = b.source")
sql("rel_join_cross", "SELECT n_name, r_name FROM nation CROSS JOIN region")
sql("rel_join_theta", "SELECT b.name, count(*) AS n FROM orders JOIN (SELECT 'a' AS name, 0 AS lo, 50000 AS hi UNION ALL SELECT 'b', 50000, 150000 UNION ALL SELECT 'c', 150000, 10000000) b ON o_totalprice >= b.lo AND o_totalprice < b.hi GROUP BY b.name")
sql("rel_subquery", "SELECT doc_id FROM documents d WHERE n_chars > (SELECT avg(n_chars) FROM documents e WHERE e.lang = d.lang)")
sql("rel_agg_basic", "SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(floor(sum(l_quantity) + 0.5) AS BIGINT) AS quantity, min(l_shipdate) AS first_day, max(l_shipdate) AS last_day FROM lineitem GROUP BY l_returnflag, l_linestatus")
sql("rel_agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS parts, count(DISTINCT l_suppkey) AS suppliers FROM lineitem GROUP BY l_returnflag")
sql("rel_agg_percentile", "SELECT lang, CAST(floor(quantile_cont(n_chars, 0.5) * 100 + 0.5) AS BIGINT) AS p50, CAST(floor(quantile_cont(n_chars, 0.9) * 100 + 0.5) AS BIGINT) AS p90 FROM documents GROUP BY lang", "SELECT lang, CAST(floor(percentile(n_chars, 0.5) * 100 + 0.5) AS BIGINT) AS p50, CAST(floor(percentile(n_chars, 0.9) * 100 + 0.5) AS BIGINT) AS p90 FROM documents GROUP BY lang")
sql("rel_agg_stats", f"SELECT l_returnflag, {MICRO.format('corr(l_quantity, l_extendedprice)')} AS r, {MICRO.format('var_pop(l_quantity)')} AS v, {MICRO.format('regr_slope(l_extendedprice, l_quantity)')} AS slope FROM lineitem GROUP BY l_returnflag")
sql("rel_agg_filtered", "SELECT lang, count(*) FILTER (WHERE n_chars > 2000) AS long_ones, count(*) FILTER (WHERE n_chars <= 2000) AS short_ones FROM documents GROUP BY lang")
sql("rel_agg_maxby", "SELECT source, max(struct_pack(n := n_chars, d := -doc_id)).d * -1 AS doc_id FROM documents GROUP BY source", "SELECT source, max(struct(n_chars AS n, -doc_id AS d)).d * -1 AS doc_id FROM documents GROUP BY source")
for _name, _by in (("rel_rollup", "ROLLUP (lang, source)"), ("rel_cube", "CUBE (lang, source)"), ("rel_grouping_sets", "GROUPING SETS ((lang), (source), ())")):
    sql(_name, f"SELECT lang, source, count(*) AS n FROM documents GROUP BY {_by}")
sql("rel_having", "SELECT source, count(*) AS n FROM documents WHERE lang = 'en' GROUP BY source HAVING count(*) > 20")
sql("rel_win_rank", "SELECT o_orderkey, CAST(rank() OVER w AS BIGINT) AS r, CAST(dense_rank() OVER w AS BIGINT) AS d, CAST(row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS BIGINT) AS k, CAST(ntile(4) OVER (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey) AS BIGINT) AS q FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice)")
sql("rel_win_analytic", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER w AS first_one FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
sql("rel_win_rows", "SELECT o_orderkey, CAST(floor(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) + 0.5) AS BIGINT) AS s FROM orders")
sql("rel_win_range", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(epoch(ts) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY CAST(rint(unix_micros(CAST(ts AS TIMESTAMP)) / 1000000) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events")
sql("rel_topk", "SELECT doc_id, n_chars FROM documents ORDER BY n_chars DESC, doc_id LIMIT 10")
sql("rel_topk_group", "SELECT lang, doc_id, k FROM (SELECT lang, doc_id, CAST(row_number() OVER (PARTITION BY lang ORDER BY n_chars DESC, doc_id) AS BIGINT) AS k FROM documents) x WHERE k <= 3")
sql("rel_sort_nulls", "SELECT doc_id, toxic FROM (SELECT documents.doc_id, toxic FROM documents LEFT JOIN labels ON documents.doc_id = labels.doc_id) x ORDER BY toxic DESC NULLS LAST, doc_id LIMIT 500")
sql("rel_limit_offset", "SELECT doc_id FROM documents ORDER BY doc_id LIMIT 50 OFFSET 50")
for _name, _op in (("rel_union", "UNION"), ("rel_union_all", "UNION ALL"), ("rel_intersect", "INTERSECT"), ("rel_intersect_all", "INTERSECT ALL"), ("rel_except", "EXCEPT"), ("rel_except_all", "EXCEPT ALL")):
    sql(_name, f"SELECT source FROM documents WHERE lang = 'en' {_op} SELECT source FROM documents WHERE lang = 'fr' AND n_chars > 4000")
sql("rel_dedup", "SELECT min(doc_id) AS doc_id, count(*) AS n FROM documents GROUP BY md5(text)")
sql("rel_sample_hash", "SELECT doc_id FROM documents WHERE substr(md5(text), 1, 1) = '0'")
sql("rel_lateral", r"SELECT doc_id, tok FROM (SELECT doc_id, tok, row_number() OVER (PARTITION BY doc_id ORDER BY length(tok) DESC, tok) AS k FROM (SELECT DISTINCT doc_id, unnest(regexp_extract_all(lower(text), '\p{L}+')) AS tok FROM documents)) WHERE k <= 3", r"SELECT doc_id, tok FROM (SELECT doc_id, tok, row_number() OVER (PARTITION BY doc_id ORDER BY length(tok) DESC, tok) AS k FROM (SELECT DISTINCT doc_id, x.tok FROM documents, LATERAL explode(regexp_extract_all(lower(text), '\\p{L}+', 0)) AS x(tok))) WHERE k <= 3")


@query("rel_join_self", "WITH w AS (SELECT DISTINCT lang, unnest(regexp_extract_all(lower(text), '\\p{L}+')) AS tok FROM documents) SELECT a.lang AS a, b.lang AS b, count(*) AS n FROM w a JOIN w b ON a.tok = b.tok AND a.lang < b.lang GROUP BY 1, 2")
def rel_join_self(spark, sf):
    w = t.table(spark, sf, "documents").select("lang", F.explode(tx.words(F.col("text"))).alias("tok")).distinct()
    return w.alias("x").join(w.alias("y"), (F.col("x.tok") == F.col("y.tok")) & (F.col("x.lang") < F.col("y.lang"))).groupBy(F.col("x.lang").alias("a"), F.col("y.lang").alias("b")).agg(F.count("*").alias("n"))


def range_pairs(events, seconds: int):
    """Pairs of a user's events within so many seconds: an equi-join on buckets of that width, and on the next one, then the exact condition."""
    e = events.select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("u"))
    left = e.withColumn("b", F.floor(F.col("u") / (seconds * 1000000)))
    right = e.withColumn("b", F.explode(F.array(F.floor(F.col("u") / (seconds * 1000000)), F.floor(F.col("u") / (seconds * 1000000)) - 1)))
    x, y = left.alias("x"), right.alias("y")
    gap = F.col("y.u") - F.col("x.u")
    return x.join(y, (F.col("x.user_id") == F.col("y.user_id")) & (F.col("x.b") == F.col("y.b")) & (F.col("x.event_id") != F.col("y.event_id")) & (gap >= 0) & (gap <= seconds * 1000000)).select(F.col("x.event_id").alias("a"), F.col("y.event_id").alias("b"))


@query("rel_join_range", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def rel_join_range(spark, sf):
    return range_pairs(t.table(spark, sf, "events"), 600)


@query("rel_join_interval", "SELECT DISTINCT p.event_id FROM events p JOIN events c ON p.user_id = c.user_id AND p.event_type = 'purchase' AND c.event_type = 'click' AND c.ts <= p.ts AND c.ts >= p.ts - INTERVAL 1 HOUR")
def rel_join_interval(spark, sf):
    e = t.table(spark, sf, "events")
    pairs = range_pairs(e, 3600)
    kinds = e.select("event_id", "event_type")
    return pairs.join(kinds.withColumnRenamed("event_id", "a").filter("event_type = 'click'"), "a", "left_semi").join(kinds.withColumnRenamed("event_id", "b").filter("event_type = 'purchase'"), "b", "left_semi").select(F.col("b").alias("event_id")).distinct()


@query("rel_join_asof", "SELECT p.event_id, (SELECT max(struct_pack(ts := c.ts, e := c.event_id)).e FROM events c WHERE c.user_id = p.user_id AND c.event_type = 'click' AND c.ts <= p.ts) AS click FROM events p WHERE p.event_type = 'purchase'")
def rel_join_asof(spark, sf):
    """The last click of the user before each purchase: one sort by time, no pairs."""
    e = t.table(spark, sf, "events").filter("event_type in ('click', 'purchase')")
    click = F.when(F.col("event_type") == "click", F.col("event_id"))
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type") == "purchase", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return e.withColumn("click", F.last(click, ignorenulls=True).over(w)).filter("event_type = 'purchase'").select("event_id", "click")


@query("rel_join_skew", "SELECT d.lang, v.name, count(*) AS n FROM documents d JOIN (SELECT 'de' AS lang, 'German' AS name UNION ALL SELECT 'en', 'English' UNION ALL SELECT 'es', 'Spanish' UNION ALL SELECT 'fr', 'French') v ON d.lang = v.lang GROUP BY 1, 2")
def rel_join_skew(spark, sf, salts: int = 8):
    """A join on a key that two thirds of the rows share: salted on both sides, pre-aggregated by (key, salt)."""
    names = spark.createDataFrame([("de", "German"), ("en", "English"), ("es", "Spanish"), ("fr", "French")], "lang string, name string").withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    docs = t.table(spark, sf, "documents").select("lang", F.pmod(F.xxhash64("doc_id"), F.lit(salts)).cast("int").alias("salt"))
    part = docs.hint("merge").join(names, ["lang", "salt"]).groupBy("lang", "name", "salt").agg(F.count("*").alias("n"))
    return part.groupBy("lang", "name").agg(F.sum("n").alias("n"))


@query("rel_arrays", "WITH d AS (SELECT doc_id, regexp_extract_all(lower(text), '\\p{L}+') AS l FROM documents) SELECT doc_id, CAST(len(l) AS BIGINT) AS n, CAST(len(list_distinct(l)) AS BIGINT) AS types, array_to_string(l[1:3], ' ') AS head FROM d")
def rel_arrays(spark, sf):
    d = t.table(spark, sf, "documents").select("doc_id", tx.words(F.col("text")).alias("l"))
    return d.select("doc_id", F.size("l").cast("long").alias("n"), F.size(F.array_distinct("l")).cast("long").alias("types"), F.array_join(F.slice("l", 1, 3), " ").alias("head"))


@query("rel_vector_dot", "SELECT e.vec_id, CAST(round(list_inner_product(CAST(e.embedding AS DOUBLE[]), CAST(z.embedding AS DOUBLE[])) * 1000) AS BIGINT) AS dot FROM embeddings e, (SELECT embedding FROM embeddings WHERE vec_id = 0) z")
def rel_vector_dot(spark, sf):
    e = t.table(spark, sf, "embeddings")
    zero = F.array(*[F.lit(float(x)) for x in e.filter("vec_id = 0").head()["embedding"]])  # one vector
    return e.select("vec_id", F.round(F.aggregate(F.zip_with(F.col("embedding").cast("array<double>"), zero, lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x) * 1000).cast("long").alias("dot"))


@query("rel_maps", "SELECT source, max(n) AS most FROM (SELECT source, lang, count(*) AS n FROM documents GROUP BY 1, 2) GROUP BY 1")
def rel_maps(spark, sf):
    m = t.table(spark, sf, "documents").groupBy("source", "lang").agg(F.count("*").alias("n")).groupBy("source").agg(F.map_from_entries(F.collect_list(F.struct("lang", "n"))).alias("m"))
    return m.select("source", F.array_max(F.map_values("m")).alias("most"))


@query("rel_agg_collect", "SELECT lang, array_to_string(list_sort(list(DISTINCT source)), ',') AS sources FROM documents GROUP BY lang")
def rel_agg_collect(spark, sf):
    return t.table(spark, sf, "documents").groupBy("lang").agg(F.array_join(F.array_sort(F.collect_set("source")), ",").alias("sources"))


@query("rel_agg_bitmask", "SELECT mask, count(*) AS n FROM (SELECT source, CAST(bit_or(CASE lang WHEN 'de' THEN 1 WHEN 'en' THEN 2 WHEN 'es' THEN 4 ELSE 8 END) AS BIGINT) AS mask FROM documents GROUP BY source) GROUP BY mask")
def rel_agg_bitmask(spark, sf):
    d = t.table(spark, sf, "documents").select(F.col("lang").alias("variety"), F.col("source").alias("word"))
    return morph.pack_lexicon(d, t.VARIETIES).groupBy("mask").agg(F.count("*").alias("n"))


@query("rel_agg_approx")
def rel_agg_approx(spark, sf):
    return t.table(spark, sf, "documents").select("lang", F.explode(tx.words(F.col("text"))).alias("tok")).groupBy("lang").agg(F.approx_count_distinct("tok", 0.02).alias("about"), F.countDistinct("tok").alias("types"))


@query("rel_pivot", "SELECT user_id % 10 AS u, count(*) FILTER (WHERE event_type = 'click') AS click, count(*) FILTER (WHERE event_type = 'purchase') AS purchase FROM events GROUP BY 1")
def rel_pivot(spark, sf):
    e = t.table(spark, sf, "events").filter("event_type in ('click', 'purchase')")
    every = t.table(spark, sf, "events").select((F.col("user_id") % 10).alias("u")).distinct()
    wide = e.groupBy((F.col("user_id") % 10).alias("u")).pivot("event_type", ["click", "purchase"]).count()
    return every.join(wide, "u", "left").na.fill(0, ["click", "purchase"])


@query("rel_unpivot", "SELECT doc_id, what, CAST(v AS BIGINT) AS v FROM (SELECT doc_id, 'quality' AS what, quality AS v FROM labels UNION ALL SELECT doc_id, 'toxic', toxic FROM labels)")
def rel_unpivot(spark, sf):
    return t.table(spark, sf, "labels").unpivot("doc_id", ["quality", "toxic"], "what", "v").withColumn("v", F.col("v").cast("long"))


@query("rel_formats_roundtrip", "SELECT format, count(*) AS n, CAST(sum(doc_id) AS BIGINT) AS s FROM labels, (SELECT 'csv' AS format UNION ALL SELECT 'json' UNION ALL SELECT 'orc' UNION ALL SELECT 'text') GROUP BY format")
def rel_formats_roundtrip(spark, sf):
    labels = t.table(spark, sf, "labels").select("doc_id", "quality", "toxic")
    schema = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("quality", T.IntegerType()), T.StructField("toxic", T.IntegerType())])
    out = None
    for kind in ("csv", "json", "orc", "text"):
        path = scratch.fresh(spark, kind)
        if kind == "text":
            labels.select(F.concat_ws("|", "doc_id", "quality", "toxic").alias("value")).write.text(path)
            back = spark.read.text(path).select(F.split("value", r"\|")[0].cast("long").alias("doc_id"))
        else:
            labels.write.format(kind).save(path)
            back = spark.read.schema(schema).format(kind).load(path)
        one = back.agg(F.count("*").alias("n"), F.sum("doc_id").alias("s")).withColumn("format", F.lit(kind))
        out = one if out is None else out.unionByName(one)
    return out


@query("rel_partitioned_model", "WITH w AS (SELECT unnest(regexp_extract_all(lower(text), '\\p{L}+')) AS word FROM documents WHERE lang = 'fr') SELECT word, count(*) AS n FROM w WHERE length(word) >= 5 GROUP BY word")
def rel_partitioned_model(spark, sf):
    """A dictionary written by variety; one variety is read back, and only its folder."""
    path = scratch.fresh(spark, "model")
    docs = t.table(spark, sf, "documents").select("text", F.col("lang").alias("variety"))
    morph.build_lexicon(docs).repartition("variety").sortWithinPartitions("word").write.partitionBy("variety").parquet(path)
    return spark.read.parquet(path).filter("variety = 'fr'").select("word", "n")


@query("rel_udf_pandas", "SELECT doc_id, CAST(len(regexp_extract_all(text, '[A-Z]')) AS BIGINT) AS caps FROM documents")
def rel_udf_pandas(spark, sf):
    @F.pandas_udf("long")
    def caps(s: pd.Series) -> pd.Series:
        return s.str.count("[A-Z]").astype("int64")

    return t.table(spark, sf, "documents").select("doc_id", caps("text").alias("caps"))


@query("rel_udaf", "SELECT lang, max(n_chars) - min(n_chars) AS spread FROM documents GROUP BY lang")
def rel_udaf(spark, sf):
    @F.pandas_udf("long")
    def spread(x: pd.Series) -> int:
        return int(x.max() - x.min())

    return t.table(spark, sf, "documents").groupBy("lang").agg(spread("n_chars").alias("spread"))


@query("rel_udtf", "SELECT p_partkey, unnest(string_split(p_name, ' ')) AS tok FROM part")
def rel_udtf(spark, sf):
    from pyspark.sql.functions import udtf

    @udtf(returnType="tok string")
    class Words:
        def eval(self, text: str):
            for x in text.split(" "):
                yield (x,)

    spark.udtf.register("subtoken_words", Words)
    t.table(spark, sf, "part").createOrReplaceTempView("part")
    return spark.sql("SELECT p_partkey, w.tok FROM part, LATERAL subtoken_words(p_name) w")


@query("rel_sql_udf", "SELECT p_partkey, length(p_name) >= 12 AS candidate FROM part")
def rel_sql_udf(spark, sf):
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION is_candidate(tok STRING) RETURNS BOOLEAN RETURN length(tok) >= 12")
    t.table(spark, sf, "part").createOrReplaceTempView("part")
    return spark.sql("SELECT p_partkey, is_candidate(p_name) AS candidate FROM part")
