"""Loading of the given tables, instances with their split, varieties and families, and derived workloads."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

VARIETIES = ["de", "en", "es", "fr"]
FAMILIES = {"de": "germanic", "en": "germanic", "es": "romance", "fr": "romance"}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def split_of(text: Column) -> Column:
    """train, dev or test by the first digit of the text's digest: equal texts never straddle."""
    digit = F.substring(F.md5(text), 1, 1)
    return F.when(digit <= "9", "train").when(digit <= "c", "dev").otherwise("test")


def instances(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, text, variety, split) of all documents that have a text."""
    docs = table(spark, sf_dir, "documents").filter("text is not null")
    return docs.select("doc_id", "text", F.col("lang").alias("variety"), split_of(F.col("text")).alias("split"))


def varieties(spark: SparkSession) -> DataFrame:
    """(variety, ord, family): the dimension of classes, one row each."""
    return spark.createDataFrame([(v, i, FAMILIES[v]) for i, v in enumerate(VARIETIES)], "variety string, ord int, family string")


def family_of(variety: Column) -> Column:
    out = F.lit(None).cast("string")
    for v, f in FAMILIES.items():
        out = F.when(variety == v, f).otherwise(out)
    return out


def excerpts(tokens: DataFrame, k: int) -> DataFrame:
    """Windows of k consecutive tokens as short instances: doc_id becomes (doc_id, part); the last one may be shorter."""
    return tokens.withColumn("part", F.floor(F.col("pos") / k).cast("int"))


def near_varieties(docs: DataFrame) -> DataFrame:
    """Two artificial varieties of the English instances: in those of odd id, tokens in -tion whose digest starts with 0-7 end in -cion."""
    side = F.when(F.pmod(F.col("doc_id"), F.lit(2)) == 0, "x").otherwise("y")
    words = F.regexp_extract_all(F.lower("text"), F.lit(r"\p{L}+"), F.lit(0))
    swap = F.transform(words, lambda w: F.when(w.endswith("tion") & (F.substring(F.md5(w), 1, 1) <= "7"), F.regexp_replace(w, "tion$", "cion")).otherwise(w))
    english = docs.filter(F.col("variety") == "en")
    return english.select("doc_id", F.array_join(F.when(side == "y", swap).otherwise(words), " ").alias("text"), side.alias("variety"), "split")


def null_labels(docs: DataFrame, source: DataFrame) -> DataFrame:
    """English instances labelled by the parity of their source: labels without any relation to the text."""
    parity = F.concat(F.lit("s"), F.pmod(F.regexp_extract("source", r"(\d+)", 1).cast("int"), F.lit(2)).cast("string"))
    return docs.filter(F.col("variety") == "en").join(source.select("doc_id", "source"), "doc_id").select("doc_id", "text", parity.alias("variety"), "split")


def html_text(html: Column) -> Column:
    """Visible text: without scripts, styles, comments, tags and entities."""
    out = F.regexp_replace(html, r"(?is)<(script|style)\b.*?</(script|style)>", " ")
    out = F.regexp_replace(out, r"(?s)<!--.*?-->", " ")
    out = F.regexp_replace(out, r"(?s)<[^>]*>", " ")
    return F.trim(F.regexp_replace(F.regexp_replace(out, r"&[#A-Za-z0-9]+;", " "), r"\s+", " "))


def web_instances(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pages as training instances of the language in their path, with the top-level domain."""
    pages = table(spark, sf_dir, "pages")
    lang = F.regexp_extract("url", r"^[a-z]+://[^/]+/([a-z]{2})/", 1)
    tld = F.regexp_extract("url", r"^[a-z]+://[^/:]*?\.([a-z]+)[:/]", 1)
    return pages.select(F.col("page_id").alias("doc_id"), html_text(F.col("html")).alias("text"), lang.alias("variety"), tld.alias("tld")).filter(F.col("variety").isin(VARIETIES))


def page_blocks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(page_id, block, text, variety): navigation, advertisements and the rest of each page apart."""
    pages = table(spark, sf_dir, "pages")
    nav = F.array_join(F.regexp_extract_all("html", F.lit(r"(?is)(<nav\b.*?</nav>)"), F.lit(1)), " ")
    ad = F.array_join(F.regexp_extract_all("html", F.lit(r"(?is)(<aside\b.*?</aside>|<footer\b.*?</footer>)"), F.lit(1)), " ")
    rest = F.regexp_replace("html", r"(?is)<(nav|aside|footer|head)\b.*?</(nav|aside|footer|head)>", " ")
    lang = F.regexp_extract("url", r"^[a-z]+://[^/]+/([a-z]{2})/", 1)
    blocks = F.array(*[F.struct(F.lit(n).alias("block"), html_text(x).alias("text")) for n, x in (("nav", nav), ("ad", ad), ("article", rest))])
    return pages.select("page_id", lang.alias("variety"), F.explode(blocks).alias("b")).select("page_id", "b.block", "b.text", "variety").filter("text <> ''")
