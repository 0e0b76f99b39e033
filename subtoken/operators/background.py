"""Techniques in the background of the criterion: letter variety, transition probabilities, rank-order profiles."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from subtoken.functions import text as tx
from subtoken.operators import morph
from subtoken.operators.measures import micro


def successor_variety(lexicon: DataFrame, side: str = "prefix") -> DataFrame:
    """(variety, prefix, letters, n): how many distinct letters follow a prefix (or precede a suffix, read backwards)."""
    return morph.edge_table(lexicon, side).groupBy("variety", "prefix").agg(F.count("*").alias("letters"), F.sum("n").alias("n"))


def segment_by_variety(types: DataFrame, successors: DataFrame, rule: str = "peak", cutoff: int = 5) -> DataFrame:
    """(tok, variety, cut): places in a token where the letter variety has a peak, or reaches the cut-off."""
    cuts = types.select("tok", F.explode(F.sequence(F.lit(1), F.length("tok") - 1)).alias("cut")).withColumn("prefix", F.expr("left(tok, cut)"))
    hit = cuts.join(successors, "prefix").select("tok", "variety", "cut", "letters")
    if rule == "cutoff":
        return hit.filter(F.col("letters") >= cutoff).select("tok", "variety", "cut")
    w = Window.partitionBy("tok", "variety").orderBy("cut")
    near = hit.withColumn("a", F.coalesce(F.lag("letters").over(w), F.lit(0))).withColumn("b", F.coalesce(F.lead("letters").over(w), F.lit(0)))
    return near.filter((F.col("letters") > F.col("a")) & (F.col("letters") > F.col("b")) & (F.col("letters") > 1)).select("tok", "variety", "cut")


def transition_prob(lexicon: DataFrame, side: str = "prefix") -> DataFrame:
    """(variety, prefix, next_char, n, p): in millionths, how often a prefix goes on with a letter."""
    edges = morph.edge_table(lexicon, side)
    total = edges.groupBy("variety", "prefix").agg(F.sum("n").alias("total"))
    return edges.join(total, ["variety", "prefix"]).select("variety", "prefix", "next_char", "n", micro(F.col("n"), F.col("total")).alias("p"))


def transition_affixes(lexicon: DataFrame, max_affix: int = 2, sure: int = 900_000, min_stem: int = 5) -> DataFrame:
    """(variety, affix, reward, penalty, score): suffixes that stand behind a word where the next letter is open.

    A cut is rewarded if its stem is a word, the letter before the cut was nearly sure, and the one behind it was not; else it is a penalty.
    """
    probs = transition_prob(lexicon)
    own = lexicon.filter(F.length("word") > min_stem)
    cuts = own.select("variety", "word", F.explode(F.sequence(F.lit(1), F.lit(max_affix))).alias("k")).withColumn("stem", F.expr("left(word, length(word) - k)")).filter(F.length("stem") >= min_stem)
    cuts = cuts.withColumn("affix", F.expr("right(word, k)")).withColumn("prefix", F.expr("left(stem, length(stem) - 1)")).withColumn("last", F.expr("right(stem, 1)")).withColumn("first", F.expr("left(affix, 1)"))
    inside = probs.select("variety", "prefix", F.col("next_char").alias("last"), F.col("p").alias("p_in"))
    outside = probs.select("variety", F.col("prefix").alias("stem"), F.col("next_char").alias("first"), F.col("p").alias("p_out"))
    words = lexicon.select("variety", F.col("word").alias("stem"), F.lit(1).alias("is_word"))
    j = cuts.join(words, ["variety", "stem"], "left").join(inside, ["variety", "prefix", "last"]).join(outside, ["variety", "stem", "first"])
    good = F.col("is_word").isNotNull() & (F.col("p_in") >= sure) & (F.col("p_out") < 1_000_000)
    out = j.groupBy("variety", "affix").agg(F.count_if(good).alias("reward"), F.count_if(~good).alias("penalty"))
    return out.withColumn("score", F.col("reward") * 19 - F.col("penalty"))


def profile(docs: DataFrame, keys: tuple[str, ...], k: int = 300, lo: int = 1, hi: int = 5) -> DataFrame:
    """(keys, g, n, rank): the k most frequent character n-grams, of words padded with blanks."""
    counts = tx.grams(docs, "char", lo, hi, keys=keys, scope="word_padded")
    w = Window.partitionBy(*keys).orderBy(F.desc("c"), "g")
    return counts.withColumn("rank", F.row_number().over(w)).filter(F.col("rank") <= k).select(*keys, "g", F.col("c").alias("n"), "rank")


def out_of_place(instances: DataFrame, classes: DataFrame, k: int = 300) -> DataFrame:
    """(doc_id, variety, distance) of instance profiles (doc_id, g, rank) to class profiles (variety, g, rank): rank differences, k for a missing n-gram."""
    own = instances.groupBy("doc_id").agg(F.count("*").alias("n")).crossJoin(F.broadcast(classes.select("variety").distinct()))  # a row for each class
    met = instances.select("doc_id", "g", F.col("rank").alias("r")).join(classes.select("variety", "g", "rank"), "g")
    sums = met.groupBy("doc_id", "variety").agg(F.sum(F.abs(F.col("r") - F.col("rank"))).alias("d"), F.count("*").alias("m"))
    none = F.lit(0).cast("long")
    return own.join(sums, ["doc_id", "variety"], "left").select("doc_id", "variety", (F.coalesce("d", none) + (F.col("n") - F.coalesce("m", none)) * k).cast("long").alias("distance"))
