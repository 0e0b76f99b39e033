"""Multinomial naive Bayes as relations: counts or TF-IDF weights of n-grams, a sparse model, and map-only scoring with a hashed model.

The model stores masses of seen (class, n-gram) pairs only. With smoothing a, class mass F and vocabulary size G,

    score(d, c) = ln prior(c) + sum x ln((f(c, g) + a) / a) + X (ln a - ln(F(c) + a G))

where the sum is over d's n-grams that class c has, and X is d's mass of n-grams that any class has.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from subtoken.plans import scratch

#: Vocabularies of up to so many n-grams are broadcast, some 20 MB.
BROADCAST_GRAMS = 150_000


def idf(grams: DataFrame, instances: DataFrame) -> DataFrame:
    """(g, idf): ln((1 + N) / (1 + df)) + 1. instances: all N of them, also those without n-grams."""
    n = instances.agg(F.count("*")).head()[0]  # one number
    return grams.groupBy("g").agg(F.count("*").alias("df")).select("g", "df", (F.log(F.lit(1.0 + n) / (1.0 + F.col("df"))) + 1.0).alias("idf"))


def tfidf(grams: DataFrame, weights: DataFrame, keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """(keys, g, x): counts times idf, each instance scaled to length 1; n-grams without idf are dropped."""
    w = grams.join(weights.select("g", "idf"), "g").withColumn("w", F.col("c") * F.col("idf"))
    norms = w.groupBy(*keys).agg(F.sqrt(F.sum(F.col("w") * F.col("w"))).alias("norm"))
    return w.join(norms, list(keys)).select(*keys, "g", (F.col("w") / F.col("norm")).alias("x"))


def counts(grams: DataFrame, keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    return grams.select(*keys, "g", F.col("c").cast("double").alias("x"))


def fit_nb(x: DataFrame, gold: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(model, classes) of weighted n-grams (doc_id, g, x) and their instances' classes (doc_id, variety).

    model: (variety, g, f), additive over training sets. classes: (variety, docs, mass). Both are written to the scratch
    folder, as every use of them reads them several times.
    """
    model = scratch.materialise(x.join(gold, "doc_id").groupBy("variety", "g").agg(F.sum("x").alias("f")), "model")
    mass = model.groupBy("variety").agg(F.sum("f").alias("mass"))
    docs = gold.groupBy("variety").agg(F.count("*").alias("docs"))
    return model, scratch.materialise(docs.join(mass, "variety", "left").select("variety", "docs", F.coalesce("mass", F.lit(0.0)).alias("mass")), "classes")


def add_models(a: tuple[DataFrame, DataFrame], b: tuple[DataFrame, DataFrame]) -> tuple[DataFrame, DataFrame]:
    """The model of two training sets together, of count models."""
    model = a[0].unionByName(b[0]).groupBy("variety", "g").agg(F.sum("f").alias("f"))
    classes = a[1].unionByName(b[1]).groupBy("variety").agg(F.sum("docs").alias("docs"), F.sum("mass").alias("mass"))
    return model, classes


def nb_scores(model: DataFrame, classes: DataFrame, x: DataFrame, alpha: float, instances: DataFrame) -> DataFrame:
    """(doc_id, variety, s) of every instance and class. Classes are few (one row each); they are the only table that is multiplied out. A vocabulary counted as small is broadcast."""
    vocabulary = model.groupBy("g").agg(F.collect_list(F.struct("variety", "f")).alias("in"))
    size = vocabulary.agg(F.count("*")).head()[0]
    total = classes.agg(F.sum("docs")).head()[0]
    hit = x.join(F.broadcast(vocabulary) if size <= BROADCAST_GRAMS else vocabulary, "g")
    kinds = [r.variety for r in classes.select("variety").orderBy("variety").collect()]  # one row per class
    gain = lambda v: F.aggregate(F.filter("in", lambda e: e["variety"] == v), F.lit(0.0), lambda a, e: a + F.log((e["f"] + alpha) / alpha))
    sums = hit.groupBy("doc_id").agg(F.sum("x").alias("X"), *[F.sum(F.col("x") * gain(v)).alias(f"s{i}") for i, v in enumerate(kinds)])
    rows = F.explode(F.array(*[F.struct(F.lit(v).alias("variety"), F.coalesce(F.col(f"s{i}"), F.lit(0.0)).alias("gain")) for i, v in enumerate(kinds)])).alias("e")
    long = instances.select("doc_id").join(sums, "doc_id", "left").select("doc_id", F.coalesce("X", F.lit(0.0)).alias("X"), rows).select("doc_id", "X", "e.*")
    return long.join(F.broadcast(classes), "variety").select("doc_id", "variety", (F.log(F.col("docs") / F.lit(float(total))) + F.col("gain") + F.col("X") * (F.log(F.lit(alpha)) - F.log(F.col("mass") + alpha * size))).alias("s"))


def nb_decide(scores: DataFrame) -> DataFrame:
    """(doc_id, pred): the largest score; of equal ones, the smallest name."""
    best = scores.groupBy("doc_id").agg(F.max("s").alias("top"), F.collect_list(F.struct("variety", "s")).alias("all"))
    return best.select("doc_id", F.array_min(F.transform(F.filter("all", lambda e: e["s"] == F.col("top")), lambda e: e["variety"])).alias("pred"))


def nb_posterior(scores: DataFrame) -> DataFrame:
    """Scores with p, the probability of each class."""
    each = Window.partitionBy("doc_id")
    shifted = scores.withColumn("e", F.exp(F.col("s") - F.max("s").over(each)))
    return shifted.withColumn("p", F.col("e") / F.sum("e").over(each)).drop("e")


def label_with_hashed_model(docs: DataFrame, model: DataFrame, classes: DataFrame, lo: int, hi: int, alpha: float, bits: int = 20) -> DataFrame:
    """(doc_id, pred) without a shuffle: the model's masses in 2**bits hashed cells for each class are broadcast (a fixed size), documents are only read.

    For labelling text far larger than the training set, with counts as weights. Cells mix n-grams that share a hash.
    """
    import numpy as np
    import pandas as pd

    kinds = classes.orderBy("variety").collect()
    spark = docs.sparkSession
    cells = model.select("variety", F.pmod(F.xxhash64("g"), F.lit(1 << bits)).alias("cell"), "f").groupBy("variety", "cell").agg(F.sum("f").alias("f"))
    table = np.zeros((1 << bits, len(kinds)), np.float32)
    at = {k.variety: i for i, k in enumerate(kinds)}
    for r in cells.toLocalIterator():  # at most 2**bits for each class
        table[r.cell, at[r.variety]] = r.f
    size = int((table.sum(axis=1) > 0).sum())
    total = sum(k.docs for k in kinds)
    logs = np.log(table + alpha) - np.log(np.array([k.mass for k in kinds]) + alpha * size)
    prior = np.log(np.array([k.docs / total for k in kinds]))
    shared = spark.sparkContext.broadcast((logs.astype(np.float32), prior, [k.variety for k in kinds]))
    from subtoken.functions import text as tx

    hashed = docs.select("doc_id", F.transform(tx.char_grams(F.lower("text"), lo, hi), lambda g: F.pmod(F.xxhash64(g), F.lit(1 << bits)).cast("int")).alias("cells"))

    def work(frames):
        logs, prior, names = shared.value
        for f in frames:
            best = [names[int((prior + logs[np.asarray(c, np.int64)].sum(axis=0)).argmax())] for c in f["cells"]]
            yield pd.DataFrame({"doc_id": f["doc_id"], "pred": best})

    return hashed.mapInPandas(work, f"doc_id {docs.schema['doc_id'].dataType.simpleString()}, pred string")


def majority(gold: DataFrame) -> str:
    """The most frequent class; of equal ones, the smallest name."""
    return gold.groupBy("variety").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "variety").head()[0]
