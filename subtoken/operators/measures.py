"""Measures: coverage, overlap, precision, decision rate, accuracy, F1, confusion, relevance codes, runs, cost. Ratios are whole millionths."""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def micro(a: Column, b: Column) -> Column:
    """a / b in millionths, rounded half up; null for b = 0."""
    return F.when(b > 0, F.floor(a * 1000000.0 / b + 0.5).cast("long"))


def coverage(types: DataFrame, known: DataFrame, order: list[str], unit: str = "occurrences") -> DataFrame:
    """(variety, target, hits, total): words of text in `variety` that the model of `target` accepts. types: (variety, tok, c)."""
    amount = F.col("c") if unit == "occurrences" else F.lit(1)
    flat = known.groupBy("tok").agg(*[F.max(F.when(F.col("variety") == v, 1).otherwise(0)).alias(f"k{i}") for i, v in enumerate(order)])
    sums = types.join(flat, "tok", "left").groupBy("variety").agg(F.sum(amount).alias("total"), *[F.sum(F.when(F.col(f"k{i}") == 1, amount).otherwise(0)).alias(f"h{i}") for i in range(len(order))])
    rows = F.explode(F.array(*[F.struct(F.lit(v).alias("target"), F.col(f"h{i}").cast("long").alias("hits")) for i, v in enumerate(order)])).alias("x")
    return sums.select("variety", F.col("total").cast("long").alias("total"), rows).select("variety", "x.target", "x.hits", "total")


def coverage_spread(cov: DataFrame, family: dict[str, str]) -> DataFrame:
    """(target, own, other, spread): coverage of the target's text less that of its family's other varieties, pooled."""
    fam = F.create_map(*[F.lit(x) for kv in family.items() for x in kv])
    inside = cov.filter(fam[F.col("variety")] == fam[F.col("target")])
    own = F.sum(F.when(F.col("variety") == F.col("target"), F.col("hits")).otherwise(0)), F.sum(F.when(F.col("variety") == F.col("target"), F.col("total")).otherwise(0))
    other = F.sum(F.when(F.col("variety") != F.col("target"), F.col("hits")).otherwise(0)), F.sum(F.when(F.col("variety") != F.col("target"), F.col("total")).otherwise(0))
    out = inside.groupBy("target").agg(micro(*own).alias("own"), micro(*other).alias("other"))
    return out.withColumn("spread", F.col("own") - F.col("other"))


def lexical_overlap(lexicon: DataFrame) -> DataFrame:
    """(a, b, shared, of_a, of_b, jaccard) for pairs of varieties: shared words and what share of either dictionary and of the union they are."""
    sizes = lexicon.groupBy("variety").agg(F.count("*").alias("n"))
    x, y = lexicon.select("word", F.col("variety").alias("a")), lexicon.select("word", F.col("variety").alias("b"))
    both = x.join(y, "word").filter("a <> b").groupBy("a", "b").agg(F.count("*").alias("shared"))
    both = both.join(F.broadcast(sizes.select(F.col("variety").alias("a"), F.col("n").alias("na"))), "a").join(F.broadcast(sizes.select(F.col("variety").alias("b"), F.col("n").alias("nb"))), "b")
    s = F.col("shared")
    return both.select("a", "b", "shared", micro(s, F.col("na")).alias("of_a"), micro(s, F.col("nb")).alias("of_b"), micro(s, F.col("na") + F.col("nb") - s).alias("jaccard"))


def precision_decided(preds: DataFrame) -> DataFrame:
    """(pred, decided, right, ppv): positive predictive value of each predicted class, decided instances only. preds: gold, pred."""
    return preds.filter("pred is not null").groupBy("pred").agg(F.count("*").alias("decided"), F.count_if(F.col("pred") == F.col("gold")).alias("right")).withColumn("ppv", micro(F.col("right"), F.col("decided")))


def decision_rate(preds: DataFrame, *by: str) -> DataFrame:
    return preds.groupBy(*by).agg(F.count("*").alias("instances"), F.count("pred").alias("decided"), micro(F.count("pred"), F.count("*")).alias("rate"))


def accuracy(preds: DataFrame, *by: str) -> DataFrame:
    """Undecided instances count as wrong."""
    right = F.count_if(F.col("pred").eqNullSafe(F.col("gold")))
    return preds.groupBy(*by).agg(F.count("*").alias("instances"), right.alias("right"), micro(right, F.count("*")).alias("accuracy"))


def class_report(preds: DataFrame) -> DataFrame:
    """(label, tp, predicted, support, precision, recall, f1) of each class that is gold or predicted."""
    each = preds.select(F.explode(F.array(F.struct(F.col("gold").alias("label"), F.lit(1).alias("g"), F.lit(0).alias("p"), F.lit(0).alias("t")), F.struct(F.col("pred").alias("label"), F.lit(0).alias("g"), F.lit(1).alias("p"), (F.col("pred").eqNullSafe(F.col("gold"))).cast("int").alias("t")))).alias("x")).select("x.*")
    sums = each.filter("label is not null").groupBy("label").agg(F.sum("t").alias("tp"), F.sum("p").alias("predicted"), F.sum("g").alias("support"))
    return sums.select("label", "tp", "predicted", "support", F.coalesce(micro(F.col("tp"), F.col("predicted")), F.lit(0)).alias("precision"), F.coalesce(micro(F.col("tp"), F.col("support")), F.lit(0)).alias("recall"), F.coalesce(micro(2 * F.col("tp"), F.col("predicted") + F.col("support")), F.lit(0)).alias("f1"))


def f1_report(preds: DataFrame) -> DataFrame:
    """One row: accuracy, F1 micro, macro (plain mean) and weighted (by gold support)."""
    per = class_report(preds)
    f1 = 2.0 * F.col("tp") / (F.col("predicted") + F.col("support"))
    one = per.agg(F.floor(F.sum("tp") * 1000000.0 / F.sum("support") + 0.5).cast("long").alias("accuracy"), F.floor(2000000.0 * F.sum("tp") / (F.sum("predicted") + F.sum("support")) + 0.5).cast("long").alias("f1_micro"), F.floor(F.avg(f1) * 1e6 + 0.5).cast("long").alias("f1_macro"), F.floor(F.sum(f1 * F.col("support")) / F.sum("support") * 1e6 + 0.5).cast("long").alias("f1_weighted"))
    return one


def confusion(preds: DataFrame, order: list[str]) -> DataFrame:
    """Rows by gold, a column for each predicted class and one for undecided."""
    return preds.groupBy("gold").agg(*[F.count_if(F.col("pred") == v).alias(f"as_{v}") for v in order], F.count_if(F.col("pred").isNull()).alias("undecided"))


def p_code(p: Column) -> Column:
    """Significance bands .001, .01, .05, .1."""
    return F.when(p < 0.001, "***").when(p < 0.01, "**").when(p < 0.05, "*").when(p < 0.1, ".").otherwise("")


def imp_code(x: Column) -> Column:
    """Bands of importance relative to the largest, 80, 60, 40, 20 per cent."""
    return F.when(x > 0.8, "***").when(x > 0.6, "**").when(x > 0.4, "*").when(x > 0.2, ".").otherwise("")


def compare_runs(runs: DataFrame, reference: str) -> DataFrame:
    """runs: (run, accuracy...). Adds the rank and the difference to the reference run."""
    every = Window.partitionBy(F.lit(1))
    base = F.max(F.when(F.col("run") == reference, F.col("accuracy"))).over(every)
    return runs.withColumn("rank", F.rank().over(every.orderBy(F.desc("accuracy"))).cast("long")).withColumn("delta", F.col("accuracy") - base)


def observe_cost(df: DataFrame) -> dict[str, float]:
    """Wall seconds and rows of running a plan to the end, and its exchanges."""
    began = time.time()
    rows = df.count()
    took = time.time() - began
    plan = df._jdf.queryExecution().executedPlan().toString()
    return {"seconds": took, "rows": rows, "rows_per_second": rows / max(took, 1e-9), "exchanges": plan.count("Exchange hashpartitioning")}
