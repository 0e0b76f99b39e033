"""The composite system: one feature row per instance, relevance of features, selection, forest and boosting."""

from __future__ import annotations

import numpy as np
from pyspark.ml import Pipeline
from pyspark.ml.classification import GBTClassifier, OneVsRest, RandomForestClassifier
from pyspark.ml.feature import StringIndexer, VectorAssembler
from pyspark.ml.regression import LinearRegression
from pyspark.ml.stat import Correlation
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subtoken.operators.measures import imp_code, p_code


def feature_table(scores: DataFrame, stats: DataFrame, gold: DataFrame, names: list[str], order: list[str]) -> DataFrame:
    """Wide rows: doc_id, gold, a column feature_variety for each score (0 where undecided, with an indicator), and the statistics. scores: (doc_id, feature, variety, value)."""
    sums = scores.groupBy("doc_id").agg(*[F.max(F.when((F.col("feature") == f) & (F.col("variety") == v), F.col("value"))).alias(f"{f}_{v}") for f in names for v in order])
    wide = gold.join(sums, "doc_id", "left").join(stats, "doc_id", "left")
    columns = [c for c in wide.columns if c not in ("doc_id", "gold")]
    missing = [F.col(f"{f}_{order[0]}").isNull().cast("double").alias(f"{f}_missing") for f in names]
    return wide.select("doc_id", "gold", *[F.coalesce(F.col(c).cast("double"), F.lit(0.0)).alias(c) for c in columns], *missing)


def assembled(table: DataFrame, columns: list[str]) -> DataFrame:
    return VectorAssembler(inputCols=columns, outputCol="features").transform(table)


def varying(table: DataFrame, columns: list[str]) -> list[str]:
    """Columns that aren't constant: the normal equations refuse the others."""
    spread = table.agg(*[F.stddev_pop(c).alias(c) for c in columns]).head()
    return [c for c in columns if (spread[c] or 0) > 1e-12]


def independent(table: DataFrame, columns: list[str]) -> tuple[list[str], dict[str, str]]:
    """Columns of a design of full rank with an intercept, and for each of the others one of them that it can stand in for."""
    corr = Correlation.corr(assembled(table, columns).select("features"), "features").head()[0].toArray()
    keep, stands = [], {}
    for j, c in enumerate(columns):
        if keep:
            weights = np.linalg.solve(corr[np.ix_(keep, keep)], corr[keep, j])
            if 1 - corr[keep, j] @ weights < 1e-8:
                stands[c] = columns[keep[int(np.argmax(np.abs(weights)))]]
                continue
        keep.append(j)
    return [columns[k] for k in keep], stands


def relevance_linear(table: DataFrame, columns: list[str], kinds: list[str]) -> list[tuple[str, str, float]]:
    """(variety, feature, p) by a gaussian linear model, one variety against the rest. The design has full rank: of columns that determine each other one is the reference, and gets its own p from a fit where another one is."""
    out = []
    varied = varying(table, columns)
    keep, stands = independent(table, varied)
    for v in kinds:
        own = table.withColumn("label", (F.col("gold") == v).cast("double"))

        def fitted(names: list[str], own: DataFrame = own) -> dict[str, float]:
            p = LinearRegression(solver="normal").fit(assembled(own, names)).summary.pValues
            return dict(zip(names, p[: len(names)], strict=True))

        found = fitted(keep)
        for c, other in stands.items():
            found[c] = fitted([c if x == other else x for x in keep])[c]
        out += [(v, c, float(found[c])) for c in varied]
    return out


def relevance_forest(table: DataFrame, columns: list[str], kinds: list[str], trees: int = 20, seed: int = 7) -> list[tuple[str, str, float]]:
    """(variety, feature, importance relative to the largest) by a forest, one variety against the rest."""
    out = []
    for v in kinds:
        own = assembled(table.withColumn("label", (F.col("gold") == v).cast("double")), columns)
        imp = RandomForestClassifier(numTrees=trees, maxDepth=5, seed=seed).fit(own).featureImportances.toArray()
        top = max(imp.max(), 1e-12)
        out += [(v, c, float(x / top)) for c, x in zip(columns, imp, strict=True)]
    return out


def relevance_table(spark, linear: list, forest: list) -> DataFrame:
    """(variety, feature, p, lm, importance, rf) with the codes of both tests."""
    a = spark.createDataFrame(linear, "variety string, feature string, p double")
    b = spark.createDataFrame(forest, "variety string, feature string, importance double")
    return a.join(b, ["variety", "feature"], "full").withColumn("lm", p_code(F.col("p"))).withColumn("rf", imp_code(F.col("importance")))


def select_features(linear: list, forest: list, alpha: float = 0.05, share: float = 0.2) -> list[str]:
    """Features that either test finds relevant for some variety."""
    keep = {f for _, f, p in linear if p < alpha} | {f for _, f, x in forest if x > share}
    return sorted(keep)


def _predict(estimator, train: DataFrame, test: DataFrame, columns: list[str]) -> DataFrame:
    index = StringIndexer(inputCol="gold", outputCol="label", handleInvalid="keep").fit(train)
    model = Pipeline(stages=[VectorAssembler(inputCols=columns, outputCol="features"), estimator]).fit(index.transform(train))
    names = F.array(*[F.lit(x) for x in index.labels])
    return model.transform(index.transform(test)).select("doc_id", "gold", F.get(names, F.col("prediction").cast("int")).alias("pred"))


def run_forest(train: DataFrame, test: DataFrame, columns: list[str], trees: int = 20, depth: int = 5, seed: int = 7) -> DataFrame:
    """(doc_id, gold, pred)."""
    return _predict(RandomForestClassifier(numTrees=trees, maxDepth=depth, seed=seed), train, test, columns)


def run_boosting(train: DataFrame, test: DataFrame, columns: list[str], rounds: int = 5, depth: int = 3, seed: int = 7) -> DataFrame:
    """(doc_id, gold, pred): a boosted binary model for each variety; the surest wins."""
    return _predict(OneVsRest(classifier=GBTClassifier(maxIter=rounds, maxDepth=depth, seed=seed)), train, test, columns)
