"""A discriminative linear classifier on hashed character n-grams: multinomial logistic regression."""

from __future__ import annotations

from pyspark.ml.classification import LogisticRegression
from pyspark.ml.feature import HashingTF, IDF, Normalizer, StringIndexer
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subtoken.functions import text as tx


def label_linear(train: DataFrame, test: DataFrame, lo: int, hi: int, bits: int = 16, rounds: int = 30, penalty: float = 1e-4) -> DataFrame:
    """(doc_id, gold, pred). Features are TF-IDF weights of n-grams in 2**bits cells, so the model has a fixed size; the fit sums gradients over the partitions of the training table."""
    grams = lambda d: d.select("doc_id", F.col("variety").alias("gold"), tx.char_grams(F.lower("text"), lo, hi).alias("grams"))
    cells = HashingTF(inputCol="grams", outputCol="tf", numFeatures=1 << bits)
    index = StringIndexer(inputCol="gold", outputCol="label", handleInvalid="keep").fit(train.select(F.col("variety").alias("gold")))
    own = cells.transform(grams(train)).drop("grams")
    weights = IDF(inputCol="tf", outputCol="tfidf").fit(own)
    scale = Normalizer(inputCol="tfidf", outputCol="features")
    model = LogisticRegression(maxIter=rounds, regParam=penalty).fit(index.transform(scale.transform(weights.transform(own))))
    names = F.array(*[F.lit(x) for x in index.labels])
    found = model.transform(scale.transform(weights.transform(cells.transform(grams(test)))))
    return found.select("doc_id", "gold", F.get(names, F.col("prediction").cast("int")).alias("pred"))
