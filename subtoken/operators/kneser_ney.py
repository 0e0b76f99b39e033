"""Interpolated Kneser-Ney language models per variety, of characters or words, plain or with modified discounts.

An n-gram is an array of symbols. The highest order has raw counts; lower ones count distinct left neighbours, but
n-grams that begin with the start symbol keep raw counts. Discounts come from counts of counts by variety and order;
where one that is needed is zero, the fixed values 0.5, 1, 1.5 are taken and flagged. A single discount that the counts put at
zero or below is the fixed value, too. Probabilities go up from
unigrams (a uniform share for the end, the vocabulary and one unknown symbol) by a join for each order, whose result is
a table in the scratch folder, as the next order and the model both read it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subtoken.functions import text as tx
from subtoken.plans import scratch

START, END = "\u0002", "\u0003"


def symbols(text: Column, kind: str) -> Column:
    """The symbols of a lower-cased text: its characters, or its words."""
    text = F.lower(text)
    return F.regexp_extract_all(text, F.lit(r"(?s)."), F.lit(0)) if kind == "char" else tx.words(text, lower=False)


def ngrams(docs: DataFrame, order: int, kind: str, keys: tuple[str, ...]) -> DataFrame:
    """(keys, g, c) of n-grams of padded instances; each ends at a symbol or at the end."""
    s = F.concat(F.array_repeat(F.lit(START), order - 1), symbols(F.col("text"), kind), F.array(F.lit(END)))
    rows = docs.select(*keys, s.alias("s")).select(*keys, F.explode(F.transform(F.sequence(F.lit(1), F.size("s") - (order - 1)), lambda i: F.slice("s", i, order))).alias("g"))
    return rows.groupBy(*keys, "g").agg(F.count("*").alias("c"))


def adjusted_counts(docs: DataFrame, order: int, kind: str) -> dict[int, DataFrame]:
    """By order: (variety, g, a)."""
    out = {order: scratch.materialise(ngrams(docs, order, kind, ("variety",)).select("variety", "g", F.col("c").alias("a")), "grams")}
    raw = out[order]
    for m in range(order - 1, 0, -1):
        upper = out[m + 1]
        tail = F.slice("g", 2, m)
        kept = raw.groupBy("variety", F.slice("g", order - m + 1, m).alias("g")).agg(F.sum("a").alias("a")).filter(F.element_at("g", 1) == START)
        distinct = upper.groupBy("variety", tail.alias("g")).agg(F.count("*").alias("a")).filter(F.element_at("g", 1) != START)
        table = distinct.unionByName(kept) if m > 1 else distinct
        out[m] = scratch.materialise(table.select("variety", "g", F.col("a").cast("long").alias("a")), "grams")
    return out


def discounts(adjusted: dict[int, DataFrame], modified: bool) -> DataFrame:
    """(variety, m, d1, d2, d3, fallback) by counts of counts."""
    out = None
    for m, table in adjusted.items():
        n = [F.count_if(F.col("a") == k).cast("double").alias(f"n{k}") for k in (1, 2, 3, 4)]
        one = table.groupBy("variety").agg(*n).withColumn("m", F.lit(m))
        out = one if out is None else out.unionByName(one)
    y = F.expr("n1 / (n1 + 2 * n2)")
    if not modified:
        ok = F.col("n1") > 0
        return out.select("variety", "m", *[F.when(ok, y).otherwise(F.lit(0.5)).alias(f"d{k}") for k in (1, 2, 3)], (~ok).alias("fallback"))
    ok = (F.col("n1") > 0) & (F.col("n2") > 0) & (F.col("n3") > 0) & (F.col("n4") > 0)
    exact = {1: 1 - 2 * y * F.expr("n2 / n1"), 2: 2 - 3 * y * F.expr("n3 / n2"), 3: 3 - 4 * y * F.expr("n4 / n3")}
    return out.select("variety", "m", *[F.when(ok, exact[k]).otherwise(F.lit(v)).alias(f"d{k}") for k, v in ((1, 0.5), (2, 1.0), (3, 1.5))], (~ok).alias("fallback"))


def fit_kn(docs: DataFrame, order: int, kind: str = "char", modified: bool = False) -> tuple[DataFrame, DataFrame]:
    """(model, base): model (variety, m, h, w, p) with a row for each seen context's back-off: w null and p its mass; base (variety, p): the probability of a symbol never seen.

    The model's tables are built lowest order first: p(w | h) = max(a - D, 0) / a(h) + b(h) p(w | h without its first symbol).
    """
    adjusted = adjusted_counts(docs, order, kind)
    cut = F.broadcast(discounts(adjusted, modified))  # one row for each variety and order
    lower = None
    parts = []
    for m in range(1, order + 1):
        own = adjusted[m].join(cut.filter(F.col("m") == m), "variety")
        taken = lambda k, fixed: F.when(F.col(f"d{k}") > 0, F.col(f"d{k}")).otherwise(fixed)  # noqa: E731  an estimate of zero or below would leave nothing for unseen symbols
        d = F.when(F.col("a") == 1, taken(1, 0.5)).when(F.col("a") == 2, taken(2, 1.0)).otherwise(taken(3, 1.5))
        h, w = (F.slice("g", 1, m - 1) if m > 1 else F.array().cast("array<string>")), F.element_at("g", -1)
        own = own.select("variety", h.alias("h"), w.alias("w"), "a", F.greatest(F.col("a") - d, F.lit(0.0)).alias("u"), F.least(d, F.col("a").cast("double")).alias("d"))
        context = own.groupBy("variety", "h").agg(F.sum("a").cast("double").alias("total"), F.sum("d").alias("spare"), F.count("*").alias("kinds"))
        rows = own.join(context, ["variety", "h"])
        if m == 1:
            context = context.withColumn("p0", F.lit(1.0) / (F.col("kinds") + 1))
            rows = own.join(context.drop("kinds"), ["variety", "h"]).select("variety", "h", "w", (F.col("u") / F.col("total") + F.col("spare") / F.col("total") * F.col("p0")).alias("p"))
            base = context.select("variety", (F.col("spare") / F.col("total") * F.col("p0")).alias("p"))
        else:
            shorter = lower.select("variety", F.col("h").alias("h1"), "w", F.col("p").alias("q"))
            rows = rows.withColumn("h1", F.slice("h", 2, max(1, m - 2)) if m > 2 else F.array().cast("array<string>")).join(shorter, ["variety", "h1", "w"], "left")
            rows = rows.join(F.broadcast(base.withColumnRenamed("p", "q0")), "variety").select("variety", "h", "w", (F.col("u") / F.col("total") + F.col("spare") / F.col("total") * F.coalesce("q", "q0")).alias("p"))
        rows = lower = scratch.materialise(rows, "probabilities")
        parts.append(rows.withColumn("m", F.lit(m)))
        parts.append(context.select("variety", "h", F.lit(None).cast("string").alias("w"), (F.col("spare") / F.col("total")).alias("p")).withColumn("m", F.lit(m)))
    model = parts[0]
    for p in parts[1:]:
        model = model.unionByName(p)
    return model.select("variety", "m", "h", "w", "p"), base


def log_probabilities(model: DataFrame, base: DataFrame, docs: DataFrame, order: int, kind: str, varieties: list[str], keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """(g, variety, logp) of each distinct n-gram of the instances: the longest seen context's probability, with the back-off masses of the longer ones that were seen."""
    grams = ngrams(docs, order, kind, keys).select("g").distinct()
    each = grams.withColumn("variety", F.explode(F.array(*[F.lit(v) for v in varieties])))
    for m in range(order, 0, -1):
        h = F.slice("g", order - m + 1, m - 1) if m > 1 else F.array().cast("array<string>")
        level = model.filter(F.col("m") == m)
        hits = level.filter("w is not null").select("variety", F.concat("h", F.array("w")).alias(f"k{m}"), F.col("p").alias(f"p{m}"))
        backs = level.filter("w is null").select("variety", F.col("h").alias(f"h{m}"), F.col("p").alias(f"b{m}"))
        each = each.withColumn(f"k{m}", F.slice("g", order - m + 1, m)).join(hits, ["variety", f"k{m}"], "left").drop(f"k{m}")
        if m > 1:
            each = each.withColumn(f"h{m}", h).join(backs, ["variety", f"h{m}"], "left").drop(f"h{m}")
    p, skipped = None, F.lit(1.0)
    branches = []
    for m in range(order, 0, -1):
        branches.append((F.col(f"p{m}").isNotNull(), F.col(f"p{m}") * skipped))
        if m > 1:
            skipped = skipped * F.coalesce(F.col(f"b{m}"), F.lit(1.0))
    each = each.join(F.broadcast(base.withColumnRenamed("p", "q0")), "variety")
    p = F.col("q0") * skipped
    for found, value in reversed(branches):
        p = F.when(found, value).otherwise(p)
    return each.select("g", "variety", F.log(p).alias("logp"))


def perplexity(model: DataFrame, base: DataFrame, docs: DataFrame, order: int, kind: str, varieties: list[str]) -> DataFrame:
    """(doc_id, variety, n, ppl): exp of minus the mean log probability of an instance's symbols, with its end."""
    grams = ngrams(docs, order, kind, ("doc_id",))
    logs = log_probabilities(model, base, docs, order, kind, varieties)
    return grams.join(logs, "g").groupBy("doc_id", "variety").agg(F.sum("c").alias("n"), F.exp(-F.sum(F.col("c") * F.col("logp")) / F.sum("c")).alias("ppl"))


def decide_least(ppl: DataFrame) -> DataFrame:
    return ppl.groupBy("doc_id").agg(F.min(F.struct("ppl", "variety")).alias("b")).select("doc_id", F.col("b.variety").alias("pred"))
