"""Quality rules with risk-controlled thresholds.

A rule rejects a document when a measure of it exceeds a cutoff. Cutoffs are not set by hand: labelled documents that
pass the base rules are divided by a digest of their key into two holdouts. The first one shapes, for each stratum
(language), a path of ever stricter sets of cutoffs: rule after rule by what it gains (bad documents caught less `price`
times good ones lost), each from its laxest cutoff of a fixed grid to its best one. On the second one every set of the
path is tested, from the laxest on, with the exact binomial test of "it rejects more than `risk` of the good documents
of the stratum". The path doesn't depend on the second holdout, so testing in its order stops at the first set that
fails and spends one level; the level is divided over the strata (Bonferroni). With probability 1 - `level`, every
certified set of cutoffs rejects at most `risk` of the good documents of its stratum, all rules together. Of the
certified sets that is taken that gains most on the second holdout, the laxest of equals; none if nothing is gained. A
stratum with too few labelled good documents (about 90 in the second holdout with four strata) certifies nothing and
keeps what the fixed base rules keep.

Null text has no words. Null language is a stratum of its own. Labels that are null don't count; of several labels of
one document, the lowest counts. A document whose key is null has no label, but a verdict; repeated rows have a verdict
each, and each counts where it is labelled. Empty tables give empty ones; no labels, no cutoffs. Columns other than
key, text and stratum are not read, whatever their names.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subtoken.llm import common
from subtoken.llm.words import BLANK, WordHasher, chunks, windows

SYMBOLS = b"#*$%&|<>"
#: The grid of each rule's cutoffs, laxest first. Shares are per thousand.
GRID = [5000, 4000, 3000, 2500, 2000, 1600, 1300, 1000, 800, 650, 500, 400, 320, 250, 200, 160, 130, 100, 80, 60, 40, 20, 10]
RULES = {"symbols": GRID, "capitals": GRID, "stutters": GRID, "repeats": GRID, "duplicate_lines": GRID}
MEASURES = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, n_capitals long, n_stutters long, n_lines long"


def _repeated(grams: np.ndarray, n: int) -> int:
    """Words inside windows that occur twice or more."""
    order = np.argsort(grams, kind="stable")
    s = grams[order]
    same = s[1:] == s[:-1]
    if not same.any():
        return 0
    twice = np.zeros(len(s), bool)
    twice[1:] |= same
    twice[:-1] |= same
    step = np.zeros(len(grams) + n, np.int64)
    at = order[twice]
    np.add.at(step, at, 1)
    np.add.at(step, at + n, -1)
    return int((np.cumsum(step) > 0).sum())


def _duplicate_lines(text: bytes) -> tuple[int, int]:
    """Lines with a word that equal an earlier line, and all lines with a word."""
    lines = [x for x in text.split(b"\n") if x.strip(BLANK)]
    return len(lines) - len(set(lines)), len(lines)


def _measure(columns: int):
    """Measures of the text in the last of the columns; the others pass."""

    def work(batches):
        hasher = WordHasher(fold=False)
        flags = []
        for members in (SYMBOLS, bytes(range(65, 91))):
            t = np.zeros(256, bool)
            t[list(members)] = True
            flags.append(t)
        point = np.ones(256, bool)  # bytes that start a character of a word
        point[0x80:0xC0] = False
        point[list(BLANK)] = False
        flags.append(point)
        for batch in batches:
            found = []
            for i, j, data, bounds in chunks(batch.column(columns)):
                words, _, _, first = hasher(data, bounds)
                grams = windows(words, 5)
                counts = np.diff(first)
                sums = []
                for t in flags:
                    total = np.concatenate([[0], np.cumsum(t[data], dtype=np.int64)])
                    sums.append(np.diff(total[bounds]))
                again = np.concatenate([[0], np.cumsum(words[1:] == words[:-1], dtype=np.int64)]) if len(words) else np.zeros(1, np.int64)
                stutters = np.where(counts > 0, again[np.maximum(first[1:] - 1, 0)] - again[np.minimum(first[:-1], max(0, len(words) - 1))], 0)
                raw = data.tobytes()
                repeats = np.zeros(j - i, np.int64)
                lines = np.zeros((j - i, 2), np.int64)
                for k in range(j - i):
                    if counts[k] > 5:
                        repeats[k] = _repeated(grams[first[k] : first[k + 1] - 4], 5)
                    if counts[k]:
                        lines[k] = _duplicate_lines(raw[bounds[k] : bounds[k + 1]])
                found.append(np.stack([counts, sums[2], sums[0], lines[:, 0], repeats, sums[1], stutters, lines[:, 1]]))
            table = np.concatenate(found, axis=1) if found else np.zeros((8, 0), np.int64)
            yield pa.RecordBatch.from_arrays([*batch.columns[:columns], *(pa.array(x, pa.int64()) for x in table)], [*batch.schema.names[:columns], *(x.split()[0] for x in MEASURES.split(", "))])

    return work


def measures(docs: DataFrame, key: str = "doc_id", text: str = "text", stratum: str = "lang") -> DataFrame:
    """(key, stratum, measures) of each document, over its whole text."""
    common.ship(docs.sparkSession)
    own = docs.select(F.col(f"`{key}`").alias("key"), F.coalesce(F.col(f"`{stratum}`").cast("string"), F.lit("")).alias("stratum"), F.col(f"`{text}`").cast("string").alias("text"))
    return own.mapInArrow(_measure(2), f"key {own.schema['key'].dataType.simpleString()}, stratum string, {MEASURES}")


def rule_values() -> dict[str, Column]:
    """Each rule's measure, as whole numbers per thousand."""
    words = F.greatest(F.col("n_words"), F.lit(1))
    share = lambda a, b: F.floor(F.col(a) * 1000 / b)
    chars = F.greatest(F.col("word_chars"), F.lit(1))
    return {
        "symbols": share("n_symbols", words),
        "capitals": share("n_capitals", chars),
        "stutters": share("n_stutters", words),
        "repeats": share("n_repeat_words", words),
        "duplicate_lines": share("n_dup_lines", F.greatest(F.col("n_lines"), F.lit(1))),
    }


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def binomial_tail(k: int, m: int, p: float) -> float:
    """P(X <= k) of a binomial variable of m trials: the exact p-value of "the share is above p" after k of m."""
    if m == 0:
        return 1.0
    terms = [math.lgamma(m + 1) - math.lgamma(i + 1) - math.lgamma(m - i + 1) + i * math.log(p) + (m - i) * math.log1p(-p) for i in range(min(k, m) + 1)]
    top = max(terms)
    return min(1.0, math.exp(top) * math.fsum(math.exp(t - top) for t in terms))


def choose_cutoff(cutoffs: list[int], good: list[int], bad: list[int], share: float, level: float, price: float) -> int | None:
    """good and bad: labelled documents by how many cutoffs, the last ones, they exceed. The cutoff taken, or None."""
    m, best, gain = sum(good), None, 0.0
    for i, cutoff in enumerate(cutoffs):
        lost, caught = sum(good[len(cutoffs) - i :]), sum(bad[len(cutoffs) - i :])  # above this cutoff is above all later ones
        if binomial_tail(lost, m, share) > level:
            break
        if caught - price * lost > gain:
            best, gain = cutoff, caught - price * lost
    return best


def steps_of(good: dict[str, list[int]], bad: dict[str, list[int]], price: float) -> list[tuple[str, int]]:
    """The path: (rule, number of its cutoff), laxest set first. good and bad: by rule, documents by how many cutoffs they exceed."""
    best = []
    for r, cutoffs in RULES.items():
        top = (0.0, 0)
        for i in range(len(cutoffs)):
            gain = sum(bad[r][len(cutoffs) - i :]) - price * sum(good[r][len(cutoffs) - i :])
            top = max(top, (gain, -i))
        if top[0] > 0:
            best.append((-top[0], r, -top[1]))
    return [(r, i) for _, r, last in sorted(best) for i in range(last + 1)]


def thresholds(measured: DataFrame, labels: DataFrame, key: str = "doc_id", good: str = "quality", risk: float = 0.05, level: float = 0.05, price: float = 10.0, strata_at_most: int = 10_000) -> DataFrame:
    """(stratum, cutoffs): certified cutoffs by rule, null where there is none."""
    marks = labels.select(F.col(f"`{key}`").alias("key"), F.col(f"`{good}`").alias("good")).filter("good is not null and key is not null").groupBy("key").agg(F.min("good").alias("good"))
    values, names = rule_values(), list(RULES)
    over = lambda r: F.aggregate(F.array(*[F.lit(c) for c in RULES[r]]), F.lit(0), lambda n, c: n + (values[r] > c).cast("int"))
    first = F.shiftright(F.crc32(F.col("key").cast("string")), 4) % 2 == 0
    held = measured.filter(~base_failed()).join(marks, "key").select("stratum", (F.col("good") > 0).alias("good"), first.alias("first"), *[over(r).alias(r) for r in names])
    held = common.materialise(held, "held")
    tests = max(1, held.agg(F.countDistinct("stratum")).head()[0])

    each = held.filter("first").select("stratum", "good", F.explode(F.array(*[F.struct(F.lit(r).alias("rule"), F.col(r).alias("over")) for r in names])).alias("x"))
    shapes = each.groupBy("stratum", "x.rule", "x.over").agg(F.count_if("good").alias("good"), F.count_if(~F.col("good")).alias("bad"))

    def shape(group):
        import pandas as pd

        good, bad = ({r: [0] * (len(RULES[r]) + 1) for r in names} for _ in range(2))
        for r, o, g, b in group[["rule", "over", "good", "bad"]].itertuples(index=False):
            good[r][o], bad[r][o] = int(g), int(b)
        path = steps_of(good, bad, price)
        return pd.DataFrame([{"stratum": group["stratum"].iloc[0], "rules": [r for r, _ in path], "numbers": [i for _, i in path]}])

    paths = common.materialise(shapes.groupBy("stratum").applyInPandas(shape, "stratum string, rules array<string>, numbers array<int>"), "paths")
    # a document is rejected from the first step on whose cutoff it exceeds
    if tests <= strata_at_most:
        paths = F.broadcast(paths)
    steps = F.transform(F.arrays_zip("rules", "numbers"), lambda x, i: F.coalesce(*[F.when((x["rules"] == r) & (x["numbers"] >= len(RULES[r]) - F.col(r)), i) for r in names]))
    met = held.filter(~F.col("first")).join(paths, "stratum").select("stratum", "good", "rules", "numbers", F.coalesce(F.array_min(F.filter(steps, lambda i: i.isNotNull())), F.size("rules")).alias("at"))
    proofs = met.groupBy("stratum", "rules", "numbers", "at").agg(F.count_if("good").alias("good"), F.count_if(~F.col("good")).alias("bad"))

    def prove(group):
        import pandas as pd

        rules, numbers = list(group["rules"].iloc[0]), list(group["numbers"].iloc[0])
        good, bad = [0] * (len(rules) + 1), [0] * (len(rules) + 1)
        for at, g, b in group[["at", "good", "bad"]].itertuples(index=False):
            good[len(rules) - at], bad[len(rules) - at] = int(g), int(b)
        last = choose_cutoff(list(range(len(rules))), good, bad, risk, level / tests, price)
        row = {"stratum": group["stratum"].iloc[0]} | dict.fromkeys(names)
        for r, i in zip(rules[: 0 if last is None else last + 1], numbers, strict=False):
            row[r] = RULES[r][i]
        return pd.DataFrame([row]).astype({r: "Int64" for r in names})

    return proofs.groupBy("stratum").applyInPandas(prove, "stratum string, " + ", ".join(f"{r} long" for r in names))


def judge(docs: DataFrame, labels: DataFrame, key: str = "doc_id", text: str = "text", stratum: str = "lang", good: str = "quality", risk: float = 0.05, level: float = 0.05, strata_at_most: int = 10_000) -> DataFrame:
    """A row per document row: key, measures, base_failed, rejected_by (rules over their certified cutoff) and kept."""
    measured = common.materialise(measures(docs, key, text, stratum), "measures")
    cut = common.materialise(thresholds(measured, labels, key, good, risk, level, strata_at_most=strata_at_most), "cutoffs")
    if cut.count() <= strata_at_most:
        cut = F.broadcast(cut)
    both = measured.join(cut.withColumnRenamed("stratum", "_stratum"), F.col("stratum") == F.col("_stratum"), "left")
    hits = F.array(*[F.when(v > F.col(r), F.lit(r)) for r, v in rule_values().items()])
    failed = base_failed()
    out = both.withColumn("rejected_by", F.filter(hits, lambda x: x.isNotNull())).withColumn("base_failed", failed)
    return out.select(F.col("key").alias(key), *[x.split()[0] for x in MEASURES.split(", ")][:5], "base_failed", (~F.col("base_failed") & (F.size("rejected_by") == 0)).alias("kept"), F.concat_ws(",", "rejected_by").alias("rejected_by"))


def keep_good(docs: DataFrame, labels: DataFrame, key: str = "doc_id", **options) -> DataFrame:
    """The documents whose verdict is to keep, unchanged. Of rows that share a key, all stay or go: they go if one is rejected."""
    verdict = judge(docs, labels, key, **options).groupBy(key).agg(F.bool_and("kept").alias("_kept")).filter("_kept")
    return docs.join(verdict.select(F.col(key).alias("_key")), F.col(f"`{key}`").eqNullSafe(F.col("_key")), "left_semi")
