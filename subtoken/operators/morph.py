"""The morphological criterion: dictionaries, affixes, segmentation by joins, scores and decisions.

A search in a prefix tree is "the longest prefix that is a key". With the cuts of each distinct token as rows, that is
an equi-join with the dictionary and a maximum, so nothing is walked on the driver and everything spills. Documents
are touched twice: to get their distinct tokens, and to add up verdicts.
"""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from subtoken.functions import text as tx
from subtoken.plans import scratch

#: Dictionaries up to so many words are broadcast by strategy "auto"; beyond, verdicts are joined.
BROADCAST_WORDS = 2_000_000


# --- learning


def build_lexicon(docs: DataFrame, min_len: int = 5, max_len: int | None = None, min_count: int = 1, max_count: int | None = None) -> DataFrame:
    """(variety, word, n) of training instances (text, variety)."""
    found = tx.candidates(docs, min_len, max_len, keys=("variety",)).select("variety", F.col("tok").alias("word"), F.col("c").alias("n"))
    found = found.filter(F.col("n") >= min_count) if min_count > 1 else found
    return found.filter(F.col("n") <= max_count) if max_count is not None else found


def merge_lexicon(old: DataFrame, new: DataFrame) -> DataFrame:
    """Dictionaries of two training sets as one: counts add up."""
    return old.unionByName(new).groupBy("variety", "word").agg(F.sum("n").alias("n"))


def pack_lexicon(lexicon: DataFrame, order: list[str]) -> DataFrame:
    """(word, mask): one row per word, a bit per variety; at most 63 varieties."""
    bit = F.lit(0).cast("long")
    for i, v in enumerate(order):
        bit = F.when(F.col("variety") == v, F.lit(1 << i).cast("long")).otherwise(bit)
    return lexicon.groupBy("word").agg(F.bit_or(bit).alias("mask"))


def blacklist(lexicon: DataFrame, low: float | None = None, high: float | None = None) -> DataFrame:
    """Without the words of each variety whose count lies below its quantile `low` or above its quantile `high`."""
    bounds = lexicon.groupBy("variety").agg(F.percentile("n", F.lit(low or 0.0)).alias("lo"), F.percentile("n", F.lit(1.0 if high is None else high)).alias("hi"))
    return lexicon.join(F.broadcast(bounds), "variety").filter((F.col("n") >= F.col("lo")) & (F.col("n") <= F.col("hi"))).select("variety", "word", "n")


def edge_table(lexicon: DataFrame, side: str = "prefix") -> DataFrame:
    """The edges of a prefix or suffix tree: (variety, prefix, next_char, n), prefix "" at the root."""
    word = F.col("word") if side == "prefix" else F.reverse("word")
    cut = lexicon.select("variety", word.alias("w"), F.explode(F.sequence(F.lit(0), F.length("word") - 1)).alias("i"))
    return cut.select("variety", F.expr("substring(w, 1, i)").alias("prefix"), F.expr("substring(w, i + 1, 1)").alias("next_char")).groupBy("variety", "prefix", "next_char").agg(F.count("*").alias("n"))


def affix_candidates(lexicon: DataFrame, max_affix: int = 2, min_stem: int = 5, weight: str = "types", sides: Iterable[str] = ("prefix", "suffix")) -> DataFrame:
    """(variety, side, affix, n): what is left of words behind (side suffix) or before (side prefix) their longest part that is a word, if short.

    Only cuts that leave max_affix characters or fewer are looked up: the longest part is among them whenever it leaves so few.
    """
    own = lexicon.filter(F.length("word") > min_stem)
    amount = F.lit(1) if weight == "types" else F.col("n")
    parts = lexicon.select("variety", F.col("word").alias("part"))
    found = None
    for side in sides:
        cuts = own.select("variety", "word", amount.alias("w"), F.explode(F.sequence(F.lit(1), F.lit(max_affix))).alias("k")).filter(F.length("word") - F.col("k") >= min_stem)
        part = "substring(word, 1, length(word) - k)" if side == "suffix" else "substring(word, k + 1)"
        rest = "right(word, k)" if side == "suffix" else "left(word, k)"
        hits = cuts.withColumn("part", F.expr(part)).join(parts, ["variety", "part"])
        least = hits.groupBy("variety", "word").agg(F.min("k").alias("k"), F.first("w").alias("w"))
        one = least.select("variety", F.lit(side).alias("side"), F.expr(rest).alias("affix"), "w").groupBy("variety", "side", "affix").agg(F.sum("w").cast("long").alias("n"))
        found = one if found is None else found.unionByName(one)
    return found


def keep_top_share(cands: DataFrame, share: float = 0.05, rounding: str = "ceil", pool: str = "pooled") -> DataFrame:
    """(variety, side, affix, n, rank): the most frequent share of each variety's distinct candidates. Pooled: both sides are one list (side "any")."""
    own = cands.withColumn("side", F.lit("any")) if pool == "pooled" else cands
    own = own.groupBy("variety", "side", "affix").agg(F.sum("n").alias("n"))
    group = Window.partitionBy("variety", "side")
    limit = {"ceil": F.ceil, "floor": F.floor, "round": F.round}[rounding](F.count("*").over(group) * share - 1e-9)
    ranked = own.withColumn("rank", F.row_number().over(group.orderBy(F.desc("n"), "affix"))).withColumn("most", limit)
    return ranked.filter(F.col("rank") <= F.col("most")).drop("most")


def with_punctuation(affixes: DataFrame, marks: Iterable[str], order: list[str]) -> DataFrame:
    """Affixes with punctuation marks admitted for every variety."""
    more = affixes.sparkSession.createDataFrame([(v, "any", m, 0, 0) for v in order for m in marks], "variety string, side string, affix string, n long, rank int")
    return affixes.unionByName(more.select(*[F.col(f.name).cast(f.dataType) for f in affixes.schema.fields]))


# --- segmentation


def _keys(lexicon: DataFrame, affixes: DataFrame | None, order: list[str]) -> DataFrame:
    """(piece, words, ends): a row per word or affix with the varieties that have it, as two masks."""
    own = pack_lexicon(lexicon, order).select(F.col("word").alias("piece"), F.col("mask").alias("words"), F.lit(0).cast("long").alias("ends"))
    if affixes is not None:
        short = pack_lexicon(affixes.select("variety", F.col("affix").alias("word")), order)
        own = own.unionByName(short.select(F.col("word").alias("piece"), F.lit(0).cast("long").alias("words"), F.col("mask").alias("ends")))
    return own.groupBy("piece").agg(F.bit_or("words").alias("words"), F.bit_or("ends").alias("ends"))


def segment(types: DataFrame, lexicon: DataFrame, affixes: DataFrame | None, order: list[str], repeats: int | None = 2, direction: str = "both", lead: str = "either", search: str = "longest", explain: bool = False, min_word: int = 5, max_affix: int = 2) -> DataFrame:
    """(tok, variety, known...) for the pairs that are known; other pairs are unknown.

    types: distinct tokens (tok). repeats: None looks tokens up only; 0, 1, 2 split once, twice, three times.
    explain: adds n_pieces, pieces and route of the best segmentation (fewest pieces, then the smallest in order).

    A state is a string that is still to be split, with a mask of the varieties in which it is. All varieties share
    the rows of its cuts, and only what matches a key fans out. A round is a join on the piece, a maximum, and a join
    on the rest; it is written to the scratch folder, as three later steps read it.
    """
    keys = scratch.materialise(_keys(lexicon, affixes, order), "keys")
    full = (1 << len(order)) - 1
    bit = lambda mask, i: F.col(mask).bitwiseAND(F.lit(1 << i).cast("long")) != 0
    names = F.array(*[F.lit(v) for v in order])
    own = types.join(keys, types["tok"] == keys["piece"], "left").select("tok", F.coalesce("words", F.lit(0).cast("long")).alias("mask"))
    have = F.filter(F.array(*[F.when(bit("mask", i), F.lit(v)) for i, v in enumerate(order)]), lambda v: v.isNotNull())
    found = own.filter("mask <> 0").select("tok", F.explode(have).alias("variety"), F.array("tok").alias("pieces"), F.lit("dictionary").alias("route"))
    if repeats is None:
        return _best(found, explain)
    none = F.array().cast("array<string>")
    state = ["tok", "s", "before", "after"] if explain else ["tok", "s"]
    states = own.filter(F.col("mask") != full).select("tok", F.col("tok").alias("s"), (F.lit(full) - F.col("mask")).alias("open"), *([none.alias("before"), none.alias("after")] if explain else []))
    ways = [("forward", "left(s, k)", "substring(s, k + 1)"), ("backward", "right(s, k)", "left(s, length(s) - k)")]
    for turn in range(repeats + 1):
        lengths = F.filter(F.sequence(F.lit(1), F.length("s") - 1), lambda k: (k >= min_word) | ((k <= max_affix) & F.lit(lead != "word")))
        at = states.filter(F.length("s") > 1).withColumn("k", F.explode(lengths))
        cuts = at.withColumn("c", F.explode(F.array(*[F.struct(F.lit(d).alias("d"), F.expr(p).alias("piece"), F.expr(r).alias("rest")) for d, p, r in ways if direction in ("both", d)]))).select(*state, "open", "k", "c.*")
        hit = cuts.join(keys, "piece")
        each = F.filter(F.array(*[F.when(bit("open", i) & bit(m, i), F.struct(F.lit(kind).alias("kind"), F.lit(i).alias("v"))) for i in range(len(order)) for kind, m in (("word", "words"), ("affix", "ends")) if kind == "word" or lead != "word"]), lambda x: x.isNotNull())
        hit = hit.select(*state, "d", "k", "piece", "rest", F.explode(each).alias("x")).select(*state, "d", "k", "piece", "rest", "x.kind", "x.v")
        if search == "longest":
            best = hit.groupBy(*state, "d", "kind", "v").agg(F.max(F.struct("k", "piece", "rest")).alias("b"))
            hit = best.select(*state, "d", "kind", "v", "b.piece", "b.rest")
        else:
            hit = hit.drop("k")
        rest = keys.select(F.col("piece").alias("rest"), "words", "ends")
        mask = F.expr("shiftleft(1L, v)")
        judged = hit.join(rest, "rest", "left").withColumn("end", F.when(F.coalesce(F.col("words"), F.lit(0).cast("long")).bitwiseAND(mask) != 0, "word").when((F.col("kind") == "word") & (F.coalesce(F.col("ends"), F.lit(0).cast("long")).bitwiseAND(mask) != 0), "affix")).drop("words", "ends")
        if explain:
            ahead = F.col("d") == "forward"
            judged = judged.withColumn("before", F.when(ahead, F.concat("before", F.array("piece"))).otherwise(F.col("before"))).withColumn("after", F.when(ahead, F.col("after")).otherwise(F.concat(F.array("piece"), "after")))
            judged, pieces = judged.drop("s"), F.concat("before", F.array("rest"), "after")
        else:
            judged, pieces = judged.select("tok", "rest", "kind", "v", "end"), none
        judged = scratch.materialise(judged, f"round{turn}")
        accepted = judged.filter("end is not null")
        found = found.unionByName(accepted.select("tok", names[F.col("v")].alias("variety"), pieces.alias("pieces"), F.concat(F.col("kind"), F.lit("+"), F.col("end"), F.lit(f"/{turn}")).alias("route")))
        if turn < repeats:
            left = judged.filter((F.length("rest") > min_word) & F.col("end").isNull()).join(accepted.select("tok", "v").distinct(), ["tok", "v"], "left_anti")
            states = left.withColumnRenamed("rest", "s").groupBy(*state).agg(F.bit_or(mask).alias("open"))
    return _best(found, explain)


def _best(found: DataFrame, explain: bool) -> DataFrame:
    if not explain:
        return found.select("tok", "variety").distinct().withColumn("known", F.lit(True))
    best = found.groupBy("tok", "variety").agg(F.min(F.struct(F.size("pieces").alias("n"), F.array_join("pieces", "+").alias("p"), "route")).alias("b"))
    return best.select("tok", "variety", F.lit(True).alias("known"), F.col("b.n").alias("n_pieces"), F.col("b.p").alias("pieces"), F.col("b.route").alias("route"))


def is_known(s: str, words: set[str], affixes: set[str], repeats: int | None = 2, direction: str = "both", lead: str = "either", search: str = "longest", min_word: int = 5, max_affix: int = 2) -> bool:
    """One token against one variety's dictionary and affixes, in memory: for the broadcast strategy, and to test the joins against."""
    if s in words:
        return True
    if repeats is None:
        return False
    open_now = {s}
    for _ in range(repeats + 1):
        after = set()
        for x in open_now:
            n = len(x)
            for d in ("forward", "backward") if direction == "both" else (direction,):
                for kind, keys, lo, hi in (("word", words, min_word, n - 1), ("affix", affixes, 1, min(max_affix, n - 1))):
                    if kind == "affix" and lead == "word":
                        continue
                    for k in range(hi, lo - 1, -1):
                        piece, rest = (x[:k], x[k:]) if d == "forward" else (x[n - k :], x[: n - k])
                        if piece not in keys:
                            continue
                        if rest in words or kind == "word" and rest in affixes:
                            return True
                        if len(rest) > min_word:
                            after.add(rest)
                        if search == "longest":
                            break
        open_now = after
    return False


def segment_broadcast(types: DataFrame, lexicon: DataFrame, affixes: DataFrame, order: list[str], most: int = BROADCAST_WORDS, **options) -> DataFrame:
    """As segment(), map-only: dictionaries go to the workers as sets. Words and affixes are counted first; more than `most` of either are joined instead."""
    spark = types.sparkSession
    if max(lexicon.limit(most + 1).count(), affixes.limit(most + 1).count()) > most:
        return segment(types, lexicon, affixes, order, **options).select("tok", "variety", "known")
    scratch.ship(spark)
    words: dict[str, set[str]] = {v: set() for v in order}
    for r in lexicon.select("variety", "word").toLocalIterator():
        words[r[0]].add(r[1])
    ends: dict[str, set[str]] = {v: set() for v in order}
    for r in affixes.select("variety", "affix").toLocalIterator():
        ends[r[0]].add(r[1])
    model = spark.sparkContext.broadcast((words, ends))

    def work(frames):
        import pandas as pd

        known_words, known_ends = model.value
        for f in frames:
            hits = [(t, v) for t in f["tok"] for v in order if is_known(t, known_words[v], known_ends[v], **options)]
            yield pd.DataFrame({"tok": [h[0] for h in hits], "variety": [h[1] for h in hits], "known": [True] * len(hits)})

    return types.select("tok").mapInPandas(work, "tok string, variety string, known boolean")


def verdicts(types: DataFrame, lexicon: DataFrame, affixes: DataFrame, order: list[str], strategy: str = "auto", **options) -> DataFrame:
    """segment() by joins or by broadcast; auto decides by the dictionary's size."""
    if strategy == "auto":
        strategy = "broadcast" if lexicon.limit(BROADCAST_WORDS + 1).count() <= BROADCAST_WORDS else "join"
    return (segment_broadcast if strategy == "broadcast" else segment)(types, lexicon, affixes, order, **options)


# --- scores and decisions


def known_share(doc_types: DataFrame, known: DataFrame, order: list[str], keys: tuple[str, ...] = ("doc_id",), docs: DataFrame | None = None) -> DataFrame:
    """(keys, variety, hits, cands, ratio) of every instance and variety; ratio in millionths, null without candidates.

    One join on the token and one aggregation; the varieties are columns until the end, so zeros need no cross join.
    docs: all instances (keys), to add those without candidates.
    """
    flat = known.groupBy("tok").agg(*[F.max(F.when(F.col("variety") == v, 1).otherwise(0)).alias(f"k{i}") for i, v in enumerate(order)])
    joined = doc_types.join(flat, "tok", "left")
    sums = joined.groupBy(*keys).agg(F.sum("c").alias("cands"), *[F.sum(F.when(F.col(f"k{i}") == 1, F.col("c")).otherwise(0)).alias(f"h{i}") for i in range(len(order))])
    if docs is not None:
        sums = docs.select(*keys).distinct().join(sums, list(keys), "left")
    rows = F.explode(F.array(*[F.struct(F.lit(v).alias("variety"), F.coalesce(F.col(f"h{i}"), F.lit(0)).cast("long").alias("hits")) for i, v in enumerate(order)])).alias("x")
    out = sums.select(*keys, F.coalesce("cands", F.lit(0)).cast("long").alias("cands"), rows).select(*keys, "x.variety", "x.hits", "cands")
    return out.withColumn("ratio", F.when(F.col("cands") > 0, F.floor(F.col("hits") * 1000000.0 / F.col("cands") + 0.5).cast("long")))


def decide_strict(scores: DataFrame, keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """(keys, pred, top, ties): the variety whose hits are strictly the most; null where the most is shared or is zero."""
    most = scores.groupBy(*keys).agg(F.max("hits").alias("top"), F.max(F.struct("hits", "variety")).alias("m"), F.collect_list("hits").alias("all"))
    ties = F.size(F.filter("all", lambda h: h == F.col("top")))
    return most.select(*keys, F.when((F.col("top") > 0) & (ties == 1), F.col("m.variety")).alias("pred"), "top", ties.cast("long").alias("ties"))


def standardise(scores: DataFrame, fit: DataFrame | None = None) -> DataFrame:
    """Scores with z: the ratio with mean 0 and variance 1 for each variety, as measured on `fit`."""
    stats = (scores if fit is None else fit).groupBy("variety").agg(F.avg("ratio").alias("mean"), F.stddev_pop("ratio").alias("sd"))
    return scores.join(F.broadcast(stats), "variety").withColumn("z", F.when(F.col("sd") > 0, (F.col("ratio") - F.col("mean")) / F.col("sd")).otherwise(F.lit(0.0))).drop("mean", "sd")


def sparse_feature(scores: DataFrame, decisions: DataFrame, fill: float = 0.0) -> DataFrame:
    """Scores of decided instances, `fill` for the others, and whether they were decided."""
    both = scores.join(decisions.select("doc_id", "pred"), "doc_id", "left")
    return both.withColumn("decided", F.col("pred").isNotNull()).withColumn("value", F.when(F.col("pred").isNotNull(), F.coalesce(F.col("ratio") / 1e6, F.lit(fill))).otherwise(F.lit(fill)))


def oov_report(doc_types: DataFrame, known: DataFrame, variety: str, k: int = 20) -> DataFrame:
    """The k most frequent tokens that a variety's model doesn't know."""
    unknown = doc_types.join(known.filter(F.col("variety") == variety).select("tok"), "tok", "left_anti")
    return unknown.groupBy("tok").agg(F.sum("c").alias("n")).orderBy(F.desc("n"), "tok").limit(k)


def explain_token(token: str, lexicon: DataFrame, affixes: DataFrame, order: list[str], **options) -> DataFrame:
    """Pieces and route of one token in each variety that knows it."""
    types = lexicon.sparkSession.createDataFrame([(token,)], "tok string")
    return segment(types, lexicon, affixes, order, explain=True, **options)


def tune(train: DataFrame, dev: DataFrame, grid: list[dict], order: list[str], family: dict[str, str]) -> DataFrame:
    """(setting, target, own, other, spread) for settings of min_len, max_affix, share, min_count, low, high; millionths. The loop is over settings; each is one plan."""
    from subtoken.operators import measures

    out = None
    for g in grid:
        lexicon = build_lexicon(train, g.get("min_len", 5), min_count=g.get("min_count", 1))
        if "low" in g or "high" in g:
            lexicon = blacklist(lexicon, g.get("low"), g.get("high"))
        affixes = keep_top_share(affix_candidates(lexicon, g.get("max_affix", 2), g.get("min_len", 5)), g.get("share", 0.05))
        types = tx.candidates(dev, g.get("min_len", 5), keys=("variety",))
        known = segment(types.select("tok").distinct(), lexicon, affixes, order, min_word=g.get("min_len", 5), max_affix=g.get("max_affix", 2))
        name = ",".join(f"{k}={v}" for k, v in sorted(g.items())) or "default"
        one = measures.coverage_spread(measures.coverage(types, known, order), family).withColumn("setting", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out.select("setting", "target", "own", "other", "spread", F.rank().over(Window.partitionBy("target").orderBy(F.desc("spread"))).cast("long").alias("rank"))
