"""Experiment workloads: the composite system and its parts, relevance, ablations, hard and control workloads."""

from __future__ import annotations

from functools import partial, reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from subtoken.functions import text as tx
from subtoken.operators import bayes, kn_blocks, measures, morph, online, stack
from subtoken.plans import methods as m
from subtoken.plans import scratch
from subtoken.plans.register import query
from subtoken.sources import tables as t

V = t.VARIETIES
FEATURES = ["morph", "char4", "subword", "word2", "word3", "word4", "char5", "online"]
#: Characters of the online learner's n-grams.
ONLINE = (3, 4)
_memo: dict[tuple[str, str], tuple[DataFrame, list[str]]] = {}


def _once(spark, sf, what, make):
    """What several workloads share, made once for each state of the documents' files."""
    files = t.table(spark, sf, "documents").select("_metadata.file_path", "_metadata.file_size", "_metadata.file_modification_time").distinct()
    state = files.agg(F.sum(F.xxhash64(*files.columns).cast("decimal(38,0)"))).head()[0]
    key = (spark.sparkContext.applicationId, f"{sf}:{state}:{what}")
    if key not in _memo:
        _memo[key] = make()
    return _memo[key]


def _bayes_scores(spark, sf, kind) -> DataFrame:
    """(doc_id, variety, s) of dev and test by a Bayes model of the training split."""

    def make():
        inst = t.instances(spark, sf)
        return scratch.materialise(m.nb_score(inst.filter("split = 'train'"), kind)(inst.filter("split <> 'train'")), f"bayes-{kind}")

    return _once(spark, sf, f"bayes-{kind}", make)


def _bayes_preds(spark, sf, kind) -> DataFrame:
    """(doc_id, pred, gold) of test, by the same scores."""
    test = t.instances(spark, sf).filter("split = 'test'").select("doc_id", F.col("variety").alias("gold"))
    return bayes.nb_decide(_bayes_scores(spark, sf, kind)).join(test, "doc_id")


def long_scores(spark, sf) -> DataFrame:
    """(doc_id, feature, variety, value) of dev and test, by models of the training split. Families of scores are made at once."""
    inst = t.instances(spark, sf)
    train, rest = inst.filter("split = 'train'"), inst.filter("split <> 'train'")

    def shares():
        lexicon = scratch.materialise(morph.build_lexicon(train), "lexicon")  # read by both affix sides and for the keys
        affixes = scratch.materialise(morph.keep_top_share(morph.affix_candidates(lexicon)), "affixes")
        types = scratch.materialise(tx.candidates(rest), "types")
        known = morph.segment(types.select("tok").distinct(), lexicon, affixes, V)
        found = scratch.materialise(morph.known_share(types, known, V), "shares")
        undecided = morph.decide_strict(found).filter("pred is null").select("doc_id")
        return morph.standardise(found).select("doc_id", "variety", F.col("z").alias("value")).join(undecided, "doc_id", "left_anti")

    def bayesian(name):
        return lambda: bayes.nb_posterior(_bayes_scores(spark, sf, name)).select("doc_id", "variety", F.col("p").alias("value"))

    def words():
        found = kn_blocks.perplexities(train, rest, [2, 3, 4], "word", True, V)
        each = F.explode(F.array(*[F.struct(F.lit(f"word{o}").alias("feature"), F.log(f"ppl{o}").alias("value")) for o in (2, 3, 4)])).alias("e")
        return found.select("doc_id", "variety", each).select("doc_id", "e.feature", "variety", "e.value")

    def characters():
        return m.kn_ppl(spark, sf, 5, "char", False, "split <> 'train'").select("doc_id", "variety", F.log("ppl").alias("value"))

    def linear():
        weights = online.fit_online(train, V, grams=ONLINE)
        return online.score_online(rest, weights, V, grams=ONLINE).select("doc_id", "variety", F.col("s").alias("value"))

    families = {"morph": shares, "subword": bayesian("subword"), "char4": bayesian("char4"), "online": linear, "char5": characters}
    made = [lambda name=name, make=make: scratch.materialise(make().select("doc_id", F.lit(name).alias("feature"), "variety", "value"), f"scores-{name}") for name, make in families.items()]
    return reduce(DataFrame.unionByName, scratch.together(spark, *made, lambda: scratch.materialise(words(), "scores-words")))


def features(spark, sf) -> tuple[DataFrame, list[str]]:
    def make():
        inst = t.instances(spark, sf).filter("split <> 'train'")
        stats = tx.instance_stats(inst)
        gold = inst.select("doc_id", F.col("variety").alias("gold"))
        wide = stack.feature_table(long_scores(spark, sf), stats, gold, FEATURES, V).join(inst.select("doc_id", "split"), "doc_id")
        wide = scratch.materialise(wide, "features")
        return wide, [c for c in wide.columns if c not in ("doc_id", "gold", "split")]

    return _once(spark, sf, "features", make)


@query("feature_table")
def feature_table(spark, sf):
    return features(spark, sf)[0]


@query("online_linear")
def online_linear(spark, sf):
    """Predictions of the online learner on the test split."""
    inst = t.instances(spark, sf)
    weights = online.fit_online(inst.filter("split = 'train'"), V, grams=ONLINE)
    test = inst.filter("split = 'test'")
    scores = online.score_online(test, weights, V, grams=ONLINE)
    return scores.groupBy("doc_id").agg(F.max(F.struct("s", "variety")).alias("b")).select("doc_id", F.col("b.variety").alias("pred")).join(test.select("doc_id", F.col("variety").alias("gold")), "doc_id")


def _dev_test(spark, sf):
    table, columns = features(spark, sf)
    return table.filter("split = 'dev'"), table.filter("split = 'test'"), columns


def _selected(spark, sf) -> list[str]:
    def make():
        dev, _, columns = _dev_test(spark, sf)
        return stack.select_features(stack.relevance_linear(dev, columns, V), stack.relevance_forest(dev, columns, V))

    return _once(spark, sf, "selected", make)


@query("forest_run1")
def forest_run1(spark, sf):
    """Run 1: a forest on all features, fitted on dev, applied to test."""
    dev, test, columns = _dev_test(spark, sf)
    return stack.run_forest(dev, test, columns)


@query("forest_run2")
def forest_run2(spark, sf):
    """Run 2: a larger forest on the features that a relevance test selects."""
    dev, test, _ = _dev_test(spark, sf)
    return stack.run_forest(dev, test, _selected(spark, sf), trees=40)


@query("boosting_run3")
def boosting_run3(spark, sf):
    """Run 3: gradient boosting."""
    dev, test, columns = _dev_test(spark, sf)
    return stack.run_boosting(dev, test, columns)


def _compared(preds: DataFrame) -> DataFrame:
    return measures.accuracy(preds).select("accuracy")


@query("composite_runs")
def composite_runs(spark, sf):
    """The runs and the baselines with accuracy on test, rank and difference to the count baseline."""
    features(spark, sf)
    run1, run2, run3 = scratch.together(spark, *[partial(run, spark, sf) for run in (forest_run1, forest_run2, boosting_run3)])
    runs = [("reference", _bayes_preds(spark, sf, "char4")), ("run1", run1), ("run2", run2), ("run3", run3), ("proposed", _bayes_preds(spark, sf, "subword"))]
    out = reduce(DataFrame.unionByName, [_compared(p).withColumn("run", F.lit(name)) for name, p in runs])
    return measures.compare_runs(scratch.materialise(out, "runs"), "reference")


@query("relevance")
def relevance(spark, sf):
    """Linear-model p-values and forest importances of every feature for every variety, on dev, with codes."""
    dev, _, columns = _dev_test(spark, sf)
    return stack.relevance_table(spark, stack.relevance_linear(dev, columns, V), stack.relevance_forest(dev, columns, V))


@query("cv_accuracy")
def cv_accuracy(spark, sf, folds: int = 10):
    """Cross-validated accuracy of the forest on dev, by hash folds, beside its accuracy on test."""
    dev, test, columns = _dev_test(spark, sf)
    fold = F.pmod(F.xxhash64("doc_id"), F.lit(folds))
    parts = [("test", dev, test), *[(f"fold{k}", dev.filter(fold != k), dev.filter(fold == k)) for k in range(folds)]]
    runs = scratch.together(spark, *[partial(stack.run_forest, fitted, asked, columns) for _, fitted, asked in parts])
    return reduce(DataFrame.unionByName, [_compared(p).withColumn("part", F.lit(name)) for (name, *_), p in zip(parts, runs, strict=True)])


@query("components")
def components(spark, sf):
    """Each score family alone on test: the best variety by its own arg-max or arg-min."""
    scores, _ = features(spark, sf)
    rows = F.explode(F.array(*[F.struct(F.lit(f).alias("feature"), F.lit(v).alias("variety"), (-F.col(f"{f}_{v}") if f in ("word2", "word3", "word4", "char5") else F.col(f"{f}_{v}")).alias("s")) for f in FEATURES for v in V])).alias("x")
    long = scores.filter("split = 'test'").select("doc_id", "gold", rows).select("doc_id", "gold", "x.*")
    best = long.groupBy("feature", "doc_id", "gold").agg(F.max(F.struct("s", "variety")).alias("b")).select("feature", "gold", F.col("b.variety").alias("pred"))
    return measures.accuracy(best, "feature")


@query("leave_one_out")
def leave_one_out(spark, sf):
    """The forest on all features, and without each score family, on test."""
    dev, test, columns = _dev_test(spark, sf)
    left = {f: [c for c in columns if not f or not c.startswith(f"{f}_")] for f in ["", *FEATURES]}
    runs = scratch.together(spark, *[partial(stack.run_forest, dev, test, own) for own in left.values()])
    return reduce(DataFrame.unionByName, [measures.accuracy(p).withColumn("without", F.lit(f or "none")) for f, p in zip(left, runs, strict=True)])


@query("confusion_composite")
def confusion_composite(spark, sf):
    """Who is taken for whom by run 3."""
    return measures.confusion(boosting_run3(spark, sf), V)


@query("web_augmentation")
def web_augmentation(spark, sf):
    """Accuracy on test of the count model of documents, and of documents with stripped pages."""
    inst = t.instances(spark, sf)
    train, test = inst.filter("split = 'train'"), inst.filter("split = 'test'")
    web = t.web_instances(spark, sf)
    gold = test.select("doc_id", F.col("variety").alias("gold"))
    own = bayes.fit_nb(bayes.counts(tx.grams(train, "char", 4, 4)), train.select("doc_id", "variety"))
    more = bayes.fit_nb(bayes.counts(tx.grams(web, "char", 4, 4)), web.select("doc_id", "variety"))
    out = None
    for name, model in (("documents", own), ("documents and pages", bayes.add_models(own, more)), ("pages", more)):
        p = bayes.nb_decide(bayes.nb_scores(*model, bayes.counts(tx.grams(test, "char", 4, 4)), 1.0, test)).join(gold, "doc_id")
        one = measures.accuracy(p).withColumn("train", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query("tune_grid")
def tune_grid(spark, sf):
    inst = t.instances(spark, sf)
    grid = [{}, {"min_len": 3}, {"min_len": 4}, {"min_len": 6}, {"max_affix": 1}, {"max_affix": 3}, {"max_affix": 4}, {"min_count": 2}, {"low": 0.1, "high": 0.999}]
    return morph.tune(inst.filter("split = 'train'"), inst.filter("split = 'dev'"), grid, V, t.FAMILIES)


@query("direction_ablation", m._with(*m.MORPH, *[f"{n} AS (WITH {m.seg_sql(m.DEV_TYPES, direction=n)}, {m.COV} SELECT '{n}' AS direction, * FROM cov)" for n in ("forward", "backward", "both")], final="SELECT direction, variety, target, hits, total FROM forward UNION ALL SELECT direction, variety, target, hits, total FROM backward UNION ALL SELECT direction, variety, target, hits, total FROM \"both\"").replace("both AS (WITH", '"both" AS (WITH'))
def direction_ablation(spark, sf):
    out = None
    for d in ("forward", "backward", "both"):
        one = m._coverage(spark, sf, direction=d).withColumn("direction", F.lit(d))
        out = one if out is None else out.unionByName(one)
    return out


def _curve_sql() -> str:
    parts = []
    for name, digits in (("1/16", "0"), ("1/4", "0123"), ("1", "0123456789")):
        rule = f"split = 'train' AND doc_id IN (SELECT doc_id FROM inst WHERE substr(md5(text), 1, 1) IN ({', '.join(repr(d) for d in digits)}))"
        each = m._with(m.lex_sql(where=rule), m.cand_sql(), m.kept_sql(), m.seg_sql(m.DEV_TYPES), m.shares_sql("SELECT doc_id, pos // 3 AS part, tok, count(*) AS c FROM tok WHERE split = 'dev' AND length(tok) >= 5 GROUP BY ALL", "doc_id, part"),
                       "gold AS (SELECT DISTINCT doc_id, pos // 3 AS part, variety AS gold FROM tok WHERE split = 'dev')", final=f"SELECT '{name}' AS train, count(*) AS instances, count(*) FILTER (WHERE pred = gold) AS \"right\", {m.MICRO.format('count(*) FILTER (WHERE pred = gold)', 'count(*)')} AS accuracy FROM gold LEFT JOIN preds USING (doc_id, part)")
        parts.append(f"SELECT * FROM ({each})")
    return m._with(*m.BASE, final=" UNION ALL ".join(parts))


@query("learning_curve", _curve_sql())
def learning_curve(spark, sf):
    """Decision rate and accuracy on excerpts of three tokens, by the share of the training split (sixteenths of its digests)."""
    out = None
    for name, digits in (("1/16", "0"), ("1/4", "0123"), ("1", "0123456789")):
        rule = f"split = 'train' and substring(md5(text), 1, 1) in ({', '.join(repr(d) for d in digits)})"
        one = measures.accuracy(m._excerpt_preds(spark, sf, 3, 2, rule)).withColumn("train", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


def _two_way(spark, sf, docs: DataFrame) -> DataFrame:
    train, test = docs.filter("split = 'train'"), docs.filter("split <> 'train'")
    kinds = [r[0] for r in docs.select("variety").distinct().orderBy("variety").collect()]  # two
    lexicon = morph.build_lexicon(train)
    affixes = morph.keep_top_share(morph.affix_candidates(lexicon))
    types = tx.candidates(test)
    gold = test.select("doc_id", F.col("variety").alias("gold"))
    out = None
    for name, repeats in (("unigram", None), ("morph", 2)):
        known = morph.segment(types.select("tok").distinct(), lexicon, affixes, kinds, repeats=repeats)
        p = morph.decide_strict(morph.known_share(types, known, kinds, docs=gold)).join(gold, "doc_id")
        one = p.groupBy("gold").agg(F.count("*").alias("instances"), F.count("pred").alias("decided"), F.count_if(F.col("pred") == F.col("gold")).alias("right")).withColumn("method", F.lit(name))
        out = one if out is None else out.unionByName(one)
    model = bayes.fit_nb(bayes.counts(tx.grams(train, "char", 4, 4)), train.select("doc_id", "variety"))
    nb = bayes.nb_decide(bayes.nb_scores(*model, bayes.counts(tx.grams(test, "char", 4, 4)), 1.0, test)).join(gold, "doc_id")
    return out.unionByName(nb.groupBy("gold").agg(F.count("*").alias("instances"), F.count("pred").alias("decided"), F.count_if(F.col("pred") == F.col("gold")).alias("right")).withColumn("method", F.lit("char4 NB")))


def _two_way_sql(docs: str) -> str:
    """docs: ins2(doc_id, text, variety, split), two varieties."""
    lists = r"lists AS (SELECT doc_id, variety, split, regexp_extract_all(lower(text), '\p{L}+') AS l FROM ins2)"
    types = "SELECT DISTINCT tok FROM tok WHERE split <> 'train' AND length(tok) >= 5"
    rest = "SELECT doc_id FROM ins2 WHERE split <> 'train'"
    each = "SELECT doc_id, tok, count(*) AS c FROM tok WHERE split <> 'train' AND length(tok) >= 5 GROUP BY ALL"
    final = "count(*) AS instances, count(pred) AS decided, count(*) FILTER (WHERE pred = gold) AS \"right\""
    parts = []
    for name, repeats in (("unigram", None), ("morph", 2)):
        parts.append(f"SELECT * FROM (WITH {m.seg_sql(types, repeats)}, {m.shares_sql(each, docs=rest)} SELECT i.variety AS gold, '{name}' AS method, {final.replace('pred = gold', 'pred = i.variety')} FROM ins2 i JOIN preds USING (doc_id) GROUP BY i.variety)")
    grams = m.cgram_sql(4, 4).replace("FROM inst)", "FROM ins2)")
    nb = [x.replace("FROM inst ", "FROM ins2 ") for x in m.nb_sql((), "count", 1.0, on="split <> 'train'")]
    parts.append(f"SELECT * FROM (WITH {grams}, {', '.join(nb)} SELECT gold, 'char4 NB' AS method, {final} FROM nb GROUP BY gold)")
    return m._with(m.INST, docs, lists, m.TOK, m.lex_sql(), m.cand_sql(), m.kept_sql(), final=" UNION ALL ".join(parts))


NEAR = r"ins2 AS (SELECT doc_id, CASE WHEN doc_id % 2 = 0 THEN 'x' ELSE 'y' END AS variety, split, array_to_string(list_transform(regexp_extract_all(lower(text), '\p{L}+'), lambda w: CASE WHEN doc_id % 2 = 1 AND w LIKE '%tion' AND substr(md5(w), 1, 1) <= '7' THEN regexp_replace(w, 'tion$', 'cion') ELSE w END), ' ') AS text FROM inst WHERE variety = 'en')"
PARITY = r"ins2 AS (SELECT i.doc_id, i.text, 's' || CAST(CAST(regexp_extract(source, '(\d+)', 1) AS INTEGER) % 2 AS VARCHAR) AS variety, split FROM inst i JOIN documents d USING (doc_id) WHERE variety = 'en')"


@query("near_varieties", _two_way_sql(NEAR))
def near_varieties(spark, sf):
    """Two artificial varieties that differ in one ending: who tells them apart."""
    return _two_way(spark, sf, t.near_varieties(t.instances(spark, sf)))


@query("null_control", _two_way_sql(PARITY))
def null_control(spark, sf):
    """Labels without relation to the text: nobody should win."""
    return _two_way(spark, sf, t.null_labels(t.instances(spark, sf), t.table(spark, sf, "documents")))


def _labels_sql() -> str:
    parts = []
    for name in ("quality", "toxic"):
        of = f"insl AS (SELECT i.doc_id, CAST(CAST({name} AS BIGINT) AS VARCHAR) AS variety, i.split FROM inst i JOIN labels USING (doc_id) WHERE {name} IS NOT NULL)"
        grams = "grams AS (SELECT l.doc_id, l.variety, l.split, tok AS g, count(*) AS c FROM tok JOIN insl l USING (doc_id) GROUP BY ALL)"
        nb = [x.replace("FROM inst ", "FROM insl ") for x in m.nb_sql((), "count", 1.0, on="split <> 'train'")]
        parts.append("SELECT * FROM (" + m._with(of, grams, *nb, final=f"SELECT '{name}' AS label, count(*) AS instances, count(*) FILTER (WHERE pred = gold) AS \"right\", {m.MICRO.format('count(*) FILTER (WHERE pred = gold)', 'count(*)')} AS accuracy FROM nb") + ")")
    return m._with(*m.BASE, final=" UNION ALL ".join(parts))


@query("labels_transfer", _labels_sql())
def labels_transfer(spark, sf):
    """The count model on other labels of the documents: quality and toxicity."""
    inst = t.instances(spark, sf)
    marks = t.table(spark, sf, "labels")
    out = None
    for name in ("quality", "toxic"):
        docs = inst.drop("variety").join(marks.filter(f"{name} is not null").select("doc_id", F.col(name).cast("string").alias("variety")).dropDuplicates(["doc_id"]), "doc_id")
        train, test = docs.filter("split = 'train'"), docs.filter("split <> 'train'")
        model = bayes.fit_nb(bayes.counts(tx.grams(train, "word", 1, 1)), train.select("doc_id", "variety"))
        p = bayes.nb_decide(bayes.nb_scores(*model, bayes.counts(tx.grams(test, "word", 1, 1)), 1.0, test)).join(test.select("doc_id", F.col("variety").alias("gold")), "doc_id")
        one = measures.accuracy(p).withColumn("label", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


@query("turns", m._with(*m.BASE, m.lex_sql(), "tt AS (SELECT conv_id, turn, tok, count(*) AS c FROM (SELECT conv_id, turn, unnest(regexp_extract_all(lower(text), '\\p{L}+')) AS tok FROM conversations) WHERE length(tok) >= 5 GROUP BY ALL)", m.seg_sql("SELECT DISTINCT tok FROM tt", None), m.shares_sql("SELECT * FROM tt", "conv_id, turn", "SELECT conv_id, turn FROM conversations"),
       "votes AS (SELECT conv_id, pred, count(*) AS n FROM preds WHERE pred IS NOT NULL GROUP BY ALL)", "top AS (SELECT conv_id, arg_max(pred, (n, pred)) AS conversation FROM votes GROUP BY conv_id)", final="SELECT conv_id, turn, pred, conversation FROM preds LEFT JOIN top USING (conv_id)"))
def turns(spark, sf):
    """The language of each turn of a conversation by dictionary, and the majority over the turns that are decided."""
    lexicon = m.parts_of(spark, sf)[3]
    talk = t.table(spark, sf, "conversations").select(F.col("conv_id").alias("doc_id"), "turn", "text")
    types = tx.candidates(talk, keys=("doc_id", "turn"))
    known = morph.segment(types.select("tok").distinct(), lexicon, None, V, repeats=None)
    p = morph.decide_strict(morph.known_share(types, known, V, ("doc_id", "turn"), talk), ("doc_id", "turn"))
    counts = p.groupBy("doc_id", "pred").agg(F.count("*").alias("n"))
    best = counts.filter("pred is not null").groupBy("doc_id").agg(F.max(F.struct("n", "pred")).alias("b"))
    return p.join(best, "doc_id", "left").select(F.col("doc_id").alias("conv_id"), "turn", "pred", F.col("b.pred").alias("conversation"))


@query("page_blocks")
def page_blocks(spark, sf):
    """Navigation, advertisements and articles of pages scored apart by dictionary."""
    lexicon = m.parts_of(spark, sf)[3]
    blocks = t.page_blocks(spark, sf).select(F.col("page_id").alias("doc_id"), "block", "text", F.col("variety").alias("gold"))
    types = tx.candidates(blocks, keys=("doc_id", "block"))
    known = morph.segment(types.select("tok").distinct(), lexicon, None, V, repeats=None)
    p = morph.decide_strict(morph.known_share(types, known, V, ("doc_id", "block"), blocks), ("doc_id", "block")).join(blocks.select("doc_id", "block", "gold"), ["doc_id", "block"])
    return measures.accuracy(p, "block")


#: The worked tokens with their dictionaries, affixes and verdicts.
EXAMPLES = [("cantalapiedra", ["canta", "piedra"], ["la"], True), ("especialemente", ["especial", "mente"], ["e"], True), ("especialemente", ["especial", "mente"], ["x"], False), ("abdul_rahman", ["abdul", "rahman"], ["x"], False), ("abdul_rahman", ["abdul", "rahman"], ["_"], True), ("mempertanyakan", ["mempe", "tanyakan"], ["r"], True), ("mempertanyakan", ["tanyakan"], ["r"], False), ("mempengerusikan", ["pengerusi"], ["mem", "kan"], False)]


@query("worked_examples")
def worked_examples(spark, sf):
    """Each worked token against its own dictionary, with the pieces found."""
    names = [f"e{i}" for i in range(len(EXAMPLES))]
    lexicon = spark.createDataFrame([(n, w, 1) for n, e in zip(names, EXAMPLES, strict=True) for w in e[1]], "variety string, word string, n long")
    affixes = spark.createDataFrame([(n, a) for n, e in zip(names, EXAMPLES, strict=True) for a in e[2] if len(a) <= 2], "variety string, affix string")
    asked = spark.createDataFrame([(n, e[0], e[3]) for n, e in zip(names, EXAMPLES, strict=True)], "variety string, tok string, expected boolean")
    found = morph.segment(asked.select("tok").distinct(), lexicon, affixes, names, explain=True)
    return asked.join(found, ["variety", "tok"], "left").select("variety", "tok", "expected", F.coalesce("known", F.lit(False)).alias("known"), "pieces")
