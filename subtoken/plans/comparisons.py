"""Comparisons between methods and variants of them: three systems inside families, kinds of n-grams, dictionaries and marks, trivial and linear baselines."""

from __future__ import annotations

from pyspark.sql import functions as F

from subtoken.functions import text as tx
from subtoken.operators import bayes, linear, measures, morph
from subtoken.plans import methods as m
from subtoken.plans.register import query
from subtoken.sources import tables as t

V = t.VARIETIES
#: An excerpt's number: its document's, then its place there.
PARTS = 1_000_000

# --- precision inside families, of three systems

EXCERPT = "SELECT doc_id, pos // 3 AS part, tok, count(*) AS c FROM tok WHERE split = 'dev' AND length(tok) >= 5 GROUP BY ALL"
GOLD = "gold AS (SELECT DISTINCT doc_id, pos // 3 AS part, variety AS gold FROM tok WHERE split = 'dev')"
SAME = f"{m.FAMILY.format('variety')} = {m.FAMILY.format('gold')}"
PPV = f"pred, count(*) AS decided, count(*) FILTER (WHERE pred = gold) AS \"right\", {m.MICRO.format('count(*) FILTER (WHERE pred = gold)', 'count(*)')} AS ppv"


def _strict_sql(name: str, repeats: int | None) -> str:
    own = f"own AS (SELECT s.doc_id, s.part, variety, hits, gold FROM scores s JOIN gold USING (doc_id, part) WHERE {SAME})"
    top = "best AS (SELECT *, max(hits) OVER (PARTITION BY doc_id, part) AS most FROM own)"
    say = "said AS (SELECT doc_id, part, max(gold) AS gold, CASE WHEN max(most) > 0 AND count(*) FILTER (WHERE hits = most) = 1 THEN max(variety) FILTER (WHERE hits = most) END AS pred FROM best GROUP BY doc_id, part)"
    return f"{name} AS (WITH {m.seg_sql(m.DEV_TYPES, repeats)}, {m.shares_sql(EXCERPT, 'doc_id, part')}, {GOLD}, {own}, {top}, {say} SELECT '{name}' AS system, {PPV} FROM said WHERE pred IS NOT NULL GROUP BY pred)"


def _bayes_sql(name: str) -> str:
    number = f"doc_id * {PARTS} + pos // 3"
    insx = f"insx AS (SELECT doc_id, variety, split FROM inst WHERE split = 'train' UNION ALL SELECT DISTINCT {number}, variety, split FROM tok WHERE split = 'dev')"
    grams = f"grams AS (SELECT doc_id, variety, split, tok AS g, count(*) AS c FROM tok WHERE split = 'train' GROUP BY ALL UNION ALL SELECT {number}, variety, split, tok, count(*) FROM tok WHERE split = 'dev' GROUP BY ALL)"
    parts = [insx, grams, *(x.replace("FROM inst ", "FROM insx ") for x in m.nb_sql((), "count", 1.0, on="split = 'dev'")[:-1])]
    best = f"said AS (SELECT doc_id, gold, variety AS pred, row_number() OVER (PARTITION BY doc_id ORDER BY s DESC, variety) AS k FROM sc WHERE {SAME})"
    return f"{name} AS (WITH {', '.join(parts)}, {best} SELECT '{name}' AS system, {PPV} FROM said WHERE k = 1 GROUP BY pred)"


@query("precision_three", m._with(*m.MORPH, _strict_sql("unigram", None), _strict_sql("morph", 2), _bayes_sql("words"), final="SELECT * FROM unigram UNION ALL SELECT * FROM morph UNION ALL SELECT * FROM words"))
def precision_three(spark, sf):
    """Dictionary, criterion and word-count naive Bayes on excerpts of three tokens, each judged among the varieties of its own family."""
    inst, train, dev, _, _ = m.parts_of(spark, sf)
    parts = t.excerpts(tx.tokenize(dev), 3).withColumn("doc_id", F.col("doc_id") * PARTS + F.col("part"))
    gold = parts.select("doc_id", F.col("variety").alias("gold")).distinct()
    types = parts.filter(F.length("tok") >= 5).groupBy("doc_id", "tok").agg(F.count("*").alias("c"))
    same = t.family_of(F.col("variety")) == t.family_of(F.col("gold"))
    said = {}
    for name, repeats in (("unigram", None), ("morph", 2)):
        scores = morph.known_share(types, m.known_on_dev(spark, sf, repeats=repeats), V, docs=gold).join(gold, "doc_id")
        said[name] = morph.decide_strict(scores.filter(same))
    model = bayes.fit_nb(bayes.counts(tx.grams(train, "word", 1, 1)), train.select("doc_id", "variety"))
    own = parts.groupBy("doc_id", F.col("tok").alias("g")).agg(F.count("*").alias("c"))
    scores = bayes.nb_scores(*model, bayes.counts(own), 1.0, gold).join(gold, "doc_id")
    said["words"] = bayes.nb_decide(scores.filter(same))
    out = None
    for name, p in said.items():
        one = measures.precision_decided(p.join(gold, "doc_id")).withColumn("system", F.lit(name))
        out = one if out is None else out.unionByName(one)
    return out


# --- variants of the subword and word models

PLAIN = f"translate(lower(text), '{tx.ACCENTS[0]}', '{tx.ACCENTS[1]}')"
UNION = (*m.BASE, m.WORDS1.replace("grams AS", "wgrams AS"), m.cgram_sql(2, 3).replace("grams AS", "cgrams AS"), "grams AS (SELECT doc_id, variety, split, '0' || chr(1) || g AS g, c FROM wgrams UNION ALL SELECT doc_id, variety, split, '1' || chr(1) || g, c FROM cgrams)")
INSIDE = (*m.BASE, "grams AS (SELECT doc_id, variety, split, substr(tok, i, 3) AS g, count(*) AS c FROM (SELECT *, unnest(range(1, length(tok) - 1)) AS i FROM tok) GROUP BY ALL)")
EACH = lambda text: (m.INST, f"lists AS (SELECT doc_id, variety, split, regexp_extract_all({text}, '\\p{{L}}+') AS l FROM inst)", m.TOK, m.WORDS1)
m.GRAMS |= {
    "union": (UNION, lambda d: tx.union_grams(tx.grams(d, "word", 1, 1), tx.grams(d, "char", 2, 3)), "tfidf", 0.005),
    "inside": (INSIDE, lambda d: tx.grams(d, "char", 3, 3, scope="word"), "count", 1.0),
    "plain": (EACH(PLAIN), lambda d: tx.grams(d, "word", 1, 1, strip_accents=True), "count", 1.0),
    "cased": (EACH("text"), lambda d: tx.grams(d, "word", 1, 1, lower=False), "count", 1.0),
}
m.BLOCKS["union"] = (2, 3, True)
for _alpha in (0.005, 0.1, 10.0):
    m.GRAMS[f"word_a{_alpha:g}"] = (*m.GRAMS["word"][:3], _alpha)
for _kind in ("union", "inside", "plain", "cased", "word_a0.005", "word_a0.1", "word_a10"):
    m._nb_query(f"nb_{_kind.replace('.', '_')}_pred", _kind)


# --- naive Bayes on short excerpts

@query("decision_rate_nb_3", m._with(*m.BASE, _bayes_sql("words").replace(f" WHERE {SAME})", ")").replace(f"{PPV} FROM said WHERE k = 1 GROUP BY pred", f"gold, count(*) AS instances, count(*) AS decided, count(*) FILTER (WHERE pred = gold) AS \"right\", 1000000 AS rate FROM said WHERE k = 1 GROUP BY gold"), final="SELECT gold, instances, decided, \"right\", CAST(rate AS BIGINT) AS rate FROM words"))
def decision_rate_nb_3(spark, sf):
    """Word-count naive Bayes on excerpts of three tokens: it always decides."""
    inst, train, dev, _, _ = m.parts_of(spark, sf)
    parts = t.excerpts(tx.tokenize(dev), 3).withColumn("doc_id", F.col("doc_id") * PARTS + F.col("part"))
    gold = parts.select("doc_id", F.col("variety").alias("gold")).distinct()
    model = bayes.fit_nb(bayes.counts(tx.grams(train, "word", 1, 1)), train.select("doc_id", "variety"))
    own = parts.groupBy("doc_id", F.col("tok").alias("g")).agg(F.count("*").alias("c"))
    p = bayes.nb_decide(bayes.nb_scores(*model, bayes.counts(own), 1.0, gold)).join(gold, "doc_id")
    return p.groupBy("gold").agg(F.count("*").alias("instances"), F.count("pred").alias("decided"), F.count_if(F.col("pred") == F.col("gold")).alias("right"), measures.micro(F.count("pred"), F.count("*")).alias("rate"))


# --- dictionaries within bounds, marks as affixes, the score as a sparse feature


@query("lexicon_bounds", m._with(*m.BASE, final="SELECT variety, count(*) AS words, CAST(sum(n) AS BIGINT) AS occurrences FROM (SELECT variety, tok, count(*) AS n FROM tok WHERE split = 'train' AND length(tok) BETWEEN 5 AND 9 GROUP BY ALL HAVING count(*) BETWEEN 2 AND 50) GROUP BY ALL"))
def lexicon_bounds(spark, sf):
    """Dictionaries of words of five to nine letters that occur two to fifty times."""
    lexicon = morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'"), max_len=9, min_count=2, max_count=50)
    return lexicon.groupBy("variety").agg(F.count("*").alias("words"), F.sum("n").alias("occurrences"))


MARKS = ["_", "-", "'"]
JOINED = r"\p{L}+(?:[_'-]\p{L}+)*"
MARKED = m.kept_sql().replace("aff AS (", "plain AS (") + ", aff AS (SELECT variety, affix FROM plain UNION SELECT variety, mark FROM (SELECT DISTINCT variety FROM lex), (SELECT unnest(['_', '-', chr(39)]) AS mark))"


@query("segment_marks", m._with(*m.BASE, m.lex_sql(), m.cand_sql(), MARKED, m.seg_sql("SELECT DISTINCT tok FROM (SELECT unnest(regexp_extract_all(lower(text), '" + JOINED.replace("'", "''") + "')) AS tok FROM inst WHERE split <> 'train') WHERE length(tok) >= 5"), final="SELECT variety, tok, true AS known FROM known"))
def segment_marks(spark, sf):
    """Tokens joined by marks, segmented with the marks admitted as affixes."""
    inst, _, _, lexicon, affixes = m.parts_of(spark, sf)
    rest = inst.filter("split <> 'train'").select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit(JOINED), F.lit(0))).alias("tok"))
    types = rest.filter(F.length("tok") >= 5).distinct()
    return morph.segment(types, lexicon, morph.with_punctuation(affixes, MARKS, V), V).select("variety", "tok", "known")


@query("sparse_feature", m._with(*m.MORPH, m.seg_sql(m.DEV_TYPES), m.shares_sql(EXCERPT, "doc_id, part", "SELECT doc_id, pos // 3 AS part FROM tok WHERE split = 'dev'"), final=f"SELECT CAST(doc_id * {PARTS} + part AS BIGINT) AS doc_id, variety, pred IS NOT NULL AS decided, CASE WHEN pred IS NULL THEN 0 ELSE {m.MICRO.format('hits', 'cands')} END AS \"value\" FROM scores JOIN preds USING (doc_id, part)"))
def sparse_feature(spark, sf):
    """The criterion's score of excerpts as a feature: zero, and marked so, where it doesn't decide. In millionths."""
    _, _, dev, _, _ = m.parts_of(spark, sf)
    parts = t.excerpts(tx.tokenize(dev), 3).withColumn("doc_id", F.col("doc_id") * PARTS + F.col("part"))
    types = parts.filter(F.length("tok") >= 5).groupBy("doc_id", "tok").agg(F.count("*").alias("c"))
    scores = morph.known_share(types, m.known_on_dev(spark, sf), V, docs=parts.select("doc_id"))
    out = morph.sparse_feature(scores, morph.decide_strict(scores))
    return out.select("doc_id", "variety", "decided", F.round(F.col("value") * 1e6).cast("long").alias("value"))


# --- trivial and linear baselines, cost


@query("majority_pred", m._with(m.INST, "top AS (SELECT variety FROM inst WHERE split = 'train' GROUP BY variety ORDER BY count(*) DESC, variety LIMIT 1)", final="SELECT doc_id, i.variety AS gold, top.variety AS pred FROM inst i, top WHERE split = 'test'"))
def majority_pred(spark, sf):
    inst = t.instances(spark, sf)
    most = bayes.majority(inst.filter("split = 'train'").select("variety"))
    return inst.filter("split = 'test'").select("doc_id", F.col("variety").alias("gold"), F.lit(most).alias("pred"))


@query("linear_ngrams_pred")
def linear_ngrams_pred(spark, sf):
    """A discriminative linear classifier on hashed character n-grams."""
    inst = t.instances(spark, sf)
    return linear.label_linear(inst.filter("split = 'train'"), inst.filter("split = 'test'"), 2, 4)


@query("method_cost")
def method_cost(spark, sf):
    """Rows, seconds and exchanges of labelling the test split by each method."""
    made = {"word counts": lambda: m.nb_preds(spark, sf, "word"), "char-4 counts": lambda: m.nb_preds(spark, sf, "char4"), "criterion": lambda: m.decide_strict(spark, sf)}
    rows = [(name, int(c["rows"]), float(c["seconds"]), int(c["exchanges"])) for name, c in ((n, measures.observe_cost(f())) for n, f in made.items())]
    return spark.createDataFrame(rows, "method string, n long, seconds double, exchanges long")
