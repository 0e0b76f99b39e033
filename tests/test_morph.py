"""Worked segmentations, invariants and strategies of the criterion."""

import math

import pytest

from subtoken.functions import text as tx
from subtoken.operators import bayes, kneser_ney, measures, morph
from subtoken.plans import workloads
from subtoken.sources import tables as t


def test_worked_examples(spark, sf):
    rows = workloads.worked_examples(spark, sf).collect()
    assert len(rows) == len(workloads.EXAMPLES)
    assert all(r.known == r.expected for r in rows)
    assert {r.pieces for r in rows if r.tok == "cantalapiedra"} == {"canta+la+piedra"}


@pytest.fixture(scope="module")
def model(spark, sf):
    inst = t.instances(spark, sf).cache()
    lexicon = morph.build_lexicon(inst.filter("split = 'train'")).cache()
    affixes = morph.keep_top_share(morph.affix_candidates(lexicon)).cache()
    types = tx.candidates(inst.filter("split = 'dev'")).select("tok").distinct().cache()
    return inst, lexicon, affixes, types


def pairs(df):
    return {(r.tok, r.variety) for r in df.collect()}


def test_strategies_agree_and_options_are_monotone(model):
    _, lexicon, affixes, types = model
    v = t.VARIETIES
    both = pairs(morph.segment(types, lexicon, affixes, v))
    assert both == pairs(morph.segment_broadcast(types, lexicon, affixes, v))
    none, zero = pairs(morph.segment(types, lexicon, affixes, v, repeats=None)), pairs(morph.segment(types, lexicon, affixes, v, repeats=0))
    forward, backward = pairs(morph.segment(types, lexicon, affixes, v, direction="forward")), pairs(morph.segment(types, lexicon, affixes, v, direction="backward"))
    assert none <= zero <= both and forward | backward <= both
    assert both <= pairs(morph.segment(types, lexicon, affixes, v, search="any"))


def test_pieces_make_up_the_token(model):
    _, lexicon, affixes, types = model
    words = {(r.variety, r.word) for r in lexicon.collect()}
    ends = {(r.variety, r.affix) for r in affixes.collect()}
    for r in morph.segment(types, lexicon, affixes, t.VARIETIES, explain=True).collect():
        pieces = r.pieces.split("+")
        assert "".join(pieces) == r.tok and 1 <= len(pieces) <= 4
        assert all((r.variety, p) in words or (r.variety, p) in ends for p in pieces)
        assert any((r.variety, p) in words for p in pieces)


def test_train_text_is_covered(model):
    inst, lexicon, affixes, _ = model
    train = inst.filter("split = 'train'")
    types = tx.candidates(train, keys=("variety",))
    known = morph.segment(types.select("tok").distinct(), lexicon, affixes, t.VARIETIES)
    assert all(r.hits == r.total for r in measures.coverage(types, known, t.VARIETIES).filter("variety = target").collect())


def test_kept_affixes_are_a_twentieth(model):
    _, lexicon, affixes, _ = model
    cands = {}
    for r in morph.affix_candidates(lexicon).collect():
        cands.setdefault(r.variety, set()).add(r.affix)
    kept = {}
    for r in affixes.collect():
        kept[r.variety] = kept.get(r.variety, 0) + 1
    assert kept == {v: math.ceil(len(a) * 0.05) for v, a in cands.items()}


def test_ties_and_zero_hits_are_undecided(spark):
    scores = spark.createDataFrame([(1, "x", 2, 4), (1, "y", 2, 4), (2, "x", 0, 3), (2, "y", 0, 3), (3, "x", 1, 3), (3, "y", 2, 3)], "doc_id long, variety string, hits long, cands long")
    assert {r.doc_id: r.pred for r in morph.decide_strict(scores).collect()} == {1: None, 2: None, 3: "y"}


def test_edge_texts_keep_their_row(spark, model):
    _, lexicon, affixes, _ = model
    docs = spark.createDataFrame([(1, ""), (2, "a"), (3, "!!! ###"), (4, "abc de"), (5, None), (6, "ß é ñ" * 3)], "doc_id long, text string")
    types = tx.candidates(docs)
    known = morph.segment(types.select("tok").distinct(), lexicon, affixes, t.VARIETIES)
    p = morph.decide_strict(morph.known_share(types, known, t.VARIETIES, docs=docs)).collect()
    assert len(p) == 6 and all(r.pred is None for r in p)


def test_metrics_by_hand(spark):
    rows = [("a", "a"), ("a", "a"), ("a", "b"), ("b", "b"), ("b", None), ("b", "a"), ("c", "c"), ("c", None), ("c", "c")]
    p = spark.createDataFrame(rows, "gold string, pred string")
    assert measures.accuracy(p).head().accuracy == 555556
    assert {r.pred: r.ppv for r in measures.precision_decided(p).collect()} == {"a": 666667, "b": 500000, "c": 1000000}
    assert measures.decision_rate(p).head().decided == 7
    f = {r.label: r.f1 for r in measures.class_report(p).collect()}
    assert f == {"a": 666667, "b": 400000, "c": 800000}


def test_naive_bayes_by_hand(spark):
    docs = spark.createDataFrame([(1, "aa bb", "x"), (2, "aa cc", "x"), (3, "bb dd", "y"), (4, "dd dd", "y")], "doc_id long, text string, variety string")
    model = bayes.fit_nb(bayes.counts(tx.grams(docs, "word", 1, 1)), docs.select("doc_id", "variety"))
    test = spark.createDataFrame([(9, "aa dd zz")], "doc_id long, text string")
    s = {r.variety: r.s for r in bayes.nb_scores(*model, bayes.counts(tx.grams(test, "word", 1, 1)), 1.0, test).collect()}
    assert abs(s["x"] - math.log(0.5 * 3 / 8 * 1 / 8)) < 1e-9
    assert abs(s["y"] - math.log(0.5 * 1 / 8 * 4 / 8)) < 1e-9


def test_kneser_ney_sums_to_one(spark):
    docs = spark.createDataFrame([("x", "a b a c a b"), ("x", "b c a b"), ("x", "c c a")], "variety string, text string")
    model, base = kneser_ney.fit_kn(docs, 2, "word", False)
    q0 = base.head().p
    rows = model.collect()
    p1 = {r.w: r.p for r in rows if r.m == 1 and r.w}
    assert abs(sum(p1.values()) + q0 - 1) < 1e-9
    for h in {tuple(r.h) for r in rows if r.m == 2}:
        seen = {r.w: r.p for r in rows if r.m == 2 and tuple(r.h) == h and r.w}
        back = next(r.p for r in rows if r.m == 2 and tuple(r.h) == h and r.w is None)
        assert abs(sum(seen.values()) + back * (1 - sum(p1[w] for w in seen)) - 1) < 1e-9


def test_no_cartesian_and_no_row_udf_in_the_scores(spark, sf):
    from subtoken.plans import methods

    plan = methods.known_share_scores(spark, sf)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BatchEvalPython" not in plan


def test_broadcast_beyond_its_size_is_a_join(model):
    _, lexicon, affixes, types = model
    small = morph.segment_broadcast(types, lexicon, affixes, t.VARIETIES)
    large = morph.segment_broadcast(types, lexicon, affixes, t.VARIETIES, most=10)
    assert "MapInPandas" in small._jdf.queryExecution().toString() and "MapInPandas" not in large._jdf.queryExecution().toString()
    assert pairs(small) == pairs(large)


def test_shared_workloads_follow_the_files(spark, tmp_path):
    from pyspark.sql import functions as F

    made = []
    for n in (1, 1, 2):
        if len(made) < 1 or n == 2:
            spark.range(n).withColumn("text", F.lit("x")).write.mode("overwrite").parquet(str(tmp_path / "documents.parquet"))
        workloads._once(spark, str(tmp_path), "probe", lambda n=n: made.append(n))
    assert made == [1, 2]
