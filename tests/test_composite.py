from subtoken.plans import workloads


def test_composite_has_every_score_family(spark, sf):
    scores = workloads.long_scores(spark, sf)
    got = {r.feature for r in scores.select("feature").distinct().collect()}
    assert got == set(workloads.FEATURES) >= {"word2", "word3", "word4", "subword", "char4"}


def test_codes_of_the_bands(spark):
    from pyspark.sql import functions as F

    from subtoken.operators import measures

    df = spark.createDataFrame([(0.0005, 0.95), (0.005, 0.7), (0.03, 0.5), (0.07, 0.3), (0.5, 0.1)], "p double, x double")
    got = [tuple(r) for r in df.select(measures.p_code(F.col("p")), measures.imp_code(F.col("x"))).collect()]
    assert got == [("***", "***"), ("**", "**"), ("*", "*"), (".", "."), ("", "")]


def test_missing_features_are_marked(spark):
    from subtoken.operators import stack

    gold = spark.createDataFrame([(1, "x"), (2, "y")], "doc_id long, gold string")
    stats = spark.createDataFrame([(1, 10), (2, 20)], "doc_id long, n_chars long")
    scores = spark.createDataFrame([(1, "f", "x", 0.5), (1, "f", "y", 0.25)], "doc_id long, feature string, variety string, value double")
    got = {r.doc_id: (r.f_x, r.f_y, r.f_missing, r.n_chars) for r in stack.feature_table(scores, stats, gold, ["f"], ["x", "y"]).collect()}
    assert got == {1: (0.5, 0.25, 0.0, 10.0), 2: (0.0, 0.0, 1.0, 20.0)}


def test_documents_without_candidates_are_undecided(spark):
    from subtoken.functions import text as tx
    from subtoken.operators import morph

    docs = spark.createDataFrame([(1, "known words"), (2, "a b c"), (3, "")], "doc_id long, text string")
    known = spark.createDataFrame([("known", "x")], "tok string, variety string")
    scores = morph.known_share(tx.candidates(docs), known, ["x", "y"], docs=docs)
    got = {r.doc_id: (r.pred, r.top) for r in morph.decide_strict(scores).collect()}
    assert got == {1: ("x", 1), 2: (None, 0), 3: (None, 0)}


def test_linear_classifier_learns(spark):
    from subtoken.operators import linear

    rows = [(i, f"aaa bbb ccc {i}" if i % 2 else f"xxx yyy zzz {i}", "a" if i % 2 else "x") for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id long, text string, variety string")
    got = linear.label_linear(df.filter("doc_id < 40"), df.filter("doc_id >= 40"), 2, 3, bits=10, rounds=10)
    assert all(r.pred == r.gold for r in got.collect())


def test_runs_are_compared_with_models_that_the_features_have(spark, sf, monkeypatch):
    from subtoken.plans import methods

    made, score = [], methods.nb_score
    monkeypatch.setattr(workloads, "_memo", {})
    monkeypatch.setattr(workloads, "_selected", lambda spark, sf: workloads.features(spark, sf)[1])  # dev of the smallest tables has fewer rows than the linear test has columns
    monkeypatch.setattr(methods, "nb_score", lambda train, kind: made.append(kind) or score(train, kind))
    got = {r.run: r.accuracy for r in workloads.composite_runs(spark, sf).collect()}
    assert sorted(made) == ["char4", "subword"]
    for run, kind in (("reference", "char4"), ("proposed", "subword")):
        preds = methods.nb_preds(spark, sf, kind).collect()
        assert got[run] == round(1e6 * sum(r.pred == r.gold for r in preds) / len(preds))
