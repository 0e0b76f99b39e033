import math
from collections import Counter

import numpy as np
import pytest

from subtoken.functions import text as tx
from subtoken.operators import bayes, gram_blocks

ROWS = [(1, "Aber ja", "x"), (2, "aber nein", "x"), (3, "yes BUT no", "y"), (4, "no no no", "y"), (5, "", "y"), (6, "\U0001f600é a", "x"), (7, "both of us", None)]


@pytest.mark.parametrize("words", [False, True])
@pytest.mark.parametrize("most", [1 << 20, 20])
def test_scores_are_those_of_the_relations(spark, most, words):
    docs = spark.createDataFrame(ROWS, "doc_id long, text string, variety string")
    test = spark.createDataFrame([(9, "Aber no"), (10, ""), (11, "中文"), (12, "\U0001f600é yes"), (13, "nein" * 200)], "doc_id long, text string")
    chars = lambda d: tx.grams(d, "char", 2, 4)
    grams = (lambda d: tx.union_grams(tx.grams(d, "word", 1, 1), chars(d))) if words else chars
    own = grams(docs)
    weights = bayes.idf(own, docs)
    model = bayes.fit_nb(bayes.tfidf(own, weights), docs.select("doc_id", "variety"))
    want = {(r.doc_id, r.variety): r.s for r in bayes.nb_scores(*model, bayes.tfidf(grams(test), weights), 0.005, test).collect()}
    blocks = gram_blocks.TfidfModel(docs, 2, 4, 0.005, most, words)
    assert len(blocks.slices) == 1 if most > 1000 else len(blocks.slices) > 1
    got = {(r.doc_id, r.variety): r.s for r in blocks.scores(test).collect()}
    assert got.keys() == want.keys()
    assert all(math.isclose(got[k], want[k], rel_tol=1e-9, abs_tol=1e-9) for k in want)


def test_names_are_the_distinct_grams():
    text = "ein kleines nein, ein käse \U0001f600"
    g, n = gram_blocks.counted(gram_blocks.names(text, 2, 7))
    want = Counter(text[i : i + k] for k in range(2, 8) for i in range(len(text) - k + 1))
    assert sorted(n.tolist()) == sorted(want.values())


@pytest.mark.parametrize("kind", ["subword", "union"])
def test_pairs_of_documents_and_grams_are_no_rows(spark, sf, kind):
    from subtoken.plans import catalog, methods

    assert f"nb_{kind}_pred" in catalog.QUERIES
    plan = methods.nb_preds(spark, sf, kind)._jdf.queryExecution().toString().lower()
    assert "mapinarrow" in plan and "explode(regexp" not in plan


@pytest.mark.parametrize("most", [1 << 20, 20])
def test_scores_of_counts_are_those_of_the_relations(spark, monkeypatch, most):
    monkeypatch.setattr(gram_blocks, "BUFFER", 30)
    docs = spark.createDataFrame(ROWS, "doc_id long, text string, variety string")
    test = spark.createDataFrame([(9, "Aber no"), (10, ""), (11, "中文"), (12, "\U0001f600é yes"), (13, "nein" * 200)], "doc_id long, text string")
    grams = lambda d: bayes.counts(tx.grams(d, "char", 2, 4))
    want = {(r.doc_id, r.variety): r.s for r in bayes.nb_scores(*bayes.fit_nb(grams(docs), docs.select("doc_id", "variety")), grams(test), 1.0, test).collect()}
    blocks = gram_blocks.TfidfModel(docs, 2, 4, 1.0, most, weighted=False)
    assert len(blocks.slices) == 1 if most > 1000 else len(blocks.slices) > 1
    got = {(r.doc_id, r.variety): r.s for r in blocks.scores(test).collect()}
    assert got.keys() == want.keys()
    assert all(math.isclose(got[k], want[k], rel_tol=1e-9, abs_tol=1e-9) for k in want)


def test_no_scores_of_the_composite_have_grams_as_rows(spark, sf):
    from subtoken.plans import methods

    plan = methods.nb_preds(spark, sf, "char4")._jdf.queryExecution().toString().lower()
    assert "mapinarrow" in plan and "explode(regexp" not in plan


def test_documents_are_looked_up_together(monkeypatch):
    s = object.__new__(gram_blocks._Slice)
    s.n, s.g, s.idf = 3, np.array([5, 9, 12, 0xFFFFFFFFFFFFFFFF], np.uint64), np.array([1.0, 2.0, 3.0, 0.0])
    asked = []
    monkeypatch.setattr(gram_blocks._Slice, "find", lambda self, g: asked.append(g.tolist()) or np.array([self.g.tolist().index(x) if x in (5, 9, 12) else 3 for x in g.tolist()]))
    names = [np.array(x, np.uint64) for x in ([5, 5, 7], [], [9, 12, 12])]
    monkeypatch.setattr(gram_blocks, "_names", lambda *_: iter(names))
    (x,) = gram_blocks._asked(s, None, 2, 3)
    assert asked == [[5, 7, 9, 12]] and (x.first, x.last) == (0, 3)
    assert x.sums(x.w).tolist() == [2.0, 0.0, 8.0]
