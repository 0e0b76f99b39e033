"""Registered queries against their DuckDB SQL on the smallest tables."""

from collections import Counter

import pytest

from subtoken.plans import catalog

FAST = [
    "tok_letters_counts", "tok_rules_counts", "candidate_counts", "instance_stats", "lexicon_sizes", "lexical_overlap", "lexicon_blacklist", "affix_candidates", "affix_kept", "segment_round2", "segment_any", "coverage_spread",
    "decide_strict", "decision_rate_morph_3", "precision_family", "nb_word_pred", "nb_char4_pred", "metrics_classes", "successor_variety", "transition_prob", "rank_profile", "kn_discounts_word2", "rel_join_range", "rel_join_asof", "rel_join_skew", "rel_cube",
    "rel_win_rank", "rel_formats_roundtrip", "stream_tumbling", "stream_dedup", "stream_lexicon", "precision_three", "decision_rate_nb_3", "nb_union_pred", "sparse_feature", "segment_marks", "lexicon_bounds", "turns", "labels_transfer", "near_varieties", "rank_profile_pred", "transition_affixes",
    "segment_by_letter_variety", "stream_watermark_late", "stream_join", "stream_static", "source_lines", "stream_lines",
]


@pytest.mark.parametrize("name", FAST)
def test_same_rows(spark, sf, duck, name):
    df = catalog.QUERIES[name](spark, sf)
    columns = sorted(df.columns)
    got = Counter(tuple(r[c] for c in columns) for r in (x.asDict() for x in df.collect()))
    q = duck.sql(catalog.ORACLES[name])
    assert sorted(q.columns) == columns
    at = [q.columns.index(c) for c in columns]
    assert Counter(tuple(r[i] for i in at) for r in q.fetchall()) == got


def test_every_oracle_has_a_query():
    assert set(catalog.ORACLES) <= set(catalog.QUERIES)
    assert len(catalog.QUERIES) > 110
