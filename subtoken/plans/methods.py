"""Queries of the criterion, its baselines and measures, with DuckDB SQL that computes the same rows another way."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from subtoken.functions import text as tx
from subtoken.operators import background, bayes, gram_blocks, kn_blocks, kneser_ney, measures, morph
from subtoken.plans.register import query
from subtoken.sources import tables as t

V = t.VARIETIES

# --- SQL: common tables


def _with(*parts: str, final: str) -> str:
    return "WITH " + ",\n".join(parts) + "\n" + final


INST = """inst AS (SELECT doc_id, text, lang AS variety, CASE WHEN substr(md5(text), 1, 1) <= '9' THEN 'train' WHEN substr(md5(text), 1, 1) <= 'c' THEN 'dev' ELSE 'test' END AS split
  FROM documents WHERE text IS NOT NULL)"""
LISTS = r"lists AS (SELECT doc_id, variety, split, regexp_extract_all(lower(text), '\p{L}+') AS l FROM inst)"
TOK = "tok AS (SELECT doc_id, variety, split, unnest(l) AS tok, unnest(range(len(l))) AS pos FROM lists)"
BASE = (INST, LISTS, TOK)
FAMILY = "CASE WHEN {0} IN ('de', 'en') THEN 'germanic' ELSE 'romance' END"


def lex_sql(min_len: int = 5, where: str = "split = 'train'", min_count: int = 1) -> str:
    return f"lex AS (SELECT variety, tok AS word, count(*) AS n FROM tok WHERE {where} AND length(tok) >= {min_len} GROUP BY ALL HAVING count(*) >= {min_count})"


def cand_sql(max_affix: int = 2, min_stem: int = 5) -> str:
    def side(name: str, part: str, rest: str) -> str:
        return f"""SELECT variety, '{name}' AS side, affix, count(*) AS n FROM (SELECT c.variety, c.word, {rest} AS affix FROM
          (SELECT variety, word, min(k) AS k FROM (SELECT a.variety, a.word, k FROM lex a, range(1, {max_affix} + 1) r(k), lex b
            WHERE length(a.word) - k >= {min_stem} AND b.variety = a.variety AND b.word = {part}) GROUP BY ALL) c) GROUP BY ALL"""

    return f"cand AS ({side('suffix', 'left(a.word, length(a.word) - k)', 'right(c.word, c.k)')} UNION ALL {side('prefix', 'substr(a.word, k + 1)', 'left(c.word, c.k)')})"


def kept_sql(share: float = 0.05) -> str:
    return f"""pool AS (SELECT variety, affix, CAST(sum(n) AS BIGINT) AS n FROM cand GROUP BY ALL),
  aff AS (SELECT variety, affix, n, rank FROM (SELECT *, row_number() OVER (PARTITION BY variety ORDER BY n DESC, affix) AS rank, count(*) OVER (PARTITION BY variety) AS total FROM pool) WHERE rank <= ceil(total * {share} - 1e-9))"""


def seg_sql(types: str, repeats: int | None = 2, direction: str = "both", search: str = "longest", min_word: int = 5) -> str:
    """known(tok, variety), by unrolled rounds."""
    parts = [f"types AS ({types})", "pairs AS (SELECT tok, v.variety FROM types, (SELECT DISTINCT variety FROM lex) v)", "known0 AS (SELECT p.tok, p.variety FROM pairs p JOIN lex ON lex.variety = p.variety AND lex.word = p.tok)"]
    known, states = ["known0"], "(SELECT tok, variety, tok AS s FROM pairs ANTI JOIN known0 USING (tok, variety))"
    if repeats is not None:
        ways = [w for w in (("forward", "left(s, k)", "substr(s, k + 1)", "max"), ("backward", "substr(s, k + 1)", "left(s, k)", "min")) if direction in ("both", w[0])]
        for r in range(repeats + 1):
            leads = []
            for _, piece, rest, pick in ways:
                for kind, keys in (("word", "SELECT variety, word AS piece FROM lex"), ("affix", "SELECT variety, affix AS piece FROM aff")):
                    hit = f"SELECT c.tok, c.variety, c.s, c.k FROM (SELECT *, {piece} AS piece FROM cuts{r}) c JOIN ({keys}) y ON y.variety = c.variety AND y.piece = c.piece"
                    if search == "longest":
                        hit = f"SELECT tok, variety, s, {pick}(k) AS k FROM ({hit}) GROUP BY ALL"
                    leads.append(f"SELECT tok, variety, '{kind}' AS kind, {rest} AS rest FROM ({hit})")
            parts += [
                f"cuts{r} AS (SELECT tok, variety, s, unnest(range(1, length(s))) AS k FROM {states})",
                f"leads{r} AS (SELECT DISTINCT * FROM ({' UNION ALL '.join(leads)}))",
                f"known{r + 1} AS (SELECT DISTINCT tok, variety FROM leads{r} l WHERE EXISTS (SELECT 1 FROM lex WHERE lex.variety = l.variety AND lex.word = l.rest) OR (kind = 'word' AND EXISTS (SELECT 1 FROM aff WHERE aff.variety = l.variety AND aff.affix = l.rest)))",
            ]
            known.append(f"known{r + 1}")
            states = f"(SELECT DISTINCT tok, variety, rest AS s FROM leads{r} ANTI JOIN known{r + 1} USING (tok, variety) WHERE length(rest) > {min_word})"
    parts.append("known AS (" + " UNION ".join(f"SELECT tok, variety FROM {k}" for k in known) + ")")
    return ",\n".join(parts)


DEV_TYPES = "SELECT DISTINCT tok FROM tok WHERE split = 'dev' AND length(tok) >= 5"
MORPH = (*BASE, lex_sql(), cand_sql(), kept_sql())
MICRO = "CAST(floor({0} * 1000000.0 / {1} + 0.5) AS BIGINT)"


def shares_sql(doc_types: str, keys: str = "doc_id", docs: str | None = None) -> str:
    """scores(keys, variety, hits, cands) and preds(keys, pred, top, ties) of doc_types(keys, tok, c); docs: all instances, also those without candidates."""
    none = f"UNION ALL SELECT DISTINCT {keys}, 0 FROM ({docs}) WHERE ({keys}) NOT IN (SELECT ({keys}) FROM dt)" if docs else ""
    return f"""dt AS ({doc_types}),
  total AS (SELECT {keys}, CAST(sum(c) AS BIGINT) AS cands FROM dt GROUP BY ALL {none}),
  vs AS (SELECT DISTINCT variety FROM lex),
  hit AS (SELECT {keys}, variety, CAST(sum(c) AS BIGINT) AS hits FROM dt JOIN known USING (tok) GROUP BY ALL),
  scores AS (SELECT {', '.join('total.' + k.strip() for k in keys.split(','))}, vs.variety, coalesce(hit.hits, 0) AS hits, cands FROM total CROSS JOIN vs LEFT JOIN hit ON hit.variety = vs.variety AND {' AND '.join(f'hit.{k.strip()} = total.{k.strip()}' for k in keys.split(','))}),
  tops AS (SELECT *, max(hits) OVER (PARTITION BY {keys}) AS top FROM scores),
  preds AS (SELECT {keys}, CASE WHEN max(top) > 0 AND count(*) FILTER (WHERE hits = top) = 1 THEN max(variety) FILTER (WHERE hits = top) END AS pred, max(top) AS top, count(*) FILTER (WHERE hits = top) AS ties FROM tops GROUP BY {keys})"""


# --- Spark: common tables


def parts_of(spark: SparkSession, sf: str, **options):
    inst = t.instances(spark, sf)
    train, dev = inst.filter("split = 'train'"), inst.filter("split = 'dev'")
    lexicon = morph.build_lexicon(train)
    affixes = morph.keep_top_share(morph.affix_candidates(lexicon))
    return inst, train, dev, lexicon, affixes


def known_on_dev(spark: SparkSession, sf: str, **options) -> DataFrame:
    _, _, dev, lexicon, affixes = parts_of(spark, sf)
    types = tx.candidates(dev).select("tok").distinct()
    return morph.segment(types, lexicon, affixes, V, **options)


# --- tokens and instances


@query("tok_letters_counts", _with(*BASE, final="SELECT variety, split, count(*) AS n, count(DISTINCT tok) AS types FROM tok GROUP BY ALL"))
def tok_letters_counts(spark, sf):
    return tx.tokenize(t.instances(spark, sf)).groupBy("variety", "split").agg(F.count("*").alias("n"), F.countDistinct("tok").alias("types"))


@query("tok_rules_counts", _with(INST, r"r AS (SELECT variety, unnest(regexp_extract_all(lower(text), '" + tx.RULES.replace("'", "''").replace(r"\w", r"[0-9A-Za-z_]").replace("[[0-9A-Za-z_].+-]", "[0-9A-Za-z_.+-]").replace("[[0-9A-Za-z_]-]", "[0-9A-Za-z_-]").replace("[[0-9A-Za-z_].-]", "[0-9A-Za-z_.-]") + "')) AS tok FROM inst)", final="SELECT variety, count(*) AS n, count(DISTINCT tok) AS types FROM r GROUP BY ALL"))
def tok_rules_counts(spark, sf):
    return tx.tokenize(t.instances(spark, sf), "rules").groupBy("variety").agg(F.count("*").alias("n"), F.countDistinct("tok").alias("types"))


@query("candidate_counts", _with(*BASE, final="SELECT doc_id, count(*) AS cands, count(DISTINCT tok) AS types FROM tok WHERE length(tok) >= 5 GROUP BY ALL"))
def candidate_counts(spark, sf):
    return tx.candidates(t.instances(spark, sf)).groupBy("doc_id").agg(F.sum("c").alias("cands"), F.count("*").alias("types"))


@query("instance_stats", _with(INST, LISTS, final=r"SELECT i.doc_id, CAST(length(text) AS BIGINT) AS n_chars, CAST(len(l) AS BIGINT) AS n_tokens, CAST(len(regexp_extract_all(text, '\p{Lu}')) AS BIGINT) AS n_caps, CAST(len(regexp_extract_all(text, '\p{Nd}')) AS BIGINT) AS n_digits, CAST(len(regexp_extract_all(text, '\p{P}')) AS BIGINT) AS n_punct, CASE WHEN len(l) > 0 THEN CAST(floor(list_sum(list_transform(l, lambda x: length(x))) * 1000 / len(l)) AS BIGINT) END AS mean_len_milli FROM inst i JOIN lists USING (doc_id)"))
def instance_stats(spark, sf):
    return tx.instance_stats(t.instances(spark, sf))


# --- dictionaries and affixes


@query("lexicon_top", _with(*BASE, lex_sql(), final="SELECT variety, word, n, rank FROM (SELECT *, row_number() OVER (PARTITION BY variety ORDER BY n DESC, word) AS rank FROM lex) WHERE rank <= 50"))
def lexicon_top(spark, sf):
    from pyspark.sql import Window

    lexicon = morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'"))
    return lexicon.withColumn("rank", F.row_number().over(Window.partitionBy("variety").orderBy(F.desc("n"), "word")).cast("long")).filter("rank <= 50")


@query("lexicon_sizes", _with(*BASE, lex_sql(), final="SELECT variety, count(*) AS words, CAST(sum(n) AS BIGINT) AS occurrences FROM lex GROUP BY ALL"))
def lexicon_sizes(spark, sf):
    return morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'")).groupBy("variety").agg(F.count("*").alias("words"), F.sum("n").alias("occurrences"))


@query("lexicon_merged", _with(*BASE, lex_sql(where="split <> 'test'"), final="SELECT * FROM lex"))
def lexicon_merged(spark, sf):
    inst = t.instances(spark, sf)
    return morph.merge_lexicon(morph.build_lexicon(inst.filter("split = 'train'")), morph.build_lexicon(inst.filter("split = 'dev'")))


@query("lexicon_masks", _with(*BASE, lex_sql(), final="SELECT mask, count(*) AS words FROM (SELECT word, bit_or(CASE variety WHEN 'de' THEN 1 WHEN 'en' THEN 2 WHEN 'es' THEN 4 ELSE 8 END)::BIGINT AS mask FROM lex GROUP BY ALL) GROUP BY ALL"))
def lexicon_masks(spark, sf):
    return morph.pack_lexicon(morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'")), V).groupBy("mask").agg(F.count("*").alias("words"))


@query("lexical_overlap", _with(*BASE, lex_sql(), "size AS (SELECT variety, count(*) AS n FROM lex GROUP BY ALL)", "o AS (SELECT x.variety AS a, y.variety AS b, count(*) AS shared FROM lex x JOIN lex y ON x.word = y.word AND x.variety <> y.variety GROUP BY ALL)", final=f"SELECT a, b, shared, {MICRO.format('shared', 's.n')} AS of_a, {MICRO.format('shared', 'u.n')} AS of_b, {MICRO.format('shared', '(s.n + u.n - shared)')} AS jaccard FROM o JOIN size s ON s.variety = a JOIN size u ON u.variety = b"))
def lexical_overlap(spark, sf):
    return measures.lexical_overlap(morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'")))


@query("lexicon_blacklist", _with(*BASE, lex_sql(), "q AS (SELECT variety, quantile_cont(n, 0.1) AS lo, quantile_cont(n, 0.99) AS hi FROM lex GROUP BY ALL)", final="SELECT variety, count(*) AS words, CAST(sum(n) AS BIGINT) AS occurrences FROM lex JOIN q USING (variety) WHERE n >= lo AND n <= hi GROUP BY ALL"))
def lexicon_blacklist(spark, sf):
    lexicon = morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'"))
    return morph.blacklist(lexicon, 0.1, 0.99).groupBy("variety").agg(F.count("*").alias("words"), F.sum("n").alias("occurrences"))


@query("affix_candidates", _with(*BASE, lex_sql(), cand_sql(), final="SELECT * FROM cand"))
def affix_candidates(spark, sf):
    return morph.affix_candidates(morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'")))


@query("affix_kept", _with(*MORPH, final="SELECT variety, affix, n, rank FROM aff"))
def affix_kept(spark, sf):
    lexicon = morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'"))
    return morph.keep_top_share(morph.affix_candidates(lexicon)).select("variety", "affix", "n", F.col("rank").cast("long").alias("rank"))


@query("affix_kept_len3", _with(*BASE, lex_sql(), cand_sql(3), kept_sql(), final="SELECT variety, affix, n, rank FROM aff"))
def affix_kept_len3(spark, sf):
    lexicon = morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'"))
    return morph.keep_top_share(morph.affix_candidates(lexicon, 3)).select("variety", "affix", "n", F.col("rank").cast("long").alias("rank"))


# --- segmentation: known pairs by variety and first letter, so that every verdict counts


def _verdicts(name: str, **options) -> None:
    sql = {k: v for k, v in options.items()}

    @query(name, _with(*MORPH, seg_sql(DEV_TYPES, **sql), final="SELECT variety, tok, true AS known FROM known"))
    def run(spark, sf):
        return known_on_dev(spark, sf, **options).select("variety", "tok", "known")


_verdicts("segment_unigram", repeats=None)
_verdicts("segment_round0", repeats=0)
_verdicts("segment_round1", repeats=1)
_verdicts("segment_round2", repeats=2)
_verdicts("segment_forward", direction="forward")
_verdicts("segment_backward", direction="backward")
_verdicts("segment_any", search="any")


@query("segment_broadcast", _with(*MORPH, seg_sql(DEV_TYPES), final="SELECT variety, tok, true AS known FROM known"))
def segment_broadcast(spark, sf):
    _, _, dev, lexicon, affixes = parts_of(spark, sf)
    return morph.segment_broadcast(tx.candidates(dev).select("tok").distinct(), lexicon, affixes, V).select("variety", "tok", "known")


@query("segment_pieces")
def segment_pieces(spark, sf):
    return known_on_dev(spark, sf, explain=True)


# --- coverage, scores, decisions

COV = "cov AS (SELECT d.variety, v.variety AS target, CAST(sum(CASE WHEN k.tok IS NOT NULL THEN c ELSE 0 END) AS BIGINT) AS hits, CAST(sum(c) AS BIGINT) AS total FROM (SELECT variety, tok, count(*) AS c FROM tok WHERE split = 'dev' AND length(tok) >= 5 GROUP BY ALL) d CROSS JOIN (SELECT DISTINCT variety FROM lex) v LEFT JOIN known k ON k.tok = d.tok AND k.variety = v.variety GROUP BY ALL)"
SPREAD = f"""spread AS (SELECT target, {MICRO.format("sum(hits) FILTER (WHERE variety = target)", "sum(total) FILTER (WHERE variety = target)")} AS own, {MICRO.format("sum(hits) FILTER (WHERE variety <> target)", "sum(total) FILTER (WHERE variety <> target)")} AS other
  FROM cov WHERE {FAMILY.format('variety')} = {FAMILY.format('target')} GROUP BY target)"""


def _coverage(spark, sf, **options):
    _, _, dev, _, _ = parts_of(spark, sf)
    return measures.coverage(tx.candidates(dev, keys=("variety",)), known_on_dev(spark, sf, **options), V)


@query("coverage_matrix", _with(*MORPH, seg_sql(DEV_TYPES), COV, final="SELECT * FROM cov"))
def coverage_matrix(spark, sf):
    return _coverage(spark, sf)


@query("coverage_spread", _with(*MORPH, seg_sql(DEV_TYPES), COV, SPREAD, final="SELECT target, own, other, own - other AS spread FROM spread"))
def coverage_spread(spark, sf):
    return measures.coverage_spread(_coverage(spark, sf), t.FAMILIES)


DOC_DEV = "SELECT doc_id, tok, count(*) AS c FROM tok WHERE split = 'dev' AND length(tok) >= 5 GROUP BY ALL"
ALL_DEV = "SELECT doc_id FROM inst WHERE split = 'dev'"
RATIO = f"CASE WHEN cands > 0 THEN {MICRO.format('hits', 'cands')} END"


@query("known_share_scores", _with(*MORPH, seg_sql(DEV_TYPES), shares_sql(DOC_DEV, docs=ALL_DEV), final=f"SELECT doc_id, variety, hits, cands, {RATIO} AS ratio FROM scores"))
def known_share_scores(spark, sf):
    _, _, dev, _, _ = parts_of(spark, sf)
    return morph.known_share(tx.candidates(dev), known_on_dev(spark, sf), V, docs=dev)


@query("decide_strict", _with(*MORPH, seg_sql(DEV_TYPES), shares_sql(DOC_DEV, docs=ALL_DEV), final="SELECT doc_id, pred, top, ties FROM preds"))
def decide_strict(spark, sf):
    return morph.decide_strict(known_share_scores(spark, sf))


@query("morph_standardised", _with(*MORPH, seg_sql(DEV_TYPES), shares_sql(DOC_DEV, docs=ALL_DEV), f"r AS (SELECT doc_id, variety, {RATIO} AS ratio FROM scores)", "m AS (SELECT variety, avg(ratio) AS a, stddev_pop(ratio) AS s FROM r GROUP BY ALL)", final="SELECT doc_id, variety, CAST(round(CASE WHEN s > 0 THEN (ratio - a) / s ELSE 0 END * 1000) AS BIGINT) AS z_milli FROM r JOIN m USING (variety)"))
def morph_standardised(spark, sf):
    return morph.standardise(known_share_scores(spark, sf)).select("doc_id", "variety", F.round(F.col("z") * 1000).cast("long").alias("z_milli"))


@query("oov_top", _with(*MORPH, seg_sql(DEV_TYPES), final="SELECT tok, count(*) AS n FROM tok WHERE split = 'dev' AND variety = 'en' AND length(tok) >= 5 AND tok NOT IN (SELECT tok FROM known WHERE variety = 'en') GROUP BY ALL ORDER BY n DESC, tok LIMIT 20"))
def oov_top(spark, sf):
    _, _, dev, _, _ = parts_of(spark, sf)
    return morph.oov_report(tx.candidates(dev.filter("variety = 'en'")), known_on_dev(spark, sf), "en", 20)


def _excerpt_preds(spark, sf, k: int, repeats, train: str = "split = 'train'"):
    inst = t.instances(spark, sf)
    lexicon = morph.build_lexicon(inst.filter(train))
    affixes = morph.keep_top_share(morph.affix_candidates(lexicon))
    parts = t.excerpts(tx.tokenize(inst.filter("split = 'dev'")), k)
    gold = parts.select("doc_id", "part", F.col("variety").alias("gold")).distinct()
    types = parts.filter(F.length("tok") >= 5).groupBy("doc_id", "part", "tok").agg(F.count("*").alias("c"))
    known = morph.segment(types.select("tok").distinct(), lexicon, affixes, V, repeats=repeats)
    scores = morph.known_share(types, known, V, ("doc_id", "part"), gold)
    return morph.decide_strict(scores, ("doc_id", "part")).join(gold, ["doc_id", "part"])


def _excerpt_sql(k: int, repeats) -> str:
    dt = f"SELECT doc_id, pos // {k} AS part, tok, count(*) AS c FROM tok WHERE split = 'dev' AND length(tok) >= 5 GROUP BY ALL"
    return _with(*MORPH, seg_sql(DEV_TYPES, repeats), shares_sql(dt, "doc_id, part"), f"gold AS (SELECT DISTINCT doc_id, pos // {k} AS part, variety AS gold FROM tok WHERE split = 'dev')", "judged AS (SELECT gold, pred FROM gold LEFT JOIN preds USING (doc_id, part))",
                 final=f"SELECT gold, count(*) AS instances, count(pred) AS decided, count(*) FILTER (WHERE pred = gold) AS \"right\", {MICRO.format('count(pred)', 'count(*)')} AS rate FROM judged GROUP BY ALL")


def _excerpt_query(name: str, k: int, repeats) -> None:
    @query(name, _excerpt_sql(k, repeats))
    def run(spark, sf):
        p = _excerpt_preds(spark, sf, k, repeats)
        return p.groupBy("gold").agg(F.count("*").alias("instances"), F.count("pred").alias("decided"), F.count_if(F.col("pred") == F.col("gold")).alias("right"), measures.micro(F.count("pred"), F.count("*")).alias("rate"))


for _k in (3, 5, 8):
    _excerpt_query(f"decision_rate_unigram_{_k}", _k, None)
    _excerpt_query(f"decision_rate_morph_{_k}", _k, 2)


@query("precision_family", _with(*MORPH, seg_sql(DEV_TYPES), shares_sql("SELECT doc_id, pos // 3 AS part, tok, count(*) AS c FROM tok WHERE split = 'dev' AND length(tok) >= 5 GROUP BY ALL", "doc_id, part"), "gold AS (SELECT DISTINCT doc_id, pos // 3 AS part, variety AS gold FROM tok WHERE split = 'dev')",
       f"own AS (SELECT s.doc_id, s.part, s.variety, hits, gold FROM scores s JOIN gold USING (doc_id, part) WHERE {FAMILY.format('s.variety')} = {FAMILY.format('gold')})", "m AS (SELECT *, max(hits) OVER (PARTITION BY doc_id, part) AS top FROM own)",
       "d AS (SELECT doc_id, part, max(gold) AS gold, CASE WHEN max(top) > 0 AND count(*) FILTER (WHERE hits = top) = 1 THEN max(variety) FILTER (WHERE hits = top) END AS pred FROM m GROUP BY doc_id, part)",
       final=f"SELECT pred, count(*) AS decided, count(*) FILTER (WHERE pred = gold) AS \"right\", {MICRO.format('count(*) FILTER (WHERE pred = gold)', 'count(*)')} AS ppv FROM d WHERE pred IS NOT NULL GROUP BY pred"))
def precision_family(spark, sf):
    """Excerpts of three tokens, each judged among the varieties of its own family."""
    _, _, dev, _, _ = parts_of(spark, sf)
    parts = t.excerpts(tx.tokenize(dev), 3)
    gold = parts.select("doc_id", "part", F.col("variety").alias("gold")).distinct()
    types = parts.filter(F.length("tok") >= 5).groupBy("doc_id", "part", "tok").agg(F.count("*").alias("c"))
    scores = morph.known_share(types, known_on_dev(spark, sf), V, ("doc_id", "part"), gold).join(gold, ["doc_id", "part"])
    own = scores.filter(t.family_of(F.col("variety")) == t.family_of(F.col("gold")))
    return measures.precision_decided(morph.decide_strict(own, ("doc_id", "part")).join(gold, ["doc_id", "part"]))


# --- naive Bayes

CHARS = r"ch AS (SELECT doc_id, variety, split, unnest(l) AS c, unnest(range(len(l))) AS p FROM (SELECT doc_id, variety, split, regexp_extract_all(lower(text), '(?s).') AS l FROM inst))"


def cgram_sql(lo: int, hi: int) -> str:
    leads = ", ".join(f"lead(c, {i}) OVER w AS c{i}" for i in range(1, hi))
    each = " UNION ALL ".join(f"SELECT doc_id, variety, split, c{''.join(f' || c{i}' for i in range(1, k))} AS g FROM ld WHERE {f'c{k - 1} IS NOT NULL' if k > 1 else 'true'}" for k in range(lo, hi + 1))
    return f"{CHARS}, ld AS (SELECT *, {leads} FROM ch WINDOW w AS (PARTITION BY doc_id ORDER BY p)), grams AS (SELECT doc_id, variety, split, g, count(*) AS c FROM ({each}) GROUP BY ALL)"


WORDS1 = "grams AS (SELECT doc_id, variety, split, tok AS g, count(*) AS c FROM tok GROUP BY ALL)"


def nb_sql(grams: tuple[str, ...], weight: str, alpha: float, train: str = "split = 'train'", on: str = "split = 'test'") -> tuple[str, ...]:
    x = ["x AS (SELECT doc_id, variety, split, g, CAST(c AS DOUBLE) AS x FROM grams)"]
    if weight == "tfidf":
        x = [f"nn AS (SELECT count(*) AS n FROM inst WHERE {train})", f"idf AS (SELECT g, ln((1.0 + any_value(n)) / (1.0 + count(*))) + 1 AS idf FROM grams, nn WHERE {train} GROUP BY g)",
             "w AS (SELECT doc_id, variety, split, g, c * idf AS w FROM grams JOIN idf USING (g))", "nr AS (SELECT doc_id, sqrt(sum(w * w)) AS norm FROM w GROUP BY ALL)", "x AS (SELECT doc_id, variety, split, g, w / norm AS x FROM w JOIN nr USING (doc_id))"]
    return (*grams, *x, f"f AS (SELECT variety, g, sum(x) AS f FROM x WHERE {train} GROUP BY ALL)", "mass AS (SELECT variety, sum(f) AS mass FROM f GROUP BY ALL)", f"pri AS (SELECT variety, count(*) AS docs FROM inst WHERE {train} GROUP BY ALL)", "vz AS (SELECT count(DISTINCT g) AS size FROM f)", "voc AS (SELECT DISTINCT g FROM f)",
            f"xt AS (SELECT doc_id, g, x FROM x WHERE {on})", "xs AS (SELECT doc_id, sum(x) AS tx FROM xt JOIN voc USING (g) GROUP BY ALL)", f"gain AS (SELECT doc_id, f.variety, sum(x * ln((f + {alpha}) / {alpha})) AS gain FROM xt JOIN f USING (g) GROUP BY ALL)",
            f"sc AS (SELECT i.doc_id, i.variety AS gold, p.variety, ln(p.docs / (SELECT sum(docs) FROM pri)) + coalesce(gain, 0) + coalesce(tx, 0) * (ln({alpha}) - ln(mass + {alpha} * size)) AS s FROM (SELECT doc_id, variety FROM inst WHERE {on}) i CROSS JOIN pri p JOIN mass m ON m.variety = p.variety CROSS JOIN vz LEFT JOIN xs ON xs.doc_id = i.doc_id LEFT JOIN gain q ON q.doc_id = i.doc_id AND q.variety = p.variety)",
            "nb AS (SELECT doc_id, gold, arg_max(variety, s) AS pred FROM sc GROUP BY ALL)")


SUBWORD = (2, 7)
#: Of the kinds that are scored in blocks of documents: characters of the n-grams, and whether words count too.
BLOCKS = {"subword": (*SUBWORD, False), "char4": (4, 4, False)}
GRAMS = {"word": ((*BASE, WORDS1), lambda d: tx.grams(d, "word", 1, 1), "count", 1.0), "char4": ((INST, cgram_sql(4, 4)), lambda d: tx.grams(d, "char", 4, 4), "count", 1.0), "subword": ((INST, cgram_sql(*SUBWORD)), lambda d: tx.grams(d, "char", *SUBWORD), "tfidf", 0.005)}


def nb_model(inst, train, kind):
    """(scores of, model, classes): a function from instances to scores, and what it is made of. Counts only."""
    _, grams, weight, alpha = GRAMS[kind]
    model, classes = bayes.fit_nb(bayes.counts(grams(train)), train.select("doc_id", "variety"))
    return (lambda d: bayes.nb_scores(model, classes, bayes.counts(grams(d)), alpha, d)), model, classes


def nb_score(train, kind):
    """A function from instances to scores, of either kind of weights."""
    if kind in BLOCKS:
        lo, hi, words = BLOCKS[kind]
        return gram_blocks.TfidfModel(train, lo, hi, GRAMS[kind][3], words=words, weighted=GRAMS[kind][2] == "tfidf").scores
    return nb_model(None, train, kind)[0]


def nb_preds(spark, sf, kind, train="split = 'train'", on="split = 'test'"):
    inst = t.instances(spark, sf)
    score = nb_score(inst.filter(train), kind)
    test = inst.filter(on)
    return bayes.nb_decide(score(test)).join(test.select("doc_id", F.col("variety").alias("gold")), "doc_id")


def _nb_query(name: str, kind: str) -> None:
    @query(name, _with(*nb_sql(GRAMS[kind][0], GRAMS[kind][2], GRAMS[kind][3]), final="SELECT doc_id, gold, pred FROM nb"))
    def run(spark, sf):
        return nb_preds(spark, sf, kind).select("doc_id", "gold", "pred")


_nb_query("nb_word_pred", "word")
_nb_query("nb_char4_pred", "char4")
_nb_query("nb_subword_pred", "subword")


@query("nb_posterior", _with(*nb_sql(GRAMS["word"][0], "count", 1.0), "e AS (SELECT *, exp(s - max(s) OVER (PARTITION BY doc_id)) AS e FROM sc)", final="SELECT doc_id, variety, CAST(round(e / sum(e) OVER (PARTITION BY doc_id) * 1000) AS BIGINT) AS p_milli FROM e"))
def nb_posterior(spark, sf):
    inst = t.instances(spark, sf)
    score, _, _ = nb_model(inst, inst.filter("split = 'train'"), "word")
    return bayes.nb_posterior(score(inst.filter("split = 'test'"))).select("doc_id", "variety", F.round(F.col("p") * 1000).cast("long").alias("p_milli"))


@query("tfidf_weights", _with(INST, cgram_sql(4, 4), "nn AS (SELECT count(*) AS n FROM inst WHERE split = 'train')", final="SELECT g, count(*) AS df, CAST(round((ln((1.0 + any_value(n)) / (1.0 + count(*))) + 1) * 10000) AS BIGINT) AS idf FROM grams, nn WHERE split = 'train' GROUP BY g"))
def tfidf_weights(spark, sf):
    train = t.instances(spark, sf).filter("split = 'train'")
    return bayes.idf(tx.grams(train, "char", 4, 4), train).select("g", "df", F.round(F.col("idf") * 10000).cast("long").alias("idf"))


@query("nb_hashed_labels")
def nb_hashed_labels(spark, sf):
    """All documents labelled by the hashed model: map-only."""
    inst = t.instances(spark, sf)
    _, model, classes = nb_model(inst, inst.filter("split = 'train'"), "char4")
    return bayes.label_with_hashed_model(inst, model, classes, 4, 4, 1.0)


def _summary(name: str, kind: str, train: str = "split = 'train'") -> None:
    one = f"SELECT {MICRO.format('count(*) FILTER (WHERE pred = gold)', 'count(*)')} AS accuracy, count(*) AS instances FROM nb"

    @query(name, _with(*nb_sql(GRAMS[kind][0], GRAMS[kind][2], GRAMS[kind][3], train), final=one))
    def run(spark, sf):
        return measures.accuracy(nb_preds(spark, sf, kind, train)).select("accuracy", "instances")


_summary("ablation_dev_without", "char4")
_summary("ablation_dev_with", "char4", "split <> 'test'")
_summary("ablation_subword_without", "subword")
_summary("ablation_subword_with", "subword", "split <> 'test'")


@query("confusion", _with(*nb_sql(GRAMS["char4"][0], "count", 1.0), final="SELECT gold, " + ", ".join(f"count(*) FILTER (WHERE pred = '{v}') AS as_{v}" for v in V) + ", count(*) FILTER (WHERE pred IS NULL) AS undecided FROM nb GROUP BY gold"))
def confusion(spark, sf):
    return measures.confusion(nb_preds(spark, sf, "char4"), V)


@query("confusion_subword", _with(*nb_sql(GRAMS["subword"][0], "tfidf", 0.005), final="SELECT gold, " + ", ".join(f"count(*) FILTER (WHERE pred = '{v}') AS as_{v}" for v in V) + ", count(*) FILTER (WHERE pred IS NULL) AS undecided FROM nb GROUP BY gold"))
def confusion_subword(spark, sf):
    return measures.confusion(nb_preds(spark, sf, "subword"), V)


@query("metrics_classes", _with(*nb_sql(GRAMS["word"][0], "count", 1.0), "e AS (SELECT gold AS label, 1 AS g, 0 AS p, 0 AS k FROM nb UNION ALL SELECT pred, 0, 1, CASE WHEN pred = gold THEN 1 ELSE 0 END FROM nb)", "m AS (SELECT label, CAST(sum(k) AS BIGINT) AS tp, CAST(sum(p) AS BIGINT) AS predicted, CAST(sum(g) AS BIGINT) AS support FROM e WHERE label IS NOT NULL GROUP BY ALL)",
       final=f"SELECT label, tp, predicted, support, coalesce({MICRO.format('tp', 'nullif(predicted, 0)')}, 0) AS \"precision\", coalesce({MICRO.format('tp', 'nullif(support, 0)')}, 0) AS recall, coalesce({MICRO.format('2 * tp', 'nullif(predicted + support, 0)')}, 0) AS f1 FROM m"))
def metrics_classes(spark, sf):
    return measures.class_report(nb_preds(spark, sf, "word"))


@query("metrics_summary", _with(*nb_sql(GRAMS["char4"][0], "count", 1.0), "e AS (SELECT gold AS label, 1 AS g, 0 AS p, 0 AS k FROM nb UNION ALL SELECT pred, 0, 1, CASE WHEN pred = gold THEN 1 ELSE 0 END FROM nb)", "m AS (SELECT label, sum(k) AS tp, sum(p) AS predicted, sum(g) AS support FROM e WHERE label IS NOT NULL GROUP BY ALL)",
       final="SELECT CAST(floor(sum(tp) * 1e6 / sum(support) + 0.5) AS BIGINT) AS accuracy, CAST(floor(2e6 * sum(tp) / (sum(predicted) + sum(support)) + 0.5) AS BIGINT) AS f1_micro, CAST(floor(avg(2.0 * tp / (predicted + support)) * 1e6 + 0.5) AS BIGINT) AS f1_macro, CAST(floor(sum(2.0 * tp / (predicted + support) * support) / sum(support) * 1e6 + 0.5) AS BIGINT) AS f1_weighted FROM m"))
def metrics_summary(spark, sf):
    return measures.f1_report(nb_preds(spark, sf, "char4"))


# --- language models


def _kn_ngrams(order: int) -> str:
    leads = ", ".join(f"lead(w, {i}) OVER o AS w{i}" for i in range(1, order))
    gram = "[" + ", ".join(["w", *(f"w{i}" for i in range(1, order))]) + "]"
    pad = ", ".join(["chr(2)"] * (order - 1))
    return f"""sym AS (SELECT doc_id, variety, split, unnest(s) AS w, unnest(range(len(s))) AS p FROM (SELECT doc_id, variety, split, list_concat(list_concat([{pad}], l), [chr(3)]) AS s FROM lists)),
  ng AS (SELECT doc_id, variety, split, {gram} AS g FROM (SELECT *, {leads} FROM sym WINDOW o AS (PARTITION BY doc_id ORDER BY p)) WHERE w{order - 1} IS NOT NULL)"""


@query("kn_discounts_word2", _with(INST, LISTS, _kn_ngrams(2), "a2 AS (SELECT variety, g, count(*) AS a FROM ng WHERE split = 'train' GROUP BY ALL)", "a1 AS (SELECT variety, g[2] AS g, count(*) AS a FROM a2 GROUP BY ALL)", "cc AS (SELECT variety, 2 AS m, a FROM a2 UNION ALL SELECT variety, 1, a FROM a1)",
       "n AS (SELECT variety, m, CAST(count(*) FILTER (WHERE a = 1) AS DOUBLE) AS n1, CAST(count(*) FILTER (WHERE a = 2) AS DOUBLE) AS n2, CAST(count(*) FILTER (WHERE a = 3) AS DOUBLE) AS n3, CAST(count(*) FILTER (WHERE a = 4) AS DOUBLE) AS n4 FROM cc GROUP BY ALL)",
       final="SELECT variety, m, CAST(round((1 - 2 * n1 / (n1 + 2 * n2) * n2 / n1) * 1e6) AS BIGINT) AS d1, CAST(round((2 - 3 * n1 / (n1 + 2 * n2) * n3 / n2) * 1e6) AS BIGINT) AS d2, CAST(round((3 - 4 * n1 / (n1 + 2 * n2) * n4 / n3) * 1e6) AS BIGINT) AS d3, false AS fallback FROM n"))
def kn_discounts_word2(spark, sf):
    train = t.instances(spark, sf).filter("split = 'train'")
    d = kneser_ney.discounts(kneser_ney.adjusted_counts(train, 2, "word"), True)
    return d.select("variety", "m", *[F.round(F.col(f"d{k}") * 1e6).cast("long").alias(f"d{k}") for k in (1, 2, 3)], "fallback")


@query("kn_word2_ppl")
def kn_word2_ppl(spark, sf):
    return kn_ppl(spark, sf, 2, "word", True).select("doc_id", "variety", "n", F.round("ppl").cast("long").alias("ppl"))


def kn_ppl(spark, sf, order: int, kind: str, modified: bool, on: str = "split = 'test'") -> DataFrame:
    inst = t.instances(spark, sf)
    return kn_blocks.perplexity(inst.filter("split = 'train'"), inst.filter(on), order, kind, modified, V)


def _kn_rows(name: str, order: int, kind: str, modified: bool) -> None:
    @query(name)
    def run(spark, sf):
        return kn_ppl(spark, sf, order, kind, modified)


_kn_rows("kn_word3_ppl", 3, "word", True)
_kn_rows("kn_word4_ppl", 4, "word", True)
_kn_rows("kn_char5_ppl", 5, "char", False)


@query("kn_char_counts", _with(INST, CHARS, "o AS (SELECT variety, [c, c1] AS g, count(*) AS a FROM (SELECT *, lead(c) OVER (PARTITION BY doc_id ORDER BY p) AS c1 FROM ch WHERE split = 'train') WHERE c1 IS NOT NULL GROUP BY ALL)", final="SELECT variety, g[2] AS w, count(*) AS neighbours FROM o GROUP BY ALL"))
def kn_char_counts(spark, sf):
    """Distinct left neighbours of each character inside the training text: the lower order's adjusted counts, without padding."""
    train = t.instances(spark, sf).filter("split = 'train'")
    pairs = kneser_ney.adjusted_counts(train, 2, "char")[2].filter((F.element_at("g", 1) != kneser_ney.START) & (F.element_at("g", 2) != kneser_ney.END))
    return pairs.groupBy("variety", F.element_at("g", 2).alias("w")).agg(F.count("*").alias("neighbours"))


# --- background techniques

EDGES = "edges AS (SELECT variety, left(word, i) AS prefix, substr(word, i + 1, 1) AS next_char, count(*) AS n FROM (SELECT variety, word, unnest(range(0, length(word))) AS i FROM lex) GROUP BY ALL)"


@query("successor_variety", _with(*BASE, lex_sql(), EDGES, final="SELECT variety, prefix, count(*) AS letters, CAST(sum(n) AS BIGINT) AS n FROM edges GROUP BY ALL"))
def successor_variety(spark, sf):
    return background.successor_variety(morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'")))


@query("transition_prob", _with(*BASE, lex_sql(), EDGES, final=f"SELECT variety, prefix, next_char, n, {MICRO.format('n', 'sum(n) OVER (PARTITION BY variety, prefix)')} AS p FROM edges"))
def transition_prob(spark, sf):
    return background.transition_prob(morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'")))


@query("segment_by_letter_variety", _with(*BASE, lex_sql(), EDGES, "sv AS (SELECT variety, prefix, count(*) AS letters FROM edges GROUP BY ALL)", f"cuts AS (SELECT tok, unnest(range(1, length(tok))) AS cut FROM ({DEV_TYPES}))", "hit AS (SELECT tok, variety, CAST(cut AS INTEGER) AS cut, letters FROM cuts JOIN sv ON prefix = left(tok, cut))",
       "near AS (SELECT *, coalesce(lag(letters) OVER w, 0) AS a, coalesce(lead(letters) OVER w, 0) AS b FROM hit WINDOW w AS (PARTITION BY tok, variety ORDER BY cut))", final="SELECT tok, variety, cut FROM near WHERE letters > a AND letters > b AND letters > 1"))
def segment_by_letter_variety(spark, sf):
    _, _, dev, lexicon, _ = parts_of(spark, sf)
    return background.segment_by_variety(tx.candidates(dev).select("tok").distinct(), background.successor_variety(lexicon))


@query("transition_affixes", _with(*BASE, lex_sql(), EDGES, f"tp AS (SELECT variety, prefix, next_char, {MICRO.format('n', 'sum(n) OVER (PARTITION BY variety, prefix)')} AS p FROM edges)", "cuts AS (SELECT variety, left(word, length(word) - k) AS stem, right(word, k) AS affix FROM lex, range(1, 3) r(k) WHERE length(word) > 5 AND length(word) - k >= 5)",
       "j AS (SELECT c.variety, affix, (w.word IS NOT NULL AND i.p >= 900000 AND o.p < 1000000) AS good FROM cuts c LEFT JOIN lex w ON w.variety = c.variety AND w.word = stem JOIN tp i ON i.variety = c.variety AND i.prefix = left(stem, length(stem) - 1) AND i.next_char = right(stem, 1) JOIN tp o ON o.variety = c.variety AND o.prefix = stem AND o.next_char = left(affix, 1))",
       final="SELECT variety, affix, count(*) FILTER (WHERE good) AS reward, count(*) FILTER (WHERE NOT good) AS penalty, 19 * count(*) FILTER (WHERE good) - count(*) FILTER (WHERE NOT good) AS score FROM j GROUP BY ALL"))
def transition_affixes(spark, sf):
    return background.transition_affixes(morph.build_lexicon(t.instances(spark, sf).filter("split = 'train'")))


PADDED = "pw AS (SELECT doc_id, variety, split, tok, pos, ' ' || tok || ' ' AS w FROM tok), pg AS (SELECT doc_id, variety, split, substr(w, i, k) AS g FROM (SELECT *, unnest(range(1, length(w) - k + 2)) AS i FROM (SELECT *, unnest(range(1, 6)) AS k FROM pw)))"


@query("rank_profile", _with(*BASE, PADDED, final="SELECT variety, g, n, rank FROM (SELECT variety, g, count(*) AS n, row_number() OVER (PARTITION BY variety ORDER BY count(*) DESC, g) AS rank FROM pg WHERE split = 'train' GROUP BY variety, g) WHERE rank <= 300"))
def rank_profile(spark, sf):
    return background.profile(t.instances(spark, sf).filter("split = 'train'"), ("variety",)).select("variety", "g", "n", F.col("rank").cast("long").alias("rank"))


@query("rank_profile_pred", _with(*BASE, PADDED, "cp AS (SELECT variety, g, row_number() OVER (PARTITION BY variety ORDER BY count(*) DESC, g) AS rank FROM pg WHERE split = 'train' GROUP BY variety, g QUALIFY rank <= 300)", "dp AS (SELECT doc_id, g, row_number() OVER (PARTITION BY doc_id ORDER BY count(*) DESC, g) AS rank FROM pg WHERE split = 'test' GROUP BY doc_id, g QUALIFY rank <= 300)",
       "ds AS (SELECT doc_id, v.variety, CAST(sum(CASE WHEN cp.g IS NULL THEN 300 ELSE abs(dp.rank - cp.rank) END) AS BIGINT) AS distance FROM dp CROSS JOIN (SELECT DISTINCT variety FROM cp) v LEFT JOIN cp ON cp.variety = v.variety AND cp.g = dp.g GROUP BY ALL)", final="SELECT doc_id, pred, distance FROM (SELECT doc_id, variety AS pred, distance, row_number() OVER (PARTITION BY doc_id ORDER BY distance, variety) AS k FROM ds) WHERE k = 1"))
def rank_profile_pred(spark, sf):
    inst = t.instances(spark, sf)
    distance = background.out_of_place(background.profile(inst.filter("split = 'test'"), ("doc_id",)), background.profile(inst.filter("split = 'train'"), ("variety",)))
    return distance.groupBy("doc_id").agg(F.min(F.struct("distance", "variety")).alias("b")).select("doc_id", F.col("b.variety").alias("pred"), "b.distance")
