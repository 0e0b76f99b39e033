"""The corpus operators against brute force on a small fixture, with the edge cases of every contract."""

import base64
import collections
import gzip
import hashlib
import math
import re
import string
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from subtoken.llm import bloom_lm, common, decontaminate, line_dedup, ngram_join, packing, quality, records, secrets, sharding, tokens, warc

LOW = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)
BLANK = re.compile(r"[^\x20\x09-\x0D]+")
SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, node string, part int, key string"


def rows_of(texts):
    return [(i, x, "en" if i is not None and i % 3 else None, "s", None, "clash", 7, "k") for i, x in texts]


@pytest.fixture(scope="module")
def texts(spark, sf):
    real = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()]
    base = real[0][1]
    words = base.split()
    odd = ["", None, "a", "one two three four", "one two three four", " \t\n\u000b ", "ÀÉ İ ß x", "\U0001f600 \U0001f600 emoji words here now again", "x" * 50_000, ("w " * 30_000).strip(), "line a b c\nline d e f\n" * 40]
    near = [" ".join(words[:5] + ["changed"] + words[6:]), base, base.upper(), base + " tail", "head " + base]
    return real + [(10_000 + i, x) for i, x in enumerate([*odd, *near])]


@pytest.fixture(scope="module")
def docs(spark, texts):
    return spark.createDataFrame(rows_of(texts), SCHEMA).repartition(5).cache()


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def shingles(text):
    w = BLANK.findall((text or "").translate(LOW))
    return frozenset(tuple(w[i : i + 5]) for i in range(len(w) - 4)) if len(w) >= 5 else frozenset([tuple(w)] if w else [])


def brute_components(texts):
    sets = {d: shingles(x) for d, x in texts}
    by = collections.defaultdict(list)
    for d, s in sets.items():
        for g in s:
            by[g].append(d)
    shared = collections.Counter((a, b) for ids in by.values() for i, b in enumerate(ids) for a in ids[:i])
    root = {d: d for d in sets}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for (a, b), n in shared.items():
        if 100 * n >= 80 * (len(sets[a]) + len(sets[b]) - n):
            x, y = sorted((find(a), find(b)))
            root[y] = x
    return {d: (len(s), find(d)) for d, s in sets.items()}


def test_jaccard_join(docs, texts):
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.jaccard_components(docs).collect()}
    assert got == brute_components(texts)


def test_jaccard_join_small_flushes_and_a_chain(spark):
    rng = np.random.default_rng(3)
    words = [f"w{x}" for x in rng.integers(0, 10_000, 200)]
    texts = []
    for i in range(60):  # a chain: each differs from the next by one word
        words[i * 3 % 200] = f"new{i}"
        texts.append((i, " ".join(words)))
    texts += [(100 + i, " ".join(f"u{i}_{j}" for j in range(20)) + " the very common passage that everybody quotes") for i in range(80)]
    df = spark.createDataFrame(texts, "doc_id long, text string").repartition(4)
    members, _, roots = ngram_join.similarity_classes(df, flush_at=500)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.jaccard_components(df).collect()}
    assert got == brute_components(texts)
    assert members.count() == len(texts) and roots.count() >= 60


def test_links_inside_a_large_group_are_counted(spark, docs, texts):
    copies = [(i, " ".join("changed" if j == 9 * i else f"w{j}" for j in range(400))) for i in range(40)]
    for df, rows in ((spark.createDataFrame(copies, "doc_id long, text string"), copies), (docs, texts)):
        sets = {d: shingles(x) for d, x in rows}
        want = {d: sum(e != d and bool(s & o) and 100 * len(s & o) >= 80 * len(s | o) for e, o in sets.items()) for d, s in sets.items()}
        assert {r.doc_id: r.n_links for r in ngram_join.link_counts(df).collect()} == want


def test_filters_never_lose_a_pair():
    rng = np.random.default_rng(5)
    from fractions import Fraction

    for _ in range(300):
        x = np.unique(rng.integers(0, 60, rng.integers(1, 40))).astype(np.uint64)
        y = np.unique(rng.integers(0, 60, rng.integers(1, 40))).astype(np.uint64)
        true = len(np.setxor1d(x, y))
        for depth in range(5):
            assert min(ngram_join.apart(x, y, 1_000, depth), true) == ngram_join.apart(x, y, 1_000, depth)
        need = ngram_join.needed(len(x), len(y), Fraction(4, 5))
        for n in (need - 1, need):
            assert (10 * n >= 8 * (len(x) + len(y) - n)) == (n >= need)


def test_keep_one(docs, texts):
    want = {c for _, c in brute_components(texts).values()}
    assert {r.doc_id for r in ngram_join.keep_one(docs).collect()} == want


def test_components_of_a_path(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(70)] + [(200, 201)], "a long, b long")
    got = {r.node: r.root for r in common.components(edges).collect()}
    assert all(got[i] == 0 for i in range(71)) and got[201] == 200


def brute_quality(x):
    x = x or ""
    w = BLANK.findall(x)
    c = collections.Counter(tuple(w[i : i + 5]) for i in range(len(w) - 4))
    cover = {k for i in range(len(w) - 4) if c[tuple(w[i : i + 5])] > 1 for k in range(i, i + 5)}
    seen, again = set(), 0
    for line in x.split("\n"):
        if BLANK.search(line):
            again += line in seen
            seen.add(line)
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", x)), again, len(cover), len(w) < 10 or 100 * len(cover) > 20 * len(w)


def test_quality_measures(spark, docs, texts):
    labels = spark.createDataFrame([(0, 1), (0, None), (1, 0)], "doc_id long, quality int")
    got = {r.doc_id: tuple(r)[1:7] for r in quality.judge(docs, labels).collect()}
    assert got == {d: brute_quality(x) for d, x in texts}


def test_cutoffs_are_certified():
    assert quality.binomial_tail(0, 100, 0.05) == pytest.approx(0.95**100)
    assert quality.binomial_tail(100, 100, 0.05) == pytest.approx(1)
    # 1000 good documents under every cutoff, 50 bad ones over the two laxest
    assert quality.choose_cutoff([30, 20, 10], [1000, 0, 0, 0], [0, 0, 50, 0], 0.01, 0.01, 10) == 20
    # too few good documents certify nothing; good ones over a cutoff stop the sequence before it
    assert quality.choose_cutoff([30, 20, 10], [10, 0, 0, 0], [0, 0, 50, 0], 0.01, 0.01, 10) is None
    assert quality.choose_cutoff([30, 20, 10], [1000, 200, 0, 0], [0, 50, 0, 0], 0.01, 0.01, 10) is None


def test_quality_rejects_junk(spark):
    good = [(i, f"{i} plain words follow each other here without any noise at all {i * 7}", "en") for i in range(3000)]
    junk = [(5000 + i, " ".join(f"n{i}_{j}###" for j in range(20)), "en") for i in range(200)]
    df = spark.createDataFrame(good + junk, "doc_id long, text string, lang string")
    labels = spark.createDataFrame([(d, 1, 0) for d, _, _ in good] + [(d, 0, 0) for d, _, _ in junk], "doc_id long, quality int, toxic int")
    kept = {r.doc_id for r in quality.keep_good(df, labels).collect()}
    assert kept == {d for d, _, _ in good}


def brute_values(x):
    n, chars, symbols, again, repeats, failed = brute_quality(x)
    w, lines = BLANK.findall(x or ""), [y for y in (x or "").split("\n") if BLANK.search(y)]
    capitals, stutters = len(re.findall("[A-Z]", x or "")), sum(a == b for a, b in zip(w[:-1], w[1:], strict=True))
    n, chars = max(n, 1), max(chars, 1)
    return failed, {"symbols": symbols * 1000 // n, "capitals": capitals * 1000 // chars, "stutters": stutters * 1000 // n, "repeats": repeats * 1000 // n, "duplicate_lines": again * 1000 // max(len(lines), 1)}


def brute_verdicts(rows, marks, risk=0.05, level=0.05, price=10):
    """Every set of cutoffs tried by itself, with a tail summed in whole numbers."""
    from fractions import Fraction

    def tail(k, m):
        q = Fraction(risk).limit_denominator(1000)
        return 1 if m == 0 else sum(math.comb(m, i) * q**i * (1 - q) ** (m - i) for i in range(k + 1))

    values = {d: brute_values(x) for d, x, _ in rows}
    strata = {d: lang or "" for d, _, lang in rows}
    label = {}
    for d, mark in marks:
        if mark is not None and d is not None:
            label[d] = min(mark, label.get(d, mark))
    held = [(strata[d], zlib.crc32(str(d).encode()) // 16 % 2 == 0, label[d] > 0, values[d][1]) for d in strata if d in label and not values[d][0]]
    names, cut = sorted({h[0] for h in held}), {}
    for stratum in names:
        one, two = ([(g, v) for z, f, g, v in held if z == stratum and f == half] for half in (True, False))
        ranked = []
        for r, grid in quality.RULES.items():
            gains = [sum((-price if g else 1) for g, v in one if v[r] > c) for c in grid]
            if max(gains) > 0:
                ranked.append((-max(gains), r, gains.index(max(gains))))
        path, now, best, taken = [], {}, 0, {}
        for _, r, last in sorted(ranked):
            for c in quality.RULES[r][: last + 1]:
                now = now | {r: c}
                path.append(now)
        for step in path:
            out = [g for g, v in two if any(v[r] > c for r, c in step.items())]
            if tail(sum(out), sum(g for g, _ in two)) > level / len(names):
                break
            if (gain := sum(-price if g else 1 for g in out)) > best:
                best, taken = gain, step
        cut[stratum] = taken
    return {d: not f and not any(v[r] > c for r, c in cut.get(strata[d], {}).items()) for d, (f, v) in values.items()}, cut


def test_quality_verdicts_equal_brute_force(spark, texts):
    rng = np.random.default_rng(11)
    rows, marks = [(d, x, "en" if d % 3 else None) for d, x in texts], [(d, int(d % 5 > 0)) for d, _ in texts]
    for k in range(900):
        noise = rng.random() < 0.25
        words = [f"w{k}_{j}" + ("#" if noise and rng.random() < 0.4 else "") for j in range(30)]
        words = [w.upper() if noise and rng.random() < 0.3 else w for w in words]
        rows.append((20_000 + k, " ".join(words), ["de", "en", "fr"][k % 3]))
        marks.append((20_000 + k, int(not noise) if rng.random() < 0.995 else int(noise)))
    rows += [(30_000 + k, "too few labelled documents here , yet ten words are in it ###" + " #" * (k % 2), "es") for k in range(20)]
    marks += [(30_000 + k, k % 2) for k in range(20)] + [(20_000, 1), (20_001, None), (None, 1), (77_777, 0)]
    df = spark.createDataFrame([(*r, 1, 2) for r in rows], "doc_id long, text string, lang string, rules int, key int").repartition(3)
    labels = spark.createDataFrame(marks, "doc_id long, quality int")
    want, cut = brute_verdicts(rows, marks)
    assert all(cut[z] for z in ("de", "en", "fr")) and not cut["es"]  # some 100 good documents in a holdout certify cutoffs
    got = {r.doc_id: (r.kept, r.rejected_by != "") for r in quality.judge(df, labels).collect()}
    assert {d: k for d, (k, _) in got.items()} == want
    assert any(hit for _, hit in got.values())


def test_quality_path_goes_rule_by_rule():
    zero = [0] * (len(quality.GRID) + 1)
    at = lambda k, n: [n if i == k else 0 for i in range(len(zero))]
    size = len(quality.GRID)
    good = {r: at(0, 100) for r in quality.RULES}
    bad = {r: zero for r in quality.RULES} | {"symbols": at(size, 5), "repeats": at(size - 2, 9)}
    assert quality.steps_of(good, bad, 10) == [("repeats", 0), ("repeats", 1), ("repeats", 2), ("symbols", 0)]
    assert quality.steps_of(good | {"repeats": at(size - 2, 1)}, bad, 10) == [("symbols", 0)]


def test_secrets(docs, texts):
    def brute(x):
        x = x or ""
        out = [(m.start(), 0, m.end()) for m in re.finditer(r"""(?:[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", x) if len(m[1]) >= 6]
        out += [(m.start(), 1, m.end()) for m in re.finditer(r"AKIA[A-Z0-9]+", x) if len(m[0]) >= 20]
        out += [(m.start(), 2, m.end()) for m in re.finditer(r"[0-9a-f]+", x) if len(m[0]) >= 24]
        text = ",".join(f"{secrets.KINDS[k]}:{s}:{e}" for s, k, e in sorted(out))
        return (*(sum(1 for o in out if o[1] == k) for k in range(3)), hashlib.sha256(text.encode()).hexdigest())

    got = {r.doc_id: (r.n_assign, r.n_access, r.n_hex, r.base_sha256) for r in secrets.find_secrets(docs).collect()}
    assert got == {d: brute(x) for d, x in texts}


@pytest.mark.parametrize("wrap", ["base64", "gzip", "url", "unicode", "nested"])
def test_hidden_secrets(wrap):
    inner = "password = hunter2345"
    one = {
        "base64": lambda: base64.b64encode(inner.encode()).decode(), "gzip": lambda: base64.b64encode(gzip.compress(inner.encode())).decode(), "url": lambda: "pass%77ord%3Dhunter2345", "unicode": lambda: "pass\\u0077ord = hunter2345",
        "nested": lambda: base64.b64encode(base64.b64encode(zlib.compress(inner.encode()))).decode(),
    }[wrap]()
    text = f"é some text {one} more"
    shown, hidden, layers, cut = secrets.scan(text)
    assert not shown and len(hidden) == 1 and not cut and layers >= 1
    start, kind, end = hidden[0]
    assert kind.startswith("assign@") and 12 <= start < end <= 12 + len(one)
    assert secrets.scan("%2525252541 " + "QUFB" * 30)[3] is False  # ends


def test_secrets_in_layers_of_compressed_bytes():
    inner = b"password = hunter2345"
    noise = np.random.default_rng(1).bytes(300).hex().upper().encode()
    packed = gzip.compress(noise + b" " + inner)
    body = base64.b64encode(packed).decode()
    wrapped = "\n".join(body[i : i + 76] for i in range(0, len(body), 76))
    plain = base64.b64encode(b"words before the secret of this test, more of them, " + inner).decode()
    texts = {
        "gzip in gzip": base64.b64encode(gzip.compress(gzip.compress(inner))).decode(), "zlib in gzip": base64.b64encode(gzip.compress(zlib.compress(inner))).decode(),
        "second member": base64.b64encode(gzip.compress(b"nothing here") + gzip.compress(inner)).decode(), "percent": "".join(f"%{b:02x}" for b in packed), "hexadecimal": "data: " + "".join(f"\\x{b:02x}" for b in packed),
        "unicode": "".join(f"\\u{b:04x}" for b in packed), "wrapped": wrapped, "over a line break": plain[:76] + "\n" + plain[76:], "CRLF": wrapped.replace("\n", "\r\n"),
    }
    for name, one in texts.items():
        text = f"some text {one}\nmore words"
        shown, hidden, _, cut = secrets.scan(text)
        assert not shown and not cut, name
        assert any(k.startswith("assign@") and 10 <= s < e <= 10 + len(one) for s, k, e in hidden), name
    assert secrets.scan("a " + base64.b64encode(gzip.compress(b"0" * 5000)).decode(), 1000)[3] is True


def test_secrets_in_base64_glued_to_other_text():
    inner = b"password = hunter2345 and more words"
    body = base64.b64encode(inner).decode()
    dirty = base64.b64encode(b"some words \x01 " + inner + b"\xff\xfe tail").decode()
    packed = base64.b64encode(gzip.compress(inner)).decode()
    texts = {"path": "path/" + body, "dash": "x-" + body, "under": "name_of_it_" + body, "before": body.rstrip("=") + "/file", "control byte": dirty, "packed path": "a/b/" + packed, "zlib path": "ab/" + base64.b64encode(zlib.compress(inner)).decode()}
    for name, one in texts.items():
        text = f"some text {one} more"
        shown, hidden, _, cut = secrets.scan(text)
        assert not shown and not cut, name
        assert any(k.startswith("assign@base64") and 10 <= s < e <= 10 + len(one) for s, k, e in hidden), name
    two = body[:24] + "\n" + body[24:]
    assert any(k == "assign@base64" for _, k, _ in secrets.scan(f"x {two} y")[1])
    start, _, end = next(x for x in secrets.scan("path/" + body)[1])
    assert (start, end) == (5, 5 + -(-8 * len("password = hunter2345") // 6))


def test_secrets_up_to_the_limit():
    inner = b"password = hunter2345 " + b"words " * 500
    for raw in (inner, gzip.compress(inner)):
        shown, hidden, _, cut = secrets.scan("a " + base64.b64encode(raw).decode(), 1000)
        assert not shown and cut and hidden[0][1].startswith("assign@base64")


def test_shards(spark, docs, texts):
    limit = 20_000
    got = sharding.assign(docs, limit).collect()
    assert sorted(r.doc_id for r in got) == sorted(d for d, _ in texts)
    size = collections.Counter()
    for r in got:
        size[r.shard] += r.n_bytes
    for r in got:
        h = format(int(hashlib.md5(str(r.doc_id).encode()).hexdigest()[:15], 16), "060b")
        assert h.startswith(r.shard) and len(r.shard) == r.depth and size[r.shard] == r.shard_bytes
        assert r.fits == (r.shard_bytes <= limit) and (r.fits or r.shard_docs == 1)
        if r.depth:  # the parent had to split
            assert sum(n for s, n in size.items() if s.startswith(r.shard[:-1])) > limit
    deepest = max(r.depth for r in got)
    names = sorted(set(r.shard for r in got))
    assert all(not b.startswith(a) for a, b in zip(names[:-1], names[1:], strict=True))  # no bucket holds another
    assert sum(r.entries for r in sharding.directory(sharding.assign(docs, limit)).collect()) <= 2**deepest  # empty buckets aren't listed


def test_shard_files(spark, docs, tmp_path):
    sharding.write(docs, 50_000, str(tmp_path / "s"))
    assert spark.read.parquet(str(tmp_path / "s")).count() == docs.count()


def test_language_model(docs, texts):
    toks = {d: [*BLANK.findall((x or "").translate(LOW)), "\0"] for d, x in texts}
    out = {d for d in toks if zlib.crc32(str(d).encode()) % 10 == 0}
    c = collections.Counter(w for d in toks if d not in out for w in toks[d])
    n, v = sum(c.values()), len(c)
    got = {r.doc_id: r for r in bloom_lm.score(docs, head=50, flush_at=5_000).collect()}
    held_base = held_score = 0.0
    for d, w in toks.items():
        r = got[d]
        base = sum(math.log10((c[x] + 0.1) / (n + 0.1 * (v + 1))) for x in w)
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (d in out, len(w), sum(c[x] > 0 for x in w), n)
        assert r.base_score == pytest.approx(base, rel=1e-9)
        held_base, held_score = held_base + base * (d in out), held_score + r.score * (d in out)
    assert held_score > held_base  # pairs help on held-out text


def test_language_model_beyond_a_broadcast(docs):
    """A filter too large to broadcast answers by slices with the same error, not with fewer bits."""
    whole = {r.doc_id: r for r in bloom_lm.score(docs).collect()}
    assert 0.02 < whole[0].filter_error < 0.05
    for flush_at in (2_000_000, 3_000):
        got = {r.doc_id: r for r in bloom_lm.score(docs, most_bytes=1 << 10, flush_at=flush_at).collect()}
        for name in ("score", "base_score", "filter_error"):
            assert {d: r[name] for d, r in got.items()} == pytest.approx({d: r[name] for d, r in whole.items()}, rel=1e-9)
        assert [got[d][:5] for d in sorted(got)] == [whole[d][:5] for d in sorted(whole)]


@pytest.mark.parametrize("most_bytes", [1 << 30, 64])
def test_scores_against_exact_counts(docs, texts, most_bytes):
    """With many bits an entry the filter hardly errs, and scores are those of exact counts, rounded to levels."""
    toks = {d: [*BLANK.findall((x or "").translate(LOW)), "\0"] for d, x in texts}
    train = [w for d, w in toks.items() if zlib.crc32(str(d).encode()) % 10]
    c = collections.Counter(t for w in train for t in w)
    pairs = collections.Counter(p for w in train for p in zip([None, *w[:-1]], w, strict=True))
    n, v = sum(c.values()), len(c)
    level = lambda x: (2 ** (x.bit_length() - 1) + 2 ** x.bit_length() - 1) / 2 if x else 0.0
    want = {}
    for d, w in toks.items():
        total = 0.0
        for a, b in zip([None, *w[:-1]], w, strict=True):
            before, pair = level(c["\0" if a is None else a]), level(pairs[a, b])
            total += math.log10(0.4 * min(1, pair / max(before, pair, 1)) + 0.6 * (level(c[b]) + 0.1) / (n + 0.1 * (v + 1)))
        want[d] = total
    got = {r.doc_id: r.score for r in bloom_lm.score(docs, bits_per_entry=500, most_bytes=most_bytes).collect()}
    assert got == pytest.approx(want, rel=0.02)
    assert sum(got[d] == pytest.approx(want[d], rel=1e-9) for d in want) > 0.95 * len(want)


def test_pairs_seen_once_count(spark):
    """A rare pair that training has scores above the same words in an order it lacks."""
    seen = " ".join(f"w{i}" for i in range(200))
    turned = " ".join(f"w{i}" for i in reversed(range(200)))
    trained, held = [next(i for i in range(99) if bloom_lm.held_out(i) == x) for x in (False, True)]
    for most_bytes in (1 << 26, 64):
        got = {r.doc_id: r.score for r in bloom_lm.score(spark.createDataFrame([(trained, seen), (held, turned)], "doc_id long, text string"), most_bytes=most_bytes).collect()}
        assert got[trained] > got[held] + 50


def test_filter_has_no_false_negatives():
    values = np.sort(bloom_lm.mix(np.arange(1, 5001, dtype=np.uint64)))
    counts = np.arange(1, 5001)
    f = bloom_lm.Filter(np.frombuffer(bloom_lm.Filter.slice_bits([common.pack(values, counts)], 1, 1 << 16), np.uint8), 1)
    want = bloom_lm.level_of(counts)
    got = f.levels(values)
    assert (got >= want).all() and (got == want).mean() > 0.8
    assert (f.levels(bloom_lm.mix(np.arange(9000, 12000, dtype=np.uint64))) > 0).mean() < 0.2


def encoded(text):
    from tokenizers import Tokenizer

    tk = encoded.__dict__.setdefault("tk", Tokenizer.from_file(tokens.vocabulary()))
    return np.array([*tk.encode(text or "", add_special_tokens=False).ids, 1], "<u4")


def test_packing(docs, texts):
    want = {}
    for d, x in texts:
        ids = encoded(x)
        for k in range(0, len(ids), 4096):
            want[d, k // 4096] = (k, len(ids[k : k + 4096]), zlib.crc32(ids[k : k + 4096].tobytes()))
    rows = packing.pack(docs).collect()
    assert {(r.doc_id, r.piece): (r.start, r.length, r.ids_crc32) for r in rows} == want and len(rows) == len(want)
    by = collections.defaultdict(list)
    for r in rows:
        by[r.sequence_id].append((r.offset, r.length))
    for places in by.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 4096
    total = sum(w[1] for w in want.values())
    assert len(by) <= 1.25 * -(-total // 4096) + 1


def test_what_goes_on_to_later_rounds_is_bounded(spark, monkeypatch):
    """Documents of which no two fit together, with a few small ones that fill the bins of any partition."""
    monkeypatch.setattr(packing, "ROUNDS", 2)
    texts = [(i, "the " * (2500 if i % 100 else 900)) for i in range(1600)]
    df = spark.createDataFrame(texts, "doc_id long, text string").repartition(8)
    made, keep = [], common.materialise
    monkeypatch.setattr(common, "materialise", lambda d, name: made.append(out := keep(d, name)) or out)
    rows = packing.pack(df, fan_in=4).collect()
    assert len({r.sequence_id for r in rows}) == 1584 and len(rows) == 1600
    assert made[0].filter("sequence_id is null").count() <= 8 * 9


def brute_hits(texts, items):
    word = re.compile(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    found = collections.defaultdict(set)
    for i, x in items:
        w = word.findall((x or "").translate(LOW))
        for k in range(max(1, len(w) - 12) if w else 0):
            found[tuple(w[k : k + 13])].add(i)
    sizes = {len(k) for k in found}
    out = {}
    for d, x in texts:
        w = word.findall((x or "").translate(LOW))
        hit, ids = set(), set()
        for n in sizes:
            for k in range(len(w) - n + 1):
                if f := found.get(tuple(w[k : k + n])):
                    hit.update(range(k, k + n))
                    ids |= f
        out[d] = (len(w), len(hit), len(ids), hashlib.sha256(",".join(sorted(map(str, ids))).encode()).hexdigest(), bool(hit) and 20 * len(hit) >= len(w))
    return out


@pytest.mark.parametrize("block_words", [1_000_000, 300])
def test_decontamination(spark, sf, docs, texts, block_words):
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    items += [(900, None), (901, ""), (902, "two three"), (903, texts[3][1]), (903, "emoji words")]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = {r.doc_id: (r.n_words, r.n_hit, r.n_items, r.items_sha256, r.contaminated) for r in decontaminate.contamination(docs, bench, block_words=block_words).collect()}
    assert got == brute_hits(texts, items)
    clean = {r.doc_id for r in decontaminate.keep_clean(docs, bench, block_words=block_words).collect()}
    assert clean == {d for d, x in got.items() if not x[4]}


def test_proximity(spark):
    df = spark.createDataFrame([(1, "alpha x beta y gamma"), (2, "alpha x x x x x beta gamma"), (3, "alpha beta"), (4, "gamma"), (5, "gamma beta x alpha")], "doc_id long, text string")
    index = decontaminate.build_index(df)
    assert {r.key for r in decontaminate.near(index, ["alpha", "Beta", "gamma"], 5).collect()} == {1, 5}


def test_records(docs, texts):
    want, at = {}, 0
    for d, x in sorted(texts, key=lambda r: r[0]):
        ids = encoded(x)
        want[d] = (at, len(ids), zlib.crc32(ids.tobytes()))
        at += len(ids)
    manifest = records.write_records(docs)
    got = {r.doc_id: (r.start, r.n_tokens, r.ids_crc32) for r in records.read_records(manifest).collect()}
    assert got == want
    one = manifest.orderBy("part").head()
    numbers = list(range(one.records))[::-1]
    back = records.read_at(one.file, numbers)
    first = sorted(d for d, _ in texts)[: one.records]
    assert [int(k) for k, _ in back] == first[::-1]


def test_frames_notice_damage():
    import io

    raw = records.frame(b"some data", records.crc32c) + records.frame(b"", records.crc32c)
    assert records.crc32c(b"123456789") == 0xE3069283
    for width, top in ((2, 65_535), (4, 2**32 - 1)):
        assert records.decode_record(records.encode_record("k", np.array([0, top], "<u4"), width))[1].tolist() == [0, top]
    with pytest.raises(ValueError):
        records.encode_record("k", np.array([65_536], "<u4"), 2)
    assert list(records.read_frames(io.BytesIO(raw), records.crc32c)) == [b"some data", b""]
    for i in range(len(raw)):
        broken = raw[:i] + bytes([raw[i] ^ 1]) + raw[i + 1 :]
        with pytest.raises(ValueError):
            list(records.read_frames(io.BytesIO(broken), records.crc32c))


@pytest.fixture(scope="module")
def pages(spark):
    fake = warc.record("99", "http://x/", b"payload", 7, hashlib.sha256(b"payload").hexdigest(), None).decode()
    long = "<p>" + "equal text " * 50
    rows = [(5, "http://a/ b\r\nX: y", long), (3, None, long), (9, "http://c/", long), (1, "http://d/", ""), (2, "http://e/", None), (4, "u", "short"), (6, "u", "short"), (7, "http://m/", fake + "WARC/1.1\r\nContent-Length: 5\r\n\r\n" + fake), (8, "é", "ä" * 60), (10, "é", "ä" * 60)]
    return spark.createDataFrame(rows, "page_id long, url string, html string").repartition(2)


@pytest.mark.parametrize("compressed", [True, False])
def test_warc(pages, compressed):
    rows = [(r.page_id, (r.html or "").encode()) for r in pages.collect()]
    rep = {}
    for p, x in sorted(rows):
        rep.setdefault(x, p)
    got = {r.page_id: tuple(r)[1:] for r in warc.round_trip(pages, compressed=compressed).collect()}
    want = {p: (len(x), hashlib.sha256(x).hexdigest(), *(("revisit", rep[x]) if len(x) >= 100 and rep[x] != p else ("response", None))) for p, x in rows}
    assert got == want


def test_false_boundaries_are_rejected():
    fake = warc.member(b"not a record", 0)
    inner = warc.record("1", "u", b"x" * 10 + fake + fake, 10 + 2 * len(fake), "d", None)
    data = warc.member(inner, 0) + warc.member(warc.record("2", "u", b"y", 1, "d", None))
    offsets, successors = warc.find_candidates(data, 0, len(data), True)
    keep = warc.reachable(np.array(offsets), np.array(successors), len(data))
    assert len(offsets) == 4 and keep.tolist() == [True, False, False, True]
    with pytest.raises(ValueError):
        warc.reachable(np.array(offsets), np.array(successors), len(data) + 1)


def brute_dedup(texts):
    from subtoken.llm.words import WordHasher

    hasher, every = WordHasher(b"\n", fold=False), []
    for d, x in sorted(texts, key=lambda r: r[0]):
        b = (x or "").encode()
        lines, s, e, _ = hasher(np.frombuffer(b, np.uint8), np.array([0, len(b)]))
        cut = line_dedup.boundaries(lines, 2, 2)
        every += [(d, b[s[i] : e[j - 1]], int(s[i]), int(s[j]) if j < len(s) else len(b)) for i, j in zip(cut[:-1], cut[1:], strict=True) if j - i >= 2]
    seen, gone = set(), collections.defaultdict(list)
    for d, body, lo, hi in every:
        if body in seen:
            gone[d].append((lo, hi))
        seen.add(body)
    out = {}
    for d, x in texts:
        b, last, parts = (x or "").encode(), 0, []
        for lo, hi in gone[d]:
            parts.append(b[last:lo])
            last = hi
        out[d] = (len(gone[d]), hashlib.sha256(b"".join([*parts, b[last:]])).hexdigest())
    return out


def brute_passages(texts):
    """Texts without repeated windows of two lines and without repeated lines of 50 words, by splitting at line feeds."""
    first, places = {}, {}
    for d, x in sorted(texts, key=lambda r: r[0]):
        pieces = (x or "").split("\n")
        full = [k for k, line in enumerate(pieces) if line]
        places[d] = [(a, b, "\n".join(pieces[a : b + 1])) for a, b in [*((k, k) for k in full if len(BLANK.findall(pieces[k])) >= 50), *zip(full[:-1], full[1:], strict=True)]]
        number = {k: i for i, k in enumerate(full)}
        for a, b, body in places[d]:
            first.setdefault(body, (d, number[a]))
    out = {}
    for d, x in texts:
        pieces = (x or "").split("\n")
        full = [k for k, line in enumerate(pieces) if line]
        number = {k: i for i, k in enumerate(full)}
        gone = set()
        for a, b, body in places[d]:
            f, at = first[body]
            if f != d or number[a] - at > number[b] - number[a]:
                gone |= {a, b}
        removed, stay, begin = 0, [], None
        for i, k in enumerate(full):  # a line goes with the line feeds behind it
            if k in gone:
                removed += 1
                for e in range(k, full[i + 1] if i + 1 < len(full) else len(pieces)):
                    pieces[e] = None
        text = "".join(("" if p is None else p) + ("\n" if p is not None and e + 1 < len(pieces) else "") for e, p in enumerate(pieces))
        out[d] = (removed, hashlib.sha256(text.encode()).hexdigest())
    return out


def test_passages_against_brute_force(spark, docs, texts):
    got = {r.doc_id: (r.n_lines_removed, r.text_sha256) for r in line_dedup.report(docs, passages=True).collect()}
    assert got == brute_passages(texts)
    words = " ".join(f"w{i}" for i in range(50))
    rows = [(1, f"head\n\n{words}\nfoot"), (2, f"{words}"), (3, f"x\n{words[:-4]}\ny"), (4, f"a\n{words}\n{words}\n\n"), (5, f"x\n{words[:-4]}\nz")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    got = {r.doc_id: r.text for r in line_dedup.remove_repeats(df, passages=True).collect()}
    assert got == {1: rows[0][1], 2: "", 3: rows[2][1], 4: "a\n", 5: "z"}


def test_content_defined_chunks_come_first(docs, texts):
    """What chunks of the rolling hash remove is removed and reported by the operator that the query and the pipeline call."""
    chunked = {r.doc_id: r.n_lines_removed for r in line_dedup.report(docs).collect()}
    rows = line_dedup.report(docs, passages=True).collect()
    assert {r.doc_id: r.n_rolled_lines for r in rows} == chunked and sum(chunked.values()) > 0
    assert all(r.n_rolled_lines <= r.n_lines_removed for r in rows)


def test_line_dedup(docs, texts):
    got = {r.doc_id: (r.n_chunks_removed, r.text_sha256) for r in line_dedup.report(docs).collect()}
    assert got == brute_dedup(texts)
    assert line_dedup.remove_repeats(docs).columns[:-2] == docs.columns


def test_passage_in_different_places_is_removed(spark):
    passage = "\n".join(f"shared line number {i} of the passage" for i in range(20))
    df = spark.createDataFrame([(i, "\n".join(f"own {i} {j}" for j in range(3 * i + 1)) + "\n" + passage + f"\nend {i}") for i in range(4)], "doc_id long, text string")
    rows = {r.doc_id: r for r in line_dedup.report(df).collect()}
    assert rows[0].n_lines_removed == 0 and all(rows[i].n_lines_removed >= 12 for i in (1, 2, 3))


def test_short_passages_are_found_wherever_they_stand(spark):
    texts = []
    for size in (2, 3, 4):
        passage = "\n".join(f"line {i} of the passage of {size}" for i in range(size))
        texts += [(f"own {len(texts)} {j}", passage, f"end {len(texts)} {j}") for j in range(30)]
    texts.append(("x", "x", "x\nx\ny"))
    df = spark.createDataFrame([(i, "\n".join(x)) for i, x in enumerate(texts)], "doc_id long, text string")
    rows = {r.doc_id: (r.text, r._chunks_removed, r._lines_removed) for r in line_dedup.remove_repeats(df, passages=True).collect()}
    for i, (own, passage, end) in enumerate(texts[:90]):
        size = 2 + i // 30
        assert rows[i] == ((f"{own}\n{passage}\n{end}", 0, 0) if i % 30 == 0 else (f"{own}\n{end}", 1, size))
    assert rows[90] == ("x\nx\ny", 1, 2)  # the first two stay


OPERATORS = {
    "join": lambda d, b, lab: ngram_join.jaccard_components(d), "quality": lambda d, b, lab: quality.judge(d, lab), "secrets": lambda d, b, lab: secrets.find_secrets(d), "shards": lambda d, b, lab: sharding.assign(d, 100), "lm": lambda d, b, lab: bloom_lm.score(d),
    "packing": lambda d, b, lab: packing.pack(d), "decontaminate": lambda d, b, lab: decontaminate.contamination(d, b), "records": lambda d, b, lab: records.round_trip(d), "lines": lambda d, b, lab: line_dedup.report(d),
}


@pytest.mark.parametrize("name", sorted(OPERATORS))
def test_empty_tables_and_null_keys(spark, none, name):
    bench = spark.createDataFrame([], "item_id long, text string")
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    run = OPERATORS[name]
    assert run(none, bench, labels).count() == 0
    odd = spark.createDataFrame(rows_of([(None, "a b c d e f"), (1, "a b c d e f"), (1, "a b c d e f"), (2, None), (3, "")]), SCHEMA)
    assert run(odd, bench, labels).count() == 5


def test_empty_pages(spark, none):
    assert warc.round_trip(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_pipeline_stages(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    now = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        before = now
        now = common.materialise(stage(spark, before, sf), "stage")
        assert now.columns == docs.columns
        old, new = {r.doc_id: r.text for r in before.collect()}, {r.doc_id: r.text for r in now.collect()}
        if name == "line dedup":
            assert {d: hashlib.sha256(x.encode()).hexdigest() for d, x in new.items()} == {d: v[1] for d, v in brute_passages(list(old.items())).items()}
            assert now.filter(F.length("text") != F.col("n_chars")).count() == 0
        else:
            assert new.items() <= old.items()
        if name == "n-gram Jaccard join":
            assert set(new) == {c for _, c in brute_components(list(old.items())).values()}
        if name == "benchmark decontamination":
            items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
            assert set(new) == {d for d, v in brute_hits(list(old.items()), items).items() if not v[4]}
        if name == "quality rules":
            assert set(new) <= {d for d, x in old.items() if not brute_quality(x)[5]}
    assert {r.doc_id for r in corpus_pipeline.STAGES[-1][1](spark, now, sf).collect()} == set(new)


def patterned(size):
    """Two different words of one letter pair: a Thue-Morse word and its complement."""
    word = "a"
    while len(word) < size:
        word += word.translate(str.maketrans("ab", "ba"))
    return word, word.translate(str.maketrans("ab", "ba"))


@pytest.mark.parametrize("size", [64, 1024])
def test_patterned_words_stay_apart(spark, size):
    """Words that a polynomial hash modulo a power of two can't tell apart."""
    x, y = patterned(size)
    rows = [(2, x), (3, y), (5, f"{x} {x}"), (4, " ".join([x, y, *"cdefgh"] * 2))]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r.doc_id: r.component_id for r in ngram_join.jaccard_components(df).collect()} == {2: 2, 3: 3, 5: 5, 4: 4}
    trained = {r.doc_id: r.n_known for r in bloom_lm.score(df.filter("doc_id in (2, 5)").unionByName(spark.createDataFrame([(next(i for i in range(99) if bloom_lm.held_out(i)), y)], df.schema))).collect()}
    assert min(trained.values()) == 1 and sorted(trained.values())[1:] == [2, 3]  # of the held-out word only its end is known
    got = decontaminate.contamination(df, spark.createDataFrame([(1, x)], "item_id long, text string"))
    assert {r.doc_id: r.n_hit for r in got.collect()} == {2: 1, 3: 0, 5: 2, 4: 2}
    swapped = spark.createDataFrame([(1, " ".join([x, *"cdef", y, *"cdef"]))], df.schema).withColumn("lang", F.lit("en"))
    assert quality.measures(swapped).head().n_repeat_words == 0


def test_near_copies_without_their_base(spark, monkeypatch):
    """Many pairs of a group share two thirds of their grams and none is linked: the sketch keeps them from being verified."""
    rng = np.random.default_rng(8)
    base = [f"w{i}" for i in range(200)]
    texts = []
    for i in range(400):
        w = list(base)
        for k in rng.choice(200, 4, replace=False):
            w[k] = f"n{i}_{k}" if i % 2 else f"m{rng.integers(3)}"
        texts.append((i, " ".join(w)))
    df = spark.createDataFrame(texts, "doc_id long, text string").repartition(4)
    pairs, keep = [], common.materialise
    monkeypatch.setattr(common, "materialise", lambda d, name: pairs.append((name, out := keep(d, name))) or out)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.jaccard_components(df).collect()}
    assert got == brute_components(texts)
    assert [d.count() for name, d in pairs if name == "pairs"][-1] < 800  # of 79,800


def test_sketches_bound_the_difference(spark):
    rng = np.random.default_rng(4)
    rows = []
    for n in (3, 40, 120, 129, 150, 260, 700, 1100, 3000):
        x = np.unique(rng.integers(0, 1 << 62, n)).astype(np.uint64)
        for other in (0.9, 0.99):
            y = np.unique(np.concatenate([x[rng.random(len(x)) < other], rng.integers(0, 1 << 62, n // 10).astype(np.uint64)]))
            rows.append((ngram_join.sketch(x).tolist(), ngram_join.sketch(y).tolist(), len(np.setxor1d(x, y))))
    df = spark.createDataFrame(rows, "x array<long>, y array<long>, true int")
    got = df.select(ngram_join.differing(F.col("x"), F.col("y")).alias("a"), ngram_join.differing(F.col("y"), F.col("x")).alias("b"), "true").collect()
    assert all(r.a == r.b <= r.true for r in got) and sum(r.a for r in got) > 0.5 * sum(r.true for r in got if r.true < 400)


def test_keep_one_loses_no_text(spark):
    long = " ".join(f"w{i}" for i in range(50))
    other = " ".join(f"v{i}" for i in range(50))
    rows = [(None, long, 1), (None, other, 2), (1, long + " tail", 3), (1, "a third text that nothing else resembles at all", 4), (1, "", 5), (1, "", 6), (2, None, 7), (3, "same words in this row", 9), (3, "same words in this row", 9), (4, other, 10)]
    df = spark.createDataFrame(rows, "doc_id long, text string, node int")
    kept = sorted((r.doc_id or 0, r.text or "", r.node) for r in ngram_join.keep_one(df).collect())
    want = [(None, long, 1), (None, other, 2), (1, "a third text that nothing else resembles at all", 4), (1, "", 5), (1, "", 6), (2, None, 7), (3, "same words in this row", 9)]
    assert kept == sorted((d or 0, x or "", n) for d, x, n in want)
    assert ngram_join.keep_one(df).columns == df.columns


def test_new_words_of_a_text_are_one_call(monkeypatch):
    from tokenizers import Tokenizer

    from subtoken.llm import tokens

    texts = ["Some words, some marks! foo!? \U0001f600 é Straße 中文。 <not> ﬁ ...", "words again foo and zyxxq.", "", "  "]
    path = tokens.vocabulary()
    whole = Tokenizer.from_file(path)
    for room in (500_000, 3):
        monkeypatch.setattr(tokens, "ROOM", room)
        monkeypatch.setattr(tokens, "_tables", {})
        encode, calls = tokens.encoder(path), []
        runs = tokens._tables[path]
        asked = runs.encode
        runs.encode = lambda text, **options: calls.append(text) or asked(text, **options)  # noqa: B023
        for text in texts:
            want = whole.encode(text, add_special_tokens=False).ids
            assert np.frombuffer(encode(text.encode()), "<u4").tolist() == want
        assert len(calls) == 2
