"""Tokenizers, candidate tokens, character and word n-grams: columns and tables, without UDFs."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed value: alternatives of the rule-based tokenizer, the first that fits wins: URLs, e-mail, @names, #tags, numbers, emoticons, abbreviations, words with inner marks, single marks.
RULES = r"https?://\S+|www\.\S+|[\w.+-]+@[\w-]+\.[\w.-]+|@\w+|#\w+|\p{N}+(?:[.,:]\p{N}+)*|[:;=8][-o*']?[)(\]\[dDpP/]|(?:\p{L}\.){2,}|\p{L}+(?:['_-]\p{L}+)*|[^\s\p{L}\p{N}]"
ACCENTS = ("àáâãäåçèéêëìíîïñòóôõöùúûüýÿ", "aaaaaaceeeeiiiinooooouuuuyy")


def words(text: Column, mode: str = "letters", lower: bool = True) -> Column:
    """The tokens of a text, as an array: letter runs, runs between blanks, or by rules."""
    text = F.lower(text) if lower else text
    pattern = {"letters": r"\p{L}+", "space": r"\S+", "rules": RULES}[mode]
    return F.regexp_extract_all(text, F.lit(pattern), F.lit(0))


def tokenize(docs: DataFrame, mode: str = "letters", lower: bool = True) -> DataFrame:
    """One row per token: the columns of docs but the text, pos and tok."""
    rest = [c for c in docs.columns if c != "text"]
    return docs.select(*rest, F.posexplode(words(F.col("text"), mode, lower)).alias("pos", "tok"))


def candidates(docs: DataFrame, min_len: int = 5, max_len: int | None = None, keys: tuple[str, ...] = ("doc_id",), mode: str = "letters", alphabetic: bool = True) -> DataFrame:
    """Candidate tokens by instance, counted: filtered in the array, before they become rows."""
    ok = lambda w: (F.length(w) >= min_len) & (F.lit(True) if max_len is None else F.length(w) <= max_len) & (w.rlike(r"^\p{L}+$") if alphabetic and mode != "letters" else F.lit(True))
    rows = docs.select(*keys, F.explode(F.filter(words(F.col("text"), mode), ok)).alias("tok"))
    return rows.groupBy(*keys, "tok").agg(F.count("*").alias("c"))


def char_grams(text: Column, lo: int, hi: int) -> Column:
    """All character n-grams of lo..hi, in running text with its blanks: overlapping matches of a lookahead, in time linear in the text."""
    each = [F.regexp_extract_all(text, F.lit(rf"(?s)(?=([^\p{{Cs}}].{{{k - 1}}}))"), F.lit(1)) for k in range(lo, hi + 1)]
    return each[0] if len(each) == 1 else F.flatten(F.array(*each))


def word_grams(tokens: Column, lo: int, hi: int) -> Column:
    """All word n-grams of lo..hi, joined by a blank. tokens should be a column: an expression would be computed again for each n-gram."""

    def of(k: int) -> Column:
        return F.when(F.size(tokens) >= k, F.transform(F.sequence(F.lit(1), F.size(tokens) - (k - 1)), lambda i: F.array_join(F.slice(tokens, i, k), " "))).otherwise(F.array().cast("array<string>"))

    each = [tokens if k == 1 else of(k) for k in range(lo, hi + 1)]
    return each[0] if len(each) == 1 else F.flatten(F.array(*each))


def prepared(text: Column, lower: bool = True, strip_accents: bool = False) -> Column:
    text = F.lower(text) if lower else text
    return F.translate(text, *ACCENTS) if strip_accents else text


def grams(docs: DataFrame, kind: str, lo: int, hi: int, keys: tuple[str, ...] = ("doc_id",), lower: bool = True, strip_accents: bool = False, scope: str = "running") -> DataFrame:
    """(keys, g, c): n-grams of each instance with their counts. kind: char or word; scope of char grams: running text, inside words, or inside words padded with a blank on both sides."""
    text = prepared(F.col("text"), lower, strip_accents)
    if kind == "word":
        docs = docs.select(*keys, words(text, lower=False).alias("_tokens"))
        array = word_grams(F.col("_tokens"), lo, hi)
    elif scope == "running":
        array = char_grams(text, lo, hi)
    else:
        pad = " " if scope == "word_padded" else ""
        array = F.flatten(F.transform(words(text, lower=False), lambda w: char_grams(F.concat(F.lit(pad), w, F.lit(pad)), lo, hi)))
    rows = docs.select(*keys, F.explode(array).alias("g"))
    return rows.groupBy(*keys, "g").agg(F.count("*").alias("c"))


def union_grams(*families: DataFrame) -> DataFrame:
    """Several kinds of n-grams as one, each marked by its number so that equal strings of two kinds stay apart."""
    marked = [f.withColumn("g", F.concat(F.lit(f"{i}\u0001"), "g")) for i, f in enumerate(families)]
    out = marked[0]
    for f in marked[1:]:
        out = out.unionByName(f)
    return out


def instance_stats(docs: DataFrame) -> DataFrame:
    """Columns of each instance: characters, tokens, capitals, digits, marks, and the mean length of tokens."""
    text, tok = F.col("text"), words(F.col("text"))
    count = lambda p: F.regexp_count(text, F.lit(p)).cast("long")
    letters = F.aggregate(tok, F.lit(0), lambda a, w: a + F.length(w))
    return docs.select("doc_id", F.length(text).cast("long").alias("n_chars"), F.size(tok).cast("long").alias("n_tokens"), count(r"\p{Lu}").alias("n_caps"), count(r"\p{Nd}").alias("n_digits"), count(r"\p{P}").alias("n_punct"), F.when(F.size(tok) > 0, F.floor(letters * 1000 / F.size(tok)).cast("long")).alias("mean_len_milli"))
