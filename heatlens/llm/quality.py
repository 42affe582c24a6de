"""Line-first quality rules, from DataFrame functions only.

Each line with a word is judged alone: it must hold a sentence's end, must not be navigation
(several separators) nor heavy with symbols, and must not be known boilerplate. Lines that
fail are removed, and a document that loses too much of its text with them is rejected, as
are documents that fail the base rules (too short, too repetitive).

Defined results: a null or empty text has no words and is rejected; repeated rows give
repeated results; other columns are ignored. Words are counted over whole texts.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACE, id_text

#: Characters between words, and symbols: fixed values.
BLANKS = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
#: A sentence's end somewhere in the line, with closing quotes and brackets after it.
SENTENCE_END = r"[.!?…:;。！？][\"'”’»)\]]*(?:[\x20\x09-\x0D]|\z)"
#: Three separators of a menu or bread crumb.
NAVIGATION = r"(?:[|»›•·>][^|»›•·>]*){3}"
BOILERPLATE = (
    r"(?i)\b(?:all rights reserved|terms of (?:use|service)|privacy policy|cookie policy|accept (?:all )?cookies|enable javascript"
    r"|licensed under|copyright (?:\(c\)|©)|subscribe to our newsletter|click here to|lorem ipsum|skip to (?:main )?content)\b"
)


def _length_without(text: Column, chars: str) -> Column:
    return F.length(F.translate(text, chars, ""))


def _let(value: Column, use: Callable[[Column], Column]) -> Column:
    """A value used more than once and made once, also where a filter is pushed below it."""
    return F.transform(F.array(value), use)[0]


def _windows(words: Column) -> Column:
    """Three-word windows as (hash, place), sorted."""
    n = F.size(words)
    window = lambda i: F.struct(F.xxhash64(words[i], words[i + 1], words[i + 2]).alias("h"), i.alias("i"))
    return F.when(n < 3, F.array().cast("array<struct<h:bigint,i:int>>")).otherwise(F.sort_array(F.transform(F.sequence(F.lit(0), n - 3), window)))


def _covered(windows: Column) -> Column:
    """Words in windows that the text has twice: the union of their places."""
    n = F.size(windows)
    twin = lambda x, k: ((k > 0) & (windows[F.greatest(k - 1, F.lit(0))]["h"] == x["h"])) | ((k < n - 1) & (windows[F.least(k + 1, n - 1)]["h"] == x["h"]))
    places = F.sort_array(F.transform(F.filter(windows, twin), lambda x: x["i"]))
    step = lambda a, p: F.struct((p + 3).alias("end"), (a["n"] + p + 3 - F.greatest(p, a["end"])).alias("n"))
    return F.aggregate(places, F.struct(F.lit(0).alias("end"), F.lit(0).alias("n")), step, lambda a: a["n"])


def judge(docs: DataFrame, min_words: int = 50, repeat_pct: int = 50, min_kept_pct: int = 50, symbol_pct: int = 10, carry: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, kept_chars, cleaned.

    ``carry``: columns that are handed on, in a struct of that name.
    """
    more = ["carry"] if carry else []
    has_word = lambda line: F.btrim(line, F.lit(BLANKS)) != ""

    def good(line: Column) -> Column:
        heavy = F.length(line) - _length_without(line, SYMBOLS)
        return line.rlike(SENTENCE_END) & ~line.rlike(NAVIGATION) & (100 * heavy <= symbol_pct * F.length(line)) & ~line.rlike(BOILERPLATE)

    trimmed = F.btrim(F.col("text"), F.lit(BLANKS))
    words = F.when(trimmed == "", F.array().cast("array<string>")).otherwise(F.split(trimmed, SPACE))
    lines = F.filter(F.split("text", "\n"), has_word)
    counted = _let(words, lambda w: F.struct(F.size(w).cast("long").alias("n"), _let(_windows(w), _covered).cast("long").alias("twice")))
    x = id_text(docs, carry=carry).select(
        "doc_id", *more, counted.alias("words"),
        _length_without(F.col("text"), BLANKS).cast("long").alias("word_chars"),
        (F.length("text") - _length_without(F.col("text"), SYMBOLS)).cast("long").alias("n_symbols"),
        _let(lines, lambda v: (F.size(v) - F.size(F.array_distinct(v))).cast("long")).alias("n_dup_lines"),
        F.array_join(F.filter(lines, good), "\n").alias("cleaned"),
    )
    x = x.select("doc_id", *more, F.col("words.n").alias("n_words"), "word_chars", "n_symbols", "n_dup_lines", F.col("words.twice").alias("n_repeat_words"), "cleaned")
    failed = (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > repeat_pct * F.col("n_words"))
    x = x.select("*", failed.alias("base_failed"), _length_without(F.col("cleaned"), BLANKS).cast("long").alias("kept_chars"))
    kept = ~F.col("base_failed") & (100 * F.col("kept_chars") >= min_kept_pct * F.col("word_chars"))
    return x.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", kept.alias("kept"), "kept_chars", "cleaned", *more)


def _literal(pattern: str) -> str:
    return "'" + pattern.replace("'", "''") + "'"


#: The same for DuckDB, whose patterns write \z and the symbols alike.
ORACLE_SQL = f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT doc_id, text, regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+') AS ws,
             list_filter(string_split(text, chr(10)), lambda l: regexp_matches(l, '[^\\x20\\x09-\\x0D]')) AS lines FROM d),
g AS (SELECT doc_id, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS g FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS i FROM w)),
c AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM g),
r AS (SELECT doc_id, count(DISTINCT i + k) AS n FROM c, (VALUES (0), (1), (2)) AS v(k) WHERE n > 1 GROUP BY doc_id),
x AS (SELECT w.doc_id, len(ws)::BIGINT AS n_words, length(regexp_replace(text, '[\\x20\\x09-\\x0D]+', '', 'g'))::BIGINT AS word_chars,
             length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols,
             (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(r.n, 0)::BIGINT AS n_repeat_words,
             array_to_string(list_filter(lines, lambda l: regexp_matches(l, {_literal(SENTENCE_END)}) AND NOT regexp_matches(l, {_literal(NAVIGATION)})
                 AND 100 * length(regexp_replace(l, '[^#*$%&|<>]+', '', 'g')) <= 10 * length(l) AND NOT regexp_matches(l, {_literal(BOILERPLATE)})), chr(10)) AS cleaned
      FROM w LEFT JOIN r USING (doc_id)),
y AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
             length(regexp_replace(cleaned, '[\\x20\\x09-\\x0D]+', '', 'g'))::BIGINT AS kept_chars FROM x)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND 100 * kept_chars >= 50 * word_chars AS kept, kept_chars FROM y
"""
