"""Line-first cleaning: each line is judged by punctuation, navigation and boilerplate rules, failing lines go, and a
document that loses too much of its text is rejected. DataFrame functions only, no shuffle: each document is one row.

Defined results: null text has no words, so its counts are 0 and it fails the base rules; repeated rows are judged each for
itself; an empty table gives an empty result; extra columns are passed through by `clean`, replaced where names clash.
Cost of a text of n words is O(n log n) at most: repeats are found by sorting window hashes, never by comparing pairs.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from vecbucket.llm.common import GAP, let, table

WINDOW = 5


@dataclass(frozen=True)
class LineRules:
    """Limits of the line rules and of the verdict."""

    min_words: int = 10
    max_repeat_percent: int = 20
    unpunctuated_words: int = 8
    max_symbol_percent: int = 6
    max_separator_percent: int = 20
    max_shout_percent: int = 50
    max_lost_percent: int = 50


# Marks that end or structure a sentence, separators of navigation lines, opening words of boilerplate lines.
SENTENCE_MARKS = r"[.!?:;…。！？]"
NAVIGATION_MARKS = r"(?:^|[\x20\x09])(?:\||»|›|>|•|·|::)(?=[\x20\x09]|$)"
BOILERPLATE = r"(?i)^[\x20\x09]*(?:click here|read more|sign in|log in|sign up|subscribe|share this|follow us|skip to content|back to top|all rights reserved|cookie (?:policy|settings)|we use cookies|terms of (?:use|service)|privacy policy|javascript is (?:disabled|required)|lorem ipsum)\b"
SYMBOLS = "#*$%&|<>"


def _split_words(line: Column) -> Column:
    return F.array_remove(F.split(line, GAP), "")


def _joined_chars(words: Column) -> Column:
    return F.length(F.array_join(words, ""))


def _symbols(text: Column) -> Column:
    return F.when(text.rlike(f"[{SYMBOLS}]"), F.length(text) - F.length(F.translate(text, SYMBOLS, ""))).otherwise(0)


def line_verdict(line: Column, words: Column, rules: LineRules) -> Column:
    """The name of the first rule a line breaks, null if it passes. Costly counts stand behind cheap tests."""
    n_words = F.size(words)
    letters = F.length(F.regexp_replace(line, r"[^\p{L}]+", ""))
    capitals = F.length(F.regexp_replace(line, r"[^\p{Lu}]+", ""))
    separators = F.regexp_count(line, F.lit(NAVIGATION_MARKS))
    return (
        F.when(n_words == 0, None)
        .when(line.rlike(BOILERPLATE), F.lit("boilerplate"))
        .when((n_words >= 4) & line.rlike("[|»›>•·:]") & (separators * 100 > n_words * rules.max_separator_percent), F.lit("navigation"))
        .when((n_words >= 4) & line.rlike(f"[{SYMBOLS}]") & (_symbols(line) * 100 > _joined_chars(words) * rules.max_symbol_percent), F.lit("symbols"))
        .when(line.rlike(r"\p{Lu}\P{Ll}*\p{Lu}") & (letters >= 20) & (capitals * 100 > letters * rules.max_shout_percent), F.lit("shouting"))
        .when((n_words >= rules.unpunctuated_words) & ~line.rlike(SENTENCE_MARKS), F.lit("punctuation"))
    )


def repeat_words(words: Column) -> Column:
    """Words lying in 5-word windows that occur twice or more in the text, the first included."""
    n = F.size(words)
    windows = F.when(
        n >= WINDOW,
        F.transform(
            F.sequence(F.lit(0), n - WINDOW),
            lambda i: F.xxhash64(*[words[i + j] for j in range(WINDOW)]),
        ),
    ).otherwise(F.array().cast("array<bigint>"))

    def covered(starts: Column) -> Column:
        m = F.size(starts)
        gain = F.transform(starts, lambda s, i: F.when(i == m - 1, WINDOW).otherwise(F.least(F.lit(WINDOW), F.get(starts, i + 1) - s)))
        return F.aggregate(gain, F.lit(0).cast("long"), lambda a, x: a + x)

    def repeated(hashes: Column) -> Column:
        ordered = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def starts(s: Column) -> Column:
            marked = F.transform(
                s,
                lambda e, j: F.when((F.get(s, j + 1)["h"] == e["h"]) | ((j > 0) & (F.get(s, F.greatest(j - 1, F.lit(0)))["h"] == e["h"])), e["i"]),
            )
            return F.sort_array(F.filter(marked, lambda x: x.isNotNull()))

        return let(let(ordered, starts), covered)

    return let(windows, lambda w: F.when(F.size(F.array_distinct(w)) == F.size(w), F.lit(0).cast("long")).otherwise(repeated(w)))


def judge(df: DataFrame, text: str = "text", rules: LineRules = LineRules()) -> DataFrame:
    """Add counts, `base_failed`, the kept lines' text `clean_text`, the loss and the verdict `kept`."""
    body = F.coalesce(F.col(text), F.lit(""))
    own = ["word_chars", "n_symbols", "n_words", "n_dup_lines", "n_repeat_words", "base_failed", "clean_text", "lost_chars", "n_bad_lines", "kept"]

    def judged(line: Column) -> Column:
        return let(_split_words(line), lambda w: F.struct(line.alias("line"), w.alias("words"), line_verdict(line, w, rules).alias("broken")))

    worded = F.transform(F.filter("_lines", lambda x: F.size(x["words"]) > 0), lambda x: x["line"])
    return (
        df.drop(*[c for c in own if c != text])
        .withColumn("_lines", F.transform(F.split(body, "\n"), judged))
        .withColumns({"_words": F.flatten(F.transform("_lines", lambda x: x["words"])), "_worded": worded, "_bad": F.filter("_lines", lambda x: x["broken"].isNotNull())})
        .withColumns(
            {
                "n_words": F.size("_words").cast("long"),
                "word_chars": _joined_chars(F.col("_words")).cast("long"),
                "n_symbols": _symbols(body).cast("long"),
                "n_dup_lines": (F.size("_worded") - F.size(F.array_distinct("_worded"))).cast("long"),
                "n_repeat_words": repeat_words(F.col("_words")).cast("long"),
                "clean_text": F.when(F.size("_bad") == 0, F.col(text)).otherwise(F.array_join(F.transform(F.filter("_lines", lambda x: x["broken"].isNull()), lambda x: x["line"]), "\n")),
                "n_bad_lines": F.size("_bad").cast("long"),
                "lost_chars": F.aggregate("_bad", F.lit(0).cast("long"), lambda a, x: a + _joined_chars(x["words"])),
            }
        )
        .withColumn("base_failed", (F.col("n_words") < rules.min_words) | (F.col("n_repeat_words") * 100 > F.col("n_words") * rules.max_repeat_percent))
        .withColumn("kept", ~F.col("base_failed") & (F.col("lost_chars") * 100 <= F.col("word_chars") * rules.max_lost_percent))
        .drop("_words", "_lines", "_worded", "_bad")
    )


def clean(df: DataFrame, text: str = "text", rules: LineRules = LineRules()) -> DataFrame:
    """The kept documents with their failing lines removed."""
    columns = df.columns
    return judge(df, text, rules).where("kept").withColumn(text, F.col("clean_text")).select(columns)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return judge(docs).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "n_bad_lines", "lost_chars")


ORACLE = r"""
WITH d AS (
  SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t FROM documents
), w AS (
  SELECT r, doc_id, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS ws FROM d
), g AS (
  SELECT r, unnest(range(1, len(ws) - 3)) AS i, ws FROM w WHERE len(ws) >= 5
), h AS (
  SELECT r, i, array_to_string(ws[i:i + 4], ' ') AS s FROM g
), c AS (
  SELECT r, i, count(*) OVER (PARTITION BY r, s) AS n FROM h
), p AS (
  SELECT r, count(DISTINCT i + k) AS n FROM c, range(0, 5) AS q(k) WHERE c.n >= 2 GROUP BY r
), l AS (
  SELECT r, unnest(string_split(t, chr(10))) AS line FROM d
), v AS (
  SELECT r, line, len(regexp_extract_all(line, '[^\x20\x09-\x0D]+')) AS n, length(regexp_replace(line, '[\x20\x09-\x0D]+', '', 'g')) AS k,
    len(regexp_extract_all(line, '\p{L}')) AS a, len(regexp_extract_all(line, '\p{Lu}')) AS u, len(regexp_extract_all(line, '[#*$%&|<>]')) AS y,
    len(list_filter(regexp_split_to_array(line, '[\x20\x09]'), lambda x: x IN ('|', '»', '›', '>', '•', '·', '::'))) AS nav
  FROM l
), b AS (
  SELECT *, CASE WHEN n = 0 THEN 0
    WHEN regexp_matches(line, '(?i)^[\x20\x09]*(?:click here|read more|sign in|log in|sign up|subscribe|share this|follow us|skip to content|back to top|all rights reserved|cookie (?:policy|settings)|we use cookies|terms of (?:use|service)|privacy policy|javascript is (?:disabled|required)|lorem ipsum)\b') THEN 1
    WHEN nav * 100 > n * 20 AND n >= 4 THEN 1
    WHEN y * 100 > k * 6 AND n >= 4 THEN 1
    WHEN a >= 20 AND u * 100 > a * 50 THEN 1
    WHEN n >= 8 AND NOT regexp_matches(line, '[.!?:;…。！？]') THEN 1 ELSE 0 END AS bad
  FROM v
), s AS (
  SELECT r, sum(k)::BIGINT AS word_chars, sum(y)::BIGINT AS n_symbols, (count(*) FILTER (n > 0) - count(DISTINCT line) FILTER (n > 0))::BIGINT AS n_dup_lines,
    sum(bad)::BIGINT AS n_bad_lines, coalesce(sum(k) FILTER (bad = 1), 0)::BIGINT AS lost_chars
  FROM b GROUP BY r
), f AS (
  SELECT doc_id, len(ws)::BIGINT AS n_words, word_chars, n_symbols, n_dup_lines, coalesce(p.n, 0)::BIGINT AS n_repeat_words, n_bad_lines, lost_chars
  FROM w JOIN s USING (r) LEFT JOIN p USING (r)
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed,
  NOT (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AND lost_chars * 100 <= word_chars * 50 AS kept, n_bad_lines, lost_chars
FROM f
"""
