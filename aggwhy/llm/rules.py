"""Quality rules: a threshold table compiled into one Spark projection; no user functions.

Defined cases: a null text has no words and fails the base rule; an empty table gives no rows; rows that repeat an id
are rows of their own; further columns are ignored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common as C

# Frequent function words of English, French, German and Spanish.
STOP_WORDS = (
    "the of to and a in is it that was for on are with as be at this by from or have an "
    "le la les de des du et en un une que qui dans est pour sur au aux avec ne pas "
    "der die das und ist ein eine zu den dem mit von auf für im nicht sich als auch "
    "el los las y un una que en por con para se del al no su es"
).split()
SPAN = 8


@dataclass(frozen=True)
class Rule:
    """Holds if low <= 100 * part / whole <= high; a bound of None is open. part and whole are SQL over the counts."""

    name: str
    part: str
    whole: str
    low: int | None = None
    high: int | None = None

    def sql(self) -> str:
        ends = [f"100 * {self.part} >= {self.low} * {self.whole}"] if self.low is not None else []
        ends += [f"100 * {self.part} <= {self.high} * {self.whole}"] if self.high is not None else []
        return "(" + " AND ".join(ends) + ")"


RULES = (
    Rule("mean word length", "word_chars", "n_words", 200, 1200),
    Rule("symbols to words", "n_symbols", "n_words", None, 20),
    Rule("exclamation marks to words", "n_bangs", "n_words", None, 30),
    Rule("stop words to words", "n_stop", "n_words", 4, None),
    Rule("capital letters to characters", "n_upper", "word_chars", None, 50),
    Rule("repeated lines to lines", "n_dup_lines", "n_lines", None, 50),
)
BASE = "(n_words < 20 OR 100 * n_repeat_words > 30 * n_words)"
_STOP = ", ".join(f"'{w}'" for w in dict.fromkeys(STOP_WORDS))
_SPACES = r"' \t\n\x0B\f\r'".replace(r"\x0B", "\\u000B").replace(r"\f", "\\u000C")
_UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def counts(docs: DataFrame) -> DataFrame:
    """Every count that the rules read, for each row of docs. Each step is a projection of the one before, so that
    Catalyst computes the word array once."""
    grams = ", ".join(f"wh[i + {k}]" for k in range(SPAN))
    df = C.texts_of(docs).selectExpr("doc_id", "coalesce(text, '') AS text")
    df = df.selectExpr("doc_id", "text", r"regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+', 0) AS words", r"filter(split(text, '\n', -1), l -> l rlike '[^\\x20\\x09-\\x0D]') AS lines")
    df = df.selectExpr(
        "doc_id",
        "CAST(size(words) AS BIGINT) AS n_words",
        f"CAST(length(translate(text, {_SPACES}, '')) AS BIGINT) AS word_chars",
        "CAST(length(text) - length(translate(text, '#*$%&|<>', '')) AS BIGINT) AS n_symbols",
        "CAST(length(text) - length(translate(text, '!', '')) AS BIGINT) AS n_bangs",
        f"CAST(length(text) - length(translate(text, '{_UPPER}', '')) AS BIGINT) AS n_upper",
        "CAST(size(lines) AS BIGINT) AS n_lines",
        "CAST(size(lines) - size(array_distinct(lines)) AS BIGINT) AS n_dup_lines",
        f"CAST(size(filter(words, w -> lower(w) IN ({_STOP}))) AS BIGINT) AS n_stop",
        "transform(words, w -> xxhash64(w)) AS wh",
    )
    own = [c for c in df.columns if c != "wh"]
    df = df.selectExpr(*own, f"IF(n_words < {SPAN}, CAST(array() AS ARRAY<BIGINT>), transform(sequence(0, CAST(n_words AS INT) - {SPAN}), i -> xxhash64({grams}))) AS win")
    df = df.selectExpr(*own, "IF(size(array_distinct(win)) = size(win), NULL, sort_array(transform(win, (h, i) -> struct(h, i)))) AS srt")
    df = df.selectExpr(*own, "sort_array(transform(filter(transform(srt, (x, k) -> struct(x.i AS i, (k > 0 AND srt[greatest(k - 1, 0)].h = x.h) OR (k < size(srt) - 1 AND srt[least(k + 1, size(srt) - 1)].h = x.h) AS r)), y -> y.r), y -> y.i)) AS at")
    return df.selectExpr(*own, f"coalesce(aggregate(transform(at, (p, k) -> IF(k < size(at) - 1, least({SPAN}, at[least(k + 1, size(at) - 1)] - p), {SPAN})), 0L, (a, x) -> a + x), 0L) AS n_repeat_words")


def verdicts(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The counts with base_failed, failed (names of the rules that do not hold) and kept."""
    failed = ", ".join(f"IF({r.sql()}, NULL, '{r.name}')" for r in rules)
    return counts(docs).selectExpr("*", f"{BASE} AS base_failed", f"filter(array({failed}), x -> x IS NOT NULL) AS failed").selectExpr("*", "NOT base_failed AND size(failed) = 0 AS kept")


COLUMNS = ("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept")


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return verdicts(C.table(spark, sf_dir, "documents")).select(*COLUMNS)


ORACLE_OP8 = rf"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS text, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w,
                  list_filter(string_split(coalesce(text, ''), chr(10)), lambda l: regexp_matches(l, '[^\x20\x09-\x0D]')) AS lines FROM documents),
p AS (SELECT doc_id, p, array_to_string(list_slice(w, p, p + {SPAN - 1}), ' ') AS s
      FROM d, LATERAL (SELECT unnest(range(1, len(w) - {SPAN - 2})) AS p) q WHERE len(w) >= {SPAN}),
again AS (SELECT doc_id, p FROM (SELECT doc_id, p, count(*) OVER (PARTITION BY doc_id, s) AS n FROM p) WHERE n > 1),
rep AS (SELECT doc_id, count(DISTINCT p + k) AS n FROM again, range(0, {SPAN}) r(k) GROUP BY doc_id),
c AS (SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words,
  CAST(length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g')) AS BIGINT) AS word_chars,
  CAST(length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
  length(text) - length(replace(text, '!', '')) AS n_bangs,
  length(text) - length(regexp_replace(text, '[A-Z]', '', 'g')) AS n_upper,
  len(lines) AS n_lines, CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) AS n_dup_lines,
  len(list_filter(w, lambda x: lower(x) IN ({_STOP}))) AS n_stop, CAST(coalesce(r.n, 0) AS BIGINT) AS n_repeat_words
  FROM d LEFT JOIN rep r USING (doc_id))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, {BASE} AS base_failed,
       NOT {BASE} AND {" AND ".join(r.sql() for r in RULES)} AS kept FROM c
"""
