r"""Operator 2: line-first quality rules (DataFrame functions only).

Each line with a word is held against punctuation, navigation, symbol, shouting and boilerplate rules; repeats of an
earlier line count as boilerplate. Failing lines are removed, and a document is rejected when the removed lines held
more than `max_lost` percent of its words, or when a base rule fails.

Words are runs of anything but ASCII white space. Base measures: word_chars, n_symbols, n_dup_lines, n_repeat_words
(words in 8-word windows that occur twice or more in the text); a document fails them with under 20 words or with more
than 30 percent repeated words.

Defined results: null and empty texts have no words and fail; there is no length limit; ties and repeated rows are
judged alike; columns of the input other than doc_id and text don't matter; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read_table

SPACES = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
WINDOW = 8
MIN_WORDS = 20
MAX_REPEATED = 30
MAX_LOST = 30
#: A line ends well with one of these, closing quotes and brackets behind them allowed.
ENDING = r"[.!?:;,…。！？][\"')\]”’»]*[ \t\r]*$"
#: Menus, breadcrumbs and rows of links: three separators or more.
SEPARATOR = r"(?:[|»›•·>][^|»›•·>]*){3}"
BOILERPLATE = (
    r"(?i)(?:cookie (?:policy|settings|notice)|uses cookies|accept (?:all )?cookies|privacy policy|terms of (?:use|service)|all rights reserved"
    r"|enable javascript|javascript is (?:disabled|required)|lorem ipsum|sign (?:in|up) (?:to|for)|log in to|subscribe to (?:our|the)|our newsletter"
    r"|click here|read more|share (?:this|on) |follow us on|powered by|skip to (?:main )?content|back to top|page not found|copyright ©)"
)
BOILERPLATE_WORDS = 30
SHORT_LINE = 4


def words_of(text: Column) -> Column:
    """Words of a text; white space becomes blanks first, so that the split needs no regex engine."""
    return F.array_remove(F.split(F.translate(text, SPACES, " " * len(SPACES)), " "), "")


def count_chars(text: Column, chars: str) -> Column:
    return F.length(text) - F.length(F.translate(text, chars, ""))


def line_fault(line: Column, n_words: Column) -> Column:
    """Name of the first rule that the line breaks, else null."""
    letters = F.length(F.regexp_replace(line, r"[^\p{L}]", ""))
    capitals = F.length(F.regexp_replace(line, r"[^\p{Lu}]", ""))
    return (
        F.when(~line.rlike(ENDING) & (n_words < SHORT_LINE), F.lit("punctuation"))
        .when(line.rlike(SEPARATOR), F.lit("navigation"))
        .when(10 * count_chars(line, SYMBOLS) > 3 * n_words, F.lit("symbols"))
        .when(line.rlike(r"\p{Lu}{4}") & (n_words >= 3) & (10 * capitals > 6 * letters), F.lit("shouting"))
        .when((n_words <= BOILERPLATE_WORDS) & line.rlike(BOILERPLATE), F.lit("boilerplate"))
    )


def clean_lines(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs + `clean_text` (kept lines) and `n_kept_words`; blank lines go, a repeated line stays once."""
    lines = F.filter(F.split(F.col(text), "\n"), lambda x: F.length(F.translate(x, SPACES, "")) > 0)
    kept = F.array_distinct(F.filter(lines, lambda x: line_fault(x, F.size(words_of(x))).isNull()))
    out = docs.withColumn("clean_text", F.coalesce(F.array_join(kept, "\n"), F.lit("")))
    return out.withColumn("n_kept_words", F.size(words_of(F.col("clean_text"))).cast("long"))


def measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs + n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed."""
    body = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(body, "\n"), lambda x: F.length(F.translate(x, SPACES, "")) > 0)
    out = docs.withColumn("__hashes", F.transform(words_of(body), lambda w: F.xxhash64(w)))
    out = out.withColumn("n_words", F.size("__hashes").cast("long"))
    out = out.withColumn("word_chars", F.length(F.translate(body, SPACES, "")).cast("long"))
    out = out.withColumn("n_symbols", count_chars(body, SYMBOLS).cast("long"))
    out = out.withColumn("__lines", lines)
    out = out.withColumn("n_dup_lines", (F.size("__lines") - F.size(F.array_distinct("__lines"))).cast("long"))
    # a window's hash stands for its eight words; only texts with an equal pair of hashes are looked at further
    starts = F.sequence(F.lit(0), F.size("__hashes") - WINDOW)
    window = lambda i: F.xxhash64(*[F.get(F.col("__hashes"), i + k) for k in range(WINDOW)])
    out = out.withColumn("__windows", F.when(F.col("n_words") >= WINDOW, F.transform(starts, window)))
    repeats = F.size(F.array_distinct("__windows")) < F.size("__windows")
    out = out.withColumn("__sorted", F.when(repeats, F.sort_array(F.transform("__windows", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))))
    near = lambda i: F.get(F.col("__sorted"), i)["h"]
    # the first argument keeps a window's start if a neighbour in hash order is the same window
    twice = F.transform("__sorted", lambda x, i: F.when((x["h"] == near(i - 1)) | (x["h"] == near(i + 1)), x["i"]))
    out = out.withColumn("__starts", F.sort_array(F.filter(twice, lambda x: x.isNotNull())))
    zero = F.struct(F.lit(0).cast("long").alias("n"), F.lit(0).alias("end"))
    covered = F.aggregate("__starts", zero, lambda a, s: F.struct((a["n"] + F.least(F.lit(WINDOW), s + WINDOW - a["end"])).cast("long").alias("n"), (s + WINDOW).alias("end")), lambda a: a["n"])
    out = out.withColumn("n_repeat_words", F.coalesce(covered, F.lit(0)).cast("long"))
    out = out.withColumn("base_failed", (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MAX_REPEATED * F.col("n_words")))
    return out.drop("__hashes", "__lines", "__windows", "__sorted", "__starts")


def judge(docs: DataFrame, text: str = "text", max_lost: int = MAX_LOST) -> DataFrame:
    """measures() + clean_lines() + `kept`."""
    # The fence is always true, but keeps a later filter on `kept` above the columns below; pushed down, it would put whole
    # arrays in place of their names inside the array functions.
    out = clean_lines(measures(docs, text), text).withColumn("__fence", F.monotonically_increasing_id())
    enough = 100 * (F.col("n_words") - F.col("n_kept_words")) <= max_lost * F.col("n_words")
    return out.withColumn("kept", ~F.col("base_failed") & enough & (F.col("__fence") >= 0)).drop("__fence")


def op2_line_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    judged = judge(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "n_kept_words", "kept")


_WS = r"[\x20\x09-\x0D]"
_LINE_WORDS = rf"len(list_filter(regexp_split_to_array(x, '{_WS}+'), lambda w: w <> ''))"
_NONBLANK = rf"list_filter(string_split(t, chr(10)), lambda x: length(regexp_replace(x, '{_WS}', '', 'g')) > 0)"
_ENDING = ENDING.replace("'", "''")
_OK = rf"""NOT (
  (NOT regexp_matches(x, '{_ENDING}') AND {_LINE_WORDS} < {SHORT_LINE})
  OR regexp_matches(x, '{SEPARATOR}')
  OR 10 * length(regexp_replace(x, '[^#*$%&|<>]', '', 'g')) > 3 * {_LINE_WORDS}
  OR (regexp_matches(x, '\p{{Lu}}{{4}}') AND {_LINE_WORDS} >= 3
      AND 10 * length(regexp_replace(x, '[^\p{{Lu}}]', '', 'g')) > 6 * length(regexp_replace(x, '[^\p{{L}}]', '', 'g')))
  OR ({_LINE_WORDS} <= {BOILERPLATE_WORDS} AND regexp_matches(x, '{BOILERPLATE}')))"""
_SQL = rf"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT doc_id, t, list_filter(regexp_split_to_array(t, '{_WS}+'), lambda x: x <> '') AS ws, {_NONBLANK} AS ls FROM d),
win AS (SELECT doc_id, p, array_to_string(ws[p:p + {WINDOW - 1}], ' ') AS g
        FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - {WINDOW - 2})) AS p FROM w WHERE len(ws) >= {WINDOW})),
twice AS (SELECT doc_id, p FROM (SELECT doc_id, p, count(*) OVER (PARTITION BY doc_id, g) AS c FROM win) WHERE c >= 2),
covered AS (SELECT doc_id, count(DISTINCT q) AS n FROM (SELECT doc_id, unnest(range(p, p + {WINDOW})) AS q FROM twice) GROUP BY doc_id),
lines AS (SELECT doc_id, t, ws, ls, array_to_string(list_filter(ls, lambda x, i: list_position(ls, x) = i AND {_OK}), chr(10)) AS kept_text FROM w),
m AS (SELECT lines.doc_id, len(ws)::BIGINT AS n_words, length(regexp_replace(t, '{_WS}', '', 'g'))::BIGINT AS word_chars,
             length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines,
             coalesce(n, 0)::BIGINT AS n_repeat_words,
             len(list_filter(regexp_split_to_array(kept_text, '{_WS}+'), lambda x: x <> ''))::BIGINT AS n_kept_words
      FROM lines LEFT JOIN covered ON lines.doc_id = covered.doc_id)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       (n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEATED} * n_words) AS base_failed, n_kept_words,
       NOT (n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEATED} * n_words)
         AND 100 * (n_words - n_kept_words) <= {MAX_LOST} * n_words AS kept
FROM m
"""

QUERIES = {"op2_line_quality": op2_line_quality}
ORACLE_SQL = {"op2_line_quality": _SQL}
