"""Quality rules as a short-circuit cascade, in DataFrame expressions only.

Every rule is a predicate that rejects. On a sample (SAMPLE_ROWS rows; it steers the order alone and never the verdict)
each rule's cost (seconds to evaluate it) and selectivity (share of rows that it rejects) are measured; the
cascade runs the rules by rejection for each unit of cost, and a row that one rule rejects never reaches the next.

Edge cases: a null text has no words; an empty table gives no rows; null doc_ids and repeated rows stay as they are; other
columns pass through untouched and may have any name.
"""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: White space between words, symbols counted.
SPACE = r"[\x20\x09-\x0D]+"
SYMBOLS = "#*$%&|<>"
WINDOW = 8
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30
MAX_SYMBOL_PERCENT = 40
MAX_DUP_LINE_PERCENT = 40
MIN_DUP_LINES = 4
WORD_LENGTH = (2, 16)
SAMPLE_ROWS = 200


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value computed once: a lambda's argument is bound, an expression inlined in a lambda is not."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words_of(text: Column) -> Column:
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACE), "")


def word_chars(words: Column) -> Column:
    return F.length(F.concat_ws("", words)).cast("long")


def n_symbols(text: Column) -> Column:
    t = F.coalesce(text, F.lit(""))
    return (F.length(t) - F.length(F.translate(t, SYMBOLS, ""))).cast("long")


def n_dup_lines(text: Column) -> Column:
    lines = F.filter(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x: F.length(F.btrim(x, F.lit(" \t\n\x0b\x0c\r"))) > 0)
    return let(lines, lambda x: (F.size(x) - F.size(F.array_distinct(x))).cast("long"))


def n_repeat_words(words: Column, window: int = WINDOW) -> Column:
    """Words inside windows that occur more than once in the row. Linear but for one sort, and that only in rows with a repeat."""

    def covered(windows: Column) -> Column:
        placed = F.sort_array(F.transform(windows, lambda x, i: F.struct(x.alias("h"), i.alias("i"))))
        twice = let(
            placed,
            lambda s: F.filter(s, lambda e, k: F.coalesce(F.get(s, k - 1)["h"] == e["h"], F.lit(False)) | F.coalesce(F.get(s, k + 1)["h"] == e["h"], F.lit(False))),
        )
        at = F.sort_array(F.transform(twice, lambda e: e["i"]))
        spans = let(at, lambda p: F.transform(p, lambda v, k: F.least(F.lit(window), F.coalesce(F.get(p, k + 1) - v, F.lit(window)))))
        return F.aggregate(spans, F.lit(0).cast("long"), lambda a, x: a + x)

    hashes = F.transform(words, lambda w: F.xxhash64(w))
    windows = let(hashes, lambda h: F.transform(F.sequence(F.lit(1), F.size(h) - (window - 1)), lambda i: F.xxhash64(F.slice(h, i, window))))
    counted = let(windows, lambda w: F.when(F.size(F.array_distinct(w)) == F.size(w), F.lit(0).cast("long")).otherwise(covered(w)))
    return F.when(F.size(words) < window + 1, F.lit(0).cast("long")).otherwise(counted)


Counts = dict[str, Column]


def counts(text: Column, words: Column) -> Counts:
    """What rules read, as expressions: none is computed before a rule asks for it."""
    return {
        "n_words": F.size(words).cast("long"),
        "word_chars": word_chars(words),
        "n_symbols": n_symbols(text),
        "n_dup_lines": n_dup_lines(text),
        "n_lines": F.size(F.split(F.coalesce(text, F.lit("")), "\n")).cast("long"),
        "n_repeat_words": n_repeat_words(words),
    }


@dataclass(frozen=True)
class Rule:
    """rejects(counts): a boolean column, true if the row goes."""

    name: str
    rejects: Callable[[Counts], Column]


def default_rules() -> list[Rule]:
    low, high = WORD_LENGTH
    return [
        Rule("few_words", lambda c: c["n_words"] < MIN_WORDS),
        Rule("repeats", lambda c: 100 * c["n_repeat_words"] > MAX_REPEAT_PERCENT * c["n_words"]),
        Rule("symbols", lambda c: 100 * c["n_symbols"] > MAX_SYMBOL_PERCENT * c["n_words"]),
        Rule("word_length", lambda c: let(c["word_chars"], lambda n: (n < low * c["n_words"]) | (n > high * c["n_words"]))),
        Rule("dup_lines", lambda c: let(c["n_dup_lines"], lambda n: (n >= MIN_DUP_LINES) & (100 * n > MAX_DUP_LINE_PERCENT * c["n_lines"]))),
    ]


def taken(df: DataFrame, rows: int) -> DataFrame:
    """At most `rows` rows as a relation of their own. They are taken from as few partitions as hold them: a limit would
    take that many from every partition and send them all to one task."""
    spark = df.sparkSession
    found = df._jdf.takeAsList(rows)
    return DataFrame(spark._jsparkSession.createDataFrame(found, df._jdf.schema()), spark)


def order_rules(df: DataFrame, rules: Sequence[Rule], sample_rows: int = SAMPLE_ROWS, text: str = "text") -> list[Rule]:
    """The rules by rejection per cost, measured on a sample."""
    sample = taken(df.select(F.col(text).alias("t")), sample_rows).select("t", words_of(F.col("t")).alias("w"))
    n = sample.count()
    if not n:
        return list(rules)
    worth, c = {}, counts(F.col("t"), F.col("w"))
    for rule in rules:
        began = time.perf_counter()
        rejected = sample.agg(F.sum(rule.rejects(c).cast("int"))).first()[0] or 0
        worth[rule.name] = (rejected / n) / (time.perf_counter() - began)
    return sorted(rules, key=lambda r: -worth[r.name])


def cascade(c: Counts, rules: Sequence[Rule]) -> Column:
    """The name of the first rule that rejects, or null; later branches aren't evaluated for a rejected row."""
    verdict = F.lit(None).cast("string")
    for rule in reversed(rules):
        verdict = F.when(rule.rejects(c), F.lit(rule.name)).otherwise(verdict)
    return verdict


def passing(df: DataFrame, rules: Sequence[Rule] | None = None, text: str = "text", sample_rows: int = SAMPLE_ROWS) -> DataFrame:
    """The rows of df that no rule rejects. Row-local: no shuffle, no Python."""
    ordered = order_rules(df, rules or default_rules(), sample_rows, text)
    return df.where(let(words_of(F.col(text)), lambda w: F.coalesce(cascade(counts(F.col(text), w), ordered), F.lit(""))) == "")


def signals(df: DataFrame, rules: Sequence[Rule] | None = None, text: str = "text", key: str = "doc_id", sample_rows: int = SAMPLE_ROWS) -> DataFrame:
    """Per row: key, the counts that the rules read, base_failed, and kept, the cascade's verdict over those counts."""
    ordered = order_rules(df, rules or default_rules(), sample_rows, text)
    split = df.select(F.col(key).alias("key"), F.col(text).alias("t"), words_of(F.col(text)).alias("w"))
    counted = split.select("key", *[e.alias(n) for n, e in counts(F.col("t"), F.col("w")).items()])
    c = {n: F.col(n) for n in counted.columns[1:]}
    failed = (c["n_words"] < MIN_WORDS) | (100 * c["n_repeat_words"] > MAX_REPEAT_PERCENT * c["n_words"])
    kept = ~failed & cascade(c, ordered).isNull()
    return counted.select(F.col("key").alias(key), "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", failed.alias("base_failed"), kept.alias("kept"))


SIGNALS_SQL = f"""
WITH w AS (
  SELECT doc_id, coalesce(text, '') AS text,
         list_filter(regexp_split_to_array(coalesce(text, ''), '{SPACE}'), lambda x: x <> '') AS words
  FROM documents
), c AS (
  SELECT doc_id, words, len(words)::BIGINT AS n_words, length(array_to_string(words, ''))::BIGINT AS word_chars,
         (length(text) - length(regexp_replace(text, '[{SYMBOLS}]', '', 'g')))::BIGINT AS n_symbols,
         list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines,
         len(string_split(text, chr(10))) AS n_lines,
         CASE WHEN len(words) < {WINDOW} THEN [] ELSE list_transform(range(1, len(words) - {WINDOW - 2}), lambda i: array_to_string(words[i:i + {WINDOW - 1}], ' ')) END AS windows
  FROM w
), d AS (
  SELECT doc_id, sum(CASE WHEN i > until THEN {WINDOW} ELSE i + {WINDOW - 1} - until END)::BIGINT AS n_repeat_words FROM (
    SELECT doc_id, i, coalesce(lag(i) OVER (PARTITION BY doc_id ORDER BY i) + {WINDOW - 1}, 0) AS until FROM (
      SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS n FROM (
        SELECT doc_id, unnest(windows) AS g, unnest(range(1, len(windows) + 1)) AS i FROM c)) WHERE n > 1)
  GROUP BY doc_id
), s AS (
  SELECT doc_id, n_words, word_chars, n_symbols, (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines, coalesce(n_repeat_words, 0) AS n_repeat_words, n_lines
  FROM c LEFT JOIN d USING (doc_id)
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEAT_PERCENT} * n_words AS base_failed,
       NOT (n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEAT_PERCENT} * n_words OR 100 * n_symbols > {MAX_SYMBOL_PERCENT} * n_words
            OR word_chars < {WORD_LENGTH[0]} * n_words OR word_chars > {WORD_LENGTH[1]} * n_words
            OR (n_dup_lines >= {MIN_DUP_LINES} AND 100 * n_dup_lines > {MAX_DUP_LINE_PERCENT} * n_lines)) AS kept
FROM s
"""
