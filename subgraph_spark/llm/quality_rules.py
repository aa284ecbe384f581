"""Quality rules as a short-circuit cascade, in DataFrame functions only.

Every rule's cost and selectivity are estimated on a bounded sample; rules then run in descending order
of rejection per cost inside one CASE expression, so a rejected text never reaches the dearer rules: those over
letters, lines and words are computed nowhere else. Only the base numbers, which are part of the result, are
measured for every text. The order changes the work, never the verdict: a text is kept if and only if no rule
rejects it. The sample is the head of the table, taken partition by partition until it is full, and is used for
nothing but the order.

Defined results: a null text has no words and is rejected by ``few_words``; repeated rows are judged
alike; an empty table gives an empty result; further columns of the input pass through untouched by
``judge`` and may have any name (helper columns carry the prefix ``_qr_``).
"""

from __future__ import annotations

import time
from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed values of the word and symbol definitions.
WORD = r"[^\x20\x09-\x0D]+"
BLANKS = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
BULLETS = ("-", "*", "•")
#: Rows of the sample on which cost and selectivity of the rules are estimated.
SAMPLE_ROWS = 2000


def count_of(text: Column, characters: str) -> Column:
    """Occurrences of any of the characters, in code points."""
    return (F.length(text) - F.length(F.translate(text, characters, ""))).cast("long")


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Binds a value once: inside a lambda a column expression would be computed anew for each element."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def windows_of(words: Column, span: int = 5) -> Column:
    """Hashes of all windows of ``span`` words, in order."""
    return let(
        F.transform(words, lambda w: F.xxhash64(w)),
        lambda h: F.transform(
            F.sequence(F.lit(0), F.size(h) - F.lit(span)),
            lambda i: F.xxhash64(*(F.get(h, i + F.lit(k)) for k in range(span))),
        ),
    )


def repeated_words(windows: Column, span: int = 5) -> Column:
    """Words that lie in a window found twice or more, from the windows' hashes in order."""
    pairs = F.array_sort(F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

    def places(p: Column) -> Column:
        # equal neighbours in hash order mark a repeated window
        same = lambda x, k: F.coalesce(F.get(p, k)["h"] == x["h"], F.lit(False))
        return F.filter(F.transform(p, lambda x, k: F.when(same(x, k - 1) | same(x, k + 1), x["i"])), lambda i: i.isNotNull())

    return F.aggregate(
        F.array_sort(let(pairs, places)),
        F.struct(F.lit(0).alias("n"), F.lit(-span).alias("at")),
        lambda acc, i: F.struct((acc["n"] + F.least(F.lit(span), i - acc["at"])).alias("n"), i.alias("at")),
        lambda acc: acc["n"].cast("long"),
    )


def measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines and n_repeat_words (all long), and the words and lines."""
    t = F.coalesce(F.col(text), F.lit(""))
    out = docs.withColumn("_qr_words", F.regexp_extract_all(t, F.lit(WORD), F.lit(0)))
    lines = F.filter(F.split(t, "\n", -1), lambda x: F.length(F.translate(x, BLANKS, "")) > 0)
    out = (
        out.withColumn("n_words", F.size("_qr_words").cast("long"))
        .withColumn("word_chars", F.length(F.translate(t, BLANKS, "")).cast("long"))
        .withColumn("n_symbols", count_of(t, SYMBOLS))
        .withColumn("_qr_lines", lines)
        .withColumn("n_dup_lines", (F.size("_qr_lines") - F.size(F.array_distinct("_qr_lines"))).cast("long"))
        .withColumn("_qr_windows", F.when(F.col("n_words") >= 5, windows_of(F.col("_qr_words"))).otherwise(F.array().cast("array<bigint>")))
    )
    repeats = F.size(F.array_distinct("_qr_windows")) < F.size("_qr_windows")
    return out.withColumn(
        "n_repeat_words", F.when(repeats, repeated_words(F.col("_qr_windows"))).otherwise(F.lit(0).cast("long"))
    ).drop("_qr_windows")


@dataclass(frozen=True)
class Rule:
    """A name and the condition under which a text is rejected (never null)."""

    name: str
    rejects: Column


def default_rules(text: str = "text") -> list[Rule]:
    """Base rules and the method's own; thresholds are parameters of the rules, alike at every size."""
    t = F.coalesce(F.col(text), F.lit(""))
    n, chars = F.col("n_words"), F.col("word_chars")
    letters = F.length(F.regexp_replace(t, r"\P{L}+", ""))
    capitals = F.length(F.regexp_replace(t, r"\P{Lu}+", ""))
    lines = F.size("_qr_lines")
    return [
        Rule("few_words", n < 10),
        Rule("repeated_windows", 100 * F.col("n_repeat_words") > 20 * n),
        Rule("symbol_ratio", 10 * F.col("n_symbols") > 4 * n),
        Rule("duplicate_lines", (F.col("n_dup_lines") >= 10) & (F.col("n_dup_lines") * 4 > n)),
        Rule("word_length", (chars > 40 * n) | (chars < 2 * n)),
        Rule("few_letters", 10 * letters < 3 * chars),
        Rule("capitals", (letters >= 50) & (10 * capitals > 8 * letters)),
        Rule("bullet_lines", (lines >= 10) & (10 * F.size(F.filter("_qr_lines", lambda x: F.ltrim(x).substr(1, 1).isin(*BULLETS))) > 9 * lines)),
        Rule("cut_lines", (lines >= 10) & (10 * F.size(F.filter("_qr_lines", lambda x: F.rtrim(x).endswith("...") | F.rtrim(x).endswith("…"))) > 5 * lines)),
        Rule("few_distinct_words", (n >= 50) & (20 * F.size(F.array_distinct("_qr_words")) < n)),
    ]


def estimate(sample: DataFrame, rules: Sequence[Rule]) -> list[tuple[str, float, float]]:
    """(name, seconds, share rejected) of every rule over the cached sample."""
    total = max(1, sample.count())
    found = []
    for rule in rules:
        began = time.perf_counter()
        hit = sample.agg(F.count_if(rule.rejects)).first()[0]
        found.append((rule.name, max(1e-4, time.perf_counter() - began), hit / total))
    return found


def order_rules(rules: Sequence[Rule], estimates: Sequence[tuple[str, float, float]]) -> list[Rule]:
    """Rules by rejections per second, highest first; ties by name."""
    rate = {name: share / cost for name, cost, share in estimates}
    return sorted(rules, key=lambda r: (-rate[r.name], r.name))


def cascade(rules: Sequence[Rule]) -> Column:
    """Name of the first rule that rejects, or null; later rules are not evaluated after a rejection."""
    out = F.when(rules[0].rejects, F.lit(rules[0].name))
    for rule in rules[1:]:
        out = out.when(rule.rejects, F.lit(rule.name))
    return out


def judge(docs: DataFrame, rules: Sequence[Rule] | None = None, text: str = "text", sample_rows: int = SAMPLE_ROWS) -> DataFrame:
    """docs with the measures, base_failed and kept; the cascade's order comes from a bounded sample."""
    rules = list(rules or default_rules(text))
    taken = docs.select(text).limit(sample_rows).collect()  # partition by partition, until there are enough
    head = docs.sparkSession.createDataFrame([(r[0],) for r in taken], f"`{text}` string")
    sample = measures(head, text).persist(StorageLevel.MEMORY_AND_DISK)
    try:
        ordered = order_rules(rules, estimate(sample, rules))
    finally:
        sample.unpersist()
    measured = measures(docs, text)
    n = F.col("n_words")
    measured = measured.withColumn("base_failed", (n < 10) | (100 * F.col("n_repeat_words") > 20 * n))
    return measured.withColumn("kept", cascade(ordered).isNull()).drop("_qr_words", "_qr_lines")


#: The same verdict for DuckDB.
SQL = r"""
WITH t AS (
  SELECT doc_id, coalesce(text, '') AS text FROM documents
), w AS (
  SELECT doc_id, text, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS words,
         list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines
  FROM t
), win AS (
  SELECT doc_id, i, words[i:i+4] AS g FROM w, LATERAL (SELECT unnest(range(1, len(words) - 3)) AS i)
), dup AS (
  SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c FROM win) WHERE c > 1
), cov AS (
  SELECT doc_id, sum(least(5, i - coalesce(before, -5))) AS n_repeat_words
  FROM (SELECT doc_id, i, lag(i) OVER (PARTITION BY doc_id ORDER BY i) AS before FROM dup) GROUP BY doc_id
), m AS (
  SELECT w.doc_id, len(words)::BIGINT AS n_words,
         length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
         length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols,
         (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines,
         coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words,
         length(regexp_replace(text, '\PL+', '', 'g'))::BIGINT AS letters,
         length(regexp_replace(text, '\P{Lu}+', '', 'g'))::BIGINT AS capitals, len(lines) AS n_lines,
         len(list_filter(lines, lambda x: regexp_matches(x, '^ *[-*•]'))) AS n_bullets,
         len(list_filter(lines, lambda x: regexp_matches(x, '([.][.][.]|…) *$'))) AS n_cut,
         len(list_distinct(words)) AS n_distinct
  FROM w LEFT JOIN cov ON cov.doc_id = w.doc_id
), b AS (
  SELECT *, n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM m
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT (base_failed OR 10 * n_symbols > 4 * n_words OR (n_dup_lines >= 10 AND n_dup_lines * 4 > n_words)
            OR word_chars > 40 * n_words OR word_chars < 2 * n_words OR 10 * letters < 3 * word_chars
            OR (letters >= 50 AND 10 * capitals > 8 * letters) OR (n_lines >= 10 AND 10 * n_bullets > 9 * n_lines)
            OR (n_lines >= 10 AND 10 * n_cut > 5 * n_lines) OR (n_words >= 50 AND 20 * n_distinct < n_words)) AS kept
FROM b
"""
