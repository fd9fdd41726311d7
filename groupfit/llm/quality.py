"""Quality rules as a short-circuit cascade, in DataFrame operations only."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WHITE, WORD

WINDOW = 5
#: Rows that rule costs and selectivities are estimated on, how thinly they are drawn, and bytes of a text that is too long
#: for it. They set the order of the rules only, never a verdict.
SAMPLE_ROWS, SAMPLE_STEP, SAMPLE_BYTES = 256, 8, 1 << 18


def words(text: Column) -> Column:
    return F.regexp_extract_all(text, F.lit(WORD), F.lit(0))


def let(value: Column, f) -> Column:
    """f(value), where the value is computed once however often f uses it, and stays so wherever a filter is pushed."""
    return F.get(F.transform(F.array(value), f), F.lit(0))


def n_repeat_words(w: Column) -> Column:
    """Words inside windows of five words that the text has twice or more, the first occurrence included.

    Windows are compared by 64-bit hashes, and equal hashes by their words. Where all hashes differ nothing repeats, so
    only other texts sort their windows.
    """
    starts = F.sequence(F.lit(1), F.size(w) - (WINDOW - 1))
    hashes = F.transform(starts, lambda i: F.xxhash64(*(F.get(w, i + (k - 1)) for k in range(WINDOW))))
    ordered = F.sort_array(F.arrays_zip(hashes.alias("h"), starts.alias("i")))

    def again(s: Column) -> Column:
        """Starts of the windows that equal a neighbour in hash order."""
        at = lambda j: F.get(s, j)
        equal = lambda x, y: (x["h"] == y["h"]) & (F.slice(w, x["i"], WINDOW) == F.slice(w, y["i"], WINDOW))
        return F.sort_array(F.transform(F.filter(s, lambda x, j: F.coalesce(equal(x, at(j - 1)), F.lit(False)) | F.coalesce(equal(x, at(j + 1)), F.lit(False))), lambda x: x["i"]))

    def covered(p: Column) -> Column:
        """Each start covers the words up to the next start, five at most."""
        return F.aggregate(F.transform(p, lambda x, j: F.least(F.lit(WINDOW), F.coalesce(F.get(p, j + 1) - x, F.lit(WINDOW)))), F.lit(0), lambda a, x: a + x)

    full = let(ordered, lambda s: let(again(s), covered))
    return F.when(F.size(w) < WINDOW + 1, F.lit(0)).when(F.size(F.array_distinct(hashes)) == F.size(w) - (WINDOW - 1), F.lit(0)).otherwise(full)


def with_words(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs with the inputs of the counts: _text (null: empty) and _words."""
    docs = docs.withColumn("_text", F.coalesce(F.col(f"`{text}`"), F.lit("")))
    return docs.withColumn("_words", words(F.col("_text")))


def counts(t: Column, w: Column) -> dict[str, Column]:
    """What the rules look at, of a text and its words."""
    lines = F.filter(F.split(t, "\n", -1), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))
    return {
        "n_words": F.size(w),
        "word_chars": F.char_length(t) - F.regexp_count(t, F.lit(WHITE)),
        "n_symbols": F.regexp_count(t, F.lit(r"[#*$%&|<>]")),
        "n_lines": F.size(lines),
        "n_dup_lines": F.size(lines) - F.size(F.array_distinct(lines)),
        "n_repeat_words": n_repeat_words(w),
        "n_echoes": F.size(F.filter(F.transform(w, lambda x, i: (i > 0) & (x == F.get(w, i - 1))), lambda x: x)),
    }


@dataclass(frozen=True)
class Rule:
    """A text is rejected where ``rejects(counts)`` holds."""

    name: str
    rejects: object

    def column(self, known: dict[str, Column]) -> Column:
        return F.coalesce(self.rejects(known), F.lit(False))

    def alone(self, text: Column) -> Column:
        """The same from the text itself, whose words are computed once."""
        return let(words(text), lambda w: self.column(counts(text, w)))


#: base rules first; the others reject symbol-laden, line-repeating, echoing and oddly long-worded texts.
BASE = (Rule("few_words", lambda c: c["n_words"] < 10), Rule("repeats", lambda c: 100 * c["n_repeat_words"] > 20 * c["n_words"]))
MORE = (
    Rule("symbols", lambda c: 10 * c["n_symbols"] > c["n_words"]),
    Rule("same_lines", lambda c: 10 * c["n_dup_lines"] > 6 * c["n_lines"]),
    Rule("echoes", lambda c: 10 * c["n_echoes"] > 3 * c["n_words"]),
    Rule("word_length", lambda c: (c["word_chars"] > 25 * c["n_words"]) | (c["word_chars"] < 2 * c["n_words"])),
)


def cascade_order(docs: DataFrame, rules: tuple[Rule, ...], text: str = "text", sample_rows: int = SAMPLE_ROWS) -> tuple[Rule, ...]:
    """The rules by rejected share per second, both measured on a sample in one job, best first; ties go by name.

    The sample is the first ``sample_rows`` of those rows whose text's hash is divisible by SAMPLE_STEP, but for texts over
    SAMPLE_BYTES, so few partitions are read and no text leaves its executor. A clock is read before and after each rule on
    each row, so a rule's cost is its own time, without that of planning, launching or compiling; words are computed before
    the clock starts.
    """
    t = F.coalesce(F.col("_sampled"), F.lit(""))
    near = docs.select(F.col(f"`{text}`").cast("string").alias("_sampled"))
    near = near.where((F.pmod(F.xxhash64("_sampled"), F.lit(SAMPLE_STEP)) == 0) & (F.octet_length(t) <= SAMPLE_BYTES))
    now = F.call_function("reflect", F.lit("java.lang.System"), F.lit("nanoTime")).cast("long")

    def timed(w: Column) -> Column:
        known, seen = counts(t, w), [F.size(w).cast("long"), now]
        for rule in rules:
            seen += [rule.column(known).cast("long"), now]
        return F.array(*seen)

    rows = [r[0] for r in near.select(let(words(t), timed)).take(sample_rows)]
    if not rows:
        return rules
    rejected = [sum(r[2 + 2 * k] for r in rows) for k in range(len(rules))]
    took = [sum(r[3 + 2 * k] - r[1 + 2 * k] for r in rows) for k in range(len(rules))]
    worth = lambda k: -(rejected[k] + 0.5) / max(took[k], 1)
    return tuple(rules[k] for k in sorted(range(len(rules)), key=lambda k: (worth(k), rules[k].name)))


def verdict(order: tuple[Rule, ...], known: dict[str, Column]) -> Column:
    """True where no rule rejects; a rule is evaluated only where all before it passed."""
    kept = F.lit(True)
    for rule in reversed(order):
        kept = F.when(rule.column(known), F.lit(False)).otherwise(kept)
    return kept


def judge(docs: DataFrame, text: str = "text", ident: str = "doc_id") -> DataFrame:
    """Per row: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept.

    A null text has no words and so fails; repeated rows are judged each; other columns are not read. The order of the
    cascade never changes a verdict, as a text is kept only where every rule passes. Each rule sees the whole text.
    """
    known = counts(F.col("_text"), F.col("_words"))
    rows = with_words(docs.select(F.col(f"`{ident}`").alias("doc_id"), F.col(f"`{text}`").alias("text")))
    own = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
    rows = rows.select("doc_id", "_text", "_words", *(known[c].cast("long").alias(c) for c in own))
    ready = known | {c: F.col(c) for c in own}
    order = cascade_order(docs, BASE + MORE, text)
    return rows.select("doc_id", *own, (~verdict(BASE, ready)).alias("base_failed"), verdict(order, ready).alias("kept"))


def keep_good(docs: DataFrame, text: str = "text") -> DataFrame:
    """The rows of docs that every rule lets pass; rules run in cascade order and stop at the first that rejects."""
    order = cascade_order(docs, BASE + MORE, text)
    t = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    return docs.where(let(words(t), lambda w: verdict(order, counts(t, w))))


ORACLE = r"""
WITH d AS (
  SELECT doc_id, coalesce(text, '') AS text,
         regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w,
         list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines
  FROM documents),
win AS (
  SELECT doc_id, i, list_aggregate(w[i:i+4], 'string_agg', ' ') AS s
  FROM d, unnest(range(1, len(w) - 3)) AS u(i) WHERE len(w) >= 5),
rep AS (SELECT doc_id, i FROM win QUALIFY count(*) OVER (PARTITION BY doc_id, s) > 1),
cov AS (
  SELECT doc_id, sum(least(5, coalesce(nxt - i, 5))) AS n
  FROM (SELECT doc_id, i, lead(i) OVER (PARTITION BY doc_id ORDER BY i) AS nxt FROM rep) GROUP BY doc_id),
c AS (
  SELECT d.doc_id, len(w)::BIGINT AS n_words,
         length(regexp_replace(text, '[\x20\x09-\x0D]', '', 'g'))::BIGINT AS word_chars,
         (length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')))::BIGINT AS n_symbols,
         len(lines) AS n_lines,
         (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines,
         coalesce(cov.n, 0)::BIGINT AS n_repeat_words,
         len(list_filter(range(2, len(w) + 1), lambda i: w[i] = w[i - 1])) AS n_echoes
  FROM d LEFT JOIN cov USING (doc_id))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       (n_words < 10 OR 100 * n_repeat_words > 20 * n_words) AS base_failed,
       NOT (n_words < 10 OR 100 * n_repeat_words > 20 * n_words OR 10 * n_symbols > n_words OR 10 * n_dup_lines > 6 * n_lines
            OR 10 * n_echoes > 3 * n_words OR word_chars > 25 * n_words OR word_chars < 2 * n_words) AS kept
FROM c
"""
