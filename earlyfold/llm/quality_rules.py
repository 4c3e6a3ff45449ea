"""Quality rules as a short-circuit cascade, in DataFrame functions only.

A rule is a name and a Column that is true for a document it rejects.  ``order_rules`` estimates on a sample of all rows
what every rule costs, by the work it does on the sampled texts, and what it rejects; rules are then tried in falling
order of rejections per second, so a document meets the dear rules only if the cheap ones kept it.  The estimates are
counts, not clock times, so reruns on the same files give the same order.  The order changes the cost and never the
verdict: a document is rejected if any rule rejects it.  ``kept_rows`` measures a text only as far as the cascade goes.

Repeated three-word windows are found inside the row: window hashes with their places are sorted, neighbours compared,
and covered places counted; no window is ever exploded or shuffled.  Windows count as equal if their 64-bit hashes are.

Edge cases: a null text has no words; a null rule value keeps; repeated rows and null ids are kept; very long texts are
measured whole, inside their row; an empty table gives an empty result; ``apply_rules`` carries further columns, but its
measures replace columns of their own names.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WS_GAP, WS_WORD, let

#: Expected rows of the sample, drawn from all rows alike, on which costs and selectivities are estimated in the tasks.
SAMPLE_ROWS, SEED = 1024, 17

# Nanoseconds of one core for the work of each rule, by code point or, where named so, by word.
NS_WORDS, NS_SYMBOLS, NS_LINES, NS_CHARS, NS_LETTERS = 70, 80, 40, 70, 100
NS_WINDOWS_BY_WORD = 2000


def words(text: Column) -> Column:
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), WS_GAP), "")


def repeated_window_words(w: Column) -> Column:
    """Number of places of the array ``w`` that lie in a three-word window found twice or more."""

    def count(w: Column) -> Column:
        grams = F.sort_array(F.transform(F.sequence(F.lit(0), F.size(w) - 3), lambda i: F.struct(F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)).alias("g"), i.alias("p"))))
        twice = let(grams, lambda s: F.filter(s, lambda x, i: x["g"].eqNullSafe(F.get(s, i - 1)["g"]) | x["g"].eqNullSafe(F.get(s, i + 1)["g"])))
        places = F.sort_array(F.transform(twice, lambda x: x["p"]))
        return let(places, lambda p: F.aggregate(F.transform(p, lambda x, i: F.least(F.lit(3), F.coalesce(F.get(p, i + 1), x + 3) - x).cast("long")), F.lit(0).cast("long"), lambda a, b: a + b))

    return let(w, lambda w: F.when(F.size(w) >= 3, count(w)).otherwise(F.lit(0).cast("long")))


def duplicate_lines(text: Column) -> Column:
    """Lines with a word that equal an earlier line."""
    lines = F.filter(F.split(F.coalesce(text, F.lit("")), "\n"), lambda x: x.rlike(WS_WORD))
    return let(lines, lambda x: (F.size(x) - F.size(F.array_distinct(x))).cast("long"))


def own_measures(text: Column, words: Column) -> dict[str, Column]:
    t = F.coalesce(text, F.lit(""))
    return {
        "n_words": F.size(words).cast("long"), "word_chars": F.length(F.regexp_replace(t, WS_GAP, "")).cast("long"),
        "n_symbols": (F.length(t) - F.length(F.translate(t, "#*$%&|<>", ""))).cast("long"), "n_dup_lines": duplicate_lines(text),
        "n_repeat_words": repeated_window_words(words),
    }


def measures(docs: DataFrame, text: str = "text") -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines and n_repeat_words, each over the whole text."""
    return docs.withColumn("words", words(F.col(text))).withColumns(own_measures(F.col(text), F.col("words"))).drop("words")


def base_rules(m: Callable[[str], Column] = F.col) -> dict[str, Column]:
    """``m`` gives a measure by its name: a column that is there, or its expression."""
    return {"few_words": m("n_words") < 50, "repeats": 100 * m("n_repeat_words") > 50 * m("n_words")}


def text_rules(text: str = "text", m: Callable[[str], Column] = F.col) -> dict[str, Column]:
    """The method's own rules; loose enough that ordinary prose passes."""
    t = F.coalesce(F.col(text), F.lit(""))
    letters = F.length(F.regexp_replace(t, r"[^\p{L}]+", ""))
    upper = F.length(F.regexp_replace(t, r"[^\p{Lu}]+", ""))
    n_lines = F.size(F.filter(F.split(t, "\n"), lambda x: x.rlike(WS_WORD)))
    return {
        "symbols": 100 * m("n_symbols") > 10 * m("n_words"), "same_lines": 100 * m("n_dup_lines") > 60 * n_lines,
        "long_words": m("word_chars") > 40 * m("n_words"), "short_words": m("word_chars") < 2 * m("n_words"),
        "upper_case": (letters > 0) & (100 * upper > 60 * letters),
    }


def rule_costs(text: str = "text") -> dict[str, Column]:
    """Nanoseconds of each rule on a row.  Every rule is charged its own measure; the words are charged to the first."""
    n = F.length(F.coalesce(F.col(text), F.lit("")))
    return {
        "few_words": NS_WORDS * n, "repeats": NS_WINDOWS_BY_WORD * F.col("n_words"), "symbols": NS_SYMBOLS * n, "same_lines": NS_LINES * n,
        "long_words": NS_CHARS * n, "short_words": NS_CHARS * n, "upper_case": NS_LETTERS * n,
    }


def order_rules(docs: DataFrame, rules: dict[str, Column], text: str = "text", rows: int = SAMPLE_ROWS, costs: dict[str, Column] | None = None) -> list[tuple[str, float, float]]:
    """(name, seconds per row, share rejected), best rejection per second first; ties go to the cheaper rule, then by name.
    A rule without a cost is charged as the dearest one that has it.  The sample is drawn and evaluated in the tasks; one
    row of sums comes back."""
    costs, n = costs or rule_costs(text), docs.count()
    sample = measures(docs.select(text).sample(False, min(1.0, rows / max(1, n)), SEED), text)
    rejects = [F.count_if(F.coalesce(rule, F.lit(False))) for rule in rules.values()]
    found = sample.agg(F.count("*"), *rejects, *(F.coalesce(F.sum(c.cast("double")), F.lit(0.0)) for c in costs.values())).first()
    size, rejected, spent = max(1, found[0]), found[1 : 1 + len(rules)], dict(zip(costs, found[1 + len(rules) :], strict=True))
    dearest = max(spent.values(), default=0.0)
    rated = [(name, spent.get(name, dearest) / size / 1e9, r / size) for name, r in zip(rules, rejected, strict=True)]
    return sorted(rated, key=lambda x: (-x[2] / max(x[1], 1e-12), x[1], x[0]))


def cascade(rules: dict[str, Column], order: list[str]) -> Column:
    """True if no rule rejects; evaluation stops at the first that does."""
    verdict = F.lit(True)
    for name in reversed(order):
        verdict = F.when(F.coalesce(rules[name], F.lit(False)), F.lit(False)).otherwise(verdict)
    return verdict


def apply_rules(docs: DataFrame, text: str = "text") -> DataFrame:
    """Measures, base_failed and kept beside all columns of ``docs``."""
    rules = base_rules() | text_rules(text)
    order = [name for name, _, _ in order_rules(docs, rules, text)]
    base = F.lit(False)
    for rule in base_rules().values():
        base = base | rule
    return measures(docs, text).withColumn("base_failed", base).withColumn("kept", cascade(rules, order))


def kept_rows(docs: DataFrame, text: str = "text") -> DataFrame:
    """The rows that no rule rejects, with their columns alone.  A rule's measure is taken only if the rules before it kept
    the document."""
    order = [name for name, _, _ in order_rules(docs, base_rules() | text_rules(text), text)]

    def verdict(w: Column) -> Column:
        m = own_measures(F.col(text), w).__getitem__
        return cascade(base_rules(m) | text_rules(text, m), order)

    return docs.where(let(words(F.col(text)), verdict))


def op9_quality_cascade(docs: DataFrame) -> DataFrame:
    cols = ["doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept"]
    return apply_rules(docs.select("doc_id", "text")).select(*cols)


OP9_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS k, doc_id, coalesce(text, '') AS text FROM documents),
w AS (SELECT *, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS words, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS lines FROM d),
p AS (SELECT k, unnest(range(1, len(words) - 1)) AS i, words FROM w WHERE len(words) >= 3),
g AS (SELECT k, i, words[i] || ' ' || words[i + 1] || ' ' || words[i + 2] AS gram FROM p),
t AS (SELECT k, i FROM (SELECT k, i, count(*) OVER (PARTITION BY k, gram) AS n FROM g) WHERE n > 1),
c AS (SELECT k, count(DISTINCT i + o.j) AS n_repeat_words FROM t, (VALUES (0), (1), (2)) o(j) GROUP BY k),
m AS (SELECT doc_id, text, lines, len(words)::BIGINT AS n_words, length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
  length(regexp_replace(text, '[^#*$%&|<>]+', '', 'g'))::BIGINT AS n_symbols, (len(lines) - len(list_distinct(lines)))::BIGINT AS n_dup_lines,
  coalesce(n_repeat_words, 0)::BIGINT AS n_repeat_words FROM w LEFT JOIN c USING (k)),
b AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed, length(regexp_replace(text, '[^\p{L}]+', '', 'g')) AS letters,
  length(regexp_replace(text, '[^\p{Lu}]+', '', 'g')) AS upper_letters FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT (base_failed OR 100 * n_symbols > 10 * n_words OR 100 * n_dup_lines > 60 * len(lines) OR word_chars > 40 * n_words OR word_chars < 2 * n_words
  OR (letters > 0 AND 100 * upper_letters > 60 * letters)) AS kept FROM b
"""
