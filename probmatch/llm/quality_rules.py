"""Quality rules as a short-circuit cascade.

Each rule is a rejection predicate over the text. Cost and selectivity of every rule are estimated on a random sample
of the whole input, about SAMPLE_ROWS rows; the rules are then chained, highest rejection per cost first, in one CASE
expression, so that a document stops at the first rule it fails. The order changes the time spent, never the verdict.
A rule's cost is that of the measures it looks at for the texts of the sample, by the work they do (see COSTS), not by a
clock: the same input gives the same order. The sample is aggregated where it lies; the driver gets one row of sums.

Defined cases: a null text is the empty text (no words, so it fails `few_words`); an empty table gives an empty
result; repeated rows are judged one by one; all other columns pass through, whatever their names; a text's length
is bounded only by Spark's string size.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SPACES, let, text_of, words_of

#: Rows (in expectation) on which costs and selectivities are estimated; only the order of the rules depends on them.
SAMPLE_ROWS = 400
SAMPLE_SEED = 7

MIN_WORDS = 50
MAX_REPEAT_PERCENT = 50
MAX_SYMBOL_PERCENT = 30
MAX_DUP_LINE_PERCENT = 60
MIN_MEAN_WORD, MAX_MEAN_WORD = 2, 25
MIN_LETTER_PERCENT = 40


@dataclass(frozen=True)
class Rule:
    """rejects: of a function that gives a measure's column by name (see MEASURES)."""

    name: str
    rejects: Callable[[Callable[[str], Column]], Column]


def word_chars(text: Column) -> Column:
    return F.length(F.regexp_replace(text, f"[{SPACES}]+", ""))


def n_words(text: Column) -> Column:
    return F.size(words_of(text))


def n_symbols(text: Column) -> Column:
    return F.length(text) - F.length(F.regexp_replace(text, "[#*$%&|<>]+", ""))


def lines_with_word(text: Column) -> Column:
    return F.filter(F.split(text, "\n"), lambda x: x.rlike(f"[^{SPACES}]"))


def n_dup_lines(text: Column) -> Column:
    return let(lines_with_word(text), lambda x: F.size(x) - F.size(F.array_distinct(x)))


def repeat_words_of(words: Column) -> Column:
    """Positions inside 3-word windows that occur twice or more in the text.

    Windows are sorted by a 32-bit hash packed with their position (a primitive sort); only those with an equal hash
    beside them are compared word by word, which makes the count exact and cheap where little repeats.
    """

    def candidates(w: Column) -> Column:
        packed = F.transform(F.sequence(F.lit(0), F.size(w) - 3), lambda i: F.shiftleft(F.xxhash64(F.get(w, i), F.get(w, i + 1), F.get(w, i + 2)), 32).bitwiseOR(i.cast("long")))
        alike = lambda x, y: F.shiftright(x.bitwiseXOR(y), 32) == 0  # noqa: E731  null beyond the ends, which counts as no
        beside = lambda s: F.filter(s, lambda x, j: alike(F.get(s, j - 1), x) | alike(F.get(s, j + 1), x))
        return let(F.sort_array(packed), lambda s: F.transform(beside(s), lambda x: x.bitwiseAND(F.lit(0xFFFFFFFF)).cast("int")))

    def covered(w: Column, found: Column) -> Column:
        rows = F.sort_array(F.transform(found, lambda i: F.struct(F.struct(F.get(w, i).alias("a"), F.get(w, i + 1).alias("b"), F.get(w, i + 2).alias("c")).alias("window"), i.alias("at"))))
        same = lambda s: F.filter(s, lambda x, j: F.coalesce(F.get(s, j - 1)["window"] == x["window"], F.lit(False)) | F.coalesce(F.get(s, j + 1)["window"] == x["window"], F.lit(False)))
        starts = let(rows, lambda s: F.sort_array(F.transform(same(s), lambda x: x["at"])))
        gaps = let(starts, lambda s: F.transform(s, lambda at, j: F.least(F.lit(3), F.coalesce(F.get(s, j + 1) - at, F.lit(3)))))
        return F.aggregate(gaps, F.lit(0), lambda a, x: a + x)

    return F.when(F.size(words) < 4, F.lit(0)).otherwise(let(words, lambda w: let(candidates(w), lambda found: F.when(F.size(found) == 0, F.lit(0)).otherwise(covered(w, found)))))


#: What rules may look at, as expressions over the text.
MEASURES: dict[str, Callable[[Column], Column]] = {
    "n_words": n_words,
    "word_chars": word_chars,
    "n_symbols": n_symbols,
    "n_letters": lambda t: F.length(F.regexp_replace(t, r"\P{L}+", "")),
    "n_lines": lambda t: F.size(lines_with_word(t)),
    "n_dup_lines": n_dup_lines,
    "n_repeat_words": lambda t: let(words_of(t), repeat_words_of),
}

#: Nanoseconds of each measure for a code point and for a word, measured over 23 MB of text on one core.
COSTS = {"n_words": (24, 0), "word_chars": (22, 0), "n_symbols": (20, 0), "n_letters": (25, 0), "n_lines": (8, 0), "n_dup_lines": (8, 0), "n_repeat_words": (24, 600)}

RULES = (
    Rule("few_words", lambda m: m("n_words") < MIN_WORDS),
    Rule("symbols", lambda m: m("n_symbols") * 100 > m("word_chars") * MAX_SYMBOL_PERCENT),
    Rule("word_length", lambda m: (m("word_chars") < MIN_MEAN_WORD * m("n_words")) | (m("word_chars") > MAX_MEAN_WORD * m("n_words"))),
    Rule("dup_lines", lambda m: m("n_dup_lines") * 100 > m("n_lines") * MAX_DUP_LINE_PERCENT),
    Rule("few_letters", lambda m: m("n_letters") * 100 < m("word_chars") * MIN_LETTER_PERCENT),
    Rule("repeats", lambda m: m("n_repeat_words") * 100 > m("n_words") * MAX_REPEAT_PERCENT),
)


def of_text(text: Column) -> Callable[[str], Column]:
    return lambda name: MEASURES[name](text)


def measures_of(rule: Rule) -> set[str]:
    """Names of the measures that a rule looks at."""
    seen: set[str] = set()

    def note(name: str) -> Column:
        seen.add(name)
        return F.lit(0)

    rule.rejects(note)
    return seen


def ordered_rules(docs: DataFrame, rules: Sequence[Rule] = RULES, *, text: str = "text", sample_rows: int = SAMPLE_ROWS, costs: dict[str, tuple[int, int]] = COSTS) -> list[Rule]:
    """The rules by rejections per cost on a sample of about sample_rows rows (a rule that rejects none there counts half a
    row). A measure without a known cost counts as the dearest one."""
    total = docs.count()
    if not total or not rules:
        return list(rules)
    sample = docs.select(text_of(text).alias("t")).sample(min(1.0, sample_rows / total), SAMPLE_SEED)
    t = F.col("t")
    sums = sample.agg(F.sum(F.length(t)).alias("chars"), F.sum(n_words(t)).alias("words"), *(F.sum(r.rejects(of_text(t)).cast("int")).alias(f"r{i}") for i, r in enumerate(rules))).first()
    chars, words = sums["chars"] or 1, sums["words"] or 0
    price = {name: a * chars + b * words for name, (a, b) in costs.items()}
    ranked = []
    for i, rule in enumerate(rules):
        cost = sum(price.get(name, max(price.values())) for name in measures_of(rule))
        ranked.append((-max(0.5, sums[f"r{i}"] or 0) / max(1, cost), rule.name, rule))
    return [rule for _, _, rule in sorted(ranked, key=lambda x: x[:2])]


def first_failure(rules: Sequence[Rule], measure: Callable[[str], Column]) -> Column:
    """Name of the first rule that rejects, null if none does; later rules aren't evaluated."""
    chain = None
    for rule in rules:
        chain = (F if chain is None else chain).when(rule.rejects(measure), F.lit(rule.name))
    return F.lit(None).cast("string") if chain is None else chain


def cascade(docs: DataFrame, rules: Sequence[Rule] | None = None, *, text: str = "text", verdict: str = "failed_rule") -> DataFrame:
    """docs with one more column that names the rule a document fails first, or null."""
    return docs.withColumn(verdict, first_failure(rules or ordered_rules(docs, text=text), of_text(text_of(text))))


def keep_good(docs: DataFrame, rules: Sequence[Rule] | None = None, *, text: str = "text") -> DataFrame:
    """The documents that no rule rejects, with the columns they came with."""
    return docs.where(first_failure(rules or ordered_rules(docs, text=text), of_text(text_of(text))).isNull())


def measures(docs: DataFrame, *, text: str = "text", key: str = "doc_id") -> DataFrame:
    """The base counts of every document, next to the cascade's verdict; what is counted once serves rules and result."""
    of_words = lambda w: F.struct(F.size(w).alias("n_words"), repeat_words_of(w).alias("n_repeat_words"))
    of_lines = lambda x: F.struct(F.size(x).alias("n_lines"), (F.size(x) - F.size(F.array_distinct(x))).alias("n_dup_lines"))
    t = F.col("t")
    counted = docs.select(F.col(key).alias("k"), text_of(text).alias("t")).select("k", "t", let(words_of(t), of_words).alias("w"), let(lines_with_word(t), of_lines).alias("x"), word_chars(t).alias("word_chars"), n_symbols(t).alias("n_symbols"))
    known = {"n_words": F.col("w.n_words"), "n_repeat_words": F.col("w.n_repeat_words"), "n_lines": F.col("x.n_lines"), "n_dup_lines": F.col("x.n_dup_lines"), "word_chars": F.col("word_chars"), "n_symbols": F.col("n_symbols")}
    failed = (known["n_words"] < MIN_WORDS) | (known["n_repeat_words"] * 100 > known["n_words"] * MAX_REPEAT_PERCENT)
    rest = [r for r in ordered_rules(docs, text=text) if r.name not in ("few_words", "repeats")]
    kept = F.when(failed, F.lit(False)).otherwise(first_failure(rest, lambda name: known.get(name, MEASURES[name](t))).isNull())
    names = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
    return counted.select(F.col("k").alias(key), *(known[n].cast("long").alias(n) for n in names), failed.alias("base_failed"), kept.alias("kept"))


ORACLE = r"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws,
                  list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM documents),
win AS (SELECT doc_id, i, ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2] AS k FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 1)) AS i FROM d)),
rep AS (SELECT doc_id, i FROM (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, k) AS n FROM win) WHERE n > 1),
cov AS (SELECT doc_id, count(DISTINCT p) AS n FROM (SELECT doc_id, unnest([i, i + 1, i + 2]) AS p FROM rep) GROUP BY doc_id),
m AS (SELECT d.doc_id, len(ws)::BIGINT AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]+', '', 'g'))::BIGINT AS word_chars,
             (length(t) - length(regexp_replace(t, '[#*$%&|<>]+', '', 'g')))::BIGINT AS n_symbols, (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines,
             coalesce(cov.n, 0)::BIGINT AS n_repeat_words, len(ls) AS n_ls, length(regexp_replace(t, '\P{L}+', '', 'g')) AS letters FROM d LEFT JOIN cov USING (doc_id)),
b AS (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       NOT base_failed AND NOT (n_symbols * 100 > word_chars * 30) AND NOT (word_chars < 2 * n_words OR word_chars > 25 * n_words)
       AND NOT (n_dup_lines * 100 > n_ls * 60) AND NOT (letters * 100 < word_chars * 40) AS kept FROM b
"""
