"""Quality rules: a table of thresholds, compiled into one Spark projection without user functions.

Measures are SQL expressions over the text; a rule is (name, measure, least, most, from_words) and fails a document whose measure
lies outside [least, most], once the document has ``from_words`` words. Thresholds are data: pass your own table to change the verdict.

Defined cases: a null or empty text has no words, fails the base rule and isn't kept; rows are judged alone, so repeated rows get
equal results; a null doc_id passes through; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty, without_spaces_sql, words_sql

#: Frequent function words of the four languages of the corpus.
STOP_WORDS = (
    "the", "of", "and", "to", "in", "is", "that", "for", "it", "was", "on", "are", "as", "with", "be", "by", "this", "at",
    "le", "la", "les", "de", "des", "du", "et", "en", "un", "une", "que", "qui", "dans", "est", "pour", "par", "sur", "au",
    "der", "die", "das", "und", "den", "von", "zu", "mit", "ist", "nicht", "ein", "eine", "als", "auch", "es", "auf",
    "el", "los", "las", "y", "una", "por", "con", "se", "del", "lo", "como", "al", "su",
)


class Rule(NamedTuple):
    name: str
    measure: str
    least: float | None
    most: float | None
    from_words: int = 0


#: The production table. Each measure is a ratio in [0, 1] but the mean word length.
RULES = (
    Rule("mean_word_length", "word_chars / n_words", 2.0, 15.0, 10),
    Rule("symbols_to_words", "n_symbols / n_words", None, 0.5, 10),
    Rule("symbols_to_chars", "n_symbols / word_chars", None, 0.06, 10),
    Rule("repeated_lines", "n_dup_lines / n_lines", None, 0.5, 10),
    Rule("stop_words", "n_stop_words / n_words", 0.02, None, 50),
    Rule("capitals", "n_capitals / word_chars", None, 0.6, 10),
    Rule("exclaiming_words", "n_exclaims / n_words", None, 0.3, 10),
    Rule("ellipsis_lines", "n_ellipsis_lines / n_lines", None, 0.3, 10),
)

#: Words in a window and the base rule's limits.
WINDOW, LEAST_WORDS, MOST_REPEATED_PERCENT = 5, 10, 20


def let(name: str, value: str, body: str) -> str:
    """SQL that evaluates ``value`` once and then ``body``, which calls it ``name``."""
    return f"transform(array({value}), {name} -> {body})[0]"


def _count_of(chars: str, text: str = "text") -> str:
    return f"(char_length({text}) - char_length(translate({text}, '{chars}', '')))"


def measured(docs: DataFrame) -> DataFrame:
    """One row per input row with every measure; lines, words and windows stay arrays inside the projection."""
    window = ", ".join(["w", *(f"get(ws, i + {k})" for k in range(1, WINDOW))])
    stops = ", ".join(f"'{w}'" for w in STOP_WORDS)
    # let() binds each array once, so that no rewrite of the plan can evaluate it again for each element
    hashes = f"slice(transform(ws, (w, i) -> xxhash64({window})), 1, greatest(size(ws) - {WINDOW - 1}, 0))"
    pairs = "sort_array(transform(hs, (h, i) -> struct(h, i)))"
    starts = "sort_array(transform(filter(s, (e, j) -> e.h = get(s, j - 1).h OR e.h = get(s, j + 1).h), e -> e.i))"
    covered = f"aggregate(transform(p, (v, j) -> least({WINDOW}, coalesce(get(p, j + 1) - v, {WINDOW}))), 0, (a, b) -> a + b)"
    # only texts with an equal pair of windows go on to the sort
    repeated = let("hs", hashes, f"CASE WHEN size(array_distinct(hs)) < size(hs) THEN {let('s', pairs, let('p', starts, covered))} ELSE 0 END")
    of_words = let("ws", words_sql(), f"named_struct('n_words', size(ws), 'n_stop_words', size(filter(ws, w -> w IN ({stops}))), 'n_repeat_words', {repeated})")
    of_lines = let(
        "ls",
        f"filter(split(text, '\\n'), l -> char_length({without_spaces_sql('l')}) > 0)",
        "named_struct('n_lines', size(ls), 'n_dup_lines', size(ls) - size(array_distinct(ls)),"
        " 'n_ellipsis_lines', size(filter(ls, l -> endswith(rtrim(l), '...') OR endswith(rtrim(l), '\u2026'))))",
    )
    base = docs.select(F.col("doc_id").cast("long").alias("doc_id"), text_or_empty().alias("text"))
    rows = base.selectExpr(
        "doc_id",
        f"{of_words} AS w",
        f"{of_lines} AS l",
        f"char_length({without_spaces_sql('text')}) AS word_chars",
        f"{_count_of('#*$%&|<>')} AS n_symbols",
        f"{_count_of('ABCDEFGHIJKLMNOPQRSTUVWXYZ')} AS n_capitals",
        f"{_count_of('!')} AS n_exclaims",
    )
    return rows.select("doc_id", "w.*", "l.*", "word_chars", "n_symbols", "n_capitals", "n_exclaims")


def judged(measures: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Adds base_failed, failed_rules (names) and kept."""
    base = f"n_words < {LEAST_WORDS} OR 100 * n_repeat_words > {MOST_REPEATED_PERCENT} * n_words"

    def fails(rule: Rule) -> str:
        top, bottom = rule.measure.split(" / ")
        ratio = f"({top} / nullif(double({bottom}), 0))"
        tests = [f"{ratio} < {rule.least}"] * (rule.least is not None) + [f"{ratio} > {rule.most}"] * (rule.most is not None)
        return f"CASE WHEN n_words >= {rule.from_words} AND ({' OR '.join(tests)}) THEN '{rule.name}' END"

    names = f"array_compact(array({', '.join(map(fails, rules))}))" if rules else "cast(array() AS array<string>)"
    out = measures.withColumn("base_failed", F.expr(base)).withColumn("failed_rules", F.expr(names))
    return out.withColumn("kept", F.expr("NOT base_failed AND size(failed_rules) = 0"))


def quality_rules(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """Per document: doc_id, the measures, base_failed, failed_rules and kept. One narrow stage: no shuffle."""
    return judged(measured(docs), rules)
