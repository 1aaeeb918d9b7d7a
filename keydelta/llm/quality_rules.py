"""Quality rules: a threshold table compiled into one projection of native expressions.

Each rule bounds one measure of a text from below or above. The measures are
counts over words, symbols, stop words and lines; all are computed per row with
built-in expressions, so the plan is a single scan with a projection and no
exchange. The text is never exploded: repeated five-word windows are found by
sorting the hashed windows of one text inside the row.

Null text counts as empty: all counts 0, ``base_failed`` true. Very long texts
cost n log n of their own words. Equal rows give equal results; further columns
of the input are ignored, so clashing names do no harm.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from keydelta.llm.common import GAP_RE, let, words

WINDOW = 5
SYMBOLS = "#*$%&|<>"

#: Frequent function words of English, German, French and Spanish.
STOP_WORDS = (
    "the of and to in a is that it for on was be as with by this are at from "
    "der die und das den von zu ein ist des mit im nicht auf "
    "de la le les et des un en que pour dans sur par est "
    "el los las una por con para del se no lo"
).split()


@dataclass(frozen=True)
class Rule:
    """A text fails when the measure leaves [low, high]; ``least_words`` exempts shorter texts."""

    name: str
    measure: str
    low: float | None = None
    high: float | None = None
    least_words: int = 0


#: The verdict's table. Bounds are wide: ordinary prose of any language passes; a bar between words is a word itself, so table
#: debris has half a symbol a word at most.
RULES = (
    Rule("mean_word_length", "mean_word_chars", 2.0, 20.0),
    Rule("symbol_ratio", "symbols_per_word", None, 0.1),
    Rule("stop_words", "stop_word_share", 0.005, None, 60),
    Rule("duplicate_lines", "dup_line_share", None, 0.3),
    Rule("line_length", "words_per_line", 1.5, None, 50),
)


def _repeat_words(ws: Column) -> Column:
    """Words inside five-word windows that occur at least twice in the text."""

    def of_hashes(h: Column) -> Column:
        last = F.size(h) - WINDOW
        windows = F.when(last < 0, F.array().cast("array<struct<w:bigint,i:int>>")).otherwise(
            F.transform(
                F.sequence(F.lit(0), F.greatest(last, F.lit(0))),
                lambda i: F.struct(
                    F.xxhash64(*[F.get(h, i + k) for k in range(WINDOW)]).alias("w"), i.cast("int").alias("i")
                ),
            )
        )
        return let(F.array_sort(windows), of_sorted)

    def of_sorted(s: Column) -> Column:
        same = lambda x, k: F.coalesce(F.get(s, k)["w"] == x["w"], F.lit(False))
        repeated = F.filter(s, lambda x, k: same(x, k - 1) | same(x, k + 1))
        return let(F.array_sort(F.transform(repeated, lambda x: x["i"])), covered)

    def covered(p: Column) -> Column:
        """Length of the union of [p, p + WINDOW) over the ascending starts p."""
        step = lambda x, k: F.least(F.coalesce(F.get(p, k + 1) - x, F.lit(WINDOW)), F.lit(WINDOW))
        return F.aggregate(F.transform(p, step), F.lit(0).cast("long"), lambda acc, x: acc + x)

    return let(F.transform(ws, lambda w: F.xxhash64(w)), of_hashes)


def measures(df: DataFrame, text: str = "text", keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Counts of every text: the base counts of the contract and those the rules need."""
    t = F.coalesce(F.col(text), F.lit(""))
    lines = F.filter(F.split(t, "\n"), lambda x: F.regexp_like(x, F.lit(r"[^\x20\x09-\x0D]")))
    stop = F.array(*[F.lit(w) for w in dict.fromkeys(STOP_WORDS)])
    ws = words(F.col(text))
    return df.select(
        *keys,
        let(ws, lambda w: F.struct(
            F.size(w).cast("long").alias("n_words"),
            _repeat_words(w).alias("n_repeat_words"),
            F.size(F.filter(w, lambda x: F.array_contains(stop, F.lower(x)))).cast("long").alias("n_stop_words"),
        )).alias("by_word"),
        F.length(F.regexp_replace(t, GAP_RE, "")).cast("long").alias("word_chars"),
        (F.length(t) - F.length(F.translate(t, SYMBOLS, ""))).cast("long").alias("n_symbols"),
        let(lines, lambda x: F.struct(
            F.size(x).cast("long").alias("n_lines"),
            (F.size(x) - F.size(F.array_distinct(x))).cast("long").alias("n_dup_lines"),
        )).alias("by_line"),
    ).select(*keys, "by_word.*", "word_chars", "n_symbols", "by_line.*")


def compile_rules(rules: tuple[Rule, ...] = RULES) -> Column:
    """The table as one array expression: names of the failed rules, in table order."""
    n = F.greatest(F.col("n_words"), F.lit(1)).cast("double")
    ratio = {
        "mean_word_chars": F.col("word_chars") / n,
        "symbols_per_word": F.col("n_symbols") / n,
        "stop_word_share": F.col("n_stop_words") / n,
        "dup_line_share": F.col("n_dup_lines") / F.greatest(F.col("n_lines"), F.lit(1)),
        "words_per_line": F.col("n_words") / F.greatest(F.col("n_lines"), F.lit(1)),
    }

    def failed(rule: Rule) -> Column:
        x = ratio[rule.measure]
        out = F.lit(False)
        if rule.low is not None:
            out = out | (x < rule.low)
        if rule.high is not None:
            out = out | (x > rule.high)
        return F.when(out & (F.col("n_words") >= rule.least_words), F.lit(rule.name))

    return F.array_compact(F.array(*[failed(r) for r in rules]))


def apply_rules(df: DataFrame, rules: tuple[Rule, ...] = RULES, text: str = "text", keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """Counts, ``base_failed``, ``kept`` and ``failed_rules`` (comma-joined) of every row."""
    base = (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))
    return (
        measures(df, text, keys)
        .withColumn("base_failed", base)
        .withColumn("failed_rules", F.array_join(compile_rules(rules), ","))
        .withColumn("kept", ~F.col("base_failed") & (F.col("failed_rules") == ""))
    )
