"""Quality rules: a threshold table compiled into one Spark projection, without user functions.

Definitions (all over the whole text; a null text counts as an empty one):

* words are maximal runs of bytes other than space and tab..carriage return;
* ``n_repeat_words`` counts the words that lie in some 8-word window found twice or more;
* a document is *base failed* with under 20 words or over 30 % repeated words;
* every row of ``RULES`` is one more bound; a document is kept when no bound fails.

Cases: an empty table gives no rows; an empty text has zero counts, fails the base and is not
kept; ties and repeated rows are judged row by row; other columns pass through ``measured``
unless they bear the name of a measure, in which case the measure replaces them.
There is no shuffle: each row is judged where it was read.
"""

from __future__ import annotations

from collections.abc import Callable
from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SEPARATORS = r"[\x20\x09-\x0D]+"
SYMBOLS = "#*$%&|<>"
WINDOW = 8

# Frequent function words of the four languages.
STOP_WORDS = (
    "the of and to in is that for it with was on be by are this "
    "der die das und ist nicht von mit den ein eine zu auf "
    "le la les des de et est que pour dans un une par en pas "
    "el los las y que no se por con una es al del"
).split()


class Rule(NamedTuple):
    """Fails when ``measure`` leaves [low, high] in a document of at least ``from_words`` words."""

    name: str
    measure: str
    low: float | None
    high: float | None
    from_words: int = 0


RULES: tuple[Rule, ...] = (
    Rule("word_length", "mean_word_length", 2.0, 18.0),
    Rule("symbol_ratio", "symbols_per_word", None, 0.25),
    Rule("duplicate_lines", "dup_line_ratio", None, 0.5),
    Rule("letters", "letter_ratio", 0.6, None),
    Rule("stop_words", "stop_word_ratio", 0.01, None, 100),
    Rule("bullets", "bullet_line_ratio", None, 0.9),
    Rule("ellipsis", "ellipsis_line_ratio", None, 0.5),
)


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` over a value that is worked out once."""
    return F.element_at(F.transform(F.array(value), body), 1)


def repeated_words(words: Column) -> Column:
    """Words covered by windows that occur twice or more."""
    n = F.size(words)

    def covered(hashes: Column) -> Column:
        ranked = F.array_sort(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def positions(r: Column) -> Column:
            same = F.filter(
                F.transform(
                    r,
                    lambda x, k: F.when(
                        (F.get(r, k - 1)["h"] == x["h"]) | (F.get(r, k + 1)["h"] == x["h"]), x["i"]
                    ),
                ),
                lambda x: x.isNotNull(),
            )
            return F.array_sort(same)

        def total(p: Column) -> Column:
            steps = F.transform(p, lambda x, k: F.least(F.lit(WINDOW), F.coalesce(F.get(p, k + 1) - x, F.lit(WINDOW))))
            return F.aggregate(steps, F.lit(0), lambda a, x: a + x)

        full = _let(_let(ranked, positions), total)
        return F.when(F.size(F.array_distinct(hashes)) == F.size(hashes), F.lit(0)).otherwise(full)

    def of(hashed: Column) -> Column:
        wins = F.transform(
            F.sequence(F.lit(1), F.size(hashed) - (WINDOW - 1)),
            lambda i: F.xxhash64(F.slice(hashed, i, WINDOW)),
        )
        return _let(wins, covered)

    hashed = F.transform(words, lambda w: F.xxhash64(w))
    return F.when(n <= WINDOW, F.lit(0)).otherwise(_let(hashed, of))


def measured(docs: DataFrame, text: str = "text", repeat: bool = True) -> DataFrame:
    """``docs`` with one column per measure."""
    t = F.coalesce(F.col(f"`{text}`"), F.lit(""))
    names = docs.columns
    base = docs.select(*[F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(names)], t.alias("_q_t"))
    base = base.withColumn("_q_w", F.array_remove(F.split("_q_t", SEPARATORS), ""))
    base = base.withColumn("_q_l", F.filter(F.split("_q_t", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")))
    base = base.withColumn("_q_d", F.size("_q_l") - F.size(F.array_distinct("_q_l")))
    n, lines = F.size("_q_w"), F.size("_q_l")
    share = lambda a, b: F.when(b > 0, a / b).otherwise(F.lit(0.0))
    count = lambda items, test: F.size(F.filter(items, test))
    chars = F.length(F.translate("_q_t", " \t\n\x0b\x0c\r", ""))
    symbols = F.length("_q_t") - F.length(F.translate("_q_t", SYMBOLS, ""))
    wanted = [F.lit(w) for w in dict.fromkeys(STOP_WORDS)]
    out = base.withColumns(
        {
            "n_words": n.cast("long"),
            "word_chars": chars.cast("long"),
            "n_symbols": symbols.cast("long"),
            "n_dup_lines": F.col("_q_d").cast("long"),
            "n_repeat_words": (repeated_words(F.col("_q_w")) if repeat else F.lit(0)).cast("long"),
            "mean_word_length": share(chars, n),
            "symbols_per_word": share(symbols, n),
            "dup_line_ratio": share(F.col("_q_d"), lines),
            "letter_ratio": share(F.length(F.regexp_replace("_q_t", r"[^\p{L}]+", "")), chars),
            "stop_word_ratio": share(count("_q_w", lambda w: F.lower(w).isin(*wanted)), n),
            "bullet_line_ratio": share(count("_q_l", lambda x: x.rlike(r"^\s*[-*•]")), lines),
            "ellipsis_line_ratio": share(count("_q_l", lambda x: x.rlike(r"(\.\.\.|…)\s*$")), lines),
        }
    )
    made = [c for c in out.columns[len(names) :] if not c.startswith("_q_")]
    return out.select(*[F.col(f"c{i}").alias(c) for i, c in enumerate(names) if c.lower() not in made], *made)


def judged(docs: DataFrame, text: str = "text", rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """``measured`` with ``base_failed``, ``failed_rules`` (array of names) and ``kept``."""
    m = measured(docs, text)

    def fails(r: Rule) -> Column:
        value, bad = F.col(r.measure), F.lit(False)
        if r.low is not None:
            bad = bad | (value < r.low)
        if r.high is not None:
            bad = bad | (value > r.high)
        return F.when(bad & (F.col("n_words") >= r.from_words), F.lit(r.name))

    failed = F.array_compact(F.array(*[fails(r) for r in rules])) if rules else F.array().cast("array<string>")
    base = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    return (
        m.withColumn("base_failed", base)
        .withColumn("failed_rules", failed)
        .withColumn("kept", ~F.col("base_failed") & (F.size("failed_rules") == 0))
    )


COUNTS = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]


def kept_documents(docs: DataFrame) -> DataFrame:
    """The rows that pass, with the columns they came with.

    The partition number beside the verdict keeps the filter above the projections; pushed below
    them it would work out every measure again wherever a rule names it.
    """
    names = list(docs.columns)
    safe = docs.select([F.col(f"`{c}`").alias(f"c{i}") for i, c in enumerate(names)])
    marked = judged(safe, f"c{names.index('text')}").withColumn("at", F.spark_partition_id())
    return marked.where(F.col("kept") & (F.col("at") >= 0)).select([F.col(f"c{i}").alias(c) for i, c in enumerate(names)])
