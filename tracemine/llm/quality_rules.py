"""Rule-based quality filter, compiled into one projection of built-in functions.

``measures`` names text statistics as columns, ``THRESHOLDS`` is the table of bounds;
``apply_rules`` turns both into a single ``select``. No user function takes part.

Edge cases: a null or empty text has no words, so every count is 0 and the base rule
rejects it. Repeated rows are judged alike, one row out for each row in. Very long texts
take one array of window hashes. Other columns of the input are ignored, or kept by ``keep``.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

SPACE = " \t\n\x0b\f\r"
WINDOW = 5
SYMBOLS = "#*$%&|<>"
# Frequent function words of the four languages.
STOP_WORDS = (
    "the of and to in a is that it for on was with be by as at from or an are this "
    "der die und den von zu das mit ist des im dem nicht ein eine als auch auf für "
    "de la le les et des en un une que pour dans est pas sur du au par "
    "el los las y del se por con una no su para es al lo como más"
).split()


@dataclass(frozen=True)
class Bound:
    """Reject a text of ``min_words`` or more whose ``measure`` is outside [low, high]."""

    measure: str
    low: float | None = None
    high: float | None = None
    min_words: int = 0


#: Verdict of the method; the base rule stands before it.
THRESHOLDS = (
    Bound("symbol_ratio", high=0.10),
    Bound("mean_word_chars", low=2.0, high=15.0),
    Bound("upper_ratio", high=0.50),
    Bound("stop_ratio", low=0.02, min_words=20),
    Bound("dup_line_ratio", high=0.40),
    Bound("exclaimed_ratio", high=0.30),
    Bound("adjacent_repeat_ratio", high=0.25),
)


def _let(value: Column, body) -> Column:
    """Evaluate ``value`` once and use it many times in ``body``."""
    return F.transform(F.array(value), body)[0]


def _words(text: Column) -> Column:
    return F.filter(F.split(text, r"[\x20\x09-\x0D]+"), lambda w: w != "")


def _lines(text: Column) -> Column:
    return F.filter(F.split(text, "\n"), lambda x: F.length(F.trim(F.translate(x, SPACE, "      "))) > 0)


def _repeat_words(w: Column) -> Column:
    """Words inside five-word windows that occur at least twice in the text."""

    def covered(spots: Column) -> Column:
        gaps = F.zip_with(F.slice(spots, 2, F.greatest(F.size(spots) - 1, F.lit(0))), F.slice(spots, 1, F.greatest(F.size(spots) - 1, F.lit(0))), lambda b, a: F.least(b - a, F.lit(WINDOW)))
        return F.aggregate(gaps, F.lit(0), lambda s, g: s + g) + F.when(F.size(spots) > 0, WINDOW).otherwise(0)

    def repeated(s: Column) -> Column:
        spots = F.filter(
            F.transform(
                s,
                lambda e, k: F.when(
                    ((k > 0) & (F.get(s, k - 1)["h"] == e["h"])) | F.coalesce(F.get(s, k + 1)["h"] == e["h"], F.lit(False)),
                    e["at"],
                ),
            ),
            lambda x: x.isNotNull(),
        )
        return _let(F.array_sort(spots), covered)

    def windows(h: Column) -> Column:
        return F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(
            _let(F.array_sort(F.transform(h, lambda x, i: F.struct(x.alias("h"), i.alias("at")))), repeated)
        )

    hashes = F.transform(F.sequence(F.lit(0), F.size(w) - WINDOW), lambda i: F.xxhash64(*(F.get(w, i + j) for j in range(WINDOW))))
    return F.when(F.size(w) < WINDOW + 1, F.lit(0)).otherwise(_let(hashes, windows))


def measures(text: Column) -> Column:
    """One struct with every statistic of ``text``."""
    text = F.coalesce(text, F.lit(""))

    def of(t: Column) -> Column:
        chars = F.length(F.translate(t, SPACE, ""))
        letters = F.length(F.regexp_replace(t, r"[^\p{L}]+", ""))
        upper = F.length(F.regexp_replace(t, r"[^\p{Lu}]+", ""))

        def of_words(w: Column) -> Column:
            n = F.size(w)
            share = lambda x: x / F.greatest(n, F.lit(1))
            stops = F.size(F.filter(w, lambda x: F.lower(x).isin(STOP_WORDS)))
            twins = F.size(F.filter(F.zip_with(w, F.slice(w, 2, F.greatest(n, F.lit(1))), lambda a, b: F.coalesce(a == b, F.lit(False))), lambda x: x))
            symbols = F.length(t) - F.length(F.translate(t, SYMBOLS, ""))

            def of_lines(x: Column) -> Column:
                dup = F.size(x) - F.size(F.array_distinct(x))
                return F.struct(
                    n.cast("long").alias("n_words"),
                    chars.cast("long").alias("word_chars"),
                    symbols.cast("long").alias("n_symbols"),
                    dup.cast("long").alias("n_dup_lines"),
                    _repeat_words(w).cast("long").alias("n_repeat_words"),
                    share(symbols).alias("symbol_ratio"),
                    share(chars).alias("mean_word_chars"),
                    (upper / F.greatest(letters, F.lit(1))).alias("upper_ratio"),
                    share(stops).alias("stop_ratio"),
                    (dup / F.greatest(F.size(x), F.lit(1))).alias("dup_line_ratio"),
                    share(F.length(t) - F.length(F.translate(t, "!", ""))).alias("exclaimed_ratio"),
                    share(twins).alias("adjacent_repeat_ratio"),
                )

            return _let(_lines(t), of_lines)

        return _let(_words(t), of_words)

    return _let(text, of)


def verdict(m: Column, thresholds=THRESHOLDS) -> tuple[Column, Column]:
    """(base_failed, kept) from a measures struct."""
    base = (m["n_words"] < 10) | (100 * m["n_repeat_words"] > 20 * m["n_words"])
    out = F.lit(False)
    for b in thresholds:
        long_enough = m["n_words"] >= b.min_words
        if b.low is not None:
            out = out | (long_enough & (m[b.measure] < b.low))
        if b.high is not None:
            out = out | (long_enough & (m[b.measure] > b.high))
    return base, ~base & ~out


def apply_rules(docs: DataFrame, keep: tuple[str, ...] = (), thresholds=THRESHOLDS) -> DataFrame:
    """doc_id, the base counts, base_failed and kept of every document, with ``keep`` columns."""
    m = F.col("__m")
    base, kept = verdict(m, thresholds)
    counted = docs.select("doc_id", *keep, measures(F.col("text")).alias("__m"))
    return counted.select(
        "doc_id", *keep, *(m[c].alias(c) for c in ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")), base.alias("base_failed"), kept.alias("kept")
    )


def filter_documents(docs: DataFrame, thresholds=THRESHOLDS) -> DataFrame:
    """The documents that the rules keep, with their own columns only."""
    columns = docs.columns
    tagged = docs.select(*(docs[c] for c in columns), measures(docs["text"]).alias("__m"))
    _, kept = verdict(F.col("__m"), thresholds)
    return tagged.where(kept).select(*columns)
